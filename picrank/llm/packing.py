"""Best-fit packing with bound-certified repacking.

Documents become token pieces of at most `capacity` ids. Pieces are dealt to partitions by hash; every partition
packs its own by best-fit decreasing and compares its number of sequences with lower bounds from two families of
dual-feasible functions. A partition that meets its bound is finished. The others give the documents of their
unfilled sequences back, these are dealt anew to fewer partitions, and best-fit decreasing runs again, until one
partition holds what is left or no gap remains. Only (document, piece, length) rows take part in the exchange;
token ids are never shuffled.

Edge cases: null or empty text is the single separator id (length 1); repeated rows and rows without an id get pieces
and places of their own; an empty table packs into no sequence; extra columns are ignored; a document of any length is cut, never dropped.
"""

from __future__ import annotations

import struct
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, non_null_text, text_batches
from .pretokenize import BYTE_LEVEL, is_plain

CAPACITY = 2048
#: Pieces of a partition: a packing task stays within seconds and a few MB.
GROUP_ROWS = 40_000


class PieceCache(dict):
    """Piece of text -> its ids as little-endian 32-bit integers. Emptied at a bound, so memory stays level."""

    LIMIT = 150_000

    def __init__(self, encode):
        super().__init__()
        self.encode = encode

    def __missing__(self, piece: str) -> bytes:
        ids = array("I", self.encode(piece)).tobytes()
        if len(self) >= self.LIMIT:
            self.clear()
        self[piece] = ids
        return ids


_encoders: dict[str, object] = {}


def byte_level_encoder(vocab_path: str):
    """text -> ids (bytes of little-endian uint32), equal to the tokenizers library's encode on `vocab_path`."""
    if vocab_path in _encoders:
        return _encoders[vocab_path]
    import json
    import os

    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    import tiktoken
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(vocab_path)
    with open(vocab_path, encoding="utf-8") as f:
        model = json.load(f)
    special = {x["content"] for x in model["added_tokens"]}
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    byte_of = {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(printable))}
    ranks = {bytes(byte_of[c] for c in piece): i for piece, i in model["model"]["vocab"].items() if piece not in special}
    merger = tiktoken.Encoding("pieces", pat_str=r"(?s:.+)", mergeable_ranks=ranks, special_tokens={})
    cache = PieceCache(merger._encode_single_piece)

    def encode(text: str) -> bytes:
        if is_plain(text) and not any(s in text for s in special):
            return b"".join(map(cache.__getitem__, BYTE_LEVEL.findall(text)))
        return array("I", tok.encode(text, add_special_tokens=False).ids).tobytes()

    _encoders[vocab_path] = encode
    return encode


def token_pieces(docs: DataFrame, vocab_path: str, capacity: int = CAPACITY, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = True) -> DataFrame:
    """(id, piece int, start long, length long, ids_crc32 long[, ids binary]) of every document.

    ids are little-endian unsigned 32-bit integers. A document of more than `capacity` ids is cut; its first
    piece takes the remainder, all others are full.
    """
    end = struct.pack("<I", end_id)
    schema = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64())] + [("ids", pa.binary())] * with_ids)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = byte_level_encoder(vocab_path)
        for batch in text_batches(batches):
            rows: list[tuple] = []
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = encode(text.as_py() or "") + end
                n = len(ids) // 4
                at, size = 0, n % capacity or min(n, capacity)
                for k in range(-(-n // capacity)):
                    own = ids[4 * at : 4 * (at + size)]
                    rows.append((doc, k, at, size, zlib.crc32(own), own))
                    at, size = at + size, capacity
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=False)], schema=schema)

    out = "doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids binary" * with_ids
    return docs.select(F.col(id_col).alias("doc_id"), non_null_text(text_col)).mapInArrow(cut, out)


def lower_bound(histogram: np.ndarray, capacity: int = CAPACITY) -> int:
    """Fewest sequences that pieces with histogram[length] copies can need, by dual-feasible functions.

    Two families: thresholds (lengths over capacity - t count as full, lengths under t as nothing) and rounding
    to k-ths of a sequence (a length that is no exact multiple of capacity/(k+1) rounds down to k-ths).
    """
    size = np.flatnonzero(histogram)
    if not len(size):
        return 0
    count = histogram[size].astype(np.int64)
    best = -(-int((size * count).sum()) // capacity)
    for t in np.unique(np.concatenate([size[size <= capacity // 2], [0]])):
        value = np.where(size > capacity - t, capacity, np.where(size >= t, size, 0))
        best = max(best, -(-int((value * count).sum()) // capacity))
    for k in range(1, 41):
        whole = (k + 1) * size % capacity == 0
        value = np.where(whole, size * k, (k + 1) * size // capacity * capacity)  # in units of 1 / (k * capacity)
        best = max(best, -(-int((value * count).sum()) // (k * capacity)))
    return best


def best_fit_decreasing(lengths: np.ndarray, capacity: int = CAPACITY) -> tuple[np.ndarray, np.ndarray, list[int]]:
    """Bin and offset of every length, and the fill of every bin; stable for equal lengths."""
    bins, offsets = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    by_room: list[list[int]] = [[] for _ in range(capacity + 1)]
    rooms, fill = 0, []  # rooms: bit r is set if a bin with r left is open
    for i in np.argsort(-lengths, kind="stable").tolist():
        n = int(lengths[i])
        if above := rooms >> n:
            room = n + (above & -above).bit_length() - 1
            b = by_room[room].pop()
            if not by_room[room]:
                rooms ^= 1 << room
        else:
            room, b = capacity, len(fill)
            fill.append(0)
        bins[i], offsets[i] = b, fill[b]
        fill[b] += n
        if left := room - n:
            by_room[left].append(b)
            rooms |= 1 << left
    return bins, offsets, fill


def pack(lengths: DataFrame, capacity: int = CAPACITY, group_rows: int = GROUP_ROWS, max_rounds: int = 8) -> DataFrame:
    """(doc_id, piece, sequence_id long, offset long) for rows (doc_id, piece, length <= capacity).

    `lengths` should be a stored table: each round reads what the last one left. Full pieces need no partner and
    get a sequence of their own.
    """
    full = lengths.where(F.col("length") >= capacity).select("doc_id", "piece", (F.lit(-1) - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset"), F.lit(0).alias("round"), F.lit(0).cast("long").alias("part"))
    pool = lengths.where(F.col("length") < capacity).select("doc_id", "piece", "length")
    left = pool.count()
    placed = []

    def run(last: bool):
        def group(rows: pd.DataFrame) -> pd.DataFrame:
            rows = rows.sort_values(["doc_id", "piece"], kind="stable")
            size = rows["length"].to_numpy()
            bins, offsets, fill = best_fit_decreasing(size, capacity)
            certified = last or len(fill) == lower_bound(np.bincount(size, minlength=capacity + 1), capacity)
            done = np.full(len(size), True) if certified else np.asarray(fill)[bins] == capacity
            return pd.DataFrame({"doc_id": rows["doc_id"], "piece": rows["piece"], "length": size, "part": rows["part"], "sequence_id": bins, "offset": offsets, "done": done})

        return group

    for step in range(max_rounds):
        if not left:
            break
        parts = max(1, -(-left // group_rows))
        last = parts == 1 or step == max_rounds - 1
        dealt = pool.withColumn("part", F.pmod(F.xxhash64("doc_id", "piece", F.lit(step)), F.lit(parts)))
        packed = materialise(dealt.groupBy("part").applyInPandas(run(last), "doc_id long, piece int, length long, part long, sequence_id long, offset long, done boolean"), f"packed{step}")
        placed.append(packed.where("done").select("doc_id", "piece", "sequence_id", "offset", F.lit(step + 1).alias("round"), "part"))
        pool = packed.where("not done").select("doc_id", "piece", "length")
        before, left = left, 0 if last else pool.count()
        if left > 0.97 * before:  # nothing much fills exactly: certify what stands by one more deal, then stop
            max_rounds = min(max_rounds, step + 2)
    out = full
    for p in placed:
        out = out.unionByName(p)
    # round and partition keep bins of different rounds apart; full pieces have negative numbers of their own
    number = F.when(F.col("round") == 0, F.col("sequence_id")).otherwise((F.col("round").cast("long") * F.lit(1 << 58)) + F.col("part") * F.lit(1 << 24) + F.col("sequence_id"))
    return out.select("doc_id", "piece", number.alias("sequence_id"), "offset")


def certificate(lengths: DataFrame, placements: DataFrame, capacity: int = CAPACITY) -> dict[str, int]:
    """Sequences used and the fewest possible by the bound over all pieces; the histogram has capacity rows at most."""
    rows = lengths.groupBy("length").count().collect()
    histogram = np.zeros(capacity + 1, np.int64)
    for r in rows:
        histogram[r["length"]] = r["count"]
    return {"sequences": placements.select("sequence_id").distinct().count(), "lower_bound": lower_bound(histogram, capacity)}


def sequences(pieces: DataFrame, placements: DataFrame) -> DataFrame:
    """(sequence_id, length long, ids binary): the packed sequences themselves; a sequence has `capacity` ids at most."""
    own = pieces.join(placements, ["doc_id", "piece"]).groupBy("sequence_id").agg(F.sum("length").alias("length"), F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("parts"))
    return own.select("sequence_id", "length", F.aggregate("parts", F.lit(b"").cast("binary"), lambda a, x: F.concat(a, x["ids"])).alias("ids"))


def pack_documents(docs: DataFrame, vocab_path: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Every piece of every document with its digest and place. Stored pieces are numbered, so null or repeated document
    ids keep their own places."""
    pieces = token_pieces(docs, vocab_path, capacity, id_col=id_col, text_col=text_col, with_ids=False)
    pieces = materialise(pieces.withColumn("row", F.monotonically_increasing_id()), "pieces")
    places = pack(pieces.select(F.col("row").alias("doc_id"), "piece", "length"), capacity)
    return pieces.join(places.select(F.col("doc_id").alias("row"), "sequence_id", "offset"), "row").drop("row")
