"""BPE encoding through a table of distinct words, and decoding through an id-to-piece join.

Encoding. A block is one Arrow batch of documents. Each block is split into words once and turned into positions:
every document becomes a list of numbers into the block's own list of distinct words. The (word, block, number)
rows are dealt by word, so that all blocks' copies of a word meet in one sorted run and are encoded once; the ids
go back to their block, where they are joined to the documents by position. Texts are never shuffled, and nothing
is broadcast but the vocabulary.

Decoding. `decode` joins ids with the vocabulary's (id, piece) table, which has a fixed number of rows, and puts the
pieces in a row as the library does without a decoder. Where documents have just been encoded, `round_trip_digests`
looks the pieces up by position in the same table instead: a join of all tokens would shuffle them twice.

Blocks are named by a digest of what they hold. Both passes over the input must see the same batches. A scan of files
gives that (`rescan=True`); any other input is stored first, so that what is read twice is the same.

Edge cases: null text counts as empty and encodes to no ids; repeated rows each get their result; an empty table
gives an empty one; extra columns are ignored; texts of any length are encoded whole; strings of special tokens
become their ids, as in the library.
"""

from __future__ import annotations

import hashlib
import os
import re
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, non_null_text, text_batches
from .pretokenize import WORD_LEVEL, is_plain

_loaded: dict[str, tuple] = {}


def load(vocab_path: str):
    """The library's tokenizer, its special strings and its pieces by id."""
    if vocab_path not in _loaded:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        tok = Tokenizer.from_file(vocab_path)
        tok.no_truncation()
        tok.no_padding()
        special = sorted(x.content for x in tok.get_added_tokens_decoder().values())
        pieces = [tok.id_to_token(i) or "" for i in range(tok.get_vocab_size())]
        _loaded[vocab_path] = tok, special, pieces
    return _loaded[vocab_path]


def splitter(vocab_path: str):
    """text -> its words, so that the words' own encodings in a row are the text's encoding."""
    tok, special, _ = load(vocab_path)
    cut = re.compile("(" + "|".join(map(re.escape, special)) + ")") if special else None

    def plain(text: str) -> list[str]:
        if is_plain(text):
            return WORD_LEVEL.findall(text.lower())
        text = tok.normalizer.normalize_str(text)
        # the first step alone gives words; the whole pre-tokenizer would give their byte form
        return [text[a:b] for _, (a, b) in tok.pre_tokenizer.pre_tokenize_str(text)]

    def split(text: str) -> list[str]:
        if cut is None or not cut.search(text):
            return plain(text)
        return [w for k, part in enumerate(cut.split(text)) for w in ([part] if k % 2 else plain(part))]

    return split


class Numbers(dict):
    """Word -> its number, given in order of first sight."""

    def __missing__(self, word: str) -> int:
        self[word] = n = len(self)
        return n


def blocks(batches: Iterator[pa.RecordBatch], split) -> Iterator[tuple[int, list[int], list[np.ndarray], list[str]]]:
    """(block name, document ids, positions of each document, distinct words) of each batch."""
    for batch in text_batches(batches, 32 << 20):
        number = Numbers()
        ids, positions = batch.column(0).to_pylist(), []
        for text in batch.column(1):
            positions.append(np.fromiter(map(number.__getitem__, split(text.as_py() or "")), np.uint32))
        words = list(number)
        digest = hashlib.blake2b(np.array([x or 0 for x in ids], np.int64).tobytes(), digest_size=8)
        digest.update("\n".join(words).encode())
        yield int.from_bytes(digest.digest(), "little", signed=True), ids, positions, words


def shrink(numbers: np.ndarray) -> bytes:
    """Numbers as compressed byte planes: high bytes are mostly zero."""
    return zstandard.ZstdCompressor(level=1).compress(numbers.view(np.uint8).reshape(-1, 4).T.tobytes())


def grow(blob: bytes) -> np.ndarray:
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(blob), np.uint8).reshape(4, -1)
    return np.ascontiguousarray(planes.T).view(np.uint32).reshape(-1)


def encode_words(docs: DataFrame, vocab_path: str) -> DataFrame:
    """(block long, numbers binary, ids binary): for each block, which word numbers a task encoded and their ids."""

    def words_of(batches):
        split = splitter(vocab_path)
        for block, _, _, words in blocks(batches, split):
            for i in range(0, len(words), 50_000):
                part = words[i : i + 50_000]
                yield pa.RecordBatch.from_arrays([pa.array(part), pa.array(np.full(len(part), block)), pa.array(np.arange(i, i + len(part), dtype=np.int32))], names=["word", "block", "number"])

    def encode(batches):
        tok, _, _ = load(vocab_path)
        last, ids = None, b""
        for batch in batches:
            word = batch.column(0).to_pylist()
            fresh = [w for k, w in enumerate(word) if w != (word[k - 1] if k else last)]
            encoded = iter(tok.encode_batch(fresh, add_special_tokens=False))
            out = []
            for k, w in enumerate(word):
                if w != (word[k - 1] if k else last):
                    ids = array("H", next(encoded).ids).tobytes()
                out.append(ids)
            last = word[-1] if word else last
            yield pa.RecordBatch.from_arrays([batch.column(1), batch.column(2), pa.array(out, pa.binary())], names=["block", "number", "ids"])

    rows = docs.mapInArrow(words_of, "word string, block long, number int")
    return rows.repartition("word").sortWithinPartitions("word").mapInArrow(encode, "block long, number int, ids binary")


def encode_documents(docs: DataFrame, vocab_path: str, per_document, schema: str, id_col: str = "doc_id", text_col: str = "text", rescan: bool = False) -> DataFrame:
    """One row (doc_id, ...) of `schema` per document: per_document(doc_id, ids as uint32 array) gives its values.

    rescan: `docs` is a scan of files, whose batches are the same when it is read again; else it is stored first.
    """
    docs = docs.select(F.col(id_col).alias("doc_id"), non_null_text(text_col).alias("text"))
    docs = docs if rescan else materialise(docs, "texts")
    names = [x.split()[0] for x in schema.split(", ")]

    def positions_of(batches):
        split = splitter(vocab_path)
        for block, ids, positions, _ in blocks(batches, split):
            for i in range(0, len(ids), 500):
                part = positions[i : i + 500]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), block)), pa.array(ids[i : i + 500], pa.int64()), pa.array([shrink(p) for p in part], pa.binary())], names=["block", "doc_id", "positions"])

    def join(left: pa.Table, right: pa.Table) -> pa.Table:
        if not right.num_rows and any(len(grow(x.as_py())) for x in left.column("positions")):
            raise RuntimeError("a block has no words: the input gave other batches when it was read again")
        if right.num_rows and not left.num_rows:
            raise RuntimeError("words of a block that has no documents: the input gave other batches when it was read again")
        number = right.column("number").to_numpy()
        blob = right.column("ids").combine_chunks()
        if isinstance(blob, pa.ChunkedArray):
            blob = pa.concat_arrays(blob.chunks) if blob.num_chunks else pa.array([], pa.binary())
        bounds = np.frombuffer(blob.buffers()[1], np.int32)[blob.offset : blob.offset + len(blob) + 1] if len(blob) else np.zeros(1, np.int32)
        pool = np.frombuffer(blob.buffers()[2], np.uint16) if len(blob) and blob.buffers()[2] else np.zeros(0, np.uint16)
        start, size = np.zeros(len(number), np.int64), np.zeros(len(number), np.int64)
        start[number], size[number] = bounds[:-1] // 2, np.diff(bounds) // 2
        out = []
        for doc, p in zip(left.column("doc_id").to_pylist(), left.column("positions"), strict=True):
            at = grow(p.as_py())
            n = size[at]
            ends = np.cumsum(n)
            total = int(ends[-1]) if len(ends) else 0
            ids = pool[np.repeat(start[at] - (ends - n), n) + np.arange(total)].astype(np.uint32) if total else np.zeros(0, np.uint32)
            out.append(per_document(doc, ids))
        return pa.table(dict(zip(names, map(list, zip(*out, strict=True)), strict=True)) if out else {n: [] for n in names}, schema=arrow_schema(schema))

    positions = docs.mapInArrow(positions_of, "block long, doc_id long, positions binary")
    # blocks are large rows of few keys: dealt thinly, and not gathered again, so that a task holds one or two
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), 2 * docs.rdd.getNumPartitions())
    words = encode_words(docs, vocab_path).repartition(parts, "block")
    return positions.repartition(parts, "block").groupBy("block").cogroup(words.groupBy("block")).applyInArrow(join, schema)


def arrow_schema(schema: str) -> pa.Schema:
    kinds = {"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "binary": pa.binary()}
    return pa.schema([(name, kinds[kind]) for name, kind in (x.split() for x in schema.split(", "))])


def decode_ids(ids: np.ndarray, pieces: np.ndarray) -> str:
    """Pieces of the ids, in a row as the library puts them without a decoder."""
    return " ".join(pieces[ids].tolist())


def piece_table(vocab_path: str) -> np.ndarray:
    return np.array(load(vocab_path)[2], object)


def piece_rows(spark, vocab_path: str) -> DataFrame:
    """(id, piece) of the vocabulary."""
    return spark.createDataFrame(list(enumerate(load(vocab_path)[2])), "id int, piece string")


def decoded(rows: DataFrame, key: list[str], vocab_path: str, ids_col: str = "ids") -> DataFrame:
    """(key ..., decoded string) of rows with ids, by a join of ids with pieces; rows without ids are left out."""
    pieces = F.broadcast(piece_rows(rows.sparkSession, vocab_path))  # as many rows as the vocabulary has
    spread = rows.select(*key, F.posexplode(ids_col).alias("at", "id")).join(pieces, "id")
    row = F.array_sort(F.collect_list(F.struct("at", "piece")))
    return spread.groupBy(*key).agg(F.array_join(F.transform(row, lambda x: x["piece"]), " ").alias("decoded"))


def decode(encoded: DataFrame, vocab_path: str, ids_col: str = "ids") -> DataFrame:
    """`encoded` with a column `decoded`: ids (array<int>) joined with the id-to-piece table; null ids stay null."""
    keep = [c for c in encoded.columns if c != "decoded"]
    rows = materialise(encoded.select(*keep).withColumn("_row", F.monotonically_increasing_id()), "encoded")
    found = decoded(rows, ["_row"], vocab_path, ids_col)
    text = F.when(F.col(ids_col).isNotNull(), F.coalesce("decoded", F.lit("")))
    return rows.join(found, "_row", "left").select(*keep, text.alias("decoded"))


def encode(docs: DataFrame, vocab_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id long, ids binary): ids as little-endian unsigned 32-bit integers."""
    return encode_documents(docs, vocab_path, lambda doc, ids: (doc, ids.tobytes()), "doc_id long, ids binary", id_col, text_col)


def round_trip_digests(docs: DataFrame, vocab_path: str, rescan: bool = False) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every document."""
    table: list[np.ndarray] = []

    def digest(doc, ids):
        if not table:
            table.append(piece_table(vocab_path))
        text = decode_ids(ids, table[0])
        return doc, len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256(text.encode()).hexdigest()

    return encode_documents(docs, vocab_path, digest, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string", rescan=rescan)
