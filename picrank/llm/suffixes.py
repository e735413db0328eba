"""Removal of repeated byte strings by a hash-compared suffix sort.

A byte is repeated if it lies in a string of `length` bytes that also starts anywhere else. Sorting every suffix of a
corpus is neither needed nor possible in one place, so the work is cut by content:

1. Every window of `length` bytes has an anchor, the position of its smallest k-byte hash. Equal windows have equal
   anchors, so windows need to be compared only under the same k bytes. Neighbouring windows with one anchor form a
   region, named by a keyed 128-bit BLAKE2 digest of all its bytes; the key is drawn anew for every run, so no text can
   be built to collide. Regions are dealt by their anchor; an anchor that holds more than its share of all regions is
   found by a count first and settled by partial aggregation and broadcast keys instead (the share bounds their number).
2. Regions that occur twice as a whole (same digest under the same anchor) are repeated as they stand.
3. What is left are regions that share their anchor's bytes but differ somewhere. The suffixes that start at their
   anchors are sorted by a merge sort whose comparisons take the longest common extension of two suffixes from
   prefix polynomial hashes and a binary search, so a comparison costs the logarithm of its length. The same sort
   runs over the reversed prefixes. Neighbours in the two orders bound how far each region can agree with any other
   to the right and to the left; two regions alone are settled by that, more are settled by the hashes of the windows
   within the bounds. Every agreement found by hash is verified byte by byte, and a group in which one fails is
   compared directly.

An anchor under more than `crowded` different regions is dealt by its bytes together with some before and after them,
`step` bytes short of a window in all and in every division by steps; a window around the anchor holds one of these
contexts whole, so equal windows still meet. Where even a context has more regions than one task should sort, its windows
are named by digests and counted as regions are in 1, so no group is unbounded.

Texts move between tasks compressed. Anchors and the sort use polynomials over 64-bit integers with overflow, under a
fixed odd base; they only bring candidates together, and what they find equal is compared byte by byte.

Edge cases: null text is empty; texts shorter than `length` keep all bytes; repeated rows and equal texts are
occurrences of each other; an empty table gives an empty one; extra columns are ignored; text of any length is cut
into overlapping pieces for hashing only.
"""

from __future__ import annotations

import hashlib
import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, heavy_from, materialise, non_null_text, text_batches, trim_memory

LENGTH, K, STEP = 200, 40, 32
#: Different regions under one anchor from which contexts deal them out.
CROWDED = 256
#: Heavy anchors that are named in a filter, at most; inputs under ten thousand million regions have no more.
NAMED = 10_000
#: Windows that are compared at a time.
WINDOWS = 1 << 17
PIECE = 1 << 19
BASE = 0x9E3779B97F4A7C15
POSITION_BITS = 21

_powers: list[np.ndarray] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and its inverse, i < n, over 64-bit integers with overflow."""
    if not _powers or len(_powers[0]) < n:
        size = max(n, 1 << 16)
        tables = np.array([[BASE], [pow(BASE, -1, 1 << 64)]], np.uint64).repeat(size, axis=1)
        tables[:, 0] = 1
        _powers[:] = np.cumprod(tables, axis=1, dtype=np.uint64)
    return _powers[0], _powers[1]


def mixed(h: np.ndarray) -> np.ndarray:
    """A bijection that spreads differences over all 64 bits."""
    h = h ^ (h >> np.uint64(32))
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    return h


class Prefixes:
    """Prefix polynomial hashes of a byte buffer; of(start, n) is the same for equal strings."""

    def __init__(self, buffer: np.ndarray):
        up, self.down = powers(len(buffer) + 1)
        self.sums = np.zeros(len(buffer) + 1, np.uint64)
        np.cumsum((buffer.astype(np.uint64) + np.uint64(1)) * up[: len(buffer)], out=self.sums[1:])

    def of(self, start: np.ndarray, n) -> np.ndarray:
        return (self.sums[start + n] - self.sums[start]) * self.down[start]


def digests(raw: bytes, start: np.ndarray, n: np.ndarray, key: bytes) -> np.ndarray:
    """[string, 2]: 128 bits of keyed BLAKE2 of each string of n[i] bytes from start[i]."""
    made = b"".join([hashlib.blake2b(raw[i:j], digest_size=16, key=key).digest() for i, j in zip(start.tolist(), (start + n).tolist(), strict=True)])
    return np.frombuffer(made, np.int64).reshape(-1, 2)


def regions(raw: bytes, bounds: np.ndarray, key: bytes, length: int = LENGTH, k: int = K) -> tuple[np.ndarray, ...]:
    """(text number, first window, windows, anchor's place in the region, anchor hash, both halves of the region's
    digest) of all regions.

    raw holds texts in a row, text i from bounds[i] to bounds[i + 1].
    """
    width = length - k + 1
    first, last = bounds[:-1], bounds[1:] - length
    keep = last >= first
    number, first, last = np.flatnonzero(keep), first[keep], last[keep]
    if not len(number):
        return (np.zeros(0, np.int64),) * 7
    prefix = Prefixes(np.frombuffer(raw, np.uint8))
    n = len(raw)
    h = mixed((prefix.sums[k:] - prefix.sums[: n - k + 1]) * prefix.down[: n - k + 1])
    position = np.uint64((1 << POSITION_BITS) - 1)
    least = (h & ~position) | np.arange(len(h), dtype=np.uint64)
    span = 1
    while 2 * span <= width:
        least = np.minimum(least[:-span], least[span:])
        span *= 2
    if span < width:
        least = np.minimum(least[: len(least) - (width - span)], least[width - span :])
    sizes = last - first + 1
    at = np.repeat(first - np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes) + np.arange(sizes.sum())
    anchor = (least[at] & position).astype(np.int64)
    starts = np.concatenate([[True], (anchor[1:] != anchor[:-1]) | (at[1:] != at[:-1] + 1)])
    i = np.flatnonzero(starts)
    counts = np.diff(np.concatenate([i, [len(at)]]))
    p, a = at[i], anchor[i]
    whole = digests(raw, p, counts + length - 1, key)
    text = number[np.searchsorted(first, p, side="right") - 1]
    return text, p - bounds[text], counts, a - p, h[a].view(np.int64), whole[:, 0], whole[:, 1]


def cut(texts: list[bytes], length: int = LENGTH, piece: int = PIECE) -> Iterator[tuple[list[int], list[int], list[bytes]]]:
    """(text numbers, their pieces' offsets, pieces) in lots near `piece` bytes; long texts in pieces that overlap."""
    numbers, offsets, parts, size = [], [], [], 0
    for i, t in enumerate(texts):
        for at in range(0, max(1, len(t) - length + 1), piece // 2):
            part = t[at : at + piece // 2 + length - 1]
            if size + len(part) > piece and parts:
                yield numbers, offsets, parts
                numbers, offsets, parts, size = [], [], [], 0
            numbers.append(i)
            offsets.append(at)
            parts.append(part)
            size += len(part)
    if parts:
        yield numbers, offsets, parts


# ---------------------------------------------------------------- the sort


def common_extension(prefix: Prefixes, start: np.ndarray, limit: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Longest common prefix of suffixes i and j (within their limits), by binary search over prefix hashes."""
    low, high = np.zeros(len(i), np.int64), np.minimum(limit[i], limit[j])
    si, sj = start[i], start[j]
    while (low < high).any():
        middle = (low + high + 1) >> 1
        same = prefix.of(si, middle) == prefix.of(sj, middle)
        low, high = np.where(same, middle, low), np.where(same, high, middle - 1)
    return low


def suffix_sort(buffer: np.ndarray, prefix: Prefixes, start: np.ndarray, limit: np.ndarray, group: np.ndarray) -> np.ndarray:
    """Order of suffixes within their groups (rows of a group are adjacent): merge sort, all groups level by level."""
    n = len(start)
    first = np.concatenate([[0], np.flatnonzero(group[1:] != group[:-1]) + 1])
    sizes = np.diff(np.concatenate([first, [n]]))
    base, size = np.repeat(first, sizes), np.repeat(sizes, sizes)
    order, width = np.arange(n), 1
    while (size > width).any():
        place = np.flatnonzero(size > width)
        rank = place - base[place]
        run = rank // width
        low = np.minimum((run ^ 1) * width, size[place])
        begin, high = low.copy(), np.minimum(low + width, size[place])
        mine, right = order[place], (run & 1).astype(bool)
        while (open_ := np.flatnonzero(low < high)).size:
            middle = (low[open_] + high[open_]) >> 1
            other = order[base[place[open_]] + middle]
            own = mine[open_]
            n_same = common_extension(prefix, start, limit, other, own)
            other_ends, own_ends = n_same >= limit[other], n_same >= limit[own]
            at = np.minimum(n_same, np.minimum(limit[other], limit[own]) - 1)
            byte = lambda x: buffer[np.minimum(start[x] + np.maximum(at, 0), len(buffer) - 1)]  # noqa: B023, E731
            less = np.where(other_ends, ~own_ends, ~own_ends & (byte(other) < byte(own)))
            before = less | (right[open_] & other_ends & own_ends)  # equal suffixes of the left run go first
            low[open_] = np.where(before, middle + 1, low[open_])
            high[open_] = np.where(before, high[open_], middle)
        merged = order.copy()
        merged[base[place] + (run >> 1) * 2 * width + rank % width + (low - begin)] = mine
        order, width = merged, 2 * width
    return order


def ragged(start: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Indices start[0], start[0]+1, ... (n[0] of them), start[1], ..."""
    ends = np.cumsum(n)
    return np.repeat(start - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0)


def equal_bytes(buffer: np.ndarray, a: np.ndarray, b: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Whether n[i] bytes from a[i] and from b[i] are the same, read in bounded lots."""
    out = np.ones(len(a), bool)
    for lot in np.array_split(np.arange(len(a)), max(1, int(n.sum()) >> 18)):
        wrong = buffer[ragged(a[lot], n[lot])] != buffer[ragged(b[lot], n[lot])]
        out[lot[np.unique(np.repeat(np.arange(len(lot)), n[lot])[wrong])]] = False
    return out


def reach(buffer: np.ndarray, start: np.ndarray, limit: np.ndarray, group: np.ndarray) -> np.ndarray:
    """How many bytes each suffix shares with the suffix of its group that shares most; verified."""
    prefix = Prefixes(buffer)
    order = suffix_sort(buffer, prefix, start, limit, group)
    a, b = order[:-1], order[1:]
    near = group[a] == group[b]
    a, b = a[near], b[near]
    n = common_extension(prefix, start, limit, a, b)
    right = equal_bytes(buffer, start[a], start[b], n)
    for g in np.unique(group[a[~right]]):  # a collision: compare this group's suffixes directly
        own = np.flatnonzero(group == g)
        text = {i: buffer[start[i] : start[i] + limit[i]].tobytes() for i in own.tolist()}
        ranked = sorted(text, key=text.get)
        k = np.flatnonzero(group[a] == g)
        a[k], b[k] = ranked[:-1], ranked[1:]
        n[k] = [next((x for x, (p, q) in enumerate(zip(text[i], text[j], strict=False)) if p != q), min(len(text[i]), len(text[j]))) for i, j in zip(ranked[:-1], ranked[1:], strict=True)]
    out = np.zeros(len(start), np.int64)
    np.maximum.at(out, a, n)
    np.maximum.at(out, b, n)
    return out


def equal_windows(buffer: np.ndarray, prefix: Prefixes, anchor: np.ndarray, group: np.ndarray, rows: np.ndarray, first: np.ndarray, last: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, bytes before its anchor) of windows, with first[i] to last[i] bytes before the anchor of rows[i], that another
    row of the group has at the same place; verified."""
    some = first <= last
    rows, first, n = rows[some], first[some], (last - first + 1)[some]
    row, before = np.repeat(rows, n), ragged(first, n)
    at = anchor[row] - before
    h = prefix.of(at, length)
    order = np.lexsort((h, before, group[row]))
    a, b = order[:-1], order[1:]
    same = (h[a] == h[b]) & (before[a] == before[b]) & (group[row[a]] == group[row[b]])
    a, b = a[same], b[same]
    true = equal_bytes(buffer, at[a], at[b], np.full(len(a), length))
    hit = np.zeros(len(row), bool)
    hit[a[true]] = hit[b[true]] = True
    for x in a[~true].tolist():  # a collision: look through the windows of this hash directly
        lot = np.flatnonzero((h == h[x]) & (before == before[x]) & (group[row] == group[row[x]]))
        text = [buffer[at[i] : at[i] + length].tobytes() for i in lot]
        hit[lot] = [text.count(t) > 1 for t in text]
    return row[hit], before[hit]


def repeated_windows(blobs: list[bytes], place: np.ndarray, windows: np.ndarray, group: np.ndarray, length: int = LENGTH) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(region, first, last window) runs of windows that some other region of the group also has around its anchor."""
    sizes = np.fromiter(map(len, blobs), np.int64, len(blobs))
    base = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    buffer = np.frombuffer(b"".join(blobs), np.uint8)
    anchor = base + place
    right = reach(buffer, anchor, sizes - place, group)
    left = reach(np.ascontiguousarray(buffer[::-1]), len(buffer) - anchor, place, group)
    first = np.maximum(np.maximum(length - right, place - windows + 1), 0)  # bytes before the anchor, least and most
    last = np.minimum(left, place)
    some = np.flatnonzero(first <= last)
    starts = np.concatenate([[0], np.flatnonzero(group[1:] != group[:-1]) + 1])
    members = np.repeat(np.diff(np.concatenate([starts, [len(group)]])), np.diff(np.concatenate([starts, [len(group)]])))
    settled = some[members[some] == 2]
    runs = [(settled, place[settled] - last[settled], place[settled] - first[settled])]
    rest = some[members[some] > 2]
    if len(rest):
        # equal windows have their anchor at the same place, so places are taken some at a time
        total, low, high = int((last[rest] - first[rest] + 1).sum()), int(first[rest].min()), int(last[rest].max())
        step = max(1, (high - low + 1) * WINDOWS // max(total, 1))
        prefix, w, r = Prefixes(buffer), [], []
        for at in range(low, high + 1, step):
            row, before = equal_windows(buffer, prefix, anchor, group, rest, np.maximum(first[rest], at), np.minimum(last[rest], at + step - 1), length)
            w.append(place[row] - before)
            r.append(row)
        w, r = np.concatenate(w), np.concatenate(r)
        order = np.lexsort((w, r))
        w, r = w[order], r[order]
        if len(w):
            new = np.flatnonzero(np.concatenate([[True], (r[1:] != r[:-1]) | (w[1:] != w[:-1] + 1)]))
            end = np.concatenate([new[1:], [len(w)]]) - 1
            runs.append((r[new], w[new], w[end]))
    return tuple(np.concatenate(x) for x in zip(*runs, strict=True))


# ---------------------------------------------------------------- DataFrames


def keyed(docs: DataFrame, id_col: str, text_col: str, extra: list[str] | None = None) -> DataFrame:
    """(doc_id, d, th, text[, extra]): d and th name a row; rows that share both have equal texts."""
    text = non_null_text(text_col)
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(id_col).cast("long"), F.lit(-(1 << 63))).alias("d"), F.xxhash64(text).alias("th"), text.alias("text"), *(extra or []))


def packed(p: np.ndarray, n: np.ndarray, place: np.ndarray) -> np.ndarray:
    """A region's first window, number of windows and place of the anchor in one long."""
    return p << 32 | n << 16 | place


def unpacked(at) -> list:
    """Columns p, n and place of a packed column."""
    at = F.col(at)
    return [F.shiftright(at, 32).cast("int").alias("p"), F.shiftright(at, 16).bitwiseAND(0xFFFF).cast("int").alias("n"), at.bitwiseAND(0xFFFF).cast("int").alias("place")]


REGION = "d long, th long, at long, anchor long, region long, region2 long"


def all_regions(rows: DataFrame, key: bytes, length: int = LENGTH, k: int = K) -> DataFrame:
    """(d, th, at, anchor, region, region2) of all regions of all texts."""
    if length >= 1 << 16:
        raise ValueError("strings of 65,536 bytes and more are not supported")
    names = [x.split()[0] for x in REGION.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in text_batches(batches):
            d, th = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            texts = [x.as_py().encode() for x in batch.column(2)]
            for numbers, offsets, parts in cut(texts, length):
                bounds = np.concatenate([[0], np.cumsum(np.fromiter(map(len, parts), np.int64, len(parts)))])
                i, p, n, place, anchor, *region = regions(b"".join(parts), bounds, key, length, k)
                if len(i):
                    own = np.array(numbers)[i]
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in (d[own], th[own], packed(p + np.array(offsets)[i], n, place), anchor, *region)], names=names)

    return rows.select("d", "th", "text").mapInArrow(run, REGION)


def by_whole_anchor(batches: Iterator[pa.RecordBatch], size: int = 100_000) -> Iterator[dict[str, np.ndarray]]:
    """Columns of sorted rows in lots that end with an anchor."""
    held, rows = [], 0

    def columns(table: pa.Table) -> dict[str, np.ndarray]:
        return {c: table.column(c).to_numpy() for c in table.column_names}

    for batch in batches:
        held.append(batch)
        rows += batch.num_rows
        if rows >= size:
            table = pa.Table.from_batches(held)
            anchor = table.column("anchor").to_numpy()
            edge = int(np.searchsorted(anchor, anchor[-1]))
            if edge:
                yield columns(table.slice(0, edge))
                held, rows = table.slice(edge).to_batches(), table.num_rows - edge
    if rows:
        yield columns(pa.Table.from_batches(held))


#: What is known of a region: it occurs twice as a whole, or it is to be compared with others of its anchor (as one
#: that occurs once or as one for all that are equal), the latter under a crowded anchor or not.
WHOLE, OPEN, ALONE, CROWDED_OPEN, CROWDED_ALONE = range(5)
SETTLED = "d long, th long, at long, anchor long, kind int"


def dealt(rows: DataFrame, crowded: int) -> DataFrame:
    """SETTLED rows of regions (REGION columns and hot): one exchange by anchor, then a pass over sorted rows. Those under
    hot anchors are dealt by anchor and digest, so only whole repeats are found of them here."""
    names = [x.split()[0] for x in SETTLED.split(", ")]

    def run(batches):
        for lot in by_whole_anchor(batches):
            turn = lambda *names: np.concatenate([[True], np.any([lot[c][1:] != lot[c][:-1] for c in names], axis=0)])  # noqa: B023, E731
            first = np.flatnonzero(turn("anchor", "region", "region2"))
            count = np.diff(np.append(first, len(lot["d"])))
            group = np.cumsum(turn("anchor")[first]) - 1  # of each different region
            different = np.bincount(group)
            least = np.full(len(different), np.iinfo(np.int64).max)
            np.minimum.at(least, group, count)
            whole = np.flatnonzero(np.repeat(count > 1, count))
            open_ = (different > 1)[group] & (least == 1)[group] & ~lot["hot"][first]
            kind = np.where(different[group] > crowded, CROWDED_OPEN, OPEN) + (count == 1)
            row = np.concatenate([whole, first[open_]])
            kinds = np.concatenate([np.full(len(whole), WHOLE), kind[open_]]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([*(pa.array(lot[c][row]) for c in names[:4]), pa.array(kinds)], names=names)
        trim_memory()

    deal = F.when(F.col("hot"), F.xxhash64(*KEY)).otherwise(F.col("anchor"))
    return rows.select(*[x.split()[0] for x in REGION.split(", ")], "hot").repartition(deal).sortWithinPartitions(*KEY, "d", "th", "at").mapInArrow(run, SETTLED)


KEY = ["anchor", "region", "region2"]


def among(rows: DataFrame, keys: DataFrame, on: list[str], name: str) -> DataFrame:
    """rows with a column `name`: whether their key is among the few `keys`, which are named in an expression if at most
    NAMED, else broadcast; their number has a proven bound."""
    few = keys.limit(NAMED + 1).collect()
    if len(few) > NAMED:
        sent = F.broadcast(materialise(keys, name).withColumn(name, F.lit(True)))
        return rows.join(sent, on, "left").withColumn(name, F.col(name).isNotNull())
    if not few:
        return rows.withColumn(name, F.lit(False))
    if len(on) == 1:
        return rows.withColumn(name, F.col(on[0]).isin([r[0] for r in few]))
    first = F.col(on[0]).isin(list({r[0] for r in few}))
    return rows.withColumn(name, first & F.concat_ws(",", *on).isin([",".join(map(str, r)) for r in few]))


def settled(found: DataFrame, crowded: int = CROWDED, limit: int | None = None) -> DataFrame:
    """SETTLED rows of all regions that share their anchor's bytes with another one.

    No task gets more than `limit` rows of one anchor: anchors that have more are hot. Their equal regions are counted
    with partial sums; of those with more than `limit` copies, again few, every row is a repeat as it stands, and the
    others are dealt by anchor and digest.
    """
    limit = limit or heavy_from(found.count())
    rows = among(found, found.groupBy("anchor").agg(F.count("*").alias("c")).where(F.col("c") > limit).select("anchor"), ["anchor"], "hot")
    different = materialise(rows.where("hot").groupBy(*KEY).agg(F.count("*").alias("c"), F.min(F.struct("d", "th", "at")).alias("first")), "hot-regions")
    rows = among(rows, different.where(F.col("c") > limit).select(*KEY), KEY, "often")
    anchors = different.groupBy("anchor").agg(F.count("*").alias("m"), F.min("c").alias("least")).where("m > 1 and least = 1")
    kind = F.when(F.col("m") > crowded, CROWDED_OPEN).otherwise(OPEN) + (F.col("c") == 1).cast("int")
    open_ = different.join(F.broadcast(anchors), "anchor").select("first.*", "anchor", kind.cast("int").alias("kind"))  # as many rows as hot anchors
    whole = rows.where("often").select("d", "th", "at", "anchor", F.lit(WHOLE).alias("kind"))
    return dealt(rows.where("not often"), crowded).unionByName(whole).unionByName(open_)


def compressed(rows: DataFrame) -> DataFrame:
    """`rows` with the text as compressed bytes."""
    extra = rows.columns[4:]

    def run(batches):
        pack = zstandard.ZstdCompressor(level=1)
        for batch in text_batches(batches):
            blobs = [pack.compress(x.as_py().encode()) for x in batch.column(3)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(blobs, pa.binary()), *batch.columns[4:]], names=["doc_id", "d", "th", "blob", *extra])

    return rows.mapInArrow(run, "doc_id long, d long, th long, blob binary" + fields(rows, extra))


def fields(df: DataFrame, names: list[str]) -> str:
    return "".join(f", `{c}` {df.schema[c].dataType.simpleString()}" for c in names)


def repeated_spans(rows: DataFrame, length: int = LENGTH, k: int = K, step: int = STEP, crowded: int = CROWDED, limit: int | None = None, most: int | None = None) -> DataFrame:
    """(d, th, first int, last int): runs of window starts that are repeated, in any order, possibly overlapping."""
    key = os.urandom(16)
    found = materialise(all_regions(rows, key, length, k), "regions")
    known = materialise(settled(found, crowded, limit), "settled")
    discard(found)
    known = known.select("d", "th", "anchor", "kind", *unpacked("at"))
    whole = known.where(F.col("kind") == WHOLE).select("d", "th", F.col("p").alias("first"), (F.col("p") + F.col("n") - 1).alias("last"))
    flags = [F.col("kind").isin(ALONE, CROWDED_ALONE).alias("alone"), F.col("kind").isin(CROWDED_OPEN, CROWDED_ALONE).alias("crowded")]
    wanted = known.where(F.col("kind") != WHOLE).groupBy("d", "th").agg(F.collect_list(F.struct("p", "n", "place", "anchor", *flags)).alias("regions"))
    texts = compressed(rows).select("d", "th", "blob").join(wanted, ["d", "th"])

    contexts = [(b, length - k - step - b) for b in range(0, length - k - step + 1, step)]

    def fetch(batches):
        grow = zstandard.ZstdDecompressor()
        names = ["g", "context", "d", "th", "p", "n", "place", "alone", "bytes"]
        for batch in text_batches(batches, 2 << 20):
            for d, th, blob, own in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), batch.column(3).to_pylist(), strict=True):
                text, out = grow.decompress(blob.as_py()), []
                for r in own:
                    part, place = text[r["p"] : r["p"] + r["n"] + length - 1], r["place"]
                    row = (d, th, r["p"], r["n"], place, r["alone"], part)
                    if not r["crowded"]:
                        out.append((r["anchor"], -1, *row))
                        continue
                    seed = r["anchor"] & ((1 << 63) - 1)
                    for before, after in contexts:
                        if before <= place and after <= len(part) - place - k:
                            around = part[place - before : place + k + after]
                            out.append((xxhash.xxh64_intdigest(around, seed + before) - (1 << 63), before, *row))
                types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), *[pa.int32()] * 3, pa.bool_(), pa.binary()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), types, strict=True)], names=names) if out else pa.RecordBatch.from_arrays([pa.array([], t) for t in types], names=names)

    def settle(batches):
        held: list[pa.RecordBatch] = []

        def flush(table: pa.Table):
            g = table.column("g").to_numpy()
            keep = np.concatenate([[False], g[1:] == g[:-1]]) | np.concatenate([g[1:] == g[:-1], [False]])
            table = table.filter(pa.array(keep))
            if not table.num_rows:
                return None
            g = table.column("g").to_numpy()
            r, first, last = repeated_windows(table.column("bytes").to_pylist(), table.column("place").to_numpy().astype(np.int64), table.column("n").to_numpy().astype(np.int64), g, length)
            alone = table.column("alone").to_numpy(zero_copy_only=False)[r]
            r, first, last = r[alone], first[alone], last[alone]
            p = table.column("p").to_numpy()[r]
            return pa.RecordBatch.from_arrays([pa.array(table.column("d").to_numpy()[r]), pa.array(table.column("th").to_numpy()[r]), pa.array((p + first).astype(np.int32)), pa.array((p + last).astype(np.int32))], names=["d", "th", "first", "last"])

        for batch in batches:  # rows come sorted by g; a lot ends with a group
            if not batch.num_rows:
                continue
            held.append(batch)
            if sum(b.nbytes for b in held) < 1 << 20:
                continue
            table = pa.Table.from_batches(held)
            g = table.column("g").to_numpy()
            edge = int(np.searchsorted(g, g[-1]))
            if edge:
                held = pa.Table.to_batches(table.slice(edge))
                if (out := flush(table.slice(0, edge))) is not None:
                    yield out
        if held and (out := flush(pa.Table.from_batches(held))) is not None:
            yield out
        trim_memory()

    last_context = contexts[-1][0]

    def windows(batches):
        """Every window of a region that this context, and no later one, stands for."""
        for batch in batches:
            out = []
            for d, th, p, n, place, before, blob in zip(*(batch.column(i).to_pylist() for i in range(6)), batch.column(6), strict=True):
                part = blob.as_py()
                least, end = max(before, place - n + 1), place if before == last_context else min(before + step - 1, place)
                starts = [place - x for x in range(least, end + 1)]
                if starts:
                    h = digests(part, np.array(starts), np.full(len(starts), length), key)
                    at = packed(np.array(starts, np.int64) + p, 1, 0)
                    out.append((np.full(len(starts), d), np.full(len(starts), th), at, h[:, 0], h[:, 0], h[:, 1]))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], names=[x.split()[0] for x in REGION.split(", ")])

    fetched = materialise(texts.mapInArrow(fetch, "g long, context int, d long, th long, p int, n int, place int, alone boolean, bytes binary"), "fetched")
    sizes = fetched.where("context >= 0").groupBy("g").agg(F.count("*").alias("c"))
    most = most or min(max(fetched.count() // 10_000, 4096), 32_768)
    large = sizes.where(F.col("c") > most).select("g")
    settled_lots = lambda rows: rows.repartition("g").sortWithinPartitions("g").drop("context").mapInArrow(settle, "d long, th long, first int, last int")
    if large.isEmpty():
        return whole.unionByName(settled_lots(fetched))
    fetched = among(fetched, large, ["g"], "large")
    of_large = fetched.where("large").select("d", "th", "p", "n", "place", "context", "bytes").mapInArrow(windows, REGION)
    again = settled(materialise(of_large, "windows"), 1 << 62, limit).where(F.col("kind") == WHOLE).select("d", "th", *unpacked("at"))
    return whole.unionByName(settled_lots(fetched.where("not large").drop("large"))).unionByName(again.select("d", "th", F.col("p").alias("first"), F.col("p").alias("last")))


def remove_repeats(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text", extra: list[str] | None = None) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept binary[, extra columns]) of every document; the bytes left, in a row."""
    extra = extra or []
    rows = keyed(docs, id_col, text_col, extra)
    spans = repeated_spans(rows.select("doc_id", "d", "th", "text"), length).groupBy("d", "th").agg(F.sort_array(F.collect_list(F.struct("first", "last"))).alias("spans"))

    def run(batches):
        grow = zstandard.ZstdDecompressor()
        for batch in text_batches(batches, 2 << 20):
            out = []
            for doc, blob, own in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
                text = grow.decompress(blob.as_py())
                parts, at, removed, count = [], 0, 0, 0
                end = -1
                for s in own.as_py() or []:
                    first, last = s["first"], s["last"] + length
                    if first > end:  # adjoining spans are one
                        parts.append(text[max(at, 0) : first])
                        count += 1
                        removed += last - first
                        end = last
                    elif last > end:
                        removed += last - end
                        end = last
                    at = end
                parts.append(text[at:])
                out.append((doc, len(text), removed, count, b"".join(parts)))
            columns = [pa.array(c, t) for c, t in zip(zip(*out, strict=True), [pa.int64()] * 4 + [pa.binary()], strict=True)]
            yield pa.RecordBatch.from_arrays([*columns, *batch.columns[3:]], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept", *extra])

    joined = compressed(rows).join(spans, ["d", "th"], "left").select("doc_id", "blob", "spans", *extra)
    return joined.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary" + fields(rows, extra))


def repeat_digests(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    return remove_repeats(docs, length).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def brute_force(texts: list[bytes], length: int = LENGTH) -> list[tuple[int, int, str]]:
    """(n_removed, n_spans, kept_sha256) of every text, from a count of all windows: for tests."""
    from collections import Counter

    count = Counter(t[p : p + length] for t in texts for p in range(len(t) - length + 1))
    out = []
    for t in texts:
        gone = np.zeros(len(t) + 1, bool)
        for p in range(len(t) - length + 1):
            if count[t[p : p + length]] > 1:
                gone[p : p + length] = True
        spans = int((gone[1:] & ~gone[:-1]).sum() + gone[0]) if len(t) else 0
        out.append((int(gone.sum()), spans, hashlib.sha256(bytes(np.frombuffer(t, np.uint8)[~gone[: len(t)]])).hexdigest()))
    return out
