"""SimHash near-duplicate classes through a segment-popcount embedding.

A 64-bit fingerprint is cut into segments; the vector of their bit counts is its embedding. One differing bit
moves one coordinate by one at most, so the Manhattan distance of two embeddings never exceeds the Hamming distance
of the fingerprints, and candidates are the pairs within that distance. The range-join runs on the unit grid: two
integer points within distance 2 have a grid point within 1 of both, so every fingerprint is registered at its own
cell and the cells beside it, and fingerprints that meet in a cell are verified exactly by their differing bits.

Only distinct fingerprints take part. A cell with many members is not joined with itself; there, members register
at every fingerprint one bit away as well as their own (two fingerprints within two bits share such a middle),
which finds exactly the same links with a number of rows linear in the members. No pair list of a group is made:
links are stars around the smallest fingerprint of a cell's verified neighbours or middle.

Tables that grow with the documents are merged, never broadcast, as a broadcast passes through the driver's heap; only
fingerprints with more than their share of copies, a bounded number, are, so that their copies stay where they are.

Edge cases: null and empty texts, and texts of white space, have no words and fingerprint zero, which links like
any other; fewer words than a shingle count as one shingle; repeated shingles and rows count as often as they
occur; an empty table gives an empty one; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import heavy_from, materialise, non_null_text, text_batches
from .components import components

SEGMENTS = 16
#: A cell up to this size is joined with itself; a larger one goes by middles.
CELL_ROWS = 32


def fingerprint(text: str, shingle: int = 3, seed: int = 42) -> int:
    """A bit is 1 if more than half of the shingles' XXH64 have it; lower-casing and white space are ASCII's."""
    words = text.encode().lower().split()
    if not words:
        return 0
    hash64, n = xxhash.xxh64_intdigest, max(1, len(words) - shingle + 1)
    line = memoryview(b" ".join(words))
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    if len(words) <= shingle:
        hashes = np.array([hash64(line, seed)], np.uint64)
    else:
        starts = [0, *(ends[: n - 1] + 1).tolist()]
        hashes = np.fromiter((hash64(line[a:b], seed) for a, b in zip(starts, ends[shingle - 1 :].tolist(), strict=True)), np.uint64, n)
    counts = np.zeros(64, np.int64)
    for i in range(0, n, 65536):
        counts += np.unpackbits(hashes[i : i + 65536].view(np.uint8), bitorder="little").reshape(-1, 64).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(counts * 2 > n, bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, shingle: int = 3, seed: int = 42, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fp long): the fingerprint's 64 bits as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in text_batches(batches):
            got = np.array([fingerprint(x.as_py() or "", shingle, seed) for x in batch.column(1)], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(got.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), non_null_text(text_col)).mapInArrow(run, "doc_id long, fp long")


def signed(bits: int) -> int:
    return bits - (1 << 64) if bits >> 63 else bits


def embedding(fp: str = "fp", segments: int = SEGMENTS):
    """array<int>: bit counts of the segments, highest first."""
    width = 64 // segments
    return F.array(*[F.bit_count(F.col(fp).bitwiseAND(F.lit(signed(((1 << width) - 1) << (64 - width * (k + 1)))))).cast("int") for k in range(segments)])


def cells(distinct: DataFrame, segments: int = SEGMENTS) -> DataFrame:
    """(fp, cell long): the fingerprint's own grid cell and the cells one step away, inside the grid.

    A cell is the embedding in base (width + 1), which fits a long.
    """
    width = 64 // segments
    weight = [(width + 1) ** (segments - 1 - k) for k in range(segments)]
    at = F.col("at")
    own = sum((at[k].cast("long") * F.lit(weight[k]) for k in range(1, segments)), at[0].cast("long") * F.lit(weight[0]))
    steps = [F.lit(0).cast("long")]
    for k in range(segments):
        steps += [F.when(at[k] < width, F.lit(weight[k]).cast("long")), F.when(at[k] > 0, F.lit(-weight[k]).cast("long"))]
    placed = distinct.select("fp", embedding("fp", segments).alias("at")).select("fp", own.alias("own"), F.explode(F.array_compact(F.array(*steps))).alias("step"))
    return placed.select("fp", (F.col("own") + F.col("step")).alias("cell"))


def links(distinct: DataFrame, radius: int = 2, segments: int = SEGMENTS, cell_rows: int = CELL_ROWS) -> DataFrame:
    """(u, v) edges whose components are those of all pairs of distinct fingerprints within `radius` (2 or less)."""
    if radius > 2:
        raise ValueError("the grid registers one step around a cell, which covers distances up to 2")
    placed = cells(distinct, segments)
    counts = placed.groupBy("cell").agg(F.count("*").alias("n")).where("n > 1")
    shared = materialise(placed.join(counts.hint("merge"), "cell"), "cells")
    small = shared.where(F.col("n") <= cell_rows).select("cell", "fp")
    close = F.bit_count(F.col("fp").bitwiseXOR(F.col("other"))) <= radius
    pairs = small.join(small.select("cell", F.col("fp").alias("other")).hint("merge"), "cell").where((F.col("fp") > F.col("other")) & close).select(F.col("fp").alias("u"), F.col("other").alias("v"))
    crowded = shared.where(F.col("n") > cell_rows).select("fp").distinct()
    flips = F.array(F.lit(0).cast("long"), *[F.lit(signed(1 << b)).cast("long") for b in range(64)])
    if radius < 2:  # a middle would also join fingerprints two bits apart
        middles = crowded.select("fp", F.explode(flips).alias("x")).select("fp", F.col("fp").bitwiseXOR(F.col("x")).alias("other")).join(distinct.select(F.col("fp").alias("other")).hint("merge"), "other").select(F.col("fp").alias("u"), F.col("other").alias("v"))
    else:
        hubs = crowded.select("fp", F.explode(flips).alias("x")).select("fp", F.col("fp").bitwiseXOR(F.col("x")).alias("hub"))
        least = hubs.groupBy("hub").agg(F.min("fp").alias("v"), F.max("fp").alias("top")).where("top > v").select("hub", "v")
        middles = hubs.join(least.hint("merge"), "hub").where("fp <> v").select(F.col("fp").alias("u"), "v")
    return pairs.unionByName(middles).distinct()


def near_duplicates(docs: DataFrame, radius: int = 2, shingle: int = 3, seed: int = 42, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, fingerprint string, component_id, n_copies): every document with the smallest doc_id it is linked to."""
    prints = materialise(fingerprints(docs, shingle, seed, id_col, text_col), "prints")
    distinct = materialise(prints.groupBy("fp").agg(F.min("doc_id").alias("first"), F.count("*").alias("n_copies")), "distinct")
    found = components(links(distinct, radius))
    named = distinct.join(found.withColumnRenamed("node", "fp").hint("merge"), "fp", "left").withColumn("component", F.coalesce("component", "fp"))
    first = named.groupBy("component").agg(F.min("first").alias("component_id"))
    classes = materialise(named.join(first.hint("merge"), "component").select("fp", "component_id", "n_copies"), "classes")
    heavy = F.broadcast(classes.where(F.col("n_copies") > heavy_from(prints.count())))
    usual = prints.join(heavy.select("fp"), "fp", "left_anti").join(classes.hint("merge"), "fp")
    every = usual.unionByName(prints.join(heavy, "fp"))
    return every.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id", "n_copies")
