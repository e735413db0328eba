"""Exact top-k search by inner product: columnar branch and bound.

Vectors are stored in blocks of rows, each block dimension by dimension in the narrowest integers that hold it.
Candidate blocks stay where they are: queries come to them in passes of at most `pass_bytes` of query blocks, which are
broadcast, and a task takes its candidate blocks one after the other and keeps each query's k best so far. It
accumulates scores a few dimensions at a time. After each step the part of a score that is still to come is bounded by
the product of the remaining lengths of both vectors; candidates that cannot reach the query's k-th best score are
dropped, and the survivors are compacted before the next step. The k best of every task are merged by one ranking per
query. No block, pass or broadcast grows with the data; the number of passes does, as the queries do.

Edge cases: rows without an id and vectors that are null or hold null or non-finite components take no part;
ties go to the smaller id; repeated rows are candidates each, and of
queries that share an id the vector that sorts first asks; an empty table gives an empty result; fewer than k
candidates give all; extra columns are ignored. A shorter vector counts as padded with
zeros.
"""

from __future__ import annotations

from collections import namedtuple
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import importable, materialise

Block = namedtuple("Block", ["ids", "columns", "kind", "width"])

#: Rows of a candidate block and of a query block; dimensions of a step.
CANDIDATES, QUERIES, STEP = 8192, 1024, 16
#: Bytes of query blocks that a pass broadcasts.
PASS_BYTES = 32 << 20


def quantised(vectors: DataFrame, scale: int = 256, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(vec_id, v array<long>): floor(scale * x) of every component; unusable vectors are left out."""
    x = F.col(vector_col)
    usable = F.col(id_col).isNotNull() & x.isNotNull() & ~F.exists(x, lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf")))
    return vectors.where(usable).select(F.col(id_col).cast("long").alias("vec_id"), F.transform(x, lambda c: F.floor(c.cast("double") * scale)).alias("v"))


def blocks(rows: DataFrame, size: int) -> DataFrame:
    """(ids array<long>, columns binary, kind string, width int): rows in blocks, values dimension by dimension."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[pd.DataFrame] = []

        def emit(part: pd.DataFrame) -> pd.DataFrame:
            width = int(part["v"].map(len).max())
            matrix = np.zeros((width, len(part)), np.int64)
            for i, v in enumerate(part["v"]):
                matrix[: len(v), i] = v
            kind = next(t for t in ("int16", "int32", "int64") if t == "int64" or np.abs(matrix).max(initial=0) <= np.iinfo(t).max)
            return pd.DataFrame({"ids": [part["vec_id"].to_numpy()], "columns": [matrix.astype(kind).tobytes()], "kind": [kind], "width": [width]})

        for batch in batches:
            held.append(batch)
            while sum(map(len, held)) >= size:
                rows = pd.concat(held)
                yield emit(rows[:size])
                held = [rows[size:]]
        rest = pd.concat(held) if held else pd.DataFrame()
        if len(rest):
            yield emit(rest)

    return rows.mapInPandas(run, "ids array<long>, columns binary, kind string, width int")


def unpack(r) -> tuple[np.ndarray, np.ndarray]:
    """(ids, columns) of a block's row."""
    return np.asarray(r.ids, np.int64), np.frombuffer(r.columns, r.kind).reshape(r.width, -1).astype(np.int64)


def best_of_block(q_ids, q, c_ids, c, k: int, step: int, best: list[list[tuple]]) -> None:
    """Bring each query's k best (-score, id) up to date with a block of candidates; q and c are columns."""
    width = max(len(q), len(c))
    q, c = (np.vstack([m, np.zeros((width - len(m), m.shape[1]), np.int64)]) for m in (q, c))
    order = np.argsort(c_ids, kind="stable")
    c_ids, c = c_ids[order], c[:, order]
    largest = max(int(np.abs(q).max(initial=0)), 1) * max(int(np.abs(c).max(initial=0)), 1) * max(width, 1)
    exact = np.float64 if largest < 1 << 52 else np.int64 if largest < 1 << 62 else object
    q, c = q.astype(exact), c.astype(exact)
    cuts = list(range(0, width, step))
    tail = lambda m: [np.sqrt((m[s:].astype(np.float64) ** 2).sum(axis=0)) for s in [*cuts[1:], width]]
    q_tail, c_tail = tail(q), tail(c)
    at_least = lambda own: -np.inf if len(own) < k else float(-own[-1][0]) if exact is np.float64 else np.nextafter(float(-own[-1][0]), -np.inf)
    for lot in np.array_split(np.arange(q.shape[1]), max(1, q.shape[1] // 64)):
        kept = [best[i] for i in lot.tolist()]
        floor = np.array([at_least(own) for own in kept])
        for first in range(0, c.shape[1], 2048):
            alive = np.arange(first, min(first + 2048, c.shape[1]))
            score = np.zeros((len(lot), len(alive)), exact)
            for s, at in enumerate(cuts):
                score = score + q[at : at + step, lot].T @ c[at : at + step, alive]
                bound = score.astype(np.float64) + np.outer(q_tail[s][lot], c_tail[s][alive]) * (1 + 1e-9) + 1e-6
                some = (bound >= floor[:, None]).any(axis=0)
                if not some.all():
                    alive, score = alive[some], score[:, some]
                if not len(alive):
                    break
            for i in range(len(lot)) if len(alive) else ():
                hit = np.flatnonzero((score[i] >= floor[i]) & (c_ids[alive] != q_ids[lot[i]]))
                if len(hit):
                    top = hit[np.lexsort((c_ids[alive[hit]], -score[i][hit]))[:k]] if exact is not object else np.array(sorted(hit, key=lambda x: (-score[i][x], c_ids[alive[x]]))[:k])  # noqa: B023
                    kept[i] = sorted([*kept[i], *zip((-score[i][top]).tolist(), c_ids[alive[top]].tolist(), strict=True)])[:k]
                    if len(kept[i]) == k:
                        floor[i] = at_least(kept[i])
        for i, own in zip(lot.tolist(), kept, strict=True):
            best[i] = own


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 5, candidates: int = CANDIDATES, query_rows: int = QUERIES, step: int = STEP, pass_bytes: int = PASS_BYTES) -> DataFrame:
    """(query_id, rank int, vec_id, score long): both inputs hold (vec_id, v array<long>); a query never meets its own id."""
    spark = vectors.sparkSession
    importable(spark)
    stored = materialise(blocks(vectors, candidates), "candidates")
    asked = materialise(blocks(queries.groupBy("vec_id").agg(F.min("v").alias("v")), query_rows), "queries")

    def one_pass(lot: list) -> DataFrame:
        shared = spark.sparkContext.broadcast([(r.ids, bytes(r.columns), r.kind, r.width) for r in lot])

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            asked = [unpack(Block(*x)) for x in shared.value]
            best: list[list[list[tuple]]] = [[[] for _ in ids] for ids, _ in asked]
            for batch in batches:
                for r in batch.itertuples():
                    ids, columns = unpack(r)
                    for (q_ids, q), own in zip(asked, best, strict=True):
                        best_of_block(q_ids, q, ids, columns, k, step, own)
            for (q_ids, _), own in zip(asked, best, strict=True):
                rows = [(q, vec, int(-s)) for q, found in zip(q_ids.tolist(), own, strict=True) for s, vec in found]
                yield pd.DataFrame(rows, columns=["query_id", "vec_id", "score"], dtype="int64")

        found = stored.mapInPandas(run, "query_id long, vec_id long, score long")
        ranked = found.selectExpr("*", "row_number() over (partition by query_id order by score desc, vec_id) as rank")
        return ranked.where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")

    done, lot, size = [], [], 0
    for r in asked.toLocalIterator():  # a block at a time
        if lot and size + len(r.columns) > pass_bytes:
            done.append(materialise(one_pass(lot), "pass"))
            lot, size = [], 0
        lot.append(r)
        size += len(r.columns)
    done.append(one_pass(lot))
    out = done[0]
    for df in done[1:]:
        out = out.unionByName(df)
    return out
