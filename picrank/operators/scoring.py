"""Spatial similarity: query preparation, satisfied sets and the four ways to score them.

A satisfied set is held as a few longs, one bit per relationship of the query's entailed set, so that collecting it is
an ordinary hash aggregation and comparing sets is integer work.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import kernel
from ..sources.io import small

#: Relationships to a word; one bit below the sign stays free.
WORD = 62
#: Stated relationships of all queries that are prepared together, at most.
MOST_STATED = 1_000_000
SCORINGS = ("all_satisfied", "explicit_only", "essential_equal", "essential_tiered")


@dataclass
class PreparedQuery:
    """entailed: (query_id, rel_ord, a, kind, b, type_a, type_b, stated, is_essential, tier, weight, words ...).
    deductions: (query_id, size, by_concl, weights) - one row per query. words: longs of a satisfied set. n_rows and
    n_queries: rows of the two."""

    entailed: DataFrame
    deductions: DataFrame
    words: int
    n_rows: int = 0
    n_queries: int = 0


def prepare_query(q_objects: DataFrame, q_rels: DataFrame, scoring: str = "essential_equal", base: dict | float = 1.0, kinds: Sequence[str] = kernel.KINDS) -> PreparedQuery:
    """Close, reduce and weigh each query. Queries are written by users or taken from single pictures: tens of objects,
    so this runs on the driver; q_rels is (query_id, a, kind, b), and more than MOST_STATED rows of it are an error.

    kinds: what is kept of the entailed set; a kind may be left out only if no kept kind is derived from it.
    all_satisfied, explicit_only and essential_equal weigh every relationship alike; essential_tiered by tiers.
    """
    if scoring not in SCORINGS:
        raise ValueError(scoring)
    spark = q_rels.sparkSession
    types = {(r["query_id"], r["q_obj"]): r["obj_type"] for r in q_objects.select("query_id", "q_obj", "obj_type").collect()}
    by_query: dict[int, set] = {}
    stated_rows = q_rels.select("query_id", "a", "kind", "b").limit(MOST_STATED + 1).collect()
    if len(stated_rows) > MOST_STATED:
        raise ValueError(f"more than {MOST_STATED} stated relationships: prepare queries in parts")
    for r in stated_rows:
        by_query.setdefault(r["query_id"], set()).add((r["a"], r["kind"], r["b"]))
    rows, steps, longest = [], [], 1
    for query, stated in sorted(by_query.items()):
        stated = kernel.canonical(stated)
        known = frozenset(r for r in kernel.entailed_by_graph(stated) if r[1] in kinds)
        order = {r: i for i, r in enumerate(sorted(known))}
        level = kernel.tiers(known)
        weight = kernel.tier_weights(level, base) if scoring == "essential_tiered" else dict.fromkeys(known, 1.0)
        concl: list[list[list[int]]] = [[] for _ in order]
        words = -(-len(order) // WORD) or 1
        longest = max(longest, words)
        if scoring.startswith("essential"):
            for c, premises in kernel.steps(known):
                if c not in order:
                    continue
                mask = sum(1 << order[p] for p in premises)
                concl[order[c]].append([mask >> (WORD * i) & ((1 << WORD) - 1) for i in range(words)])
        rows += [(query, i, *r, types.get((query, r[0])), types.get((query, r[2])), r in stated, level[r] == 0, level[r], float(weight[r]) * (scoring != "explicit_only" or r in stated)) for r, i in order.items()]
        steps.append((query, len(order), concl, [x[-1] for x in sorted(rows[-len(order) :], key=lambda x: x[1])] if order else []))
    for _, _, concl, _ in steps:
        for own in concl:
            for mask in own:
                mask += [0] * (longest - len(mask))
    entailed = spark.createDataFrame(rows, "query_id int, rel_ord int, a int, kind string, b int, type_a string, type_b string, stated boolean, is_essential boolean, tier int, weight double")
    deductions = spark.createDataFrame(steps, "query_id int, size int, by_concl array<array<array<bigint>>>, weights array<double>")
    return PreparedQuery(entailed, deductions, longest, len(rows), len(steps))


def satisfied_sets(found: DataFrame, words: int, by: Sequence[str] = ()) -> DataFrame:
    """(query_id, pic_id, s0, s1, ...): lookup rows gathered to one set per picture; partial sums on the map side."""
    bit = F.expr(f"shiftleft(1L, rel_ord % {WORD})")
    return found.groupBy("query_id", "pic_id", *by).agg(*[F.coalesce(F.bit_or(F.when(F.floor(F.col("rel_ord") / WORD) == i, bit)), F.lit(0).cast("bigint")).alias(f"s{i}") for i in range(words)])


def set_score(words: int) -> Column:
    """The weight of a set's essential members, given the query's row of deductions beside it."""
    has = lambda r: _any_word(words, lambda i: F.floor(r / WORD) == i, lambda i: F.col(f"s{i}"), r)
    within = lambda mask: _and([F.get(mask, i).bitwiseAND(F.bitwise_not(F.col(f"s{i}"))) == 0 for i in range(words)])
    each = F.sequence(F.lit(0), F.greatest(F.col("size") - 1, F.lit(0)))
    own = lambda r: F.when((r < F.col("size")) & has(r) & ~F.exists(F.get("by_concl", r), within), F.get("weights", r)).otherwise(0.0)
    return F.aggregate(each, F.lit(0.0), lambda total, r: total + own(r))


def _any_word(words, where, word, r):
    out = F.lit(False)
    for i in range(words):
        out = out | (where(i) & (F.getbit(word(i), (r % WORD).cast("int")) == 1))
    return out


def _and(conditions):
    out = conditions[0]
    for c in conditions[1:]:
        out = out & c
    return out


def score_sets(sets: DataFrame, prepared: PreparedQuery) -> DataFrame:
    """`sets` with a score: essential members' weights (all members' where the scoring reduces nothing)."""
    keep = sets.columns
    return sets.join(small(prepared.deductions, prepared.n_queries), "query_id").withColumn("score", F.round(set_score(prepared.words), 9)).select(*keep, "score")


def exact_key(sets: DataFrame, prepared: PreparedQuery) -> DataFrame:
    """`sets` with counts array<int>: essential members by tier, for comparison without weights that underflow.

    With equal weights in tier 0, tiered scores compare as these arrays do, tier by tier.
    """
    level = prepared.entailed.groupBy("query_id").agg(F.sort_array(F.collect_list(F.struct("rel_ord", "tier"))).alias("t")).select("query_id", F.transform("t", lambda x: x["tier"]).alias("tier_of"))
    out = sets.join(small(prepared.deductions.join(level, "query_id"), prepared.n_queries), "query_id")
    top = F.array_max("tier_of")
    kept = F.filter(F.sequence(F.lit(0), F.col("size") - 1), lambda r: _any_word(prepared.words, lambda i: F.floor(r / WORD) == i, lambda i: F.col(f"s{i}"), r) & ~F.exists(F.get("by_concl", r), lambda m: _and([F.get(m, i).bitwiseAND(F.bitwise_not(F.col(f"s{i}"))) == 0 for i in range(prepared.words)])))
    counts = F.transform(F.sequence(F.lit(0), top), lambda t: F.size(F.filter(F.transform(kept, lambda r: F.get("tier_of", r)), lambda x: x == t)))
    return out.withColumn("counts", counts).select(*sets.columns, "counts")
