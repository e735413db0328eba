"""The retrieval methods: exact by postings (plain, and with one scoring per distinct set), estimated with exact
re-scoring of the best few, the scan of all pictures, and ranking by total similarity."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.io import small, stored
from .matching import all_matchings, assign, closeness
from .postings import candidates, lookup
from .scoring import PreparedQuery, satisfied_sets, score_sets

TIES = ("pic_id", "pessimistic", "optimistic")


def top(scored: DataFrame, top_u: int, ties: str = "pic_id", score: str = "score") -> DataFrame:
    """(query_id, rank, pic_id, score) of each query's best.

    Ties go to the lower pic_id, or all tied pictures share the last (pessimistic) or first (optimistic) of their
    places and come out together.
    """
    if ties not in TIES:
        raise ValueError(ties)
    if ties == "pessimistic":
        # the best top_u + 1 tell all: whoever ties with the last of those shares a place beyond top_u
        by = Window.partitionBy("query_id").orderBy(F.desc(score), "pic_id")
        first = scored.withColumn("r", F.row_number().over(by)).where(F.col("r") <= top_u + 1)
        tied = Window.partitionBy("query_id", score)
        ranked = first.withColumn("rank", F.max("r").over(tied))
    else:
        order = [F.desc(score), "pic_id"] if ties == "pic_id" else [F.desc(score)]
        by = Window.partitionBy("query_id").orderBy(*order)
        ranked = scored.withColumn("rank", (F.row_number() if ties == "pic_id" else F.rank()).over(by))
    return ranked.where(F.col("rank") <= top_u).select("query_id", "rank", "pic_id", score)


def score_exact(found: DataFrame, prepared: PreparedQuery, memo: bool = True) -> DataFrame:
    """(query_id, pic_id, score) of every picture with a looked-up relationship.

    memo: each distinct satisfied set is scored once and joined back; else every picture is scored by itself.
    """
    sets = satisfied_sets(found, prepared.words)
    if not memo:
        return score_sets(sets, prepared).select("query_id", "pic_id", "score")
    key = ["query_id", *[f"s{i}" for i in range(prepared.words)]]
    return sets.join(score_sets(sets.select(*key).distinct(), prepared), key).select("query_id", "pic_id", "score")


def exhaustive_similarity(prepared: PreparedQuery, close: DataFrame, postings: DataFrame, max_objects: int = 7) -> DataFrame:
    """(query_id, pic_id, n_matchings, score): the best sum of object and spatial score over all matchings, with the
    empty one counted. The sound measure that the restricted one stands in for; factorial in the query's objects."""
    key = ["query_id", "pic_id", "matching"]
    every = stored(all_matchings(close, max_objects), "matchings")
    by_object = every.groupBy(*key).agg(F.sum(F.col("closeness").cast("decimal(20,9)")).cast("double").alias("objects"))
    found = lookup(prepared.entailed, every, postings, ["matching"])
    spatial = score_sets(satisfied_sets(found, prepared.words, ["matching"]), prepared).select(*key, "score")
    both = by_object.join(spatial, key, "left").select(*key, (F.col("objects") + F.coalesce("score", F.lit(0.0))).alias("score"))
    return both.groupBy("query_id", "pic_id").agg((F.count("*") + 1).alias("n_matchings"), F.round(F.max("score"), 6).alias("score"))


def rank_exact(prepared: PreparedQuery, assignment: DataFrame, postings: DataFrame, top_u: int, memo: bool = True, ties: str = "pic_id") -> DataFrame:
    return top(score_exact(lookup(prepared.entailed, assignment, postings), prepared, memo), top_u, ties)


def rank_candidates(prepared: PreparedQuery, q_objects: DataFrame, objects: DataFrame, postings: DataFrame, idf: DataFrame, scales: dict[str, float], top_u: int, ties: str = "pic_id") -> DataFrame:
    """rank_exact where no assignment is at hand: only pictures on one of the query's lists are matched."""
    own = stored(candidates(prepared.entailed, postings), "candidates")
    few = objects.join(own.select("pic_id").distinct(), "pic_id", "left_semi")
    close = closeness(q_objects, few, idf, scales).join(own, ["query_id", "pic_id"], "left_semi")
    return rank_exact(prepared, stored(assign(close), "assignment"), postings, top_u, ties=ties)


def rank_scan(prepared: PreparedQuery, assignment: DataFrame, objects: DataFrame, rels: DataFrame, top_u: int, ties: str = "pic_id") -> DataFrame:
    """The same answer without an index: every picture's relationships are joined with the query's by matched objects;
    pictures that satisfy none score zero and rank too."""
    side = lambda end, q: assignment.select("query_id", F.col("pic_id").alias("owner_id"), F.col("obj_id").alias(end), F.col("q_obj").alias(q))
    both = F.col("kind").isin("overlaps", "outside")
    named = rels.join(side("a", "qa"), ["owner_id", "a"]).join(side("b", "qb"), ["query_id", "owner_id", "b"])
    placed = named.select("query_id", F.col("owner_id").alias("pic_id"), F.when(both, F.least("qa", "qb")).otherwise(F.col("qa")).alias("a"), "kind", F.when(both, F.greatest("qa", "qb")).otherwise(F.col("qb")).alias("b"))
    found = placed.join(small(prepared.entailed.select("query_id", "a", "kind", "b", "rel_ord"), prepared.n_rows), ["query_id", "a", "kind", "b"])
    scored = score_exact(found, prepared, memo=False)
    every = objects.select("pic_id").distinct().join(small(prepared.deductions.select("query_id"), prepared.n_queries))
    return top(every.join(scored, ["query_id", "pic_id"], "left").select("query_id", "pic_id", F.coalesce("score", F.lit(0.0)).alias("score")), top_u, ties)


# ---------------------------------------------------------------- estimation


def counters(found: DataFrame, pic_stats: DataFrame) -> DataFrame:
    """Per picture: satisfied relationships essential in the picture (n_pic), in the query only (n_qry), in neither
    (n_rest), with the weights' sums, and the picture's m_all and m_ess. One aggregation over the looked-up rows."""
    sure, rest = F.col("p_essential") | F.col("q_essential"), ~F.col("p_essential") & ~F.col("q_essential")
    counted = found.groupBy("query_id", "pic_id").agg(
        F.count_if("p_essential").alias("n_pic"), F.count_if(F.col("q_essential") & ~F.col("p_essential")).alias("n_qry"), F.count_if(rest).alias("n_rest"),
        F.sum(F.when(sure, F.col("weight")).otherwise(0.0)).alias("w_sure"), F.sum(F.when(rest, F.col("weight")).otherwise(0.0)).alias("w_rest"),
    )
    return counted.join(pic_stats, "pic_id")


def closed_form(alpha: float | Column) -> Column:
    """The estimated size of the essential satisfied set: the limit of the step-by-step rule as a linear recurrence."""
    alpha = F.lit(alpha) if not isinstance(alpha, Column) else alpha
    start = (F.col("n_pic") + F.col("n_qry")).cast("double")
    room = 1 - F.col("n_pic") / F.col("m_ess")
    fixed = room * F.col("m_all") / alpha
    grown = fixed + (start - fixed) * F.pow(1 - alpha / F.col("m_all"), F.col("n_rest"))
    flat = start + F.greatest(room, F.lit(0.0)) * F.col("n_rest")  # alpha = 0
    return F.when((F.col("n_pic") == F.col("m_ess")) | (F.col("n_rest") == 0), start).when(alpha == 0, flat).when(start >= fixed, start).otherwise(grown)


def step_by_step(alpha: float) -> Column:
    """The same estimate, one step for each uncertain relationship."""
    start = (F.col("n_pic") + F.col("n_qry")).cast("double")
    grown = lambda s, _: s + F.greatest(F.lit(0.0), 1 - F.col("n_pic") / F.col("m_ess") - F.lit(alpha) * s / F.col("m_all"))
    loop = F.aggregate(F.sequence(F.lit(1), F.greatest(F.col("n_rest").cast("int"), F.lit(1))), start, grown)
    return F.when((F.col("n_pic") == F.col("m_ess")) | (F.col("n_rest") == 0), start).otherwise(loop)


def estimate(counted: DataFrame, alpha: float = 0.1, loop: bool = False) -> DataFrame:
    """counted with est_size, and estimate: sure weights plus the uncertain ones' at their mean probability."""
    sized = counted.withColumn("est_size", F.round(step_by_step(alpha) if loop else closed_form(alpha), 6))
    share = F.when(F.col("n_rest") > 0, (F.col("est_size") - F.col("n_pic") - F.col("n_qry")) / F.col("n_rest")).otherwise(0.0)
    return sized.withColumn("estimate", F.round(F.col("w_sure") + share * F.col("w_rest"), 6))


def rank_estimated(prepared: PreparedQuery, assignment: DataFrame, postings: DataFrame, pic_stats: DataFrame, top_u: int, over_fetch: float = 3.0, alpha: float = 0.1, ties: str = "pic_id") -> DataFrame:
    """Estimate all, re-score the best over_fetch * top_u of each query exactly, return the best top_u of those."""
    found = stored(lookup(prepared.entailed, assignment, postings), "found")
    few = top(estimate(counters(found, pic_stats), alpha).select("query_id", "pic_id", "estimate"), int(over_fetch * top_u), score="estimate").select("query_id", "pic_id")
    again = found.join(small(few, int(over_fetch * top_u) * prepared.n_queries), ["query_id", "pic_id"], "left_semi")
    return top(score_exact(again, prepared), top_u, ties)


def total_similarity(objects: DataFrame, nonspatial: DataFrame, spatial: DataFrame) -> DataFrame:
    """Sum of the object, non-spatial and spatial scores; a picture without one of them has zero there."""
    key = ["query_id", "pic_id"]
    joined = objects.join(nonspatial, key, "full").join(spatial.withColumnRenamed("score", "spatial_score"), key, "full")
    parts = [F.coalesce(c, F.lit(0.0)) for c in ("object_score", "nonspatial_score", "spatial_score")]
    return joined.select(*key, parts[0].alias("object_score"), parts[1].alias("nonspatial_score"), parts[2].alias("spatial_score"), F.round(parts[0] + parts[1] + parts[2], 6).alias("score"))
