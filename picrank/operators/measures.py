"""What the experiments measure: capture depth, over-fetch, recall, work, monotonicity, compression."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.io import small, stored


KEY = ["query_id", "pic_id"]


def best(df: DataFrame, score: str, n: int, name: str) -> DataFrame:
    """(query_id, pic_id, score, name) of each query's n best, ties to the lower pic_id; a task keeps n rows a query."""
    by = Window.partitionBy("query_id").orderBy(F.desc(score), "pic_id")
    return df.select(*KEY, score, F.row_number().over(by).alias(name)).where(F.col(name) <= n)


def capture_depth(exact: DataFrame, estimated: DataFrame, us: Sequence[int] = (10, 20, 30, 40, 50), ties: str = "pic_id") -> DataFrame:
    """(query_id, u, depth, ratio): the shortest prefix of the estimated ranking that holds the u truly best pictures.

    exact: (query_id, pic_id, score); estimated: (query_id, pic_id, estimate). Ties: by pic_id; `optimistic` lets any
    u pictures with the top u exact scores count; `pessimistic` asks for all pictures tied with the u-th.

    No picture is given a place: the lowest estimate among the wanted few is found, and an aggregation counts the
    pictures that come no later.
    """
    grid = F.broadcast(exact.sparkSession.createDataFrame([(u,) for u in us], "u int"))
    est = estimated.select(*KEY, "estimate")
    top = best(exact, "score", max(us), "r").join(grid, F.col("r") <= F.col("u"))
    if ties == "pic_id":
        full = top.groupBy("query_id", "u").agg(F.count("*").alias("n")).where("n = u").select("query_id", "u")
        wanted = top.join(full, ["query_id", "u"], "left_semi").select(*KEY, "u").join(est, KEY)
    else:
        cut = top.groupBy("query_id", "u").agg(F.min("score").alias("least"), F.sort_array(F.collect_list("score")).alias("scores"))
        cut = cut.select("query_id", "u", "least", (F.col("u") - F.size(F.filter("scores", lambda s: s > F.col("least")))).alias("need"))  # u scores at most
        scored = exact.select(*KEY, "score").join(small(cut), "query_id").where("score >= least").join(est, KEY)
        above = scored.where("score > least")
        tied = scored.where("score = least")
        if ties == "optimistic":
            by = Window.partitionBy("query_id", "u").orderBy(F.desc("estimate"), "pic_id")
            tied = tied.withColumn("k", F.row_number().over(by)).where(F.col("k") <= max(us)).where("k <= need").drop("k")
        wanted = above.unionByName(tied)
    last = wanted.groupBy("query_id", "u").agg(F.min(F.struct("estimate", (-F.col("pic_id")).alias("later"))).alias("last"))
    last = last.select("query_id", "u", F.col("last.estimate").alias("e"), (-F.col("last.later")).alias("p"))
    counted = est.join(small(last), "query_id").where("estimate > e or estimate = e and pic_id <= p").groupBy("query_id", "u").agg(F.count("*").cast("int").alias("depth"))
    return counted.select("query_id", "u", "depth", F.round(F.col("depth") / F.col("u"), 6).alias("ratio"))


def depth_table(depths: DataFrame, queries: Sequence[int]) -> DataFrame:
    """A row per u, a column q1, q2, ... per query."""
    wide = depths.groupBy("u").pivot("query_id", list(queries)).agg(F.first("depth"))
    return wide.select("u", *[F.col(str(q)).alias(f"q{q}") for q in queries])


def recall_at(exact: DataFrame, estimated: DataFrame, us: Sequence[int], cs: Sequence[float]) -> DataFrame:
    """(query_id, u, c, recall): the share of the true top u inside the estimated top c * u; one pass for all."""
    grid = exact.sparkSession.createDataFrame([(u, float(c)) for u in us for c in cs], "u int, c double")
    place = best(estimated, "estimate", int(max(us) * max(cs)), "place").select(*KEY, "place")
    held = best(exact, "score", max(us), "r").select(*KEY, "r").join(place, KEY, "left")
    met = held.join(F.broadcast(grid), F.col("r") <= F.col("u"))
    return met.groupBy("query_id", "u", "c").agg(F.round(F.count_if(F.col("place") <= F.floor(F.col("c") * F.col("u"))) / F.count("*"), 6).alias("recall"))


def over_fetch_needed(depths: dict[str, DataFrame]) -> DataFrame:
    """(ties, u, deepest, c, within_3u, n_queries): over all queries, by the way ties count (name: depths), the deepest
    prefix, the over-fetch factor that it asks for, and how many queries need no more than three times u."""
    out = None
    for ties, own in depths.items():
        got = own.groupBy("u").agg(F.max("depth").alias("deepest"), F.round(F.max("depth") / F.first("u"), 6).alias("c"), F.count_if(F.col("depth") <= 3 * F.col("u")).alias("within_3u"), F.count("*").alias("n_queries"))
        got = got.select(F.lit(ties).alias("ties"), "u", "deepest", "c", "within_3u", "n_queries")
        out = got if out is None else out.unionByName(got)
    return out


def query_profile(entailed: DataFrame, q_objects: DataFrame) -> DataFrame:
    """(query_id, n_objects, n_essential, n_inessential)."""
    n = q_objects.groupBy("query_id").agg(F.count("*").alias("n_objects"))
    return n.join(entailed.groupBy("query_id").agg(F.count_if("is_essential").alias("n_essential"), F.count_if(~F.col("is_essential")).alias("n_inessential")), "query_id")


def estimate_error(exact: DataFrame, estimated: DataFrame) -> DataFrame:
    """(query_id, mean_error, largest, n): estimate less exact score."""
    gap = exact.join(estimated, ["query_id", "pic_id"]).withColumn("e", F.col("estimate") - F.col("score"))
    return gap.groupBy("query_id").agg(F.round(F.avg("e"), 6).alias("mean_error"), F.round(F.max(F.abs("e")), 6).alias("largest"), F.count("*").alias("n"))


def work_counters(found: DataFrame, sets: DataFrame, entailed: DataFrame) -> DataFrame:
    """(query_id, n_entailed, n_entries, n_candidates, n_distinct_sat): what the methods' costs are stated in."""
    words = [c for c in sets.columns if c not in ("query_id", "pic_id")]
    k = entailed.groupBy("query_id").agg(F.count("*").alias("n_entailed"))
    entries = found.groupBy("query_id").agg(F.count("*").alias("n_entries"))
    kinds = sets.groupBy("query_id").agg(F.count("*").alias("n_candidates"), F.countDistinct(*words).alias("n_distinct_sat"))
    return k.join(entries, "query_id").join(kinds, "query_id")


def monotonicity_violations(scored_sets: DataFrame) -> DataFrame:
    """(query_id, n_pairs, n_violations) over distinct satisfied sets of a query of which one holds the other. A score
    is a number or, compared exactly, an array of counts by tier."""
    return violations_by(scored_sets, ["score"]).withColumnRenamed("score", "n_violations")


def violations_by(scored_sets: DataFrame, scores: Sequence[str]) -> DataFrame:
    """(query_id, n_pairs, a column for each of `scores`: its violations), all scores over one join of the sets.

    A query has many sets and there are few queries, so one side is dealt over all tasks whatever its query is, and the
    other is sent to each as long as it is small.
    """
    words = [c for c in scored_sets.columns if c.startswith("s") and c[1:].isdigit()]
    one = stored(scored_sets.select("query_id", *words, *scores).distinct(), "scored-sets")
    two = one.select("query_id", *[F.col(w).alias(f"t{w[1:]}") for w in words], *[F.col(c).alias(f"{c}_2") for c in scores])
    pairs = one.repartition(one.sparkSession.sparkContext.defaultParallelism * 4).join(small(two), "query_id")
    for w in words:
        pairs = pairs.where(F.col(w).bitwiseAND(F.bitwise_not(F.col(f"t{w[1:]}"))) == 0)
    most = lambda c: F.col(f"{c}_2") if one.schema[c].dataType.typeName() == "array" else F.col(f"{c}_2") + 1e-9
    return pairs.groupBy("query_id").agg(F.count("*").alias("n_pairs"), *[F.count_if(F.col(c) > most(c)).alias(c) for c in scores])


def compression_ratio(flags: DataFrame) -> DataFrame:
    """(kind, n_entailed, n_essential, ratio) by kind."""
    return flags.groupBy("kind").agg(F.count("*").alias("n_entailed"), F.count_if("is_essential").alias("n_essential")).withColumn("ratio", F.round(F.col("n_essential") / F.col("n_entailed"), 6))


def matching_gap(restricted: DataFrame, exhaustive: DataFrame, top_u: int) -> DataFrame:
    """(query_id, n_pictures, n_matchings, n_same, max_gap, top_shared): how far scores over one maximal matching fall
    short of those over all matchings, and how many of the best top_u pictures are the same."""
    ours, full = restricted.select(*KEY, F.col("score").alias("one")), exhaustive.select(*KEY, "n_matchings", F.col("score").alias("all"))
    both = full.join(ours, KEY, "left").withColumn("one", F.coalesce("one", F.lit(0.0)))
    mark = lambda c: best(both, c, top_u, "r").select(*KEY, F.lit(True).alias(f"top_{c}"))
    marked = both.join(mark("one"), KEY, "left").join(mark("all"), KEY, "left")
    gap = F.col("all") - F.col("one")
    return marked.groupBy("query_id").agg(F.count("*").alias("n_pictures"), F.sum("n_matchings").alias("n_matchings"), F.count_if(gap <= 1e-5).alias("n_same"), F.round(F.max(gap), 4).alias("max_gap"), F.count_if(F.col("top_one") & F.col("top_all")).alias("top_shared"))


def soundness(scored: DataFrame, exact_matches: DataFrame) -> DataFrame:
    """(query_id, n_exact, n_violations): exact matches of each query, and pictures that are none but score as high as
    the lowest of them. A sound measure has no violation."""
    marked = scored.join(exact_matches.select(*KEY).distinct().withColumn("exact", F.lit(True)), KEY, "left")
    floor = marked.where("exact").groupBy("query_id").agg(F.min("score").alias("floor"), F.count("*").alias("n_exact"))
    return marked.join(small(floor), "query_id").groupBy("query_id").agg(F.first("n_exact").alias("n_exact"), F.count_if(F.col("exact").isNull() & (F.col("score") >= F.col("floor"))).alias("n_violations"))


def method_costs(counters: DataFrame, top_u: int, over_fetch: float) -> DataFrame:
    """counters (query_id, n_entailed, n_entries, n_candidates, n_distinct_sat) with the reductions that each method
    computes: plain, one a candidate; memo, one a distinct satisfied set; estimated, one for each picture fetched."""
    fetched = F.least(F.col("n_candidates"), F.lit(int(top_u * over_fetch)))
    return counters.select("*", F.col("n_candidates").alias("plain"), F.col("n_distinct_sat").alias("memo"), fetched.cast("bigint").alias("estimated"))
