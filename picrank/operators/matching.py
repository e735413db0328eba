"""Which picture object stands for which query object.

Closeness of two objects of one type: the summed inverse document frequencies of equal categorical attributes, plus,
for every numeric attribute, one less the difference over the attribute's scale, not under zero. Every query object
takes its closest picture object.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.io import small

EXACT = "decimal(20,9)"


def attr_idf(objects: DataFrame) -> DataFrame:
    """(attr, value, df, idf): idf = ln(pictures / pictures that have the value)."""
    pairs = objects.select("pic_id", F.explode("cat_attrs").alias("attr", "value")).where("value is not null").distinct()
    n = objects.agg(F.countDistinct("pic_id").alias("n"))
    counted = pairs.groupBy("attr", "value").agg(F.count("*").alias("df"))
    return counted.join(F.broadcast(n)).select("attr", "value", "df", F.log(F.col("n") / F.col("df")).alias("idf"))


def closeness(q_objects: DataFrame, objects: DataFrame, idf: DataFrame, scales: dict[str, float]) -> DataFrame:
    """(query_id, q_obj, pic_id, obj_id, closeness) of all pairs of one type.

    idf has a row per attribute value; query objects bring the few rows they need along as a map, so objects are
    joined once, with the broadcast query.
    """
    needed = q_objects.select("query_id", "q_obj", F.explode_outer("cat_attrs").alias("attr", "value")).join(idf, ["attr", "value"], "left")
    weights = needed.where("attr is not null").groupBy("query_id", "q_obj").agg(F.map_from_entries(F.collect_list(F.struct("attr", F.coalesce("idf", F.lit(0.0))))).alias("idf"))
    q = q_objects.join(weights, ["query_id", "q_obj"], "left").select("query_id", "q_obj", "obj_type", F.col("cat_attrs").alias("q_cat"), F.col("num_attrs").alias("q_num"), "idf")
    pairs = objects.select("pic_id", "obj_id", "obj_type", "cat_attrs", "num_attrs").join(small(q), "obj_type")
    # terms are rounded, then summed in decimals: the same in any order
    exact = lambda c: F.coalesce(c, F.lit(0.0)).cast(EXACT)
    met = lambda k: F.when(F.element_at("q_cat", k) == F.element_at("cat_attrs", k), F.element_at("idf", k))
    equal = F.aggregate(F.coalesce(F.map_keys("q_cat"), F.array().cast("array<string>")), F.lit(0).cast(EXACT), lambda s, k: (s + exact(met(k))).cast(EXACT))
    near = F.lit(0).cast(EXACT)
    for name, scale in scales.items():
        gap = F.abs(F.element_at("q_num", name) - F.element_at("num_attrs", name))
        near = (near + exact(F.greatest(F.lit(0.0), 1 - gap / scale))).cast(EXACT)
    return pairs.select("query_id", "q_obj", "pic_id", "obj_id", (equal + near).cast("double").alias("closeness"))


def assign(close: DataFrame, conflict: str = "drop") -> DataFrame:
    """(query_id, q_obj, pic_id, obj_id, closeness): each query object's closest object, ties to the lower obj_id.

    Where two query objects want one picture object, `drop` leaves it to the closer one (ties to the lower q_obj) and
    the other stays unmatched; `share` lets both have it (not injective); `greedy` takes the best remaining pair again
    and again, so the loser gets its next choice.
    """
    if conflict == "greedy":
        return _greedy(close)
    best = Window.partitionBy("query_id", "pic_id", "q_obj").orderBy(F.desc("closeness"), "obj_id")
    first = close.withColumn("k", F.row_number().over(best)).where("k = 1").drop("k")
    if conflict == "share":
        return first
    owner = Window.partitionBy("query_id", "pic_id", "obj_id").orderBy(F.desc("closeness"), "q_obj")
    return first.withColumn("k", F.row_number().over(owner)).where("k = 1").drop("k")


def _greedy(close: DataFrame) -> DataFrame:
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            keep = []
            for query, pic, pairs in zip(batch["query_id"], batch["pic_id"], batch["pairs"], strict=True):
                taken_q, taken_o = set(), set()
                for p in sorted(pairs, key=lambda p: (-p["closeness"], p["q_obj"], p["obj_id"])):
                    if p["q_obj"] not in taken_q and p["obj_id"] not in taken_o:
                        taken_q.add(p["q_obj"])
                        taken_o.add(p["obj_id"])
                        keep.append((query, p["q_obj"], pic, p["obj_id"], p["closeness"]))
            yield pd.DataFrame(keep, columns=["query_id", "q_obj", "pic_id", "obj_id", "closeness"])

    pairs = close.groupBy("query_id", "pic_id").agg(F.collect_list(F.struct("q_obj", "obj_id", "closeness")).alias("pairs"))
    return pairs.mapInPandas(run, "query_id int, q_obj int, pic_id long, obj_id int, closeness double")


def all_matchings(close: DataFrame, max_objects: int = 7) -> DataFrame:
    """(query_id, pic_id, matching, q_obj, obj_id, closeness): every injective partial matching of a query's objects
    into each picture, numbered within the picture; the empty one has no rows. Their number is factorial in the
    query's objects, so a query with more than max_objects of them is an error.
    """
    one = F.struct("q_obj", "obj_id", "closeness")
    own = close.groupBy("query_id", "pic_id").agg(F.array_sort(F.collect_list(one)).alias("pairs"), F.countDistinct("q_obj").alias("n"))
    too_many = F.raise_error(F.lit(f"more than {max_objects} query objects: the number of matchings is factorial"))
    own = own.withColumn("pairs", F.when(F.col("n") > max_objects, too_many.cast(own.schema["pairs"].dataType)).otherwise(F.col("pairs")))
    # each pair either stays out or extends the matchings that use neither of its objects
    free = lambda m, p: ~F.exists(m, lambda x: (x["q_obj"] == p["q_obj"]) | (x["obj_id"] == p["obj_id"]))
    grown = lambda done, p: F.concat(done, F.transform(F.filter(done, lambda m: free(m, p)), lambda m: F.array_append(m, p)))
    none = F.array(F.array().cast(own.schema["pairs"].dataType))
    every = own.select("query_id", "pic_id", F.posexplode(F.aggregate("pairs", none, grown)).alias("matching", "pairs"))
    return every.select("query_id", "pic_id", "matching", F.inline("pairs"))


def ambiguous(close: DataFrame) -> DataFrame:
    """(query_id, pic_id, q_obj, n_best): query objects with more than one closest object."""
    top = Window.partitionBy("query_id", "pic_id", "q_obj").orderBy(F.desc("closeness"))
    tied = close.withColumn("r", F.rank().over(top)).where("r = 1")
    return tied.groupBy("query_id", "pic_id", "q_obj").agg(F.count("*").alias("n_best")).where("n_best > 1")


def object_score(assignment: DataFrame) -> DataFrame:
    return assignment.groupBy("query_id", "pic_id").agg(F.round(F.sum(F.col("closeness").cast("decimal(20,9)")), 6).cast("double").alias("object_score"))  # exact, in any order


def verb_idf(nonspatial: DataFrame, objects: DataFrame) -> DataFrame:
    """(verb, idf): idf = ln(pictures / pictures that have the verb)."""
    n = objects.agg(F.countDistinct("pic_id").alias("n"))
    counted = nonspatial.groupBy("verb").agg(F.countDistinct("pic_id").alias("df"))
    return counted.join(F.broadcast(n)).select("verb", F.log(F.col("n") / F.col("df")).alias("idf"))


def nonspatial_score(q_nonspatial: DataFrame, assignment: DataFrame, nonspatial: DataFrame, idf: DataFrame) -> DataFrame:
    """Summed idf of the query's non-spatial relationships (query_id, a, verb, b) that hold, in either order."""
    q = q_nonspatial.join(idf, "verb", "left")
    side = lambda q_obj, oid: assignment.select("query_id", "pic_id", F.col("q_obj").alias(q_obj), F.col("obj_id").alias(oid))
    asked = side("a", "oa").join(small(q), ["query_id", "a"]).join(side("b", "ob"), ["query_id", "pic_id", "b"])
    held = nonspatial.select("pic_id", F.col("a").alias("oa"), "verb", F.col("b").alias("ob"))
    both = held.unionByName(held.select("pic_id", F.col("ob").alias("oa"), "verb", F.col("oa").alias("ob")))
    met = asked.join(both, ["pic_id", "oa", "verb", "ob"], "left_semi")
    return met.groupBy("query_id", "pic_id").agg(F.round(F.sum(F.coalesce("idf", F.lit(0.0))), 6).alias("nonspatial_score"))
