"""Experiment workloads: literal examples, query by example, the simulated collection."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.kernel import KINDS
from ..operators import matching, postings, ranking
from ..operators.entail import entailed
from ..operators.relations import extract_relations
from ..operators.scoring import PreparedQuery, prepare_query, satisfied_sets, score_sets
from ..sources import io, pictures
from ..sources.io import small, stored
from . import profiles

#: The kinds of the simulated experiment. `outside` may be left out as no kept kind is derived from it.
RANKED_KINDS = ("above", "inside", "overlaps")
#: Scales of the numeric attributes of baskets.
SCALES = {"quantity": 50.0, "price": 100000.0}

#: Literal relationship sets, by number. Objects are numbered from 1 in the order of their letters.
LITERALS: dict[int, list[tuple[int, str, int]]] = {
    1: [(1, "left_of", 2), (2, "left_of", 3)],  # A, B, C
    2: [(1, "inside", 2), (2, "inside", 3), (3, "above", 4)],
    3: [(1, "above", 2), (2, "overlaps", 3), (3, "above", 4)],
    4: [(1, "above", 2), (1, "above", 3), (3, "inside", 2), (3, "above", 4)],  # A, B, C, D
    5: [(1, "above", 2), (3, "inside", 2), (3, "inside", 4), (4, "above", 5)],  # the gap case
    6: [(1, "above", 2), (2, "above", 1)],  # contradictory
    7: [(1, "overlaps", 2), (1, "outside", 2)],  # contradictory
    8: [(1, "inside", 2), (2, "inside", 1)],  # equal objects
}


def literal_sets(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(n, *r) for n, rels in LITERALS.items() for r in rels], "owner_id long, a int, kind string, b int")


#: The query of the scoring example (A, B, C in a row, D above E) and what its two pictures satisfy.
ROW_QUERY = [(1, "left_of", 2), (2, "left_of", 3), (1, "left_of", 3), (4, "above", 5)]
ROW_PICTURES = {1: [0, 1, 2], 2: [0, 2, 3]}


#: The literal examples count no `outside`, which every directional fact implies.
LITERAL_KINDS = ("left_of", "above", "behind", "inside", "overlaps")

#: The kinds of events that the scoring example's objects stand for where users' days are its pictures.
ROW_EVENTS = {1: "view", 2: "click", 3: "purchase", 4: "signup", 5: "error"}


def one_type_per_object(q_rels: DataFrame) -> DataFrame:
    """Query objects of literal examples: every object has a type of its own."""
    ends = q_rels.select("query_id", F.col("a").alias("q_obj")).unionByName(q_rels.select("query_id", F.col("b").alias("q_obj"))).distinct()
    empty = F.create_map().cast("map<string,string>")
    return ends.select("query_id", "q_obj", F.concat(F.lit("t"), F.col("q_obj")).alias("obj_type"), empty.alias("cat_attrs"), F.create_map().cast("map<string,double>").alias("num_attrs"))


def pictures_of_facts(q_rels: DataFrame, facts: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(assignment, postings) of pictures given by the query's own objects and the facts (query_id, pic_id, a, kind, b)."""
    own = one_type_per_object(q_rels)
    pics = facts.select("query_id", "pic_id").distinct()
    assignment = own.join(pics, "query_id").select("query_id", "q_obj", "pic_id", F.col("q_obj").alias("obj_id"), F.lit(1.0).alias("closeness"))
    kind = lambda end: F.concat(F.lit("t"), F.col(end))
    return assignment, facts.select(kind("a").alias("type_a"), "kind", kind("b").alias("type_b"), "pic_id", F.col("a").alias("oid_a"), F.col("b").alias("oid_b"), F.lit(None).cast("boolean").alias("is_essential"))


def row_example(spark: SparkSession) -> tuple[DataFrame, DataFrame]:
    """(q_rels, facts) of the scoring example."""
    q = spark.createDataFrame([(1, *r) for r in ROW_QUERY], "query_id int, a int, kind string, b int")
    facts = spark.createDataFrame([(1, p, *ROW_QUERY[i]) for p, own in ROW_PICTURES.items() for i in own], "query_id int, pic_id long, a int, kind string, b int")
    return q, facts


def star(spark: SparkSession, n: int, m: int, query_id: int = 1) -> tuple[DataFrame, DataFrame]:
    """(q_rels, facts): n objects left of a hub, m right of it; picture 1 is the query, picture 2 lacks the hub."""
    left, hub, right = range(1, n + 1), n + 1, range(n + 2, n + m + 2)
    rels = [(i, "left_of", hub) for i in left] + [(hub, "left_of", j) for j in right]
    implied = [(i, "left_of", j) for i in left for j in right]
    q = spark.createDataFrame([(query_id, *r) for r in rels], "query_id int, a int, kind string, b int")
    facts = spark.createDataFrame([(query_id, 1, *r) for r in rels + implied] + [(query_id, 2, *r) for r in implied], "query_id int, pic_id long, a int, kind string, b int")
    return q, facts


def typed_objects(spark: SparkSession, types: dict[int, dict[int, str]]) -> DataFrame:
    """q_objects of queries (their numbers: the types of their objects) that state no attributes."""
    rows = [(q, i, kind, {}, {}) for q, own in types.items() for i, kind in own.items()]
    return spark.createDataFrame(rows, "query_id int, q_obj int, obj_type string, cat_attrs map<string,string>, num_attrs map<string,double>")


def matched(q_objects: DataFrame, objects: DataFrame) -> DataFrame:
    """The stored assignment of queries that state no attributes: each object takes the first one of its type."""
    none = objects.sparkSession.createDataFrame([], "attr string, value string, idf double")
    return stored(matching.assign(matching.closeness(q_objects, objects, none, {})), "assignment")


def found_among(prepared: PreparedQuery, assignment: DataFrame, objects: DataFrame) -> DataFrame:
    """The lookup of pictures that have no index: only matched objects' relationships are extracted, and none is flagged."""
    own = objects.join(assignment.select("pic_id", "obj_id").distinct(), ["pic_id", "obj_id"], "left_semi")
    asked = [r["kind"] for r in prepared.entailed.select("kind").distinct().collect()]
    return postings.lookup(prepared.entailed, assignment, postings.build_postings(own, extract_relations(own, asked), with_flag=False))


def score_sets_by(q_objects: DataFrame, q_rels: DataFrame, objects: DataFrame, scorings: Sequence[str]) -> tuple[DataFrame, DataFrame]:
    """(sets, scored): what every picture satisfies, and each distinct set of a query once with a column for each scoring."""
    # objects of other types stand for no query object
    objects = stored(objects.join(small(q_objects.select("obj_type").distinct()), "obj_type", "left_semi"), "objects")
    sets = scored = None
    for scoring in scorings:
        prepared = prepare_query(q_objects, q_rels, scoring, kinds=LITERAL_KINDS)
        if sets is None:  # the sets are the same for all scorings
            sets = stored(satisfied_sets(found_among(prepared, matched(q_objects, objects), objects), prepared.words), "sets")
            scored = sets.drop("pic_id").distinct()
        scored = score_sets(scored, prepared).withColumnRenamed("score", scoring)
    return sets, stored(scored, "scored-sets")


def score_pictures(q_objects: DataFrame, q_rels: DataFrame, objects: DataFrame, scorings: Sequence[str]) -> DataFrame:
    """(query_id, scoring, pic_id, score) of every picture that satisfies something."""
    sets, scored = score_sets_by(q_objects, q_rels, objects, scorings)
    held = sets.join(small(scored), [c for c in sets.columns if c != "pic_id"])
    each = F.array(*[F.struct(F.lit(c).alias("scoring"), F.col(c).alias("score")) for c in scorings])
    return held.select("query_id", "pic_id", F.inline(each)).select("query_id", "scoring", "pic_id", "score")


#: How many objects are on either side of the hub in the star queries.
STARS = ((2, 2), (3, 3), (4, 5))


def star_queries(spark: SparkSession, sizes: Sequence[tuple[int, int]] = STARS) -> tuple[DataFrame, DataFrame]:
    """(q_objects, q_rels) of a star of each size, numbered from 1; all objects have types of their own."""
    q_rels = None
    for number, (n, m) in enumerate(sizes, 1):
        own, _ = star(spark, n, m, number)
        q_rels = own if q_rels is None else q_rels.unionByName(own)
    return one_type_per_object(q_rels), q_rels


def placed(objects: DataFrame) -> DataFrame:
    """Objects with their place from left to right as their type, so that each query object of a star stands for the
    picture's object of that place."""
    place = F.row_number().over(Window.partitionBy("pic_id").orderBy(F.asc_nulls_last("x1"), "obj_id"))
    return objects.withColumn("obj_type", F.concat(F.lit("t"), place))


def score_literals(q_rels: DataFrame, facts: DataFrame, scoring: str) -> DataFrame:
    """(query_id, pic_id, score) of literal pictures."""
    prepared = prepare_query(one_type_per_object(q_rels), q_rels, scoring, kinds=LITERAL_KINDS)
    assignment, entries = pictures_of_facts(q_rels, facts)
    return ranking.score_exact(postings.lookup(prepared.entailed, assignment, entries), prepared)


#: The two people of the example, a tall and a slender one in a row, shaking hands, and three pictures:
#: the same scene, other people in the same row, and the same people the other way round.
PEOPLE = {1: [("man", "tall"), ("woman", "slender")], 2: [("man", "short"), ("woman", "sturdy")], 3: [("woman", "slender"), ("man", "tall")]}


def people_example(spark: SparkSession) -> tuple[DataFrame, ...]:
    """(q_objects, objects, q_rels, rels, asked, facts) of the example: the query is picture 1's scene."""
    people = [(p, i, who, {"build": build}, {}) for p, own in PEOPLE.items() for i, (who, build) in enumerate(own, 1)]
    objects = spark.createDataFrame(people, "pic_id long, obj_id int, obj_type string, cat_attrs map<string,string>, num_attrs map<string,double>")
    q_objects = objects.where("pic_id = 1").select(F.lit(1).alias("query_id"), F.col("obj_id").alias("q_obj"), "obj_type", "cat_attrs", "num_attrs")
    q_rels = spark.createDataFrame([(1, 1, "left_of", 2)], "query_id int, a int, kind string, b int")
    rels = spark.createDataFrame([(p, 1, "left_of", 2) for p in PEOPLE], "owner_id long, a int, kind string, b int")
    asked = spark.createDataFrame([(1, 1, "hand-shake", 2)], "query_id int, a int, verb string, b int")
    facts = spark.createDataFrame([(1, 1, "hand-shake", 2)], "pic_id long, a int, verb string, b int")
    return q_objects, objects, q_rels, rels, asked, facts


def two_lines(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, ...]:
    """(q_objects, objects, q_rels, None, asked, facts) of the people's example on orders: lines are the people, their
    part's brand is the build. The query is the scene of the first order of two lines of two types in a row, one left of
    the other, that have something to do with each other."""
    brand = F.create_map(F.lit("brand"), F.element_at("cat_attrs", "brand")).alias("cat_attrs")
    lines = pictures.baskets(spark, sf_dir).select("pic_id", "obj_id", "obj_type", brand, F.create_map().cast("map<string,double>").alias("num_attrs"), *pictures.BOX)
    objects, facts = stored(lines, "objects"), stored(pictures.nonspatial_relations(spark, sf_dir), "facts")
    rows = objects.groupBy("pic_id").agg(F.count("*").alias("n"), F.min("x2").alias("ends"), F.max("x1").alias("starts"), F.min("obj_type").alias("one"), F.max("obj_type").alias("other")).where("n = 2 and ends < starts and one <> other")
    first = stored(rows.join(facts, "pic_id", "left_semi").agg(F.min("pic_id").alias("pic_id")), "first")
    scene = stored(objects.join(F.broadcast(first), "pic_id"), "scene")
    one = F.lit(1).alias("query_id")
    q_objects = scene.select(one, F.col("obj_id").alias("q_obj"), "obj_type", "cat_attrs", "num_attrs")
    q_rels = extract_relations(scene, LITERAL_KINDS).select(one, "a", "kind", "b")
    return q_objects, objects, q_rels, None, stored(facts.join(F.broadcast(first), "pic_id").select(one, "a", "verb", "b"), "asked"), facts


def score_people(q_objects: DataFrame, objects: DataFrame, q_rels: DataFrame, rels: DataFrame | None, asked: DataFrame, facts: DataFrame) -> DataFrame:
    """(query_id, pic_id, object_score, nonspatial_score, spatial_score, score) of the example's pictures. rels: their
    relationships, where they are not those of the objects' boxes."""
    prepared = prepare_query(q_objects, q_rels, kinds=LITERAL_KINDS)
    assignment = stored(matching.assign(matching.closeness(q_objects, objects, matching.attr_idf(objects), {})), "assignment")
    found = found_among(prepared, assignment, objects) if rels is None else postings.lookup(prepared.entailed, assignment, postings.build_postings(objects, rels))
    spoken = matching.nonspatial_score(asked, assignment, facts, matching.verb_idf(facts, objects))
    return ranking.total_similarity(matching.object_score(assignment), spoken, ranking.score_exact(found, prepared))


@dataclass
class Retrieval:
    """All that the ranking methods need, for one collection and one set of queries."""

    objects: DataFrame
    rels: DataFrame
    q_objects: DataFrame
    q_rels: DataFrame
    prepared: PreparedQuery
    close: DataFrame
    assignment: DataFrame
    postings: DataFrame
    stats: DataFrame

    def found(self) -> DataFrame:
        return postings.lookup(self.prepared.entailed, self.assignment, self.postings)


def picks(objects: DataFrame, n: int = 10, max_objects: int | None = None) -> DataFrame:
    """(pic_id, query_id): the n pictures with most objects (of those with max_objects at most), numbered from 1, ties
    to the lower pic_id."""
    sizes = objects.groupBy("pic_id").agg(F.count("*").alias("n")).where(F.lit(True) if max_objects is None else F.col("n") <= max_objects).orderBy(F.desc("n"), "pic_id").limit(n)  # n rows
    return sizes.select("pic_id", F.row_number().over(Window.orderBy(F.desc("n"), "pic_id")).cast("int").alias("query_id"))


def by_example(objects: DataFrame, kinds=RANKED_KINDS, n: int = 10, max_objects: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(q_objects, q_rels) of the picked pictures; only their relationships are extracted."""
    own = stored(objects.join(small(picks(objects, n, max_objects), n), "pic_id"), "examples")
    q_rels = extract_relations(own, kinds).join(F.broadcast(own.select(F.col("pic_id").alias("owner_id"), "query_id").distinct()), "owner_id").select("query_id", "a", "kind", "b")
    return own.select("query_id", F.col("obj_id").alias("q_obj"), "obj_type", "cat_attrs", "num_attrs"), q_rels


def retrieval(objects: DataFrame, q_objects: DataFrame, q_rels: DataFrame, scoring: str, kinds=RANKED_KINDS, scales: dict[str, float] | None = None, conflict: str = "drop", rels: DataFrame | None = None) -> Retrieval:
    """The index of a collection and what the methods need of the queries. rels: the pictures' closed relationships, where
    they are not those of the objects' boxes."""
    # objects, postings and the assignment are the stored index and the one input that the methods share
    rels = stored(extract_relations(objects, kinds), "rels") if rels is None else rels
    prepared = prepare_query(q_objects, q_rels, scoring, kinds=kinds)
    close = matching.closeness(q_objects, objects, matching.attr_idf(objects), scales or {})
    path = io.scratch_path(objects.sparkSession, "postings")
    io.write_postings(postings.build_postings(objects, rels), path)
    entries = io.read_postings(objects.sparkSession, path)
    assignment = stored(matching.assign(close, conflict), "assignment")
    return Retrieval(objects, rels, q_objects, q_rels, prepared, close, assignment, entries, postings.build_pic_stats(entries))


def basket_retrieval(spark: SparkSession, sf_dir: str, scoring: str = "essential_equal", kinds=RANKED_KINDS, n: int = 10, by_size: bool = True, max_objects: int | None = None) -> Retrieval:
    """Orders ranked against the n orders with most lines."""
    objects = stored(pictures.baskets(spark, sf_dir, by_size), "objects")
    q_objects, q_rels = by_example(objects, kinds, n, max_objects)
    return retrieval(objects, q_objects, q_rels, scoring, kinds, SCALES)


def account_retrieval(spark: SparkSession, sf_dir: str, scoring: str = "essential_equal", n: int = 10, scales: dict[str, float] | None = None) -> Retrieval:
    objects = stored(pictures.accounts(spark, sf_dir), "objects")
    q_objects, q_rels = by_example(objects, RANKED_KINDS, n)
    return retrieval(objects, q_objects, q_rels, scoring, RANKED_KINDS, {"price": 200000.0} if scales is None else scales)


#: Bounds of a simulated picture's relationships; pictures outside them are left out and later ones taken instead.
FEWEST, MOST = 3, 144


def simulated(spark: SparkSession, sf_dir: str, n_pictures: int = 10_000, seed: int = 7) -> tuple[DataFrame, DataFrame]:
    """(objects, rels): the simulated collection. A picture's meta-data are random relationships that a random scene
    satisfies, with all that they imply."""
    drawn = stored(pictures.synthetic(spark, sf_dir, n_pictures + n_pictures // 10, seed), "drawn")
    closed = stored(entailed(pictures.stated_sample(extract_relations(drawn, RANKED_KINDS), seed), kinds=RANKED_KINDS), "closed")
    sizes = closed.groupBy("owner_id").agg(F.count("*").alias("n")).where(F.col("n").between(FEWEST, MOST))
    kept = stored(sizes.select("owner_id").orderBy("owner_id").limit(n_pictures), "kept")
    rels = stored(closed.join(kept, "owner_id", "left_semi"), "rels")
    return stored(drawn.join(kept.select(F.col("owner_id").alias("pic_id")), "pic_id", "left_semi"), "objects"), rels


def typed_queries(spark: SparkSession, queries: dict[int, list[tuple]]) -> tuple[DataFrame, DataFrame]:
    """(q_objects, q_rels) of queries whose objects are named by their types."""
    q_rels = spark.createDataFrame([(n, *r) for n, own in queries.items() for r in own], "query_id int, a int, kind string, b int")
    ends = q_rels.select("query_id", F.col("a").alias("q_obj")).unionByName(q_rels.select("query_id", F.col("b").alias("q_obj"))).distinct()
    kind = F.col("q_obj").cast("string")
    return ends.select("query_id", "q_obj", kind.alias("obj_type"), F.create_map(F.lit("type"), kind).alias("cat_attrs"), F.create_map().cast("map<string,double>").alias("num_attrs")), q_rels


def synthetic_retrieval(spark: SparkSession, sf_dir: str, scoring: str = "essential_equal", n_pictures: int = 10_000, seed: int = 7, queries: dict[int, list[tuple]] | None = None) -> Retrieval:
    """The simulated collection and the ten queries with the published profiles (or others); types do not repeat in a
    picture, so matching is by type alone."""
    objects, rels = simulated(spark, sf_dir, n_pictures, seed)
    q_objects, q_rels = typed_queries(spark, queries or profiles.queries())
    return retrieval(objects, q_objects, q_rels, scoring, rels=rels)


#: How many of the largest simulated query's relationships the cost comparison states.
STATED = (1, 2, 4, 8, 16, 23)


def growing_queries(stated: Sequence[int] = STATED) -> dict[int, list[tuple]]:
    """Queries of the first 1, 2, ... relationships of the largest simulated query; the query's number is how many."""
    every = profiles.queries()[10]
    return {m: every[:m] for m in stated}


def exact_and_estimate(r: Retrieval, alpha: float = 0.1) -> tuple[DataFrame, DataFrame]:
    found = stored(r.found(), "found")
    return ranking.score_exact(found, r.prepared), ranking.estimate(ranking.counters(found, r.stats), alpha).select("query_id", "pic_id", "estimate")


__all__ = ["KINDS", "Retrieval", "account_retrieval", "basket_retrieval", "by_example", "literal_sets", "synthetic_retrieval"]
