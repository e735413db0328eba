"""Uses of deduction and reduction beside ranking: exact-match retrieval and the compressed transfer of meta-data."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernel import SYMMETRIC
from ..sources.io import small, stored
from .entail import entailed
from .essential import essential
from .postings import lookup
from .relations import canonicalise
from .scoring import PreparedQuery


def exact_match(prepared: PreparedQuery, assignment: DataFrame, postings: DataFrame, use_essential: bool = True) -> DataFrame:
    """(query_id, pic_id) of pictures that satisfy all of the query's relationships under the assignment.

    The essential ones imply the rest, so asking for those alone gives the same pictures from fewer lists.
    """
    asked = prepared.entailed.where("is_essential") if use_essential else prepared.entailed
    need = asked.groupBy("query_id").agg(F.count("*").alias("need"))
    got = lookup(asked, assignment, postings).groupBy("query_id", "pic_id").agg(F.countDistinct("rel_ord").alias("got"))
    return got.join(small(need, prepared.n_queries), "query_id").where("got = need").select("query_id", "pic_id")


def exact_matches(q_objects: DataFrame, q_rels: DataFrame, objects: DataFrame, rels: DataFrame, cats: Sequence[str] = (), nums: Sequence[str] = ()) -> DataFrame:
    """(query_id, pic_id, n_matchings): pictures with a total matching: every query object stands for a different
    object of its type with the same attributes `cats` and `nums`, and all of the query's relationships hold.

    Pictures without a candidate for each object, or without as many relationships of a kind, go first; what is left
    grows matchings object by object inside an array expression, and a partial one that breaks a relationship goes.
    """
    same = [F.element_at("q_cat", c).eqNullSafe(F.element_at("cat_attrs", c)) for c in cats] + [F.element_at("q_num", c).eqNullSafe(F.element_at("num_attrs", c)) for c in nums]
    q = q_objects.select("query_id", "q_obj", "obj_type", F.col("cat_attrs").alias("q_cat"), F.col("num_attrs").alias("q_num"))
    pairs = objects.select("pic_id", "obj_id", "obj_type", "cat_attrs", "num_attrs").join(small(q), "obj_type")
    for c in same:
        pairs = pairs.where(c)
    size = q_objects.groupBy("query_id").agg(F.count("*").alias("n"))
    own = pairs.groupBy("query_id", "pic_id", "q_obj").agg(F.sort_array(F.collect_list("obj_id")).alias("objects"))
    cands = own.groupBy("query_id", "pic_id").agg(F.array_sort(F.collect_list(F.struct("q_obj", "objects"))).alias("cands")).join(small(size), "query_id").where(F.size("cands") == F.col("n"))
    asked = canonicalise(q_rels.withColumnRenamed("query_id", "owner_id")).groupBy(F.col("owner_id").alias("query_id")).agg(F.collect_list(F.struct("a", "kind", "b")).alias("asked"))
    facts = rels.join(cands.select(F.col("pic_id").alias("owner_id")).distinct(), "owner_id", "left_semi").groupBy(F.col("owner_id").alias("pic_id")).agg(F.collect_set(F.struct("a", "kind", "b")).alias("facts"))
    ready = cands.join(facts, "pic_id", "left").join(small(asked), "query_id", "left")
    none = F.array().cast("array<struct<a:int,kind:string,b:int>>")
    symmetric = lambda r: r["kind"].isin(*SYMMETRIC)
    of = lambda m, x: F.element_at(m, x)

    def holds(m, r):
        a, b = of(m, r["a"]), of(m, r["b"])
        low, high = F.when(symmetric(r), F.least(a, b)).otherwise(a), F.when(symmetric(r), F.greatest(a, b)).otherwise(b)
        return F.array_contains(F.coalesce("facts", none), F.struct(low.alias("a"), r["kind"].alias("kind"), high.alias("b")))

    def grown(done, c):
        """Matchings (maps from query object to object) with the next query object in."""
        others = lambda m: F.filter(c["objects"], lambda o: ~F.array_contains(F.map_values(m), o))
        longer = F.flatten(F.transform(done, lambda m: F.transform(others(m), lambda o: F.map_concat(m, F.map_from_arrays(F.array(c["q_obj"]), F.array(o))))))
        in_question = lambda m: F.filter(F.coalesce("asked", none), lambda r: ((r["a"] == c["q_obj"]) | (r["b"] == c["q_obj"])) & F.map_contains_key(m, r["a"]) & F.map_contains_key(m, r["b"]))
        return F.filter(longer, lambda m: F.forall(in_question(m), lambda r: holds(m, r)))

    empty = F.array(F.create_map().cast("map<int,int>"))
    return ready.select("query_id", "pic_id", F.size(F.aggregate("cands", empty, grown)).cast("bigint").alias("n_matchings")).where("n_matchings > 0")


def entries_saved(prepared: PreparedQuery, postings: DataFrame) -> DataFrame:
    """(query_id, lists_full, lists_essential, entries_full, entries_essential) of exact-match retrieval."""
    keys = prepared.entailed.select("query_id", "rel_ord", "type_a", "kind", "type_b", "is_essential")
    sizes = postings.join(small(keys.select("type_a", "kind", "type_b").distinct(), prepared.n_rows), ["type_a", "kind", "type_b"], "left_semi").groupBy("type_a", "kind", "type_b").agg(F.count("*").alias("n"))
    per = keys.join(sizes, ["type_a", "kind", "type_b"], "left").withColumn("n", F.coalesce("n", F.lit(0)))
    own = F.when(F.col("is_essential"), F.col("n")).otherwise(0)
    return per.groupBy("query_id").agg(F.count("*").alias("lists_full"), F.count_if("is_essential").alias("lists_essential"), F.sum("n").alias("entries_full"), F.sum(own).alias("entries_essential"))


def compress(rels: DataFrame) -> DataFrame:
    """What needs to be sent of closed sets: their reduction."""
    return essential(rels)


def transfer(closed: DataFrame, engine: str = "auto") -> DataFrame:
    """(owner_id, n_closed, n_sent, n_restored, n_wrong) of a transfer that sends reductions of closed sets: n_wrong
    counts relationships that are on one side only."""
    key = ["owner_id", "a", "kind", "b"]
    sent = stored(compress(closed), "sent")
    back = stored(restore(sent, engine), "restored")
    held = stored(both_sides(closed, back), "both-sides")
    apart = F.bit_count(F.col("closed").bitwiseXOR(F.col("back")))
    sides = held.groupBy("owner_id").agg(F.sum("n_closed").alias("n_closed"), F.sum("n_back").alias("n_restored"), F.sum(apart).alias("n_wrong"))
    n = lambda df, name: df.groupBy("owner_id").agg(F.count("*").alias(name))
    out = sides.join(n(sent, "n_sent"), "owner_id", "left")
    repeats = stored(held.where((F.bit_count("closed") < F.col("n_closed")) | (F.bit_count("back") < F.col("n_back"))).select("owner_id").distinct(), "repeats")
    if not repeats.isEmpty():  # rows that are on one side only count as often as they are there
        few = small(repeats)
        mine, theirs = closed.join(few, "owner_id", "left_semi"), back.join(few, "owner_id", "left_semi")
        one_side = mine.join(theirs, key, "left_anti").select(*key).unionByName(theirs.join(mine, key, "left_anti").select(*key))
        again = few.join(n(one_side, "n"), "owner_id", "left").select("owner_id", F.coalesce("n", F.lit(0)).alias("again"))
        out = out.join(again, "owner_id", "left").withColumn("n_wrong", F.coalesce("again", "n_wrong"))
    return out.where("n_closed > 0").select("owner_id", *[F.coalesce(c, F.lit(0)).cast("bigint").alias(c) for c in ("n_closed", "n_sent", "n_restored", "n_wrong")])


def both_sides(closed: DataFrame, back: DataFrame) -> DataFrame:
    """(owner_id, kind, a, word, closed, back, n_closed, n_back): both sides' relationships of an object and kind, 64 numbers
    of the other object to a word, a bit for each. Partial sums meet before the shuffle, so no row of a relationship is in it."""
    bit = F.expr("shiftleft(1L, b & 63)")
    rows = lambda df, own: df.select("owner_id", "kind", "a", F.shiftright("b", 6).alias("word"), *[(bit if c == own else F.lit(0).cast("bigint")).alias(c) for c in ("closed", "back")])
    every = rows(closed, "closed").unionByName(rows(back, "back"))
    return every.groupBy("owner_id", "kind", "a", "word").agg(F.bit_or("closed").alias("closed"), F.bit_or("back").alias("back"), F.count_if(F.col("closed") != 0).alias("n_closed"), F.count_if(F.col("back") != 0).alias("n_back"))


def restore(sent: DataFrame, engine: str = "auto") -> DataFrame:
    """What was meant: all that the sent relationships imply."""
    return entailed(sent, engine)
