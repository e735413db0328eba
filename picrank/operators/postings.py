"""Posting tables (the index): typed relationship entries of every picture, with a flag for the essential ones."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.io import prune_postings, small
from .essential import flagged


def build_postings(objects: DataFrame, closed: DataFrame, with_flag: bool = True) -> DataFrame:
    """(type_a, kind, type_b, pic_id, oid_a, oid_b, is_essential) from the closed relationships of each picture."""
    rels = flagged(closed) if with_flag else closed.withColumn("is_essential", F.lit(None).cast("boolean"))
    kinds = objects.select(F.col("pic_id").alias("owner_id"), "obj_id", "obj_type")
    typed = rels.join(kinds.select("owner_id", F.col("obj_id").alias("a"), F.col("obj_type").alias("type_a")), ["owner_id", "a"]).join(kinds.select("owner_id", F.col("obj_id").alias("b"), F.col("obj_type").alias("type_b")), ["owner_id", "b"])
    return typed.select("type_a", "kind", "type_b", F.col("owner_id").alias("pic_id"), F.col("a").alias("oid_a"), F.col("b").alias("oid_b"), "is_essential")


def build_pic_stats(postings: DataFrame) -> DataFrame:
    """(pic_id, m_all, m_ess): entailed and essential relationships of each picture."""
    return postings.groupBy("pic_id").agg(F.count("*").alias("m_all"), F.count_if("is_essential").alias("m_ess"))


def candidates(q_entailed: DataFrame, postings: DataFrame) -> DataFrame:
    """(query_id, pic_id) of pictures on one of a query's lists at least; no other needs a matching."""
    q = q_entailed.select("query_id", "type_a", "kind", "type_b")
    both = F.col("kind").isin("overlaps", "outside")
    keys = q.unionByName(q.where(both).select("query_id", F.col("type_b").alias("type_a"), "kind", F.col("type_a").alias("type_b"))).distinct()
    return prune_postings(postings, keys).join(small(keys), ["type_a", "kind", "type_b"]).select("query_id", "pic_id").distinct()


def lookup(q_entailed: DataFrame, assignment: DataFrame, postings: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    """(query_id, pic_id, rel_ord, weight, q_essential, p_essential): the query's relationships that each picture
    satisfies under its assignment.

    The query side is a few hundred rows and prunes the scan of postings by (type, kind, type) first; the assignment and
    the postings then meet on the picture and both objects. by: further columns that tell assignments of one picture apart.
    """
    q = q_entailed.select("query_id", "rel_ord", "a", "kind", "b", "type_a", "type_b", "weight", F.col("is_essential").alias("q_essential"))
    # a symmetric relationship is stored once, lower object first, whatever the query's order of types is
    both = F.col("kind").isin("overlaps", "outside")
    turned = q.where(both).select("query_id", "rel_ord", F.col("b").alias("a"), "kind", F.col("a").alias("b"), F.col("type_b").alias("type_a"), F.col("type_a").alias("type_b"), "weight", "q_essential")
    keys = q.unionByName(turned)
    entries = prune_postings(postings, keys).join(small(keys), ["type_a", "kind", "type_b"])
    side = lambda q_obj, oid: assignment.select("query_id", "pic_id", *by, F.col("q_obj").alias(q_obj), F.col("obj_id").alias(oid))
    met = entries.join(side("a", "oid_a"), ["query_id", "pic_id", "a", "oid_a"]).join(side("b", "oid_b"), ["query_id", "pic_id", *by, "b", "oid_b"])
    return met.select("query_id", "pic_id", *by, "rel_ord", "weight", "q_essential", F.col("is_essential").alias("p_essential"))
