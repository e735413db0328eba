"""Relationships: extraction from boxes, canonical form, consistency."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.kernel import DIRECTIONAL, INVERSES, KINDS, SYMMETRIC

AXIS = {"left_of": "x", "above": "y", "behind": "z"}


def extract_relations(objects: DataFrame, kinds: Sequence[str] = KINDS, dims: Sequence[str] = ("x", "y", "z"), on_cycle: str = "orient") -> DataFrame:
    """(owner_id, a, kind, b) of all pairs of objects of a picture.

    One equi-join on the picture; both sides use the same exchange. on_cycle says what two equal boxes give: `orient`
    makes the lower number inside the higher, which keeps the set closed and free of cycles; `both` states both.
    """
    own = objects.select("pic_id", "obj_id", *[f"{d}{k}" for d in dims for k in (1, 2)])
    other = own.select("pic_id", *[F.col(c).alias(f"o_{c}") for c in own.columns[1:]])
    p = lambda d, k: F.col(f"{d}{k}")
    q = lambda d, k: F.col(f"o_{d}{k}")
    every = lambda f: _all([f(d) for d in dims])
    ordered = F.col("obj_id") < F.col("o_obj_id")
    equal = every(lambda d: (p(d, 1) == q(d, 1)) & (p(d, 2) == q(d, 2)))
    within = every(lambda d: (q(d, 1) <= p(d, 1)) & (p(d, 2) <= q(d, 2)))
    meet = every(lambda d: (p(d, 1) <= q(d, 2)) & (q(d, 1) <= p(d, 2)))
    holds = {
        "left_of": p("x", 2) < q("x", 1) if "x" in dims else F.lit(False),
        "above": p("y", 1) > q("y", 2) if "y" in dims else F.lit(False),
        "behind": p("z", 1) > q("z", 2) if "z" in dims else F.lit(False),
        "inside": within & (~equal | ordered) if on_cycle == "orient" else within,
        "overlaps": meet & ordered,
        "outside": ~meet & ordered,
    }
    found = F.array_compact(F.array(*[F.when(holds[k], F.lit(k)) for k in kinds]))
    pairs = own.join(other, "pic_id").where(F.col("obj_id") != F.col("o_obj_id"))
    return pairs.select(F.col("pic_id").alias("owner_id"), F.col("obj_id").alias("a"), F.explode(found).alias("kind"), F.col("o_obj_id").alias("b"))


def _all(conditions):
    out = conditions[0]
    for c in conditions[1:]:
        out = out & c
    return out


def canonicalise(rels: DataFrame) -> DataFrame:
    """Inverse wordings turned round, symmetric kinds with the lower object first, no repeats, nothing inside itself."""
    kind = F.col("kind")
    inverse = F.create_map(*[F.lit(x) for p in INVERSES.items() for x in p])
    turned = kind.isin(*INVERSES)
    straight = rels.select("owner_id", F.when(turned, F.col("b")).otherwise(F.col("a")).alias("a"), F.when(turned, inverse[kind]).otherwise(kind).alias("kind"), F.when(turned, F.col("a")).otherwise(F.col("b")).alias("b"))
    both = kind.isin(*SYMMETRIC)
    placed = straight.select("owner_id", F.when(both, F.least("a", "b")).otherwise(F.col("a")).alias("a"), "kind", F.when(both, F.greatest("a", "b")).otherwise(F.col("b")).alias("b"))
    return placed.where((F.col("a") != F.col("b")) | F.col("kind").isin(*DIRECTIONAL)).distinct()


def check_consistency(closed: DataFrame) -> DataFrame:
    """(owner_id, reason) of the owners whose entailed set no picture satisfies."""
    loops = closed.where(F.col("kind").isin(*DIRECTIONAL) & (F.col("a") == F.col("b"))).select("owner_id", F.concat("kind", F.lit(" cycle")).alias("reason"))
    touch = closed.where("kind = 'overlaps'").select("owner_id", "a", "b")
    apart = closed.where("kind = 'outside'").select("owner_id", "a", "b")
    return loops.unionByName(touch.join(apart, ["owner_id", "a", "b"], "left_semi").select("owner_id", F.lit("overlaps and outside").alias("reason"))).distinct()


def inside_cycles(rels: DataFrame) -> DataFrame:
    """(owner_id, a, b), a < b: objects each inside the other, which break the uniqueness of the reduction."""
    inside = rels.where("kind = 'inside'").select("owner_id", "a", "b")
    return inside.join(inside.select("owner_id", F.col("a").alias("b"), F.col("b").alias("a")), ["owner_id", "a", "b"], "left_semi").where("a < b")


def assume_acyclic_inside(rels: DataFrame, on_cycle: str = "orient") -> DataFrame:
    """rels without inside both ways: `orient` keeps low inside high, `collapse` renames equal objects to the lowest,
    `error` raises if there is one."""
    cycles = inside_cycles(rels)
    if on_cycle == "error":
        if cycles.take(1):
            raise ValueError("two objects are inside each other")
        return rels
    if on_cycle == "orient":
        drop = cycles.select("owner_id", F.col("b").alias("a"), F.lit("inside").alias("kind"), F.col("a").alias("b"))
        return rels.join(drop, ["owner_id", "a", "kind", "b"], "left_anti")
    lowest = cycles.groupBy("owner_id", "b").agg(F.min("a").alias("to"))
    out = rels
    for end in ("a", "b"):
        out = out.join(lowest.select("owner_id", F.col("b").alias(end), "to"), ["owner_id", end], "left").withColumn(end, F.coalesce("to", end)).drop("to")
    return canonicalise(out.select("owner_id", "a", "kind", "b"))


def relation_counts(rels: DataFrame, objects: DataFrame) -> DataFrame:
    """Counts by (kind, type_a, type_b) and their subtotals; null marks a subtotal."""
    kinds = objects.select(F.col("pic_id").alias("owner_id"), "obj_id", "obj_type")
    typed = rels.join(kinds.select("owner_id", F.col("obj_id").alias("a"), F.col("obj_type").alias("type_a")), ["owner_id", "a"]).join(kinds.select("owner_id", F.col("obj_id").alias("b"), F.col("obj_type").alias("type_b")), ["owner_id", "b"])
    return typed.rollup("kind", "type_a", "type_b").agg(F.count("*").alias("n"))
