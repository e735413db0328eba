"""Reduction: the smallest subset of a relationship set that implies the whole set.

On closed sets (those of pictures, and those that a picture satisfies of a closed query under an injective matching) a
relationship is inessential exactly if one rule with all premises in the set concludes it: one pass of joins, no paths.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernel
from ..sources.io import stored
from .entail import GROUPED, KEY, OBJECTS, by_size, close_directional, grouped, grouped_sets, product_arcs, product_paths, rule_steps
from .relations import canonicalise, inside_cycles


def derivable(closed: DataFrame) -> DataFrame:
    """Relationships of a closed set that others of it imply in one step."""
    return rule_steps(closed)


def flagged_by_joins(closed: DataFrame) -> DataFrame:
    """closed with is_essential: a left join with what one rule concludes. The rules read the set many times, so it is
    stored first."""
    closed = stored(closed, "closed")
    implied = derivable(closed).withColumn("implied", F.lit(True))
    return closed.join(implied, KEY, "left").withColumn("is_essential", F.col("implied").isNull()).drop("implied")


def flagged(closed: DataFrame, most: int = GROUPED) -> DataFrame:
    """closed with is_essential. Owners of up to `most` relationships take one call each after one shuffle, which is faster
    than a shuffle for every rule; larger ones are flagged by joins."""

    def each(rels):
        kept = kernel.essential(rels)
        return [(*r, r in kept) for r in rels]

    few, many = by_size(closed.select(*KEY), most)
    own = grouped(few, each, "a int, kind string, b int, is_essential boolean")
    return own if many is None else own.unionByName(flagged_by_joins(many))


def essential(rels: DataFrame, engine: str = "local", most: int = GROUPED) -> DataFrame:
    """The reduction of each owner's set. `local` needs closed sets; `longest_path` and `definition` take any."""
    if engine == "local":
        # sizes and sets both read the relationships, whose extraction would run twice; what is implied is not written out
        rels = rels if "scratch_path" in vars(rels) else stored(rels.select(*KEY), "closed")
        few, many = by_size(rels.select(*KEY), most, OBJECTS if most >= GROUPED else 0)
        own = grouped_sets(few, kernel.essential, kernel.essential_columns)
        return own if many is None else own.unionByName(flagged_by_joins(many).where("is_essential").select(*KEY))
    if engine in ("longest_path", "definition"):
        return grouped(rels, lambda r: kernel.essential(r, engine))
    raise ValueError(engine)


def essential_directional(rels: DataFrame, kinds=kernel.DIRECTIONAL) -> DataFrame:
    """Directional part by joins: an edge stays iff no path of two or more arcs leads from (a, start) to (b, final).

    Such a path is a first arc followed by a path of one arc or more, which the closure of the product graph holds.
    """
    rels = canonicalise(rels)
    arcs = stored(product_arcs(rels, kinds), "arcs")
    first = arcs.where("s = 0").select("owner_id", "kind", "a", F.col("b").alias("m"), "t")
    rest = product_paths(arcs).where("t = 1").select("owner_id", "kind", F.col("a").alias("m"), F.col("s").alias("t"), "b")
    long = first.join(rest, ["owner_id", "kind", "m", "t"]).select("owner_id", "a", "kind", "b")
    return rels.where(F.col("kind").isin(*kinds)).join(long, KEY, "left_anti").select(*KEY)


def uniqueness(closed: DataFrame) -> DataFrame:
    """(owner_id, unique): whether the reduction of each owner's closed set is the only one. It is not where two
    different objects are inside each other: either may then stand for the other."""
    twice = inside_cycles(closed).select("owner_id").distinct().withColumn("unique", F.lit(False))
    return closed.select("owner_id").distinct().join(twice, "owner_id", "left").select("owner_id", F.coalesce("unique", F.lit(True)).alias("unique"))


__all__ = ["uniqueness", "close_directional", "derivable", "essential", "essential_directional", "flagged"]
