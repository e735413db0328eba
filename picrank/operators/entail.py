"""Deduction of all implied relationships, set at a time.

Three engines give the same answer: `kernel` sends every owner's few relationships to one grouped call (one shuffle, no
iteration), `join` closes stratum by stratum with joins (the directional kinds over the product of the labelled graph
with a two-state automaton), `rules` applies all rules until nothing is new, as a deductive database would. `auto`
takes the kernel for owners of up to GROUPED relationships and joins for larger ones, so no group is unbounded.
"""

from __future__ import annotations

import gc
from collections import Counter
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..functions import kernel
from ..sources.io import discard, importable, scratch_path, small, stored, temporary
from .relations import canonicalise

#: Relationships of an owner up to which they are handled in one call; a set of this size takes about a second.
GROUPED = 100_000

KEY = ["owner_id", "a", "kind", "b"]
PAIR = ["owner_id", "a", "b"]


def _cut(df: DataFrame) -> DataFrame:
    """End the lineage of a loop's state in a written table, which survives the loss of executors."""
    return stored(df, "closure")


def _of(rels: DataFrame, kind: str) -> DataFrame:
    return rels.where(F.col("kind") == kind).select(*PAIR)


def _closure(edges: DataFrame, on: list[str], start: list[str], end: list[str]) -> DataFrame:
    """Paths over edges (on ..., start ..., end ...) with distinct columns for both ends: their lengths double in each
    round until nothing is new, so a chain of n arcs takes log n rounds; cycles end it too."""
    key = [*on, *start, *end]
    known = fresh = _cut(edges.select(*key).distinct())
    middle = [f"{c}_m" for c in start]
    while fresh.take(1):
        # all of `known` is on the right, so an old path meets a new one there as soon as it is in
        left = fresh.select(*on, *start, *[F.col(e).alias(m) for e, m in zip(end, middle, strict=True)])
        right = known.select(*on, *[F.col(s).alias(m) for s, m in zip(start, middle, strict=True)], *end)
        back = known.select(*on, *start, *[F.col(e).alias(m) for e, m in zip(end, middle, strict=True)])
        ahead = fresh.select(*on, *[F.col(s).alias(m) for s, m in zip(start, middle, strict=True)], *end)
        longer = left.join(right, [*on, *middle]).select(*key).unionByName(back.join(ahead, [*on, *middle]).select(*key))
        found = _cut(longer.distinct().join(known, key, "left_anti"))
        if fresh is not known:
            discard(fresh)
        before, known, fresh = known, _cut(known.unionByName(found)), found
        if before is not fresh:
            discard(before)
    return known


def transitive_closure(edges: DataFrame) -> DataFrame:
    """(owner_id, a, b) reachable over edges (owner_id, a, b), a and b different. The plain baseline: same-kind chains."""
    return _closure(edges, ["owner_id"], ["a"], ["b"]).where("a <> b")


def close_inside(rels: DataFrame) -> DataFrame:
    return transitive_closure(_of(rels, "inside")).withColumn("kind", F.lit("inside")).select(*KEY)


def _also(pairs: DataFrame, inside: DataFrame, column: str, source: str, target: str) -> DataFrame:
    """pairs, and pairs with `column` replaced over inside: from parts to wholes (source a, target b) or back."""
    ends = inside.select("owner_id", F.col(source).alias(column), F.col(target).alias("to"))
    moved = pairs.join(ends, ["owner_id", column]).withColumn(column, F.col("to")).select(*pairs.columns)
    return pairs.unionByName(moved)


def _symmetric(pairs: DataFrame, kind: str) -> DataFrame:
    return pairs.where("a <> b").select("owner_id", F.least("a", "b").alias("a"), F.lit(kind).alias("kind"), F.greatest("a", "b").alias("b")).distinct()


def close_overlaps(rels: DataFrame, inside: DataFrame) -> DataFrame:
    """Overlaps spread from parts to the wholes that hold them; a common part is an overlap too, also where one of the two
    is that part."""
    parts = inside.select(*PAIR)
    spread = _also(_also(_of(rels, "overlaps"), parts, "a", "a", "b"), parts, "b", "a", "b")
    return _symmetric(spread.unionByName(_also(parts, parts, "a", "a", "b")), "overlaps")


def close_outside(rels: DataFrame, inside: DataFrame, directional: DataFrame) -> DataFrame:
    """Outside spreads from wholes to their parts; every directional fact is one of outside too. directional is closed, so
    it holds of the parts already."""
    spread = _also(_also(_of(rels, "outside"), inside, "a", "b", "a"), inside, "b", "b", "a")
    return _symmetric(spread.unionByName(directional.select(*PAIR)), "outside")


def outside_closed(rels: DataFrame, most: int = GROUPED) -> DataFrame:
    """close_outside of whole sets. Owners of up to `most` relationships take one call each: the paths that it rests on,
    of every directional kind and state, are many times the facts, and are not written for them."""
    few, many = by_size(rels, most, OBJECTS if most >= GROUPED else 0)
    own = grouped_sets(few, kernel.entailed_by_graph, kernel.entailed_columns).where("kind = 'outside'").select(*KEY)
    if many is None:
        return own
    many = stored(many, "many")
    inside = close_inside(many)
    return own.unionByName(close_outside(many, inside, close_directional(many, inside=inside)))


def labelled_edges(rels: DataFrame, kinds: Sequence[str] = kernel.DIRECTIONAL) -> DataFrame:
    """(owner_id, kind, src, label, dst): the labelled graph of every directional kind in one table."""
    own = rels.where(F.col("kind").isin(*kinds)).select("owner_id", "kind", F.col("a").alias("src"), F.lit("d").alias("label"), F.col("b").alias("dst"))
    turns = F.when(F.col("kind") == "inside", F.array(F.struct(F.col("a").alias("src"), F.lit("inside").alias("label"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.lit("contains").alias("label"), F.col("a").alias("dst")))).otherwise(F.array(F.struct(F.col("a").alias("src"), F.lit("overlaps").alias("label"), F.col("b").alias("dst")), F.struct(F.col("b").alias("src"), F.lit("overlaps").alias("label"), F.col("a").alias("dst"))))
    shared = rels.where("kind in ('inside', 'overlaps')").select("owner_id", F.explode(turns).alias("e")).select("owner_id", "e.*")
    all_kinds = F.explode(F.array(*[F.lit(k) for k in kinds]))
    return own.unionByName(shared.select("owner_id", all_kinds.alias("kind"), "src", "label", "dst"))


def product_arcs(rels: DataFrame, kinds: Sequence[str] = kernel.DIRECTIONAL, automaton: str = "repaired") -> DataFrame:
    """(owner_id, kind, a, s, b, t): the product of the labelled graph with the automaton, an arc from (a, s) to (b, t)."""
    spark = rels.sparkSession
    moves = spark.createDataFrame(kernel.TRANSITIONS if automaton == "repaired" else kernel.TRANSITIONS[:-1], "s int, label string, t int")
    return labelled_edges(rels, kinds).join(F.broadcast(moves), "label").select("owner_id", "kind", F.col("src").alias("a"), "s", F.col("dst").alias("b"), "t")


def product_paths(arcs: DataFrame) -> DataFrame:
    """(owner_id, kind, a, s, b, t) of all paths of one arc or more."""
    return _closure(arcs, ["owner_id", "kind"], ["a", "s"], ["b", "t"])


def _links(rels: DataFrame, inside: DataFrame, automaton: str) -> DataFrame:
    """(owner_id, x, y), x and y different: ways of the automaton from the final state at x to the start state at y, by
    overlaps or, if it has that move, by inside, and on by inside."""
    over = _of(rels, "overlaps").select("owner_id", F.explode(F.array(F.struct(F.col("a").alias("x"), F.col("b").alias("y")), F.struct(F.col("b").alias("x"), F.col("a").alias("y")))).alias("e")).select("owner_id", "e.*")
    found = _also(over, inside, "y", "a", "b")
    if automaton == "repaired":
        found = found.unionByName(inside.select("owner_id", F.col("a").alias("x"), F.col("b").alias("y")))
    return _cut(found.where("x <> y").distinct())


def _joined_up(base: DataFrame, links: DataFrame) -> DataFrame:
    """base (owner_id, kind, a, b) with all that joins of its rows give, end to start, at one object or over a link. As
    in _closure, lengths double in each round until nothing is new."""
    key = ["owner_id", "kind", "a", "b"]
    known = fresh = _cut(base.select(*key).distinct())
    while fresh.take(1):
        ends = fresh.select("owner_id", "kind", "a", F.col("b").alias("m"))
        over = ends.join(links.select("owner_id", F.col("x").alias("m"), "y"), ["owner_id", "m"]).select("owner_id", "kind", "a", F.col("y").alias("m"))
        longer = ends.unionByName(over).join(known.select("owner_id", "kind", F.col("a").alias("m"), "b"), ["owner_id", "kind", "m"]).select(*key)
        if fresh is not known:
            starts = fresh.select("owner_id", "kind", F.col("a").alias("m"), "b")
            over = starts.join(links.select("owner_id", F.col("y").alias("m"), "x"), ["owner_id", "m"]).select("owner_id", "kind", F.col("x").alias("m"), "b")
            longer = longer.unionByName(known.select("owner_id", "kind", "a", F.col("b").alias("m")).join(starts.unionByName(over), ["owner_id", "kind", "m"]).select(*key))
        found = _cut(longer.distinct().join(known, key, "left_anti"))
        if fresh is not known:
            discard(fresh)
        before, known, fresh = known, _cut(known.unionByName(found)), found
        discard(before)
    return known


def close_directional(rels: DataFrame, kinds: Sequence[str] = kernel.DIRECTIONAL, automaton: str = "repaired", inside: DataFrame | None = None) -> DataFrame:
    """Directional facts implied by rels: paths of the product graph from (a, start) to (b, final).

    automaton: `repaired` has the move out of the final state on `inside`; `as_described` lacks it and misses facts.
    One pass serves all kinds, which are part of the key. Runs of inside and of contains are one step each over what
    close_inside gives (`inside`, if the caller has it), and only paths from an arc of the kind itself to the final state
    are kept: each is a fact, while paths of all four pairs of states are many times the facts.
    """
    inside = close_inside(rels) if inside is None else inside
    own = rels.where(F.col("kind").isin(*kinds)).select("owner_id", "kind", "a", "b")
    paths = _joined_up(_also(own, inside, "b", "b", "a"), _links(rels, inside, automaton))
    return _also(paths, inside, "a", "b", "a").distinct().select(*KEY)


def rule_steps(known: DataFrame, fresh: DataFrame | None = None) -> DataFrame:
    """(owner_id, a, kind, b) that one rule concludes; with `fresh`, only by rules that use one of its rows."""
    parts = [(known, known)] if fresh is None else [(fresh, known), (known, fresh)]
    out = []
    turned = lambda df: df.unionByName(df.where("kind in ('overlaps', 'outside')").select("owner_id", F.col("b").alias("a"), "kind", F.col("a").alias("b")))
    directed = F.col("kind").isin(*kernel.DIRECTIONAL)
    for first, second in parts:
        left = first.select("owner_id", "a", "kind", F.col("b").alias("m"))
        right = second.select("owner_id", F.col("a").alias("m"), "kind", "b")
        out.append(left.where(directed | (F.col("kind") == "inside")).join(right, ["owner_id", "m", "kind"]).select(*KEY))  # chains of one kind
        part = first.where("kind = 'inside'").select("owner_id", F.col("a").alias("part"), F.col("b").alias("whole"))
        other = turned(second.where(directed | F.col("kind").isin("outside", "overlaps")))
        of_whole = part.join(other.where("kind <> 'overlaps'").withColumnRenamed("a", "whole"), ["owner_id", "whole"])
        out.append(of_whole.select("owner_id", F.col("part").alias("a"), "kind", "b"))  # what holds of the whole holds of the part
        to_whole = part.join(second.where(directed).withColumnRenamed("b", "whole"), ["owner_id", "whole"])
        out.append(to_whole.select("owner_id", "a", "kind", F.col("part").alias("b")))
        of_part = part.join(other.where("kind = 'overlaps'").withColumnRenamed("a", "part"), ["owner_id", "part"])
        out.append(of_part.select("owner_id", F.col("whole").alias("a"), "kind", "b"))  # what meets the part meets the whole
    triples = [(known, known, known)] if fresh is None else [(fresh, known, known), (known, fresh, known), (known, known, fresh)]
    for first, middle, last in triples:
        p = first.where(F.col("kind").isin(*kernel.DIRECTIONAL)).select("owner_id", "a", "kind", F.col("b").alias("m"))
        o = turned(middle).where("kind = 'overlaps'").select("owner_id", F.col("a").alias("m"), F.col("b").alias("n"))
        q = last.where(F.col("kind").isin(*kernel.DIRECTIONAL)).select("owner_id", F.col("a").alias("n"), "kind", "b")
        out.append(p.join(o, ["owner_id", "m"]).join(q, ["owner_id", "n", "kind"]).select(*KEY))
    base = known if fresh is None else fresh
    out.append(base.where("kind = 'inside'").select("owner_id", "a", F.lit("overlaps").alias("kind"), "b"))
    out.append(base.where(F.col("kind").isin(*kernel.DIRECTIONAL)).select("owner_id", "a", F.lit("outside").alias("kind"), "b"))
    every = out[0].select(*KEY)
    for df in out[1:]:
        every = every.unionByName(df.select(*KEY))
    return canonicalise(every)


def entail_by_rules(rels: DataFrame, semi_naive: bool = True) -> DataFrame:
    """All implied relationships by the general rule engine: rules over what is new until nothing is."""
    known = fresh = _cut(canonicalise(rels))
    while True:
        found = _cut(rule_steps(known, fresh if semi_naive else None).join(known, KEY, "left_anti"))
        if fresh is not known:
            discard(fresh)
        if not found.take(1):
            return known
        before, known, fresh = known, _cut(known.unionByName(found)), found
        discard(before)


#: Kinds by their number in packed sets; the last stands for any other text.
_NUMBERED = (*kernel.KINDS, *kernel.INVERSES, "")


def _packed(rels: DataFrame) -> DataFrame:
    """(owner_id, ends, kinds): each owner's set as two lists of numbers, a long for both ends and a byte for the kind, a
    fifth of the same as structs."""
    number = F.lit(len(_NUMBERED) - 1)
    for n, kind in enumerate(_NUMBERED[:-1]):
        number = F.when(F.col("kind") == kind, n).otherwise(number)
    ends = F.shiftleft(F.col("a").cast("bigint"), 32).bitwiseOR(F.col("b").cast("bigint").bitwiseAND(F.lit(0xFFFFFFFF)))
    return rels.select("owner_id", ends.alias("ends"), number.cast("tinyint").alias("n")).groupBy("owner_id").agg(F.collect_list("ends").alias("ends"), F.collect_list("n").alias("kinds"))


def _unpacked(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray]]:
    """(owner, a, kind's number, b) of a batch of packed sets."""
    for owner, ends, kinds in zip(batch.column(0).to_pylist(), batch.column(1), batch.column(2), strict=True):
        ends, kinds = ends.values.to_numpy(zero_copy_only=False), kinds.values.to_numpy(zero_copy_only=False)
        if len(ends) != len(kinds):
            raise ValueError(f"a relationship of {owner} lacks an end")
        yield owner, (ends >> 32).astype(np.int32), kinds, ends.astype(np.int32)


def _as_set(a: np.ndarray, kinds: np.ndarray, b: np.ndarray) -> frozenset:
    return kernel.canonical(zip(a.tolist(), [_NUMBERED[k] for k in kinds.tolist()], b.tolist(), strict=True))


def grouped(rels: DataFrame, f, schema: str = "a int, kind string, b int") -> DataFrame:
    """f(frozenset of relationships) -> rows of `schema`, per owner: one shuffle, then batches of whole owners, of which
    one at a time is in Python's objects."""
    full = T.StructType.fromDDL(f"owner_id long, {schema}")
    arrow = to_arrow_schema(full)

    def column(values: Sequence, kind: pa.DataType) -> pa.Array:
        if pa.types.is_list(kind):  # of relationships
            names = [x.name for x in kind.value_type]
            values = [[dict(zip(names, r, strict=True)) for r in v] for v in values]
        return pa.array(values, kind)

    def batch_of(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([column(c, x.type) for c, x in zip(zip(*rows, strict=True), arrow, strict=True)], schema=arrow)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        for batch in batches:
            for owner, *own in _unpacked(batch):
                rows += [(owner, *r) for r in sorted(f(_as_set(*own)))]
                if len(rows) >= 50_000:
                    yield batch_of(rows)
                    rows = []
        if rows:
            yield batch_of(rows)

    importable(rels.sparkSession)
    return _packed(rels).mapInArrow(run, full)


def grouped_sets(rels: DataFrame, f, columns) -> DataFrame:
    """As grouped, for f from set to set of relationships. Sets of kernel.MATRICES relationships and more go through
    columns(a, kinds' numbers, b), arrays in and out, unless it gives None; none of them becomes Python's objects."""
    full = T.StructType.fromDDL("owner_id long, a int, kind string, b int")
    arrow = to_arrow_schema(full)

    def batches_of(parts: list[tuple]) -> Iterator[pa.RecordBatch]:
        owners = np.repeat(np.array([p[0] for p in parts], np.int64), [len(p[1]) for p in parts])
        a, kinds, b = (np.concatenate([p[i] for p in parts]) for i in (1, 2, 3))
        for at in range(0, len(owners), 100_000):
            some = slice(at, at + 100_000)
            names = pa.DictionaryArray.from_arrays(pa.array(kinds[some], pa.int8()), pa.array(_NUMBERED, pa.string())).cast(pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(owners[some], pa.int64()), pa.array(a[some], pa.int32()), names, pa.array(b[some], pa.int32())], schema=arrow)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = {k: n for n, k in enumerate(_NUMBERED)}
        parts, n = [], 0
        for batch in batches:
            for owner, *own in _unpacked(batch):
                found = columns(*own) if len(own[0]) >= kernel.MATRICES else None
                if found is None:
                    rows = sorted(f(_as_set(*own)))
                    found = np.array([r[0] for r in rows], np.int32), np.array([number[r[1]] for r in rows], np.int8), np.array([r[2] for r in rows], np.int32)
                parts.append((owner, *found))
                n += len(found[0])
                if n >= 100_000:
                    yield from batches_of(parts)
                    parts, n = [], 0
        if n:
            yield from batches_of(parts)

    importable(rels.sparkSession)
    return _packed(rels).mapInArrow(run, full)


#: Objects of an owner up to which its set, of whatever size, goes through matrices in one call; a matrix of so many has
#: 36 MB.
OBJECTS = 3_000


def by_size(rels: DataFrame, most: int = GROUPED, objects: int = 0) -> tuple[DataFrame, DataFrame | None]:
    """rels of owners with up to `most` of them, and those of larger owners, None if there is none. Owners whose objects'
    numbers span `objects` at most are not large."""
    span = F.max(F.greatest("a", "b")).cast("bigint") - F.min(F.least("a", "b")) + 1
    sizes = rels.groupBy("owner_id").agg(F.count("*").alias("n"), span.alias("span"))
    large = stored(sizes.where((F.col("n") > most) & (F.col("span") > objects)).select("owner_id"), "large-owners")
    if large.isEmpty():
        return rels, None
    return rels.join(small(large), "owner_id", "left_anti"), rels.join(small(large), "owner_id", "left_semi")


def entailed(rels: DataFrame, engine: str = "auto", kinds: Sequence[str] = kernel.KINDS, most: int = GROUPED) -> DataFrame:
    """Every relationship of `kinds` that rels imply, rels included."""
    if engine == "auto":
        rels = rels if "scratch_path" in vars(rels) else stored(rels, "rels")
        few, many = by_size(rels, most, OBJECTS if most >= GROUPED else 0)
        own = entailed(few, "kernel", kinds)
        return own if many is None else own.unionByName(entailed(many, "join", kinds))
    if engine == "kernel":
        return grouped_sets(rels, kernel.entailed_by_graph, kernel.entailed_columns).where(F.col("kind").isin(*kinds))
    if engine == "rules":
        return entail_by_rules(rels).where(F.col("kind").isin(*kinds))
    return _by_joins(rels).where(F.col("kind").isin(*kinds))


#: Relationships that joins close at a time. Paths of all kinds and states are many times the facts, in tables and shuffles.
LOT = 12_000_000


def _by_joins(rels: DataFrame) -> DataFrame:
    """All implied relationships by joins, in lots of owners; what a lot wrote goes before the next one is taken."""
    rels = stored(canonicalise(rels), "canonical")
    lots = -(-rels.count() // LOT)
    if lots <= 1:
        return _lot_by_joins(rels)
    spark, path = rels.sparkSession, scratch_path(rels.sparkSession, "entailed")
    for k in range(lots):
        with temporary(spark):
            own = stored(rels.where(F.pmod(F.xxhash64("owner_id"), F.lit(lots)) == k), "lot")
            _lot_by_joins(own).write.parquet(f"{path}/lot={k}")
        gc.collect()
        spark._jvm.System.gc()  # a lot's shuffle files go with the objects that stand for them
    return spark.read.schema("owner_id long, a int, kind string, b int").parquet(path).select(*KEY)


def _lot_by_joins(rels: DataFrame) -> DataFrame:
    inside = close_inside(rels)
    directional = _cut(close_directional(rels, inside=inside))
    return inside.unionByName(close_overlaps(rels, inside)).unionByName(directional).unionByName(close_outside(rels, inside, directional)).select(*KEY)


STEP = "array<struct<a int, kind string, b int>>"


def proofs(closed: DataFrame) -> DataFrame:
    """(owner_id, a, kind, b, premises array of (a, kind, b)): every one-step deduction within closed sets, a row per set
    of premises, which are in order of (a, kind, b)."""

    def each(rels):
        return [(*c, [tuple(p) for p in sorted(own)]) for c, own in kernel.steps(rels)]

    return grouped(closed, each, f"a int, kind string, b int, premises {STEP}")


def derivations(closed: DataFrame) -> DataFrame:
    """(owner_id, a, kind, b, n_deductions): relationships of a closed set that one-step deductions conclude, and how
    many do."""
    count = lambda rels: [(*r, n) for r, n in Counter(c for c, _ in kernel.steps(rels)).items()]
    return grouped(closed, count, "a int, kind string, b int, n_deductions int")
