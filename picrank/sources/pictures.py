"""Builders of object tables: what counts as a picture, its objects, their types, attributes and boxes.

Every builder returns (pic_id bigint, obj_id int, obj_type string, cat_attrs map, num_attrs map, x1, x2, y1, y2, z1, z2
int). Coordinates are integers, so no relationship depends on how a double is rounded.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .io import load

BOX = ["x1", "x2", "y1", "y2", "z1", "z2"]
COLUMNS = ["pic_id", "obj_id", "obj_type", "cat_attrs", "num_attrs", *BOX]


def _finish(df: DataFrame, kind: Column, cat: dict[str, Column], num: dict[str, Column], box: dict[str, Column]) -> DataFrame:
    pairs = lambda d, t: F.create_map(*[x for k, v in d.items() for x in (F.lit(k), v.cast(t))])
    return df.select("pic_id", F.col("obj_id").cast("int").alias("obj_id"), kind.alias("obj_type"), pairs(cat, "string").alias("cat_attrs"), pairs(num, "double").alias("num_attrs"), *[box[k].cast("int").alias(k) for k in BOX])


def baskets(spark: SparkSession, sf_dir: str, by_size: bool = False) -> DataFrame:
    """Orders as pictures of their lines; the type is the part's type (6) or, by_size, its size (50)."""
    line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_returnflag", "l_linestatus", "l_shipdate")
    part = load(spark, sf_dir, "part").select("p_partkey", "p_type", "p_brand", "p_size")
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate")
    rows = line.withColumn("obj_id", F.row_number().over(order)).join(part, F.col("l_partkey") == F.col("p_partkey")).withColumnRenamed("l_orderkey", "pic_id")
    q, n, z = F.col("l_quantity").cast("int"), F.col("l_linenumber"), F.round(F.col("l_discount") * 100).cast("int")
    box = {"x1": q, "x2": q + 6 * n, "y1": F.col("p_size"), "y2": F.col("p_size") + 6 * n, "z1": z, "z2": z + 2 * n}
    cat = {"brand": F.col("p_brand"), "returnflag": F.col("l_returnflag"), "linestatus": F.col("l_linestatus")}
    num = {"quantity": F.col("l_quantity"), "price": F.col("l_extendedprice"), "size": F.col("p_size")}
    return _finish(rows, F.col("p_size").cast("string") if by_size else F.col("p_type"), cat, num, box)


def accounts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers as pictures of their orders, on a calendar."""
    orders = load(spark, sf_dir, "orders")
    order = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    rows = orders.withColumn("obj_id", F.row_number().over(order)).withColumnRenamed("o_custkey", "pic_id")
    x, y, zero = 30 * F.month("o_orderdate"), 10 * F.dayofmonth("o_orderdate"), F.lit(0)
    box = {"x1": x, "x2": x + F.floor(F.col("o_totalprice") / 2000), "y1": y, "y2": y + F.floor(F.col("o_totalprice") / 3000), "z1": zero, "z2": zero}
    return _finish(rows, F.concat_ws("/", "o_orderpriority", "o_orderstatus"), {"status": F.col("o_orderstatus")}, {"price": F.col("o_totalprice")}, box)


def session_objects(events: DataFrame) -> DataFrame:
    """Users' days as pictures of their events. pic_id is user_id * 100 + day of month."""
    day = F.dayofmonth("ts")
    k = F.coalesce(F.get_json_object("props", "$.k").cast("int"), F.lit(0))
    rows = events.withColumn("pic_id", F.col("user_id") * 100 + day)
    rows = rows.withColumn("obj_id", F.row_number().over(Window.partitionBy("pic_id").orderBy("ts", "event_id")))
    x, zero = F.hour("ts") * 60 + F.minute("ts"), F.lit(0)
    box = {"x1": x, "x2": x + F.ceil("value"), "y1": k, "y2": k + F.ceil(F.col("value") / 4), "z1": zero, "z2": zero}
    return _finish(rows, F.col("event_type"), {"type": F.col("event_type")}, {"value": F.col("value")}, box)


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return session_objects(load(spark, sf_dir, "events"))


VOID_TAGS = frozenset("area base br col embed hr img input link meta source track wbr !doctype".split())

#: Element spans of one page: tag, class, first and last character, depth.
TAG_SPANS = T.ArrayType(T.StructType([T.StructField("tag", T.StringType()), T.StructField("css", T.StringType()), T.StructField("first", T.IntegerType()), T.StructField("last", T.IntegerType()), T.StructField("depth", T.IntegerType())]))


def tag_spans(html: str | None) -> list[tuple[str, str | None, int, int, int]]:
    """Spans of elements by a forgiving parser; unclosed elements end with their parent."""
    from html.parser import HTMLParser

    found: list[tuple] = []
    open_: list[tuple[str, str | None, int]] = []

    class Spans(HTMLParser):
        starts: list[int] = []

        def here(self) -> int:
            line, column = self.getpos()
            return self.starts[line - 1] + column

        def handle_starttag(self, tag, attrs):
            if tag in VOID_TAGS:
                found.append((tag, dict(attrs).get("class"), self.here(), self.here() + len(self.get_starttag_text() or ""), len(open_)))
            else:
                open_.append((tag, dict(attrs).get("class"), self.here()))

        def handle_startendtag(self, tag, attrs):
            found.append((tag, dict(attrs).get("class"), self.here(), self.here() + len(self.get_starttag_text() or ""), len(open_)))

        def handle_endtag(self, tag):
            if tag in [t for t, _, _ in open_]:
                while True:
                    name, css, first = open_.pop()
                    found.append((name, css, first, self.here() + (len(tag) + 3 if name == tag else 0), len(open_)))
                    if name == tag:
                        break

    html = html or ""
    parser = Spans(convert_charrefs=False)
    parser.starts = [0]
    for line in html.split("\n"):
        parser.starts.append(parser.starts[-1] + len(line) + 1)
    parser.feed(html)
    parser.close()
    while open_:
        name, css, first = open_.pop()
        found.append((name, css, first, len(html), len(open_)))
    return sorted(found, key=lambda s: (s[2], -s[3], s[4]))


def dom(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages as pictures of their elements; nesting makes deep chains of `inside`."""
    spans = F.udf(tag_spans, TAG_SPANS, useArrow=True)
    rows = load(spark, sf_dir, "pages").select(F.col("page_id").alias("pic_id"), F.posexplode(spans("html")).alias("k", "e"))
    rows = rows.select("pic_id", (F.col("k") + 1).alias("obj_id"), "e.*")
    zero = F.lit(0)
    box = {"x1": F.col("first"), "x2": F.col("last"), "y1": zero, "y2": F.col("depth"), "z1": zero, "z2": zero}
    return _finish(rows, F.col("tag"), {"class": F.col("css")}, {"depth": F.col("depth")}, box)


def draw(key: Column, slot: Column | int, seed: int) -> Column:
    """A pseudo-random number under 2**15 from a key, a slot and a seed: two rounds of a linear congruence in longs."""
    slot = slot if isinstance(slot, Column) else F.lit(slot)
    once = (key * F.lit(1103515245).cast("bigint") + slot * 12345 + seed) % F.lit(1 << 31)
    return F.floor(((once * F.lit(1103515245).cast("bigint") + 12345) % F.lit(1 << 31)) / 65536).cast("bigint")


#: Steps without a common divisor with 50, so that slots of a picture have different types.
STEPS = [1, 3, 7, 9, 11, 13, 17, 19, 21, 23]


def drawn_objects(keys: DataFrame, size: Column, seed: int) -> DataFrame:
    """Pictures of `size` objects of 50 types without repetition and random boxes, flat along y."""
    key = F.col("pic_id")
    slots = keys.select("pic_id", F.explode(F.sequence(F.lit(1), size.cast("int"))).alias("obj_id"))
    slot = F.col("obj_id").cast("bigint")
    step = F.element_at(F.array(*[F.lit(s) for s in STEPS]), (draw(key, 91, seed) % len(STEPS) + 1).cast("int"))
    kind = (draw(key, 92, seed) + slot * step) % 50 + 1
    at = lambda k, n: draw(key, slot * 8 + k, seed) % n
    x, y, z = at(1, 41), at(3, 41), at(5, 41)
    box = {"x1": x, "x2": x + at(2, 37), "y1": y, "y2": y + at(4, 7), "z1": z, "z2": z + at(6, 37)}
    return _finish(slots, kind.cast("string"), {"type": kind}, {"slot": slot}, box)


def synthetic(spark: SparkSession, sf_dir: str, pictures: int = 10_000, seed: int = 7) -> DataFrame:
    """The simulated collection: `pictures` pictures of 5 to 16 objects, keyed by the first orders."""
    keys = load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("pic_id")).orderBy("pic_id").limit(pictures)
    return drawn_objects(keys, draw(F.col("pic_id"), 90, seed) % 12 + 5, seed)


#: Numbers of relationship kinds in draws; most relationships that a simulated picture states.
KIND_NUMBERS = {"above": 1, "inside": 2, "overlaps": 3}
MOST_STATED = 40


def stated_sample(rels: DataFrame, seed: int, most: int = MOST_STATED) -> DataFrame:
    """(owner_id, a, kind, b): of each picture's relationships a random sample of three to most + 2 of them."""
    number = F.lit(0)
    for kind, n in KIND_NUMBERS.items():
        number = F.when(F.col("kind") == kind, n).otherwise(number)
    by = Window.partitionBy("owner_id").orderBy(draw(F.col("owner_id"), (number * 1024 + F.col("a") * 32 + F.col("b")).cast("bigint"), seed), "a", "kind", "b")
    return rels.withColumn("k", F.row_number().over(by)).where(F.col("k") <= draw(F.col("owner_id"), 93, seed) % most + 3).select("owner_id", "a", "kind", "b")


def nonspatial_relations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(pic_id, a, verb, b), a < b: lines of an order from one supplier or of one brand."""
    line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_shipdate")
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate")
    part = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand")
    rows = line.withColumn("obj_id", F.row_number().over(order)).join(part, "l_partkey").select(F.col("l_orderkey").alias("pic_id"), "obj_id", "l_suppkey", "p_brand")
    other = rows.select("pic_id", F.col("obj_id").alias("b"), F.col("l_suppkey").alias("s2"), F.col("p_brand").alias("b2"))
    pairs = rows.join(other, "pic_id").where("obj_id < b")
    verbs = F.array_compact(F.array(F.when(F.col("l_suppkey") == F.col("s2"), F.lit("same_supplier")), F.when(F.col("p_brand") == F.col("b2"), F.lit("same_brand"))))
    return pairs.select("pic_id", F.col("obj_id").cast("int").alias("a"), F.explode(verbs).alias("verb"), F.col("b").cast("int").alias("b"))
