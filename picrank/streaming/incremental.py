"""Streams: windows over events, deduplication, and postings that follow their pictures as these grow.

Batch is the reference's own mode; these serve collections that grow. The registered queries read the events table as
a stream of files and run until all of it is taken (availableNow).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..operators.postings import build_postings
from ..operators.relations import extract_relations
from ..sources.io import scratch_path, small, stored
from ..sources.pictures import session_objects

KINDS = ("above", "inside", "overlaps")
POSTINGS = "type_a string, kind string, type_b string, pic_id long, oid_a int, oid_b int, is_essential boolean, batch long"


def event_stream(spark: SparkSession, sf_dir: str, files_per_batch: int = 1) -> DataFrame:
    """events as a stream; ts is cast to a timestamp so that it can carry a watermark."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))


def finish(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run the stream to its end into Parquet in the shared folder and return what it wrote."""
    spark = stream.sparkSession
    path, state = scratch_path(spark, "stream"), scratch_path(spark, "stream-state")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    else:
        stream.writeStream.outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(path)).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def windowed(events: DataFrame, size: str, slide: str | None = None, late: str = "2 hours") -> DataFrame:
    kept = events.withWatermark("ts", late)
    at = F.window("ts", size, slide) if slide else F.window("ts", size)
    return kept.groupBy(at.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str, late: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(events: DataFrame, late: str | None = None) -> DataFrame:
    """Events by the first row of each event_id. With `late`, ids are forgotten that long after their time, and rows that
    come later than that are lost; without it every id stays in state and no row is lost, whatever the order of files."""
    if late is None:
        return events.dropDuplicates(["event_id"])
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


#: Groups into which open pictures are dealt: each has its pictures' counts in one state and takes one call a batch.
BUCKETS = 4096


def open_pictures(events: DataFrame, late: str = "2 hours", buckets: int = BUCKETS) -> DataFrame:
    """(pic_id, n, total, closed) per user and day: counts kept as state until the watermark passes the day. A row comes
    with every batch that touches a picture, and a last one, `closed`, when its day is over.

    A call for each picture would take most of the time, so pictures are dealt into buckets; a bucket's state holds the
    count, the sum and the end of each of its pictures, and times out at the first of these ends.
    """
    none = -(1 << 63)  # stands for the picture of rows without a user or time
    day = events.withColumn("pic_id", F.coalesce(F.col("user_id") * 100 + F.dayofmonth("ts"), F.lit(none))).withWatermark("ts", late)
    dealt = day.select("pic_id", "value", "ts", F.pmod(F.xxhash64("pic_id"), F.lit(buckets)).alias("bucket"))

    def rows(pics: pd.DataFrame, closed: bool) -> pd.DataFrame:
        ids = pics["pic_id"].astype("Int64")
        return pd.DataFrame({"pic_id": ids.mask(ids == none), "n": pics["n"], "total": pics["total"], "closed": closed})

    def step(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        kept = dict(zip(("pic_id", "n", "total", "until"), state.get, strict=True)) if state.exists else {"pic_id": [], "n": [], "total": [], "until": []}
        known = pd.DataFrame({c: pd.Series(list(v), dtype="float64" if c == "total" else "int64") for c, v in kept.items()})
        now = max(state.getCurrentWatermarkMs(), 0)
        new = [] if state.hasTimedOut else [b.groupby("pic_id")["value"].agg(["size", "sum"]) for b in batches]
        if new := [b for b in new if len(b)]:
            got = pd.concat(new).groupby(level=0).sum().reset_index().set_axis(["pic_id", "n", "total"], axis=1)
            before = known[known["pic_id"].isin(got["pic_id"])]
            touched = pd.concat([before[["pic_id", "n", "total"]], got]).groupby("pic_id", as_index=False).sum()
            touched["until"] = now + 86_400_000
            known = known[~known["pic_id"].isin(got["pic_id"])]
            yield rows(touched, False)
        over = known["until"] < now
        if over.any():
            yield rows(known[over], True)
        known = known[~over]
        if new:
            known = pd.concat([known, touched])
        if known.empty:
            state.remove()
        else:
            state.update(tuple(known[c].tolist() for c in ("pic_id", "n", "total", "until")))
            state.setTimeoutTimestamp(int(max(known["until"].min(), now)))

    kept = "pic_id array<bigint>, n array<bigint>, total array<double>, until array<bigint>"
    return dealt.groupBy("bucket").applyInPandasWithState(step, "pic_id long, n long, total double, closed boolean", kept, "update", "EventTimeTimeout")


def late_rows(events: DataFrame, late_seconds: int) -> DataFrame:
    """(batch, n, n_late): of each micro-batch, rows and those more than late_seconds before the latest time of the batches
    before it, which a watermark of that delay drops. Runs the stream to its end."""
    spark = events.sparkSession
    path, state = scratch_path(spark, "late"), scratch_path(spark, "late-state")
    latest: list[float] = []

    def write(batch: DataFrame, number: int) -> None:
        at = F.col("ts").cast("double")
        late = F.lit(False) if not latest else at < max(latest) - late_seconds
        got = batch.agg(F.count("*").alias("n"), F.count_if(late).alias("n_late"), F.max(at).alias("latest")).first()
        spark.createDataFrame([(number, got["n"], got["n_late"])], "batch long, n long, n_late long").write.mode("overwrite").parquet(f"{path}/number={number}")
        if got["latest"] is not None:
            latest.append(got["latest"])

    events.writeStream.option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(write).start().awaitTermination()
    return spark.read.schema("batch long, n long, n_late long").parquet(path).select("batch", "n", "n_late")


def _logged(spark: SparkSession, path: str, schema: T.StructType) -> DataFrame:
    """The events taken so far, by batch and day of month."""
    return spark.read.schema(T.StructType([*schema.fields, T.StructField("batch", T.LongType()), T.StructField("_day", T.IntegerType())])).parquet(f"{path}/events")


def append_postings(events: DataFrame, path: str, state: str) -> None:
    """Postings of all pictures that a micro-batch touches, in a folder per batch: writing one again replaces it.

    A picture's events may come in any order over any number of batches: all events are kept, by day, and each batch
    builds the pictures it touches again from all their events. `current_postings` reads each picture's last version.
    """
    schema = events.schema

    def write(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch.withColumn("_day", F.dayofmonth("ts")).write.mode("overwrite").partitionBy("_day").parquet(f"{path}/events/batch={number}")
        log = _logged(spark, path, schema)
        new = log.where(F.col("batch") == number)
        days = [r["_day"] for r in new.select("_day").distinct().collect()]  # 31 at most, and null
        touched = new.select("user_id", "_day").distinct()
        whole = log.where((F.col("batch") <= number) & (F.col("_day").isin([x for x in days if x is not None]))).join(touched, ["user_id", "_day"], "left_semi")
        objects = session_objects(whole.select(schema.names))
        build_postings(objects, extract_relations(objects, KINDS)).write.mode("overwrite").parquet(f"{path}/postings/batch={number}")

    events.writeStream.option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(write).start().awaitTermination()


def current_postings(spark: SparkSession, path: str, schema: T.StructType) -> DataFrame:
    """Postings of the last version of each picture; `schema` is that of the events."""
    last = _logged(spark, path, schema).groupBy((F.col("user_id") * 100 + F.col("_day")).alias("pic_id")).agg(F.max("batch").alias("batch"))
    return spark.read.schema(POSTINGS).parquet(f"{path}/postings").join(last, ["pic_id", "batch"], "left_semi").drop("batch")


def standing_query(postings: DataFrame, q_entailed: DataFrame) -> DataFrame:
    """New postings that a prepared query asks for, with their weights: a stream-static join with the small side sent out."""
    keys = q_entailed.select("query_id", "rel_ord", "type_a", "kind", "type_b", "weight")
    return postings.join(small(keys), ["type_a", "kind", "type_b"])


# ---------------------------------------------------------------- registered queries


def _dated(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.date_format("start", "yyyy-MM-dd"))


def stream_tumbling(spark, d):
    return _dated(finish(windowed(event_stream(spark, d), "1 day"), "complete"))


def stream_sliding(spark, d):
    return _dated(finish(windowed(event_stream(spark, d), "2 days", "1 day"), "complete"))


def stream_session(spark, d):
    return finish(sessions(event_stream(spark, d), "6 hours"), "complete").select("user_id", "n")


def stream_dedup(spark, d):
    return finish(deduplicated(event_stream(spark, d)).select("event_id", "user_id"))


def stream_incremental_postings(spark, d):
    path, state = scratch_path(spark, "postings"), scratch_path(spark, "postings-state")
    events = event_stream(spark, d)
    append_postings(events, path, state)
    return current_postings(spark, path, events.schema).select("type_a", "kind", "type_b", "pic_id", "oid_a", "oid_b", "is_essential")


def stream_open_pictures(spark, d):
    """The last counts of each user's day."""
    path, state = scratch_path(spark, "open"), scratch_path(spark, "open-state")
    counted = open_pictures(event_stream(spark, d))
    write = lambda df, number: df.write.mode("overwrite").parquet(f"{path}/batch={number}")
    counted.writeStream.outputMode("update").option("checkpointLocation", state).trigger(availableNow=True).foreachBatch(write).start().awaitTermination()
    rows = spark.read.schema(f"{counted.schema.simpleString()[7:-1].replace(':', ' ')}, batch long").parquet(path)
    return rows.groupBy("pic_id").agg(F.max(F.struct("n", "total")).alias("last")).select("pic_id", "last.n", F.round("last.total", 4).alias("total"))


def stream_late_rows(spark, d):
    """Rows and late rows of the whole stream, for a watermark of two hours."""
    return late_rows(event_stream(spark, d), 7200).agg(F.sum("n").alias("n"), F.sum("n_late").alias("n_late"))


def stream_standing_query(spark, d):
    """How many of a standing query's relationships each picture's postings may satisfy, as postings come in: the queries
    are the three user days with most events."""
    objects = session_objects(spark.read.parquet(f"{d}/events.parquet"))
    entries = stored(build_postings(objects, extract_relations(objects, KINDS)), "postings")
    asked = objects.groupBy("pic_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "pic_id").limit(3)
    asked = asked.select("pic_id", F.row_number().over(Window.orderBy(F.desc("n"), "pic_id")).cast("int").alias("query_id"))
    q = entries.join(small(asked, 3), "pic_id").select("query_id", F.monotonically_increasing_id().alias("rel_ord"), "type_a", "kind", "type_b", F.lit(1.0).alias("weight"))
    stream = spark.readStream.schema(entries.schema).option("maxFilesPerTrigger", 1).parquet(entries.scratch_path)
    return finish(standing_query(stream, stored(q, "asked"))).groupBy("query_id", "pic_id").agg(F.count("*").alias("n"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (stream_tumbling, stream_sliding, stream_session, stream_dedup, stream_incremental_postings, stream_open_pictures, stream_late_rows, stream_standing_query)}

_DAY = "time_bucket(INTERVAL 1 DAY, ts)"
ORACLES: dict[str, str] = {
    "stream_tumbling": f"SELECT strftime({_DAY}, '%Y-%m-%d') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "stream_sliding": f"SELECT strftime(start, '%Y-%m-%d') AS start, event_type, count(*) AS n FROM (SELECT unnest([{_DAY}, {_DAY} - INTERVAL 1 DAY]) AS start, event_type FROM events) GROUP BY 1, 2",
    "stream_session": "SELECT user_id, count(*) AS n FROM (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s",
    "stream_dedup": "SELECT event_id, user_id FROM events",
    "stream_late_rows": "SELECT count(*) AS n, CAST(0 AS BIGINT) AS n_late FROM events",  # the table is one file, so nothing comes after it
}
