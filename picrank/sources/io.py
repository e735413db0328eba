"""Reading and writing tables, picture meta-data and posting tables."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Column types that pictures and queries rely on, by table.
EXPECTED = {
    "lineitem": {"l_orderkey": "bigint", "l_partkey": "bigint", "l_quantity": "double", "l_linenumber": "int"},
    "orders": {"o_orderkey": "bigint", "o_custkey": "bigint", "o_totalprice": "double"},
    "part": {"p_partkey": "bigint", "p_type": "string", "p_size": "int"},
    "events": {"user_id": "bigint", "event_type": "string"},
    "pages": {"page_id": "bigint", "html": "string"},
}

_local: list[str] = []
_open: list[list[str]] = []

RELS = T.StructType([T.StructField("owner_id", T.LongType()), T.StructField("a", T.IntegerType()), T.StructField("kind", T.StringType()), T.StructField("b", T.IntegerType())])


def importable(spark: SparkSession) -> None:
    """Python workers find this package where the driver found it, if that path exists for them."""
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (env.get("PYTHONPATH", ""), root) if x)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; its types are checked before any job runs."""
    importable(spark)
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    kinds = dict(df.dtypes)
    for column, kind in EXPECTED.get(name, {}).items():
        if kinds.get(column) != kind:
            raise TypeError(f"{name}.{column} is {kinds.get(column)}, not {kind}")
    return df


POSTINGS = "type_a string, type_b string, pic_id long, oid_a int, oid_b int, is_essential boolean, kind string"
#: Keys of postings that go into a scan's filters, at most.
PUSHED = 2000


def read_metadata(spark: SparkSession, path: str, fmt: str = "json", schema: T.StructType = RELS) -> DataFrame:
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def write_metadata(df: DataFrame, path: str, fmt: str = "json", mode: str = "errorifexists") -> None:
    writer = df.write.mode(mode)
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)


def write_postings(postings: DataFrame, path: str, files: int | None = None) -> None:
    """Postings by kind, ordered by (type_a, type_b, pic_id) inside files, so a lookup reads few row groups."""
    order = ["type_a", "type_b", "pic_id"]
    spread = postings.repartitionByRange(*([files] if files else []), "kind", *order)
    spread.sortWithinPartitions("kind", *order).write.mode("overwrite").partitionBy("kind").parquet(path)


def write_bucketed_postings(postings: DataFrame, name: str, buckets: int) -> None:
    """As a table bucketed by picture: joins with an assignment bucketed alike need no shuffle of postings."""
    postings.write.mode("overwrite").partitionBy("kind").bucketBy(buckets, "pic_id").sortBy("type_a", "type_b", "pic_id").saveAsTable(name)


def prune_postings(postings: DataFrame, keys: DataFrame) -> DataFrame:
    """postings, at least those of keys (type_a, kind, type_b): up to PUSHED keys go into the scan as filters on the
    partition and on the sorted columns, so row groups of other lists are not read."""
    few = keys.select("type_a", "kind", "type_b").distinct().limit(PUSHED + 1).collect()
    if len(few) > PUSHED:
        return postings
    for column in ("kind", "type_a", "type_b"):
        postings = postings.where(F.col(column).isin(sorted({r[column] for r in few if r[column] is not None})))
    return postings


def read_postings(spark: SparkSession, path: str, keys: DataFrame | None = None) -> DataFrame:
    """Stored postings, all of them or the lists of keys (type_a, kind, type_b)."""
    postings = spark.read.schema(POSTINGS).parquet(path)
    if keys is None:
        return postings
    return prune_postings(postings, keys).join(small(keys.select("type_a", "kind", "type_b").distinct()), ["type_a", "kind", "type_b"], "left_semi")


def scratch_root(spark: SparkSession) -> str:
    """A folder of this application in the shared one that the cluster names. Where none is named, a local one on a
    local master, which goes when the process ends; on a cluster that is an error."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return f"{root.rstrip('/')}/picrank-{spark.sparkContext.applicationId}"
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    if not _local:
        _local.append(tempfile.mkdtemp(prefix="picrank-"))
        atexit.register(shutil.rmtree, _local[0], ignore_errors=True)
    return f"file://{_local[0]}"


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder; inside temporary() it goes at its end."""
    path = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
    if _open:
        _open[-1].append(path)
    return path


def stored(df: DataFrame, name: str) -> DataFrame:
    """df written to the shared folder and read back: what is used many times is made once, and lineage ends here."""
    path = scratch_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def discard(df: DataFrame) -> None:
    """Delete what stored() wrote for df, when nothing reads it any more."""
    if path := vars(df).pop("scratch_path", None):
        delete(df.sparkSession, path)


@contextmanager
def temporary(spark: SparkSession) -> Iterator[None]:
    """Tables stored inside are deleted at the end: what was made of them must be collected or written by then."""
    _open.append([])
    try:
        yield
    finally:
        for path in _open.pop():
            delete(spark, path)


#: Rows up to which a query-sized table is sent to every task; larger ones are left to the planner.
BROADCAST_ROWS = 200_000


def small(df: DataFrame, rows: int | None = None) -> DataFrame:
    """df, marked for broadcast if it has at most BROADCAST_ROWS rows; they are counted unless the caller knows."""
    rows = df.limit(BROADCAST_ROWS + 1).count() if rows is None else rows
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def drain(df: DataFrame) -> None:
    """Run the whole plan and keep nothing."""
    df.write.format("noop").mode("overwrite").save()
