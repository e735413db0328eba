"""What the training-data operators share: scratch tables, Arrow helpers and partition counts."""

from __future__ import annotations

import atexit
import ctypes
import os
import shutil
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


_local: list[str] = []
_open: list[list[str]] = []


def importable(spark: SparkSession) -> None:
    """Python workers find this package where the driver found it, if that path exists for them."""
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    env = spark.sparkContext.environment
    if root not in env.get("PYTHONPATH", "").split(os.pathsep):
        env["PYTHONPATH"] = os.pathsep.join(x for x in (env.get("PYTHONPATH", ""), root) if x)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    importable(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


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


def materialise(df: DataFrame, name: str, keep: bool = False) -> DataFrame:
    """Write df to the shared folder and read it back: lineage ends here, and a lost executor loses nothing. Inside
    temporary() the table goes at its end, unless it is to be kept."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
    if _open and not keep:
        _open[-1].append(path)
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def discard(df: DataFrame | None) -> None:
    """Delete what materialise() wrote for df, when nothing reads it any more."""
    if path := vars(df).pop("scratch_path", None) if df is not None else None:
        delete(df.sparkSession, path)


@contextmanager
def temporary(spark: SparkSession) -> Iterator[None]:
    """Intermediate tables written inside are deleted at the end: what was made of them must be stored by then."""
    _open.append([])
    try:
        yield
    finally:
        for path in _open.pop():
            delete(spark, path)


def clear_scratch(spark: SparkSession) -> None:
    """Delete all intermediate tables of this application: for callers that have stored or collected their results."""
    delete(spark, scratch_root(spark))


def parts_for(spark: SparkSession, rows: int, per_part: int) -> int:
    """How many partitions hold `rows` at `per_part` each, never under the session's shuffle width."""
    return max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-rows // per_part))


def heavy_from(rows: int) -> int:
    """Rows of one key beyond which it is dealt apart from the others: at most 10,000 keys, or rows / 1,000,000 on
    larger inputs, can have more, so these are fit to broadcast; all other keys are fit for one task."""
    return min(max(rows // 10_000, 200), 1_000_000)


def trim_memory() -> None:
    """Give freed memory back: Python workers outlive their tasks, and what one stage held would burden the next."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def text_batches(batches: Iterator[pa.RecordBatch], limit: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """Arrow batches cut so that their buffers stay near `limit` bytes (a single larger row stays whole)."""
    try:
        for batch in batches:
            n = batch.num_rows
            if n and batch.nbytes > limit:
                step = max(1, int(n * limit / batch.nbytes))
                for i in range(0, n, step):
                    yield batch.slice(i, step)
            elif n:
                yield batch
    finally:
        trim_memory()


def non_null_text(col: str = "text"):
    return F.coalesce(F.col(col).cast("string"), F.lit(""))
