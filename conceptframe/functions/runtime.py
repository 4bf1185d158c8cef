"""Session services: shared scratch tables that cut lineage, and size-checked broadcasts."""

from __future__ import annotations

import ctypes
import functools
import gc
import operator
import os
import tempfile
import uuid
import zipfile

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_LOCAL_SCRATCH: dict[str, str] = {}
_SHIPPED: set[str] = set()
_SCRATCH_PATH = "_scratch_path"


def scratch_root(spark: SparkSession) -> str:
    """The shared folder named by spark.checkpoint.dir; a temporary one only in local mode."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL_SCRATCH:
        _LOCAL_SCRATCH[app] = "file://" + tempfile.mkdtemp(prefix="scratch-")
    return _LOCAL_SCRATCH[app]


def scratch_path(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder, removed when the application ends."""
    path = f"{scratch_root(spark)}/tables/{name}-{uuid.uuid4().hex}"
    jvm = spark._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(target)
    return path


def materialize(df: DataFrame, name: str = "step") -> DataFrame:
    """Write df once to the shared folder and read it back: later plans start from files that
    outlive any executor, and columns not asked for are pruned."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.parquet(path)
    table = spark.read.schema(df.schema).parquet(path)
    table.__dict__[_SCRATCH_PATH] = path
    return table


def discard(*tables: DataFrame) -> None:
    """Delete materialized tables that no later step reads."""
    for df in tables:
        path = df.__dict__.pop(_SCRATCH_PATH, None)
        if path:
            target = df.sparkSession._jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(target, True)


def release(spark: SparkSession) -> None:
    """Let Spark remove the shuffle files of finished steps now: it does so when the driver's collector
    finds them unused, which may otherwise take longer than the disks last."""
    gc.collect()
    spark._jvm.java.lang.System.gc()


def _row_bytes(df: DataFrame):
    """About what a row takes: the bytes of texts, 16 a scalar, 24 and 16 an element of a collection."""
    each = {"string": F.octet_length, "binary": F.octet_length}
    parts = []
    for name, kind in df.dtypes:
        c = F.col(f"`{name}`")
        many = kind.startswith(("array", "map"))
        parts.append(F.coalesce(each[kind](c), F.lit(0)) if kind in each else 24 + 16 * F.greatest(F.size(c), F.lit(0)) if many else F.lit(16 if not kind.startswith("struct") else 64))
    return functools.reduce(operator.add, parts).cast("long")


def is_small(df: DataFrame, max_rows: int = 50_000, max_bytes: int = 64 << 20) -> bool:
    """Whether a count proves that df has at most max_rows rows of at most max_bytes together.

    df should be materialized; at most max_rows + 1 rows are looked at."""
    n, size = df.limit(max_rows + 1).agg(F.count("*"), F.sum(_row_bytes(df))).first()
    return n <= max_rows and (size or 0) <= max_bytes


def broadcast_if_small(df: DataFrame, max_rows: int = 50_000, max_bytes: int = 64 << 20) -> DataFrame:
    """Broadcast hint if df is_small; otherwise a hint for a shuffled join, as Spark goes by the size of the
    files, which for many like rows may be small too."""
    return F.broadcast(df) if is_small(df, max_rows, max_bytes) else df.hint("merge")


def ship_package(spark: SparkSession) -> None:
    """Send this package to the Python workers once per application, so that functions find it there."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    home = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    archive = os.path.join(tempfile.mkdtemp(prefix="package-"), f"{os.path.basename(home)}.zip")
    with zipfile.ZipFile(archive, "w") as packed:
        for folder, _, names in os.walk(home):
            for name in names:
                if name.endswith(".py"):
                    full = os.path.join(folder, name)
                    packed.write(full, os.path.relpath(full, os.path.dirname(home)))
    spark.sparkContext.addPyFile(archive)
    _SHIPPED.add(app)


#: Rows and bytes of an Arrow batch: a batch lies in memory several times on either side, and the JVM keeps
#: what its threads once needed outside the heap.
_BATCH_LIMITS = {"spark.sql.execution.arrow.maxRecordsPerBatch": 1024, "spark.sql.execution.arrow.maxBytesPerBatch": 4 << 20}


def _return_memory() -> None:
    """Give freed memory back to the system: a Python worker outlives its task, and what it holds adds to the next one's."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def arrow_map(df: DataFrame, run, schema: str) -> DataFrame:
    """mapInArrow whose function may use this package; for DataFrame.transform. Batches are kept small."""
    ship_package(df.sparkSession)
    for name, most in _BATCH_LIMITS.items():
        now = df.sparkSession.conf.get(name).rstrip("b")
        if not (now.isdigit() and 0 < int(now) <= most):
            df.sparkSession.conf.set(name, str(most))

    def whole_task(batches):
        yield from run(batches)
        _return_memory()

    return df.mapInArrow(whole_task, schema)
