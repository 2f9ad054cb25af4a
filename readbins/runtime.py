"""Session helpers: shared scratch space, lineage cuts and table scans.

Every iterative operator cuts its lineage by writing Parquet below one scratch root.  The root comes from
``spark.checkpoint.dir`` (a folder all executors share); only where that is unset, as in tests on one machine, is a
folder of our own used.
"""

from __future__ import annotations

import atexit
import contextlib
import os
import shutil
import tempfile
import uuid
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

_OWN_ROOT: list[str] = []
_RUN = uuid.uuid4().hex[:12]
#: Shuffle files go when their query ends, not when the driver happens to collect its garbage.
DROP_SHUFFLES = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true"}


def scratch_root(spark: SparkSession) -> str:
    """The shared folder for intermediates, without a trailing slash."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = held.get() if held.isDefined() else None
    if not root:
        if not spark.sparkContext.master.startswith("local["):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        if not _OWN_ROOT:
            _OWN_ROOT.append(tempfile.mkdtemp(prefix="readbins-"))
            atexit.register(shutil.rmtree, _OWN_ROOT[0], ignore_errors=True)
        root = f"file://{_OWN_ROOT[0]}"
    return root.rstrip("/")


def scratch_path(spark: SparkSession, label: str) -> str:
    """A fresh path below the scratch root."""
    return f"{scratch_root(spark)}/readbins/{_RUN}/{label}-{uuid.uuid4().hex[:10]}"


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a scratch path in whatever store it lives."""
    jvm = spark._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def exists(spark: SparkSession, path: str) -> bool:
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    return target.getFileSystem(spark._jsc.hadoopConfiguration()).exists(target)


def nullable(schema: T.StructType) -> T.StructType:
    return T.StructType([T.StructField(f.name, f.dataType, True) for f in schema.fields])


def reread(spark: SparkSession, path: str, schema: T.StructType) -> DataFrame:
    return spark.read.schema(nullable(schema)).parquet(path)


def reread_part(spark: SparkSession, path: str, schema: T.StructType) -> DataFrame:
    """Like ``reread`` for one folder of a partitioned write, which is missing where it got no rows."""
    return reread(spark, path, schema) if exists(spark, path) else spark.createDataFrame([], nullable(schema))


def file_sizes(spark: SparkSession, path: str) -> list[int]:
    """Bytes of the data files in ``path``, from the listing alone."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    store = target.getFileSystem(spark._jsc.hadoopConfiguration())
    if not store.exists(target):
        return []
    return [s.getLen() for s in store.listStatus(target) if s.getPath().getName().startswith("part-")]


def cut(df: DataFrame, label: str, path: str | None = None) -> DataFrame:
    """Writes ``df`` as Parquet and returns the scan of it: a bounded plan that survives lost executors."""
    spark = df.sparkSession
    path = path or scratch_path(spark, label)
    with settings(spark, **DROP_SHUFFLES):
        df.write.mode("overwrite").parquet(path)
    return reread(spark, path, df.schema)


@contextlib.contextmanager
def settings(spark: SparkSession, **conf: str) -> Iterator[None]:
    """Settings of the session while a block runs."""
    before = {k: spark.conf.get(k, None) for k in conf}
    try:
        for k, v in conf.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def write_parts(df: DataFrame, path: str, by: str) -> None:
    """Writes ``df`` by the few values of ``by``, in a folder each, without a sort by it; its shuffles are removed at once."""
    with settings(df.sparkSession, **{"spark.sql.maxConcurrentOutputFileWriters": "8", **DROP_SHUFFLES}):
        df.write.mode("overwrite").partitionBy(by).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def default_parallelism(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def local_path(path: str) -> str | None:
    """The path without its scheme if it is on a mounted file system."""
    if path.startswith("file:"):
        return "/" + path[5:].lstrip("/")
    return path if path.startswith("/") and os.sep == "/" else None


_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Sends this package to the Python workers of the session, once, so that no executor needs it installed."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    home = os.path.dirname(os.path.abspath(__file__))
    folder = tempfile.mkdtemp(prefix="readbins-code-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    packed = shutil.make_archive(os.path.join(folder, "readbins"), "zip", os.path.dirname(home), os.path.basename(home))
    spark.sparkContext.addPyFile(packed)
    _SHIPPED.add(app)
