"""Session helpers: building a local session, and cutting lineage through the shared folder."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager, nullcontext

from pyspark.sql import DataFrame, SparkSession


def build(master: str = "local[8]", partitions: int = 8, **conf: str) -> SparkSession:
    """A session with the engine's defaults, for tests, the bench and scripts; queries take the session they are given."""
    builder = (
        SparkSession.builder.master(master)
        .appName("linkforge")
        .config("spark.sql.shuffle.partitions", str(partitions))
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.adaptive.skewJoin.enabled", "true")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", os.environ.get("LINKFORGE_DRIVER_MEMORY", "8g"))
        .config("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    )
    for key, value in conf.items():
        builder = builder.config(key.replace("__", "."), value)
    spark = builder.getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, else one below the warehouse (a local session, all in one process: below the temporary folder)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if master.startswith("local[") or master == "local":
        return f"file://{tempfile.gettempdir()}/linkforge-shared-{os.getuid()}"
    return spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/_linkforge_shared"


_written: list[str] = []


def shared_path(spark: SparkSession, label: str) -> str:
    """A new path of its own below the shared folder."""
    path = f"{shared_dir(spark)}/linkforge-{label}-{uuid.uuid4().hex}"
    _written.append(path)
    return path


#: Whether Spark deletes the shuffle files of an execution at its end.
_FREE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def freeing_shuffles(spark: SparkSession) -> Iterator[None]:
    """What is written or collected inside leaves no shuffle files behind, so that disk is for one execution's and not for all."""
    before = spark.conf.get(_FREE, None)
    spark.conf.set(_FREE, "true")
    try:
        yield
    finally:
        spark.conf.unset(_FREE) if before is None else spark.conf.set(_FREE, before)


def materialize(df: DataFrame, label: str = "cut", free: bool = False) -> DataFrame:
    """Write df as Parquet below the shared folder and read it back: the lineage is cut, and a lost executor loses nothing.
    With free, the shuffle files of the write go at its end."""
    spark = df.sparkSession
    path = shared_path(spark, label)
    with freeing_shuffles(spark) if free else nullcontext():
        df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def cleanup(spark: SparkSession) -> int:
    """Delete what shared_path() has handed out so far; call it when no result built on those tables is needed any more."""
    jvm, n = spark.sparkContext._jvm, 0
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    while _written:
        path = jvm.org.apache.hadoop.fs.Path(_written.pop())
        n += bool(path.getFileSystem(conf).delete(path, True))
    return n
