"""Cut points of iterative plans in storage that all executors share."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; a folder of our own only where that is unset."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _own:
        _own[app] = "file://" + tempfile.mkdtemp(prefix="verigraph-")
    return _own[app]


#: Shuffle files go as soon as the write that needed them has ended, not when the driver happens to collect its garbage.
CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def _set(spark: SparkSession, wanted: dict[str, str]):
    """These settings of the session for a while."""
    had = dict(spark.conf.getAll)
    for k, v in wanted.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k in wanted:
            spark.conf.set(k, had[k]) if k in had else spark.conf.unset(k)


def measured_broadcasts(spark: SparkSession):
    """Joins that run meanwhile broadcast a side by its size in a shuffle and not by that of its files.

    Ids and repeated values take many times their share of a compressed file in memory, and
    the driver holds every table that is broadcast; what is found small when run is still sent.
    """
    by_file, by_run = "spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold"
    return _set(spark, {by_file: "-1", by_run: dict(spark.conf.getAll).get(by_run, spark.conf.get(by_file))})


def cut(df: DataFrame, label: str = "cut", by: tuple[str, ...] = ()) -> DataFrame:
    """df written to shared storage and read back: later plans start from its files. With `by`, a folder per value of these.

    A checkpointed frame would carry the constraints of its plan along, and these double with
    every superstep; files carry none, are read by column, and have true sizes.
    """
    path = f"{shared_root(df.sparkSession)}/verigraph/{label}-{uuid.uuid4().hex}"
    with _set(df.sparkSession, {CLEAN: "true"}):
        again = df.select("*")  # a plan of its own: shuffles of df stay for whoever runs it again
        (again.write.partitionBy(*by) if by else again.write).parquet(path, compression="zstd")
    out = df.sparkSession.read.schema(df.schema).parquet(path).select(*df.columns)
    out._cut_at = path
    return out


def stored(g):
    """A property graph as tables in shared storage, so that no later plan derives it again."""
    return type(g)(cut(g.nodes, "nodes"), cut(g.edges, "edges"), cut(g.attrs, "attrs"))


def release(*frames: DataFrame | None) -> None:
    """Drop the files of cut frames that nothing reads any more."""
    for df in frames:
        if path := getattr(df, "_cut_at", None):
            spark = df.sparkSession
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


@atexit.register
def _sweep() -> None:
    for root in _own.values():
        shutil.rmtree(root.removeprefix("file://"), ignore_errors=True)
