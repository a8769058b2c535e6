"""Shared helpers: tables, cut points in shared storage, word windows and their hashes."""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are runs of anything but the six ASCII white-space characters.
SPACE = r"[\x20\x09-\x0D]+"

_own: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder all executors share; one of our own only where the session names none."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    key = spark.sparkContext.applicationId
    if key not in _own:
        _own[key] = "file://" + tempfile.mkdtemp(prefix="verigraph-shared-")
    return _own[key]


def _remove(spark: SparkSession, path: str) -> None:
    jvm = spark._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


#: Rows in an Arrow batch while a cut is made: whole texts are long, and workers keep what they once took.
ARROW_ROWS = "1000"


def cut(df: DataFrame, label: str = "cut") -> DataFrame:
    """Write df to the shared folder and read it back: lineage ends at replicated files.

    Shuffle files that only led to it become unreachable and are freed at once.
    """
    spark, key = df.sparkSession, "spark.sql.execution.arrow.maxRecordsPerBatch"
    path = f"{shared_root(spark)}/verigraph/{label}-{uuid.uuid4().hex}"
    before = spark.conf.get(key)
    spark.conf.set(key, ARROW_ROWS)
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(key, before)
    spark._jvm.System.gc()
    out = spark.read.schema(df.schema).parquet(path)
    out._cut_at = path
    return out


def release(*frames: DataFrame) -> None:
    """Drop the files of cut frames that nothing reads any more."""
    for df in frames:
        if path := getattr(df, "_cut_at", None):
            _remove(df.sparkSession, path)


@atexit.register
def _sweep() -> None:
    import shutil

    for root in _own.values():
        shutil.rmtree(root.removeprefix("file://"), ignore_errors=True)


def words_column(text) -> "F.Column":
    """The words of a text column, joined by one space (null: empty)."""
    return F.trim(F.regexp_replace(F.coalesce(text, F.lit("")), SPACE, " "))


#: Stands for a line feed in lined_words(); white space, so no word has it.
MARK = "\x0b"


def lined_words(text) -> "F.Column":
    """The words of a text column as an array; a word after line feeds has as many MARKs before it."""
    out = F.coalesce(text, F.lit(""))
    for white in "\t\x0b\x0c\r":
        out = F.replace(out, F.lit(white), F.lit(" "))
    out = F.replace(out, F.lit("\n"), F.lit(" " + MARK))
    for of, by in ((" ", "\t\n"), ("\n\t", ""), ("\t\n", " "), (MARK + " ", MARK)):
        out = F.replace(out, F.lit(of), F.lit(by))
    return F.split(F.ltrim(F.rtrim(out, F.lit(" " + MARK)), F.lit(" ")), " ")


def lined_text(words) -> "F.Column":
    """An array of lined_words() as text: words joined by one space, or by the line feeds before them."""
    joined = F.ltrim(F.array_join(words, " "), F.lit(MARK))
    return F.replace(F.replace(joined, F.lit(" " + MARK), F.lit(MARK)), F.lit(MARK), F.lit("\n"))


def word_count(text) -> "F.Column":
    """Number of words of a text column."""
    joined = words_column(text)
    return F.when(joined == "", F.lit(0)).otherwise(
        F.octet_length(joined) - F.octet_length(F.replace(joined, F.lit(" "), F.lit(""))) + 1
    ).cast("long")


def free_name(df: DataFrame, name: str) -> str:
    """The name with underscores before it until no column of df, in any case, has it."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def even_parts(n_bytes: int, each: int, least: int) -> int:
    return max(least, -(-int(n_bytes) // each))


# --- word windows on numpy ------------------------------------------------------------

_ODD = 0x9E3779B97F4A7C15 | 1
_INV = pow(_ODD, -1, 1 << 64)
_BYTE = np.random.default_rng(20240601).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_pow = np.ones(1, np.uint64)
_inv = np.ones(1, np.uint64)


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_pow) < n:
        size = 1 << int(n - 1).bit_length()
        for name, by in (("_pow", _ODD), ("_inv", _INV)):
            steps = np.full(size, by, np.uint64)
            steps[0] = 1
            globals()[name] = np.cumprod(steps)
    return _pow, _inv


def mix64(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xFF51AFD7ED558CCD)
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(0xC4CEB9FE1A85EC53)
    return h ^ (h >> np.uint64(33))


def utf8_words(text: str | None, lower: bool = False) -> bytes:
    """The words in UTF-8, joined by one space; lower-cases only A-Z."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    return b" ".join((raw.lower() if lower else raw).split())


class Windows:
    """Hashes of runs of k consecutive words of one text, from one prefix-sum pass over its bytes."""

    def __init__(self, joined: bytes):
        self.bytes = np.frombuffer(joined, np.uint8)
        size = len(self.bytes)
        gaps = np.flatnonzero(self.bytes == 32)
        self.n = len(gaps) + 1 if size else 0
        self.starts = np.concatenate(([0], gaps + 1)) if size else np.zeros(0, np.int64)
        self.ends = np.concatenate((gaps, [size])) if size else np.zeros(0, np.int64)
        power, self._back = _powers(size + 1)
        self._sum = np.zeros(size + 1, np.uint64)
        np.cumsum(_BYTE[self.bytes] * power[:size], out=self._sum[1:])

    def hashes(self, k: int, at: np.ndarray | None = None) -> np.ndarray:
        """Of the windows of k words that start at the words `at` (all by default)."""
        if at is None:
            at = np.arange(max(0, self.n - k + 1))
        s, e = self.starts[at], self.ends[at + (k - 1)]
        return mix64((self._sum[e] - self._sum[s]) * self._back[s])

    def shingles(self, k: int) -> np.ndarray:
        """The distinct window hashes; with fewer than k words the whole sequence is one."""
        return np.unique(self.hashes(min(k, self.n))) if self.n else np.zeros(0, np.uint64)


# --- connected components -------------------------------------------------------------


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, comp): the smallest node reachable, for the nodes that edges touch.

    Alternates neighbour minima with pointer jumping, so the number of rounds follows the
    logarithm of the longest path. Every round ends at files in shared storage.
    """
    both = cut(
        edges.select(F.col(a).alias("x"), F.col(b).alias("y")).unionByName(edges.select(F.col(b).alias("x"), F.col(a).alias("y"))).distinct(),
        "edges",
    )
    label = cut(both.groupBy("x").agg(F.min("y").alias("m")).select(F.col("x").alias("node"), F.least("x", "m").alias("comp")), "label")
    while True:
        near = both.join(label.select(F.col("node").alias("y"), F.col("comp").alias("c")), "y").groupBy("x").agg(F.min("c").alias("m"))
        step = label.join(near.withColumnRenamed("x", "node"), "node").select("node", "comp", F.least("comp", "m").alias("to"))
        up = label.select(F.col("node").alias("to"), F.col("comp").alias("top"))
        new = cut(step.join(up, "to", "left").select("node", F.col("comp").alias("old"), F.coalesce("top", "to").alias("comp")), "label")
        moved = not new.filter("old <> comp").isEmpty()
        release(label)
        label = new
        if not moved:
            out = label.select("node", "comp")
            out._cut_at = label._cut_at
            release(both)
            return out
