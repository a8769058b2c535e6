"""Even split of premise combinations over workers by mixed-radix numbers."""

from __future__ import annotations

import functools
from operator import mul

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from verigraph.plans.cut import cut

#: Facts of a list that meet those of another at once.
CHUNK = 512


def slot(indices: list[Column], sizes: list[Column], p: int) -> Column:
    """Worker of a combination: its indices as digits of a mixed-radix number, modulo p."""
    number = functools.reduce(lambda acc, x: acc * x[1] + x[0], zip(indices, sizes, strict=True), F.lit(0).cast("long"))
    return F.pmod(number, F.lit(p)).cast("int")


def numbered(df: DataFrame, key: str, salt_parts: int = 64) -> DataFrame:
    """df with a dense index from 0 by key order: ranges are counted first, so no task sorts all rows."""
    parts = df.repartitionByRange(salt_parts, key).withColumn("_p", F.spark_partition_id())
    counts = parts.groupBy("_p").agg(F.count("*").alias("n"))
    base = counts.withColumn("base", F.sum("n").over(Window.orderBy("_p")) - F.col("n")).select("_p", "base")
    own = Window.partitionBy("_p").orderBy(key)
    return parts.join(F.broadcast(base), "_p").withColumn("idx", F.col("base") + F.row_number().over(own) - 1).drop("_p", "base")


def balanced_combinations(lists: list[DataFrame], p: int, chunk: int = CHUNK, tasks: int = 64) -> DataFrame:
    """All combinations of facts (nid) from the lists with their worker; the product is what the premise asks for.

    Lists meet as chunks of so many facts, and each task takes the combinations of chunks apart,
    so it makes rows in one loop; the first list's chunks are dealt over the tasks.
    """
    out, sizes = None, [df.count() for df in lists]
    for i, df in enumerate(lists):
        side = numbered(df.select(F.col("nid").alias(f"f{i}")), f"f{i}").withColumnRenamed("idx", f"i{i}")
        packed = side.groupBy(F.floor(F.col(f"i{i}") / F.lit(chunk)).alias(f"k{i}")).agg(F.collect_list(F.struct(f"f{i}", f"i{i}")).alias(f"c{i}"))
        out = packed.repartition(tasks, "k0").select("c0") if out is None else out.crossJoin(packed.select(f"c{i}"))
    for i in range(len(lists)):
        out = out.select("*", F.explode(f"c{i}").alias(f"r{i}")).drop(f"c{i}")
    out = out.select(*[f"r{i}.{x}{i}" for i in range(len(lists)) for x in "fi"])
    w = slot([F.col(f"i{i}") for i in range(len(lists))], [F.lit(n) for n in sizes], p)
    return out.withColumn("worker", w)  # the product is not shuffled: its rows say where they belong


def dealt(df: DataFrame, p: int, how: str = "balanced", seed: int = 11) -> DataFrame:
    """The rows of df on p workers. "balanced": by dense numbers modulo p, so loads differ by one; "random": with the home of their first node."""
    first = df.columns[0]
    if how == "balanced":
        placed = numbered(df, first, max(p, 8)).withColumn("worker", F.pmod("idx", F.lit(p)).cast("int")).drop("idx")
    else:
        placed = df.withColumn("worker", F.pmod(F.xxhash64(first, F.lit(seed)), F.lit(p)).cast("int"))
    return placed.repartition(p, "worker")


class Workers:
    """Places partial matches and candidates of a chase on p workers, and counts the rows each gets.

    One row per worker, rule and stage reaches the driver.
    """

    def __init__(self, p: int, how: str = "balanced"):
        self.p, self.how, self.at, self.loads = p, how, (0, ""), []

    def __call__(self, df: DataFrame, stage: str) -> DataFrame:
        placed = cut(dealt(df.drop("worker"), self.p, self.how), "placed")
        for r in placed.groupBy("worker").agg(F.count("*").alias("n")).collect():
            self.loads.append((*self.at, stage, r["worker"], r["n"]))
        return placed.drop("worker")

    def balance(self, stage: str | None = None) -> list[tuple[int, float, int]]:
        """(superstep, largest over mean load, rows) of all rules together."""
        out = []
        for step in sorted({x[0] for x in self.loads}):
            load = dict.fromkeys(range(self.p), 0)
            for s, _, at, w, n in self.loads:
                if s == step and stage in (None, at):
                    load[w] += n
            if total := sum(load.values()):
                out.append((step, max(load.values()) * self.p / total, total))
        return out


def combinations(sizes: list[int]) -> int:
    return functools.reduce(mul, sizes, 1)
