"""Accuracy and cost measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from verigraph.model import PropertyGraph


def changed_cells(dirty: PropertyGraph, repaired: PropertyGraph) -> DataFrame:
    """(nid, attr, value): cells whose value a repair set and that differ from the dirty graph's."""
    old = dirty.attrs.select("nid", "attr", F.col("value").alias("old"))
    return repaired.attrs.filter("value is not null").join(old, ["nid", "attr"], "left").filter("not (value <=> old)").select("nid", "attr", "value")


def value_counts(changed: DataFrame, gold: DataFrame, errors: DataFrame) -> DataFrame:
    """One row: fixes, true fixes, errors, errors fixed. gold (nid, attr, value), errors (nid, attr)."""
    right = gold.select("nid", "attr", F.col("value").alias("gold"))
    judged = changed.join(right, ["nid", "attr"], "left").withColumn("ok", F.coalesce(F.col("value") == F.col("gold"), F.lit(False)))
    a = judged.agg(F.count("*").alias("n_fixes"), F.coalesce(F.sum(F.col("ok").cast("long")), F.lit(0)).alias("n_true"))
    b = errors.select("nid", "attr").distinct().join(judged.filter("ok").select("nid", "attr", "ok").distinct(), ["nid", "attr"], "left").agg(F.count("*").alias("n_errors"), F.count("ok").alias("n_fixed"))
    return a.crossJoin(b)  # one row each


def entity_counts(classes: DataFrame, duplicates: DataFrame) -> DataFrame:
    """One row of pair counts by class sizes, no pair is made. classes (node, rep), duplicates (nid, copy)."""
    gold = classes.join(duplicates.select(F.col("copy").alias("node"), "nid"), "node", "left").select("node", "rep", F.coalesce("nid", "node").alias("entity"))
    two = lambda n: F.sum(F.col(n) * (F.col(n) - 1) / 2).cast("long")
    matched = classes.groupBy("rep").agg(F.count("*").alias("n")).agg(F.coalesce(two("n"), F.lit(0)).alias("n_fixes"))
    true = gold.groupBy("rep", "entity").agg(F.count("*").alias("n")).agg(F.coalesce(two("n"), F.lit(0)).alias("n_true"))
    return matched.crossJoin(true).crossJoin(duplicates.agg(F.count("*").alias("n_errors"))).withColumn("n_fixed", F.col("n_true"))


def scores(counts: DataFrame) -> DataFrame:
    """precision, recall and f of such a row, rounded to six places; no fix at all has precision 1."""
    p = F.when(F.col("n_fixes") == 0, 1.0).otherwise(F.col("n_true") / F.greatest(F.col("n_fixes"), F.lit(1)))
    r = F.when(F.col("n_errors") == 0, 1.0).otherwise(F.col("n_fixed") / F.greatest(F.col("n_errors"), F.lit(1)))
    f = F.when(p + r == 0, 0.0).otherwise(2 * p * r / (p + r))
    return counts.select("*", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(f, 6).alias("f"))


def false_matches(classes: DataFrame, duplicates: DataFrame) -> DataFrame:
    return entity_counts(classes, duplicates).select((F.col("n_fixes") - F.col("n_true")).alias("n_false"))


def improvement(a: list[float], b: list[float]) -> float:
    """Mean relative gain of a over b in percent."""
    gains = [(x - y) / y * 100 for x, y in zip(a, b, strict=True) if y]
    return sum(gains) / len(gains) if gains else 0.0


def timed(fn: Callable[[], object], runs: int = 3, limit: float = 9000.0) -> float | None:
    """Mean seconds; None if a run takes longer than the limit."""
    took = []
    for _ in range(runs):
        began = time.time()
        fn()
        took.append(time.time() - began)
        if took[-1] > limit:
            return None
    return sum(took) / len(took)


def speedup(seconds: dict[int, float]) -> dict[int, float]:
    least = min(seconds)
    return {p: seconds[least] / s for p, s in seconds.items()}
