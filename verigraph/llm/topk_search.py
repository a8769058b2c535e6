"""Exact top-k inner products by a three-phase uniform threshold.

The coordinates are split into groups, each a list of partial scores. Phase one gathers the
best partial scores of every list over one tile of candidates a query, whatever their number,
and resolves them; a query's k-th best so far is a safe cutoff. Phase two hands each query
its cutoff and reads the lists in order: by the norms of the groups still to come an entry
that cannot reach the cutoff is closed, and later groups are multiplied for open candidates
only. An entry that reaches the cutoff has in one list at least an equal share of it, so such
entries suffice. Phase three resolves them exactly. Queries meet candidates in tiles of
bounded size, a task each; a tile returns k rows a query.

Defined results: vectors that are null, empty, or hold null or non-finite components take no
part; lengths that differ do not meet; ties go to the smaller id; rows that repeat an id are
candidates each, but never for a query of that id, which is the least of their vectors; an empty table gives an empty result.
"""

from __future__ import annotations

import functools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from verigraph.llm.common import cut, release

QUERY_TILE, ROW_TILE = 512, 8192
SCHEMA = "query_id long, vec_id long, score long"


def spans(dim: int, groups: int) -> list[tuple[int, int]]:
    at = [round(i * dim / groups) for i in range(groups + 1)]
    return [(a, b) for a, b in zip(at, at[1:], strict=False) if b > a]


def exact_kind(q: np.ndarray, c: np.ndarray) -> type:
    """The number type whose sums of products are exact here: doubles as long as they are, else 64-bit integers."""
    big = q.shape[1] * float(np.abs(q).max(initial=1)) * float(np.abs(c).max(initial=1)) >= 2.0**53
    return np.int64 if big else np.float64


def partial_scores(q: np.ndarray, c: np.ndarray, groups: int) -> list[np.ndarray]:
    """Integer score matrices of the coordinate groups."""
    kind = exact_kind(q, c)
    return [(q[:, a:b].astype(kind) @ c[:, a:b].astype(kind).T).astype(np.int64) for a, b in spans(q.shape[1], groups)]


def open_scores(q: np.ndarray, c: np.ndarray, cutoffs: np.ndarray, groups: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(columns, total, some): candidates still open after all groups, their scores, and whether a list holds a query's share of its cutoff.

    A candidate is closed for a query when its partial score and the product of the norms of
    the remaining groups stay below the cutoff; groups are multiplied for columns open to some query.
    """
    kind, parts = exact_kind(q, c), spans(q.shape[1], groups)
    cols = np.arange(len(c))
    total = np.zeros((len(q), len(c)), kind)
    some = np.zeros((len(q), len(c)), bool)
    norm = lambda x, a: np.sqrt((x[:, a:].astype(np.float64) ** 2).sum(1))
    for n, (a, b) in enumerate(parts):
        s = q[:, a:b].astype(kind) @ c[cols, a:b].astype(kind).T
        total, some = total + s, some | (s >= cutoffs[:, None] / len(parts))
        if n + 1 < len(parts):
            reach = total + norm(q, b)[:, None] * norm(c[cols], b)[None, :] * (1 + 1e-9) + 1 + np.abs(total) * 1e-12
            kept = np.flatnonzero((reach >= cutoffs[:, None]).any(0))
            cols, total, some = cols[kept], total[:, kept], some[:, kept]
    return cols, total.astype(np.int64), some


def _best(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k best of one row, ties by id."""
    if len(scores) > k:
        bar = np.partition(scores, len(scores) - k)[len(scores) - k]
        pool = np.flatnonzero(scores >= bar)
    else:
        pool = np.arange(len(scores))
    return pool[np.lexsort((ids[pool], -scores[pool]))][:k]


def _tile(frame: pd.DataFrame, k: int, groups: int, second: bool) -> pd.DataFrame:
    asks, rows = frame[frame["side"] == 0], frame[frame["side"] == 1]
    out: list[tuple[int, int, int]] = []
    if len(asks) and len(rows):
        q, c, ids = np.stack(asks["v"].to_numpy()), np.stack(rows["v"].to_numpy()), rows["id"].to_numpy()
        if second:  # a query without a cutoff has no bar
            cutoffs = asks["cutoff"].astype("float64").fillna(-np.inf).to_numpy()
            cols, total, some = open_scores(q, c, cutoffs, groups)
            some |= np.isneginf(cutoffs)[:, None]
        else:
            lists = partial_scores(q, c, groups)
            cols, total = np.arange(len(c)), sum(lists)
        for i, query in enumerate(asks["id"].to_numpy()):
            other = np.flatnonzero(ids[cols] != query)
            if second:
                other = other[some[i, other] & (total[i, other] >= cutoffs[i])]
            else:
                other = np.unique(np.concatenate([other[_best(s[i, other], ids[other], k)] for s in lists]))
            for j in _best(total[i, other], ids[cols[other]], k):
                out.append((int(query), int(ids[cols[other[j]]]), int(total[i, other[j]])))
    return pd.DataFrame(out, columns=["query_id", "vec_id", "score"]).astype("int64")


def top_k(queries: DataFrame, rows: DataFrame, k: int = 5, groups: int = 4) -> DataFrame:
    """query_id, rank, vec_id, score: the k best rows for every query. Both frames: id long, v array<long>."""
    tiled = lambda df, size: df.withColumn("dim", F.size("v")).join(
        df.groupBy(F.size("v").alias("dim")).agg(F.ceil(F.count("*") / F.lit(size)).cast("int").alias("tiles")), "dim"
    ).withColumn("t", F.pmod(F.xxhash64("id"), F.col("tiles")).cast("int"))
    asks, data = tiled(queries.groupBy("id").agg(F.min("v").alias("v")), QUERY_TILE), tiled(rows, ROW_TILE)
    n_asks, n_rows = (x.select("dim", "tiles").distinct().withColumnRenamed("tiles", n) for x, n in ((asks, "qt"), (data, "rt")))
    shape = n_asks.join(n_rows, "dim")
    span = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    a = asks.join(shape, "dim").select("id", "v", F.lit(0).alias("side"), "dim", F.col("t").alias("qi"), span("rt").alias("ri"))
    b = data.join(shape, "dim").select("id", "v", F.lit(1).alias("side"), "dim", F.col("t").alias("ri"), span("qt").alias("qi"))

    # one row a length of vectors, as there are few
    jobs = shape.agg(F.sum(F.col("qt").cast("long") * F.col("rt")).alias("all"), F.sum("qt").alias("first")).first()
    bar = F.lit(None).cast("long")

    def phase(left: DataFrame, right: DataFrame, n: int, second: bool) -> DataFrame:
        both = left.unionByName(right.withColumn("cutoff", bar)).repartition(max(1, n), "dim", "qi", "ri")
        return both.groupBy("dim", "qi", "ri").applyInPandas(functools.partial(_tile, k=k, groups=groups, second=second), SCHEMA)

    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), "vec_id")
    # of the tiles of candidates each tile of queries meets one here: enough for a cutoff, and its cost does not grow with the candidates
    near = lambda df: df.join(shape.select("dim", F.col("rt").alias("_rt")), "dim").filter(F.col("ri") == F.pmod("qi", "_rt")).drop("_rt")
    first = cut(phase(near(a).withColumn("cutoff", bar), near(b), jobs["first"] or 1, False), "lists")
    ranked = first.withColumn("r", F.row_number().over(order)).filter(F.col("r") == k)
    cutoffs = cut(ranked.select(F.col("query_id").alias("id"), F.col("score").alias("cutoff")), "cutoffs")
    best = cut(phase(a.join(cutoffs, "id", "left"), b, jobs["all"] or 1, True), "entries")
    release(first)
    return best.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def whole(vectors: DataFrame, scale: float = 256.0, vec_id: str = "vec_id", embedding: str = "embedding") -> DataFrame:
    """(id, v): every component x as floor(scale * x); vectors that take no part are gone."""
    v = F.col(embedding).cast("array<double>")
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    fit = vectors.filter(F.col(vec_id).isNotNull() & v.isNotNull() & (F.size(v) > 0) & ~F.exists(v, bad))
    return fit.select(F.col(vec_id).cast("long").alias("id"), F.transform(v, lambda x: F.floor(x * scale).cast("long")).alias("v"))


def top_products(vectors: DataFrame, k: int = 5, every: int = 50) -> DataFrame:
    rows = cut(whole(vectors), "whole")
    return top_k(rows.filter(F.pmod("id", F.lit(every)) == 0), rows, k)


ORACLE = """
WITH v AS (SELECT vec_id, list_transform(CAST(embedding AS DOUBLE[]), lambda x: CAST(floor(256 * x) AS BIGINT)) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_dot_product(CAST(q.v AS DOUBLE[]), CAST(c.v AS DOUBLE[])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5"""
