"""Noise, truth samples, focus sets and generated graphs: pure functions of table and seed."""

from __future__ import annotations

import functools

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from verigraph.model import PropertyGraph

#: The attributes that copy a neighbour's value, and so may be corrupted.
COPIES = {
    "nation": ("region_name",), "customer": ("nation_name",), "supplier": ("nation_name",), "part": ("brand_name",),
    "order": ("cust_name", "cust_segment"), "line": ("item_no", "brand_name", "supp_name"),
}
DUPLICATED = ("nation", "customer", "supplier", "order", "part")


def draw(seed: int, *cols: str | Column) -> Column:
    """A number below 10 000 from the md5 of the columns and the seed; DuckDB computes the same."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *cols, F.lit(str(seed)))), 1, 8), 16, 10).cast("long") % 10000


def _falls(err: float, seed: int, *cols: str | Column) -> Column:
    return draw(seed, *cols) < int(err * 10000)


def drawn(g: PropertyGraph, err: float, seed: int = 42) -> PropertyGraph:
    """The graph with those cells alone that noise of this share may reach: no other cell is changed by it."""
    return PropertyGraph(g.nodes, g.edges, g.attrs.filter(_falls(err, seed, "nid", "attr")))


def inject_values(g: PropertyGraph, err: float, seed: int = 42, copies: dict[str, tuple[str, ...]] | None = None) -> tuple[PropertyGraph, DataFrame]:
    """The graph with a share of copied cells replaced by the value of the next node in md5 order; the log (nid, attr, old, new)."""
    pairs = [(l, a) for l, at in (copies or COPIES).items() for a in at]
    wanted = g.nodes.sparkSession.createDataFrame(pairs, "label string, attr string")
    # nodes none of whose cells is drawn have nothing to join
    some = [(F.col("label") == l) & functools.reduce(lambda x, y: x | y, [_falls(err, seed, "nid", F.lit(a)) for a in at]) for l, at in (copies or COPIES).items()]
    of = g.nodes.filter(functools.reduce(lambda x, y: x | y, some))
    hit = g.attrs.filter(F.col("attr").isin(*sorted({a for _, a in pairs})) & _falls(err, seed, "nid", "attr")).join(of, "nid").join(F.broadcast(wanted), ["label", "attr"])
    # the next value in md5 order among the hit cells of the attribute, so no task sorts a whole attribute
    ring = Window.partitionBy("label", "attr").orderBy(F.md5(F.concat_ws("|", "nid", F.lit(str(seed)))), "nid")
    new = hit.withColumn("new", F.coalesce(F.lead("value").over(ring), F.first("value").over(ring))).filter("new <> value")
    log = new.select("nid", "attr", F.col("value").alias("old"), "new")
    return PropertyGraph(g.nodes, g.edges, logged(g.attrs, log, err, seed, copies)), log


def logged(attrs: DataFrame, log: DataFrame, err: float, seed: int = 42, copies: dict[str, tuple[str, ...]] | None = None) -> DataFrame:
    """The cells after the changes of such a log. Only cells that are drawn can be in it, so the others pass without a join."""
    names = sorted({a for at in (copies or COPIES).values() for a in at})
    hit = F.coalesce(F.col("attr").isin(*names) & _falls(err, seed, "nid", "attr"), F.lit(False))
    changed = attrs.filter(hit).join(log.select("nid", "attr", "new"), ["nid", "attr"], "left").select("nid", "attr", F.coalesce("new", "value").alias("value"))
    return attrs.filter(~hit).select("nid", "attr", "value").unionByName(changed)


def inject_duplicates(g: PropertyGraph, dup: float, seed: int = 42, labels: tuple[str, ...] = DUPLICATED) -> tuple[PropertyGraph, DataFrame]:
    """Copies `nid#dup` of a share of entities with attributes and outgoing edges; half of the incoming edges move to the copy. The log (nid, copy)."""
    of = g.nodes.filter(F.col("label").isin(*labels)).withColumn("d", draw(seed, "nid"))
    least = of.groupBy("label").agg(F.min(F.struct("d", "nid")).alias("m"))
    chosen = of.join(least, "label").filter((F.col("d") < int(dup * 10000)) | (F.col("nid") == F.col("m.nid"))).select("nid", F.concat("nid", F.lit("#dup")).alias("copy"))
    nodes = g.nodes.unionByName(g.nodes.join(chosen, "nid").select(F.col("copy").alias("nid"), "label"))
    attrs = g.attrs.unionByName(g.attrs.join(chosen, "nid").select(F.col("copy").alias("nid"), "attr", "value"))
    moved = F.conv(F.substring(F.md5(F.concat_ws("|", "src", "elabel", "dst", F.lit(str(seed)))), 1, 8), 16, 10).cast("long") % 2 == 1
    into = g.edges.join(chosen.select(F.col("nid").alias("dst"), "copy"), "dst", "left")
    into = into.select("src", "elabel", F.when(F.col("copy").isNotNull() & moved, F.col("copy")).otherwise(F.col("dst")).alias("dst"))
    out = into.join(chosen.select(F.col("nid").alias("src"), "copy"), "src").select(F.col("copy").alias("src"), "elabel", "dst")
    return PropertyGraph(nodes, into.unionByName(out), attrs), chosen


def sample_truth(clean: DataFrame, share: float, seed: int = 7) -> DataFrame:
    """A share of cells (nid, attr, value) by md5 threshold."""
    return clean.filter(draw(seed, "nid", "attr") < int(share * 10000)).select("nid", "attr", "value")


def sample_focus(violating: DataFrame, size: int, seed: int) -> DataFrame:
    """So many nodes among those of the detected errors (nid), by md5 order."""
    return violating.select("nid").distinct().orderBy(F.md5(F.concat_ws("|", "nid", F.lit(str(seed)))), "nid").limit(size)


def synth_graph(spark: SparkSession, n: int, m: int | None = None, labels: int = 100, attrs: int = 5, consts: int = 200, seed: int = 1) -> PropertyGraph:
    """n nodes, m edges (2n by default), `attrs` attributes a node, drawn from an alphabet of labels and constants."""
    m = 2 * n if m is None else m
    pick = lambda k, *c: F.pmod(F.xxhash64(*c, F.lit(seed)), F.lit(k)).cast("string")
    base = spark.range(n).withColumn("nid", F.concat(F.lit("g:"), "id"))
    nodes = base.select("nid", F.concat(F.lit("L"), pick(labels, "id", F.lit("l"))).alias("label"))
    edges = spark.range(m).select(F.concat(F.lit("g:"), pick(n, "id", F.lit("s"))).alias("src"), F.concat(F.lit("E"), pick(labels, "id", F.lit("e"))).alias("elabel"), F.concat(F.lit("g:"), pick(n, "id", F.lit("d"))).alias("dst")).distinct()
    cells = base.select("nid", "id", F.explode(F.sequence(F.lit(0), F.lit(attrs - 1))).alias("i"))
    cells = cells.select("nid", F.concat(F.lit("A"), F.pmod(F.xxhash64("id", F.lit(seed)) + F.col("i"), F.lit(labels)).cast("string")).alias("attr"), pick(consts, "id", "i").alias("value"))
    return PropertyGraph(nodes, edges, cells)


def subgraph(g: PropertyGraph, factor: float, seed: int = 3) -> PropertyGraph:
    """The nodes below an md5 threshold and the edges between them."""
    nodes = g.nodes.filter(draw(seed, "nid") < int(factor * 10000))
    edges = g.edges.join(nodes.select(F.col("nid").alias("src")), "src", "left_semi").join(nodes.select(F.col("nid").alias("dst")), "dst", "left_semi")
    return PropertyGraph(nodes, edges, g.attrs.join(nodes.select("nid"), "nid", "left_semi"))
