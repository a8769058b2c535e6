"""Property graphs over the given tables."""

from __future__ import annotations

import functools
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from verigraph.model import WILD, GraphRule, PropertyGraph


def _nid(prefix: str, *cols: str | Column) -> Column:
    return F.concat(F.lit(prefix + ":"), F.concat_ws(":", *[(F.col(c) if isinstance(c, str) else c).cast("string") for c in cols]))


def _money(c: str) -> Column:
    return F.col(c).cast("decimal(18,2)").cast("string")


def _when(c: str) -> Column:
    return F.date_format(F.col(c), "yyyy-MM-dd HH:mm:ss.SSSSSS")


def _attrs(df: DataFrame, nid: Column, **cols: Column) -> DataFrame:
    pairs = F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), v.cast("string").alias("value")) for a, v in cols.items()]))
    return df.select(nid.alias("nid"), pairs.alias("p")).select("nid", "p.attr", "p.value").filter(F.col("value").isNotNull())


def _each(df: DataFrame, nid: Column, **cols: Column) -> DataFrame:
    """As _attrs, a select an attribute: filters on cells reach the table, and what no wanted attribute needs is not read."""
    one = [df.select(nid.alias("nid"), F.lit(a).alias("attr"), v.cast("string").alias("value")).filter(F.col("value").isNotNull()) for a, v in cols.items()]
    return functools.reduce(DataFrame.unionByName, one)


@dataclass(frozen=True)
class Scope:
    """Labels of nodes and of edges, and cells (label, attribute) that a question can depend on; None is all."""

    labels: frozenset[str] | None = None
    elabels: frozenset[str] | None = None
    cells: frozenset[tuple[str, str]] | None = None

    @classmethod
    def of(cls, rules: list[GraphRule], cells: set[tuple[str, str]] = frozenset()) -> Scope:
        """What matches and literals of the rules see, and these cells. A wildcard sees all."""
        labels = {l for r in rules for _, l in r.pattern.nodes} | {l for l, _ in cells}
        elabels = {e for r in rules for _, e, _ in r.pattern.edges}
        seen = {(r.pattern.labels[v], a) for r in rules for x in r.premise + r.consequence for v, a in x.terms()}
        wild = WILD in labels
        return cls(None if wild else frozenset(labels), None if WILD in elabels else frozenset(elabels), None if wild else frozenset(seen | set(cells)))

    @classmethod
    def of_cells(cls, cells: dict[str, tuple[str, ...]]) -> Scope:
        """These cells by label, and their nodes."""
        return cls(frozenset(cells), frozenset(), frozenset((l, a) for l, at in cells.items() for a in at))

    def has(self, label: str, attr: str) -> bool:
        return self.cells is None or (label, attr) in self.cells


def _nodes(df: DataFrame, nid: Column, label: str) -> DataFrame:
    return df.select(nid.alias("nid"), F.lit(label).alias("label"))


def _edges(df: DataFrame, src: Column, elabel: str, dst: Column) -> DataFrame:
    return df.select(src.alias("src"), F.lit(elabel).alias("elabel"), dst.alias("dst"))


def _graph(nodes: list[DataFrame], edges: list[DataFrame], attrs: list[DataFrame]) -> PropertyGraph:
    union = functools.partial(functools.reduce, DataFrame.unionByName)
    return PropertyGraph(union(nodes), union(edges), union(attrs))


def commerce(spark: SparkSession, sf_dir: str, scope: Scope | None = None) -> PropertyGraph:
    """Regions to lines; attributes that copy a neighbour's are the ones noise may corrupt.

    With a scope only what it names, every node once: the matches and cells there are those of the whole graph.
    """
    t = {n: spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")}
    c = F.col
    nation = t["nation"].join(t["region"], c("n_regionkey") == c("r_regionkey"))
    customer = t["customer"].join(t["nation"], c("c_nationkey") == c("n_nationkey"))
    supplier = t["supplier"].join(t["nation"], c("s_nationkey") == c("n_nationkey"))
    orders = t["orders"].join(t["customer"].select("c_custkey", "c_name", "c_mktsegment"), c("o_custkey") == c("c_custkey"))
    line = t["lineitem"].join(t["part"].select("p_partkey", "p_brand"), c("l_partkey") == c("p_partkey")).join(t["supplier"].select("s_suppkey", "s_name"), c("l_suppkey") == c("s_suppkey"))
    brand = t["part"].select("p_brand").distinct()
    lid = _nid("l", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(c("l_extendedprice") * 100).cast("long"))
    r, n, cu, s, b, p, o, k = _nid("r", "r_regionkey"), _nid("n", "n_nationkey"), _nid("c", "c_custkey"), _nid("s", "s_suppkey"), _nid("b", "p_brand"), _nid("p", "p_partkey"), _nid("o", "o_orderkey"), _nid("nm", "s_name")
    card = t["supplier"] if scope is None else t["supplier"].select("s_name").distinct()
    has = Scope() if scope is None else scope
    of = _attrs if scope is None else _each
    nodes = [("region", t["region"], r), ("nation", t["nation"], n), ("customer", t["customer"], cu), ("supplier", t["supplier"], s), ("brand", brand, b), ("part", t["part"], p), ("order", t["orders"], o), ("line", t["lineitem"], lid), ("namecard", card, k)]
    edges = [
        ("part_of", t["nation"], n, _nid("r", "n_regionkey")), ("in", t["customer"], cu, _nid("n", "c_nationkey")), ("in", t["supplier"], s, _nid("n", "s_nationkey")),
        ("of_brand", t["part"], p, b), ("placed_by", t["orders"], o, _nid("c", "o_custkey")), ("of_order", t["lineitem"], lid, _nid("o", "l_orderkey")),
        ("of_part", t["lineitem"], lid, _nid("p", "l_partkey")), ("from", t["lineitem"], lid, _nid("s", "l_suppkey")), ("sold_as", line, lid, b), ("named", t["supplier"], s, k),
    ]
    attrs = [
        ("region", t["region"], r, {"name": c("r_name")}), ("nation", nation, n, {"name": c("n_name"), "region_name": c("r_name")}),
        ("customer", customer, cu, {"name": c("c_name"), "segment": c("c_mktsegment"), "bal": _money("c_acctbal"), "nation_name": c("n_name")}),
        ("supplier", supplier, s, {"name": c("s_name"), "bal": _money("s_acctbal"), "nation_name": c("n_name")}), ("brand", brand, b, {"name": c("p_brand")}),
        ("part", t["part"], p, {"no": c("p_partkey"), "name": c("p_name"), "type": c("p_type"), "size": c("p_size"), "price": _money("p_retailprice"), "brand_name": c("p_brand")}),
        ("order", orders, o, {"order_no": c("o_orderkey"), "status": c("o_orderstatus"), "priority": c("o_orderpriority"), "total": _money("o_totalprice"), "date": _when("o_orderdate"), "cust_name": c("c_name"), "cust_segment": c("c_mktsegment")}),
        ("line", line, lid, {"qty": c("l_quantity").cast("long"), "returnflag": c("l_returnflag"), "linestatus": c("l_linestatus"), "item_no": c("l_partkey"), "brand_name": c("p_brand"), "supp_name": c("s_name")}),
        ("namecard", t["supplier"], k, {"name": c("s_name")}),
    ]
    cells = [(df, nid, {a: v for a, v in cols.items() if has.has(label, a)}) for label, df, nid, cols in attrs]
    return _graph(
        [_nodes(df, nid, label) for label, df, nid in nodes if has.labels is None or label in has.labels] or [_nodes(t["region"], r, "region").limit(0)],
        [_edges(df, src, e, dst) for e, df, src, dst in edges if has.elabels is None or e in has.elabels] or [_edges(t["nation"], n, "part_of", n).limit(0)],
        [of(df, nid, **cols) for df, nid, cols in cells if cols] or [_attrs(t["region"], r, name=c("r_name")).limit(0)],
    )


def activity(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    e, cust = spark.read.parquet(f"{sf_dir}/events.parquet"), spark.read.parquet(f"{sf_dir}/customer.parquet")
    named = e.join(cust.select("c_custkey", "c_name"), F.col("user_id") == F.col("c_custkey"), "left")
    nid, c = _nid("e", "event_id"), _nid("c", "c_custkey")
    following = e.select("event_id", F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("to")).filter("to is not null")
    return _graph(
        [_nodes(e, nid, "event"), _nodes(cust, c, "customer")],
        [_edges(e, nid, "by", _nid("c", "user_id")), _edges(following, nid, "next", _nid("e", "to"))],
        [_attrs(named, nid, type=F.col("event_type"), k=F.get_json_object("props", "$.k"), user_name=F.col("c_name")), _attrs(cust, c, name=F.col("c_name"))],
    )


def corpus(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    d, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    nid = _nid("d", "doc_id")
    full = d.join(labels, "doc_id", "left")
    return _graph(
        [_nodes(d, nid, "document"), _nodes(d.select("source").distinct(), _nid("src", "source"), "source"), _nodes(d.select("lang").distinct(), _nid("lang", "lang"), "lang")],
        [_edges(d, nid, "from", _nid("src", "source")), _edges(d, nid, "written_in", _nid("lang", "lang"))],
        [_attrs(full, nid, fingerprint=F.md5("text"), lang=F.col("lang"), n_chars=F.col("n_chars"), quality=F.col("quality"), toxic=F.col("toxic"))],
    )


def web(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    p = spark.read.parquet(f"{sf_dir}/pages.parquet")
    p = p.select(
        "page_id", F.regexp_extract("url", r"^https?://(?:www\.|m\.|blog\.)?([^/]+)", 1).alias("host"), F.regexp_extract("url", r"^https?://[^/]+(/[a-z]+/[0-9]+)", 1).alias("path"),
        F.regexp_extract("url", r"^https?://[^/]+/([a-z]+)/", 1).alias("url_lang"), F.regexp_extract("html", r'<html lang="([a-z]+)"', 1).alias("html_lang"), F.regexp_extract("html", "(?s)<title>(.*?)</title>", 1).alias("title"),
    )
    nid = _nid("w", "page_id")
    return _graph([_nodes(p, nid, "page"), _nodes(p.select("host").distinct(), _nid("h", "host"), "host")], [_edges(p, nid, "on", _nid("h", "host"))], [_attrs(p, nid, html_lang=F.col("html_lang"), url_lang=F.col("url_lang"), path=F.col("path"), title=F.col("title"))])


def dialogue(spark: SparkSession, sf_dir: str) -> PropertyGraph:
    t = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    nid = _nid("t", "conv_id", "turn")
    nxt = t.select("conv_id", "turn", F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn")).alias("to")).filter("to is not null")
    return _graph(
        [_nodes(t, nid, "turn"), _nodes(t.select("conv_id").distinct(), _nid("cv", "conv_id"), "conv")],
        [_edges(nxt, nid, "next", _nid("t", "conv_id", "to")), _edges(t, nid, "in", _nid("cv", "conv_id"))],
        [_attrs(t, nid, role=F.col("role"), conv_no=F.col("conv_id"), text_len=F.length("text"))],
    )


def toy(spark: SparkSession) -> tuple[PropertyGraph, DataFrame]:
    """The running example: a product, two orders, two accounts, a cookie, an address; and its truth."""
    frame = lambda rows, schema: spark.createDataFrame(rows, schema)
    nodes = frame([("p1", "product"), ("o1", "order"), ("o2", "order"), ("a1", "account"), ("a2", "account"), ("s1", "cookie"), ("d1", "address")], "nid string, label string")
    edges = frame([("o1", "purchases", "p1"), ("o2", "purchases", "p1"), ("o1", "recorded_in", "s1"), ("o2", "recorded_in", "s1"), ("o1", "seller", "a1"), ("o2", "buyer", "a2"), ("a1", "at", "d1"), ("a2", "at", "d1")], "src string, elabel string, dst string")
    attrs = frame([("p1", "no", "57761"), ("o1", "item", "39273"), ("o1", "customer", "Allan Fox"), ("o2", "item", "57761"), ("a1", "name", "Allan Fox"), ("a2", "name", "A. Fox")], "nid string, attr string, value string")
    truth = frame([("p1", "no", "57761"), ("o1", "customer", "Allan Fox"), ("a1", "name", "Allan Fox")], "nid string, attr string, value string")
    return PropertyGraph(nodes, edges, attrs), truth


TOY_RULES = (
    "F1: (x:order)-[purchases]->(y:product) | -> x.item = y.no",
    "F2: (s:cookie), (y:order)-[recorded_in]->(s), (z:order)-[recorded_in]->(s) | y.item = z.item -> y.id = z.id",
    "F3: (x:order)-[buyer]->(y:account) | -> x.customer = y.name",
    "F4: (x:address), (z:address), (y:account)-[at]->(x), (w:account)-[at]->(z) | x.id = z.id, y.name = w.name -> y.id = w.id",
    "F5: (x:order)-[buyer]->(y:account), (x)-[seller]->(y) | -> x.is_fraud = \"true\"",
    "F6: (x:account), (y:account) | x.gender = \"male\", y.gender = \"female\" -> x.id != y.id",
)
