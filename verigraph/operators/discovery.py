"""Rule discovery by growing patterns and literals with enough support."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from verigraph.model import GraphRule, Literal, Pattern, PropertyGraph, parse_rule
from verigraph.plans.cut import cut
from verigraph.plans.matching import match


def triples(g: PropertyGraph) -> DataFrame:
    """(slabel, elabel, dlabel, support): distinct sources of every labelled edge type."""
    return g.labelled_edges().groupBy("slabel", "elabel", "dlabel").agg(F.count_distinct("src").alias("support"))


def constants(g: PropertyGraph, min_share: float = 0.2) -> DataFrame:
    """(label, attr, value, n, total): single-node literals that hold on a share of a label's nodes."""
    total = g.nodes.groupBy("label").agg(F.count("*").alias("total"))
    counted = g.attrs.join(g.nodes, "nid").groupBy("label", "attr", "value").agg(F.count("*").alias("n"))
    return counted.join(total, "label").filter(F.col("n") >= F.col("total") * min_share)


def variable_literals(g: PropertyGraph, min_confidence: float = 1.0) -> DataFrame:
    """(slabel, elabel, dlabel, attr1, attr2, support, held): attributes equal across an edge."""
    e = g.labelled_edges()
    left = e.join(g.attrs.select(F.col("nid").alias("src"), F.col("attr").alias("attr1"), F.col("value").alias("v")), "src")
    right = g.attrs.select(F.col("nid").alias("dst"), F.col("attr").alias("attr2"), F.col("value").alias("w"))
    both = left.join(right, "dst").groupBy("slabel", "elabel", "dlabel", "attr1", "attr2")
    out = both.agg(F.count_distinct("src").alias("support"), F.sum((F.col("v") == F.col("w")).cast("long")).alias("held"), F.count("*").alias("n"))
    return out.filter(F.col("held") >= F.col("n") * min_confidence).drop("n")


def node_rules(g: PropertyGraph, min_support: int, min_confidence: float, min_share: float = 0.2) -> DataFrame:
    """(label, attr1, value1, attr2, value2, support): a frequent constant of a node that goes with another one."""
    often = constants(g, min_share).select("label", "attr", "value", F.col("n").alias("n"))
    held = g.attrs.join(g.nodes, "nid").join(often, ["label", "attr", "value"]).select("nid", "label", "attr", "value", "n")
    left, right = held.toDF("nid", "label", "attr1", "value1", "n"), held.drop("n").toDF("nid", "label", "attr2", "value2")
    both = left.join(right, ["nid", "label"]).filter("attr1 <> attr2").groupBy("label", "attr1", "value1", "attr2", "value2").agg(F.count("*").alias("support"), F.max("n").alias("n"))
    return both.filter((F.col("support") >= min_support) & (F.col("support") >= F.col("n") * min_confidence)).drop("n")


def conditional_literals(g: PropertyGraph, min_support: int, min_confidence: float, min_share: float = 0.2) -> DataFrame:
    """(slabel, elabel, dlabel, attr1, attr2, attr, value, support): literals across an edge that hold where its source has a frequent constant, and not without."""
    e, whole = g.labelled_edges(), variable_literals(g, 0.0).select("slabel", "elabel", "dlabel", "attr1", "attr2", "support", "held")
    weak = whole.join(variable_literals(g, min_confidence).select("slabel", "elabel", "dlabel", "attr1", "attr2"), ["slabel", "elabel", "dlabel", "attr1", "attr2"], "left_anti").filter(F.col("held") >= min_support)
    cells = lambda end, a, v: g.attrs.select(F.col("nid").alias(end), F.col("attr").alias(a), F.col("value").alias(v))
    open_ = e.join(F.broadcast(weak.select("slabel", "elabel", "dlabel", "attr1", "attr2")), ["slabel", "elabel", "dlabel"])  # a row an attribute pair of the schema
    open_ = open_.join(cells("src", "attr1", "v"), ["src", "attr1"]).join(cells("dst", "attr2", "w"), ["dst", "attr2"])
    often = constants(g, min_share).select(F.col("label").alias("slabel"), "attr", "value")
    given = open_.join(cells("src", "attr", "value"), "src").filter("attr <> attr1").join(often, ["slabel", "attr", "value"])
    out = given.groupBy("slabel", "elabel", "dlabel", "attr1", "attr2", "attr", "value").agg(F.count_distinct("src").alias("support"), F.sum((F.col("v") == F.col("w")).cast("long")).alias("held"), F.count("*").alias("n"))
    return out.filter((F.col("support") >= min_support) & (F.col("held") >= F.col("n") * min_confidence)).drop("held", "n")


def context_keys(g: PropertyGraph, min_support: int) -> DataFrame:
    """(slabel, elabel, dlabel, attr, support): attributes whose values no two sources of an edge type into one node share; nodes with a single source say nothing."""
    e = g.labelled_edges()
    shared = e.groupBy("slabel", "elabel", "dlabel", "dst").agg(F.min("src").alias("a"), F.max("src").alias("b")).filter("a <> b").select("slabel", "elabel", "dlabel", "dst")
    held = e.join(shared, ["slabel", "elabel", "dlabel", "dst"]).join(g.attrs.select(F.col("nid").alias("src"), "attr", "value"), "src")
    each = held.groupBy("slabel", "elabel", "dlabel", "dst", "attr", "value").agg(F.count_distinct("src").alias("n"))
    out = each.groupBy("slabel", "elabel", "dlabel", "attr").agg(F.max("n").alias("most"), F.sum("n").alias("support"))
    return out.filter((F.col("most") == 1) & (F.col("support") >= min_support)).drop("most")


def _far_literals(g: PropertyGraph, pattern: Pattern, new: str, found: DataFrame, min_confidence: float) -> list[tuple[str, str, str]]:
    """(variable, attr1, attr2): equalities between the variable that a pattern grew by and those it is not tied to by an edge."""
    tied, out = {s if d == new else d for s, _, d in pattern.edges if new in (s, d)}, []
    cells = lambda v, a, x: g.attrs.select(F.col("nid").alias(v), F.col("attr").alias(a), F.col("value").alias(x))
    for v, _ in pattern.nodes:
        if v != new and v not in tied:
            both = found.select(v, new).distinct().join(cells(v, "attr1", "p"), v).join(cells(new, "attr2", "q"), new).groupBy("attr1", "attr2")
            held = both.agg(F.sum((F.col("p") == F.col("q")).cast("long")).alias("held"), F.count("*").alias("n")).filter((F.col("held") > 0) & (F.col("held") >= F.col("n") * min_confidence))
            out += [(v, r["attr1"], r["attr2"]) for r in held.orderBy("attr1", "attr2").collect()]  # a row an attribute pair
    return out


def discover_rules(g: PropertyGraph, max_nodes: int = 4, max_edges: int = 8, max_literals: int = 7, min_support: int = 10, min_confidence: float = 1.0) -> list[GraphRule]:
    """Rules level by level, those of most support first.

    Single nodes: constants that go with constants. Edges: equal attributes of their ends, also
    under a constant of the source, and keys in the context of a shared target. Then every
    pattern grows by an edge from one of its nodes as long as distinct matches of its first
    variable reach min_support, which no larger pattern can regain, and gives the equalities
    between its new node and nodes further off. max_literals bounds the consequence of one
    rule; nothing else is cut. Tables that reach the driver have a row per edge type,
    attribute pair or frequent constant: a schema's size.
    """
    found: list[tuple[int, str, Pattern, tuple, tuple]] = []
    single = lambda label: Pattern((("x", label),))
    edge = lambda s, e, d: Pattern((("x", s), ("y", d)), (("x", e, "y"),))
    for r in node_rules(g, min_support, min_confidence).collect():
        found.append((r["support"], "node", single(r["label"]), (Literal("x", r["attr1"], "=", None, None, r["value1"]),), (Literal("x", r["attr2"], "=", None, None, r["value2"]),)))
    alike: dict[tuple, list] = {}
    for r in variable_literals(g, min_confidence).filter(F.col("support") >= min_support).orderBy("attr1", "attr2").collect():
        alike.setdefault((r["slabel"], r["elabel"], r["dlabel"]), []).append((r["support"], Literal("x", r["attr1"], "=", "y", r["attr2"])))
    for key, held in alike.items():
        for i in range(0, len(held), max_literals):  # more equalities than a rule may have are further rules
            part = held[i : i + max_literals]
            found.append((min(n for n, _ in part), "edge", edge(*key), (), tuple(x for _, x in part)))
    for r in conditional_literals(g, min_support, min_confidence).collect():
        found.append((r["support"], "edge", edge(r["slabel"], r["elabel"], r["dlabel"]), (Literal("x", r["attr"], "=", None, None, r["value"]),), (Literal("x", r["attr1"], "=", "y", r["attr2"]),)))
    for r in context_keys(g, min_support).collect():
        both = Pattern((("x", r["slabel"]), ("z", r["dlabel"]), ("y", r["slabel"])), (("x", r["elabel"], "z"), ("y", r["elabel"], "z")))
        found.append((r["support"], "key", both, (Literal("x", r["attr"], "=", "y", r["attr"]),), (Literal("x", None, "=", "y"),)))
    types = [tuple(r)[:3] for r in triples(g).filter(F.col("support") >= min_support).orderBy("slabel", "elabel", "dlabel").collect()]
    edges = cut(g.labelled_edges(), "labelled", ("elabel",))
    level, seen = [edge(*t) for t in types], set()
    while level:
        grown = []
        for pattern in level:
            if len(pattern.nodes) >= max_nodes or len(pattern.edges) >= max_edges:
                continue
            new = f"z{len(pattern.nodes)}"
            for s, e, d in types:
                for v, label in pattern.nodes:
                    if label != s or (v, e) in {(a, b) for a, b, _ in pattern.edges}:
                        continue
                    bigger = Pattern((*pattern.nodes, (new, d)), (*pattern.edges, (v, e, new)))
                    shape = _shape(bigger)
                    if shape in seen:
                        continue
                    seen.add(shape)
                    matches = match(g, GraphRule("grown", bigger), None, None, edges)
                    support = matches.agg(F.count_distinct("x").alias("n")).first()["n"]
                    if support < min_support:
                        continue
                    grown.append(bigger)
                    far = [Literal(w, a, "=", new, b) for w, a, b in _far_literals(g, bigger, new, matches, min_confidence)]
                    found += [(support, "path", bigger, (), tuple(far[i : i + max_literals])) for i in range(0, len(far), max_literals)]
        level = grown
    found.sort(key=lambda r: (-r[0], len(r[2].nodes), str(r[2]), str(r[3]), str(r[4])))
    return [GraphRule(f"R{i + 1}", pattern, premise, then).check() for i, (_, _, pattern, premise, then) in enumerate(found)]


def _shape(p: Pattern) -> tuple:
    """Equal for patterns that grew to one tree in another order: from x, the branches of each node, sorted."""

    def branch(v: str, via: tuple | None) -> tuple:
        near = [(e, True, d, (s, e, d)) for s, e, d in p.edges if s == v] + [(e, False, s, (s, e, d)) for s, e, d in p.edges if d == v]
        return (p.labels[v], tuple(sorted((e, out, branch(w, edge)) for e, out, w, edge in near if edge != via)))

    return branch("x", None)


RULE_ROW = "rule string, kind string, n_nodes int, n_edges int, premise string, consequence string"


def rule_row(r: GraphRule) -> tuple:
    return r.name, r.kind, len(r.pattern.nodes), len(r.pattern.edges), "; ".join(map(str, r.premise)), "; ".join(map(str, r.consequence))


def parsed_table(texts: DataFrame) -> DataFrame:
    """The table of rules from their texts, a column: parsed where the texts are."""

    def parse(frames):
        for f in frames:
            yield pd.DataFrame([rule_row(parse_rule(x)) for x in f.iloc[:, 0]], columns=[x.split()[0] for x in RULE_ROW.split(", ")])

    return texts.mapInPandas(parse, RULE_ROW)


def rule_table(g: PropertyGraph, rules: list[GraphRule]) -> DataFrame:
    return g.nodes.sparkSession.createDataFrame([rule_row(r) for r in rules], RULE_ROW)



