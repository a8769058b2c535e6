"""Rules compiled to joins: matches, premises under either semantics, violations.

A `facts` frame (nid, attr, key, value) gives a term's equality key and its constant. Under
satisfaction both are the raw value; under entailment the key is the constant if the class
has one and else the class, so entailed equality of two terms is equality of keys.
"""

from __future__ import annotations

import functools
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from verigraph.model import WILD, GraphRule, Literal, PropertyGraph
from verigraph.plans.cut import cut


@dataclass(frozen=True)
class Facts:
    terms: DataFrame  # nid, attr, key, value
    neq_nodes: DataFrame | None = None  # a, b both ways
    neq_terms: DataFrame | None = None  # key, key2 both ways
    neq_consts: DataFrame | None = None  # nid, attr, value
    by_value: bool = True  # two known constants that differ entail an inequality


def raw_facts(g: PropertyGraph) -> Facts:
    return Facts(g.attrs.select("nid", "attr", F.col("value").alias("key"), "value"))


def label_filter(df: DataFrame, column: str, label: str) -> DataFrame:
    return df if label == WILD else df.filter(F.col(column) == label)


def ball(edges: DataFrame, seeds: DataFrame, hops: int) -> DataFrame:
    """Nodes within so many hops of the seeds, either direction."""
    both = edges.select(F.col("src").alias("a"), F.col("dst").alias("b")).unionByName(edges.select(F.col("dst").alias("a"), F.col("src").alias("b"))).distinct()
    near = seeds.select("nid").distinct()
    for _ in range(hops):
        near = near.unionByName(both.join(near.withColumnRenamed("nid", "a"), "a", "left_semi").select(F.col("b").alias("nid"))).distinct()
    return near


def _next(todo: list[tuple[str, str, str]], bound: set[str]) -> int:
    """The edge to join next: one with both ends bound only filters, one followed forward binds an end, one followed backward may fan out."""
    rank = lambda e: 0 if {e[0], e[2]} <= bound else 1 if e[0] in bound else 2 if e[2] in bound else 3
    return min(range(len(todo)), key=lambda i: (rank(todo[i]), i))


def _keyed(df: DataFrame, facts: Facts, v: str, attr: str, name: str) -> DataFrame:
    """Rows whose variable has the term, with its key."""
    return df.join(facts.terms.filter(F.col("attr") == attr).select(F.col("nid").alias(v), F.col("key").alias(name)).distinct(), v)


def _component(g: PropertyGraph, edges: DataFrame, rule: GraphRule, names: list[str], start: DataFrame | None = None, first: str | None = None, facts: Facts | None = None) -> DataFrame:
    """Matches of a connected part of the pattern; with start, a frame that binds `first`, those that grow from its rows.

    With facts, terms that the premise equates are joined along with the edges, so that edges
    into one node are paired by these terms and not all with all.
    """
    labels, todo = rule.pattern.labels, [e for e in rule.pattern.edges if e[0] in names]
    if not todo:
        nodes = label_filter(g.nodes, "label", labels[names[0]]).select(F.col("nid").alias(names[0]))
        return nodes if start is None else start.join(nodes, names[0])
    out, bound = start, {first} if start is not None else set()
    while todo:
        s, e, d = todo.pop(_next(todo, bound))
        step = label_filter(label_filter(label_filter(edges, "elabel", e), "slabel", labels[s]), "dlabel", labels[d])
        step = step.filter("src = dst").select(F.col("src").alias(s)) if s == d else step.select(F.col("src").alias(s), F.col("dst").alias(d))
        step = step.distinct() if e == WILD else step
        keys = sorted(bound & {s, d})
        for i, lit in enumerate(rule.premise if facts is not None and out is not None else ()):
            ends = {lit.x: lit.attr, lit.y: lit.attr2}
            new = [v for v in ends if v in {s, d} - bound]
            if lit.kind == "term" and lit.op == "=" and len(new) == 1 and ends.keys() - set(new) <= bound:
                old = next(v for v in ends if v != new[0])
                out, step = _keyed(out, facts, old, ends[old], f"_e{i}"), _keyed(step, facts, new[0], ends[new[0]], f"_e{i}")
                keys.append(f"_e{i}")
        out = step if out is None else out.join(step, keys).drop(*[k for k in keys if k.startswith("_e")])
        bound |= {s, d}
    return out


def _told(rule: GraphRule, facts: Facts | None, names: list[str]) -> tuple[str, DataFrame] | tuple[None, None]:
    """A variable that the premise binds to a constant, and the nodes that have it: the pattern grows from these."""
    for lit in rule.premise if facts is not None else ():
        if lit.kind == "const" and lit.op == "=" and lit.x in names:
            return lit.x, facts.terms.filter((F.col("attr") == lit.attr) & (F.col("value") == lit.const)).select(F.col("nid").alias(lit.x)).distinct()
    return None, None


def _grown(g: PropertyGraph, edges: DataFrame, rule: GraphRule, names: list[str], facts: Facts | None, touch: DataFrame | None, deal) -> DataFrame:
    """Matches of one part of the pattern. With touch those with a touched node, grown from each variable in turn."""
    if touch is not None:
        hot = touch.select("nid").distinct()
        starts = [(v, hot.select(F.col("nid").alias(v))) for v in names]
    else:
        v, told = _told(rule, facts, names)
        if v is None and deal is None:
            return _component(g, edges, rule, names, facts=facts)
        v = v or names[0]
        starts = [(v, told if told is not None else label_filter(g.nodes, "label", rule.pattern.labels[v]).select(F.col("nid").alias(v)))]
    if deal is not None:
        starts = [(v, deal(df, "partial")) for v, df in starts]
    out = [_component(g, edges, rule, names, df, v) for v, df in starts]
    out = out[0] if len(out) == 1 else functools.reduce(DataFrame.unionByName, out).dropDuplicates(names)
    return out if deal is None else deal(out, "candidates")


def _attach(df: DataFrame, facts: Facts, terms: list[tuple[str, str]], how: str = "inner", keys: bool = True) -> DataFrame:
    for x, a in terms:
        side = facts.terms.filter(F.col("attr") == a).select(F.col("nid").alias(x), *[F.col("key").alias(f"{x}.{a}")] * keys, F.col("value").alias(f"{x}.{a}="))
        df = df.join(side, x, how)
    return df


def _c(name: str) -> Column:
    return F.col(f"`{name}`")


def _hold(df: DataFrame, lit: Literal, facts: Facts) -> DataFrame:
    """Rows where a premise literal holds; all its terms are attached."""
    if lit.kind == "id":
        if lit.op == "=":
            return df.filter(_c(lit.x) == _c(lit.y))
        if facts.neq_nodes is None:
            return df.filter(_c(lit.x) != _c(lit.y))
        return df.join(facts.neq_nodes.select(F.col("a").alias(lit.x), F.col("b").alias(lit.y)), [lit.x, lit.y], "left_semi")
    left, value = f"{lit.x}.{lit.attr}", _c(f"{lit.x}.{lit.attr}=")
    if lit.kind == "const":
        if lit.op == "=":
            return df.filter(value == lit.const)
        if facts.neq_consts is None:
            return df.filter(value != lit.const)
        known = facts.neq_consts.filter((F.col("attr") == lit.attr) & (F.col("value") == lit.const)).select(F.col("nid").alias(lit.x)).distinct()
        told = df.join(known, lit.x, "left_semi")
        return told.unionByName(df.join(known, lit.x, "left_anti").filter(value != lit.const)) if facts.by_value else told
    right = f"{lit.y}.{lit.attr2}"
    if lit.op == "=":
        return df.filter(_c(left) == _c(right))
    differ = value != _c(right + "=")
    if facts.neq_terms is None:
        return df.filter(differ)
    told = df.join(facts.neq_terms.withColumnsRenamed({"key": "_k", "key2": "_k2"}), (_c(left) == F.col("_k")) & (_c(right) == F.col("_k2")), "left_semi")
    return told.unionByName(df.filter(differ)).distinct() if facts.by_value else told


def match(g: PropertyGraph, rule: GraphRule, facts: Facts | None = None, touch: DataFrame | None = None, edges: DataFrame | None = None, deal=None) -> DataFrame:
    """Homomorphic matches, a column per variable; with facts only those whose premise holds.

    touch keeps matches with a variable among these nodes; a pattern that hangs together then
    grows from them edge by edge and nothing else is joined. deal(df, stage) places bindings
    on workers before they are completed ("partial") and checked ("candidates").
    """
    edges = g.labelled_edges() if edges is None else edges
    parts = rule.pattern.components()
    near = touch if len(parts) == 1 else None
    premise = rule.premise if facts is not None else ()
    pending, out = list(premise), None
    for names in parts:
        df = _grown(g, edges, rule, names, facts, near, deal)
        if facts is not None:
            terms = sorted({t for lit in premise for t in lit.terms() if t[0] in names})
            absent_ok = {t for lit in premise if lit.op == "!=" and facts.neq_consts is not None for t in lit.terms()}
            df = _attach(df, facts, [t for t in terms if t not in absent_ok])
            df = _attach(df, facts, [t for t in terms if t in absent_ok], "left")
            for lit in [x for x in pending if x.vars <= set(names)]:
                df = _hold(df, lit, facts)
                pending.remove(lit)
        if out is None:
            out, bound = df, set(names)
            continue
        keys = []
        for lit in [x for x in pending if x.op == "=" and x.y and len(x.vars & bound) == 1 and x.vars & set(names)]:
            keys.append(_c(lit.x) == _c(lit.y) if lit.kind == "id" else _c(f"{lit.x}.{lit.attr}") == _c(f"{lit.y}.{lit.attr2}"))
            pending.remove(lit)
        out = out.join(df, functools.reduce(lambda a, b: a & b, keys)) if keys else out.crossJoin(df)
        bound |= set(names)
    for lit in pending:
        out = _hold(out, lit, facts)
    names = [v for v, _ in rule.pattern.nodes]
    if touch is not None and near is None:
        hot = touch.select(F.col("nid").alias("_t")).distinct()
        kept = [out.join(hot.withColumnRenamed("_t", v), v, "left_semi") for v in names]
        out = functools.reduce(DataFrame.unionByName, kept).dropDuplicates(names)
    return out


def _truth(lit: Literal) -> Column:
    """Whether a consequence literal holds on raw values; an absent attribute makes it false."""
    if lit.kind == "id":
        return _c(lit.x) == _c(lit.y) if lit.op == "=" else _c(lit.x) != _c(lit.y)
    left = _c(f"{lit.x}.{lit.attr}=")
    right = F.lit(lit.const) if lit.kind == "const" else _c(f"{lit.y}.{lit.attr2}=")
    return F.coalesce(left == right if lit.op == "=" else left != right, F.lit(False))


def violations(g: PropertyGraph, rules: list[GraphRule], focus: DataFrame | None = None, edges: DataFrame | None = None) -> DataFrame:
    """(rule, match, failed): matches that satisfy the premise but not the whole consequence. edges: its labelled edges, if they are at hand."""
    facts, edges, out = raw_facts(g), g.labelled_edges() if edges is None else edges, []
    for rule in rules:
        df = match(g, rule, facts, focus, edges)
        have = {t for lit in rule.premise for t in lit.terms()}
        df = _attach(df, facts, sorted({t for lit in rule.consequence for t in lit.terms()} - have), "left", keys=False)
        failed = F.filter(F.array(*[F.when(~_truth(x), F.lit(str(x))) for x in rule.consequence] or [F.lit("forbidden")]), lambda x: x.isNotNull())
        names = sorted(v for v, _ in rule.pattern.nodes)
        shown = F.concat_ws(";", *[F.concat(F.lit(v + "="), _c(v)) for v in names])
        out.append(df.select(F.lit(rule.name).alias("rule"), shown.alias("match"), failed.alias("failed")).filter(F.size("failed") > 0))
    return functools.reduce(DataFrame.unionByName, out)


def satisfies(g: PropertyGraph, rules: list[GraphRule], focus: DataFrame | None = None, edges: DataFrame | None = None) -> bool:
    return cut(violations(g, rules, focus, edges).limit(1), "violation").isEmpty()
