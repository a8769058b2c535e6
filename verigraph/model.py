"""Graphs, patterns, literals and rules, and the text form of rules."""

from __future__ import annotations

import json
import re
from dataclasses import dataclass, field
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WILD = "_"


@dataclass(frozen=True)
class PropertyGraph:
    """nodes(nid, label), edges(src, elabel, dst), attrs(nid, attr, value): all strings, an absent attribute is an absent row."""

    nodes: DataFrame
    edges: DataFrame
    attrs: DataFrame

    def wide(self, label: str) -> DataFrame:
        """One row per node of a label, one column per attribute."""
        of = self.nodes.filter(F.col("label") == label).select("nid")
        return of.join(self.attrs, "nid", "left").groupBy("nid").pivot("attr").agg(F.first("value", ignorenulls=True))

    def labelled_edges(self) -> DataFrame:
        n = self.nodes
        s, d = n.select(F.col("nid").alias("src"), F.col("label").alias("slabel")), n.select(F.col("nid").alias("dst"), F.col("label").alias("dlabel"))
        return self.edges.join(s, "src").join(d, "dst").select("src", "slabel", "elabel", "dst", "dlabel")


@dataclass(frozen=True)
class Literal:
    """x.A op c, x.A op y.B, or (no attribute) x.id op y.id; op is = or !=."""

    x: str
    attr: str | None
    op: str = "="
    y: str | None = None
    attr2: str | None = None
    const: str | None = None

    @property
    def kind(self) -> str:
        return "id" if self.attr is None else "const" if self.y is None else "term"

    @property
    def vars(self) -> set[str]:
        return {self.x} | ({self.y} if self.y else set())

    def terms(self) -> list[tuple[str, str]]:
        return [] if self.kind == "id" else [(self.x, self.attr)] + ([(self.y, self.attr2)] if self.y else [])

    def renamed(self, m: dict[str, str]) -> Literal:
        return Literal(m.get(self.x, self.x), self.attr, self.op, self.y and m.get(self.y, self.y), self.attr2, self.const)

    def same(self, o: Literal) -> bool:
        flip = Literal(self.y, self.attr2 if self.kind == "term" else None, self.op, self.x, self.attr if self.kind == "term" else None) if self.y else self
        return o in (self, flip)

    def __str__(self) -> str:
        left = f"{self.x}.{self.attr or 'id'}"
        return f"{left} {self.op} " + (f'"{self.const}"' if self.kind == "const" else f"{self.y}.{self.attr2 or 'id'}")


@dataclass(frozen=True)
class Pattern:
    nodes: tuple[tuple[str, str], ...]
    edges: tuple[tuple[str, str, str], ...] = ()

    @property
    def labels(self) -> dict[str, str]:
        return dict(self.nodes)

    def components(self) -> list[list[str]]:
        parent = {v: v for v, _ in self.nodes}

        def top(v: str) -> str:
            return v if parent[v] == v else top(parent[v])

        for s, _, d in self.edges:
            parent[top(s)] = top(d)
        groups: dict[str, list[str]] = {}
        for v, _ in self.nodes:
            groups.setdefault(top(v), []).append(v)
        return list(groups.values())

    def diameter(self) -> int:
        names = [v for v, _ in self.nodes]
        far = {(a, b): 0 if a == b else 99 for a in names for b in names}
        for s, _, d in self.edges:
            far[s, d] = far[d, s] = min(1, far[s, d]) if s != d else 0
        for k, a, b in product(names, repeat=3):
            far[a, b] = min(far[a, b], far[a, k] + far[k, b])
        return max((x for x in far.values() if x < 99), default=0)


@dataclass(frozen=True)
class GraphRule:
    name: str
    pattern: Pattern
    premise: tuple[Literal, ...] = ()
    consequence: tuple[Literal, ...] = ()

    @property
    def kind(self) -> str:
        ids = [x for x in self.premise + self.consequence if x.kind == "id"]
        if any(x.kind == "id" and x.op == "!=" for x in self.consequence) or not self.consequence:
            return "forbidding"
        if len(self.consequence) == 1 and self.consequence[0].kind == "id":
            return "key"
        return "value" if not ids else "mixed"

    def mirror(self) -> dict[str, str] | None:
        """For a key, a swap of its two targets that leaves pattern and premise as they are."""
        if self.kind != "key" or any(x.op != "=" for x in self.premise):
            return None
        a, b = self.consequence[0].x, self.consequence[0].y
        names, labels = [v for v, _ in self.pattern.nodes], self.pattern.labels
        if labels[a] != labels[b] or len(names) > 7:
            return None
        rest = [v for v in names if v not in (a, b)]
        for to in product(names, repeat=len(rest)):
            m = {a: b, b: a} | dict(zip(rest, to, strict=True))
            if any(m.get(m[v]) != v or labels[m[v]] != labels[v] for v in names):
                continue
            edges = set(self.pattern.edges)
            if {(m[s], e, m[d]) for s, e, d in edges} != edges:
                continue
            if all(any(x.renamed(m).same(y) for y in self.premise) for x in self.premise) and all(x.y is None or m[x.x] == x.y and x.attr == x.attr2 or m[x.x] == x.x and m[x.y] == x.y for x in self.premise):
                return m
        return None

    def check(self) -> GraphRule:
        names = set(self.pattern.labels)
        for s, _, d in self.pattern.edges:
            if not {s, d} <= names:
                raise ValueError(f"{self.name}: an edge of an unknown variable")
        for x in self.premise + self.consequence:
            if not x.vars <= names:
                raise ValueError(f"{self.name}: {x} has a variable outside the pattern")
            if "id" in (x.attr, x.attr2):
                raise ValueError(f"{self.name}: id is no attribute")
        return self


_NODE = r"\(\s*(\w+)\s*(?::\s*(\w+))?\s*\)"
_STEP = re.compile(rf"{_NODE}(?:\s*-\[\s*(\w+)\s*\]->\s*{_NODE})?")
_LITERAL = re.compile(r'(\w+)\.(\w+)\s*(!?=)\s*(?:"([^"]*)"|(\w+)\.(\w+))')


def parse_literal(text: str) -> Literal:
    m = _LITERAL.fullmatch(text.strip())
    if not m:
        raise ValueError(f"not a literal: {text}")
    x, a, op, c, y, b = m.groups()
    if (a == "id") != (b == "id") or c is not None and a == "id":
        raise ValueError(f"id compares with id only: {text}")
    return Literal(x, None, op, y) if a == "id" else Literal(x, a, op, y, b, c)


def parse_rule(text: str) -> GraphRule:
    """`name: (x:label)-[edge]->(y:label), (z:label) | premise -> consequence`; `_` is the wildcard."""
    name, _, body = text.partition(":")
    pattern, _, rest = body.partition("|")
    nodes: dict[str, str] = {}
    edges = []
    for a, la, e, b, lb in _STEP.findall(pattern):
        for v, label in ((a, la), (b, lb)):
            if v and (label or v not in nodes):
                nodes[v] = label or WILD
        if e:
            edges.append((a, e, b))
    if not nodes:
        raise ValueError(f"no pattern in {text}")
    left, _, right = rest.partition("->")
    many = lambda s: tuple(parse_literal(x) for x in re.split(r",(?=(?:[^\"]*\"[^\"]*\")*[^\"]*$)", s) if x.strip())
    return GraphRule(name.strip(), Pattern(tuple(nodes.items()), tuple(edges)), many(left), many(right)).check()


def load_rules(path: str) -> list[GraphRule]:
    """From a JSON list of rule texts."""
    with open(path) as f:
        return [parse_rule(x) for x in json.load(f)]


def from_cfd(table: str, lhs: dict[str, str | None], rhs: str, value: str | None = None, key: str = "same") -> GraphRule:
    """A conditional functional dependency over the nodes of a label: constants in lhs bind, None compares."""
    x, y = "t", "u"
    premise = [Literal(v, a, "=", None, None, c) for a, c in lhs.items() if c is not None for v in (x, y)] + [Literal(x, a, "=", y, a) for a, c in lhs.items() if c is None]
    if value is not None:
        return GraphRule(f"cfd_{table}_{rhs}", Pattern(((x, table),)), tuple(p for p in premise if p.vars == {x}), (Literal(x, rhs, "=", None, None, value),)).check()
    return GraphRule(f"cfd_{table}_{rhs}", Pattern(((x, table), (y, table))), tuple(premise), (Literal(x, rhs, "=", y, rhs),)).check()


def from_egd(name: str, atoms: dict[str, str], equal: list[tuple[str, str]], then: tuple[str, str]) -> GraphRule:
    """An equality-generating dependency: atoms name tuples, pairs `t.A`, `u.B` are equal, and so `then`."""
    lit = lambda p: Literal(*p[0].split("."), "=", *p[1].split("."))
    return GraphRule(name, Pattern(tuple(atoms.items())), tuple(map(lit, equal)), (lit(then),)).check()


def edges_to_attrs(g: PropertyGraph, elabels: list[str]) -> PropertyGraph:
    """Edges of these labels as attributes that hold the other end."""
    moved = g.edges.filter(F.col("elabel").isin(elabels))
    return PropertyGraph(g.nodes, g.edges.filter(~F.col("elabel").isin(elabels)), g.attrs.unionByName(moved.select(F.col("src").alias("nid"), F.concat(F.lit("->"), "elabel").alias("attr"), F.col("dst").alias("value"))))


def attrs_to_edges(g: PropertyGraph) -> PropertyGraph:
    coded = F.col("attr").startswith("->")
    back = g.attrs.filter(coded).select(F.col("nid").alias("src"), F.expr("substring(attr, 3)").alias("elabel"), F.col("value").alias("dst"))
    return PropertyGraph(g.nodes, g.edges.unionByName(back), g.attrs.filter(~coded))


@dataclass
class ChaseResult:
    valid: bool
    fixes: DataFrame
    conflicts: DataFrame | None
    repair: PropertyGraph | None
    designated: DataFrame | None
    rounds: int
    closure: object = None
    user_log: list[dict] = field(default_factory=list)
    counters: dict = field(default_factory=dict)
    workers: object = None
