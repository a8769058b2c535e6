import itertools
import random

import pytest

from verigraph.model import Pattern, PropertyGraph, parse_rule
from verigraph.operators.chase import GoldUser, balanced_chase, delta_chase, direct_chase, is_certain, is_consistent, truth_fixes
from verigraph.sources.graphs import TOY_RULES, toy

RULES = [parse_rule(t) for t in TOY_RULES]


def brute(nodes, edges, attrs, rules, truth):
    """The chase over all nodes on plain dicts: classes of nodes and terms, constants; None if it conflicts."""
    up = {}

    def top(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    const = {}
    for n, a, v in truth:
        const[(n, a)] = v
    exists = {(n, a) for n, a, _ in attrs}
    label = dict(nodes)

    def term(n, a):
        return top((top(n), a))

    def value(n, a):
        vals = {v for (m, b), v in const.items() if term(m, b) == term(n, a)}
        return (min(vals) if vals else None), len(vals) > 1

    def there(n, a):
        return any(top(m) == top(n) and b == a for m, b in exists)

    def equal(x, a, y, b):
        if not (there(x, a) and there(y, b)):
            return False
        v, w = value(x, a)[0], value(y, b)[0]
        return term(x, a) == term(y, b) or v is not None and v == w

    def join(p, q):
        p, q = sorted((top(p), top(q)), key=str)
        if p == q:
            return False
        up[q] = p
        return True

    changed = True
    while changed:
        changed = False
        reps = sorted({top(n) for n, _ in nodes})
        now = {(top(s), e, top(d)) for s, e, d in edges}
        for r in rules:
            names = [v for v, _ in r.pattern.nodes]
            for combo in itertools.product(reps, repeat=len(names)):
                h = dict(zip(names, combo, strict=True))
                if any(l not in ("_", label[h[v]]) for v, l in r.pattern.nodes) or any((h[s], e, h[d]) not in now for s, e, d in r.pattern.edges):
                    continue
                ok = all(top(h[p.x]) == top(h[p.y]) if p.kind == "id" else value(h[p.x], p.attr)[0] == p.const if p.kind == "const" else equal(h[p.x], p.attr, h[p.y], p.attr2) for p in r.premise)
                if not ok:
                    continue
                for y in r.consequence:
                    if y.kind == "id":
                        if join(h[y.x], h[y.y]):
                            for a in {a for _, a in exists}:
                                if (h[y.x], a) in exists or (h[y.y], a) in exists:
                                    join((h[y.x], a), (h[y.y], a))
                                    join((top(h[y.x]), a), (h[y.x], a))
                            changed = True
                    elif y.kind == "const":
                        if value(h[y.x], y.attr)[0] != y.const:
                            const[(h[y.x], y.attr)] = y.const
                            exists.add((h[y.x], y.attr))
                            changed = True
                    else:
                        exists |= {(h[y.x], y.attr), (h[y.y], y.attr2)}
                        changed |= join((top(h[y.x]), y.attr), (top(h[y.y]), y.attr2))
                if changed:
                    break
            if changed:
                break
    cells = {}
    for n, a in exists:
        v, bad = value(n, a)
        if bad:
            return None
        if v is not None:
            cells[(top(n), a)] = v
    return {n: top(n) for n, _ in nodes}, cells


def cells(out):
    return {(r["nid"], r["attr"]): r["value"] for r in out.repair.attrs.filter("certain").collect()}


@pytest.fixture(scope="module")
def example(spark):
    g, truth = toy(spark)
    return g, truth, spark.createDataFrame([("p1",)], "nid string")


def test_running_example_by_rounds(example):
    g, truth, focus = example
    out = delta_chase(g, RULES, truth_fixes(truth), focus)
    got = {(r["kind"], r["n1"], r["a1"], r["round"]) for r in out.fixes.filter("round > 0").collect()}
    assert got == {("same_term", "o1", "item", 1), ("same_term", "o2", "item", 1), ("same_node", "o1", None, 2), ("same_term", "o2", "customer", 2), ("same_node", "a1", None, 3), ("const", "o1", "is_fraud", 4)}
    assert {r["nid"] for r in out.designated.collect()} == {"p1", "o1", "a1"}
    assert cells(out)[("a1", "name")] == "Allan Fox" and cells(out)[("o1", "item")] == "57761"


def test_user_supplies_the_missing_name(example, spark):
    g, truth, focus = example
    gold = spark.createDataFrame([("a1", "name", "Allan Fox")], "nid string, attr string, value string")
    out = delta_chase(g, RULES, truth_fixes(truth.filter("nid <> 'a1'")), focus, GoldUser(gold))
    assert out.valid and len(out.user_log) == 1
    assert {r["nid"] for r in out.designated.collect()} == {"p1", "o1", "a1"}


def test_direct_in_another_order_agrees(example):
    g, truth, focus = example
    small = [r for r in RULES if r.name in ("F1", "F2", "F3")]
    a = direct_chase(g, small, truth_fixes(truth), focus, order=["F3", "F2", "F1"])
    b = delta_chase(g, small, truth_fixes(truth), focus)
    assert cells(a) == cells(b)


def test_locality(example, spark):
    g, truth, _ = example
    out = delta_chase(g, RULES[:2], truth_fixes(truth), spark.createDataFrame([("s1",)], "nid string"))
    assert out.fixes.filter("round > 0").count() == 0


def test_conflicts(example, spark):
    g, truth, _ = example
    two = truth.unionByName(spark.createDataFrame([("p1", "no", "1")], truth.schema))
    ok, rows = is_consistent(g, RULES[:1], truth_fixes(two))
    assert not ok and {r["kind"] for r in rows.collect()} == {"value"}


def test_certain(example):
    g, truth, focus = example
    assert is_certain(g, RULES[:2], truth_fixes(truth), focus, ("same_node", "o1", None, "o2", None, None))
    assert not is_certain(g, RULES[:1], truth_fixes(truth), focus, ("same_node", "o1", None, "o2", None, None))


@pytest.mark.parametrize("seed", [1, 2])
def test_random_graphs_equal_brute_force(spark, seed):
    rng = random.Random(seed)
    nodes = [(f"a{i}", "a") for i in range(5)] + [(f"b{i}", "b") for i in range(3)]
    edges = sorted({(f"a{rng.randrange(5)}", "e", f"b{rng.randrange(3)}") for _ in range(7)})
    attrs = [(n, "k", str(rng.randrange(3))) for n, _ in nodes] + [(n, "v", str(rng.randrange(3))) for n, _ in nodes]
    truth = [(n, "k", v) for n, a, v in attrs if a == "k" and n[0] == "a" and rng.random() < 0.7]
    rules = [parse_rule(x) for x in ("K: (x:a)-[e]->(z:b), (y:a)-[e]->(z) | x.k = y.k -> x.id = y.id", "V: (x:a)-[e]->(z:b) | x.k = \"1\" -> z.m = x.k", "W: (x:a)-[e]->(z:b) | z.m = \"1\" -> x.n = z.m")]
    frame = lambda rows, s: spark.createDataFrame(rows, s)
    g = PropertyGraph(frame(nodes, "nid string, label string"), frame(edges, "src string, elabel string, dst string"), frame(attrs, "nid string, attr string, value string"))
    out = balanced_chase(g, rules, truth_fixes(frame(truth, "nid string, attr string, value string")))
    want = brute(nodes, edges, attrs, rules, truth)
    assert (want is not None) == out.valid
    if want:
        reps = {n: n for n, _ in nodes} | {r["node"]: r["rep"] for r in out.closure.node_rep.collect()}
        assert reps == want[0]
        assert cells(out) == want[1]


def test_pattern_diameter():
    assert Pattern((("x", "a"), ("y", "b"), ("z", "c")), (("x", "e", "y"), ("y", "f", "z"))).diameter() == 2


def test_unfinished_chase_raises(example):
    g, truth, focus = example
    with pytest.raises(RuntimeError):
        delta_chase(g, RULES, truth_fixes(truth), focus, max_rounds=1)


def test_chase_has_no_default_bound():
    import inspect

    from verigraph.operators.chase import chase

    assert inspect.signature(chase).parameters["max_rounds"].default is None
