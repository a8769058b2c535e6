"""Queries against their DuckDB twins on the smallest tables."""

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = ("fix_", "repair_", "measure_", "baseline_", "direct_", "consistent", "conflict", "coverage", "certain", "op", "pipeline")
NAMES = [n for n in entry.oracle_sql() if not n.startswith(SLOW)]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return con


def rows(got):
    return sorted(tuple("" if v is None or v != v else str(v) for v in r) for r in got)


def same(spark, sf, duck, name):
    df = entry.queries()[name](spark, sf)
    cols = sorted(df.columns)
    rel = duck.execute(entry.oracle_sql()[name])
    names = [c[0] for c in rel.description]
    assert sorted(names) == cols
    want = [tuple(r[names.index(c)] for c in cols) for r in rel.fetchall()]
    assert rows(df.select(*cols).collect()) == rows(want)


@pytest.mark.parametrize("name", NAMES[::4])
def test_twin(spark, sf, duck, name):
    same(spark, sf, duck, name)


@pytest.mark.parametrize("name", ["fix_value_rules", "fix_created_attribute", "baseline_trusting_round1"])
def test_chase_twin(spark, sf, duck, name):
    same(spark, sf, duck, name)


def test_entry(spark):
    assert entry.entry(spark).columns == ["nid", "attr", "value"]


def test_whole_order_and_documents(spark, sf):
    from verigraph.registry import QUERIES

    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "source", "text").collect()
    order = [(r["doc_id"], r["quality"]) for r in QUERIES["sort_nulls"](spark, sf).collect()]
    assert len(order) >= len(docs) > 50 and order == sorted(order, key=lambda r: (r[1] is None, r[1] or 0, r[0])) and order[-1][1] is None
    grams = {r["doc_id"]: {tuple(w[i : i + 8]) for w in [(r["text"] or "").split(" ")] for i in range(len(w) - 7)} for r in docs}
    last, want = {}, set()
    for r in sorted(docs, key=lambda r: r["doc_id"]):
        if r["source"] in last:
            a, b = grams[r["doc_id"]], grams[last[r["source"]]]
            want.add((r["doc_id"], last[r["source"]], len(a & b), len(a | b)))
        last[r["source"]] = r["doc_id"]
    assert {tuple(r) for r in QUERIES["arr_shingles_documents"](spark, sf).collect()} == want


#: Queries that keep or shuffle only what their rules can depend on.
SCOPED = [
    "join_anti_known",
    "direct_chase_focus",
    "delta_chase_focus",
    "coverage_violations",
    "baseline_trusting",
    "baseline_cluster_customers",
    "case_products_online",
    "noise_values",
    "focus_sample",
    "viol_C13",
    "viol_C12",
    "viol_C09",
    "viol_C08",
    "viol_C19b",
    "viol_C16",
    "viol_C15",
    "viol_C14",
    "viol_C22",
    "viol_C04",
    "satisfied_flag",
]


@pytest.mark.parametrize("name", SCOPED)
def test_scoped_query_keeps_no_whole_graph(spark, sf, duck, name, monkeypatch):
    from verigraph import queries_graph
    from verigraph.sources import graphs

    plain, scopes = graphs.commerce, []
    monkeypatch.setattr(graphs, "commerce", lambda s, d, scope=None: (scopes.append(scope), plain(s, d, scope))[1])
    same(spark, sf, duck, name)
    assert scopes and None not in scopes and queries_graph.graphs is graphs


def test_equal_terms_join_along_with_edges(spark):
    from verigraph.model import PropertyGraph
    from verigraph.plans.matching import _component, raw_facts
    from verigraph.rules import RULES

    orders = [f"o:{i}" for i in range(40)]
    g = PropertyGraph(
        spark.createDataFrame([("c:1", "customer")] + [(o, "order") for o in orders], "nid string, label string"),
        spark.createDataFrame([(o, "placed_by", "c:1") for o in orders], "src string, elabel string, dst string"),
        spark.createDataFrame([(o, "order_no", o) for o in orders], "nid string, attr string, value string"),
    )
    assert _component(g, g.labelled_edges(), RULES["C02"], ["o", "c", "q"], facts=raw_facts(g)).count() == 40


#: Queries that made their rows up before, and now take them from a table.
FROM_TABLES = [
    "measure_improvement",
    "rule_precedence",
    "rules_from_json",
    "catalogue_kinds",
    "rule_catalogue",
]


@pytest.mark.parametrize("name", FROM_TABLES)
def test_rows_come_from_a_table(spark, sf, duck, name):
    same(spark, sf, duck, name)


def test_product_of_segments_is_not_shuffled(spark, sf):
    from verigraph.registry import QUERIES

    plan = QUERIES["balanced_slots"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning(worker" not in plan


def test_noise_sweep_stores_its_graph_once(spark, sf, monkeypatch):
    from verigraph import experiments

    scopes, plain = [], experiments.graphs.commerce
    monkeypatch.setattr(experiments.graphs, "commerce", lambda s, d, scope=None: (scopes.append(scope), plain(s, d, scope))[1])
    rows = list(experiments.noise_sweep(spark, sf, (0.02,)))
    assert len(scopes) == 1 and scopes[0].labels >= {"order", "customer"} and [r[:3] for r in rows] == [("noise", "balanced", "error rate"), ("noise", "trusting", "error rate")]


def test_shuffle_files_go_with_the_cut(spark):
    from verigraph.plans.cut import CLEAN, cut, release

    disk = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    kept = lambda: {f for f in disk.getAllFiles().mkString(" ").split(" ") if "/shuffle_" in f}
    was, before = spark.conf.get(CLEAN, None), kept()
    rows = spark.range(1000).selectExpr("id % 7 AS k").groupBy("k").count()
    out = cut(rows)
    assert not kept() - before and spark.conf.get(CLEAN, None) == was
    assert out.count() == rows.count() == 7
    release(out)


def test_cells_that_noise_cannot_reach_pass_without_a_join(spark):
    from verigraph.sources import synth

    rows = [(f"o:{i}", a, "x") for i in range(400) for a in ("cust_name", "status")]
    attrs = spark.createDataFrame(rows, "nid string, attr string, value string")
    log = attrs.select("nid", "attr", F.col("value").alias("old"), F.lit("y").alias("new"))  # says more than the noise can
    got = {(r["nid"], r["attr"]) for r in synth.logged(attrs, log, 0.02).collect() if r["value"] == "y"}
    want = {(r["nid"], r["attr"]) for r in attrs.filter((F.col("attr") == "cust_name") & (synth.draw(42, "nid", "attr") < 200)).collect()}
    assert got == want and 0 < len(got) < 40


@pytest.mark.parametrize("name", ["viol_C22", "satisfied_flag", "baseline_trusting"])
def test_labelled_edges_are_stored_once(spark, sf, duck, name, monkeypatch):
    from verigraph.model import PropertyGraph

    made, plain = [], PropertyGraph.labelled_edges
    monkeypatch.setattr(PropertyGraph, "labelled_edges", lambda g: (lambda e: (made.append(e), e)[1])(plain(g)))
    same(spark, sf, duck, name)
    assert len(made) == 1


def test_drawn_cells_are_stored_once(spark, sf):
    from verigraph.registry import QUERIES

    plan = QUERIES["join_anti_known"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("l_linenumber#") and plan.count("Relation [l_orderkey") == 1  # the nodes alone; cells come from files


def test_candidate_pairs_are_judged_where_they_meet(spark):
    import random
    import re
    from itertools import combinations

    from verigraph.model import PropertyGraph
    from verigraph.operators.baselines import candidate_pairs

    rnd = random.Random(4)
    cells = {f"c:{i}": {("name", f"{rnd.choice('ab')} {rnd.choice('cde')}"), ("seg", rnd.choice("xyz")), ("bal", rnd.choice("12345678"))} for i in range(60)}
    to = {c: rnd.choice(["n:1", "n:2"]) for c in cells}
    g = PropertyGraph(
        spark.createDataFrame([(c, "customer") for c in cells] + [("n:1", "nation"), ("n:2", "nation")], "nid string, label string"),
        spark.createDataFrame([(c, "in", n) for c, n in to.items()] + [("n:1", "in", "n:2")], "src string, elabel string, dst string"),
        spark.createDataFrame([(c, a, v) for c, at in cells.items() for a, v in at] + [("n:1", "name", "a c")], "nid string, attr string, value string"),
    )
    bag = {c: at | {("in", to[c])} for c, at in cells.items()}
    word = {c: next(v for a, v in at if a == "name").split() for c, at in cells.items()}
    rep = {c: min(d for d in bag if bag[d] == bag[c]) for c in bag}  # equal ones are a star
    want = {(rep[c], c, 1.0) for c in bag if rep[c] != c}
    for a, b in combinations(sorted(set(rep.values())), 2):
        score = len(bag[a] & bag[b]) / len(bag[a] | bag[b])
        if score >= 0.6 and set(word[a]) & set(word[b]):
            want.add((a, b, score))
    pairs = candidate_pairs(g, "customer", "name", 0.6)
    assert {tuple(r) for r in pairs.collect()} == want and len(want) > 40
    dealt = set(re.findall(r"hashpartitioning\((\w+)#", pairs._jdf.queryExecution().executedPlan().toString()))
    assert dealt <= {"x", "rep", "class"}


def test_closure_of_terms_reads_no_other_cells(spark, sf, duck, monkeypatch):
    from verigraph.sources import graphs

    plain, scopes = graphs.commerce, []
    monkeypatch.setattr(graphs, "commerce", lambda s, d, scope=None: (scopes.append(scope), plain(s, d, scope))[1])
    same(spark, sf, duck, "closure_terms")
    assert [x.cells for x in scopes] == [{("part", "no")}]


def test_clusters_of_a_common_element_make_no_pairs(spark, monkeypatch):
    import random
    from itertools import combinations

    from verigraph.model import PropertyGraph
    from verigraph.operators import baselines

    rnd = random.Random(5)
    cells = {f"c:{i}": {("name", f"customer {i}"), ("bal", str(i % 3)), ("seg", rnd.choice("xy"))} for i in range(60)}  # of one nation, names all differ
    cells |= {f"d:{i}": {("name", f"{rnd.choice('ab')} {rnd.choice('cde')}")} | {(a, rnd.choice("12")) for a in "pqrstu" if rnd.random() < 0.7} for i in range(60)}  # sets of all sizes
    g = PropertyGraph(
        spark.createDataFrame([(c, "customer") for c in cells], "nid string, label string"),
        spark.createDataFrame([(c, "in", "n:1") for c in cells], "src string, elabel string, dst string"),
        spark.createDataFrame([(c, a, v) for c, at in cells.items() for a, v in at], "nid string, attr string, value string"),
    )
    words = {c: set(next(v for a, v in at if a == "name").split()) for c, at in cells.items()}
    bag = {c: at | {("in", "n:1")} for c, at in cells.items()}
    want = {frozenset(p) for p in combinations(bag, 2) if len(bag[p[0]] & bag[p[1]]) / len(bag[p[0]] | bag[p[1]]) >= 0.6 and words[p[0]] & words[p[1]]}
    near = {c: {c} for c in cells}
    for a, b in want:  # components by brute force
        if near[a] is not near[b]:
            both = near[a] | near[b]
            near |= dict.fromkeys(both, both)
    given, plain = [], baselines.components
    monkeypatch.setattr(baselines, "components", lambda pairs: (given.append(pairs), plain(pairs))[1])
    got = {tuple(r) for r in baselines.cluster_resolve(g, "customer", "name").collect()}
    assert got == {(c, min(near[c])) for c in cells if len(near[c]) > 1}
    linked = {frozenset(r) for r in given[0].collect()}
    assert linked <= want and sum(min(p) < "d" for p in linked) <= 60 < sum(min(p) < "d" for p in want)
    full = baselines.candidate_pairs(g, "customer", "name", 0.6).filter("score < 1").collect()
    equal = {c: min(d for d in bag if bag[d] == bag[c]) for c in bag}
    assert {frozenset(r[:2]) for r in full} == {p for p in want if all(equal[c] == c for c in p)}


def test_noise_sweep_broadcasts_nothing_by_the_size_of_files(spark, sf, monkeypatch):
    from verigraph import experiments

    plans, plain, was = [], experiments.balanced_chase, dict(spark.conf.getAll)

    def chase(g, *more):
        met = g.attrs.join(g.nodes, "nid")
        plans.append((met._jdf.queryExecution().executedPlan().toString(), met.count(), g.attrs.count()))
        return plain(g, *more)

    monkeypatch.setattr(experiments, "balanced_chase", chase)
    rows = list(experiments.noise_sweep(spark, sf, (0.02,)))
    assert len(rows) == 2 and plans[0][1] == plans[0][2] > 1000 and "Broadcast" not in plans[0][0]
    assert dict(spark.conf.getAll) == was


def test_product_is_dealt_over_tasks(spark):
    from itertools import product

    from verigraph.operators.placement import balanced_combinations

    facts = [[f"{x}:{i:03}" for i in range(n)] for x, n in (("a", 90), ("b", 40), ("c", 3))]
    lists = [spark.createDataFrame([(f,) for f in of], "nid string") for of in facts]
    out = balanced_combinations(lists, 7, chunk=16)
    want = {(a, b, c, ((i * 40 + j) * 3 + k) % 7) for (i, a), (j, b), (k, c) in product(*map(enumerate, facts))}
    got = [(r["f0"], r["f1"], r["f2"], r["worker"]) for r in out.collect()]
    assert len(got) == len(want) and set(got) == want
    parts = out.select(F.spark_partition_id()).distinct().count()
    assert parts > 1
