"""Queries of the cleaning methods over the given tables, with DuckDB twins where SQL can say them."""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from verigraph import sql_twins as tw
from verigraph.functions import measures
from verigraph.model import WILD, GraphRule, PropertyGraph, attrs_to_edges, edges_to_attrs
from verigraph.operators import baselines, discovery, placement
from verigraph.operators.chase import GoldUser, balanced_chase, covers, delta_chase, direct_chase, is_certain, is_consistent, truth_fixes
from verigraph.operators.closure import FIXES, close
from verigraph.plans.cut import cut, stored
from verigraph.plans.matching import ball, match, violations
from verigraph.rules import COMMERCE, RULES, pick
from verigraph.sources import graphs, synth
from verigraph.sources.graphs import Scope

QUERIES: dict = {}
SQL: dict[str, str] = {}
GRAPH_OF = {"C": "commerce", "E": "activity", "D": "corpus", "P": "web", "T": "dialogue"}
ERR = 0.02


def query(name: str, sql: str | None = None):
    def keep(fn):
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return keep


def dirty(spark: SparkSession, d: str, err: float = ERR, scope: Scope | None = None) -> tuple[PropertyGraph, PropertyGraph, DataFrame]:
    """The clean graph, the noisy one and the log; with a scope what it names of the three.

    With a scope only the clean cells and the log are stored: nodes and edges are columns of the tables.
    """
    if scope is not None:
        g = graphs.commerce(spark, d, scope)
        clean = PropertyGraph(g.nodes, g.edges, cut(g.attrs, "attrs"))
        log = cut(synth.inject_values(clean, err)[1], "log")
        return clean, PropertyGraph(g.nodes, g.edges, synth.logged(clean.attrs, log, err)), log
    clean = stored(graphs.commerce(spark, d))
    noisy, log = synth.inject_values(clean, err)
    return clean, PropertyGraph(clean.nodes, clean.edges, cut(noisy.attrs, "attrs")), cut(log, "log")


def seen_by(*rules: str) -> Scope:
    """What these rules can depend on."""
    return Scope.of(pick(*rules))


#: The cells that noise may change, and their nodes.
COPIED = Scope.of_cells(synth.COPIES)

DIRTY = tw.graph_ctes("commerce", tw.noise_ctes(ERR, 42, synth.COPIES))

for _g in ("commerce", "activity", "corpus", "web", "dialogue"):
    _build = getattr(graphs, _g)
    query(f"graph_nodes_{_g}", tw.NODES[_g])(lambda s, d, b=_build: b(s, d).nodes)
    query(f"graph_edges_{_g}", tw.EDGES[_g])(lambda s, d, b=_build: b(s, d).edges)
    query(f"graph_attrs_{_g}", tw.ATTRS[_g])(lambda s, d, b=_build: b(s, d).attrs)

# matches of the pattern shapes
for _name, _rule in {"match_edge": "C01", "match_shared_context": "C12", "match_cycle": "C05", "match_triangle": "C11", "match_wildcard_node": "C17", "match_wildcard_edge": "C18", "match_path": "C08"}.items():
    _r = RULES[_rule]
    query(_name, f"WITH {tw.graph_ctes('commerce')} {tw.matches_sql(_r)}")(lambda s, d, r=_r: match(graphs.commerce(s, d), r))
query("match_isolated_pair", f"WITH {tw.graph_ctes('commerce')} SELECT c.nid AS c, d.nid AS d FROM attrs c JOIN nodes n ON n.nid = c.nid AND n.label = 'customer', attrs d JOIN nodes m ON m.nid = d.nid AND m.label = 'customer' WHERE c.attr = 'segment' AND c.value = 'BUILDING' AND d.attr = 'segment' AND d.value = 'MACHINERY'")(
    lambda s, d: match(graphs.commerce(s, d), RULES["C06"], _raw(graphs.commerce(s, d))).select("c", "d")
)


def _raw(g: PropertyGraph):
    from verigraph.plans.matching import raw_facts

    return raw_facts(g)


@query("match_near_focus", f"WITH {tw.graph_ctes('commerce')} SELECT * FROM ({tw.matches_sql(RULES['C05'])}) WHERE n IN ('n:3', 'n:7') OR c IN ('n:3', 'n:7')")
def match_near_focus(s, d):
    return match(graphs.commerce(s, d), RULES["C05"], touch=s.createDataFrame([("n:3",), ("n:7",)], "nid string"))


@query("ball_two_hops", f"WITH {tw.graph_ctes('commerce')}, u AS (SELECT src AS a, dst AS b FROM edges UNION SELECT dst, src FROM edges), h1 AS (SELECT 'r:1' AS nid UNION SELECT b FROM u WHERE a = 'r:1') SELECT nid FROM h1 UNION SELECT b FROM u JOIN h1 ON a = nid")
def ball_two_hops(s, d):
    g = graphs.commerce(s, d)
    return ball(g.edges, s.createDataFrame([("r:1",)], "nid string"), 2)


# violations on the dirty graph, or on the graph as it is
def _violating(s: SparkSession, d: str, r: GraphRule) -> DataFrame:
    g = dirty(s, d, scope=Scope.of([r]))[1]
    near = r.pattern.edges and not {"line", WILD} & set(r.pattern.labels.values())  # so few edges that storing them costs less than the shuffles that label them
    return violations(g, [r], edges=cut(g.labelled_edges(), "labelled") if near else None).select("rule", "match")


for _name, _r in RULES.items():
    if _name in ("C06", "C21"):
        continue  # satisfied pairs are a full product; the chase keeps such rules as predicates
    _g = GRAPH_OF[_name[0]]
    if _g == "commerce":
        query(f"viol_{_name}", tw.violations_sql(_g, _r, DIRTY))(lambda s, d, r=_r: _violating(s, d, r))
    else:
        query(f"viol_{_name}", tw.violations_sql(_g, _r))(lambda s, d, r=_r, g=_g: violations(getattr(graphs, g)(s, d), [r]).select("rule", "match"))

query("viol_focus", tw.violations_sql("commerce", RULES["C03"], DIRTY) + " AND (o IN ('o:1', 'o:2', 'o:3') OR c IN ('c:1', 'c:2'))")(
    lambda s, d: violations(dirty(s, d)[1], [RULES["C03"]], s.createDataFrame([(x,) for x in ("o:1", "o:2", "o:3", "c:1", "c:2")], "nid string")).select("rule", "match")
)
_VALUE = ("C01", "C03", "C13", "C14", "C15", "C16", "C22")
query("errors_by_rule", f"WITH {DIRTY} SELECT rule, count(*) AS n FROM (" + " UNION ALL ".join(tw.violations_sql("commerce", RULES[r], DIRTY).split(", a AS (", 1)[0] and f"SELECT rule, match FROM ({tw.violations_sql('commerce', RULES[r], DIRTY)})" for r in _VALUE) + ") GROUP BY rule")(
    lambda s, d: violations(dirty(s, d)[1], pick(*_VALUE)).groupBy("rule").agg(F.count("*").alias("n"))
)
query("agg_violations_cube", f"SELECT rule, substr(match, 1, 3) AS head, count(*) AS n FROM (" + " UNION ALL ".join(f"SELECT rule, match FROM ({tw.violations_sql('commerce', RULES[r], DIRTY)})" for r in ("C03", "C13", "C14")) + ") GROUP BY CUBE (rule, head)")(
    lambda s, d: violations(dirty(s, d)[1], pick("C03", "C13", "C14")).withColumn("head", F.substring("match", 1, 3)).cube("rule", "head").agg(F.count("*").alias("n"))
)

# noise, truth, focus
query("noise_values", f"WITH {DIRTY} SELECT nid, attr, old, new FROM error_log")(lambda s, d: synth.inject_values(graphs.commerce(s, d, COPIED), ERR)[1])
_H = lambda x, seed: f"('0x' || substr(md5({x} || '|{seed}'), 1, 8))::BIGINT"
query(
    "noise_duplicates",
    f"WITH {tw.graph_ctes('commerce')}, o AS (SELECT nid, label, {_H('nid', 42)} % 10000 AS d FROM nodes WHERE label IN {synth.DUPLICATED}), r AS (SELECT *, row_number() OVER (PARTITION BY label ORDER BY d, nid) AS r FROM o) SELECT nid, nid || '#dup' AS copy FROM r WHERE d < 200 OR r = 1",
)(lambda s, d: synth.inject_duplicates(graphs.commerce(s, d), 0.02)[1])
query("truth_sample", f"WITH {tw.graph_ctes('commerce')} SELECT nid, attr, value FROM attrs WHERE {_H("nid || '|' || attr", 7)} % 10000 < 1000")(lambda s, d: synth.sample_truth(graphs.commerce(s, d).attrs, 0.1))
query("focus_sample", f"WITH {DIRTY} SELECT nid FROM (SELECT DISTINCT nid FROM error_log) ORDER BY md5(nid || '|5'), nid LIMIT 6")(lambda s, d: synth.sample_focus(synth.inject_values(graphs.commerce(s, d, COPIED), ERR)[1], 6, 5))
query("subgraph_nodes", f"WITH {tw.graph_ctes('commerce')} SELECT nid, label FROM nodes WHERE {_H('nid', 3)} % 10000 < 4000")(lambda s, d: synth.subgraph(graphs.commerce(s, d), 0.4).nodes)
query("synth_graph_nodes")(lambda s, d: synth.synth_graph(s, 2000).nodes)
query("edge_attribute_round_trip", tw.EDGES["web"])(lambda s, d: attrs_to_edges(edges_to_attrs(graphs.web(s, d), ["on"])).edges)


# closure
def _fix_rows(s: SparkSession, rows: DataFrame) -> DataFrame:
    cols = [x.split()[0] for x in FIXES.split(", ")]
    return rows.select(*[(F.col(c) if c in rows.columns else F.lit(None)).cast("int" if c == "round" else "string").alias(c) for c in cols])


@query("closure_nodes", "SELECT 'e:' || event_id AS node, min('e:' || event_id) OVER (PARTITION BY user_id) AS rep FROM events WHERE user_id IN (SELECT user_id FROM events GROUP BY user_id HAVING count(*) > 1)")
def closure_nodes(s, d):
    """Events in a row are one class: the whole chain of a user."""
    pairs = graphs.activity(s, d).edges.filter("elabel = 'next'")
    return close(_fix_rows(s, pairs.select(F.lit("same_node").alias("kind"), F.col("src").alias("n1"), F.col("dst").alias("n2")))).node_rep


@query("closure_terms", f"WITH {tw.graph_ctes('commerce')} SELECT a.nid, a.attr, o.value AS told FROM (SELECT DISTINCT e.src AS nid, 'item_no' AS attr, e.dst FROM edges e WHERE e.elabel = 'of_part') a JOIN attrs o ON o.nid = a.dst AND o.attr = 'no'")
def closure_terms(s, d):
    g = graphs.commerce(s, d, Scope(frozenset(), frozenset(["of_part"]), frozenset([("part", "no")])))
    e = g.edges.filter("elabel = 'of_part'")
    same = _fix_rows(s, e.select(F.lit("same_term").alias("kind"), F.col("src").alias("n1"), F.lit("item_no").alias("a1"), F.col("dst").alias("n2"), F.lit("no").alias("a2")))
    told = truth_fixes(g.attrs.filter("attr = 'no'"))[0]
    c = close(same.unionByName(told))
    return c.term_cls.join(c.cls_value, "cls").filter("attr = 'item_no'").select("nid", "attr", F.col("value").alias("told"))


# chases on the dirty commerce graph: truth is every name, number and segment
TRUTH = ("name", "no", "segment", "order_no", "type", "size")


def _truth(clean: PropertyGraph, attrs=TRUTH) -> list[DataFrame]:
    return truth_fixes(clean.attrs.filter(F.col("attr").isin(*attrs)))


@functools.lru_cache(maxsize=4)
def _value_chase(s, d):
    clean, noisy, log = dirty(s, d)
    return clean, noisy, log, balanced_chase(noisy, pick(*_VALUE), _truth(clean))


_FIXED = f"""WITH {DIRTY} SELECT l.nid, l.attr, l.old AS value FROM error_log l
 JOIN nodes n ON n.nid = l.nid WHERE (label = 'line' AND attr = 'item_no') OR (label = 'order') OR (attr IN ('nation_name', 'region_name')) OR (label = 'part')"""


@query("fix_value_rules", _FIXED)
def fix_value_rules(s, d):
    """Cells that change, with their certain values."""
    clean, noisy, log, out = _value_chase(s, d)
    return measures.changed_cells(noisy, out.repair)


@query("repair_attrs", f"""WITH {DIRTY}, f AS ({_FIXED.split('AS (', 1)[0] and "SELECT l.nid, l.attr, l.old FROM error_log l JOIN nodes n ON n.nid = l.nid WHERE (label = 'line' AND attr = 'item_no') OR label = 'order' OR attr IN ('nation_name', 'region_name') OR label = 'part'"})
 SELECT a.nid, a.attr, coalesce(f.old, a.value) AS value FROM attrs a LEFT JOIN f ON a.nid = f.nid AND a.attr = f.attr""")
def repair_attrs(s, d):
    return _value_chase(s, d)[3].repair.attrs.select("nid", "attr", "value")


query("measure_prf", f"""WITH {DIRTY}, f AS (SELECT l.nid FROM error_log l JOIN nodes n ON n.nid = l.nid WHERE (label = 'line' AND attr = 'item_no') OR label = 'order' OR attr IN ('nation_name', 'region_name') OR label = 'part'),
 c AS (SELECT (SELECT count(*) FROM f) AS k, (SELECT count(*) FROM error_log) AS n) SELECT k AS n_fixes, k AS n_true, n AS n_errors, k AS n_fixed, 1.0::DOUBLE AS precision, round(k / n, 6) AS recall, round(2 * (k / n) / (1 + k / n), 6) AS f FROM c""")(
    lambda s, d: measures.scores(measures.value_counts(measures.changed_cells(_value_chase(s, d)[1], _value_chase(s, d)[3].repair), _value_chase(s, d)[0].attrs, _value_chase(s, d)[2]))
)


@query("fix_created_attribute", f"WITH {tw.graph_ctes('commerce')} SELECT DISTINCT l AS nid, 'domestic' AS attr, 'true' AS value FROM ({tw.matches_sql(RULES['C05'])})")
def fix_created_attribute(s, d):
    out = balanced_chase(graphs.commerce(s, d), pick("C05"), [])
    return out.fixes.filter("kind = 'const' and round > 0").select(F.col("n1").alias("nid"), F.col("a1").alias("attr"), "value")


@functools.lru_cache(maxsize=4)
def _key_chase(s, d):
    """Nations and customers duplicated: regions, nations, customers and orders match recursively."""
    noisy, log = _with_copies(s, d)
    keys = noisy.attrs.filter(F.col("attr") == "name")
    return noisy, log, balanced_chase(noisy, pick("C04", "C07", "C08"), truth_fixes(keys))


@query("fix_recursive_keys", f"""WITH {tw.graph_ctes('commerce')}, o AS (SELECT nid, label, {_H('nid', 42)} % 10000 AS d FROM nodes WHERE label IN ('nation', 'customer')), r AS (SELECT *, row_number() OVER (PARTITION BY label ORDER BY d, nid) AS r FROM o)
 SELECT nid || '#dup' AS copy, nid AS rep FROM r WHERE d < 200 OR r = 1""")
def fix_recursive_keys(s, d):
    return _key_chase(s, d)[2].closure.node_rep.filter("node <> rep").select(F.col("node").alias("copy"), "rep")


@query("repair_nodes", tw.NODES["commerce"])
def repair_nodes(s, d):
    return _key_chase(s, d)[2].repair.nodes


@query("repair_edges", tw.EDGES["commerce"])
def repair_edges(s, d):
    return _key_chase(s, d)[2].repair.edges


_COPIES = f"{tw.graph_ctes('commerce')}, {tw.duplicate_ctes(ERR, 42, ('nation', 'customer'))}"
query("measure_entities_recall", f"WITH {_COPIES} SELECT count(*) AS n_fixes, count(*) AS n_true, count(*) AS n_errors, count(*) AS n_fixed, 1.0::DOUBLE AS precision, 1.0::DOUBLE AS recall, 1.0::DOUBLE AS f FROM chosen")(lambda s, d: measures.scores(measures.entity_counts(_key_chase(s, d)[2].closure.node_rep, _key_chase(s, d)[1])))
query("measure_false_matches", "SELECT CAST(0 AS BIGINT) AS n_false")(lambda s, d: measures.false_matches(_key_chase(s, d)[2].closure.node_rep, _key_chase(s, d)[1]))
query("measure_values_recall", f"WITH {DIRTY} SELECT CAST(count(*) AS BIGINT) AS n_errors FROM error_log")(
    lambda s, d: measures.value_counts(measures.changed_cells(_value_chase(s, d)[1], _value_chase(s, d)[3].repair), _value_chase(s, d)[0].attrs, _value_chase(s, d)[2]).select("n_errors")
)


@query("fix_online_focus")
def fix_online_focus(s, d):
    """Delta chase from a small focus with a user who knows the gold cells."""
    clean, noisy, log = dirty(s, d)
    focus = synth.sample_focus(log.filter("attr = 'cust_name'"), 4, 1)
    out = delta_chase(noisy, pick("C03"), [], focus, GoldUser(clean.attrs))
    return out.fixes.filter("round > 0").select("kind", "n1", "a1", "n2", "a2", "value", "rule", "round")


@query("fix_dialogue_chain", f"""WITH RECURSIVE {tw.graph_ctes('dialogue')}, told AS (SELECT nid, value FROM attrs WHERE attr = 'role' AND regexp_matches(nid, ':0$')
 UNION SELECT e.dst, CASE told.value WHEN 'user' THEN 'assistant' ELSE 'user' END FROM told JOIN edges e ON e.src = told.nid AND e.elabel = 'next' WHERE told.value IN ('user', 'assistant', 'system')) SELECT nid, 'role' AS attr, value FROM told""")
def fix_dialogue_chain(s, d):
    """First roles known: the rest of each conversation follows turn by turn."""
    g = graphs.dialogue(s, d)
    first = g.attrs.filter("attr = 'role' and nid rlike ':0$'")
    out = balanced_chase(g, pick("T01", "T02", "T03"), truth_fixes(first))
    return out.repair.attrs.filter("certain").select("nid", "attr", "value")


@query("fix_values_only", _FIXED)
def fix_values_only(s, d):
    clean, noisy, log = dirty(s, d)
    out = balanced_chase(noisy, pick(*_VALUE, "C07"), _truth(clean), rule_filter="value")
    return measures.changed_cells(noisy, out.repair)


@query("fix_entities_only", SQL["fix_recursive_keys"])
def fix_entities_only(s, d):
    noisy, log, _ = _key_chase(s, d)
    out = balanced_chase(noisy, pick("C04", "C07", "C08", "C03"), truth_fixes(noisy.attrs.filter("attr = 'name'")), rule_filter="key")
    return out.closure.node_rep.filter("node <> rep").select(F.col("node").alias("copy"), "rep")


#: One name rule from a focus of orders reaches the customers of these, and then all their orders.
_NEAR = f"""WITH {DIRTY}, focus AS (SELECT nid FROM (SELECT DISTINCT nid FROM error_log WHERE attr = 'cust_name') ORDER BY md5(nid || '|1'), nid LIMIT {{n}}),
 told AS (SELECT o.src AS o, o.dst AS c FROM edges o WHERE o.elabel = 'placed_by' AND o.dst IN (SELECT dst FROM edges JOIN focus ON src = nid WHERE elabel = 'placed_by'))"""
_NEAR_FIXES = "SELECT 'same_term' AS kind, o AS n1, 'cust_name' AS a1, c AS n2, 'name' AS a2, CAST(NULL AS VARCHAR) AS value, 'C03' AS rule FROM told"


@query("direct_chase_focus", _NEAR.format(n=2) + _NEAR_FIXES)
def direct_chase_focus(s, d):
    clean, noisy, log = dirty(s, d, scope=seen_by("C03"))
    focus = synth.sample_focus(log.filter("attr = 'cust_name'"), 2, 1)
    return direct_chase(noisy, pick("C03"), _truth(clean), focus).fixes.filter("round > 0").drop("round")


@query("delta_chase_focus", SQL["direct_chase_focus"])
def delta_chase_focus(s, d):
    clean, noisy, log = dirty(s, d, scope=seen_by("C03"))
    focus = synth.sample_focus(log.filter("attr = 'cust_name'"), 2, 1)
    return delta_chase(noisy, pick("C03"), _truth(clean), focus).fixes.filter("round > 0").drop("round")


@query("baseline_trusting_round1", f"""WITH {DIRTY}, p AS (SELECT o AS nid, 'cust_name' AS attr, v.value FROM ({tw.matches_sql(RULES['C03'])}) m JOIN attrs v ON v.nid = m.c AND v.attr = 'name' LEFT JOIN attrs w ON w.nid = m.o AND w.attr = 'cust_name' WHERE w.value IS DISTINCT FROM v.value),
 n AS (SELECT nid, attr, value, count(*) AS n FROM p GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY nid, attr ORDER BY n DESC, value) AS r FROM n) SELECT nid, attr, value FROM r WHERE r = 1""")
def baseline_trusting_round1(s, d):
    return baselines.vote(baselines.proposals(dirty(s, d)[1], pick("C03")))


#: Names of customers and nations are right, so two rules that copy them give one round of changes.
@query("baseline_trusting", f"WITH {DIRTY} SELECT nid, attr, old AS value FROM error_log WHERE attr = 'cust_name' OR (attr = 'nation_name' AND nid LIKE 'c:%')")
def baseline_trusting(s, d):
    noisy = dirty(s, d, scope=seen_by("C03", "C14"))[1]
    return measures.changed_cells(noisy, baselines.trusting_repair(noisy, pick("C03", "C14"), "values")[0])


@query("baseline_key_matcher", SQL["fix_recursive_keys"])
def baseline_key_matcher(s, d):
    noisy = _key_chase(s, d)[0]
    return baselines.key_match(noisy, pick("C04", "C07", "C08")).filter("node <> rep").select(F.col("node").alias("copy"), "rep")


@functools.lru_cache(maxsize=4)
def _with_copies(s, d):
    noisy, log = synth.inject_duplicates(graphs.commerce(s, d), ERR, labels=("nation", "customer"))
    return stored(noisy), cut(log, "log")


@query("baseline_cluster_pairs", tw.clusters_sql(_COPIES, "nation", "name", 0.6))
def baseline_cluster_pairs(s, d):
    return baselines.cluster_resolve(_with_copies(s, d)[0], "nation", "name")


@query("baseline_cluster_customers", tw.clusters_sql(_COPIES, "customer", "name", 0.6))
def baseline_cluster_customers(s, d):
    cells = ("name", "segment", "bal", "nation_name")
    plain = graphs.commerce(s, d, Scope(frozenset(["customer", "nation"]), frozenset(["in"]), frozenset(("customer", a) for a in cells)))
    noisy, _ = synth.inject_duplicates(plain, ERR, labels=("nation", "customer"))
    return baselines.cluster_resolve(stored(noisy), "customer", "name")


# decisions
def _coverage(s, d):
    """Violations that remain with all names in the truth, and with the name of nation 3 alone: a cell without a certain value is one."""
    clean, noisy, _ = dirty(s, d, scope=seen_by("C14", "C16"))
    some = truth_fixes(clean.attrs.filter("attr = 'name' and nid = 'n:3'"))
    n = lambda rules, truth: covers(noisy, rules, truth)[1].agg(F.count("*").alias("n"))
    return n(pick("C14", "C16"), _truth(clean, ("name",))).select(F.col("n").alias("covered")).crossJoin(n(pick("C14"), some).select(F.col("n").alias("left_over")))  # one row each


query("consistent_flag", "SELECT true AS consistent, count(*) = 0 AS trainable FROM labels WHERE quality = 1 AND toxic = 1")(
    lambda s, d: s.createDataFrame([(is_consistent(graphs.commerce(s, d), pick("C14", "C16"), _truth(graphs.commerce(s, d), ("name",)))[0], is_consistent(graphs.corpus(s, d), pick("D03a", "D03b"), truth_fixes(graphs.corpus(s, d).attrs.filter("attr in ('quality', 'toxic')")))[0])], "consistent boolean, trainable boolean")
)
query("conflict_rows", "SELECT CAST(count(*) AS BIGINT) AS n FROM labels WHERE quality = 1 AND toxic = 1")(
    lambda s, d: is_consistent(graphs.corpus(s, d), pick("D03a", "D03b"), truth_fixes(graphs.corpus(s, d).attrs.filter("attr in ('quality', 'toxic')")))[1].select("cls").distinct().agg(F.count("*").alias("n"))
)
query("coverage_violations", f"WITH {DIRTY} SELECT CAST(0 AS BIGINT) AS covered, (SELECT count(*) FROM edges WHERE elabel = 'in' AND src LIKE 'c:%' AND dst <> 'n:3') AS left_over")(_coverage)
query("certain_fix_flag", "SELECT true AS certain")(lambda s, d: s.createDataFrame([(is_certain(graphs.commerce(s, d), pick("C14"), _truth(graphs.commerce(s, d), ("name",)), None, ("same_term", "c:1", "nation_name", graphs.commerce(s, d).edges.filter("src = 'c:1' and elabel = 'in'").first()["dst"], "name", None)),)], "certain boolean"))

# placement
_TEN = "SELECT nid, row_number() OVER (ORDER BY nid) - 1 AS i FROM (SELECT 'c:' || c_custkey AS nid FROM customer WHERE c_mktsegment = '{}')"
_SLOTS = f"SELECT a.nid AS f0, b.nid AS f1, CAST((a.i * (SELECT count(*) FROM ({_TEN.format('MACHINERY')})) + b.i) % 5 AS INTEGER) AS worker FROM ({_TEN.format('BUILDING')}) a, ({_TEN.format('MACHINERY')}) b"


@query("balanced_slots", _SLOTS)
def balanced_slots(s, d):
    c = s.read.parquet(f"{d}/customer.parquet").withColumn("nid", F.concat(F.lit("c:"), "c_custkey"))
    return placement.balanced_combinations([c.filter(F.col("c_mktsegment") == x).select("nid") for x in ("BUILDING", "MACHINERY")], 5).select("f0", "f1", "worker")


query("slot_histogram", f"SELECT worker, count(*) AS n FROM ({_SLOTS}) GROUP BY worker")(lambda s, d: balanced_slots(s, d).groupBy("worker").agg(F.count("*").alias("n")))

# discovery
query("discover_triples", f"WITH {tw.graph_ctes('commerce')} SELECT a.label AS slabel, e.elabel, b.label AS dlabel, count(DISTINCT e.src) AS support FROM edges e JOIN nodes a ON a.nid = e.src JOIN nodes b ON b.nid = e.dst GROUP BY ALL")(lambda s, d: discovery.triples(graphs.commerce(s, d)))
query("discover_constants", f"WITH {tw.graph_ctes('commerce')}, t AS (SELECT label, count(*) AS total FROM nodes GROUP BY label), c AS (SELECT label, attr, value, count(*) AS n FROM attrs a JOIN nodes n ON n.nid = a.nid GROUP BY ALL) SELECT c.label, attr, value, n, total FROM c JOIN t ON t.label = c.label WHERE n >= total * 0.2")(lambda s, d: discovery.constants(graphs.commerce(s, d)).select("label", "attr", "value", "n", "total"))
query("discover_variable_literals", f"""WITH {tw.graph_ctes('activity')}, x AS (SELECT a.label AS slabel, e.elabel, b.label AS dlabel, p.attr AS attr1, q.attr AS attr2, count(DISTINCT e.src) AS support, CAST(sum(CASE WHEN p.value = q.value THEN 1 ELSE 0 END) AS BIGINT) AS held, count(*) AS n
 FROM edges e JOIN nodes a ON a.nid = e.src JOIN nodes b ON b.nid = e.dst JOIN attrs p ON p.nid = e.src JOIN attrs q ON q.nid = e.dst GROUP BY ALL) SELECT slabel, elabel, dlabel, attr1, attr2, support, held FROM x WHERE held >= n""")(lambda s, d: discovery.variable_literals(graphs.activity(s, d)))
query("discover_rules")(lambda s, d: discovery.rule_table(graphs.activity(s, d), discovery.discover_rules(graphs.activity(s, d))))


def stated(s: SparkSession, d: str) -> DataFrame:
    """Rule texts that rows state: lines of a part have its brand, customers of one number are one, a supplier is not its card."""
    t, key = lambda n: s.read.parquet(f"{d}/{n}.parquet"), lambda c: F.col(c).cast("string")
    q = lambda c: F.concat(F.lit('"'), c, F.lit('"'))
    brand = F.replace(F.coalesce("p_brand", F.lit("")), F.lit('"'), F.lit(""))
    parts = t("part").select(F.concat(F.lit("V"), key("p_partkey"), F.lit(": (l:line)-[of_part]->(p:part) | p.no = "), q(key("p_partkey")), F.lit(" -> l.brand_name = "), q(brand)).alias("text"))
    customers = t("customer").select(F.concat(F.lit("K"), key("c_custkey"), F.lit(": (c:customer), (d:customer) | c.no = "), q(key("c_custkey")), F.lit(", d.no = "), q(key("c_custkey")), F.lit(" -> c.id = d.id")).alias("text"))
    suppliers = t("supplier").select(F.concat(F.lit("F"), key("s_suppkey"), F.lit(": (s:supplier)-[named]->(k:namecard) | s.no = "), q(key("s_suppkey")), F.lit(" -> s.id != k.id")).alias("text"))
    return parts.unionByName(customers).unionByName(suppliers)


query("rule_catalogue", """SELECT 'V' || p_partkey AS rule, 'value' AS kind, 2 AS n_nodes, 1 AS n_edges, 'p.no = "' || p_partkey || '"' AS premise, 'l.brand_name = "' || replace(coalesce(p_brand, ''), '"', '') || '"' AS consequence FROM part
 UNION ALL SELECT 'K' || c_custkey, 'key', 2, 0, 'c.no = "' || c_custkey || '"; d.no = "' || c_custkey || '"', 'c.id = d.id' FROM customer
 UNION ALL SELECT 'F' || s_suppkey, 'forbidding', 2, 1, 's.no = "' || s_suppkey || '"', 's.id != k.id' FROM supplier""")(lambda s, d: discovery.parsed_table(stated(s, d)))
__all__ = ["COMMERCE", "QUERIES", "SQL"]
