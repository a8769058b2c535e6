"""Queries of the worked examples, measures and experiment workloads."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from verigraph import sql_twins as tw
from verigraph.functions import measures
from verigraph.model import GraphRule, Literal, Pattern, PropertyGraph, from_cfd, from_egd, parse_rule
from verigraph.operators import baselines, placement
from verigraph.operators.chase import GoldUser, OnlineSession, balanced_chase, bounds, delta_chase, precedence, truth_fixes
from verigraph.operators.closure import close
from verigraph.operators.discovery import parsed_table
from verigraph.plans.cut import cut
from verigraph.plans.matching import satisfies, violations
from verigraph.queries_graph import SQL as GRAPH_SQL
from verigraph.queries_graph import ERR, _fix_rows, _H, _key_chase, _with_copies, dirty, seen_by, stated
from verigraph.rules import pick
from verigraph.sources import graphs, synth

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(fn):
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return keep


# rules
@query("rule_precedence", """WITH w AS (SELECT event_type AS a, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events), p AS (SELECT DISTINCT a, b FROM w WHERE a IS NOT NULL AND b IS NOT NULL)
 SELECT x.a || '_to_' || x.b AS rule, y.a || '_to_' || y.b AS next FROM p x JOIN p y ON x.b = y.a""")
def rule_precedence(s, d):
    """A rule for each two types of events in a row: those that read what it writes come after it."""
    e = s.read.parquet(f"{d}/events.parquet")
    after = e.select(F.col("event_type").alias("a"), F.lead("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("b")).filter("a is not null and b is not null").distinct()
    two = Pattern((("e", "event"), ("f", "event")), (("e", "next", "f"),))
    rules = [GraphRule(f"{r['a']}_to_{r['b']}", two, (Literal("e", r["a"], "=", None, None, "seen"),), (Literal("f", r["b"], "=", None, None, "due"),)) for r in after.collect()]  # pairs of types
    return s.createDataFrame([(a, b) for a, then in precedence(rules).items() for b in then], "rule string, next string")


@query("rules_from_json", "SELECT 'V' || p_partkey AS rule FROM part UNION ALL SELECT 'K' || c_custkey FROM customer UNION ALL SELECT 'F' || s_suppkey FROM supplier")
def rules_from_json(s, d):
    """Rule texts as a JSON column, read back and parsed."""
    kept = stated(s, d).select(F.to_json(F.array("text")).alias("rules"))
    return parsed_table(kept.select(F.explode(F.from_json("rules", "array<string>")).alias("text"))).select("rule")


query("viol_constant_dependency", "SELECT 'cfd_order_closed' AS rule, 't=o:' || o_orderkey AS match FROM orders WHERE o_orderstatus = 'F'")(lambda s, d: violations(graphs.commerce(s, d), [from_cfd("order", {"status": "F"}, "closed", "true")]).select("rule", "match"))
query("viol_equality_dependency", "SELECT 'one_name' AS rule, 't=n:' || a.n_nationkey || ';u=n:' || b.n_nationkey AS match FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_name <> b.n_name")(
    lambda s, d: violations(graphs.commerce(s, d), [from_egd("one_name", {"t": "nation", "u": "nation"}, [("t.region_name", "u.region_name")], ("t.name", "u.name"))]).select("rule", "match")
)
@query("satisfied_flag", "SELECT true AS clean, false AS noisy")
def satisfied_flag(s, d):
    """Whether a rule holds on the clean and on the noisy graph; both have the same labelled edges."""
    clean, noisy, _ = dirty(s, d, scope=seen_by("C03"))
    edges = cut(clean.labelled_edges(), "labelled")
    return s.createDataFrame([tuple(satisfies(g, pick("C03"), None, edges) for g in (clean, noisy))], "clean boolean, noisy boolean")


# measures
query("measure_fixes_by_round", f"""WITH {tw.graph_ctes('commerce')}, o AS (SELECT nid, label, {_H('nid', 42)} % 10000 AS d FROM nodes WHERE label IN ('nation', 'customer')), r AS (SELECT *, row_number() OVER (PARTITION BY label ORDER BY d, nid) AS r FROM o)
 SELECT CASE label WHEN 'nation' THEN 'C08' ELSE 'C04' END AS rule, count(*) AS n FROM r WHERE d < 200 OR r = 1 GROUP BY ALL""")(
    # copies of nations and of customers are matched by one link each
    lambda s, d: _key_chase(s, d)[2].fixes.filter("round > 0 and kind = 'same_node'").groupBy("rule").agg(F.count_distinct("n2").alias("n"))
)
@query("measure_speedup", f"WITH n AS (SELECT count(*) FILTER (WHERE c_mktsegment = 'BUILDING') * count(*) FILTER (WHERE c_mktsegment = 'MACHINERY') AS k FROM customer) SELECT CAST(p AS INTEGER) AS p, round(k / ceil(k / p), 4) AS speedup FROM n, (SELECT unnest([4, 8, 12, 16, 20]) AS p)")
def measure_speedup(s, d):
    """Pairs in all over those of the fullest worker, for an even split over p workers."""
    side = lambda x: s.read.parquet(f"{d}/customer.parquet").filter(F.col("c_mktsegment") == x).select(F.concat(F.lit("c:"), "c_custkey").alias("nid"))
    pairs = placement.balanced_combinations([side("BUILDING"), side("MACHINERY")], 240).select("worker")
    loads = pairs.groupBy("worker").agg(F.count("*").alias("n"))  # 240 is a multiple of every p
    each = loads.select("n", F.explode(F.array(*[F.struct(F.lit(p).alias("p"), F.pmod("worker", F.lit(p)).alias("w")) for p in (4, 8, 12, 16, 20)])).alias("x"))
    return each.groupBy("x.p", "x.w").agg(F.sum("n").alias("n")).groupBy("p").agg(F.round(F.sum("n") / F.max("n"), 4).alias("speedup"))


query("measure_bounds", "SELECT true AS within")(
    lambda s, d: (lambda out, g: s.createDataFrame([(out.fixes.count() <= bounds(pick("C04", "C07", "C08"), g.attrs.count() + g.nodes.count(), out.fixes.filter("round = 0").count())["eq"],)], "within boolean"))(_key_chase(s, d)[2], _key_chase(s, d)[0])
)
@query("measure_improvement", """WITH a AS (SELECT o_orderpriority, avg(o_totalprice) FILTER (WHERE o_orderstatus = 'F') AS x, avg(o_totalprice) FILTER (WHERE o_orderstatus = 'O') AS y FROM orders GROUP BY o_orderpriority)
 SELECT 0.0::DOUBLE AS none, coalesce(round(avg((x - y) / y * 100), 4), 0.0)::DOUBLE AS gain FROM a WHERE x IS NOT NULL AND y <> 0""")
def measure_improvement(s, d):
    """Mean gain of the mean total of finished orders over that of open ones by priority; none over themselves."""
    mean = lambda x: F.avg(F.when(F.col("o_orderstatus") == x, F.col("o_totalprice")))
    rows = s.read.parquet(f"{d}/orders.parquet").groupBy("o_orderpriority").agg(mean("F").alias("x"), mean("O").alias("y")).filter("x is not null and y is not null").collect()  # a row a priority
    x, y = [r["x"] for r in rows], [r["y"] for r in rows]
    return s.createDataFrame([(float(measures.improvement(y, y)), round(float(measures.improvement(x, y)), 4))], "none double, gain double")


@query("measure_user_effort")
def measure_user_effort(s, d):
    """Rounds with a user who knows the clean cells, the fields asked in each, and how truth grows."""
    clean, noisy, log = dirty(s, d)
    out = delta_chase(noisy, pick("C03"), [], synth.sample_focus(log.filter("attr = 'cust_name'"), 4, 1), GoldUser(clean.attrs))
    return s.createDataFrame([(x["round"], x["fields"]) for x in out.user_log], "round int, fields int")


@query("session_truth_grows")
def session_truth_grows(s, d):
    """Truth after none, one and two focus sets of one session."""
    clean, noisy, log = dirty(s, d)
    session = OnlineSession(noisy, pick("C03"), truth_fixes(clean.attrs.filter("attr = 'name'")))
    rows = [(0, session.truth[0].count())]
    for seed in (1, 2):
        session.pick(synth.sample_focus(log.filter("attr = 'cust_name'"), 4, seed))
        rows.append((seed, session.truth[0].count()))
    return s.createDataFrame(rows, "picks int, n long")


# baseline variants
query("baseline_trusting_entities", GRAPH_SQL["fix_recursive_keys"])(lambda s, d: baselines.trusting_repair(_key_chase(s, d)[0], pick("C04", "C07", "C08"), "entities")[1].filter("node <> rep").select(F.col("node").alias("copy"), "rep"))
#: Copies are the only near neighbours here, so the smaller of each pair is the centre.
query("baseline_cluster_center", f"SELECT * FROM ({GRAPH_SQL['baseline_cluster_pairs']})")(lambda s, d: baselines.cluster_resolve(_with_copies(s, d)[0], "nation", "name", cluster="center"))


# the balanced chase on placed work
_COPIES = f"{tw.graph_ctes('commerce')}, {tw.duplicate_ctes(ERR, 42, ('nation', 'customer'))}"


def _placed(s, d, placement):
    noisy, _ = _with_copies(s, d)
    return balanced_chase(noisy, pick("C04", "C07", "C08"), truth_fixes(noisy.attrs.filter("attr = 'name'")), p=8, placement=placement)


for _how in ("even", "random"):
    query(f"fix_balanced_{_how}", GRAPH_SQL["fix_recursive_keys"])(
        lambda s, d, how=_how: _placed(s, d, "balanced" if how == "even" else how).closure.node_rep.filter("node <> rep").select(F.col("node").alias("copy"), "rep")
    )


@query("measure_balance", "SELECT true AS even_is_even, true AS random_is_not_better")
def measure_balance(s, d):
    """Largest over mean load of partial matches and candidates in each superstep: even numbers against random homes."""
    even, loose = ({step: (x, n) for step, x, n in _placed(s, d, how).workers.balance()} for how in ("balanced", "random"))
    # numbered loads differ by a row a rule and stage, whatever their number
    level = all(x <= 1 + 8 * 2 * 3 / n for x, n in even.values())
    return s.createDataFrame([(level, all(even[k][0] <= loose[k][0] + 1e-9 or even[k][1] < 1000 for k in even if k in loose))], "even_is_even boolean, random_is_not_better boolean")


@query("fix_interleaved", f"""WITH {_COPIES} SELECT 'node' AS kind, copy AS n, CAST(NULL AS VARCHAR) AS attr, nid AS told FROM chosen
 UNION ALL SELECT 'cell', nid, 'nation_name', n_name FROM (SELECT c.src AS nid, b.value AS n_name FROM led c JOIN nodes x ON x.nid = c.src AND x.label = 'customer' JOIN all_attrs b ON b.nid = c.dst AND b.attr = 'name' WHERE c.elabel = 'in')""")
def fix_interleaved(s, d):
    """Regions, nations, then customers match; a key over a cell that has to be repaired first waits for it.

    Customers' nation names are wrong or not as they are: they come from the name of the
    nation, and customers match by name and by these repaired cells.
    """
    noisy, _ = _with_copies(s, d)
    blind = PropertyGraph(noisy.nodes, noisy.edges, noisy.attrs.withColumn("value", F.when((F.col("attr") == "nation_name") & F.col("nid").startswith("c:"), F.concat(F.lit("?"), "nid")).otherwise(F.col("value"))))
    placed = parse_rule("K01: (c:customer), (d:customer) | c.name = d.name, c.nation_name = d.nation_name -> c.id = d.id")
    out = balanced_chase(blind, [*pick("C07", "C08", "C14"), placed], truth_fixes(noisy.attrs.filter("attr = 'name'")))
    nodes = out.closure.node_rep.filter("node <> rep").select(F.lit("node").alias("kind"), F.col("node").alias("n"), F.lit(None).cast("string").alias("attr"), F.col("rep").alias("told"))
    cells = out.repair.attrs.filter("attr = 'nation_name' and certain and nid like 'c:%'").select(F.lit("cell").alias("kind"), F.col("nid").alias("n"), "attr", F.col("value").alias("told"))
    return nodes.unionByName(cells)


# rules with inequalities, wildcards and created attributes under the chase
@query("fix_wildcard_node", f"WITH {tw.graph_ctes('commerce')} SELECT e.src AS nid, 'nation_name' AS attr, a.value FROM edges e JOIN attrs a ON a.nid = e.dst AND a.attr = 'name' WHERE e.elabel = 'in'")
def fix_wildcard_node(s, d):
    out = balanced_chase(dirty(s, d)[1], pick("C17"), truth_fixes(graphs.commerce(s, d).attrs.filter("attr = 'name'")))
    return out.repair.attrs.filter("attr = 'nation_name' and certain").select("nid", "attr", "value")


@query("fix_wildcard_edge", f"WITH {tw.graph_ctes('commerce')} SELECT e.src AS nid, 'supp_name' AS attr, a.value FROM edges e JOIN attrs a ON a.nid = e.dst AND a.attr = 'name' WHERE e.elabel = 'from'")
def fix_wildcard_edge(s, d):
    out = balanced_chase(dirty(s, d)[1], pick("C18"), truth_fixes(graphs.commerce(s, d).attrs.filter("attr = 'name'")))
    return out.repair.attrs.filter("attr = 'supp_name' and certain").select("nid", "attr", "value")


@query("fix_unequal_constants", f"WITH {tw.graph_ctes('commerce')} SELECT nid AS n1, 'channel' AS a1, 'site' AS value FROM attrs WHERE attr = 'cust_segment' AND value <> 'BUILDING'")
def fix_unequal_constants(s, d):
    """An inequality that two different known constants entail gives another inequality."""
    g = graphs.commerce(s, d)
    out = balanced_chase(g, pick("C20"), truth_fixes(g.attrs.filter("attr = 'cust_segment'")))
    return out.fixes.filter("kind = 'diff_const'").select("n1", "a1", "value")


@query("fix_forbidden_pairs", "SELECT least('c:' || a.c_custkey, 'c:' || b.c_custkey) AS a, greatest('c:' || a.c_custkey, 'c:' || b.c_custkey) AS b FROM customer a JOIN customer b ON a.c_mktsegment = 'BUILDING' AND b.c_mktsegment = 'MACHINERY' AND a.c_nationkey = b.c_nationkey")
def fix_forbidden_pairs(s, d):
    """The forbidding rule within a nation: customers of two segments are never one; pairs as the rule asks."""
    g = graphs.commerce(s, d)
    rule = parse_rule('C06n: (c:customer)-[in]->(n:nation), (d:customer)-[in]->(n) | c.segment = "BUILDING", d.segment = "MACHINERY" -> c.id != d.id')
    out = balanced_chase(g, [rule], truth_fixes(g.attrs.filter("attr = 'segment'")))
    return out.closure.neq_nodes.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


@query("closure_neq", "SELECT DISTINCT least(x.c, y.c) AS a, greatest(x.c, y.c) AS b FROM (SELECT 'e:' || event_id AS n, min('e:' || event_id) OVER (PARTITION BY user_id) AS c, 'e:' || lead(event_id) OVER (ORDER BY event_id) AS m FROM events) x JOIN (SELECT 'e:' || event_id AS n, min('e:' || event_id) OVER (PARTITION BY user_id) AS c FROM events) y ON x.m = y.n WHERE x.c <> y.c")
def closure_neq(s, d):
    """Events of a user are one class, neighbours by number with other users are said to differ: differences carry over classes."""
    from pyspark.sql import Window

    e = s.read.parquet(f"{d}/events.parquet").select("user_id", "event_id", F.concat(F.lit("e:"), "event_id").alias("n"))
    first = e.groupBy("user_id").agg(F.min("n").alias("m"))
    same = e.join(first, "user_id").filter("n <> m").select(F.lit("same_node").alias("kind"), F.col("m").alias("n1"), F.col("n").alias("n2"))
    after = e.withColumn("part", F.expr("event_id div 1000"))
    w = Window.partitionBy("part").orderBy("event_id")
    ends = after.groupBy("part").agg(F.max_by("n", "event_id").alias("n"), F.max_by("user_id", "event_id").alias("user_id"), F.max("event_id").alias("last"))
    starts = after.groupBy("part").agg(F.min_by("n", "event_id").alias("n2"), F.min_by("user_id", "event_id").alias("u2"))
    inner = after.withColumns({"n2": F.lead("n").over(w), "u2": F.lead("user_id").over(w)}).filter("n2 is not null").select("n", "user_id", "n2", "u2")
    across = ends.join(starts.withColumn("part", F.col("part") - 1), "part").select("n", "user_id", "n2", "u2")
    differ = inner.unionByName(across).filter("user_id <> u2").select(F.lit("diff_node").alias("kind"), F.col("n").alias("n1"), "n2")
    out = close(_fix_rows(s, same.unionByName(differ)))
    return out.neq_nodes.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


@query("catalogue_kinds", "SELECT kind, CAST(n AS INTEGER) AS n FROM (SELECT 'value' AS kind, count(*) AS n FROM part UNION ALL SELECT 'key', count(*) FROM customer UNION ALL SELECT 'forbidding', count(*) FROM supplier) WHERE n > 0")
def catalogue_kinds(s, d):
    return parsed_table(stated(s, d)).groupBy("kind").agg(F.count("*").cast("int").alias("n"))


__all__ = ["QUERIES", "SQL"]
