"""Queries of the cleaning loop, the gold standard, rounds of a user, the running example and the product graph."""

from __future__ import annotations

from pyspark.sql import functions as F

from verigraph import sql_twins as tw
from verigraph.model import PropertyGraph, parse_rule
from verigraph.operators.chase import GoldUser, balanced_chase, delta_chase, truth_fixes
from verigraph.operators.loop import CleaningLoop, f_by_round, gold
from verigraph.plans.cut import cut, stored
from verigraph.queries_graph import _H, _NEAR, dirty, seen_by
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


#: The fixes of the running example and the superstep each follows in.
_EXAMPLE = "('same_term', 'o1', 'item', 1), ('same_term', 'o2', 'item', 1), ('same_node', 'o1', NULL, 2), ('same_term', 'o2', 'customer', 2), ('same_node', 'a1', NULL, 3), ('const', 'o1', 'is_fraud', 4)"


@query("running_example", f"SELECT * FROM (VALUES {_EXAMPLE}) v(kind, n1, a1, round)")
def running_example(s, d):
    g, truth = graphs.toy(s)
    out = delta_chase(g, [parse_rule(x) for x in graphs.TOY_RULES], truth_fixes(truth), s.createDataFrame([("p1",)], "nid string"))
    return out.fixes.filter("round > 0").select("kind", "n1", "a1", "round")


@query("gold_standard", f"WITH {tw.graph_ctes('commerce')} SELECT nid, attr, value FROM attrs UNION ALL SELECT nid, 'closed', 'true' FROM attrs WHERE attr = 'status' AND value = 'F'")
def gold_standard(s, d):
    """Cells of the clean graph and those that rules create on it."""
    return gold(stored(graphs.commerce(s, d)), pick("C03", "C14", "C19a")).attrs.select("nid", "attr", "value")


#: Orders of a focus whose customer's name is validated are right without a user; one round tells the other names.
@query("measure_f_by_round", f"""{_NEAR.format(n=4)}, judged AS (SELECT f.nid, {_H("e.dst || '|name'", 7)} % 10000 < 5000 AS known FROM focus f JOIN edges e ON e.src = f.nid AND e.elabel = 'placed_by'),
 c AS (SELECT count(*) FILTER (WHERE known) AS k, count(*) AS n FROM judged)
 SELECT 0 AS user_round, 1.0::DOUBLE AS precision, round(k / n, 6) AS recall, round(2 * (k / n) / (1 + k / n), 6) AS f FROM c UNION ALL SELECT 1, 1.0, 1.0, 1.0 FROM c WHERE k < n""")
def measure_f_by_round(s, d):
    clean, noisy, log = dirty(s, d)
    log = log.filter("attr = 'cust_name'")
    focus = cut(synth.sample_focus(log, 4, 1), "focus")
    some = synth.sample_truth(clean.attrs.filter("attr = 'name' and nid like 'c:%'"), 0.5)
    out = delta_chase(noisy, pick("C03"), truth_fixes(some), focus, GoldUser(clean.attrs))
    return f_by_round(noisy, out, clean.attrs, log, focus).select("user_round", "precision", "recall", "f")


@query("cleaning_loop", _NEAR.format(n=4) + "SELECT DISTINCT l.nid, l.attr, l.old AS value FROM told JOIN error_log l ON l.nid = told.o AND l.attr = 'cust_name'")
def cleaning_loop(s, d):
    """A pick with a user tells the names of the customers of four orders; offline, all orders of these customers become right."""
    clean, noisy, log = dirty(s, d)
    loop = CleaningLoop(noisy, pick("C03"), user=GoldUser(clean.attrs))
    loop.online(synth.sample_focus(log.filter("attr = 'cust_name'"), 4, 1))
    old = noisy.attrs.select("nid", "attr", F.col("value").alias("old"))
    cells = loop.offline().repair.attrs.filter("certain").join(old, ["nid", "attr"], "left").filter("not (value <=> old)")
    return cells.select("nid", "attr", "value")


def _products(s, d, scope=None):
    """Copies of parts and suppliers, and lines with wrong brands; numbers, types, sizes and brands of parts are validated."""
    clean, copies = synth.inject_duplicates(stored(graphs.commerce(s, d, scope)), 0.02, labels=("part", "supplier"))
    noisy, log = synth.inject_values(clean, 0.02, copies={"line": ("brand_name",)})
    truth = truth_fixes(clean.attrs.filter(F.col("attr").isin("no", "type", "size", "brand_name") & F.col("nid").startswith("p:")))
    return clean, stored(PropertyGraph(noisy.nodes, noisy.edges, noisy.attrs)), copies, log, truth


_PRODUCTS = f"{tw.graph_ctes('commerce', tw.noise_ctes(0.02, 42, {'line': ('brand_name',)}))}, {tw.duplicate_ctes(0.02, 42, ('part', 'supplier'))}"


@query("case_products", f"WITH {_PRODUCTS} SELECT 'node' AS kind, copy AS n, CAST(NULL AS VARCHAR) AS attr, nid AS told FROM chosen UNION ALL SELECT 'cell', nid, attr, old FROM error_log")
def case_products(s, d):
    """The product graph offline: parts match by brand and validated cells, suppliers by their card, lines take the brand of their part."""
    _, noisy, _, _, truth = _products(s, d)
    out = balanced_chase(noisy, pick("C10", "C11", "C12"), truth)
    nodes = out.closure.node_rep.filter("node <> rep").select(F.lit("node").alias("kind"), F.col("node").alias("n"), F.lit(None).cast("string").alias("attr"), F.col("rep").alias("told"))
    old = noisy.attrs.select("nid", "attr", F.col("value").alias("old"))
    cells = out.repair.attrs.filter("certain and attr = 'brand_name' and nid like 'l:%'").join(old, ["nid", "attr"], "left").filter("not (value <=> old)")
    return nodes.unionByName(cells.select(F.lit("cell").alias("kind"), F.col("nid").alias("n"), "attr", F.col("value").alias("told")))


@query("case_products_online", f"WITH {_PRODUCTS}, new AS (SELECT copy, nid FROM chosen WHERE copy LIKE 's:%' ORDER BY md5(copy || '|1'), copy LIMIT 4) SELECT copy, nid AS rep FROM new")
def case_products_online(s, d):
    """Suppliers that just arrived are picked and found to be known ones."""
    _, noisy, copies, _, truth = _products(s, d, seen_by("C12"))
    focus = synth.sample_focus(copies.filter("copy like 's:%'").select(F.col("copy").alias("nid")), 4, 1)
    out = delta_chase(noisy, pick("C12"), truth, focus)
    return out.closure.node_rep.filter("node <> rep").select(F.col("node").alias("copy"), "rep")


__all__ = ["QUERIES", "SQL"]
