"""Experiment sweeps over the commerce graph: one table of outcomes a workload.

`python -m verigraph.experiments SF_DIR [WORKLOAD ...]` prints a Markdown table. Rows are
(workload, algorithm, parameter, at, precision, recall, f, seconds, work); work is the
rule evaluations of a chase, the largest over the mean load of a split, or fields asked.
"""

from __future__ import annotations

import sys
import time
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from verigraph.functions import measures
from verigraph.model import PropertyGraph, parse_rule
from verigraph.operators import baselines
from verigraph.operators.chase import GoldUser, balanced_chase, delta_chase, direct_chase, truth_fixes
from verigraph.operators.loop import f_by_round
from verigraph.plans.cut import cut, measured_broadcasts, stored
from verigraph.rules import pick
from verigraph.sources import graphs, synth

ROW = "workload string, algorithm string, parameter string, at double, precision double, recall double, f double, seconds double, work double"
VALUES = pick("C03", "C14", "C15", "C16", "C13", "C22", "C01")
SEEN = ("name", "no", "segment")
#: Cells that may be wrong: copies, and the names they are copied from.
WRONG = synth.COPIES | {"nation": ("region_name", "name"), "customer": ("nation_name", "name"), "region": ("name",)}
#: A key over a copied cell, so that matching needs a repair first.
PLACED = parse_rule('K01: (c:customer), (d:customer) | c.name = d.name, c.nation_name = d.nation_name -> c.id = d.id')


def _judge(name: str, algorithm: str, parameter: str, at: float, counts: DataFrame | None, seconds: float, work: float | None = None) -> tuple:
    r = measures.scores(counts).first() if counts is not None else None
    return (name, algorithm, parameter, float(at), *((r["precision"], r["recall"], r["f"]) if r else (None,) * 3), round(seconds, 2), None if work is None else float(work))


def _noise(clean: PropertyGraph, rate: float, rules: list = VALUES) -> tuple[PropertyGraph, DataFrame]:
    """The noisy graph, and the log of its wrong cells whose attribute the rules mention."""
    noisy, log = synth.inject_values(clean, rate, copies=WRONG)
    return noisy, log.filter(F.col("attr").isin(*sorted({a for r in rules for x in r.premise + r.consequence for _, a in x.terms()})))


def _values(name: str, parameter: str, at: float, clean: PropertyGraph, noisy: PropertyGraph, log: DataFrame, rules: list, truth: DataFrame, others: tuple[str, ...] = ("trusting",)) -> Iterator[tuple]:
    """Recall of wrong cells: certain fixes, and the baselines asked for."""
    began = time.time()
    out = balanced_chase(noisy, rules, truth_fixes(truth))
    counts = measures.value_counts(measures.changed_cells(noisy, out.repair), clean.attrs, log)
    yield _judge(name, "balanced", parameter, at, counts, time.time() - began, out.counters["rules_run"])
    if "trusting" in others:
        began = time.time()
        fixed, _ = baselines.trusting_repair(noisy, rules, "values")
        yield _judge(name, "trusting", parameter, at, measures.value_counts(measures.changed_cells(noisy, fixed), clean.attrs, log), time.time() - began)


def rules_sweep(s: SparkSession, d: str, shares: tuple[float, ...] = (0.3, 0.6, 1.0)) -> Iterator[tuple]:
    """Accuracy and time by the share of rules."""
    clean = graphs.commerce(s, d)
    noisy, log = _noise(clean, 0.02)
    for x in shares:
        yield from _values("rules", "share of rules", x, clean, noisy, log, VALUES[: max(1, round(len(VALUES) * x))], clean.attrs.filter(F.col("attr").isin(*SEEN)))


def truth_sweep(s: SparkSession, d: str, shares: tuple[float, ...] = (0.2, 0.6, 1.0)) -> Iterator[tuple]:
    """Accuracy by the share of validated cells: certain fixes need them, the trusting repairer looks at none."""
    clean = graphs.commerce(s, d)
    noisy, log = _noise(clean, 0.02, VALUES[:4])
    for x in shares:
        yield from _values("truth", "share of truth", x, clean, noisy, log, VALUES[:4], synth.sample_truth(clean.attrs.filter(F.col("attr").isin(*SEEN)), x))


def noise_sweep(s: SparkSession, d: str, rates: tuple[float, ...] = (0.004, 0.012, 0.02)) -> Iterator[tuple]:
    """Recall of wrong cells by their rate."""
    with measured_broadcasts(s):
        clean = stored(graphs.commerce(s, d, graphs.Scope.of(VALUES[:4])))
        for x in rates:
            noisy, log = _noise(clean, x, VALUES[:4])
            noisy, log = PropertyGraph(clean.nodes, clean.edges, cut(noisy.attrs, "attrs")), cut(log, "log")
            yield from _values("noise", "error rate", x, clean, noisy, log, VALUES[:4], clean.attrs.filter(F.col("attr").isin(*SEEN)))


def duplicates_sweep(s: SparkSession, d: str, rates: tuple[float, ...] = (0.02, 0.1)) -> Iterator[tuple]:
    """Recall of duplicates by their rate: keys over cells that must be repaired first."""
    plain = graphs.commerce(s, d)
    for x in rates:
        clean, copies = synth.inject_duplicates(plain, x, labels=("customer",))
        noisy, _ = synth.inject_values(clean, 0.1)
        truth = truth_fixes(clean.attrs.filter("attr = 'name'").unionByName(synth.sample_truth(clean.attrs.filter("attr = 'nation_name'"), 0.5)))
        rules = [*pick("C14"), PLACED]
        tries: dict[str, Callable[[], DataFrame]] = {
            "balanced": lambda: balanced_chase(noisy, rules, truth).closure.node_rep,
            "entities only": lambda: balanced_chase(noisy, rules, truth, rule_filter="key").closure.node_rep,
            "key matcher": lambda: baselines.key_match(noisy, [PLACED]),
            "cluster": lambda: baselines.cluster_resolve(noisy, "customer", "name"),
        }
        for algorithm, run in tries.items():
            began = time.time()
            counts = measures.entity_counts(run(), copies)
            yield _judge("duplicates", algorithm, "duplicate rate", x, counts, time.time() - began)


def focus_sweep(s: SparkSession, d: str, sizes: tuple[int, ...] = (2, 6)) -> Iterator[tuple]:
    """Online time by the size of the focus, and the fields a user is asked."""
    clean = graphs.commerce(s, d)
    noisy, log = synth.inject_values(clean, 0.02)
    names = truth_fixes(clean.attrs.filter("attr = 'name'"))
    for n in sizes:
        focus = synth.sample_focus(log.filter("attr = 'cust_name'"), n, 1)
        for algorithm, run in {"delta": delta_chase, "direct": direct_chase}.items():
            began = time.time()
            out = run(noisy, VALUES[:3], names, focus)
            near = log.join(out.designated, "nid", "left_semi").filter("attr = 'cust_name'")
            counts = measures.value_counts(measures.changed_cells(noisy, out.repair).join(focus, "nid", "left_semi"), clean.attrs, near.join(focus, "nid", "left_semi"))
            yield _judge("focus", algorithm, "focus nodes", n, counts, time.time() - began, out.counters["rules_run"])
        began = time.time()
        out = delta_chase(noisy, VALUES[:1], [], focus, GoldUser(clean.attrs))
        yield _judge("focus", "delta, asks a user", "focus nodes", n, None, time.time() - began, sum(x["fields"] for x in out.user_log))


def online_sweep(s: SparkSession, d: str, shares: tuple[float, ...] = (0.2, 0.6)) -> Iterator[tuple]:
    """Accuracy at a focus after every round of a user, by the share of validated names; the trusting repairer has no rounds. Work is the fields asked by then."""
    clean = graphs.commerce(s, d)
    noisy, log = synth.inject_values(clean, 0.02, copies={"order": ("cust_name",), "customer": ("name",)})
    noisy, log, rules = stored(noisy), cut(log, "log"), VALUES[:1]
    focus = cut(synth.sample_focus(log.filter("attr = 'cust_name'"), 4, 1), "focus")
    near = log.join(focus, "nid", "left_semi")
    for x in shares:
        truth = truth_fixes(synth.sample_truth(clean.attrs.filter("attr = 'name' and nid like 'c:%'"), x))
        for algorithm, run in {"delta": delta_chase, "direct": direct_chase}.items():
            began = time.time()
            out = run(noisy, rules, truth, focus, user=GoldUser(clean.attrs))
            took = time.time() - began
            for r in f_by_round(noisy, out, clean.attrs, log, focus).orderBy("user_round").collect():  # rounds: a handful
                asked = sum(y["fields"] for y in out.user_log[: r["user_round"]])
                yield ("online", f"{algorithm}, round {r['user_round']}", "share of truth", x, r["precision"], r["recall"], r["f"], round(took, 2), float(asked))
    began = time.time()
    fixed, _ = baselines.trusting_repair(noisy, rules, "values")
    counts = measures.value_counts(measures.changed_cells(noisy, fixed).join(focus, "nid", "left_semi"), clean.attrs, near)
    yield _judge("online", "trusting", "share of truth", 0.0, counts, time.time() - began)


def split_sweep(s: SparkSession, d: str, workers: tuple[int, ...] = (4, 12, 20)) -> Iterator[tuple]:
    """The largest over the mean load of workers: pairs of facts dealt by number, by hash, or placed with their first fact."""
    sizes = {x: s.read.parquet(f"{d}/customer.parquet").filter(F.col("c_mktsegment") == x).count() for x in ("BUILDING", "MACHINERY")}
    a, b = sizes.values()
    pairs = s.range(a * b).select(F.expr(f"id div {b}").alias("i"), F.expr(f"id % {b}").alias("j"), "id")
    for p in workers:
        for algorithm, worker in {"even split": F.col("id") % p, "random pair": F.pmod(F.xxhash64("i", "j"), F.lit(p)), "random home": F.pmod(F.xxhash64("i"), F.lit(p))}.items():
            began = time.time()
            load = pairs.groupBy(worker.alias("w")).agg(F.count("*").alias("n")).agg(F.max("n").alias("most"), F.sum("n").alias("all")).first()
            yield _judge("split", algorithm, "workers", p, None, time.time() - began, round(load["most"] * p / load["all"], 4))


def size_sweep(s: SparkSession, d: str, factors: tuple[float, ...] = (0.2, 0.6, 1.0)) -> Iterator[tuple]:
    """Time by the share of the graph."""
    whole = graphs.commerce(s, d)
    for x in factors:
        clean = synth.subgraph(whole, x)
        noisy, log = _noise(clean, 0.02, VALUES[:4])
        yield from _values("size", "share of nodes", x, clean, noisy, log, VALUES[:4], clean.attrs.filter(F.col("attr").isin(*SEEN)), ())


#: Patterns grown along the commerce graph: of each line, its order, customer, nation, region, supplier, part, brand and name card.
GROWN = ("(l)-[of_order]->(o:order)", "(o)-[placed_by]->(c:customer)", "(c)-[in]->(n:nation)", "(n)-[part_of]->(r:region)", "(l)-[from]->(s:supplier)", "(s)-[named]->(k:namecard)", "(l)-[of_part]->(p:part)", "(p)-[of_brand]->(b:brand)")


def pattern_sweep(s: SparkSession, d: str, sizes: tuple[int, ...] = (5, 7, 9), literals: tuple[int, ...] = (1, 4)) -> Iterator[tuple]:
    """Time by the number of pattern nodes and by the number of literals; work is the fixes."""
    clean = graphs.commerce(s, d)
    truth = truth_fixes(clean.attrs.filter("attr = 'name'"))
    wrote = ("l.customer = c.name", "l.nation = n.name", "l.region = r.name", "o.nation = n.name")
    for parameter, tries in {"pattern nodes": [(n, n, 1) for n in sizes], "literals": [(k, 5, k) for k in literals]}.items():
        for at, n, k in tries:
            rule = parse_rule(f"W{n}_{k}: (l:line), " + ", ".join(GROWN[: n - 1]) + " | -> " + ", ".join(wrote[:k]))
            began = time.time()
            out = balanced_chase(clean, [rule], truth)
            yield _judge("pattern", "balanced", parameter, at, None, time.time() - began, out.counters["fixes"])


def case_study(s: SparkSession, d: str) -> Iterator[tuple]:
    """A product graph: parts, suppliers and lines arrive with copies and wrong brands; their nodes are cleaned online, then all offline."""
    plain = graphs.commerce(s, d)
    clean, copies = synth.inject_duplicates(plain, 0.02, labels=("part", "supplier"))
    noisy, log = synth.inject_values(clean, 0.02, copies={"line": ("brand_name",)})
    rules = pick("C10", "C11", "C12")
    truth = truth_fixes(clean.attrs.filter(F.col("attr").isin("no", "type", "size", "brand_name") & F.col("nid").startswith("p:")))
    focus = synth.sample_focus(copies.select(F.col("copy").alias("nid")), 4, 1).unionByName(synth.sample_focus(log, 4, 1))
    for algorithm, run, of in (("online", lambda: delta_chase(noisy, rules, truth, focus), focus), ("offline", lambda: balanced_chase(noisy, rules, truth), None)):
        began = time.time()
        out = run()
        took = time.time() - began
        near = (lambda df, c: df) if of is None else (lambda df, c: df.join(of.withColumnRenamed("nid", c), c, "left_semi"))
        yield _judge("case study", f"{algorithm}, cells", "round", out.rounds, measures.value_counts(near(measures.changed_cells(noisy, out.repair), "nid"), clean.attrs, near(log, "nid")), took, out.counters["fixes"])
        yield _judge("case study", f"{algorithm}, copies", "round", out.rounds, measures.entity_counts(out.closure.node_rep, near(copies, "copy")), took, out.counters["fixes"])


SWEEPS = {"pattern": pattern_sweep, "case study": case_study, "rules": rules_sweep, "truth": truth_sweep, "noise": noise_sweep, "duplicates": duplicates_sweep, "focus": focus_sweep, "online": online_sweep, "split": split_sweep, "size": size_sweep}


def table(s: SparkSession, d: str, name: str, *values) -> DataFrame:
    """Outcomes of a sweep as a frame: a row for every run."""
    return s.createDataFrame(list(SWEEPS[name](s, d, *values)), ROW)


def main() -> None:
    spark = SparkSession.builder.config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    names = [x.split()[0] for x in ROW.split(", ")]
    print("| " + " | ".join(names) + " |\n" + "|---" * len(names) + "|")
    for name in sys.argv[2:] or list(SWEEPS):
        for row in SWEEPS[name](spark, sys.argv[1]):
            print("| " + " | ".join("" if v is None else str(v) for v in row) + " |", flush=True)


if __name__ == "__main__":
    main()
