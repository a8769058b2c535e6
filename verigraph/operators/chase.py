"""Certain fixes by chasing: direct, delta (online) and balanced (offline, supersteps)."""

from __future__ import annotations

import functools
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from verigraph.model import WILD, ChaseResult, GraphRule, Literal, PropertyGraph
from verigraph.operators.closure import FIXES, Closure, close, contract_edges, extend, repair
from verigraph.operators.placement import Workers
from verigraph.plans.cut import cut, release
from verigraph.plans.matching import Facts, match, violations

_none = lambda: F.lit(None).cast("string")


def truth_fixes(values: DataFrame | None = None, matches: DataFrame | None = None, mismatches: DataFrame | None = None) -> list[DataFrame]:
    """Validated cells (nid, attr, value) and pairs (nid1, nid2) as fixes of round 0."""
    row = lambda df, kind, **c: df.select(F.lit(kind).alias("kind"), *[c.get(x, _none()).cast("string").alias(x) for x in ("n1", "a1", "n2", "a2", "value")], F.lit("truth").alias("rule"), F.lit(0).alias("round"))
    out = []
    if values is not None:
        out.append(row(values, "const", n1=F.col("nid"), a1=F.col("attr"), value=F.col("value")))
    for df, kind in ((matches, "same_node"), (mismatches, "diff_node")):
        if df is not None:
            out.append(row(df, kind, n1=F.col("nid1"), n2=F.col("nid2")))
    return out


def templates(lit: Literal, labels: dict[str, str]) -> set[tuple]:
    """A literal with nodes replaced by labels: (label, attribute or None)."""
    return {(labels[lit.x], lit.attr)} | ({(labels[lit.y], lit.attr2)} if lit.y else set())


def precedence(rules: list[GraphRule]) -> dict[str, set[str]]:
    """Rules that a rule's consequence may enable: it writes what they read, or merges what they match."""
    fits = lambda a, b: a == b or WILD in (a, b)
    out: dict[str, set[str]] = {}
    for r in rules:
        wrote = set().union(*[templates(x, r.pattern.labels) for x in r.consequence])
        merged = {l for l, a in wrote if a is None}
        out[r.name] = set()
        for s in rules:
            read = set().union(set(), *[templates(x, s.pattern.labels) for x in s.premise])
            if any(fits(l, m) and a == b for l, a in wrote for m, b in read) or any(fits(l, m) for l in merged for _, m in s.pattern.nodes):
                out[r.name].add(s.name)
            elif any(x.kind == "const" and y.kind == "const" and x.const == y.const and x.attr == y.attr for x in r.consequence for y in s.premise):
                out[r.name].add(s.name)
    return out


def activate(rules: list[GraphRule], following: dict[str, set[str]], fired: set[str], touched: list[tuple[str, str | None]]) -> list[GraphRule]:
    """Rules a round needs: successors of the fired ones, and all that read an attribute or label whose class changed."""
    labels, attrs = {l for l, _ in touched}, {a for _, a in touched}
    out = []
    for r in rules:
        reads = {a for x in r.premise for _, a in templates(x, r.pattern.labels)}
        matched = {l for _, l in r.pattern.nodes}
        if any(r.name in following[f] for f in fired) or reads & attrs or (not r.premise and (matched & labels or WILD in matched)):
            out.append(r)
    return out


def _rows(df: DataFrame, rule: GraphRule, round_no: int) -> DataFrame:
    """Consequences of matches as fix rows."""
    col = lambda v: F.col(f"`{v}`")
    rows = []
    for lit in rule.consequence:
        same = lit.op == "="
        kind = {"id": "node", "term": "term", "const": "const"}[lit.kind]
        kind = "const" if same and kind == "const" else ("same_" if same else "diff_") + kind
        rows.append(F.struct(F.lit(kind).alias("kind"), col(lit.x).alias("n1"), F.lit(lit.attr).cast("string").alias("a1"), (col(lit.y) if lit.y else _none()).alias("n2"), F.lit(lit.attr2).cast("string").alias("a2"), F.lit(lit.const).cast("string").alias("value")))
    out = df.select(F.explode(F.array(*rows)).alias("f")).select("f.*")
    return out.filter("not (kind in ('same_node', 'same_term') and n1 = n2 and a1 <=> a2)").withColumns({"rule": F.lit(rule.name), "round": F.lit(round_no)})


def half(rule: GraphRule, m: dict[str, str]) -> tuple[GraphRule, list[tuple]]:
    """One side of a mirrored key, and what two sides must share: variables and terms."""
    from verigraph.model import Pattern

    a = rule.consequence[0].x
    side, seen = {a}, [a]
    while seen:  # what hangs on the target, without its mirror images
        v = seen.pop()
        for s, _, d in rule.pattern.edges:
            for p, q in ((s, d), (d, s)):
                if p == v and q not in side and m[q] not in side | ({q} if m[q] == q else set()) - {q}:
                    side.add(q)
                    seen.append(q)
    side |= {v for v, _ in rule.pattern.nodes if m[v] == v}
    for v, _ in rule.pattern.nodes:
        if v not in side and m[v] not in side:
            side.add(v)
    keep = {v for v in side}
    pattern = Pattern(tuple((v, l) for v, l in rule.pattern.nodes if v in keep), tuple(e for e in rule.pattern.edges if e[0] in keep and e[2] in keep))
    shared: list[tuple] = [(v,) for v in sorted(keep) if m[v] == v]
    own = []
    for lit in rule.premise:
        if lit.kind == "const" or lit.y and m[lit.x] != lit.y:
            if lit.vars <= keep:
                own.append(lit)
        elif lit.kind == "id":
            shared.append((lit.x if lit.x in keep else lit.y,))
        else:
            shared.append((lit.x, lit.attr) if lit.x in keep else (lit.y, lit.attr2))
    return GraphRule(rule.name, pattern, tuple(own), rule.consequence), shared


def star_links(g: PropertyGraph, rule: GraphRule, facts: Facts, edges: DataFrame, touch: DataFrame | None, deal=None) -> DataFrame:
    """(x, y) links of a mirrored key: matches of one half grouped by what halves share, every target to the least one.

    Linear in the half-matches; a self-join would be quadratic in a group. With touch, groups
    with a touched half count.
    """
    one, shared = half(rule, rule.mirror())
    df = match(g, one, facts, None, edges, deal)
    keys = []
    for i, s in enumerate(shared):
        if len(s) == 1:
            df = df.withColumn(f"_k{i}", F.col(f"`{s[0]}`"))
        else:
            side = facts.terms.filter(F.col("attr") == s[1]).select(F.col("nid").alias(s[0]), F.col("key").alias(f"_k{i}"))
            df = df.join(side, s[0])
        keys.append(f"_k{i}")
    x = rule.consequence[0].x
    if touch is not None:
        hot = touch.select(F.col("nid").alias("_t")).distinct()
        parts = [df.join(hot.withColumnRenamed("_t", v), v, "left_semi").select(*keys) for v, _ in one.pattern.nodes]
        df = df.join(functools.reduce(DataFrame.unionByName, parts).distinct(), keys, "left_semi")
    df = df.select(*keys, F.col(f"`{x}`").alias("_x")).distinct()
    least = df.groupBy(*keys).agg(F.min("_x").alias("_m"), F.max("_x").alias("_hi")).filter("_m <> _hi").drop("_hi")
    return df.join(least, keys).filter("_x <> _m").select(F.col("_m").alias(x), F.col("_x").alias(rule.consequence[0].y))


def derive(g: PropertyGraph, rule: GraphRule, facts: Facts, edges: DataFrame, touch: DataFrame | None, round_no: int, rewrite: bool = True, deal=None) -> DataFrame:
    mirrored = rewrite and rule.mirror() is not None
    if deal is not None:
        deal.at = (round_no, rule.name)
    df = star_links(g, rule, facts, edges, touch, deal) if mirrored else match(g, rule, facts, touch, edges, deal)
    return _rows(df, rule, round_no)


def _fresh(rows: DataFrame, c: Closure) -> DataFrame:
    """Rows that the closure does not entail."""
    at = c.terms
    t1 = at.select(F.col("nid").alias("n1"), F.col("attr").alias("a1"), F.col("cls").alias("_c1"), F.col("value").alias("_v1"))
    t2 = at.select(F.col("nid").alias("n2"), F.col("attr").alias("a2"), F.col("cls").alias("_c2"), F.col("value").alias("_v2"))
    df = rows.join(t1, ["n1", "a1"], "left").join(t2, ["n2", "a2"], "left")
    known = F.coalesce(
        F.when(F.col("kind") == "const", F.col("_v1") == F.col("value")).when(F.col("kind") == "same_term", (F.col("_c1") == F.col("_c2"))), F.lit(False)
    )
    df = df.filter(~known)
    if "diff_node" in c.kinds:
        df = df.join(c.neq_nodes.select(F.col("a").alias("n1"), F.col("b").alias("n2")).withColumn("kind", F.lit("diff_node")), ["kind", "n1", "n2"], "left_anti")
    if "diff_const" in c.kinds:
        df = df.join(c.neq_consts.select(F.col("cls").alias("_c1"), "value").withColumn("kind", F.lit("diff_const")), ["kind", "_c1", "value"], "left_anti")
    if "diff_term" in c.kinds:
        df = df.join(c.neq_terms.select(F.col("cls").alias("_c1"), F.col("cls2").alias("_c2")).withColumn("kind", F.lit("diff_term")), ["kind", "_c1", "_c2"], "left_anti")
    names = [x.split()[0] for x in FIXES.split(", ")]
    return df.select(*names).dropDuplicates(["kind", "n1", "a1", "n2", "a2", "value"])


def chase(
    g: PropertyGraph, rules: list[GraphRule], truth: list[DataFrame], focus: DataFrame | None = None, mode: str = "delta", user=None,
    max_fields: int = 8, max_rounds: int | None = None, order: list[str] | None = None, rewrite: bool = True, by_value: bool = True, until=None,
    workers: Workers | None = None,
) -> ChaseResult:
    """Fixes that follow from rules and truth.

    mode "direct": every rule over all matches that touch designated nodes, each round (with
    order, one rule a round in that order); "delta": active rules only, over matches that
    grow from nodes of the last fixes. A user is asked for fields of remaining violations when
    nothing more follows. The chase ends by itself; with max_rounds it raises when so many
    supersteps have not ended it. The closure, the edges and the designated nodes are kept and
    changed by what the last fixes moved; workers places the matches of every superstep.
    """
    spark = g.nodes.sparkSession
    began = time.time()
    premise_attrs = sorted({a for r in rules for x in r.premise for _, a in x.terms()})
    said = cut(functools.reduce(DataFrame.unionByName, truth) if truth else spark.createDataFrame([], FIXES), "fixes")
    parts, state = [said], close(said)  # fixes stay in the parts they came in
    following = precedence(rules)
    designated, frontier, active, log = focus, focus, list(rules), []
    supersteps, turn = 0, 0
    counters = {"fixes": 0, "supersteps": 0, "rules_run": 0, "changed_terms": 0}
    fixes = lambda: functools.reduce(DataFrame.unionByName, parts)

    def stopped() -> ChaseResult | None:
        bad = state.conflicts(g)
        if bad.limit(1).isEmpty():
            return None
        return ChaseResult(False, fixes(), bad, None, designated, supersteps, state, log, counters)

    if out := stopped():
        return out
    idle, flat, edges, merged = 0, None, None, state.moved if "same_node" in state.kinds else None
    while True:
        if max_rounds is not None and supersteps >= max_rounds:
            raise RuntimeError(f"the chase has not ended after {max_rounds} supersteps")
        supersteps += 1
        if flat is None:
            edges, flat = cut(g.labelled_edges(), "labelled", ("elabel",)), g
        if merged is not None:  # merged nodes go, and their edges with them
            old = edges
            edges = cut(contract_edges(edges, merged), "labelled", ("elabel",))
            release(old)
            flat = PropertyGraph(cut(flat.nodes.join(merged.select(F.col("node").alias("nid")), "nid", "left_anti"), "nodes"), edges, g.attrs)
            merged = None
        facts = state.facts(g, premise_attrs, by_value)
        if premise_attrs:
            facts = Facts(cut(facts.terms, "facts"), facts.neq_nodes, facts.neq_terms, facts.neq_consts, by_value)
        now = active
        if order is not None:
            now = [r for r in rules if r.name == order[turn % len(order)]]
            turn += 1
        touch = None
        if focus is not None or mode != "direct":
            touch = designated if mode == "direct" else frontier
        counters["rules_run"] += len(now)
        new = None
        if now:
            derived = functools.reduce(DataFrame.unionByName, [derive(flat, r, facts, edges, touch, supersteps, rewrite, workers) for r in now])
            new = cut(_fresh(derived, state), "delta")
        release(facts.terms)
        if new is None or new.isEmpty():
            idle += 1
            if order is not None and idle < len(order):
                continue
            asked = user.round(g, state, rules, designated, fixes(), max_fields) if user is not None else None
            if asked is None:
                break
            log.append({"round": len(log) + 1, "fields": asked.count(), "superstep": supersteps})
            new = cut(asked.withColumn("round", F.lit(supersteps)), "asked")
        idle = 0
        parts.append(new)
        state = extend(state, new)
        counters["supersteps"] = supersteps
        counters["changed_terms"] += state.changed.count()
        if out := stopped():
            return out
        if until is not None and until(state):
            break
        done = new.select("rule", "kind").distinct().collect()  # rules times kinds: a handful
        merges = any(r["kind"] == "same_node" for r in done)
        if designated is None and mode != "direct":
            # all matches have been seen: only a changed term, or a merged node's edges, can add one
            named = state.moved.select(F.col("rep").alias("nid")) if merges else state.changed.select("nid").limit(0)
        else:
            named = state.rep(new.select(F.col("n1").alias("nid")).unionByName(new.filter("n2 is not null").select(F.col("n2").alias("nid"))), "nid")
        named = named if mode == "direct" else cut(named.distinct(), "named")
        frontier = named if mode == "direct" else named.unionByName(state.changed.select("nid"))
        frontier = cut(frontier.distinct(), "frontier")
        if designated is not None:
            designated = cut(state.rep(designated.select("nid").unionByName(frontier), "nid").distinct(), "designated")
        if mode != "direct":
            # labels, a handful, of nodes whose surroundings are new: the designated and the merged
            wide = named if designated is None else frontier
            seen = wide.join(flat.nodes, "nid").select("label").distinct().collect()
            attrs = state.changed.select("attr").distinct().collect()  # attributes: a handful
            fired = {r["rule"] for r in done}
            active = activate(rules, following, fired & set(following), [(l["label"], None) for l in seen] + [(None, a["attr"]) for a in attrs])
        if merges:
            merged = state.moved
    counters["fixes"] = fixes().filter("round > 0").count()
    counters["seconds"] = round(time.time() - began, 2)
    return ChaseResult(True, fixes(), None, repair(g, state), designated, supersteps, state, log, counters)


def direct_chase(g, rules, truth, focus=None, order=None, **kw) -> ChaseResult:
    return chase(g, rules, truth, focus, mode="direct", order=order, **kw)


def delta_chase(g, rules, truth, focus, user=None, max_fields=8, **kw) -> ChaseResult:
    return chase(g, rules, truth, focus, mode="delta", user=user, max_fields=max_fields, **kw)


def balanced_chase(g, rules, truth, focus=None, rule_filter: str | None = None, p: int | None = None, placement: str = "balanced", **kw) -> ChaseResult:
    """All active rules a superstep. rule_filter "value" or "key" gives two ablations, placement "random" the third.

    With p, partial matches and the candidates that complete them are placed on p workers:
    evenly by their numbers, or at random with their first node; ChaseResult.workers has the loads.
    """
    kept = [r for r in rules if rule_filter is None or r.kind == rule_filter]
    workers = Workers(p, placement) if p else None
    # without a focus the first superstep looks at every match, the next ones at the last fixes
    out = chase(g, kept, truth, focus, mode="delta", workers=workers, **kw)
    out.workers = workers
    return out


def clean_offline(g, rules, truth, **kw) -> ChaseResult:
    """The whole graph without a user: certain fixes, perhaps not all."""
    return balanced_chase(g, rules, truth, None, **kw)


class GoldUser:
    """Answers fields from the gold cells (nid, attr, value), and pairs of nodes from (nid, entity) if given."""

    def __init__(self, gold: DataFrame, entities: DataFrame | None = None):
        self.gold, self.entities = gold, entities

    def answer(self, fields: DataFrame) -> DataFrame:
        return self.gold.join(fields.select("nid", "attr"), ["nid", "attr"], "left_semi").select("nid", "attr", "value")

    def judge(self, pairs: DataFrame) -> tuple[DataFrame, DataFrame]:
        """Of pairs (nid1, nid2) those that are one entity, and those that are not; a node without an entity is its own."""
        if self.entities is None:
            return pairs.limit(0), pairs.limit(0)
        of = lambda c: self.entities.select(F.col("nid").alias(c), F.col("entity").alias(f"_{c}"))
        known = pairs.join(of("nid1"), "nid1", "left").join(of("nid2"), "nid2", "left").withColumns({"_nid1": F.coalesce("_nid1", "nid1"), "_nid2": F.coalesce("_nid2", "nid2")})
        same = F.col("_nid1") == F.col("_nid2")
        return known.filter(same).select("nid1", "nid2"), known.filter(~same).select("nid1", "nid2")

    def round(self, g: PropertyGraph, state: Closure, rules: list[GraphRule], designated: DataFrame | None, fixes: DataFrame, cap: int) -> DataFrame | None:
        """Answers as fixes to fields of the remaining violations: cells first, those in most violations first, then pairs of nodes."""
        now = repair(g, state)
        plain = PropertyGraph(now.nodes, now.edges, now.attrs.select("nid", "attr", "value").filter("value is not null"))
        found = cut(violations(plain, rules, designated), "violations")
        told = fixes.filter("kind = 'const' and rule = 'truth'").select(F.col("n1").alias("nid"), F.col("a1").alias("attr"))
        fields = relevant_fields(found, rules).join(told, ["nid", "attr"], "left_anti").orderBy(F.col("n").desc(), "nid", "attr").limit(cap)
        said = cut(self.answer(fields), "answers")
        rows, left = truth_fixes(said), cap - fields.count()
        if left > 0 and self.entities is not None:
            pairs = relevant_pairs(found, rules)
            known = state.neq_nodes.select(F.least("a", "b").alias("nid1"), F.greatest("a", "b").alias("nid2"))
            pairs = cut(pairs.join(known, ["nid1", "nid2"], "left_anti").orderBy(F.col("n").desc(), "nid1", "nid2").limit(left), "pairs")
            rows += truth_fixes(None, *self.judge(pairs))
        out = cut(functools.reduce(DataFrame.unionByName, rows), "answers")
        return None if out.isEmpty() else out


class CallbackUser(GoldUser):
    """Answers by a function from a list of (nid, attr) to a list of (nid, attr, value)."""

    entities = None

    def __init__(self, fn):
        self.fn = fn

    def answer(self, fields: DataFrame) -> DataFrame:
        asked = [(r["nid"], r["attr"]) for r in fields.collect()]  # at most the cap
        return fields.sparkSession.createDataFrame(self.fn(asked), "nid string, attr string, value string")


def _bound(v: str):
    return F.regexp_extract("match", rf"(?:^|;){v}=([^;]*)", 1)


def relevant_fields(found: DataFrame, rules: list[GraphRule]) -> DataFrame:
    """(nid, attr, n): terms of the literals of violations (rule, match), by the number of violations they occur in."""
    out = []
    for r in rules:
        terms = sorted({t for x in r.premise + r.consequence for t in x.terms()})
        if terms:
            pairs = F.explode(F.array(*[F.struct(_bound(v).alias("nid"), F.lit(a).alias("attr")) for v, a in terms])).alias("f")
            out.append(found.filter(F.col("rule") == r.name).select(pairs).select("f.*"))
    if not out:
        return found.sparkSession.createDataFrame([], "nid string, attr string, n long")
    return functools.reduce(DataFrame.unionByName, out).groupBy("nid", "attr").agg(F.count("*").alias("n"))


def relevant_pairs(found: DataFrame, rules: list[GraphRule]) -> DataFrame:
    """(nid1, nid2, n): nodes that an id literal of a violation names, by the number of violations."""
    out = []
    for r in rules:
        for x in (x for x in r.premise + r.consequence if x.kind == "id"):
            a, b = _bound(x.x), _bound(x.y)
            out.append(found.filter(F.col("rule") == r.name).select(F.least(a, b).alias("nid1"), F.greatest(a, b).alias("nid2")).filter("nid1 <> nid2"))
    if not out:
        return found.sparkSession.createDataFrame([], "nid1 string, nid2 string, n long")
    return functools.reduce(DataFrame.unionByName, out).groupBy("nid1", "nid2").agg(F.count("*").alias("n"))


class OnlineSession:
    """Repeated online cleaning that gathers truth."""

    def __init__(self, g: PropertyGraph, rules: list[GraphRule], truth: list[DataFrame], user=None):
        self.g, self.rules, self.truth, self.user = g, rules, truth, user

    def pick(self, focus: DataFrame) -> ChaseResult:
        out = delta_chase(self.g, self.rules, self.truth, focus, self.user)
        if out.valid:
            # all that was told or deduced is certain from now on: truth only grows
            self.truth = [cut(out.fixes.withColumns({"rule": F.lit("truth"), "round": F.lit(0)}).distinct(), "truth")]
        return out


# --- questions ------------------------------------------------------------------------


def is_consistent(g, rules, truth) -> tuple[bool, DataFrame | None]:
    """Whether no chase from any focus meets a conflict: one chase from all nodes decides."""
    out = balanced_chase(g, rules, truth)
    return out.valid, out.conflicts


def is_certain(g, rules, truth, focus, fix: tuple) -> bool:
    """fix: (kind, n1, a1, n2, a2, value) as in fixes; stops as soon as it is entailed."""
    spark = g.nodes.sparkSession
    row = spark.createDataFrame([(*fix, "asked", 0)], FIXES)

    def entailed(c: Closure) -> bool:
        r = c.rep(row, "n1") if fix[3] is None else c.rep(row, "n1", "n2")
        if fix[0] == "same_node":
            return not r.filter("n1 = n2").isEmpty()
        return _fresh(r, c).isEmpty()

    if entailed(close(functools.reduce(DataFrame.unionByName, truth))):
        return True
    out = chase(g, rules, truth, focus, mode="delta", until=entailed)
    return out.valid and entailed(out.closure)


def covers(g, rules, truth, focus=None) -> tuple[bool, DataFrame | None]:
    """Whether chasing leaves no violation at designated nodes."""
    out = balanced_chase(g, rules, truth, focus)
    if not out.valid:
        return False, None
    plain = PropertyGraph(out.repair.nodes, out.repair.edges, out.repair.attrs.filter("value is not null").select("nid", "attr", "value"))
    left = violations(plain, rules, out.designated)
    return left.limit(1).isEmpty(), left


def bounds(rules: list[GraphRule], n_terms: int, n_truth: int) -> dict[str, int]:
    eq = 4 * n_terms * len(rules) + 2 * n_truth
    return {"eq": eq, "neq": eq * eq, "length": 8 * (2 * n_terms * len(rules) + n_truth) ** 3}
