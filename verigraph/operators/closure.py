"""The closure of a set of fixes, kept by deltas, and its conflicts.

Fixes are rows (kind, n1, a1, n2, a2, value, rule, round) with kind same_node, same_term,
const, diff_node, diff_term or diff_const. Node classes are closed first; terms are then
keyed by representative, which is congruence; term classes never merge nodes, so one pass
of each is the fixpoint. Singletons stay implicit: state follows touched terms only.

`extend` adds new fixes to a closure. Classes are found among the representatives that the
new pairs join, so rounds of joins work on the delta; what they move is then mapped into the
state, a join with a table of the delta's size.
"""

from __future__ import annotations

import functools
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from verigraph.model import PropertyGraph
from verigraph.plans.cut import cut, release
from verigraph.plans.matching import Facts

FIXES = "kind string, n1 string, a1 string, n2 string, a2 string, value string, rule string, round int"
KINDS = ("same_node", "same_term", "const", "diff_node", "diff_term", "diff_const")
SEP = "\u0001"


def components(pairs: DataFrame) -> DataFrame:
    """(node, rep): classes of the pairs (a, b), named by their smallest member.

    Least neighbours alternate with pointer jumping, so rounds follow the logarithm of the
    longest path; stars, as most pairs here are, end after one.
    """
    ends = pairs.select("a", "b").filter("a <> b")
    both = cut(ends.unionByName(ends.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "pairs")
    label = both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("rep"))
    while True:
        near = both.join(label.select(F.col("node").alias("b"), "rep"), "b").groupBy(F.col("a").alias("node")).agg(F.min("rep").alias("m"))
        step = label.join(near, "node").select("node", F.col("rep").alias("old"), F.least("rep", "m").alias("to"))
        up = label.select(F.col("node").alias("to"), F.col("rep").alias("up"))
        new = cut(step.join(up, "to", "left").select("node", "old", F.coalesce("up", "to").alias("rep")), "labels")
        done = new.filter("old <> rep").isEmpty()
        release(label)
        label = new.select("node", "rep")
        if done:
            release(both)
            return label
        label._cut_at = new._cut_at


def _key(value: str = "value", cls: str = "cls"):
    return F.coalesce(F.concat(F.lit("v:"), F.col(value)), F.concat(F.lit("c:"), F.col(cls)))


@dataclass(frozen=True)
class Closure:
    node_rep: DataFrame  # node, rep: touched nodes only
    terms: DataFrame  # nid (rep), attr, cls, value: touched terms only, with the constant of their class
    cls_value: DataFrame  # cls, value, other: the constants of a class, least and greatest
    neq_nodes: DataFrame  # a, b
    neq_terms: DataFrame  # cls, cls2
    neq_consts: DataFrame  # cls, value
    linked: DataFrame  # nid (rep), attr: terms equated with another term
    kinds: frozenset[str] = frozenset()  # kinds of fixes there are; what cannot be is not planned
    moved: DataFrame | None = None  # node, rep: representatives that the last fixes merged into others
    changed: DataFrame | None = None  # nid, attr: terms whose key the last fixes changed

    @property
    def term_cls(self) -> DataFrame:
        return self.terms.select("nid", "attr", "cls")

    def rep(self, df: DataFrame, *cols: str) -> DataFrame:
        """df with node columns replaced by their representatives."""
        if "same_node" not in self.kinds:
            return df
        for c in cols:
            side = self.node_rep.select(F.col("node").alias(c), F.col("rep").alias("_r"))
            df = df.join(side, c, "left").withColumn(c, F.coalesce("_r", c)).drop("_r")
        return df

    def facts(self, g: PropertyGraph | None = None, attrs: list[str] | None = None, by_value: bool = True) -> Facts:
        """Entailed facts; existing untouched terms of these attributes count as equal to themselves."""
        known = self.terms if attrs is None else self.terms.filter(F.col("attr").isin(attrs))
        terms = known.select("nid", "attr", _key().alias("key"), "value")
        if g is not None and attrs:
            own = self.rep(g.attrs.filter(F.col("attr").isin(attrs)).select("nid", "attr"), "nid").distinct().join(terms.select("nid", "attr"), ["nid", "attr"], "left_anti")
            terms = terms.unionByName(own.select("nid", "attr", F.concat(F.lit("c:"), "nid", F.lit(SEP), "attr").alias("key"), F.lit(None).cast("string").alias("value")))
        keys = self.terms.select("cls", _key().alias("key")).distinct()
        nt = self.neq_terms.join(keys, "cls").join(keys.withColumnsRenamed({"cls": "cls2", "key": "key2"}), "cls2").select("key", "key2")
        nc = self.neq_consts.join(self.term_cls, "cls").select("nid", "attr", "value")
        both = lambda df, a, b: df.select(a, b).unionByName(df.select(F.col(b).alias(a), F.col(a).alias(b)))
        return Facts(terms, both(self.neq_nodes, "a", "b"), both(nt, "key", "key2"), nc, by_value)

    def conflicts(self, g: PropertyGraph) -> DataFrame:
        """(kind, cls, evidence): labels differ in a node class; two constants in a term class; equal and unequal."""
        row = lambda df, kind, cls, *ev: df.select(F.lit(kind).alias("kind"), F.col(cls).alias("cls"), F.array(*ev).alias("evidence"))
        value, out = self.cls_value.select("cls", F.col("value").alias("v")), []
        if "same_node" in self.kinds:
            labels = self.node_rep.join(g.nodes.withColumnRenamed("nid", "node"), "node").groupBy("rep").agg(F.min("label").alias("lo"), F.max("label").alias("hi"))
            out.append(row(labels.filter("lo <> hi"), "label", "rep", "lo", "hi"))
        if "const" in self.kinds:
            out.append(row(self.cls_value.filter("value <> other"), "value", "cls", "value", "other"))
        if "diff_node" in self.kinds:
            out.append(row(self.neq_nodes.filter("a = b"), "eq_neq", "a", "a", "b"))
        if "diff_term" in self.kinds:
            both = self.neq_terms.join(value, "cls", "left").join(value.toDF("cls2", "v2"), "cls2", "left")
            out.append(row(both.filter("cls = cls2 or v = v2"), "eq_neq", "cls", "cls", "cls2"))
        if "diff_const" in self.kinds:
            out.append(row(self.neq_consts.join(value, "cls").filter("value = v"), "eq_neq", "cls", "value", "v"))
        if not out:
            return row(self.cls_value.limit(0), "value", "cls", "value", "other")
        return functools.reduce(DataFrame.unionByName, out)


def empty_closure(spark: SparkSession) -> Closure:
    # relations that the optimizer knows to be empty, so that joins with them are planned away
    none = lambda *cols: spark.sql(f"SELECT {', '.join(f'CAST(NULL AS STRING) AS {c}' for c in cols)} WHERE false")
    return Closure(
        none("node", "rep"), none("nid", "attr", "cls", "value"), none("cls", "value", "other"),
        none("a", "b"), none("cls", "cls2"), none("cls", "value"), none("nid", "attr"),
    )


def _mapped(df: DataFrame, moved: DataFrame, col: str, out: str | None = None) -> DataFrame:
    """df with a column taken through a table (node, rep); what the table lacks stays."""
    side = moved.select(F.col("node").alias(col), F.col("rep").alias("_to"))
    return df.join(side, col, "left").withColumn(out or col, F.coalesce("_to", col)).drop("_to")


def extend(c: Closure, new: DataFrame) -> Closure:
    """The closure with new fixes; `moved` and `changed` say what they did."""
    spark = new.sparkSession
    here = frozenset(r["kind"] for r in new.select("kind").distinct().collect())  # six kinds at most
    kinds = c.kinds | here
    none = empty_closure(spark)
    kind = lambda *k: new.filter(F.col("kind").isin(*k))
    node_rep, moved = c.node_rep, none.node_rep
    if "same_node" in here:
        moved = components(c.rep(kind("same_node").select(F.col("n1").alias("a"), F.col("n2").alias("b")), "a", "b")).filter("node <> rep")
        known = _mapped(c.node_rep, moved, "rep").select("node", "rep")
        fresh = moved.unionByName(moved.select(F.col("rep").alias("node"), "rep").distinct()).join(c.node_rep.select("node"), "node", "left_anti")
        node_rep = cut(known.unionByName(fresh), "reps")
    now = Closure(node_rep, *[None] * 6, kinds)
    term = lambda n, a: F.concat(F.col(n), F.lit(SEP), F.col(a))
    told = now.rep(new.filter(F.col("a1").isNotNull()), "n1", "n2")
    ends = told.select(F.col("n1").alias("nid"), F.col("a1").alias("attr")).unionByName(told.filter("a2 is not null").select(F.col("n2").alias("nid"), F.col("a2").alias("attr"))).distinct()
    terms, linked, pairs = c.terms, c.linked, []
    if "same_node" in here:  # congruence: the terms of merged nodes fall together
        terms = _mapped(terms.withColumn("was", F.col("nid")), moved, "nid")
        joined = terms.join(moved.select(F.col("rep").alias("nid")).distinct(), "nid", "left_semi").groupBy("nid", "attr").agg(F.min("cls").alias("a"), F.collect_set("cls").alias("all"))
        pairs.append(joined.filter("size(all) > 1").select("a", F.explode("all").alias("b")))
        linked = _mapped(linked, moved, "nid").select("nid", "attr").distinct()
    else:
        terms = terms.withColumn("was", F.col("nid"))
    own = lambda: ends.join(terms.select("nid", "attr"), ["nid", "attr"], "left_anti").select("nid", "attr", term("nid", "attr").alias("cls"), F.lit(None).cast("string").alias("value"), F.lit(None).cast("string").alias("was"))
    before = terms.select("nid", "attr", "cls")

    def at(df: DataFrame, n: str, a: str, out: str) -> DataFrame:
        """df with the class of a term; a term first told of is a class of its own name."""
        side = before.select(F.col("nid").alias(n), F.col("attr").alias(a), F.col("cls").alias(out))
        return df.join(side, [n, a], "left").withColumn(out, F.coalesce(out, term(n, a)))

    if "same_term" in here:
        same = told.filter("kind = 'same_term'").select("n1", "a1", "n2", "a2").distinct()
        pairs.append(at(at(same, "n1", "a1", "a"), "n2", "a2", "b").select("a", "b").distinct())
        linked = linked.unionByName(same.select(F.col("n1").alias("nid"), F.col("a1").alias("attr"))).unionByName(same.select(F.col("n2").alias("nid"), F.col("a2").alias("attr"))).distinct()
    joined = components(functools.reduce(DataFrame.unionByName, pairs)).filter("node <> rep") if pairs else none.node_rep
    cls_value, hit = c.cls_value, joined.select(F.col("node").alias("cls")).unionByName(joined.select(F.col("rep").alias("cls")))
    said = None
    if "const" in here:
        said = _mapped(at(told.filter("kind = 'const'").select("n1", "a1", "value"), "n1", "a1", "cls").select("cls", "value"), joined, "cls").select("cls", "value", F.col("value").alias("other"))
        said = cut(said.groupBy("cls").agg(F.min("value").alias("value"), F.max("value").alias("other")), "said")
        hit = hit.unionByName(said.select("cls"))
    if pairs or said is not None:
        hit = cut(hit.distinct(), "hit")
        again = _mapped(cls_value.join(hit, "cls", "left_semi"), joined, "cls").select("cls", "value", "other")
        again = again if said is None else again.unionByName(said)
        again = again.groupBy("cls").agg(F.min("value").alias("value"), F.max("other").alias("other"))
        cls_value = cut(cls_value.join(hit, "cls", "left_anti").unionByName(again), "values")
    # terms of classes that merged or got a value; others keep class and value
    terms = terms.select("nid", "attr", "cls", "value", "was").unionByName(own())
    after = _mapped(terms, joined, "cls", "to").join(cls_value.select(F.col("cls").alias("to"), F.col("value").alias("now")), "to", "left")
    after = cut(after.select("nid", "attr", F.col("to").alias("cls"), F.col("now").alias("value"), (F.col("was").isNull() | (F.col("was") != F.col("nid")) | ~_key("value", "cls").eqNullSafe(_key("now", "to"))).alias("differs")), "terms")
    changed = after.filter("differs").select("nid", "attr")
    terms = after.select("nid", "attr", "cls", "value")
    if "same_node" in here:
        terms = terms.distinct()

    def unequal(name: str, old: DataFrame, rows: DataFrame, table: DataFrame, *cols: str) -> DataFrame:
        if name not in kinds:
            return old
        for col in cols:
            old = _mapped(old, table, col)
        return cut(old.select(*old.columns).unionByName(rows.select(*old.columns)).distinct(), "neq")

    new_at = lambda df, n, a, out: _mapped(at(df, n, a, out), joined, out)
    dn = unequal("diff_node", c.neq_nodes, now.rep(kind("diff_node").select(F.col("n1").alias("a"), F.col("n2").alias("b")), "a", "b"), moved, "a", "b")
    dt = unequal("diff_term", c.neq_terms, new_at(new_at(told.filter("kind = 'diff_term'").select("n1", "a1", "n2", "a2"), "n1", "a1", "cls"), "n2", "a2", "cls2"), joined, "cls", "cls2")
    dc = unequal("diff_const", c.neq_consts, new_at(told.filter("kind = 'diff_const'").select("n1", "a1", "value"), "n1", "a1", "cls"), joined, "cls")
    return Closure(node_rep, terms, cls_value, dn, dt, dc, linked if linked is c.linked else cut(linked, "linked"), kinds, moved, changed)


def close(fixes: DataFrame) -> Closure:
    return extend(empty_closure(fixes.sparkSession), fixes)


def contract_edges(edges: DataFrame, moved: DataFrame) -> DataFrame:
    """Labelled edges after merges (node, rep): only edges at merged nodes are rewritten and compared."""
    both = cut(moved.select("node", "rep").unionByName(moved.select(F.col("rep").alias("node"), "rep").distinct()), "merged")
    side = lambda end: both.select(F.col("node").alias(end), F.col("rep").alias(f"_{end}"))
    seen = edges.join(side("src"), "src", "left").join(side("dst"), "dst", "left")
    still = seen.filter("_src is null and _dst is null").select(*edges.columns)
    again = seen.filter("_src is not null or _dst is not null").withColumns({"src": F.coalesce("_src", "src"), "dst": F.coalesce("_dst", "dst")}).select(*edges.columns)
    return still.unionByName(again.distinct())


def contract(g: PropertyGraph, c: Closure) -> PropertyGraph:
    """g with every class as one node; attributes keep all raw values of the class."""
    if "same_node" not in c.kinds:
        return g
    gone = c.node_rep.filter("node <> rep")
    nodes = g.nodes.join(gone.select(F.col("node").alias("nid")), "nid", "left_anti")
    return PropertyGraph(nodes, c.rep(g.edges, "src", "dst").distinct(), c.rep(g.attrs, "nid"))


def repair(g: PropertyGraph, c: Closure, unresolved: str = "null_label") -> PropertyGraph:
    """The graph after the fixes. Cells: nid, attr, value, certain; a labelled null has no value.

    unresolved "keep_raw_if_agree" keeps raw values of classes without a constant where all
    members agree; such cells are not certain.
    """
    flat = contract(g, c)
    raw = flat.attrs.groupBy("nid", "attr").agg(F.min("value").alias("raw"), F.max("value").alias("most"))
    told = c.terms
    pooled = raw.join(c.term_cls, ["nid", "attr"], "left").groupBy("cls").agg(F.min("raw").alias("lo"), F.max("most").alias("hi")).filter("cls is not null") if unresolved != "null_label" else None
    told = told.join(c.linked.withColumn("eq", F.lit(True)).distinct(), ["nid", "attr"], "left")
    cells = raw.join(told, ["nid", "attr"], "full_outer")
    # a term told only by an inequality is not there unless it was
    cells = cells.filter("raw is not null or value is not null or eq")
    vague = F.col("value").isNull() & (F.coalesce("eq", F.lit(False)) | F.coalesce(F.col("raw") != F.col("most"), F.lit(False)))
    kept = F.when(~vague, F.coalesce("value", "raw"))
    if pooled is not None:
        cells = cells.join(pooled, "cls", "left")
        kept = F.coalesce(kept, F.when(F.coalesce(F.col("lo") == F.col("hi"), F.col("raw") == F.col("most")), F.coalesce("lo", "raw")))
    return PropertyGraph(flat.nodes, flat.edges, cells.select("nid", "attr", kept.alias("value"), F.col("value").isNotNull().alias("certain")))
