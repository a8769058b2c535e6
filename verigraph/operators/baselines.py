"""What certain fixes are compared with: a trusting repairer, a recursive-key matcher, a cluster resolver."""

from __future__ import annotations

import functools

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from verigraph.model import GraphRule, PropertyGraph
from verigraph.operators.chase import star_links
from verigraph.operators.closure import components
from verigraph.plans.cut import cut
from verigraph.plans.matching import match, raw_facts


def proposals(g: PropertyGraph, rules: list[GraphRule], edges: DataFrame | None = None) -> DataFrame:
    """(nid, attr, value): what each side of a violated equality would take from the other, trusting raw values."""
    facts, edges, out = raw_facts(g), g.labelled_edges() if edges is None else edges, []
    for r in rules:
        df = match(g, r, facts, None, edges)
        for lit in (x for x in r.consequence if x.op == "=" and x.kind != "id"):
            one = facts.terms.filter(F.col("attr") == lit.attr).select(F.col("nid").alias(lit.x), F.col("value").alias("_v"))
            if lit.kind == "const":
                bad = df.join(one, lit.x, "left").filter(F.coalesce(F.col("_v") != lit.const, F.lit(True)))
                out.append(bad.select(F.col(lit.x).alias("nid"), F.lit(lit.attr).alias("attr"), F.lit(lit.const).alias("value")))
                continue
            two = facts.terms.filter(F.col("attr") == lit.attr2).select(F.col("nid").alias(lit.y), F.col("value").alias("_w"))
            bad = df.join(one, lit.x, "left").join(two, lit.y, "left").filter("not (_v <=> _w)")
            out.append(bad.filter("_w is not null").select(F.col(lit.x).alias("nid"), F.lit(lit.attr).alias("attr"), F.col("_w").alias("value")))
    return functools.reduce(DataFrame.unionByName, out)


def vote(df: DataFrame) -> DataFrame:
    """The most frequent proposal of every term, the smallest on ties."""
    counted = df.groupBy("nid", "attr", "value").agg(F.count("*").alias("n"))
    best = Window.partitionBy("nid", "attr").orderBy(F.col("n").desc(), "value")
    return counted.withColumn("r", F.row_number().over(best)).filter("r = 1").select("nid", "attr", "value")


def key_match(g: PropertyGraph, rules: list[GraphRule]) -> DataFrame:
    """(node, rep) by key rules alone on raw values, repeated until matches enable no further key; conflicts do not count.

    Every round merges two classes at least, so it ends.
    """
    pairs, reps = None, None
    while True:
        now = g if reps is None else _merged(g, reps)
        facts, edges = raw_facts(now), now.labelled_edges()
        links = [star_links(now, r, facts, edges, None).toDF("a", "b") for r in rules if r.kind == "key" and r.mirror()]
        if not links:
            break
        new = cut(functools.reduce(DataFrame.unionByName, links).distinct(), "links")
        if new.isEmpty():
            break
        pairs = new if pairs is None else cut(pairs.unionByName(new), "pairs")
        reps = components(pairs)
    return reps if reps is not None else g.nodes.sparkSession.createDataFrame([], "node string, rep string")


def _merged(g: PropertyGraph, reps: DataFrame) -> PropertyGraph:
    def rep(df: DataFrame, *cols: str) -> DataFrame:
        for c in cols:
            df = df.join(reps.select(F.col("node").alias(c), F.col("rep").alias("_r")), c, "left").withColumn(c, F.coalesce("_r", c)).drop("_r")
        return df

    one = g.attrs.select("nid", "attr", "value")
    return PropertyGraph(rep(g.nodes, "nid").groupBy("nid").agg(F.min("label").alias("label")), rep(g.edges, "src", "dst").distinct(), vote(rep(one, "nid")))


def trusting_repair(g: PropertyGraph, rules: list[GraphRule], mode: str = "both") -> tuple[PropertyGraph, DataFrame]:
    """Rules applied to raw values as if all surrounding data were true; no truth, no user. Returns the repair and (node, rep).

    Repeated until no rule asks for a change, or asks for changes that it asked for before: raw
    values may chase each other for ever, and then the round that repeats is not applied.
    """
    reps = g.nodes.sparkSession.createDataFrame([], "node string, rep string")
    if mode != "values":
        reps = key_match(g, rules)
        g = _merged(g, reps)
    asked, edges = set(), cut(g.labelled_edges(), "labelled", ("elabel",)) if mode != "entities" else None
    while mode != "entities":
        wanted = proposals(g, [r for r in rules if r.kind == "value"], edges)
        new = cut(vote(wanted), "votes")
        print_ = new.agg(F.count("*").alias("n"), F.sum(F.xxhash64("nid", "attr", "value").cast("decimal(38,0)")).alias("h")).first()
        if not print_["n"] or tuple(print_) in asked:
            break
        asked.add(tuple(print_))
        kept = g.attrs.select("nid", "attr", "value").join(new, ["nid", "attr"], "left_anti")
        g = PropertyGraph(g.nodes, g.edges, cut(kept.unionByName(new), "attrs"))
    return g, reps


def _longest(size: Column, least: Column) -> Column:
    """Length of the prefix that meets every set sharing `least` elements or more with a set of this size."""
    return (size - F.ceil(least - F.lit(1e-9)) + 1).cast("int")


def candidate_pairs(g: PropertyGraph, label: str, attr: str, threshold: float = 0.6, spanning: bool = False) -> DataFrame:
    """(a, b, score): nodes of a label that share a word of an attribute, by the Jaccard similarity of their cells and out-neighbours; all pairs of at least the threshold.

    Nodes of equal cells, neighbours and words are one class, tied as a star. Of classes, two
    that reach the threshold share one of each other's rarest elements, and the smaller set
    has it among fewer of them: only these are joined, so an element that all nodes hold makes
    no pairs. With spanning, classes that differ in their rarest element alone are stars too,
    one a shared word: the pairs then connect what all pairs connect, and are not all of them.
    """
    node = g.nodes.filter(F.col("label") == label).select("nid", F.lit(True).alias("is"), *[F.lit(None).cast("string").alias(c) for c in ("x", "w")])
    cell = g.attrs.select("nid", F.lit(False).alias("is"), F.concat_ws("=", "attr", "value").alias("x"), F.when(F.col("attr") == attr, F.lower("value")).alias("w"))
    around = g.edges.select(F.col("src").alias("nid"), F.lit(False).alias("is"), F.concat_ws("->", "elabel", "dst").alias("x"), F.lit(None).cast("string").alias("w"))
    # one shuffle gathers all that a node holds; how often an element occurs is then counted by class
    held = node.unionByName(cell).unionByName(around).groupBy("nid").agg(F.max("is").alias("is"), F.array_sort(F.collect_set("x")).alias("bag"), F.collect_set("w").alias("said")).filter("is")
    split = F.flatten(F.transform("said", lambda v: F.filter(F.split(v, "[^a-z0-9]+"), lambda w: w != "")))
    bags = held.select("nid", "bag", F.array_sort(F.array_distinct(split)).alias("words")).filter("size(words) > 0")
    bags = cut(bags.withColumn("class", F.md5(F.to_json(F.struct("bag", "words")))), "bags")
    first = cut(bags.groupBy("class").agg(F.min("nid").alias("rep"), F.count("*").alias("size"), F.first("bag").alias("bag"), F.first("words").alias("words")), "classes")
    held = first.select("rep", "words", "size", F.explode("bag").alias("x"))
    often = held.groupBy("x").agg(F.sum("size").alias("n"), (F.count("*") > 1).alias("meets"))
    ranked = held.join(often, "x").groupBy("rep").agg(F.first("words").alias("words"), F.array_sort(F.collect_list(F.struct("n", "x", "meets"))).alias("ranked"))
    ranked = ranked.select("rep", "words", F.transform("ranked", lambda r: r["x"]).alias("bag"), F.transform("ranked", lambda r: r["meets"]).alias("meets"))
    n, parts = F.size("bag"), []
    if spanning:
        rest = F.when((n - 1) / (n + 1) >= threshold, F.unhex(F.md5(F.to_json(F.slice("bag", F.lit(2), n - 1)))))
        ranked = cut(ranked.withColumn("rest", rest), "ranked")
        spoken = ranked.filter("rest is not null").select("rep", "rest", F.size("bag").alias("n"), F.explode("words").alias("w"))
        least = spoken.groupBy("rest", "w").agg(F.min("rep").alias("a"), F.max("rep").alias("most")).filter("a <> most").drop("most")
        stars = spoken.join(least, ["rest", "w"]).filter("rep <> a").select("a", F.col("rep").alias("b"), ((F.col("n") - 1) / (F.col("n") + 1)).alias("score"))
        parts = [cut(stars, "stars")]  # its shuffles go before those of the pairs come
    else:
        ranked = ranked.withColumn("rest", F.lit(None).cast("binary"))
    # of two classes the smaller shares 2t / (1 + t) of its elements at least, the larger t of its own
    shares = {"1": 2 * threshold / (1 + threshold), "2": threshold}
    prefix = lambda i, c: F.slice(c, F.lit(1), _longest(F.size(c), F.size(c) * F.lit(shares[i])))
    # an element of one class alone meets nothing
    keys = lambda i: F.filter(prefix(i, "bag"), lambda x, at: F.get("meets", at))
    side = lambda i: ranked.select(F.explode(keys(i)).alias("x"), *[F.col(c).alias(c + i) for c in ("rep", "words", "bag", "rest")])
    # a pair is judged where it meets, at the rarest element that both prefixes have, so pairs are neither shuffled nor told apart later
    ahead = F.struct(F.size("bag1"), "rep1") < F.struct(F.size("bag2"), "rep2")
    here = F.get(F.array_intersect(prefix("1", "bag1"), prefix("2", "bag2")), F.lit(0)) == F.col("x")
    met = side("1").join(side("2"), "x").filter(ahead & F.coalesce(F.col("rest1") != F.col("rest2"), F.lit(True)) & here & F.arrays_overlap("words1", "words2"))
    score = F.size(F.array_intersect("bag1", "bag2")) / F.size(F.array_union("bag1", "bag2"))
    across = met.select(F.least("rep1", "rep2").alias("a"), F.greatest("rep1", "rep2").alias("b"), score.alias("score")).filter(F.col("score") >= threshold)
    within = bags.join(first.select("class", "rep"), "class").filter("nid <> rep").select(F.col("rep").alias("a"), F.col("nid").alias("b"), F.lit(1.0).alias("score"))
    return functools.reduce(DataFrame.unionByName, parts, across.unionByName(within))


def centres(pairs: DataFrame) -> DataFrame:
    """(node, rep): a node is a centre if none of its smaller neighbours is, and any other goes to its best centre.

    Rounds end as each decides at least the smallest node that is open.
    """
    both = cut(pairs.select("a", "b", "score").unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"), "score")), "near")
    open_ = cut(both.select(F.col("a").alias("node")).distinct(), "open")
    found = open_.limit(0)
    while not open_.isEmpty():
        live = both.join(open_.withColumnRenamed("node", "a"), "a", "left_semi").join(open_.withColumnRenamed("node", "b"), "b", "left_semi")
        held = live.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("least"))
        now = cut(open_.join(held, "node", "left").filter("least is null or node < least").select("node"), "centres")
        found = cut(found.unionByName(now), "found")
        gone = both.join(now.withColumnRenamed("node", "a"), "a", "left_semi").select(F.col("b").alias("node")).unionByName(now)
        open_ = cut(open_.join(gone, "node", "left_anti"), "open")
    best = Window.partitionBy("a").orderBy(F.col("score").desc(), "b")
    others = both.join(found.withColumnRenamed("node", "b"), "b", "left_semi").join(found.withColumnRenamed("node", "a"), "a", "left_anti")
    others = others.withColumn("r", F.row_number().over(best)).filter("r = 1").select(F.col("a").alias("node"), F.col("b").alias("rep"))
    return others.unionByName(found.select("node", F.col("node").alias("rep")))


def cluster_resolve(g: PropertyGraph, label: str, attr: str, threshold: float = 0.6, cluster: str = "components") -> DataFrame:
    """(node, rep) by clustering scored pairs: connected components, or each node with its best centre."""
    near = cluster == "components"
    pairs = cut(candidate_pairs(g, label, attr, threshold, spanning=near), "scored")
    return components(pairs.select("a", "b")) if near else centres(pairs)
