import pytest

from verigraph.model import parse_rule
from verigraph.operators.chase import GoldUser, delta_chase, truth_fixes
from verigraph.operators.loop import CleaningLoop, f_by_round, gold
from verigraph.sources.graphs import TOY_RULES, toy

RULES = [parse_rule(t) for t in TOY_RULES]


@pytest.fixture(scope="module")
def example(spark):
    g, truth = toy(spark)
    return g, truth, spark.createDataFrame([("p1",)], "nid string")


def test_loop_asks_once_and_keeps_what_it_learnt(example, spark):
    g, truth, focus = example
    user = GoldUser(spark.createDataFrame([("a1", "name", "Allan Fox")], "nid string, attr string, value string"))
    loop = CleaningLoop(g, RULES, truth_fixes(truth.filter("nid <> 'a1'")), user)
    first = loop.online(focus)
    assert first.valid and len(first.user_log) == 1 and first.counters["truth_gained"] > 0
    again = loop.online(focus)
    assert again.valid and not again.user_log and again.fixes.filter("round > 0").count() == 0
    out = loop.offline()
    assert out.valid and {(r["nid"], r["attr"]): r["value"] for r in out.repair.attrs.filter("certain").collect()}[("a1", "name")] == "Allan Fox"


def test_loop_stops_at_a_conflict_and_goes_on_with_another_graph(example, spark):
    g, truth, focus = example
    loop = CleaningLoop(g, RULES[:1], truth_fixes(truth))
    loop.expand(*truth_fixes(spark.createDataFrame([("p1", "no", "1")], "nid string, attr string, value string")))
    assert loop.online(focus) is None and loop.conflicts.count() > 0
    mended = CleaningLoop(g, RULES[:1], truth_fixes(truth))
    mended.changed(g)
    assert mended.online(focus).valid


def test_gold_needs_rules_that_hold(example, spark):
    g, _, _ = example
    with pytest.raises(ValueError):
        gold(g, RULES[:1])  # an item that differs from the product's number


def test_scores_by_round(example, spark):
    g, truth, focus = example
    right = spark.createDataFrame([("o1", "item", "57761"), ("a1", "name", "Allan Fox")], "nid string, attr string, value string")
    errors = spark.createDataFrame([("o1", "item"), ("a1", "name")], "nid string, attr string")
    out = delta_chase(g, RULES, truth_fixes(truth.filter("nid <> 'a1'")), focus, GoldUser(right))
    got = {r["user_round"]: r["n_fixed"] for r in f_by_round(g, out, right, errors).collect()}
    assert got[0] <= got[1] and set(got) == {0, 1} and got[0] >= 1
