"""The cleaning loop around the chases: rules and truth first, then picks with a user, then the whole graph."""

from __future__ import annotations

import functools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from verigraph.functions import measures
from verigraph.model import ChaseResult, GraphRule, PropertyGraph
from verigraph.operators.chase import OnlineSession, clean_offline, is_consistent, truth_fixes
from verigraph.operators.closure import FIXES, close, repair
from verigraph.operators.discovery import discover_rules
from verigraph.plans.cut import cut


class CleaningLoop(OnlineSession):
    """Rules and truth are checked against each other before a run if truth or graph changed since.

    Truth gathered by a pick serves all later picks and the offline run. A run that meets a
    conflict changes neither truth nor graph.
    """

    def __init__(self, g: PropertyGraph, rules: list[GraphRule] | None = None, truth: list[DataFrame] | None = None, user=None, **discovery):
        found = discover_rules(g, **discovery) if rules is None else rules
        super().__init__(g, found, truth or [], user)
        self.conflicts, self._checked = None, False

    def prepare(self) -> bool:
        """Whether rules and truth agree; self.conflicts has what does not."""
        if not self._checked:
            ok, self.conflicts = is_consistent(self.g, self.rules, self.truth)
            self._checked = ok
        return self._checked

    def expand(self, *truth: DataFrame) -> None:
        """Further validated fixes, from experts or another source."""
        self.truth, self._checked = [*self.truth, *truth], False

    def changed(self, g: PropertyGraph) -> None:
        """The graph as it is by now: sources went on while truth was gathered."""
        self.g, self._checked = g, False

    def _known(self) -> int:
        return sum(t.count() for t in self.truth)

    def online(self, focus: DataFrame) -> ChaseResult | None:
        """One pick; None if rules and truth do not agree."""
        if not self.prepare():
            return None
        before = self._known()
        out = self.pick(focus)
        # what a pick deduced follows from checked truth; only answers of a user can bring a conflict elsewhere
        self._checked = out.valid and not out.user_log
        out.counters["truth_gained"] = self._known() - before
        return out

    def offline(self) -> ChaseResult:
        """The whole graph without a user; a chase from all nodes is its own check."""
        out = clean_offline(self.g, self.rules, self.truth)
        self.conflicts, self._checked = out.conflicts, out.valid
        return out


def gold(clean: PropertyGraph, rules: list[GraphRule]) -> PropertyGraph:
    """The standard that fixes are judged by: the clean graph with all its cells as truth, closed under the rules."""
    out = clean_offline(clean, rules, truth_fixes(clean.attrs))
    if not out.valid:
        raise ValueError("the rules do not hold on the clean graph")
    return out.repair


def f_by_round(g: PropertyGraph, out: ChaseResult, right: DataFrame, errors: DataFrame, at: DataFrame | None = None) -> DataFrame:
    """Scores after no, one, ... rounds of a user, at the given nodes: the fixes that had followed when a round was asked for.

    right (nid, attr, value), errors (nid, attr). Rounds of a user are a handful, so a plan a round.
    """
    near = lambda df: df if at is None else df.join(at.select("nid").distinct(), "nid", "left_semi")
    ends, rows = [x["superstep"] for x in out.user_log], []
    for i in range(len(ends) + 1):
        by_then = out.fixes if i == len(ends) else out.fixes.filter(F.col("round") < ends[i])
        fixed = repair(g, close(cut(by_then.select(*[x.split()[0] for x in FIXES.split(", ")]), "fixes")))
        counts = measures.value_counts(near(measures.changed_cells(g, fixed)), right, near(errors))
        rows.append(measures.scores(counts).withColumn("user_round", F.lit(i)))
    return functools.reduce(DataFrame.unionByName, rows)


__all__ = ["CleaningLoop", "f_by_round", "gold"]
