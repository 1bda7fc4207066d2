"""Decisions taken from sizes before a run, each recorded so that it can be read and tested."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from ..config import RunConfig
from ..operators.hac import MAX_GROUP
from ..operators.html_context import MAX_TITLES

#: Rows of a table of (key, number) pairs that may be broadcast.
BROADCAST_ROWS = 2_000_000


@dataclass
class Plan:
    decisions: list[tuple[str, str, str]] = field(default_factory=list)

    def decide(self, what: str, choice: str, why: str) -> str:
        self.decisions.append((what, choice, why))
        return choice

    def choice(self, what: str) -> str:
        return next(c for w, c, _ in self.decisions if w == what)


def explain_plan(cfg: RunConfig, largest_group: int, n_titles: int = 0, n_concepts: int = 0, min_sim: float | None = None) -> Plan:
    """Engine of the clusterer, form of the title rule, join of the idf, pruning of the cosine."""
    plan = Plan()
    fits = largest_group <= MAX_GROUP
    plan.decide("clusterer", "grouped" if fits else "rounds", f"largest query has {largest_group} items, one task holds {MAX_GROUP}")
    plan.decide("titles", "set in the workers" if n_titles <= MAX_TITLES else "join before the parse", f"{n_titles} titles")
    plan.decide("idf", "broadcast" if n_concepts <= BROADCAST_ROWS else "shuffle", f"{n_concepts} concepts")
    threshold = cfg.threshold if min_sim is None else min_sim
    plan.decide("cosine", "prefix" if threshold > 0 and largest_group > 2_000 else "full", f"threshold {threshold}")
    return plan


def largest_group(results: DataFrame) -> int:
    row = results.groupBy("query_id").count().agg({"count": "max"}).first()
    return int(row[0] or 0)
