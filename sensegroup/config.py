"""Options of a run, and which of their combinations are legal."""

from __future__ import annotations

from dataclasses import dataclass, replace
from itertools import product

CONTEXTS = ("whole", "sibling", "sibling_image")
REPRESENTATIONS = ("bow", "concepts", "boc")
CLUSTERERS = ("affinity", "hac", "tri_stage")


@dataclass(frozen=True)
class RunConfig:
    """One way to group the results of a query. Thresholds are cosine similarities; every one is a parameter."""

    context: str = "sibling"
    representation: str = "concepts"
    clusterer: str = "tri_stage"
    top_k: int = 100
    window_tokens: int = 100
    max_query_hits: int | None = None
    require_concept: bool = True
    list_rule: bool = True
    linkage: str = "average"
    tag_sim: float = 0.3
    text_sim: float = 0.02
    expand_sim: float = 0.02
    threshold: float = 0.02
    preference: float | str = "median"
    damping: float = 0.7
    max_iter: int = 200
    expand_top_k: int = 10
    expand_weight: str = "share"
    keep_source: bool = False
    url_filter: bool = True
    stages: tuple[int, ...] = (1, 2, 3)

    def with_(self, **changes) -> RunConfig:
        return replace(self, **changes)

    @property
    def legal(self) -> bool:
        """The three-stage clusterer fixes the two other options."""
        return self.clusterer != "tri_stage" or (self.context, self.representation) == ("sibling", "concepts")


def all_configs() -> list[RunConfig]:
    return [RunConfig(context=c, representation=r, clusterer=k) for c, r, k in product(CONTEXTS, REPRESENTATIONS, CLUSTERERS)]


def legal_configs() -> list[RunConfig]:
    return [c for c in all_configs() if c.legal]
