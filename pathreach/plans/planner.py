"""Choice of engine and stop rule from counted sizes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..model import collection_stats
from ..operators import frontier, sequential
from ..operators.index import build_links, build_postings, estimate_links

#: Stored links may be this many times the occurrences.
LINK_BUDGET = 20


@dataclass
class SearchPlan:
    engine: str
    method: str
    links: str  # "none", "stored" or "virtual"
    reasons: list[str]

    def explain(self) -> str:
        return f"{self.engine}/{self.method}, links {self.links}\n" + "\n".join(f"  - {r}" for r in self.reasons)


def choose(steps: DataFrame, want_walk: bool = False) -> SearchPlan:
    stats = collection_stats(steps).first()
    entries = estimate_links(build_postings(steps)).first()[0]
    occ = stats["occurrences"] or 0
    reasons = [f"{occ} occurrences, {stats['nodes']} nodes, {entries} link entries"]
    if occ * 64 <= sequential.MAX_BROADCAST_BYTES // 16:
        return SearchPlan("sequential", "link" if entries <= LINK_BUDGET * occ else "posting", "none", [*reasons, "the collection fits a task"])
    if want_walk:
        return SearchPlan("frontier", "posting", "none", [*reasons, "walks are rebuilt from the posting search"])
    if entries <= LINK_BUDGET * occ:
        return SearchPlan("frontier", "link", "stored", [*reasons, "links are within the budget"])
    return SearchPlan("frontier", "link", "virtual", [*reasons, "links are beyond the budget: the prefix set stands for them"])


def run(queries: DataFrame, steps: DataFrame, plan: SearchPlan | None = None) -> DataFrame:
    """(qid, reachable) by the chosen plan."""
    plan = plan or choose(steps)
    if plan.engine == "sequential":
        return sequential.search(queries, steps, plan.method).select("qid", "reachable")
    links = build_links(build_postings(steps)) if plan.links == "stored" else None
    return frontier.reach(queries, steps, plan.method, links)
