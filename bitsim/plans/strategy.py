"""Choice of the number of slices and the layout."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..config import SlicePlan, Threshold


def choose_k(t, scenario: str = "memory") -> int:
    """The reported rule: in memory always 4; from disk 2 below 0.80, else 4."""
    t = Threshold.parse(t)
    if scenario == "memory":
        return 4
    if scenario == "disk":
        return 2 if t.num * 5 < t.den * 4 else 4
    raise ValueError(f"unknown scenario {scenario!r}")


def search_auto(indexes: dict[int, DataFrame], queries: dict[int, DataFrame], t, plans: dict[int, SlicePlan], scenario: str = "disk"):
    """Chain search with the chosen k; ``indexes`` holds both databases."""
    from ..operators import chain

    k = choose_k(t, scenario)
    return chain.search(indexes[k], queries[k], t, plans[k])


@dataclass
class Estimate:
    k: int
    layout: str
    volume: float
    fragments: list[float]


def choose_k_by_cost(indexes: dict[int, DataFrame], queries: dict[int, DataFrame], t, plans: dict[int, SlicePlan], sample: float = 0.1, seek_bytes: float = 64.0) -> list[Estimate]:
    """Estimates, best first: fragments counted on a sample, bytes per slice, a seek charge per sparse read.

    The split layout reads slice i + 1 for survivors only, at ``seek_bytes`` more each; the wide layout
    reads all slices of the candidates.
    """
    from .metrics import fragment_totals

    out = []
    for k, db in indexes.items():
        plan = plans[k]
        total = [x / sample for x in fragment_totals(db.sample(sample, 3), queries[k], t, plan)]
        width = [8.0 * plan.words(j) for j in range(k)]
        out.append(Estimate(k, "wide", total[0] * sum(width), total))
        out.append(Estimate(k, "split", sum(n * (w + (seek_bytes if j else 0)) for j, (n, w) in enumerate(zip(total, width, strict=True))), total))
    return sorted(out, key=lambda e: (e.volume, e.k))
