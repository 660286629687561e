"""Which engine closes a fragment: by its statistics, as no engine is best for all."""

from __future__ import annotations

from ..operators.closure import ENGINES, Closure


def choose_engine(arcs: int, nodes: int, average: float, diameter: int | None = None, selective: bool = False) -> str:
    """Long sparse graphs gain from squaring, dense or short ones and selective questions from semi-naive rounds."""
    if selective or average >= 2 or not nodes:
        return "seminaive"
    if diameter is not None:
        return "smart_delta" if diameter > 16 else "seminaive"
    return "smart_delta" if average <= 1.25 and nodes > 64 else "seminaive"


def run_chosen(edges, **stats) -> Closure:
    n = edges.count()
    nodes = edges.select("src").union(edges.select("dst")).distinct().count()
    return ENGINES[choose_engine(n, nodes, n / max(1, nodes), **stats)](edges)


def chosen_engines(stats) -> dict[int, str]:
    """An engine for each fragment, from rows of ``fragment_stats``."""
    return {r.frag: choose_engine(r.arcs, r.nodes, r.average, getattr(r, "diameter", None)) for r in stats}
