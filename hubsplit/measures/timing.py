"""Clock measures: time of an iteration, of a build and of its phases, and what is derived from them."""

from __future__ import annotations

import math
import time
from collections.abc import Callable

from pyspark.sql import DataFrame

from ..graph.model import Graph
from ..kernel.engines import pull, push
from ..layout.builder import HubSplit


def seconds(make: Callable[[], DataFrame], warmup: int = 1, runs: int = 3) -> float:
    """Least time of the runs; rows go nowhere."""
    took = []
    for i in range(warmup + runs):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
        if i < warmup:
            took.clear()
    return min(took)


def build_time(g: Graph, h: int, **options) -> tuple[HubSplit, float]:
    began = time.perf_counter()
    layout = HubSplit.build(g, h, **options)
    layout.flipped, layout.sparse = layout.flipped.persist(), layout.sparse.persist()
    layout.flipped.count(), layout.sparse.count()
    return layout, time.perf_counter() - began


def phase_breakdown(layout: HubSplit, vec: DataFrame, partitions: int | None = None) -> dict[str, float]:
    """Seconds of the push and pull phases as actions of their own, and the share of push."""
    a = seconds(lambda: push(layout.flipped.select("src", "dst"), vec))
    b = seconds(lambda: pull(layout.sparse, vec, "routed", partitions=partitions))
    return {"push_s": a, "pull_s": b, "push_share": a / (a + b)}


def buffer_sweep(g: Graph, vec: DataFrame, sizes: list[int], **options) -> dict[int, dict[str, float]]:
    return {h: {"build_s": (built := build_time(g, h, **options))[1], "blocks": built[0].blocks} | phase_breakdown(built[0], vec) for h in sizes}


def overhead_iterations(build_s: float, iteration_s: float) -> float:
    return build_s / iteration_s


def speedup(baseline: list[float], ours: list[float], mean: str = "arith") -> float:
    ratios = [a / b for a, b in zip(baseline, ours, strict=True)]
    return sum(ratios) / len(ratios) if mean == "arith" else math.exp(sum(map(math.log, ratios)) / len(ratios))


def fb_speed(edge_share: float, time_share: float) -> float:
    """Above 1: edges into hubs are faster than the average edge."""
    return edge_share / time_share
