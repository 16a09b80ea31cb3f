"""The experiment in seconds: selectivity against scan, walk and hybrids, one query at a time, warmed up, medians."""

from __future__ import annotations

import time
from statistics import median

from . import collide, costs
from .boxindex import BoxIndex
from .geometry import Box

METHODS = {
    "scan": collide.span_scan, "walk": collide.walk, "hybrid_0": lambda i, q: collide.hybrid(i, q, costs.rule_threshold(0)),
    "hybrid_third": collide.hybrid, "hybrid_1": lambda i, q: collide.hybrid(i, q, costs.rule_threshold(1)),
}


def seconds(run, repeats: int) -> float:
    """Median of ``repeats`` after one that warms up."""
    spent = []
    for _ in range(repeats + 1):
        began = time.perf_counter()
        run()
        spent.append(time.perf_counter() - began)
    return median(spent[1:])


def response_times(index: BoxIndex, boxes: dict[str, Box], repeats: int = 3, cached: bool = False) -> list[tuple]:
    """Rows (box, protocol, method, seconds, planning seconds, leaf rows read, hits).

    Cold: nothing is kept between queries (but for the system's file cache); cached: the leaves are kept in memory, as a block cache would.
    """
    if cached:
        index = BoxIndex(index.dims, index.fan, index.n, index.pages, index.leaves.cache(), index.nodes, index._held)
        index.leaves.count()
    rows = []
    for name, q in boxes.items():
        hits = collide.count_hits(index, q).first()[0]
        for method, ask in METHODS.items():
            took = seconds(lambda: ask(index, q).write.format("noop").mode("overwrite").save(), repeats)
            rule = {"walk": costs.rule_never, "hybrid_0": costs.rule_threshold(0), "hybrid_1": costs.rule_threshold(1)}.get(method, collide.THIRD)
            made: list = []
            planning = seconds(lambda: made.append(collide.plan(index, q, rule)), repeats) if method != "scan" else 0.0
            read = index.n if method == "scan" else made[-1].rows_read()
            rows.append((name, "cached" if cached else "cold", method, took, planning, read, hits))
    if cached:
        index.leaves.unpersist()
    return rows


SCHEMA = "box string, protocol string, method string, seconds double, planning double, rows_read long, hits long"
