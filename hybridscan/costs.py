"""The cost model.  Every measure is plain arithmetic and works on numbers, arrays and Columns alike.

fan: entries of a directory page; epp: entries of a disk page; hb: reads to locate a page in an
ordered index; kio, kcpu: cost of reading a page and of testing an entry.  ``lvl`` counts the page
levels of a node's subtree, its leaf pages included.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass


@dataclass(frozen=True)
class CostParams:
    fan: float = 16
    epp: float = 16
    hb: float = 2
    kio: float = 1
    kcpu: float = 0

    def __post_init__(self):
        if not _is_column(self.fan) and self.fan <= 1:
            raise ValueError("a page must hold more than one entry")


def inner_pages(lvl, p: CostParams):
    """fan + ... + fan^(lvl-1): pages below a node when all of its subtree is read."""
    return (_power(p.fan, lvl) - p.fan) / (p.fan - 1)


def _is_column(x) -> bool:
    from pyspark.sql import Column

    return isinstance(x, Column)


def _power(base: float, exponent):
    if _is_column(exponent):
        from pyspark.sql import functions as F

        return F.pow(F.lit(float(base)), exponent.cast("double"))
    return float(base) ** exponent


def walk_nodes(sigma, lvl, p: CostParams):
    return 1 + sigma * inner_pages(lvl, p)


def walk_entries(sigma, lvl, p: CostParams):
    return p.fan * walk_nodes(sigma, lvl, p)


def walk_io(sigma, lvl, p: CostParams):
    return p.kio * (p.hb + p.fan / p.epp) * walk_nodes(sigma, lvl, p)


def walk_cpu(sigma, lvl, p: CostParams):
    return p.kcpu * walk_entries(sigma, lvl, p)


def walk_cost(sigma, lvl, p: CostParams):
    return walk_io(sigma, lvl, p) + walk_cpu(sigma, lvl, p)


def span_io(lvl, p: CostParams, approx: bool = False):
    return p.kio * ((0 if approx else p.hb) + _power(p.fan, lvl) / p.epp)


def span_cpu(lvl, p: CostParams):
    return p.kcpu * _power(p.fan, lvl)


def span_cost(lvl, p: CostParams):
    return span_io(lvl, p) + span_cpu(lvl, p)


def walk_cost_stats(sigma, n_dir, p: CostParams):
    """With the true number of pages of the subtree, the node's own included."""
    nodes = 1 + sigma * (n_dir - 1)
    return p.kio * (p.hb + p.fan / p.epp) * nodes + p.kcpu * p.fan * nodes


def span_cost_stats(n_obj, p: CostParams):
    return p.kio * (p.hb + n_obj / p.epp) + p.kcpu * n_obj


#: A rule gets a node's columns (lvl, n_dir, n_obj) by name and its overlap share, and says whether to scan.
Rule = Callable[[dict, object], object]


def rule_full(p: CostParams) -> Rule:
    return lambda node, sigma: span_cost(node["lvl"], p) < walk_cost(sigma, node["lvl"], p)


def rule_io(p: CostParams) -> Rule:
    return lambda node, sigma: span_io(node["lvl"], p) < walk_io(sigma, node["lvl"], p)


def rule_leading(p: CostParams) -> Rule:
    return lambda node, sigma: _power(p.fan, node["lvl"]) / p.epp < (p.hb + p.fan / p.epp) * sigma * _power(p.fan, node["lvl"] - 1)


def rule_ratio(p: CostParams) -> Rule:
    return lambda node, sigma: sigma * (1 + p.epp * p.hb / p.fan) > 1


def rule_stats(p: CostParams) -> Rule:
    return lambda node, sigma: span_cost_stats(node["n_obj"], p) < walk_cost_stats(sigma, node["n_dir"], p)


def rule_threshold(tau: float, strict: bool = False) -> Rule:
    if not 0 <= tau <= 1:
        raise ValueError("a threshold lies between 0 and 1")
    return (lambda node, sigma: sigma > tau) if strict else (lambda node, sigma: sigma >= tau)


def rule_never(node, sigma):
    """The unchanged index."""
    return sigma < 0


def breakeven(p: CostParams, kind: str = "simplified") -> float:
    """The level-free overlap share above which the span scan is cheaper."""
    if kind == "simplified":
        return p.fan / (p.fan + p.epp * p.hb)
    if kind == "exact":
        return (p.fan - 1) / (p.fan + p.epp * p.hb)
    if kind == "cpu":
        a, b = p.kio * p.hb, p.kio / p.epp + p.kcpu
        return b * (p.fan - 1) / (a + b * p.fan)
    raise ValueError(kind)
