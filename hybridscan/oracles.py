"""DuckDB texts that rebuild objects, packed trees and plans, for holding results against."""

from __future__ import annotations

from .geometry import Box
from .layouts import LAYOUTS


def number(x: float) -> str:
    return f"CAST('{float(x)!r}' AS DOUBLE)"


def box_of(layout: str, q: Box) -> dict[str, str]:
    return {f"{d}_{e}": number(v) for d, side in zip(LAYOUTS[layout].dims, q.sides) for e, v in zip(("lo", "hi"), side)}


def meet(layout: str, q: Box, alias: str = "") -> str:
    b, a = box_of(layout, q), f"{alias}." if alias else ""
    return " AND ".join(f"{a}{d}_lo <= {b[f'{d}_hi']} AND {a}{d}_hi >= {b[f'{d}_lo']}" for d in LAYOUTS[layout].dims)


def inside(layout: str, q: Box, alias: str = "") -> str:
    b, a = box_of(layout, q), f"{alias}." if alias else ""
    return " AND ".join(f"{a}{d}_lo >= {b[f'{d}_lo']} AND {a}{d}_hi <= {b[f'{d}_hi']}" for d in LAYOUTS[layout].dims)


def around(layout: str, q: Box) -> str:
    b = box_of(layout, q)
    return " AND ".join(f"{d}_lo <= {b[f'{d}_lo']} AND {d}_hi >= {b[f'{d}_hi']}" for d in LAYOUTS[layout].dims)


def sigma(layout: str, q: Box, alias: str = "n") -> str:
    b = box_of(layout, q)
    factors = []
    for d in LAYOUTS[layout].dims:
        lo, hi = f"{alias}.{d}_lo", f"{alias}.{d}_hi"
        ql, qh = b[f"{d}_lo"], b[f"{d}_hi"]
        factors.append(f"(CASE WHEN {hi} = {lo} THEN CASE WHEN {ql} <= {hi} AND {qh} >= {lo} THEN 1e0 ELSE 0e0 END ELSE greatest(0e0, least({qh}, {hi}) - greatest({ql}, {lo})) / nullif({hi} - {lo}, 0e0) END)")
    return " * ".join(factors)


def hits(layout: str, q: Box, test: str | None = None) -> str:
    return f"SELECT obj_id FROM ({LAYOUTS[layout].sql}) WHERE {test or meet(layout, q)}"


def _root(n: str, d: int) -> str:
    return f"(SELECT min(k) FROM range(1, 100000) t(k) WHERE {' * '.join(['k'] * d)} >= {n})"


def tree(layout: str, fan: int | None = None, how: str = "tiles") -> str:
    """CTEs obj, ranked (with rank) and nodes (lev, pos, n_obj, n_dir, n_leaf, ranges of positions, box)."""
    shape = LAYOUTS[layout]
    fan, dims = fan or shape.fan, shape.dims
    ends = [f"{d}_{e}" for d in dims for e in ("lo", "hi")]
    parts = [f"obj AS MATERIALIZED ({shape.sql})", f"size AS MATERIALIZED (SELECT count(*) AS n, (count(*) + {fan} - 1) // {fan} AS p0 FROM obj)"]
    if how == "tiles":
        source, slabs, pages = "obj", [], "p0"
        for k, d in enumerate(dims):
            own = f"({d}_lo + {d}_hi) / 2, obj_id"
            order = ", ".join([*slabs, own])
            within = f"PARTITION BY {', '.join(slabs)} ORDER BY {own}" if slabs else f"ORDER BY {own}"
            if k == len(dims) - 1:
                parts.append(f"ranked AS MATERIALIZED (SELECT obj_id, {', '.join(ends)}, row_number() OVER (ORDER BY {order}) - 1 AS rank FROM {source})")
                break
            parts.append(f"cut{k} AS MATERIALIZED (SELECT (({pages}) + {_root(f'({pages})', len(dims) - k)} - 1) // {_root(f'({pages})', len(dims) - k)} AS p FROM {'size' if k == 0 else f'cut{k - 1}'})")
            parts.append(f"slab{k} AS MATERIALIZED (SELECT *, (row_number() OVER ({within}) - 1) // ({fan} * (SELECT p FROM cut{k})) AS s{k} FROM {source})")
            source, pages = f"slab{k}", "p"
            slabs.append(f"s{k}")
    else:
        cell = [f"least(1023, greatest(0, floor((({d}_lo + {d}_hi) / 2 - {number(lo)}) / {number(hi - lo)} * 1024)))::BIGINT" for d, (lo, hi) in zip(dims, shape.domain)]
        bits = " | ".join(f"((({c} >> {b}) & 1) << {b * len(dims) + len(dims) - 1 - k})" for k, c in enumerate(cell) for b in range(10))
        parts.append(f"ranked AS MATERIALIZED (SELECT obj_id, {', '.join(ends)}, row_number() OVER (ORDER BY {bits if how == 'morton' else '0'}, obj_id) - 1 AS rank FROM obj)")
    mbr = ", ".join(f"{'min' if e.endswith('lo') else 'max'}({e}) AS {e}" for e in ends)
    parts.append(f"l0 AS MATERIALIZED (SELECT rank // {fan} AS pos, count(*) AS n_obj, 1 AS n_dir, 1 AS n_leaf, {mbr} FROM ranked GROUP BY 1)")
    for k in range(1, 7):
        parts.append(f"l{k} AS MATERIALIZED (SELECT pos // {fan} AS pos, sum(n_obj)::BIGINT AS n_obj, (sum(n_dir) + 1)::BIGINT AS n_dir, sum(n_leaf)::BIGINT AS n_leaf, {mbr} FROM l{k - 1} WHERE (SELECT count(*) FROM l{k - 1}) > 1 GROUP BY 1)")
    parts.append("nodes AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {k} AS lev, * FROM l{k}" for k in range(7)) + ")")
    parts.append("height AS MATERIALIZED (SELECT max(lev) + 1 AS h FROM nodes)")
    return ",\n".join(parts)


def preorder(level: str, pos: str, fan: int) -> str:
    """Page id of a level's page; the height comes from the height CTE."""
    power = "(CASE {x} " + " ".join(f"WHEN {k} THEN {fan**k}" for k in range(8)) + " END)"
    first = f"({pos} * {power.format(x=level)})"
    return "(" + " + ".join(f"CASE WHEN {t} < {level} THEN {first} // {fan**t} WHEN {t} < (SELECT h FROM height) THEN {first} // {fan**t} + 1 ELSE 0 END" for t in range(7)) + " - 1)::BIGINT"


def walked(layout: str, q: Box, scan: str, fan: int | None = None, how: str = "tiles", name: str = "visit") -> str:
    """WITH RECURSIVE text of CTEs ending in ``visit`` (lev, pos, n_obj, scan, box): the hybrid's descent.  scan: condition on n.sigma, n.lev and counts."""
    shape = LAYOUTS[layout]
    fan = fan or shape.fan
    ends = ", ".join(f"n.{d}_{e}" for d in shape.dims for e in ("lo", "hi"))
    decide = f"(n.lev > 0 AND ({scan.format(sigma=sigma(layout, q))}))"
    return f"""WITH RECURSIVE {tree(layout, fan, how)},
{name} AS (
  SELECT n.lev, n.pos, n.n_obj, n.n_leaf, {decide} AS scan, {ends} FROM nodes n WHERE n.lev = (SELECT h - 1 FROM height) AND {meet(layout, q, 'n')}
  UNION ALL
  SELECT n.lev, n.pos, n.n_obj, n.n_leaf, {decide} AS scan, {ends} FROM nodes n JOIN {name} v ON n.lev = v.lev - 1 AND n.pos // {fan} = v.pos WHERE NOT v.scan AND {meet(layout, q, 'n')})"""


def counters(layout: str, q: Box, scan: str, fan: int | None = None, epp: float | None = None, how: str = "tiles", hb: float = 2) -> str:
    """pages, spans, coalesced spans, span rows and modelled page reads of one plan."""
    shape = LAYOUTS[layout]
    fan = fan or shape.fan
    epp = epp or fan
    power = "(CASE lev " + " ".join(f"WHEN {k} THEN {fan**k}" for k in range(8)) + " END)"
    return f"""{walked(layout, q, scan, fan, how)},
leafed AS (SELECT pos * {power} AS a, pos * {power} + n_leaf - 1 AS b, n_obj FROM visit WHERE scan),
marked AS (SELECT *, CASE WHEN a = lag(b) OVER (ORDER BY a) + 1 THEN 0 ELSE 1 END AS fresh FROM leafed),
total AS (SELECT count(*) AS spans, coalesce(sum(fresh), 0) AS merged, coalesce(sum(n_obj), 0) AS span_rows FROM marked)
SELECT (SELECT count(*) FROM visit WHERE NOT scan) AS pages, spans, merged::BIGINT AS merged, span_rows::BIGINT AS span_rows,
  (SELECT count(*) FROM visit WHERE NOT scan) * {number(hb + fan / epp)} + merged * {number(hb)} + span_rows / {number(epp)} AS modelled FROM total"""
