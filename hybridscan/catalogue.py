"""All queries of the engine by name, and their DuckDB equivalents."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import collide, costs, experiment, frontiers, geometry, metric, oracles, surface
from .boxindex import imported, index_for
from .costs import CostParams
from .estimators import ExtentShare, GridHistogram, MarginalHistogram, MeasuredShare, SampleShare, VolumeShare, meets
from .geometry import Box, concentric, lattice
from .layouts import LAYOUTS, LINE_KEY, LINE_SQL, line_boxes, ranked_lines, table
from .relops import joins, sqltwins, streams

SHARES = (0.02, 0.1, 0.2, 0.4, 0.6, 0.8, 1.0)
TAUS = (0.0, 0.1, 0.2, 1 / 3, 0.5, 0.7, 0.9, 1.0)
P16 = CostParams(16, 16, 2)
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query_box(layout: str, share: float = 0.4) -> Box:
    return concentric(LAYOUTS[layout].domain, share)


def add(name: str, query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle is not None:
        ORACLES[name] = oracle


def flat(box, dims) -> list:
    return [box[f"{d}_{e}"].alias(f"{d}_{e}") for d in dims for e in ("lo", "hi")]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hits of the 40 % box by the hybrid, with their lines' attributes; joined by id, broadcast only if the planner finds it small."""
    found = collide.hybrid(index_for(spark, sf_dir, "line3d"), query_box("line3d"))
    return ranked_lines(spark, sf_dir).join(found, "obj_id").select("obj_id", "l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice")


_ATTRIBUTES = f"SELECT obj_id, l_orderkey, l_linenumber, l_quantity, l_extendedprice FROM (SELECT *, row_number() OVER (ORDER BY {', '.join(LINE_KEY)}) - 1 AS obj_id FROM lineitem) WHERE obj_id IN ({oracles.hits('line3d', query_box('line3d'))})"
add("flagship", flagship, _ATTRIBUTES)


# 2.1 Box algebra, on the flagship objects against the 40 % box.


def _objects(layout, *columns):
    def run(spark, sf):
        dims = LAYOUTS[layout].dims
        q = query_box(layout).column(dims)
        return LAYOUTS[layout].objects(spark, sf).select("obj_id", *[make(q, F.col("box"), dims).alias(name) for name, make in columns])

    return run


def _algebra():
    b, shape = oracles.box_of("line3d", query_box("line3d")), LAYOUTS["line3d"]
    over = " * ".join(f"greatest(0e0, least({b[f'{d}_hi']}, {d}_hi) - greatest({b[f'{d}_lo']}, {d}_lo))" for d in shape.dims)
    gap = [f"greatest(0e0, {b[f'{d}_lo']} - {d}_hi, {d}_lo - {b[f'{d}_hi']})" for d in shape.dims]
    for name, column, make, sql in (
        ("geom_intersects", "meets", geometry.intersects, oracles.meet("line3d", query_box("line3d"))),
        ("geom_contains", "inside", geometry.contains, oracles.inside("line3d", query_box("line3d"))),
        ("geom_overlap_volume", "overlap", lambda q, o, d: F.round(geometry.overlap_volume(q, o, d), 4), f"round({over}, 4)"),
        ("geom_volume", "volume", lambda q, o, d: F.round(geometry.volume(o, d), 4), f"round({' * '.join(f'({d}_hi - {d}_lo)' for d in shape.dims)}, 4)"),
        ("geom_sigma", "sigma", lambda q, o, d: F.round(geometry.sigma_volume(q, o, d), 6), f"round({oracles.sigma('line3d', query_box('line3d'), 't')}, 6)"),
        ("geom_center_margin", "margin", lambda q, o, d: F.round(geometry.box_margin(o, d), 4), f"round({' + '.join(f'({d}_hi - {d}_lo)' for d in shape.dims)}, 4)"),
        ("geom_mindist", "distance", lambda q, o, d: F.round(geometry.mindist(q, o, d), 4), f"round(sqrt({' + '.join(f'{g} * {g}' for g in gap)}), 4)"),
    ):
        add(name, _objects("line3d", (column, make)), f"SELECT obj_id, {sql} AS {column} FROM ({shape.sql}) t")


_algebra()


def _mbr(spark, sf):
    lines = ranked_lines(spark, sf).select("obj_id", "l_returnflag")
    boxes = LAYOUTS["line3d"].objects(spark, sf).join(lines, "obj_id")
    return boxes.groupBy("l_returnflag").agg(geometry.mbr_agg(F.col("box"), "xyz").alias("b")).select("l_returnflag", *flat(F.col("b"), "xyz"))


add("geom_mbr_by_group", _mbr, f"SELECT l_returnflag, {', '.join(f'min({d}_lo) AS {d}_lo, max({d}_hi) AS {d}_hi' for d in 'xyz')} FROM ({LAYOUTS['line3d'].sql}) JOIN (SELECT row_number() OVER (ORDER BY {', '.join(LINE_KEY)}) - 1 AS obj_id, l_returnflag FROM lineitem) USING (obj_id) GROUP BY 1")

# 2.2 Index construction.


def _index_queries(layout: str, suffix: str, how: str = "tiles"):
    shape = LAYOUTS[layout]
    dims, fan = shape.dims, shape.fan
    ends = [f"{d}_{e}" for d in dims for e in ("lo", "hi")]
    get = lambda spark, sf: index_for(spark, sf, layout, how=how)
    tree = f"WITH {oracles.tree(layout, how=how)}\n"
    page = oracles.preorder("lev", "pos", fan)
    add(f"index_leaf_pages{suffix}", lambda s, d: get(s, d).leaves.select("obj_id", F.col("pos").cast("long").alias("pos"), "page_id"), f"{tree}SELECT obj_id, (rank // {fan})::BIGINT AS pos, {oracles.preorder('0', f'(rank // {fan})', fan)} AS page_id FROM ranked")
    add(f"index_nodes{suffix}", lambda s, d: get(s, d).nodes.select("page_lev", "page_id", "lvl", "n_obj", *flat(F.col("box"), dims)), f"{tree}SELECT lev AS page_lev, {page} AS page_id, lev + 1 AS lvl, n_obj, {', '.join(ends)} FROM nodes")
    add(f"index_subtree_counts{suffix}", lambda s, d: get(s, d).nodes.select("page_id", "n_obj", "n_dir", "n_leaf"), f"{tree}SELECT {page} AS page_id, n_obj, n_dir, n_leaf FROM nodes")
    add(f"index_level_summary{suffix}", lambda s, d: get(s, d).nodes.groupBy("page_lev").agg(F.count("*").alias("pages"), F.sum("n_obj").alias("objects"), F.max("n_dir").alias("most")), f"{tree}SELECT lev AS page_lev, count(*) AS pages, sum(n_obj)::BIGINT AS objects, max(n_dir) AS most FROM nodes GROUP BY 1")
    power = "(CASE lev " + " ".join(f"WHEN {k} THEN {fan**k}" for k in range(8)) + " END)"
    first, last = oracles.preorder("0", f"(pos * {power})", fan), oracles.preorder("0", f"(pos * {power} + n_leaf - 1)", fan)
    add(f"index_preorder_ranges{suffix}", lambda s, d: get(s, d).nodes.select("page_id", "first_leaf", "last_leaf"), f"{tree}SELECT {page} AS page_id, {first} AS first_leaf, {last} AS last_leaf FROM nodes")
    add(f"index_validate{suffix}", lambda s, d: get(s, d).validate().groupBy().agg(F.count("*").alias("violations")), "SELECT 0::BIGINT AS violations")
    kid = oracles.preorder("(lev + 1)", f"(pos // {fan})", fan)
    low = f"SELECT 0 AS page_lev, {oracles.preorder('0', f'(rank // {fan})', fan)} AS page_id, obj_id AS son_id, {', '.join(ends)} FROM ranked"
    add(f"index_entries{suffix}", lambda s, d: get(s, d).entries().select("page_lev", "page_id", "son_id", *flat(F.col("box"), dims)), f"{tree}{low} UNION ALL SELECT lev + 1 AS page_lev, {kid} AS page_id, {page} AS son_id, {', '.join(ends)} FROM nodes WHERE lev < (SELECT h - 1 FROM height)")


_index_queries("line3d", "")
for _layout in ("order2d", "cust2d", "vec3d", "eventval2d"):
    _index_queries(_layout, f"_{_layout}")
_index_queries("order2d", "_morton_order2d", "morton")
_index_queries("order2d", "_arrival_order2d", "arrival")
QUERIES["index_morton_pages"], ORACLES["index_morton_pages"] = QUERIES["index_leaf_pages_morton_order2d"], ORACLES["index_leaf_pages_morton_order2d"]
add("index_hilbert_validate", lambda s, d: index_for(s, d, "order2d", how="hilbert").validate().groupBy().agg(F.count("*").alias("violations")), "SELECT 0::BIGINT AS violations")


def _appended(spark, sf):
    index = index_for(spark, sf, "cust2d")
    more = LAYOUTS["cust2d"].objects(spark, sf).filter("obj_id % 10 = 0").withColumn("obj_id", F.col("obj_id") + 10_000_000)
    return collide.hybrid(index.append(more), query_box("cust2d"))


add("index_append_hits", _appended, oracles.hits("cust2d", query_box("cust2d")) + f" UNION ALL SELECT obj_id + 10000000 AS obj_id FROM ({oracles.hits('cust2d', query_box('cust2d'))}) WHERE obj_id % 10 = 0")

# An exported table comes back as an index and is queried.
add("index_imported_hits", lambda s, d: collide.hybrid(imported(index_for(s, d, "cust2d").entries(), LAYOUTS["cust2d"].dims), query_box("cust2d")), oracles.hits("cust2d", query_box("cust2d")))

# 2.3 Cost model.


def _cost_table(spark, sf):
    """Costs at every level and share that the lines name: their number as the level, ten times their discount as the share."""
    p = CostParams(16, 16, 2, 1, 0.01)
    grid = table(spark, sf, "lineitem").select(F.col("l_linenumber").alias("lvl"), F.round(F.col("l_discount") * 10, 1).alias("sigma")).distinct()
    s, lvl = F.col("sigma"), F.col("lvl")
    made = {"walk_nodes": costs.walk_nodes(s, lvl, p), "walk_entries": costs.walk_entries(s, lvl, p), "walk_io": costs.walk_io(s, lvl, p), "walk_cpu": costs.walk_cpu(s, lvl, p), "walk_cost": costs.walk_cost(s, lvl, p), "span_io": costs.span_io(lvl, p), "span_cpu": costs.span_cpu(lvl, p), "span_cost": costs.span_cost(lvl, p)}
    return grid.select("lvl", "sigma", *[F.round(c, 4).alias(n) for n, c in made.items()])


_S = "((pow(16e0, lvl) - 16) / 15)"
add("cost_table", _cost_table, f"""SELECT lvl, sigma, round(1 + sigma * {_S}, 4) AS walk_nodes, round(16 * (1 + sigma * {_S}), 4) AS walk_entries, round(3 * (1 + sigma * {_S}), 4) AS walk_io,
 round(0.01e0 * 16 * (1 + sigma * {_S}), 4) AS walk_cpu, round(3 * (1 + sigma * {_S}) + 0.01e0 * 16 * (1 + sigma * {_S}), 4) AS walk_cost,
 round(2 + pow(16e0, lvl) / 16, 4) AS span_io, round(0.01e0 * pow(16e0, lvl), 4) AS span_cpu, round(2 + pow(16e0, lvl) / 16 + 0.01e0 * pow(16e0, lvl), 4) AS span_cost FROM (SELECT DISTINCT l_linenumber AS lvl, round(l_discount * 10, 1) AS sigma FROM lineitem)""")


def _breakeven(spark, sf):
    """Break-even shares for every set of parameters that the lines name."""
    lines = table(spark, sf, "lineitem")
    grid = lines.select((F.col("l_quantity").cast("int") + 1).alias("fan"), (F.col("l_linenumber") * 4).alias("epp"), (F.col("l_partkey") % 3 + 1).cast("int").alias("hb"), F.col("l_tax").alias("kcpu")).distinct()
    p = CostParams(*[F.col(c) for c in ("fan", "epp", "hb")], 1, F.col("kcpu"))
    return grid.select("fan", "epp", "hb", "kcpu", *[F.round(costs.breakeven(p, k), 9).alias(k) for k in ("simplified", "exact", "cpu")])


add("cost_breakeven", _breakeven, "SELECT fan, epp, hb, kcpu, round(fan::DOUBLE / (fan + epp * hb), 9) AS simplified, round((fan - 1)::DOUBLE / (fan + epp * hb), 9) AS exact, round((1e0 / epp + kcpu) * (fan - 1) / (hb + (1e0 / epp + kcpu) * fan), 9) AS cpu FROM (SELECT DISTINCT l_quantity::INT + 1 AS fan, l_linenumber * 4 AS epp, (l_partkey % 3 + 1)::INT AS hb, l_tax AS kcpu FROM lineitem)")


def _agreement(spark, sf):
    """The rules' choices at every level and share that the lines name: their number, and their quantity as a share that is no rule's edge."""
    grid = table(spark, sf, "lineitem").filter("l_linenumber between 2 and 5").select(F.col("l_linenumber").alias("lvl"), ((2 * F.col("l_quantity") - 1) / 100).alias("sigma")).distinct()
    node = {"lvl": F.col("lvl"), "n_dir": F.lit(0), "n_obj": F.lit(0)}
    return grid.select("lvl", "sigma", *[r(P16)(node, F.col("sigma")).alias(n) for n, r in (("by_full", costs.rule_full), ("by_io", costs.rule_io), ("by_leading", costs.rule_leading), ("by_ratio", costs.rule_ratio))])


_N = "(1 + sigma * ((pow(16e0, lvl) - 16) / 15))"
add("cost_rule_agreement", _agreement, f"SELECT lvl, sigma, 2 + pow(16e0, lvl) / 16 < 3 * {_N} AS by_full, 2 + pow(16e0, lvl) / 16 < 3 * {_N} AS by_io, pow(16e0, lvl) / 16 < 3 * sigma * pow(16e0, lvl - 1) AS by_leading, sigma * 3 > 1 AS by_ratio FROM (SELECT DISTINCT l_linenumber AS lvl, (2 * l_quantity - 1) / 100e0 AS sigma FROM lineitem WHERE l_linenumber BETWEEN 2 AND 5)")


def _stats_vs_uniform(spark, sf):
    nodes = index_for(spark, sf, "line3d").nodes.filter("page_lev > 0")
    s = F.lit(0.5)
    return nodes.select("page_id", F.round(costs.walk_cost(s, F.col("lvl"), P16), 4).alias("walk_uniform"), F.round(costs.walk_cost_stats(s, F.col("n_dir"), P16), 4).alias("walk_stats"), F.round(costs.span_cost(F.col("lvl"), P16), 4).alias("span_uniform"), F.round(costs.span_cost_stats(F.col("n_obj"), P16), 4).alias("span_stats"))


add("cost_stats_vs_uniform", _stats_vs_uniform, f"WITH {oracles.tree('line3d')} SELECT {oracles.preorder('lev', 'pos', 16)} AS page_id, round(3 * (1 + 0.5e0 * ((pow(16e0, lev + 1) - 16) / 15)), 4) AS walk_uniform, round(3 * (1 + 0.5e0 * (n_dir - 1)), 4) AS walk_stats, round(2 + pow(16e0, lev + 1) / 16, 4) AS span_uniform, round(2 + n_obj / 16e0, 4) AS span_stats FROM nodes WHERE lev > 0")

# 2.5 and 2.6 Methods and baselines: every method's answer on every layout is the brute-force one.
RULES = {"hybrid_exact_rule": costs.rule_io(P16), "hybrid_cpu_rule": costs.rule_full(CostParams(16, 16, 2, 1, 0.05)), "hybrid_stats_rule": costs.rule_stats(P16), "hybrid_leading_rule": costs.rule_leading(P16), "hybrid_ratio_rule": costs.rule_ratio(P16), "hybrid_tau0": costs.rule_threshold(0), "hybrid_tau1": costs.rule_threshold(1)}
METHODS = {
    "walk": collide.walk, "span": collide.span_scan, "hybrid": collide.hybrid, "hybrid_skip_refine": lambda i, q: collide.hybrid(i, q, skip_refine=True), "one_shot": collide.one_shot, "packed_scan": collide.packed_scan,
    "walk_sql": collide.walk_sql, **{n: (lambda i, q, r=r: collide.hybrid(i, q, r)) for n, r in RULES.items()},
}
for _name, _method in METHODS.items():
    for _layout in LAYOUTS:
        if _layout != "line3d" and _name not in ("walk", "hybrid", "span"):
            continue
        add(f"{_name}_hits" + ("" if _layout == "line3d" else f"_{_layout}"), lambda s, d, m=_method, x=_layout: m(index_for(s, d, x), query_box(x)), oracles.hits(_layout, query_box(_layout)))
add("full_scan_hits", lambda s, d: collide.full_scan(LAYOUTS["line3d"].objects(s, d), query_box("line3d"), "xyz"), oracles.hits("line3d", query_box("line3d")))


_THIRD = "{sigma} > " + oracles.number(1 / 3)
_W = oracles.walked("line3d", query_box("line3d"), _THIRD)
for _what, _scan in (("spans", "scan"), ("pages", "NOT scan")):
    add(f"hybrid_plan_{_what}", lambda s, d, w=_what: collide.plan(index_for(s, d, "line3d"), query_box("line3d")).node_ids(w), f"{_W} SELECT lev::INT AS page_lev, {oracles.preorder('lev', 'pos', 16)} AS page_id FROM visit WHERE {_scan}")
_POWER = "(CASE lev " + " ".join(f"WHEN {k} THEN {16**k}" for k in range(8)) + " END)"
add("spans_coalesced", lambda s, d: collide.plan(index_for(s, d, "line3d"), query_box("line3d")).merged(),
    f"{_W}, leafed AS (SELECT pos * {_POWER} AS a, pos * {_POWER} + n_leaf - 1 AS b FROM visit WHERE scan), marked AS (SELECT *, sum(CASE WHEN a = pb + 1 THEN 0 ELSE 1 END) OVER (ORDER BY a) AS island FROM (SELECT *, lag(b) OVER (ORDER BY a) AS pb FROM leafed)) SELECT min(a)::BIGINT AS first, max(b)::BIGINT AS last FROM marked GROUP BY island")


def _refined(spark, sf):
    index, q = index_for(spark, sf, "ordervox3d"), query_box("ordervox3d", 0.2)
    lines = LAYOUTS["line3d"].objects(spark, sf).join(ranked_lines(spark, sf).select("obj_id", "l_orderkey"), "obj_id").select(F.col("l_orderkey").alias("obj_id"), "box")
    return collide.refine(collide.hybrid(index, q), lines, q, "xyz")


_LINES = LINE_SQL
add("refined_orders", _refined, f"SELECT DISTINCT l_orderkey AS obj_id FROM ({_LINES}) WHERE {oracles.meet('line3d', query_box('line3d', 0.2))}")


def _w9(spark, sf):
    rough = collide.hybrid(index_for(spark, sf, "ordervox3d"), query_box("ordervox3d", 0.2)).count()
    exact = _refined(spark, sf).count()
    return spark.createDataFrame([(rough, exact, round((rough - exact) / max(1, rough), 6))], "candidates long, refined long, false_rate double")


add("w9_refine", _w9, f"SELECT candidates, refined, round((candidates - refined)::DOUBLE / greatest(1, candidates), 6) AS false_rate FROM (SELECT (SELECT count(*) FROM ({oracles.hits('ordervox3d', query_box('ordervox3d', 0.2))})) AS candidates, (SELECT count(DISTINCT l_orderkey) FROM ({_LINES}) WHERE {oracles.meet('line3d', query_box('line3d', 0.2))}) AS refined)")


def _batch(spark, sf):
    boxes = LAYOUTS["ordervox3d"].objects(spark, sf).filter("obj_id % 50 = 0").select(F.col("obj_id").alias("query_id"), "box")
    return collide.hybrid_batch(index_for(spark, sf, "line3d"), boxes)


_PAIR = " AND ".join(f"a.{d}_lo <= b.{d}_hi AND a.{d}_hi >= b.{d}_lo" for d in "xyz")
add("batch_hits", _batch, f"WITH b AS MATERIALIZED ({LAYOUTS['line3d'].sql}), a AS MATERIALIZED (SELECT * FROM ({LAYOUTS['ordervox3d'].sql}) WHERE obj_id % 50 = 0) SELECT a.obj_id AS query_id, b.obj_id FROM a JOIN b ON {_PAIR}")


def _self_pairs(spark, sf):
    wide = LAYOUTS["cust2d"].objects(spark, sf).select("obj_id", geometry.make(("x", "y"), [(F.col("box.x_lo") - 50, F.col("box.x_hi") + 50), (F.col("box.y_lo"), F.col("box.y_hi"))]).alias("box"))
    return collide.collide_join(index_for(spark, sf, "cust2d"), wide)


add("collision_join", _self_pairs, f"WITH o AS MATERIALIZED ({LAYOUTS['cust2d'].sql}) SELECT a.obj_id AS left_id, b.obj_id FROM o a JOIN o b ON a.x_lo - 50 <= b.x_hi AND a.x_hi + 50 >= b.x_lo AND a.y_lo <= b.y_hi AND a.y_hi >= b.y_lo")
add("join_self_collisions", lambda s, d: _self_pairs(s, d).filter("left_id < obj_id"), ORACLES["collision_join"] + " WHERE a.obj_id < b.obj_id")
add("hit_count", lambda s, d: collide.count_hits(index_for(s, d, "line3d"), query_box("line3d", 0.8)), f"SELECT count(*) AS n FROM ({oracles.hits('line3d', query_box('line3d', 0.8))})")
add("hit_exists", lambda s, d: collide.count_hits(index_for(s, d, "line3d"), query_box("line3d", 0.02)).select((F.col("n") > 0).alias("found")), f"SELECT count(*) > 0 AS found FROM ({oracles.hits('line3d', query_box('line3d', 0.02))})")
add("hit_first_k", lambda s, d: collide.hybrid(index_for(s, d, "line3d"), query_box("line3d")).orderBy("obj_id").limit(10), oracles.hits("line3d", query_box("line3d")) + " ORDER BY obj_id LIMIT 10")


def _aggregate(spark, sf):
    found = collide.hybrid(index_for(spark, sf, "line3d"), query_box("line3d"))
    lines = ranked_lines(spark, sf).select("obj_id", "l_returnflag", "l_quantity")
    return lines.join(found, "obj_id").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_quantity").alias("quantity"))


_HITLINES = f"(SELECT * FROM (SELECT *, row_number() OVER (ORDER BY {', '.join(LINE_KEY)}) - 1 AS obj_id FROM lineitem) WHERE obj_id IN ({oracles.hits('line3d', query_box('line3d'))}))"
add("hit_aggregate", _aggregate, f"SELECT l_returnflag, count(*) AS n, sum(l_quantity) AS quantity FROM {_HITLINES} GROUP BY 1")
QUERIES["agg_hits_by_flag"], ORACLES["agg_hits_by_flag"] = QUERIES["hit_aggregate"], ORACLES["hit_aggregate"]
_POINT = Box(tuple(((lo + hi) / 2,) * 2 for lo, hi in LAYOUTS["orderspan1d"].domain))
add("stab_hits", lambda s, d: collide.stab(index_for(s, d, "orderspan1d"), [_POINT.sides[0][0]]), oracles.hits("orderspan1d", _POINT))
add("within_hits", lambda s, d: collide.within(index_for(s, d, "line3d"), query_box("line3d")), oracles.hits("line3d", query_box("line3d"), oracles.inside("line3d", query_box("line3d"))))
_SMALL = query_box("orderspan1d", 0.05)
add("encloses_hits", lambda s, d: collide.encloses(index_for(s, d, "orderspan1d"), _SMALL), oracles.hits("orderspan1d", _SMALL, oracles.around("orderspan1d", _SMALL)))
add("est_root_choice", lambda s, d: s.createDataFrame([(x, round(collide.root_sigma(index_for(s, d, "line3d"), query_box("line3d", x)), 6), collide.root_sigma(index_for(s, d, "line3d"), query_box("line3d", x)) > 1 / 3) for x in SHARES], "share double, sigma double, scan boolean"),
    f"WITH {oracles.tree('line3d')} " + " UNION ALL ".join(f"SELECT {oracles.number(x)} AS share, round({oracles.sigma('line3d', query_box('line3d', x))}, 6) AS sigma, {oracles.sigma('line3d', query_box('line3d', x))} > {oracles.number(1 / 3)} AS scan FROM nodes n WHERE lev = (SELECT h - 1 FROM height)" for x in SHARES))
QUERIES["one_shot_choice"], ORACLES["one_shot_choice"] = QUERIES["est_root_choice"], ORACLES["est_root_choice"]

# 2.4 Estimators, for all nodes that meet the query.


def _estimates(layout, share, *makers):
    def run(spark, sf):
        index, q = index_for(spark, sf, layout), query_box(layout, share)
        if not index.fits:
            found = frontiers.shares(index, q, {n: m(index) for n, m in makers})
            return found.select("page_id", *[F.round(n, 6).alias(n) for n, _ in makers])
        held = index.held()
        rows = np.flatnonzero(held["page_lev"] > 0)
        rows = rows[meets(index, q, rows)]
        made = [np.round(m(index)(index, q, rows), 6).tolist() for _, m in makers]
        return spark.createDataFrame(list(zip(held["page_id"][rows].tolist(), *made)) or [], "page_id long, " + ", ".join(f"{n} double" for n, _ in makers))

    return run


def _estimator_queries():
    tree = f"WITH {oracles.tree('line3d')} "
    page, met = oracles.preorder("n.lev", "n.pos", 16), oracles.meet("line3d", query_box("line3d"), "n")
    add("est_volume_share", _estimates("line3d", 0.4, ("share", lambda i: VolumeShare())), f"{tree}SELECT {page} AS page_id, round({oracles.sigma('line3d', query_box('line3d'))}, 6) AS share FROM nodes n WHERE lev > 0 AND {met}")
    leaf = f"(SELECT pos, {oracles.meet('line3d', query_box('line3d'))} AS hit FROM nodes WHERE lev = 0)"
    width = "(CASE n.lev " + " ".join(f"WHEN {k} THEN {16**k}" for k in range(8)) + " END)"
    add("est_measured_share", _estimates("line3d", 0.4, ("share", lambda i: MeasuredShare())), f"{tree}SELECT {page} AS page_id, round(avg(CASE WHEN hit THEN 1e0 ELSE 0e0 END), 6) AS share FROM nodes n JOIN {leaf} l ON l.pos // {width} = n.pos WHERE n.lev > 0 AND {met} GROUP BY n.lev, n.pos")
    for name, make in (("grid", GridHistogram), ("marginal", MarginalHistogram), ("sample", SampleShare)):
        add(f"est_{name}_share", _estimates("eventval2d", 0.6, ("share", make)))
    add("est_extent_share", _estimates("orderspan1d", 0.2, ("share", lambda i: ExtentShare())))
    add("est_error", lambda s, d: _estimates("eventval2d", 0.6, ("volume", lambda i: VolumeShare()), ("grid", GridHistogram), ("truth", lambda i: MeasuredShare()))(s, d).agg(*[F.round(F.avg(F.abs(F.col(c) - F.col("truth"))), 6).alias(f"{c}_error") for c in ("volume", "grid")], *[F.round(F.avg(F.col(c) - F.col("truth")), 6).alias(f"{c}_bias") for c in ("volume", "grid")]))


_estimator_queries()

# 2.7 and 2.8 Measures and workloads.
_COUNTERS = "pages long, spans long, merged long, span_rows long, modelled double"


def _counts(index, q, rule, p=None, estimator=None):
    p = p or CostParams(index.fan, index.fan)
    return collide.plan(index, q, rule, estimator).counts(p)


def _sweep(layout, cases, fan=None, epp=None):
    """cases: (label columns, box, rule, condition)."""

    def run(spark, sf):
        index = index_for(spark, sf, layout, fan)
        p = CostParams(index.fan, epp or index.fan)
        return spark.createDataFrame([(*map(float, label), *_counts(index, q, rule, p)) for label, q, rule, _ in cases], ", ".join(f"k{i} double" for i in range(len(cases[0][0]))) + ", " + _COUNTERS)

    parts = [f"SELECT {', '.join(f'{oracles.number(v)} AS k{i}' for i, v in enumerate(label))}, * FROM ({oracles.counters(layout, q, cond, fan, epp)})" for label, q, _, cond in cases]
    return run, " UNION ALL ".join(parts)


def _tau_case(tau, q, *label):
    third = abs(tau - 1 / 3) < 1e-12
    return (label, q, costs.rule_threshold(tau, strict=third), ("{sigma} > " if third else "{sigma} >= ") + oracles.number(tau))


add("measure_walk", *_sweep("line3d", [((x,), query_box("line3d", x), costs.rule_never, "false") for x in SHARES]))
add("w1_sweep", *_sweep("line3d", [_tau_case(1 / 3, query_box("line3d", x), x) for x in SHARES]))
add("w2_tau_sweep", *_sweep("line3d", [_tau_case(t, query_box("line3d", x), x, t) for x in (0.1, 0.4, 0.6) for t in TAUS]))
QUERIES["measure_hybrid_by_tau"], ORACLES["measure_hybrid_by_tau"] = QUERIES["w2_tau_sweep"], ORACLES["w2_tau_sweep"]
add("w6_lattice", *_sweep("line3d", [_tau_case(1 / 3, q, k) for k, q in enumerate(lattice(LAYOUTS["line3d"].domain, 0.2))]))
for _fan in (8, 12, 32, 64):
    add(f"w12_fanout_{_fan}", *_sweep("line3d", [_tau_case(1 / 3, query_box("line3d", 0.4), _fan)], _fan, _fan / 4))
for _layout in ("order2d", "event2d", "cust2d", "vec3d", "eventval2d", "orderspan1d"):
    add(f"measure_sweep_{_layout}", *_sweep(_layout, [_tau_case(1 / 3, query_box(_layout, x), x) for x in (0.2, 0.4, 0.6)]))


def _scan(spark, sf):
    """Boxes that a scan of the lines tests, counted on the lines themselves."""
    boxes = line_boxes(spark, sf).filter(LAYOUTS["line3d"].sound())
    return boxes.agg(F.count("*").alias("tested"), (F.count("*") / F.lit(P16.epp)).alias("modelled"))


add("measure_scan", _scan, "SELECT count(*) AS tested, count(*) / 16e0 AS modelled FROM lineitem")


def _false_hits(spark, sf):
    index, q = index_for(spark, sf, "line3d"), query_box("line3d", 0.6)
    made = collide.plan(index, q)
    rows = made.read(walked=False)
    return rows.agg(F.count("*").alias("read"), F.count_if(~geometry.intersects(q.column("xyz"), F.col("box"), "xyz")).alias("rejected"))


_Q6 = query_box("line3d", 0.6)
add("measure_false_hits", _false_hits, f"{oracles.walked('line3d', _Q6, _THIRD)}, leafed AS (SELECT pos * {_POWER} AS a, pos * {_POWER} + n_leaf - 1 AS b FROM visit WHERE scan) SELECT count(*) AS read, count_if(NOT ({oracles.meet('line3d', _Q6, 'r')})) AS rejected FROM ranked r JOIN leafed ON r.rank // 16 BETWEEN a AND b")


def _compare(spark, sf):
    rows = []
    for x in SHARES:
        index, q = index_for(spark, sf, "line3d"), query_box("line3d", x)
        mixed, walked, scan = _counts(index, q, collide.THIRD)[4], _counts(index, q, costs.rule_never)[4], collide.scan_cost(index, P16)
        rows.append((x, mixed, walked, scan, min(walked, scan), round(collide.best_cut(index, q, P16), 6), round(mixed / max(1e-9, min(walked, scan)), 6), round(100 * (walked / mixed - 1), 4), round(100 * (scan / mixed - 1), 4)))
    return spark.createDataFrame(rows, "share double, hybrid double, walk double, scan double, best_of_two double, best_cut double, regret double, percent_over_walk double, percent_over_scan double")


add("measure_speedup", _compare)
_H, _V = [oracles.counters("line3d", query_box("line3d", x), _THIRD) for x in SHARES], [oracles.counters("line3d", query_box("line3d", x), "false") for x in SHARES]
_REGRET = " UNION ALL ".join(f"SELECT {oracles.number(x)} AS share, (SELECT modelled FROM ({h})) AS hybrid, (SELECT modelled FROM ({v})) AS walk, (SELECT count(*) / 16e0 FROM lineitem) AS scan" for x, h, v in zip(SHARES, _H, _V))
add("measure_regret", lambda s, d: _compare(s, d).select("share", "hybrid", "walk", "scan", "regret"), f"SELECT *, round(hybrid / least(walk, scan), 6) AS regret FROM ({_REGRET})")
add("best_of_two", lambda s, d: _compare(s, d).select("share", "best_of_two"), f"SELECT share, least(walk, scan) AS best_of_two FROM ({_REGRET})")
add("best_cut", lambda s, d: _compare(s, d).select("share", "best_cut"))
QUERIES["measure_sweep"], ORACLES["measure_sweep"] = QUERIES["measure_regret"], ORACLES["measure_regret"]


def _decisions(spark, sf):
    """At each node decided on: the choice taken, and the cheaper one with the measured share."""
    index, q = index_for(spark, sf, "line3d"), query_box("line3d", 0.6)
    made = collide.plan(index, q)
    if not index.fits:
        found = dict.fromkeys([(a, b) for a in (False, True) for b in (False, True)], 0)
        found |= {(r[0], r[1]): r[2] for r in frontiers.decisions(made, q, costs.rule_stats(P16)).groupBy("scanned", "better").count().collect()}
        return spark.createDataFrame([(*k, n) for k, n in found.items()], "scanned boolean, scan_cheaper boolean, nodes long")
    held = index.held()
    rows = np.concatenate((made.pages[held["page_lev"][made.pages] > 0], made.spans))
    taken = np.isin(rows, made.spans)
    node = {k: held[k][rows] for k in ("lvl", "n_dir", "n_obj")}
    better = costs.rule_stats(P16)(node, MeasuredShare()(index, q, rows))
    counted = {(bool(a), bool(b)): int(((taken == a) & (better == b)).sum()) for a in (False, True) for b in (False, True)}
    return spark.createDataFrame([(*k, n) for k, n in counted.items()], "scanned boolean, scan_cheaper boolean, nodes long")


add("measure_decisions", _decisions)
QUERIES["measure_sigma_error"] = QUERIES["est_error"]
_SELECT = " UNION ALL ".join(f"SELECT {oracles.number(x)} AS share, (SELECT count(*) FROM ({oracles.hits('line3d', query_box('line3d', x))})) AS hits" for x in SHARES)
add("measure_selectivity", lambda s, d: s.createDataFrame([(x, collide.count_hits(index_for(s, d, "line3d"), query_box("line3d", x)).first()[0]) for x in SHARES], "share double, hits long"), _SELECT)


def _modelled(index, boxes, rule, p, estimator):
    """Modelled page reads of each box; beyond the driver all boxes are planned in one batch."""
    if index.fits:
        return {x: _counts(index, q, rule, p, estimator)[4] for x, q in boxes.items()}
    asked = reduce(DataFrame.unionAll, [frontiers.one_query(index.nodes.sparkSession, q, index.dims).withColumn("query_id", F.lit(k).cast("long")) for k, q in enumerate(boxes.values())])
    found = frontiers.plan_frontiers(index, asked, rule, estimator).modelled(p)
    return {x: found.get(k, 0.0) for k, x in enumerate(boxes)}


def _w7(spark, sf):
    rows = []
    for layout in ("eventval2d", "vec3d"):
        index = index_for(spark, sf, layout)
        grid, marginal, p = GridHistogram(index), MarginalHistogram(index), CostParams(index.fan, index.fan)
        boxes = {x: query_box(layout, x) for x in (0.4, 0.6, 0.8)}
        for rule_name, rule in (("third", collide.THIRD), ("statistics", costs.rule_stats(p))):
            for name, e in (("volume", VolumeShare()), ("extent", ExtentShare()), ("grid", grid), ("marginal", marginal), ("truth", MeasuredShare())):
                rows += [(layout, x, name, rule_name, cost) for x, cost in _modelled(index, boxes, rule, p, e).items()]
    return spark.createDataFrame(rows, "layout string, share double, estimator string, rule string, modelled double")


add("w7_skewed", _w7)


def _w8(spark, sf):
    index, rows = index_for(spark, sf, "orderspan1d"), []
    for x in (0.2, 0.4):
        rows += [(x, name, _counts(index, query_box("orderspan1d", x), collide.THIRD, estimator=e)[4]) for name, e in (("volume", VolumeShare()), ("extent", ExtentShare()), ("truth", MeasuredShare()))]
    return spark.createDataFrame(rows, "share double, estimator string, modelled double")


add("w8_long_objects", _w8)

# 2.15 Metric tree.
_BALLS: dict = {}


def _balls(spark, sf):
    key = (spark.sparkContext.applicationId, sf)
    if key not in _BALLS:
        _BALLS[key] = metric.build(table(spark, sf, "embeddings"))
    return _BALLS[key]


def _every_fiftieth(spark, sf):
    return table(spark, sf, "embeddings").filter("vec_id % 50 = 0").select(F.col("vec_id").alias("query_id"), "embedding")


def _rounded(found):
    return found.select("query_id", "vec_id", F.round("distance", 5).alias("distance"))


_D = "sqrt(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda p: (p[1]::DOUBLE - p[2]::DOUBLE) * (p[1]::DOUBLE - p[2]::DOUBLE))))"
_DISTS = f"SELECT a.vec_id AS query_id, b.vec_id, {_D} AS distance FROM (SELECT * FROM embeddings WHERE vec_id % 50 = 0) a, embeddings b"


def _quantile(spark, sf, share):
    """The radius: a quantile of the distances to vector 0."""
    rows = table(spark, sf, "embeddings")
    zero = rows.filter("vec_id = 0").first()["embedding"]
    return rows.select(metric.distance(F.lit([float(x) for x in zero]), F.col("embedding")).alias("distance")).agg(F.expr(f"percentile_disc({share}) WITHIN GROUP (ORDER BY distance)")).first()[0]


for _share in (0.01, 0.05, 0.25):
    add("ball_range_hits" + ("" if _share == 0.05 else f"_q{round(100 * _share)}"), lambda s, d, x=_share: _rounded(metric.ball_batch(_balls(s, d), _every_fiftieth(s, d), _quantile(s, d, x))),
        f"WITH d AS MATERIALIZED ({_DISTS}), eps AS (SELECT quantile_disc(distance, {_share}) AS e FROM d WHERE query_id = 0) SELECT query_id, vec_id, round(distance, 5) AS distance FROM d, eps WHERE distance <= e")
for _k in (1, 10, 50):
    add(f"knn_vectors_{_k}", lambda s, d, k=_k: _rounded(metric.knn_batch(_balls(s, d), _every_fiftieth(s, d), k)), f"SELECT query_id, vec_id, round(distance, 5) AS distance FROM ({_DISTS}) QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY distance, vec_id) <= {_k}")
QUERIES["knn_vectors"], ORACLES["knn_vectors"] = QUERIES["knn_vectors_10"], ORACLES["knn_vectors_10"]


# Nearest objects of a box index, point queries, set operations on boxes, times.
_SPOT = (1200.0, 250000.0)
_SPOT_GAP = [f"greatest(0e0, {oracles.number(p)} - {d}_hi, {d}_lo - {oracles.number(p)})" for p, d in zip(_SPOT, "xy")]
for _k in (1, 10, 50):
    add(f"knn_boxes_{_k}", lambda s, d, k=_k: collide.nearest(index_for(s, d, "order2d"), _SPOT, k).select("obj_id", F.round("distance", 5).alias("distance")), f"SELECT obj_id, round(distance, 5) AS distance FROM (SELECT obj_id, sqrt({' + '.join(f'{g} * {g}' for g in _SPOT_GAP)}) AS distance FROM ({LAYOUTS['order2d'].sql})) ORDER BY distance, obj_id LIMIT {_k}")
POINTS = [Box(tuple((c, c) for c in centre)) for centre in [[lo + (hi - lo) * x for (lo, hi), x in zip(LAYOUTS["line3d"].domain, at)] for at in [(x, y, 0.5) for x in (0.2, 0.3, 0.5) for y in (0.3, 0.5, 0.7)]]]


def _points(spark, sf):
    found = None
    for k, q in enumerate(POINTS):
        hits = collide.hybrid(index_for(spark, sf, "line3d"), q).select(F.lit(k).alias("point"), "obj_id")
        found = hits if found is None else found.unionAll(hits)
    return found


add("w3_points", _points, " UNION ALL ".join(f"SELECT {k}::INT AS point, obj_id FROM ({oracles.hits('line3d', q)})" for k, q in enumerate(POINTS)))
add("w3_point_reads", *_sweep("line3d", [_tau_case(1 / 3, q, k) for k, q in enumerate(POINTS)]))


def _box_sets(spark, sf):
    shape = LAYOUTS["cust2d"]
    q, b = query_box("cust2d").column(shape.dims), F.col("box")
    made = {"joined": geometry.box_union(q, b, shape.dims), "common": geometry.box_intersection(q, b, shape.dims), "wide": geometry.box_expand(b, 2.5, shape.dims)}
    centre = geometry.box_center(b, shape.dims)
    return shape.objects(spark, sf).select("obj_id", *[c[f"{d}_{e}"].alias(f"{n}_{d}_{e}") for n, c in made.items() for d in shape.dims for e in ("lo", "hi")], *[centre[k].alias(f"centre_{d}") for k, d in enumerate(shape.dims)])


_QB, _QM = oracles.box_of("cust2d", query_box("cust2d")), oracles.meet("cust2d", query_box("cust2d"))
_END = {"lo": ("least", "greatest", "-"), "hi": ("greatest", "least", "+")}
add("geom_union_intersection_center_enlarge", _box_sets, "SELECT obj_id, " + ", ".join([
    *[f"{_END[e][0]}({_QB[f'{d}_{e}']}, {d}_{e}) AS joined_{d}_{e}" for d in "xy" for e in ("lo", "hi")], *[f"CASE WHEN {_QM} THEN {_END[e][1]}({_QB[f'{d}_{e}']}, {d}_{e}) END AS common_{d}_{e}" for d in "xy" for e in ("lo", "hi")],
    *[f"{d}_{e} {_END[e][2]} 2.5e0 AS wide_{d}_{e}" for d in "xy" for e in ("lo", "hi")], *[f"({d}_lo + {d}_hi) / 2 AS centre_{d}" for d in "xy"]]) + f" FROM ({LAYOUTS['cust2d'].sql})")
add("measure_response_times", lambda s, d: s.createDataFrame(experiment.response_times(index_for(s, d, "line3d"), {f"{x:g}": query_box("line3d", x) for x in (0.02, 0.4, 1.0)}, 1), experiment.SCHEMA))
add("measure_overhead", lambda s, d: QUERIES["measure_response_times"](s, d).filter("method <> 'scan'").select("box", "method", (F.col("planning") / F.col("seconds")).alias("share")))

QUERIES |= joins.QUERIES | sqltwins.QUERIES | streams.QUERIES | surface.QUERIES
ORACLES |= joins.ORACLES | sqltwins.ORACLES | streams.ORACLES | surface.ORACLES
