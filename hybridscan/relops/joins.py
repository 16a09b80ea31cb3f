"""Joins on boxes and intervals around the methods."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import collide, oracles
from ..boxindex import index_for
from ..geometry import Box, concentric, intersects, lattice, sides
from ..layouts import LAYOUTS, LINE_SQL, ranked_lines, table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
LINE = LAYOUTS["line3d"]
#: Thirty query boxes: a lattice of 27 small ones and three concentric ones.
BOXES = [*lattice(LINE.domain, 0.05), *(concentric(LINE.domain, share) for share in (0.02, 0.1, 0.2))]
#: First and last days of the months of 1998, counted from 1995-01-01.
MONTHS = [(1, 1096, 1126), (2, 1127, 1154), (3, 1155, 1185), (4, 1186, 1215), (5, 1216, 1246), (6, 1247, 1276), (7, 1277, 1307), (8, 1308, 1338), (9, 1339, 1368), (10, 1369, 1399), (11, 1400, 1429), (12, 1430, 1460)]
#: Intervals longer than two to this power are compared in the topmost cells.
TOP = 62


def add(name: str, make, oracle: str) -> None:
    QUERIES[name] = make
    ORACLES[name] = oracle


def box_rows(spark: SparkSession, boxes: list[Box], dims) -> DataFrame:
    """Literal boxes as rows (query_id, box)."""
    names = [f"{d}_{e}" for d in dims for e in ("lo", "hi")]
    rows = [(k, *(float(v) for side in b.sides for v in side)) for k, b in enumerate(boxes)]
    return spark.createDataFrame(rows, "query_id int, " + ", ".join(f"{n} double" for n in names)).select("query_id", F.struct(*names).alias("box"))


def box_values(boxes: list[Box], dims) -> str:
    """The same rows as DuckDB text."""
    values = ", ".join(f"({k}, {', '.join(oracles.number(v) for side in b.sides for v in side)})" for k, b in enumerate(boxes))
    return f"(VALUES {values}) q(query_id, {', '.join(f'{d}_{e}' for d in dims for e in ('lo', 'hi'))})"


def theta_join(boxes: DataFrame, objects: DataFrame, dims) -> DataFrame:
    """Every (query_id, obj_id) whose boxes meet, object by object: the naive join, for a fixed, small list of boxes."""
    return objects.alias("o").join(F.broadcast(boxes.alias("q")), intersects(F.col("q.box"), F.col("o.box"), dims)).select("query_id", "obj_id")


def _cell(value: Column, width: Column) -> Column:
    return F.floor(value / width)


def overlap_join(probes: DataFrame, intervals: DataFrame) -> DataFrame:
    """probes (p_lo, p_hi, ..) with the intervals (i_lo, i_hi, ..) they meet, ends included.

    An interval lies in one cell: at the level whose cells (a power of two wide) are at least as long as
    it is, by its low end.  A probe looks at every level in the cells from one width below it to its high
    end.  So the join is an equality, intervals are never multiplied whatever their length, and no pair
    is found twice.  Rows with a null or NaN end, or with ends in the wrong order, meet nothing.
    """
    level = F.greatest(F.lit(0), F.least(F.lit(TOP), F.ceil(F.log2(F.greatest(F.col("i_hi") - F.col("i_lo"), F.lit(1.0)) * 1.001)))).cast("int")
    sound = lambda lo, hi: (F.col(lo) <= F.col(hi)) & ~F.isnan(hi) & ~F.isnan(lo)
    placed = intervals.filter(sound("i_lo", "i_hi")).withColumn("lev", level).withColumn("cell", _cell(F.col("i_lo"), F.pow(F.lit(2.0), F.col("lev"))))
    used = placed.select("lev").distinct()  # at most TOP + 1 rows
    width = F.pow(F.lit(2.0), F.col("lev"))
    looking = probes.filter(sound("p_lo", "p_hi")).join(F.broadcast(used)).withColumn("cell", F.explode(F.sequence(_cell(F.col("p_lo") - width, width), _cell(F.col("p_hi"), width))))
    return placed.join(looking, ["lev", "cell"]).filter("i_lo <= p_hi AND i_hi >= p_lo").drop("lev", "cell")


def _theta(spark, sf):
    return theta_join(box_rows(spark, BOXES, LINE.dims), LINE.objects(spark, sf), LINE.dims)


def _months(spark, sf):
    months = spark.createDataFrame([(m, float(a), float(b)) for m, a, b in MONTHS], "month int, p_lo double, p_hi double")
    spans = LAYOUTS["orderspan1d"].objects(spark, sf)
    (lo, hi), = sides(F.col("box"), ("x",))
    return overlap_join(months, spans.select("obj_id", lo.alias("i_lo"), hi.alias("i_hi"))).groupBy("month").agg(F.count("*").alias("n"))


def _orders_by_hits(how: str):
    def run(spark, sf):
        found = collide.hybrid(index_for(spark, sf, "line3d"), concentric(LINE.domain, 0.4))
        hit = ranked_lines(spark, sf).join(found, "obj_id").select(F.col("l_orderkey").alias("o_orderkey"))
        return table(spark, sf, "orders").join(hit, "o_orderkey", how).select("o_orderkey")

    return run


_HIT = f"SELECT l_orderkey FROM ({LINE_SQL}) WHERE {oracles.meet('line3d', concentric(LINE.domain, 0.4))}"
add("join_theta_boxes", _theta, f"SELECT query_id::INT AS query_id, obj_id FROM ({LINE.sql}) o JOIN {box_values(BOXES, LINE.dims)} ON " + " AND ".join(f"o.{d}_lo <= q.{d}_hi AND o.{d}_hi >= q.{d}_lo" for d in LINE.dims))
add("join_interval_overlap", _months, f"SELECT month::INT AS month, count(*) AS n FROM ({LAYOUTS['orderspan1d'].sql}) JOIN (VALUES {', '.join(map(str, MONTHS))}) m(month, lo, hi) ON x_lo <= hi AND x_hi >= lo GROUP BY month")
add("join_semi_hits", _orders_by_hits("left_semi"), f"SELECT o_orderkey FROM orders WHERE o_orderkey IN ({_HIT})")
add("join_anti_hits", _orders_by_hits("left_anti"), f"SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN ({_HIT})")
