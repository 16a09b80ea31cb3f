"""Box layouts on the given tables: objects for Spark, and the same objects as DuckDB text for the oracles."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .geometry import make
from .packing import global_order

LINE_KEY = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ranked_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with obj_id, the rank over all its columns."""
    return global_order(table(spark, sf_dir, "lineitem").select(LINE_KEY), LINE_KEY, rank="obj_id")


def _days(c, since: str):
    return F.datediff(c, F.lit(since)).cast("double")


def _line_sides():
    d, price, q = _days(F.col("l_shipdate"), "1995-01-01"), F.col("l_extendedprice"), F.col("l_quantity")
    return [(price * (1 - F.col("l_discount")), price * (1 + F.col("l_tax"))), (d, d + F.col("l_linenumber")), (q - 0.5, q + 0.5)]


def line_boxes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The boxes of line3d without ids, straight from lineitem."""
    return table(spark, sf_dir, "lineitem").select(make(("x", "y", "z"), _line_sides()).alias("box"))


def _line3d(spark, sf):
    return ranked_lines(spark, sf).select("obj_id", make(("x", "y", "z"), _line_sides()).alias("box"))


def _order2d(spark, sf):
    day = _days(F.col("o_orderdate"), "1995-01-01")
    return table(spark, sf, "orders").select(F.col("o_orderkey").alias("obj_id"), make(("x", "y"), [(day, day), (F.col("o_totalprice"),) * 2]).alias("box"))


def _orderspan1d(spark, sf):
    lines = ranked_lines(spark, sf).select("obj_id", "l_orderkey", _days(F.col("l_shipdate"), "1995-01-01").alias("s"))
    orders = table(spark, sf, "orders").select("o_orderkey", _days(F.col("o_orderdate"), "1995-01-01").alias("o"))
    return lines.join(orders, lines.l_orderkey == orders.o_orderkey).select("obj_id", make(("x",), [(F.least("o", "s"), F.greatest("o", "s"))]).alias("box"))


def _seconds():
    return F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ '2024-01-01 00:00:00', ts)") / F.lit(1e6)


def event_boxes(events: DataFrame, *keep: Column | str) -> DataFrame:
    """Seconds from an event to its end, by its user; of a table or of a stream, with the columns to keep beside."""
    t, user = _seconds(), F.col("user_id")
    return events.select(F.col("event_id").alias("obj_id"), make(("x", "y"), [(t, t + F.col("value") * 60.0), (user, user)]).alias("box"), *keep)


def _event2d(spark, sf):
    return event_boxes(table(spark, sf, "events"))


def _eventval2d(spark, sf):
    value, user = F.col("value"), F.col("user_id")
    return table(spark, sf, "events").select(F.col("event_id").alias("obj_id"), make(("x", "y"), [(value, value), (user, user)]).alias("box"))


def _doc1d(spark, sf):
    docs = global_order(table(spark, sf, "documents").select("doc_id", "n_chars"), ["doc_id"], total="n_chars")
    return docs.select(F.col("doc_id").alias("obj_id"), make(("x",), [(F.col("before"), F.col("before") + F.col("n_chars"))]).alias("box"))


def _cust2d(spark, sf):
    b, n = F.col("c_acctbal"), F.col("c_nationkey")
    return table(spark, sf, "customer").select(F.col("c_custkey").alias("obj_id"), make(("x", "y"), [(b, b), (n, n)]).alias("box"))


def _vec3d(spark, sf):
    v = [F.col("embedding")[k].cast("double") for k in range(3)]
    return table(spark, sf, "embeddings").select(F.col("vec_id").alias("obj_id"), make(("x", "y", "z"), [(c, c) for c in v]).alias("box"))


def _ordervox3d(spark, sf):
    parts = table(spark, sf, "lineitem").select("l_orderkey", *[c.alias(f"{d}_{e}") for d, s in zip("xyz", _line_sides()) for e, c in zip(("lo", "hi"), s)])
    return parts.groupBy(F.col("l_orderkey").alias("obj_id")).agg(make(("x", "y", "z"), [(F.min(f"{d}_lo"), F.max(f"{d}_hi")) for d in "xyz"]).alias("box"))


@dataclass(frozen=True)
class Layout:
    name: str
    dims: tuple[str, ...]
    domain: tuple[tuple[float, float], ...]
    fan: int
    build: Callable[[SparkSession, str], DataFrame]
    sql: str  # DuckDB text of (obj_id, <dim>_lo, <dim>_hi, ...)

    def objects(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """(obj_id, box); objects with a null or NaN coordinate are left out (see rejected)."""
        return self.build(spark, sf_dir).filter(self.sound())

    def rejected(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return self.build(spark, sf_dir).filter(~self.sound())

    def sound(self):
        ends = [F.col(f"box.{d}_{e}") for d in self.dims for e in ("lo", "hi")]
        good = F.lit(True)
        for c in ends:
            good = good & c.isNotNull() & ~F.isnan(c)
        return F.coalesce(good, F.lit(False))


LINE_SQL = """SELECT row_number() OVER (ORDER BY {key}) - 1 AS obj_id, l_orderkey, date_diff('day', TIMESTAMP '1995-01-01', l_shipdate)::DOUBLE AS ship,
  l_extendedprice * (1 - l_discount) AS x_lo, l_extendedprice * (1 + l_tax) AS x_hi, date_diff('day', TIMESTAMP '1995-01-01', l_shipdate)::DOUBLE AS y_lo,
  date_diff('day', TIMESTAMP '1995-01-01', l_shipdate)::DOUBLE + l_linenumber AS y_hi, l_quantity - 0.5::DOUBLE AS z_lo, l_quantity + 0.5::DOUBLE AS z_hi FROM lineitem""".format(key=", ".join(LINE_KEY))
_T = "((epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) / 1e6::DOUBLE)"

LAYOUTS = {
    x.name: x
    for x in (
        Layout("line3d", ("x", "y", "z"), ((800, 113400), (0, 2506), (0.5, 50.5)), 16, _line3d, f"SELECT obj_id, x_lo, x_hi, y_lo, y_hi, z_lo, z_hi FROM ({LINE_SQL})"),
        Layout("order2d", ("x", "y"), ((0, 2404), (1000, 500000)), 16, _order2d, "SELECT o_orderkey AS obj_id, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate)::DOUBLE AS x_lo, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate)::DOUBLE AS x_hi, o_totalprice AS y_lo, o_totalprice AS y_hi FROM orders"),
        Layout("orderspan1d", ("x",), ((0, 2506),), 16, _orderspan1d, f"SELECT obj_id, least(o, ship) AS x_lo, greatest(o, ship) AS x_hi FROM ({LINE_SQL}) JOIN (SELECT o_orderkey, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate)::DOUBLE AS o FROM orders) ON l_orderkey = o_orderkey"),
        Layout("event2d", ("x", "y"), ((0, 2592000), (0, 149)), 16, _event2d, f"SELECT event_id AS obj_id, {_T} AS x_lo, {_T} + value * 60.0::DOUBLE AS x_hi, user_id::DOUBLE AS y_lo, user_id::DOUBLE AS y_hi FROM events"),
        Layout("eventval2d", ("x", "y"), ((0, 500), (0, 149)), 16, _eventval2d, "SELECT event_id AS obj_id, value AS x_lo, value AS x_hi, user_id::DOUBLE AS y_lo, user_id::DOUBLE AS y_hi FROM events"),
        Layout("doc1d", ("x",), ((0, 2000000),), 8, _doc1d, "SELECT doc_id AS obj_id, (sum(n_chars) OVER (ORDER BY doc_id) - n_chars)::DOUBLE AS x_lo, (sum(n_chars) OVER (ORDER BY doc_id))::DOUBLE AS x_hi FROM documents"),
        Layout("cust2d", ("x", "y"), ((-1000, 10000), (0, 24)), 8, _cust2d, "SELECT c_custkey AS obj_id, c_acctbal AS x_lo, c_acctbal AS x_hi, c_nationkey::DOUBLE AS y_lo, c_nationkey::DOUBLE AS y_hi FROM customer"),
        Layout("vec3d", ("x", "y", "z"), ((-0.45, 0.45),) * 3, 8, _vec3d, "SELECT vec_id AS obj_id, " + ", ".join(f"embedding[{k + 1}]::DOUBLE AS {d}_{e}" for k, d in enumerate("xyz") for e in ("lo", "hi")) + " FROM embeddings"),
        Layout("ordervox3d", ("x", "y", "z"), ((800, 113400), (0, 2506), (0.5, 50.5)), 16, _ordervox3d, f"SELECT l_orderkey AS obj_id, {', '.join(f'min({d}_lo) AS {d}_lo, max({d}_hi) AS {d}_hi' for d in 'xyz')} FROM ({LINE_SQL}) GROUP BY l_orderkey"),
    )
}
