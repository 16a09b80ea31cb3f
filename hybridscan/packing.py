"""Distributed ranks and bulk packing of boxes into pages."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .storage import written


def iceilroot(n: int, d: int) -> int:
    """Least k with k^d >= n."""
    k = max(1, round(n ** (1 / d)))
    while k**d < n:
        k += 1
    while k > 1 and (k - 1) ** d >= n:
        k -= 1
    return k


def global_order(df: DataFrame, keys: Sequence[Column | str], rank: str | None = "rank", total: str | None = None, before: str = "before") -> DataFrame:
    """Adds each row's zero-based rank by the keys (which must order strictly), or the sum of ``total`` over the rows before it.

    One range shuffle; the sorted ranges are written once, so that ranks and range totals come
    from the same rows.  The offsets have one row for each range.  A key that is a column is not stored again.
    """
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    made = {f"__k{i}": k for i, k in enumerate(keys) if not isinstance(k, str)}
    keyed = df.select("*", *[k.alias(name) for name, k in made.items()])
    names = [k if isinstance(k, str) else f"__k{i}" for i, k in enumerate(keys)]
    ranged = written(keyed.repartitionByRange(parts, *names).withColumn("__pid", F.spark_partition_id()), "ranged")
    amount = F.count("*") if total is None else F.sum(total)
    offsets, at = [], 0
    for pid, n in sorted((r[0], r[1] or 0) for r in ranged.groupBy("__pid").agg(amount).collect()):
        offsets.append((pid, at))
        at += n
    offset = F.broadcast(df.sparkSession.createDataFrame(offsets, "__pid int, __at long"))
    inside = Window.partitionBy("__pid").orderBy(*names)
    value = F.row_number().over(inside) - 1 if total is None else F.coalesce(F.sum(total).over(inside.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    out = ranged.join(offset, "__pid").withColumn(rank if total is None else before, (value + F.col("__at")).cast("long"))
    return out.drop("__pid", "__at", *made)


def center(dim: str) -> Column:
    return (F.col(f"box.{dim}_lo") + F.col(f"box.{dim}_hi")) / 2


def slab_rows(n: int, fan: int, d: int) -> list[int]:
    """Rows of a slab at each cut but the last; all are multiples of ``fan``."""
    pages, rows = -(-n // fan), []
    for left in range(d, 1, -1):
        pages = -(-pages // iceilroot(pages, left)) if pages else 1
        rows.append(fan * pages)
    return rows


def pack_tiles(objects: DataFrame, dims: Sequence[str], fan: int, n: int) -> DataFrame:
    """Sort by the first centre, cut slabs, sort each by the next centre, and so on: adds the final rank.

    Slab sizes are known beforehand, so a rank within a slab is the global rank: no window over a slab.
    """
    out, keys = objects.withColumn("start", F.lit(0).cast("long")), []
    for dim, rows in zip(dims, [*slab_rows(n, fan, len(dims)), None]):
        out = global_order(out, [*keys, center(dim), "obj_id"])
        if rows is not None:
            slab = f"slab_{dim}"
            out = out.withColumn(slab, _div(F.col("rank") - F.col("start"), rows)).withColumn("start", F.col("start") + F.col(slab) * rows).drop("rank")
            keys.append(slab)
    return out.select("obj_id", "box", "rank")


def cells(objects: DataFrame, dims: Sequence[str], domain: Sequence[tuple[float, float]], bits: int) -> list[Column]:
    """Each centre's cell number on a grid of 2^bits cells a dimension."""
    top = (1 << bits) - 1
    return [F.least(F.lit(top), F.greatest(F.lit(0), F.floor((center(d) - lo) / ((hi - lo) or 1) * (top + 1)))).cast("long") for d, (lo, hi) in zip(dims, domain)]


def morton(cell: Sequence[Column], bits: int) -> Column:
    """Interleaved bits, the first dimension's the highest."""
    key = F.lit(0).cast("long")
    for bit in range(bits):
        for k, c in enumerate(reversed(cell)):
            key = key.bitwiseOR(F.shiftleft(F.shiftright(c, bit).bitwiseAND(F.lit(1)), bit * len(cell) + k))
    return key


def hilbert(x: Column, y: Column, bits: int) -> Column:
    """Position along the 2-D Hilbert curve, folded over the bits from the highest."""
    side = 1 << bits

    def step(state: Column, k: Column) -> Column:
        s = F.element_at(F.lit([side >> (i + 1) for i in range(bits)]).cast("array<long>"), k)
        rx, ry = F.when(state["x"].bitwiseAND(s) > 0, 1).otherwise(0), F.when(state["y"].bitwiseAND(s) > 0, 1).otherwise(0)
        flip = (ry == 0) & (rx == 1)
        fx, fy = F.when(flip, side - 1 - state["x"]).otherwise(state["x"]), F.when(flip, side - 1 - state["y"]).otherwise(state["y"])
        return F.struct(F.when(ry == 0, fy).otherwise(fx).cast("long").alias("x"), F.when(ry == 0, fx).otherwise(fy).cast("long").alias("y"), (state["d"] + s * s * ((3 * rx).bitwiseXOR(ry))).cast("long").alias("d"))

    start = F.struct(x.cast("long").alias("x"), y.cast("long").alias("y"), F.lit(0).cast("long").alias("d"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(bits)), start, step)["d"]


def pack_by(objects: DataFrame, key: Column) -> DataFrame:
    return global_order(objects.withColumn("__key", key), ["__key", "obj_id"]).select("obj_id", "box", "rank")


def pack_morton(objects: DataFrame, dims, domain, bits: int = 10) -> DataFrame:
    return pack_by(objects, morton(cells(objects, dims, domain, bits), bits))


def pack_hilbert(objects: DataFrame, dims, domain, bits: int = 10) -> DataFrame:
    if len(dims) != 2:
        raise ValueError("this curve has two dimensions")
    return pack_by(objects, hilbert(*cells(objects, dims, domain, bits), bits))


def pack_arrival(objects: DataFrame) -> DataFrame:
    """Pages in the order of ids: a poor tree, as a control."""
    return global_order(objects, ["obj_id"]).select("obj_id", "box", "rank")


def preorder_id(level: int, pos, fan: int, levels: int):
    """Depth-first page id of the pos-th page of a level, in closed form; numbers, arrays or Columns."""
    column = isinstance(pos, Column)
    first = pos * fan**level
    quotient = lambda t: _div(first.cast("long"), fan**t) if column else first // fan**t
    return sum((quotient(t) + 1 for t in range(level, levels)), sum((quotient(t) for t in range(level)), 0)) - 1


def _div(a: Column, b: int) -> Column:
    return F.call_function("div", a, F.lit(b).cast("long"))
