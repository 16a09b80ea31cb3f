"""Queries over the user's surface: sources, sinks, SQL functions, Arrow UDFs, table functions, streams against an index, physical measures."""

from __future__ import annotations

import json
from dataclasses import replace

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import collide, frontiers, geometry, oracles, packing, source
from .boxindex import index_for
from .calibration import calibrate
from .geometry import concentric
from .layouts import LAYOUTS, LINE_KEY, ranked_lines, table
from .relops.streams import replay
from .session import ship
from .storage import new_path, written

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
BOX = concentric(LAYOUTS["line3d"].domain, 0.4)
BOUNDS = json.dumps(BOX.sides)
_SAVED: dict[tuple, str] = {}


def add(name: str, make, oracle: str | None = None) -> None:
    QUERIES[name] = make
    if oracle:
        ORACLES[name] = oracle


def saved(spark: SparkSession, sf: str, layout: str = "line3d") -> str:
    key = (spark.sparkContext.applicationId, sf, layout)
    if key not in _SAVED:
        path = new_path(spark, "index")
        index_for(spark, sf, layout).save(path)
        _SAVED[key] = path
    return _SAVED[key]


# Sources and sinks.


def _roundtrip(kind: str):
    def run(spark, sf):
        nations, regions = table(spark, sf, "nation"), table(spark, sf, "region")
        rows = nations.join(regions, nations.n_regionkey == regions.r_regionkey).select("n_nationkey", "n_name", "r_name")
        path = new_path(spark, f"round-{kind}")
        rows.write.format(kind).save(path)
        return spark.read.schema(rows.schema).format(kind).load(path)

    return run


for _kind in ("parquet", "json", "csv", "orc"):
    add(f"roundtrip_{_kind}", _roundtrip(_kind), "SELECT n_nationkey, n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey")


def partitioned_sink(entries: DataFrame, path: str, rows_a_bucket: int = 1 << 20) -> None:
    """The four-column index table by level and bucket of page ids; a rewrite replaces only the partitions it has."""
    parts = int(entries.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    dealt = entries.withColumn("bucket", packing._div(F.col("page_id"), rows_a_bucket)).repartitionByRange(parts, "page_lev", "page_id").sortWithinPartitions("page_lev", "page_id")
    dealt.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("page_lev", "bucket").parquet(path)


def _sink(spark, sf):
    path = new_path(spark, "entries")
    entries = index_for(spark, sf, "cust2d").entries()
    partitioned_sink(entries, path)
    partitioned_sink(entries.filter("page_lev = 0"), path)  # level 0 again: the others stay
    return spark.read.parquet(path).groupBy(F.col("page_lev").cast("int").alias("page_lev")).agg(F.count("*").alias("n"), F.countDistinct("page_id").alias("pages"))


add("sink_partitioned", _sink, f"WITH RECURSIVE {oracles.tree('cust2d')}, up AS (SELECT lev, count(*) AS pages FROM nodes GROUP BY lev) SELECT u.lev::INT AS page_lev, coalesce(d.pages, (SELECT count(*) FROM obj))::BIGINT AS n, u.pages FROM up u LEFT JOIN up d ON d.lev = u.lev - 1")


def _source(spark, sf):
    ship(spark)
    spark.dataSource.register(source.BoxIndexSource)
    return spark.read.format("boxindex").option("path", saved(spark, sf)).option("bounds", BOUNDS).load()


add("source_boxindex", _source, oracles.hits("line3d", BOX))
for _name, _ranges in (("scan_leaf_range", (10, 19)), ("scan_page_lookup", (7, 7))):
    add(_name, lambda s, d, r=_ranges: collide.read_pages(index_for(s, d, "line3d"), [r]).select("obj_id", "pos"),
        f"WITH RECURSIVE {oracles.tree('line3d')} SELECT obj_id, (rank // 16)::BIGINT AS pos FROM ranked WHERE rank // 16 BETWEEN {_ranges[0]} AND {_ranges[1]}")

# SQL functions, Arrow UDFs, table functions.


def _literal() -> str:
    return "named_struct(" + ", ".join(f"'{d}_{e}', {v!r}D" for d, side in zip("xyz", BOX.sides) for e, v in zip(("lo", "hi"), map(float, side))) + ")"


def _sql(text: str):
    def run(spark, sf):
        geometry.register_sql(spark)
        return spark.sql(text.replace("$box", _literal()), objects=LAYOUTS["line3d"].objects(spark, sf))

    return run


add("udf_sql_intersects", _sql("SELECT obj_id FROM {objects} WHERE box_intersects($box, box)"), oracles.hits("line3d", BOX))
add("udf_sql_sigma", _sql("SELECT obj_id, round(box_sigma($box, box), 9) AS sigma FROM {objects}"), f"SELECT obj_id, round({oracles.sigma('line3d', BOX)}, 9) AS sigma FROM ({LAYOUTS['line3d'].sql}) n")


def hilbert_key(x: pa.Array, y: pa.Array, bits: int = 10) -> pa.Array:
    """The curve position of whole columns at once; build only."""
    x, y = x.to_numpy(zero_copy_only=False).astype("int64"), y.to_numpy(zero_copy_only=False).astype("int64")
    side, key = 1 << bits, 0 * x
    for k in range(bits - 1, -1, -1):
        rx, ry = x >> k & 1, y >> k & 1
        key = key + (((3 * rx) ^ ry) << (2 * k))
        turn = (ry == 0) & (rx == 1)
        x[turn], y[turn] = side - 1 - x[turn], side - 1 - y[turn]
        swap = ry == 0
        x[swap], y[swap] = y[swap], x[swap].copy()
    return pa.array(key)


def _hilbert(spark, sf):
    ship(spark)
    shape = LAYOUTS["event2d"]
    x, y = packing.cells(shape.objects(spark, sf), shape.dims, shape.domain, 10)

    def key(a: pa.Array, b: pa.Array) -> pa.Array:
        return hilbert_key(a, b)

    both = shape.objects(spark, sf).select(packing.hilbert(x, y, 10).alias("built_in"), F.arrow_udf(key, "long")(x.cast("long"), y.cast("long")).alias("vectorised"))
    return both.agg(F.count("*").alias("n"), F.count_if(F.col("built_in") == F.col("vectorised")).alias("agree"))


add("udf_arrow_hilbert", _hilbert, "SELECT count(*) AS n, count(*) AS agree FROM events")


def _mbr(spark, sf):
    def span(v: pd.Series) -> list:
        return [v.min(), v.max()]

    udaf = F.pandas_udf(span, "array<double>", F.PandasUDFType.GROUPED_AGG)
    rows = table(spark, sf, "customer").groupBy("c_nationkey").agg(udaf("c_acctbal").alias("span"))
    return rows.select("c_nationkey", F.col("span")[0].alias("lo"), F.col("span")[1].alias("hi"))


add("udaf_mbr", _mbr, "SELECT c_nationkey, min(c_acctbal) AS lo, max(c_acctbal) AS hi FROM customer GROUP BY 1")


def _spans(spark, sf):
    ship(spark)
    spark.udtf.register("plan_spans", source.PlanSpans)
    return spark.sql(f"SELECT * FROM plan_spans('{saved(spark, sf)}', '{BOUNDS}')")


add("udtf_spans", _spans)


def _box_query(spark, sf):
    LAYOUTS["line3d"].objects(spark, sf).createOrReplaceTempView("__box_objects")
    args = ", ".join(f"q{d}_{e} DOUBLE" for d in "xyz" for e in ("lo", "hi"))
    test = " AND ".join(f"box.{d}_lo <= q{d}_hi AND box.{d}_hi >= q{d}_lo" for d in "xyz")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION box_query({args}) RETURNS TABLE (obj_id BIGINT) RETURN SELECT obj_id FROM __box_objects WHERE {test}")
    return spark.sql(f"SELECT obj_id FROM box_query({', '.join(f'{float(v)!r}D' for side in BOX.sides for v in side)})")


add("udtf_sql_box_query", _box_query, oracles.hits("line3d", BOX))


def _map_distance(spark, sf):
    import numpy as np

    rows = table(spark, sf, "embeddings").select("vec_id", "embedding")
    at = np.array(rows.filter("vec_id = 0").first()["embedding"], float)

    def score(batches):
        for batch in batches:
            vectors = np.array(batch.column(1).to_pylist(), float).reshape(-1, len(at))
            yield pa.record_batch([batch.column(0), pa.array(np.round(np.sqrt(((vectors - at) ** 2).sum(axis=1)), 5))], names=["vec_id", "distance"])

    return rows.mapInArrow(score, "vec_id long, distance double")


add("udf_map_distance", _map_distance, "SELECT b.vec_id, round(sqrt(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda p: (p[1]::DOUBLE - p[2]::DOUBLE) * (p[1]::DOUBLE - p[2]::DOUBLE)))), 5) AS distance FROM (SELECT * FROM embeddings WHERE vec_id = 0) a, embeddings b")

# Streams against an index.


def _each_batch(stream: DataFrame, put) -> None:
    stream.writeStream.foreachBatch(put).option("checkpointLocation", new_path(stream.sparkSession, "marks")).trigger(availableNow=True).start().awaitTermination()


def stream_collide(stream: DataFrame, index) -> DataFrame:
    """Arriving boxes (query_id, box) against a static index, one frontier for each micro-batch; a batch that runs again replaces its own rows.

    A batch keeps the nodes whose rows its queries are tested with, not the pairs, which may be a share of all rows for each
    query: the pairs are made where they are read.
    """
    out, spark = new_path(stream.sparkSession, "stream-hits"), stream.sparkSession
    _each_batch(stream, lambda batch, k: frontiers.cells_of(index, batch, collide.THIRD, keep=False).write.mode("overwrite").parquet(f"{out}/batch={k}"))
    box = ", ".join(f"{d}_{e}: double" for d in index.dims for e in ("lo", "hi"))
    return frontiers.pairs_in(index, spark.read.schema(f"query_id long, q struct<{box}>, at long, covered boolean").parquet(out))


def _stream_hits(spark, sf):
    boxes = written(LAYOUTS["ordervox3d"].objects(spark, sf).filter("obj_id % 50 = 0").select(F.col("obj_id").alias("query_id"), "box"), "boxes")
    folder = boxes.inputFiles()[0].rsplit("/", 1)[0]
    return stream_collide(spark.readStream.schema(boxes.schema).parquet(folder), index_for(spark, sf, "line3d"))


_PAIR = " AND ".join(f"a.{d}_lo <= b.{d}_hi AND a.{d}_hi >= b.{d}_lo" for d in "xyz")
add("stream_hits", _stream_hits, f"WITH b AS MATERIALIZED ({LAYOUTS['line3d'].sql}), a AS MATERIALIZED (SELECT * FROM ({LAYOUTS['ordervox3d'].sql}) WHERE obj_id % 50 = 0) SELECT a.obj_id AS query_id, b.obj_id FROM a JOIN b ON {_PAIR}")


def _stream_append(spark, sf):
    """Arriving customers become new pages of the index, which is then queried.  Each batch leaves its own index: one run again starts from the batch before."""
    held = {-1: index_for(spark, sf, "cust2d")}
    new = replay(spark, sf, "customer").filter("c_custkey % 10 = 0").select((F.col("c_custkey") + 10_000_000).alias("obj_id"), geometry.make(("x", "y"), [(F.col("c_acctbal"),) * 2, (F.col("c_nationkey"),) * 2]).alias("box"))

    def put(batch: DataFrame, k: int) -> None:
        held[k] = held[k - 1].append(batch)

    _each_batch(new, put)
    return collide.hybrid(held[max(held)], concentric(LAYOUTS["cust2d"].domain, 0.4))


_CUST = oracles.hits("cust2d", concentric(LAYOUTS["cust2d"].domain, 0.4))
add("stream_index_append", _stream_append, f"{_CUST} UNION ALL SELECT obj_id + 10000000 AS obj_id FROM ({_CUST}) WHERE obj_id % 10 = 0")

# Physical measures and calibration.


def _files(spark, sf):
    """Files a hybrid's leaf read has rows in, of all, with their bytes."""
    index = index_for(spark, sf, "line3d")
    index = replace(index, leaves=index.leaves.select("*", "_metadata.file_path", "_metadata.file_size"))
    count = lambda rows, kind: rows.select("file_path", "file_size").distinct().agg(F.lit(kind).alias("rows_of"), F.count("*").alias("files"), F.coalesce(F.sum("file_size"), F.lit(0)).alias("bytes"))
    return count(collide.plan(index, BOX).read(), "plan").union(count(index.leaves, "index"))


add("measure_files", _files)


def _calibrated(spark, sf):
    p = calibrate(index_for(spark, sf, "line3d"))
    return spark.createDataFrame([(p.fan, p.epp, p.hb, p.kio, p.kcpu)], "fan double, epp double, hb double, kio double, kcpu double")


add("cost_calibrate", _calibrated)
add("cost_calibrate_fan", lambda s, d: _calibrated(s, d).select(F.round("fan", 9).alias("fan")), "SELECT round(count(*) / ((count(*) + 15) // 16)::DOUBLE, 9) AS fan FROM lineitem")

# Relational operators over the index.


def _hit_attributes(spark, sf):
    """Hits with their lines' attributes: the planner broadcasts the hits only below its own threshold."""
    found = collide.hybrid(index_for(spark, sf, "line3d"), concentric(LAYOUTS["line3d"].domain, 0.2))
    return ranked_lines(spark, sf).join(found, "obj_id").select("obj_id", "l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice")


add("join_hits_attributes", _hit_attributes, f"SELECT obj_id, l_orderkey, l_linenumber, l_quantity, l_extendedprice FROM (SELECT *, row_number() OVER (ORDER BY {', '.join(LINE_KEY)}) - 1 AS obj_id FROM lineitem) WHERE obj_id IN ({oracles.hits('line3d', concentric(LAYOUTS['line3d'].domain, 0.2))})")
#: Leaf positions of six fixed spans, one of them within another.
SPANS = [(0, 0, 3), (1, 2, 40), (2, 10, 12), (3, 100, 163), (4, 290, 300), (5, 370, 374)]


def span_pages(spans: DataFrame, leaves: DataFrame, width: int = 64) -> DataFrame:
    """spans (span_id, first, last) with the leaf rows of their pages: an equality on buckets of positions, then the range itself."""
    a = spans.withColumn("bucket", F.explode(F.sequence(packing._div(F.col("first"), width), packing._div(F.col("last"), width))))
    b = leaves.select("obj_id", "pos", packing._div(F.col("pos"), width).alias("bucket"))
    return a.join(b, "bucket").filter(F.col("pos").between(F.col("first"), F.col("last"))).select("span_id", "obj_id", "pos")


add("join_span_pages", lambda s, d: span_pages(s.createDataFrame(SPANS, "span_id int, first long, last long"), index_for(s, d, "line3d").leaves),
    f"WITH RECURSIVE {oracles.tree('line3d')} SELECT span_id::INT AS span_id, obj_id, (rank // 16)::BIGINT AS pos FROM ranked JOIN (VALUES {', '.join(map(str, SPANS))}) s(span_id, first, last) ON rank // 16 BETWEEN first AND last")


def _page_stats(spark, sf):
    fill = index_for(spark, sf, "line3d").entries().groupBy("page_lev", "page_id").agg(F.count("*").alias("n"))
    return fill.groupBy("page_lev").agg(F.count("*").alias("pages"), F.min("n").alias("least"), F.round(F.avg("n"), 9).alias("mean"), F.max("n").alias("most"))


add("agg_page_stats", _page_stats, f"WITH RECURSIVE {oracles.tree('line3d')}, fill AS (SELECT 0 AS page_lev, rank // 16 AS page, count(*) AS n FROM ranked GROUP BY 1, 2 UNION ALL SELECT lev + 1, pos // 16, count(*) FROM nodes WHERE lev < (SELECT max(lev) FROM nodes) GROUP BY 1, 2) SELECT page_lev::INT AS page_lev, count(*) AS pages, min(n) AS least, round(avg(n), 9) AS mean, max(n) AS most FROM fill GROUP BY page_lev")
add("agg_approx_distinct", lambda s, d: table(s, d, "lineitem").groupBy("l_suppkey").agg(F.approx_count_distinct("l_partkey").alias("parts")))


def _walk_minus_hybrid(spark, sf):
    index = index_for(spark, sf, "line3d")
    a, b = collide.walk(index, BOX), collide.hybrid(index, BOX)
    only = lambda x, y, name: x.exceptAll(y).agg(F.count("*").alias(name))
    return only(a, b, "walk_only").crossJoin(only(b, a, "hybrid_only"))  # one row each


add("set_walk_minus_hybrid", _walk_minus_hybrid, "SELECT 0::BIGINT AS walk_only, 0::BIGINT AS hybrid_only")
