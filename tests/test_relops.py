"""Joins on intervals against brute force; streams and box joins against DuckDB."""

import random

import pytest
from conftest import SF

from hybridscan.catalogue import ORACLES, QUERIES
from hybridscan.relops.joins import overlap_join


def rounded(rows, columns):
    return sorted(repr(tuple(float(f"{v:.9g}") if isinstance(v, float) else v for _, v in sorted(zip(columns, row)))) for row in rows)


@pytest.mark.parametrize("name", ["stream_late", "stream_mbr_state", "stream_standing", "join_theta_boxes", "join_interval_overlap", "join_semi_hits", "join_anti_hits", "join_full", "agg_max_by", "agg_cube"])
def test_against_duckdb(spark, duck, name):
    found = QUERIES[name](spark, SF)
    told = duck.execute(ORACLES[name])
    want = rounded(told.fetchall(), [d[0] for d in told.description])
    assert rounded(found.collect(), found.columns) == want and want


def test_late_rows_are_dropped(spark):
    kept = QUERIES["stream_late"](spark, SF).groupBy().sum("n").first()[0]
    moved = spark.read.parquet(f"{SF}/events.parquet").filter("event_id % 50 = 0 AND (day(ts) - 1) div 4 >= 2").count()
    everything = spark.read.parquet(f"{SF}/events.parquet").count()
    assert moved > 0 and kept <= everything - moved


def test_intervals_against_all_pairs(spark):
    rng = random.Random(4)
    spans = [(k, lo := rng.choice([rng.uniform(-900, 900), float(rng.randint(-64, 64))]), lo + rng.choice([0, 1, 2, 8, 8.0000001, 64, rng.expovariate(0.02), 1e6])) for k in range(300)]
    probes = [(k, lo := rng.choice([rng.uniform(-900, 900), float(rng.randint(-64, 64))]), lo + rng.choice([0, 1, 30, 400])) for k in range(40)]
    odd = [(1000, None, 1.0), (1001, 5.0, 1.0), (1002, float("nan"), 3.0), (1003, 0.0, float("nan")), (0, spans[0][1], spans[0][2])]
    frame = lambda rows, p, name: spark.createDataFrame([(k, None if a is None else float(a), float(b), "x") for k, a, b in rows], f"{name} int, {p}_lo double, {p}_hi double, {p}_extra string")
    found = overlap_join(frame(probes, "p", "probe"), frame(spans + odd, "i", "span")).select("probe", "span").collect()
    want = [(p, s) for p, a, b in probes for s, c, d in [*spans, odd[-1]] if c <= b and d >= a]
    assert sorted(map(tuple, found)) == sorted(want)
    assert overlap_join(frame([], "p", "probe"), frame(spans, "i", "span")).count() == 0
