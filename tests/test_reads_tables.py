"""Queries about costs work on a given table, read by Spark, and equal their SQL."""

import pytest
from conftest import SF

from hybridscan.catalogue import ORACLES, QUERIES


@pytest.mark.parametrize("name", ["cost_breakeven", "cost_rule_agreement", "cost_table", "measure_scan"])
def test_reads_lineitem_and_equals_its_sql(spark, duck, name):
    frame = QUERIES[name](spark, SF)
    assert any(f.endswith("lineitem.parquet") for f in frame.inputFiles())
    rows = duck.execute(ORACLES[name])
    columns = [d[0] for d in rows.description]
    clean = lambda r: tuple(round(v, 6) if isinstance(v, float) else v for v in r)
    assert columns == frame.columns and sorted(map(clean, frame.collect())) == sorted(map(clean, rows.fetchall()))
    if name.startswith("cost_"):
        assert frame.count() > 50
