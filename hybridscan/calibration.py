"""Cost parameters from a stored index: page fill from its metadata, prices of reads and tests from timed small scans."""

from __future__ import annotations

import time

from pyspark.sql import functions as F

from .boxindex import BoxIndex
from .collide import read_pages
from .costs import CostParams
from .geometry import intersects


def _seconds(df, repeat: int) -> float:
    spent = []
    for _ in range(repeat):
        began = time.perf_counter()
        df.write.format("noop").mode("overwrite").save()
        spent.append(time.perf_counter() - began)
    return min(spent)


def calibrate(index: BoxIndex, repeat: int = 3) -> CostParams:
    """fan, epp: entries a leaf page.  One page against half of all gives the price of a page and of starting a read; a box test on top, that of an entry.

    Prices are in page reads (kio = 1).  An empty index keeps the defaults.
    """
    if index.n == 0:
        return CostParams()
    fill, half = index.n / index.pages[0], max(1, index.pages[0] // 2)
    one, many = read_pages(index, [(0, 0)]).select("page_id"), read_pages(index, [(0, half - 1)])
    start, plain = _seconds(one, repeat), _seconds(many.select("page_id"), repeat)
    tested = _seconds(many.filter(intersects(F.col("box"), F.col("box"), index.dims)).select("page_id"), repeat)
    page = max(1e-9, (plain - start) / max(1, half - 1))
    return CostParams(max(1.001, fill), max(1.001, fill), max(0.0, start / page), 1.0, max(0.0, (tested - plain) / (half * fill) / page))
