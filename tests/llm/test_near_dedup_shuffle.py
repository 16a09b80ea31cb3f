"""What near_dedup sends about: candidates of long texts are told apart by bitmaps, and rows that a join would drop stay where they are."""

import random

import numpy as np
import pyarrow as pa
import pytest

from hybridscan.llm import components, ecoc, setjoin
from hybridscan.llm.common import materialise, sifted


def plausible(*pairs):
    rows = [(k, k, len(a), len(b), setjoin.parity(a), setjoin.parity(b)) for k, (a, b) in enumerate(pairs)]
    columns = [pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.binary()))]
    (found,) = setjoin._plausible(iter([pa.RecordBatch.from_arrays(columns, names=["a", "b", "n", "m", "x", "y"])]))
    return found.column(0).to_pylist()


def test_long_sets_that_share_little_are_no_candidates():
    rng = np.random.default_rng(3)
    some = lambda n: np.unique(rng.integers(0, 2**63, n).astype(np.uint64))
    base = {n: some(n) for n in (30, 4000, 4200, 8300, 20_000)}
    alike = {n: np.unique(np.concatenate((base[n][: n * 9 // 10 + 1], some(n // 12)))) for n in base}
    assert len(setjoin.parity(base[4000])) < len(setjoin.parity(base[4200]))  # widths of two kinds in one batch
    pairs = [*((base[n], alike[n]) for n in base), *((base[n], some(n)) for n in base), (base[4000], base[4200]), (base[4200], base[4200][:4000])]
    assert all(setjoin.similar(*pairs[k]) for k in (*range(5), 11))
    assert plausible(*pairs) == [*range(5), 11]


def test_tiles_count_each_lead_once(spark):
    """Long texts of one family, some just beyond the similarity: many leads, in tiles of two."""
    rng = random.Random(8)
    base = [f"w{rng.random()}" for _ in range(600)]
    texts = []
    for edits in (0, 4, 9, 13, 14, 20, 40, 90):
        copy = list(base)
        for at in rng.sample(range(600), edits):
            copy[at] = f"x{rng.random()}"
        texts.append(" ".join(copy))
    frame = spark.createDataFrame([(k, k, k, t) for k, t in enumerate(texts)], "h long, g long, doc_id long, text string").cache()
    prints = setjoin.signed(frame).cache()
    found = {r.node: r.component for r in components.components(setjoin.similar_links(frame, prints, tile=2)).collect()}
    of = {r.doc_id: found.get(r.node, r.node) for r in prints.collect()}
    sets = [setjoin.shingle_set(t) for t in texts]
    root = list(range(len(sets)))
    for i in range(len(sets)):
        for j in range(i):
            if setjoin.similar(sets[i], sets[j]):
                root = [root[j] if r == root[i] else r for r in root]
    assert len({(of[k], root[k]) for k in of}) == len(set(of.values())) == len(set(root)) > 1


@pytest.mark.parametrize("most", [1 << 27, 1 << 15])
def test_sifted_rows_hold_all_that_join(spark, most):
    rows = spark.range(5000).selectExpr("id as h", "id * 7 as g")
    keys = materialise(rows.filter("h % 100 = 3"))
    got = sifted(rows, keys, ["h", "g"], most).collect()
    assert len(got) == 5000 and all(r.maybe for r in got if r.h % 100 == 3)
    assert sum(r.maybe for r in got) < 250
    assert not any(r.maybe for r in sifted(rows, materialise(keys.filter("false")), ["h", "g"], most).collect())


def test_limit_by_parts_is_that_of_all():
    rng = np.random.default_rng(2)
    x, y = rng.random((60, ecoc.BUCKETS), np.float32), rng.integers(0, 3, 60)
    model = ecoc.train(x, y, ["a", "b", "c"], steps=5)
    assert ecoc.reject_limit(model, [x[:7], x[7:50], x[50:]]) == pytest.approx(ecoc.reject_limit(model, [x]))
