"""Every word is a symbol of the scoring model: how many words the tasks know beforehand changes no score."""

import collections
import math

import numpy as np
import pytest
from conftest import SF

from hybridscan.llm import katz


@pytest.mark.parametrize("classes", [katz.CLASSES, 40, 0])
def test_scores_by_every_words_own_pairs(spark, classes):
    real = spark.read.parquet(f"{SF}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in real.select("doc_id", "text").collect()]
    uni, pair, begun = collections.Counter(), collections.Counter(), collections.Counter()
    chains = {d: [b"\n^", *katz.words_of(t), b"\n"] for d, t in rows}
    for d, chain in chains.items():
        if not katz.held_out(d):
            uni.update(chain[1:])
            pair.update(zip(chain, chain[1:]))
            begun.update(chain[:-1])
    tokens, kinds = sum(uni.values()), sum(uni.values()) + len(uni) + 1
    times = collections.Counter(c for w, c in uni.items() if w != b"\n")
    unseen = max(1.0, times[1] ** 2 / (2 * max(1, times[2])))
    share = lambda w: (uni[w] + 1) / kinds if uni[w] else 1 / kinds / unseen
    band = lambda h: sum(b <= begun[h] + 1 for b in katz.BANDS) - 1
    of = [[0.0] * (katz.LARGE + 2) for _ in katz.BANDS]
    for (h, _), c in pair.items():
        if c <= katz.LARGE + 1:
            of[band(h)][c] += 1
    d = [katz.discounts(x) for x in of]
    seen = {k: (d[band(k[0])][c] if c <= katz.LARGE else 1) * c / (begun[k[0]] + 1) for k, c in pair.items()}
    kept = collections.defaultdict(lambda: [0.0, 0.0])
    for (h, w), p in seen.items():
        kept[h][0] += p
        kept[h][1] += share(w)
    assert sum(map(share, uni)) + unseen * share(b"\nnever") == pytest.approx(1)
    back = {h: (1 - a) / (1 - b) for h, (a, b) in kept.items()}
    for r in katz.score(real, classes).collect():
        chain = chains[r.doc_id]
        want = sum(math.log10(seen[k] if k in seen else back.get(k[0], 1) * share(k[1])) for k in zip(chain, chain[1:]))
        base = sum(math.log10((uni[w] + 1) / kinds) for w in chain[1:])
        assert (r.score, r.base_score) == (pytest.approx(want, rel=1e-9), pytest.approx(base, rel=1e-9))
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(chain) - 1, sum(uni[w] > 0 for w in chain[1:]), tokens)


def test_packed_numbers_come_back_and_are_small():
    """What is shuffled and stored of the documents' shares: sorted numbers by their differences, counts by few bytes."""
    rng = np.random.default_rng(5)
    for numbers in ([], [0], [255, 256], [2**40, 0, 7], rng.integers(0, 70_000, 999)):
        numbers = np.array(numbers, np.int64)
        assert katz._from_thin(katz._thin(numbers)).tolist() == numbers.tolist()
        assert np.cumsum(katz._from_thin(katz._thin(katz._rising(np.sort(numbers))))).tolist() == sorted(numbers.tolist())
    values = np.array([0.0, -0.0, 1e-300, -3.5, 1e9])
    assert katz._from_floats(katz._floats(values)).tobytes() == values.tobytes()
    assert len(katz._from_floats(katz._floats(values[:0]))) == 0
    docs = np.flatnonzero(rng.random(20_000) < 0.6)
    assert len(katz._thin(katz._rising(docs))) * 8 < docs.astype("<u4").nbytes
