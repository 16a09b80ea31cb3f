"""Decoder, decision list and pipeline stages against plain restatements of what they claim."""

import collections
import math
import random

import numpy as np
import pytest
from conftest import SF

from hybridscan.llm import decision_list, ecoc

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def test_decoder_against_every_codeword():
    """The nearest codeword by loss summed bit by bit, its share of the likelihood, and the flag."""
    rng = np.random.default_rng(8)
    for n in (1, 2, 4, 9):
        code = ecoc.codewords(n)
        bits = code.shape[1]
        model = ecoc.Model([f"l{k}" for k in range(n)], code, rng.normal(size=(20, bits)), rng.normal(size=bits), rng.uniform(0.05, 1, bits))
        x = rng.normal(size=(40, 20))
        best, score, unsure = model.decode(x)
        for row in range(len(x)):
            margin = [sum(x[row][i] * model.weight[i][b] for i in range(20)) + model.bias[b] for b in range(bits)]
            loss = [sum(model.trust[b] * math.log1p(math.exp(-margin[b] * code[k][b])) if -margin[b] * code[k][b] < 700 else -margin[b] * code[k][b] for b in range(bits)) for k in range(n)]
            likely = [math.exp(min(loss) - v) for v in loss]
            share = sorted((v / sum(likely) for v in likely), reverse=True)
            assert best[row] == loss.index(min(loss)) and score[row] == pytest.approx(share[0], rel=1e-9)
            assert bool(unsure[row]) == (share[0] - (share[1] if n > 1 else 0.0) < ecoc.AMBIGUOUS)


def test_features_are_whole_text_frequencies():
    """Strips of long texts give what one pass over the whole text gives."""
    text = "".join(random.Random(2).choice("abcdef é") for _ in range((1 << 20) + 500))
    raw = (" " + text.lower() + " ").encode()
    count = np.zeros(ecoc.BUCKETS)
    for order in ecoc.ORDERS:
        for gram, n in collections.Counter(raw[k : k + order] for k in range(len(raw) - order + 1)).items():
            h = 0
            for byte in gram:
                h = (h * 0x01000193 + byte) % 2**32
            count[h * 0x9E3779B1 % 2**32 >> 20] += n
    want = np.sqrt(count) / np.linalg.norm(np.sqrt(count))
    assert np.allclose(ecoc.features([text])[0], want, atol=1e-5)


def test_kept_follows_the_learned_list(spark):
    """Every row's verdict restated in Python from the list's printed rules, and the list's precision on the labelled rows."""
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    measured = decision_list.statistics(docs.select("doc_id", "text")).selectExpr("row.doc_id AS doc_id", *decision_list.MEASURES)
    rules = decision_list.learn(measured, labels)
    value = {
        "words": lambda r: r.n_words, "word_length": lambda r: r.word_chars / max(1, r.n_words), "symbols": lambda r: r.n_symbols / max(1, r.n_words),
        "repeats": lambda r: r.n_repeat_words / max(1, r.n_words), "upper": lambda r: r.n_upper / max(1, r.word_chars), "dup_lines": lambda r: r.n_dup_lines / max(1, r.n_lines),
    }
    holds = lambda t, r: (value[t.feature](r) > t.threshold) == t.above
    rows = {r.doc_id: r for r in measured.collect()}
    covered = {d: any(all(holds(t, r) for t in rule) for rule in rules.rules) for d, r in rows.items()}
    failed = {d: r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words for d, r in rows.items()}
    got = {r.doc_id: r.kept for r in decision_list.verdicts(docs, labels).collect()}
    assert got == {d: not failed[d] and not covered[d] for d in rows}
    marks = {r.doc_id: r.quality for r in labels.collect() if r.quality is not None and r.doc_id in rows and not failed[r.doc_id]}
    hit = [marks[d] for d in marks if covered[d]]
    assert not hit or hit.count(0) >= decision_list.PRECISE * len(hit) - 1


def test_covering_grows_prunes_and_stops():
    """Two features that only together tell bad from good; noise alone gives no rule."""
    cells = [([a, b], [50, 0, 25, 0] if a and b else [0, 50, 0, 25]) for a in range(2) for b in range(2)]
    assert str(decision_list.cover(cells, {"symbols": [0.5], "upper": [0.25]})) in ("if symbols > 0.5 and upper > 0.25: reject\nelse: keep", "if upper > 0.25 and symbols > 0.5: reject\nelse: keep")
    noise = [([a, b], [10, 10, 10, 10]) for a in range(2) for b in range(2)]
    assert decision_list.cover(noise, {"symbols": [0.5], "upper": [0.25]}).rules == []
    assert decision_list.cover([], {"symbols": [0.5]}).rules == []


def test_pipeline_stages_on_odd_and_empty_tables(spark, tmp_path):
    """Columns stay, rows only go for a stated reason, and neither nulls nor an empty table stop a stage."""
    import corpus_pipeline
    from hybridscan.llm.common import materialise

    spark.read.parquet(f"{SF}/labels.parquet").write.parquet(f"{tmp_path}/labels.parquet")
    real = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    clean = " ".join(real.filter("doc_id = 0").first().text.split()[:400])
    odd = [(10**6, None, None, None, None), (10**6 + 1, "", "en", "s", 0), (10**6 + 2, "few words", "en", "s", 9), (None, "kept once. " + clean, None, None, None), (None, "kept once. " + clean, None, None, None)]
    for docs in (real.union(spark.createDataFrame(odd, COLUMNS)), spark.createDataFrame([], COLUMNS)):
        last = len(corpus_pipeline.STAGES) - 1
        for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
            out = materialise(stage(spark, docs, str(tmp_path)))
            if k < last:
                assert out.columns == docs.columns and out.count() <= docs.count()
                assert k != 3 or out.count() == docs.count()
                docs = out
        texts = [r.text for r in docs.collect()]
        assert None not in texts and len(set(texts)) == len(texts)
        ids = {r.doc_id for r in docs.collect()}
        assert not ids & {10**6, 10**6 + 1, 10**6 + 2}
        pieces = out.collect()
        assert {p.doc_id for p in pieces} == ids
        assert all(0 <= p.offset and p.offset + p.length <= 1024 and 0 <= p.ids_crc32 < 2**32 for p in pieces)
