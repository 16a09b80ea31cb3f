"""The pipeline's language stage: the decoder decides, and nothing learned rejects nothing."""

import random

import pytest
from conftest import SF

from hybridscan.llm import ecoc

COLUMNS = "doc_id long, text string, lang string"


@pytest.fixture(scope="module")
def real(spark):
    return spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang").filter("length(text) > 200")


def test_gibberish_goes_and_clean_texts_stay(spark, real):
    rng = random.Random(3)
    noise = ["".join(rng.choice("qxzjkvwQXZ#~^|{}") + rng.choice(" qzxj") for _ in range(600)) for _ in range(20)]
    noise += ["".join(chr(rng.randrange(0x1400, 0x1670)) for _ in range(400)) for _ in range(5)]
    odd = spark.createDataFrame([(10**6 + k, t, None) for k, t in enumerate(noise)] + [(2 * 10**6, "12 34 ... 56", None), (2 * 10**6 + 1, None, None)], COLUMNS)
    kept = {r.doc_id for r in ecoc.known_language(real.union(odd)).collect()}
    assert not [d for d in kept if d >= 10**6]
    ids = {r.doc_id for r in real.collect()}
    assert len(kept & ids) >= 0.98 * len(ids)


def test_nothing_learned_rejects_nothing(spark, real):
    bare = real.selectExpr("doc_id", "text", "cast(null as string) as lang")
    assert ecoc.known_language(bare).count() == bare.count()
