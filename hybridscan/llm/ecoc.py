"""Language identification by error-correcting output codes.

Each language has a codeword; for each bit a logistic classifier over hashed byte n-grams tells the
languages with that bit from the others.  Decoding chooses the codeword with the least loss of all
bits' margins, weighted by how reliable each bit was in training, and flags a text as ambiguous
when two codewords are nearly as close.  Classifiers are fitted on a bounded, stratified sample
(``SAMPLE`` rows over all languages, the least hashes of each); every text is scored whole.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import fold

SAMPLE = 4096
PER_LANGUAGE = 512
BUCKETS = 4096
ORDERS = (1, 2, 3)
AMBIGUOUS = 0.1
SLACK = 0.1


def codewords(n: int) -> np.ndarray:
    """n rows of +1/-1.  Up to six languages: all distinct splits; beyond: seeded balanced random columns."""
    if n <= 6:
        columns = [[1] + [1 if k >> (n - 2 - r) & 1 else -1 for r in range(n - 1)] for k in range(2 ** (n - 1) - 1)]
        return np.array(columns, np.float64).T.reshape(n, -1) if columns else np.ones((n, 1))
    width = int(np.ceil(10 * np.log2(n)))
    random = np.random.default_rng(11)
    return np.column_stack([random.permutation(np.where(np.arange(n) % 2, 1.0, -1.0)) for _ in range(width)])


def features(texts: list[str | None]) -> np.ndarray:
    """Square-root frequencies of hashed byte n-grams of whole texts, each row of length one."""
    out = np.zeros((len(texts), BUCKETS), np.float32)
    for row, text in enumerate(texts):
        raw = np.frombuffer((" " + (text or "").lower() + " ").encode("utf-8", "replace"), np.uint8)
        for at in range(0, len(raw), 1 << 20):  # long texts in strips that overlap by the longest n-gram less one
            code = raw[at : at + (1 << 20) + max(ORDERS) - 1].astype(np.uint32)
            key = np.zeros(len(code), np.uint32)
            for order in range(1, max(ORDERS) + 1):
                key = key[: len(code) - order + 1] * np.uint32(0x01000193) + code[order - 1 :]
                if order in ORDERS:
                    used = key[: 1 << 20]
                    out[row] += np.bincount(((used * np.uint32(0x9E3779B1)) >> np.uint32(20)).astype(np.int64), minlength=BUCKETS)
    np.sqrt(out, out=out)
    return out / np.maximum(1e-9, np.linalg.norm(out, axis=1, keepdims=True))


@dataclass
class Model:
    languages: list[str]
    code: np.ndarray
    weight: np.ndarray
    bias: np.ndarray
    trust: np.ndarray
    limit: float = np.inf

    def loss(self, x: np.ndarray) -> np.ndarray:
        """Each codeword's loss over all bits."""
        return np.logaddexp(0, -(x @ self.weight + self.bias)[:, None, :] * self.code[None]) @ self.trust

    def decode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Index of the nearest codeword, its share of all codewords' likelihood, and the ambiguity flag."""
        loss = self.loss(x)
        likely = np.exp(loss.min(axis=1, keepdims=True) - loss)
        likely /= likely.sum(axis=1, keepdims=True)
        ranked = np.sort(likely, axis=1)
        second = ranked[:, -2] if ranked.shape[1] > 1 else np.zeros(len(x))
        return likely.argmax(axis=1), ranked[:, -1], ranked[:, -1] - second < AMBIGUOUS


def train(x: np.ndarray, y: np.ndarray, languages: list[str], steps: int = 300) -> Model:
    """Full-batch logistic regression of every bit at once, classes weighted alike."""
    code = codewords(len(languages))
    target = code[y]
    share = 1 / np.bincount(y, minlength=len(languages))[y]
    share = (share / share.sum())[:, None].astype(np.float32)
    weight, bias = np.zeros((x.shape[1], code.shape[1]), np.float32), np.zeros(code.shape[1], np.float32)
    speed, drift = np.zeros_like(weight), np.zeros_like(bias)
    for _ in range(steps):
        pull = (share * target / (1 + np.exp(np.clip(target * (x @ weight + bias), -30, 30)))).astype(np.float32)
        speed = 0.9 * speed + x.T @ pull - 1e-5 * weight
        drift = 0.9 * drift + pull.sum(axis=0)
        weight += 8 * speed
        bias += 2 * drift
    hit = (np.sign(x @ weight + bias) == target).mean(axis=0)
    trust = np.maximum(0.05, 2 * hit - 1)
    return Model(languages, code, weight, bias, trust / trust.mean())


def reject_limit(model: Model, parts: Iterable[np.ndarray]) -> float:
    """The least loss beyond which no codeword fits: the labelled rows' greatest, and SLACK of their spread more."""
    least = np.concatenate([model.loss(x).min(axis=1) for x in parts])
    return float(least.max() + SLACK * (least.max() - np.median(least)))


def learn(docs: DataFrame) -> Model | None:
    """From rows whose id's crc32 modulo 4 is not 2 and whose lang and text are not null; None without any."""
    rows = docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & (fold(F.col("doc_id"), 4) != 2)).select(F.col("lang").cast("string").alias("lang"), "text", F.xxhash64("doc_id").alias("h"))
    counts = rows.groupBy("lang").agg(F.count("*").alias("n")).collect()  # one row for each language
    languages = sorted(r[0] for r in counts)
    if not languages:
        return None
    each = min(PER_LANGUAGE, max(8, SAMPLE // len(languages)))
    limits = {r["lang"]: r["n"] for r in counts}
    # Hashes are uniform over 64 bits: a threshold takes about a quarter more than ``each`` rows of a language.
    span = F.create_map(*[F.lit(v) for lang, n in limits.items() for v in (lang, float(min(1.0, 1.25 * each / n + 64 / n)))])
    near = rows.filter((F.col("h").cast("double") / F.lit(2.0**64) + 0.5) <= span[F.col("lang")])

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = features(batch.column(1).to_pylist())
            yield pa.record_batch([batch.column(0), batch.column(2), pa.array([zlib.compress(v.tobytes(), 1) for v in x], pa.binary())], names=["lang", "h", "x"])

    sample = near.select("lang", "text", "h").mapInArrow(featured, "lang string, h long, x binary").orderBy("h").limit(2 * SAMPLE + 32 * len(languages)).collect()
    at = {lang: k for k, lang in enumerate(languages)}
    taken: dict[str, int] = {}
    used, y, spare = [], [], []
    for r in sample:
        taken[r["lang"]] = taken.get(r["lang"], 0) + 1
        if taken[r["lang"]] <= each:
            used.append(r["x"])
            y.append(at[r["lang"]])
        else:
            spare.append(r["x"])
    del sample

    def opened(rows: list) -> np.ndarray:
        """Rows are held packed on the driver; only those that are worked on are opened."""
        x = np.empty((len(rows), BUCKETS), np.float32)
        for k, row in enumerate(rows):
            x[k] = np.frombuffer(zlib.decompress(row), np.float32)
        return x

    x = opened(used)
    model = train(x, np.array(y), languages)
    del x
    both = used + spare  # the spare rows are labelled, and unseen in training
    model.limit = reject_limit(model, (opened(both[k : k + 512]) for k in range(0, len(both), 512)))
    return model


def with_language(docs: DataFrame, model: Model | None, prefix: str = "__") -> DataFrame:
    """All columns of docs and lang_pred, score and ambiguous under a prefix.

    ``und`` with score 0 where the text is null or has no letter, or nothing could be learned; one
    language learned is always the answer; ties go to the first language by name.
    """
    names = [f"{prefix}lang_pred", f"{prefix}score", f"{prefix}ambiguous"]
    at = docs.columns.index("text")
    schema = T.StructType([*docs.schema.fields, *(T.StructField(n, t) for n, t in zip(names, (T.StringType(), T.DoubleType(), T.BooleanType())))])

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in (batch.slice(k, 512) for k in range(0, batch.num_rows, 512)):
                texts = [None if t is None else str(t) for t in part.column(at).to_pylist()]
                known = [model is not None and t is not None and any(map(str.isalpha, t)) for t in texts]
                best, score, unsure = model.decode(features(texts)) if model else (np.zeros(len(texts), int), np.zeros(len(texts)), np.ones(len(texts), bool))
                columns = [
                    pa.array([model.languages[b] if k else "und" for b, k in zip(best, known)], pa.string()),
                    pa.array([float(s) if k else 0.0 for s, k in zip(score, known)], pa.float64()),
                    pa.array([bool(u) or not k for u, k in zip(unsure, known)], pa.bool_()),
                ]
                yield pa.RecordBatch.from_arrays([*part.columns, *columns], names=[*part.schema.names, *names])

    return docs.mapInArrow(judge, schema)


def identify(docs: DataFrame) -> DataFrame:
    """(doc_id, held_out, lang_pred, score, ambiguous) for every row; a null id is not held out."""
    model = learn(docs)
    judged = with_language(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), model, "")
    return judged.select("doc_id", F.coalesce(fold(F.col("doc_id"), 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score", "ambiguous")


def known_language(docs: DataFrame) -> DataFrame:
    """Rows of docs whose language the decoder knows.

    A text without a letter goes, one that no codeword fits (``reject_limit``) goes, and one between two
    codewords (``ambiguous``) goes.  Where no language could be learned, all rows stay.
    """
    model = learn(docs)
    if model is None:
        return docs
    at = docs.columns.index("text")

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in (batch.slice(k, 512) for k in range(0, batch.num_rows, 512)):
                texts = [None if t is None else str(t) for t in part.column(at).to_pylist()]
                x = features(texts)
                _, _, unsure = model.decode(x)
                lettered = np.array([t is not None and any(map(str.isalpha, t)) for t in texts], bool)
                yield part.filter(pa.array(lettered & ~unsure & (model.loss(x).min(axis=1) <= model.limit)))

    return docs.mapInArrow(judge, docs.schema)
