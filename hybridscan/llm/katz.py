"""Katz backoff language model over the whole corpus.

Every word is a symbol of its own.  With d the Good-Turing discounts (counts above ``LARGE`` are
trusted), N the training tokens and V their distinct ones:

    P(w | h) = d(c(h,w)) c(h,w) / (c(h) + 1)     if the pair was seen in training,
             = a(h) P(w)                         otherwise, a(h) making the sum exactly one,
    P(w)     = (c(w) + 1) / (N + V + 1), the reserved one shared by the words never seen.

The ``CLASSES`` most frequent words are known to every task; that is a matter of cost, not of results.
Pair occurrences are shuffled packed, in columns of bytes: pairs of two such words by the pair, pairs
that end in another word by that word, whose count the task then has, and pairs that begin with another
word by that one, at last, whose discounts and backoff weight that task has.  The task that holds all
occurrences of a pair both counts it and reports what each document's score needs; documents are put
together by the task that read them.

``fit(docs, classes)`` without ``whole`` is the model with a closed vocabulary: the words beyond the
classes are one class, spelt by their own discounted counts within it:

    P(w)     = (c(w) + 1) / (N + S) over the S symbols (classes, the rare class, end, one reserved),
    P(rare word) = P(rare | h) times its discounted share, the discounts' mass going to unseen words.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, words_of

CLASSES = 65_536
LARGE = 5
#: Histories are banded by their counts, each band with discounts of its own: a pair seen once after a frequent word is not one seen once after a rare word.
BANDS = (0, 16, 128, 1024, 8192)
CHUNK = 1_000_000
KEYS = 1_000_000
#: The end token's key: no word holds white space.
END = xxhash.xxh64_intdigest(b"\n", 0)
PAIR, RARE, DOC, PART, HISTORY, TABLE, BACK, BAND = range(8)
#: Marks a word's key among symbols.
FAR = np.uint64(1 << 63)
_ROW = "kind int, p long, base long, keys binary, docs binary, doc_id long, held boolean, n long, known long, score double"
_OUT = "kind int, q long, base long, docs binary, sums binary, seen binary, unseen binary, doc_id long, held boolean, n long, known long, score double, h long, r array<long>, mass double, keys binary"


def held_out(doc_id) -> bool:
    """A null id is not held out."""
    return doc_id is not None and zlib.crc32(str(doc_id).encode()) % 7 == 2


def keys_of(text: str | None) -> np.ndarray:
    words = words_of(text)
    return np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))


def discounts(n: list[float], large: int = LARGE) -> np.ndarray:
    """d(0..large) from the counts of counts n[1..large+1] (n[0] unused); absolute half-count discounts where Good-Turing gives none."""
    d = np.ones(large + 1)
    top = (large + 1) * n[large + 1] / n[1] if n[1] else 1.0
    for r in range(1, large + 1):
        good = (r + 1) * n[r + 1] / n[r] / r if n[r] else 0.0
        d[r] = (good - top) / (1 - top) if top < 1 else 0.0
        if not 0 < d[r] < 1:
            d[r] = (r - 0.5) / r
    return d


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    found: Counter = Counter()
    ends = 0

    def told():
        keys = np.fromiter(map(xxhash.xxh64_intdigest, found), np.uint64, len(found))
        return pa.record_batch([pa.array(keys.view(np.int64)), pa.array(list(found.values()), pa.int64())], names=["w", "c"])

    for batch in batches:
        for doc, text in zip(batch.column(0).to_pylist(), batch.column(1)):
            if not held_out(doc):
                ends += 1
                found.update(words_of(text.as_py()))
                if len(found) >= KEYS:
                    yield told()
                    found.clear()
    if found:
        yield told()
    if ends:
        yield pa.record_batch([pa.array(np.array([END], np.uint64).view(np.int64)), pa.array([ends], pa.int64())], names=["w", "c"])


@dataclass
class Lexicon:
    """What every task needs: the classes (sorted keys and counts), totals and the rare words' discounts.  Bounded by CLASSES."""

    keys: np.ndarray
    counts: np.ndarray
    tokens: int
    types: int
    ends: int
    rare_tokens: int
    rare_of: list[float]
    types_of: list[float]
    whole: bool = False
    history: np.ndarray = field(init=False)
    unigram: np.ndarray = field(init=False)

    def __post_init__(self):
        self.rare, self.end, self.start = len(self.keys), len(self.keys) + 1, len(self.keys) + 2
        self.symbols = len(self.keys) + 3
        totals = np.concatenate((self.counts, [self.rare_tokens, self.ends, 0])).astype(np.float64)
        self.kinds = self.tokens + self.types + (self.ends == 0) + 1  # of the whole model: each type, and one reserved
        self.unigram = (totals + 1) / (self.kinds if self.whole else self.tokens + self.symbols)  # the start symbol's is the reserved share
        self.history = totals + 1
        self.history[self.start] = self.ends + 1
        self.band = np.searchsorted(BANDS, self.history, side="right") - 1
        self.rare_d = discounts(self.types_of)
        low = sum(r * self.rare_of[r] for r in range(1, LARGE + 1))
        kept = sum(self.rare_d[r] * r * self.rare_of[r] for r in range(1, LARGE + 1)) + self.rare_tokens - low
        unseen_types = max(1.0, self.types_of[1] ** 2 / (2 * max(1.0, self.types_of[2])))
        self.unknown = (1 - kept / (self.rare_tokens + 1)) / unseen_types
        self.unseen_types = unseen_types

    def base(self, c: np.ndarray) -> np.ndarray:
        return np.log10((c + 1) / (self.tokens + self.types + 1))

    def share(self, c: np.ndarray) -> np.ndarray:
        """A word's P(w) in the whole model, by its training count."""
        return np.where(c > 0, (c + 1.0) / self.kinds, 1.0 / self.kinds / self.unseen_types)

    def spelt(self, c: np.ndarray) -> np.ndarray:
        """Log10 share of a rare word within its class, by its training count (0: unknown)."""
        d = np.where(c <= LARGE, self.rare_d[np.minimum(c, LARGE)], 1.0)
        return np.log10(np.where(c > 0, d * c / (self.rare_tokens + 1), self.unknown))

    def symbols_of(self, keys: np.ndarray) -> np.ndarray:
        if not len(self.keys):
            return np.full(len(keys), self.rare)
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        return np.where(self.keys[at] == keys, at, self.rare)


def _most_frequent(words: DataFrame, most: int) -> list:
    """The ``most`` rows (w, c) of greatest c, ties by least w; what comes to the driver is bounded by ``most`` and the counts near the last one's."""

    def crossing(groups: DataFrame, room: int) -> tuple[int | None, int, int]:
        """Groups (g, n) from the greatest g: the first that is beyond the room, its n, and the room left."""
        for g, n in sorted(((r[0], r[1]) for r in groups.collect()), reverse=True):
            if n > room:
                return g, n, room
            room -= n
        return None, 0, room

    scale = F.floor(F.log2("c") * 8)
    band, _, room = crossing(words.groupBy(scale.alias("g")).count(), most)
    if band is None:
        return words.collect()
    limit, tied, room = crossing(words.filter(scale == band).groupBy("c").count(), room)
    found = words.filter(F.col("c") > limit).collect()
    # Keys are hashes: a threshold takes a little more than the room of the tied words, and is raised should it take less.
    share, ties = min(1.0, (1.1 * room + 64) / tied), []
    while room and len(ties) < room:
        ties = words.filter((F.col("c") == limit) & (F.col("w") <= F.lit(int(min(2**63 - 1, -(2**63) + share * 2**64))))).collect()
        share = min(1.0, 2 * share)
    return found + sorted(ties, key=lambda r: r["w"])[:room]


def lexicon(unigrams: DataFrame, classes: int = CLASSES, whole: bool = False) -> Lexicon:
    """From the stored unigram table (w, c): the most frequent words are classes, ties by key."""
    end = int(np.array([END], np.uint64).view(np.int64)[0])
    totals = unigrams.agg(F.sum("c"), F.count("*"), F.sum(F.when(F.col("w") == end, F.col("c")))).first()
    words = unigrams.filter(F.col("w") != end)
    types_of = [0.0] * (LARGE + 2)
    for r in words.filter(F.col("c") <= LARGE + 1).groupBy("c").count().collect():
        types_of[r[0]] = float(r[1])
    top = _most_frequent(words, classes)
    keys = np.array([r["w"] for r in top], np.int64).view(np.uint64)
    counts = np.array([r["c"] for r in top], np.int64)
    order = np.argsort(keys)
    rare_of = [0.0, *(types_of[r] - float((counts == r).sum()) for r in range(1, LARGE + 2))]
    tokens, ends = totals[0] or 0, totals[2] or 0
    return Lexicon(keys[order], counts[order], tokens, totals[1] or 0, ends, tokens - ends - int(counts.sum()), rare_of, types_of, whole)


def _dealt(key: np.ndarray, parts: int) -> np.ndarray:
    return (key * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)) % np.uint64(parts)


def _planes(columns: np.ndarray) -> bytes:
    """Columns of numbers, byte by byte: the bytes that small or sorted numbers share take no room once compressed."""
    return np.ascontiguousarray(np.ascontiguousarray(columns, "<u8").view(np.uint8).reshape(-1, 8).T).tobytes()


def _from_planes(packed: bytes, columns: int) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(packed, np.uint8).reshape(8, -1).T).view("<u8").reshape(columns, -1)


def _thin(numbers: np.ndarray) -> bytes:
    """Whole numbers, byte by byte and only as many bytes as the greatest has, compressed."""
    width = max(1, -(-int(numbers.max(initial=0)).bit_length() // 8))
    of = np.ascontiguousarray(numbers, "<u8").view(np.uint8).reshape(-1, 8)[:, :width]
    return bytes([width]) + zlib.compress(np.ascontiguousarray(of.T).tobytes(), 1)


def _from_thin(packed: bytes) -> np.ndarray:
    of = np.frombuffer(zlib.decompress(packed[1:]), np.uint8).reshape(packed[0], -1)
    numbers = np.zeros((of.shape[1], 8), np.uint8)
    numbers[:, : packed[0]] = of.T
    return numbers.reshape(-1).view("<u8").astype(np.int64)


def _rising(sorted_numbers: np.ndarray) -> np.ndarray:
    return np.diff(sorted_numbers, prepend=0)


def _floats(values: np.ndarray) -> bytes:
    return zlib.compress(_planes(np.ascontiguousarray(values, "<f8").view("<u8")), 1)


def _from_floats(packed: bytes) -> np.ndarray:
    return _from_planes(zlib.decompress(packed), 1)[0].view("<f8")


def _deal(batches: Iterator[pa.RecordBatch], lex: Lexicon, parts: int) -> Iterator[pa.RecordBatch]:
    """Documents to packed occurrences of pairs and of rare words, dealt by key, and one row for each document."""
    base, at = TaskContext.get().partitionId() << 40, 0
    pairs, pair_docs, rares, rare_docs, docs, backs, back_docs = [], [], [], [], [], [], []
    held = 0
    names = [x.split()[0] for x in _ROW.split(", ")]
    log_base = lex.base(np.concatenate((lex.counts, [0, lex.ends, 0])))

    def told():
        rows = []
        for kind, keys, owners in ((PAIR, pairs, pair_docs), (RARE, rares, rare_docs), (BACK, backs, back_docs)):
            if not keys:
                continue
            key, owner = np.concatenate(keys, axis=1), np.concatenate(owners)  # a row for each column, by whose first it is dealt
            p = _dealt(key[0], parts)
            order = np.lexsort((key[-1], p))
            key, owner, p = key[:, order], owner[order], p[order]
            cuts = np.flatnonzero(np.diff(p)) + 1
            for k, o, q in zip(np.split(key, cuts, axis=1), np.split(owner, cuts), p[np.concatenate(([0], cuts))] if len(p) else []):
                packed = _thin(_rising(k[0].astype(np.int64))) if kind == PAIR else _planes(k)
                if kind == BACK:
                    packed, places = _planes(np.concatenate((k, np.zeros((1, len(o)), np.uint64)))), _planes(base * 2 + o)
                else:
                    places = o.astype("<u2").tobytes()
                rows.append((kind, int(q), base, packed, places, None, None, None, None, None))
        rows += docs
        return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.float64()))], names=names)

    for batch in batches:
        for doc, text in zip(batch.column(0).to_pylist(), batch.column(1)):
            out, keys = held_out(doc), keys_of(text.as_py())
            symbols = lex.symbols_of(keys)
            symbols = np.concatenate(([lex.start], symbols, [lex.end]))
            owner = at << 1 | out
            joined = (symbols[:-1] * lex.symbols + symbols[1:]).astype(np.uint64)
            if lex.whole:
                named = symbols.astype(np.uint64)
                named[symbols == lex.rare] = keys[symbols[1:-1] == lex.rare] | FAR
                begins, ends = symbols[:-1] == lex.rare, symbols[1:] == lex.rare
                back = begins & ~ends
                joined = joined[~begins & ~ends]
                unusual = np.stack((named[1:][ends], named[:-1][ends]))
                backs.append(np.stack((named[:-1][back], named[1:][back])))
                back_docs.append(np.full(backs[-1].shape[1], owner))
            else:
                unusual = keys[symbols[1:-1] == lex.rare][None]
            pairs.append(joined[None])
            pair_docs.append(np.full(len(joined), owner))
            rares.append(unusual)
            rare_docs.append(np.full(unusual.shape[1], owner))
            usual = symbols[1:][symbols[1:] != lex.rare]
            known = int((usual != lex.end).sum()) + (lex.ends > 0)
            docs.append((DOC, at % parts, base + at, None, None, doc, out, len(keys) + 1, known, float(log_base[usual].sum())))
            held, at = held + len(keys) + 1, at + 1
            if held >= CHUNK or at >= 1 << 15:
                yield told()
                for x in (pairs, pair_docs, rares, rare_docs, docs, backs, back_docs):
                    x.clear()
                base, at, held = base + at, 0, 0
    if at:
        yield told()


def _runs(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    starts = np.concatenate(([0], np.flatnonzero(np.diff(keys)) + 1))
    return order, starts, np.diff(np.append(starts, len(keys)))


_KINDS = (pa.int32(), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.binary(), pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.list_(pa.int64()), pa.float64(), pa.binary())
_NAMES = [x.split()[0] for x in _OUT.split(", ")]
_BLANK = dict.fromkeys(_NAMES)


def _told(rows: list[dict]) -> pa.RecordBatch:
    return pa.record_batch([pa.array([r[n] for r in rows], t) for n, t in zip(_NAMES, _KINDS)], names=_NAMES)


def _shares(kind: int, rk: np.ndarray, score: np.ndarray, seen: np.ndarray, unseen: tuple) -> list[dict]:
    """Sums for each document, one row for each task that reads documents.  seen: band and count (0: no discount); unseen: documents, and their histories (or what makes a backoff weight)."""
    docs, at = np.unique(rk, return_inverse=True)
    sums = np.bincount(at, score, len(docs))
    width = LARGE * len(BANDS) + 1
    table = np.bincount(at * width + seen, minlength=len(docs) * width).reshape(-1, width)[:, 1:]
    rows = []
    for q, s in zip(*_groups(docs >> 40)):
        mine = (unseen[0] >> 40) == q if len(unseen[0]) else np.empty(0, bool)
        pair = b""
        if mine.any():
            of = unseen[0][mine] - (q << 40)
            order = np.argsort(of, kind="stable")
            pair = zlib.compress(np.column_stack((of, unseen[1][mine])).astype("<f8").tobytes(), 1) if kind == BACK else _thin(np.concatenate((_rising(of[order]), unseen[1][mine][order])))
        rows.append(_BLANK | {"kind": PART, "q": int(q), "h": kind, "docs": _thin(_rising(docs[s] - (q << 40))), "sums": _floats(sums[s]), "seen": _thin(table[s].T.ravel()), "unseen": pair})
    return rows


def _starts(*sorted_by: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First rows and lengths of the runs of equal values."""
    n = len(sorted_by[0])
    fresh = np.ones(n, bool)
    fresh[1:] = np.any([x[1:] != x[:-1] for x in sorted_by], axis=0)
    starts = np.flatnonzero(fresh)
    return starts, np.diff(np.append(starts, n))


def _tally(batches: Iterator[pa.RecordBatch], lex: Lexicon, parts: int) -> Iterator[pa.RecordBatch]:
    """All occurrences of a part's keys: counts from training documents, and each document's share of the scores."""
    out, blank, shares = _told, _BLANK, _shares

    def joined(rows, keys_in):
        keys = np.concatenate([keys_in(r["keys"]) for r in rows])
        owners = [np.frombuffer(r["docs"], "<u2") for r in rows]
        owner = np.concatenate(owners)
        rk = np.repeat([r["base"] for r in rows], [len(o) for o in owners]) + (owner >> 1)
        return keys, rk, (owner & 1).astype(bool)

    def scored(h, p, c, sizes, rk):
        """Of pairs: history's symbol, word's P(w), count and occurrences, and the documents of these."""
        value = np.where(c > LARGE, np.log10(np.maximum(c, 1)), 0.0) - np.log10(lex.history[h])
        value[c == 0] = np.log10(p[c == 0])
        each = np.repeat(np.arange(len(c)), sizes)
        seen = np.where((c > LARGE) | (c == 0), 0, lex.band[h] * LARGE + c)[each]
        lost = c[each] == 0
        told = shares(PAIR, rk, value[each], seen, (rk[lost], h[each][lost]))
        order = np.argsort(h, kind="stable")
        order = order[c[order] > 0]
        h, p, c = h[order], p[order], c[order]
        for x, s in zip(*_groups(h)):
            of = np.bincount(c[s][c[s] <= LARGE + 1], minlength=LARGE + 2)[1:]  # how many pairs by count; counts of LARGE + 1 too, for Good-Turing
            told.append(blank | {"kind": HISTORY, "h": int(x), "r": [*of.tolist(), int(c[s][c[s] > LARGE].sum())], "mass": float(p[s].sum())})
        return told

    def pairs(rows):
        keys, rk, held = joined(rows, lambda x: np.cumsum(_from_thin(x)).astype(np.uint64))
        order, starts, sizes = _runs(keys)
        c = np.add.reduceat((~held[order]).astype(np.int64), starts)
        distinct = keys[order][starts]
        h, w = (distinct // lex.symbols).astype(np.int64), (distinct % lex.symbols).astype(np.int64)
        told = scored(h, lex.unigram[w], c, sizes, rk[order])
        known = c > 0
        c, distinct = c[known], distinct[known]
        if len(c):
            packed = np.diff(distinct, prepend=np.uint64(0)).astype("<u8").tobytes() + c.astype("<u4").tobytes()
            told.append(blank | {"kind": TABLE, "q": int(rows[0]["p"]), "n": len(c), "keys": zlib.compress(packed, 1)})
        return told

    def rare(rows):
        keys, rk, held = joined(rows, lambda x: _from_planes(x, 1)[0])
        order, starts, sizes = _runs(keys)
        c = np.repeat(np.add.reduceat((~held[order]).astype(np.int64), starts), sizes)
        docs, at = np.unique(rk[order], return_inverse=True)
        told = []
        for q, s in zip(*_groups(docs >> 40)):
            told.append(blank | {"kind": PART, "q": int(q), "h": RARE, "docs": _thin(_rising(docs[s] - (q << 40))), "sums": _floats(np.bincount(at, lex.spelt(c), len(docs))[s]), "seen": _floats(np.bincount(at, lex.base(c), len(docs))[s]), "unseen": _thin(np.bincount(at, c > 0, len(docs))[s])})
        return told

    def rare_words(rows):
        """Pairs that end in the part's words: these are counted here, those that begin with such a word too go on to it."""
        w, h = np.concatenate([_from_planes(r["keys"], 2) for r in rows], axis=1)
        owners = [np.frombuffer(r["docs"], "<u2").astype(np.int64) for r in rows]
        owner = np.concatenate([o + 2 * r["base"] for o, r in zip(owners, rows)])
        order = np.lexsort((h, w))
        w, h, owner = w[order], h[order], owner[order]
        rk, trained = owner >> 1, 1 - (owner & 1)
        starts, sizes = _starts(w)
        of_word = np.repeat(np.add.reduceat(trained, starts), sizes)
        docs, at = np.unique(rk, return_inverse=True)
        told = []
        for q, s in zip(*_groups(docs >> 40)):
            told.append(blank | {"kind": PART, "q": int(q), "h": RARE, "docs": _thin(_rising(docs[s] - (q << 40))), "sums": _floats(np.zeros(len(docs[s]))), "seen": _floats(np.bincount(at, lex.base(of_word), len(docs))[s]), "unseen": _thin(np.bincount(at, of_word > 0, len(docs))[s])})
        far = h >= FAR
        if not far.all():
            near = np.flatnonzero(~far)
            starts, sizes = _starts(w[near], h[near])
            told += scored(h[near][starts].astype(np.int64), lex.share(of_word[near][starts]), np.add.reduceat(trained[near], starts), sizes, rk[near])
        if far.any():
            # All of a pair are here: its number stands for the word from now on.
            starts, sizes = _starts(w[far], h[far])
            number = FAR + np.uint64(rows[0]["p"] << 40) + np.repeat(np.arange(len(starts)), sizes).astype(np.uint64)
            keys, owner, p = np.stack((h[far], number, of_word[far].astype(np.uint64))), owner[far], _dealt(h[far], parts).astype(np.int64)
            order = np.argsort(p, kind="stable")
            for q, s in zip(*_groups(p[order])):
                told.append(blank | {"kind": BACK, "q": q, "keys": _planes(keys[:, order[s]]), "docs": _planes(owner[order[s]])})
        return told

    waiting: list[dict] = []

    def done():
        for kind, tell in ((PAIR, pairs), (RARE, rare)):
            if rows := [r for r in waiting if r["kind"] == kind and len(r["docs"])]:
                yield out(rare_words(rows) if kind == RARE and lex.whole else tell(rows))
        waiting.clear()

    for batch in batches:
        rows = batch.to_pylist()
        docs = [blank | {"kind": DOC, "q": r["base"] >> 40, "base": r["base"]} | {n: r[n] for n in ("doc_id", "held", "n", "known", "score")} for r in rows if r["kind"] == DOC]
        docs += [blank | {"kind": BACK, "q": r["p"], "keys": r["keys"], "docs": r["docs"]} for r in rows if r["kind"] == BACK]
        if docs:
            yield out(docs)
        for r in rows:
            if r["kind"] not in (DOC, BACK):
                if waiting and waiting[0]["p"] != r["p"]:
                    yield from done()
                waiting.append(r)
    yield from done()


def _histories(batches: Iterator[pa.RecordBatch], lex: Lexicon) -> Iterator[pa.RecordBatch]:
    """Rows sorted by part, with all pairs that begin with the part's words: these words' counts, discounts' counts and shares, and what their backoff weights are made of."""
    waiting: list[dict] = []
    counts = np.concatenate((lex.counts, [0, lex.ends, 0])).astype(np.int64)

    def done():
        h, w, of_word = np.concatenate([_from_planes(r["keys"], 3) for r in waiting], axis=1)
        owner = np.concatenate([_from_planes(r["docs"], 1)[0] for r in waiting]).astype(np.int64)
        waiting.clear()
        order = np.lexsort((w, h))
        h, w, of_word, owner = h[order], w[order], of_word[order].astype(np.int64), owner[order]
        near = w < FAR  # a word that every task knows comes without its count
        of_word[near] = counts[w[near].astype(np.int64)]
        rk, trained = owner >> 1, 1 - (owner & 1)
        starts, _ = _starts(h)
        count = np.add.reduceat(trained, starts)
        band = np.searchsorted(BANDS, count + 1, side="right") - 1
        first, sizes = _starts(h, w)
        at, c, p = np.searchsorted(starts, first, side="right") - 1, np.add.reduceat(trained, first), lex.share(of_word[first])
        value = np.where(c > LARGE, np.log10(np.maximum(c, 1)), 0.0) - np.log10(count[at] + 1)
        value[c == 0] = np.log10(p[c == 0])
        made = np.column_stack([*(np.bincount(at[c == r], minlength=len(starts)) for r in range(1, LARGE + 2)), np.bincount(at, np.where(c > LARGE, c, 0), len(starts)), np.bincount(at, np.where(c > 0, p, 0.0), len(starts))])
        each = np.repeat(np.arange(len(first)), sizes)
        lost = (c[each] == 0) & (count[at[each]] > 0)
        weight = np.column_stack((band, made[:, :LARGE], made[:, LARGE + 1], count + 1, made[:, LARGE + 2]))[at[each][lost]]
        told = _shares(BACK, rk, value[each], np.where((c > LARGE) | (c == 0), 0, band[at] * LARGE + c)[each], (rk[lost], weight))
        for b in np.unique(band[count > 0]):
            told.append(_BLANK | {"kind": BAND, "h": int(b), "r": made[band == b, : LARGE + 1].sum(axis=0).astype(np.int64).tolist()})
        return _told(told)

    for batch in batches:
        for r in batch.to_pylist():
            if waiting and waiting[0]["q"] != r["q"]:
                yield done()
            waiting.append(r)
    if waiting:
        yield done()


def _groups(values: np.ndarray) -> tuple[list, list]:
    """Of sorted values: the distinct ones and their slices."""
    starts = np.concatenate(([0], np.flatnonzero(np.diff(values)) + 1)) if len(values) else np.empty(0, np.int64)
    ends = np.append(starts[1:], len(values)) if len(values) else starts
    return [int(values[s]) for s in starts], [slice(int(a), int(b)) for a, b in zip(starts, ends)]


def _finish(batches: Iterator[pa.RecordBatch], d: np.ndarray, backoff: np.ndarray, tokens: int) -> Iterator[pa.RecordBatch]:
    """Rows of a reading task's documents, sorted by task: adds up each document's shares."""
    log_d = np.log10(d[:, 1:] * np.arange(1, LARGE + 1)).ravel()
    log_a = np.log10(np.maximum(backoff, 1e-300))
    names = ["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"]
    waiting: list[dict] = []

    def done():
        docs = sorted((r for r in waiting if r["kind"] == DOC), key=lambda r: r["base"])
        at = {r["base"] - (r["q"] << 40): k for k, r in enumerate(docs)}
        place = np.zeros(max(at, default=0) + 1, np.int64)
        place[list(at)] = list(at.values())
        score, base, known = np.zeros(len(docs)), np.array([r["score"] for r in docs], float), np.array([r["known"] for r in docs], np.int64)
        for r in waiting:
            if r["kind"] != PART:
                continue
            rows = place[np.cumsum(_from_thin(r["docs"]))]
            score[rows] += _from_floats(r["sums"])
            if r["h"] == PAIR:
                score[rows] += _from_thin(r["seen"]).reshape(len(log_d), -1).T @ log_d
                if r["unseen"]:
                    pair = _from_thin(r["unseen"])
                    np.add.at(score, place[np.cumsum(pair[: len(pair) // 2])], log_a[pair[len(pair) // 2 :]])
            elif r["h"] == BACK:
                score[rows] += _from_thin(r["seen"]).reshape(len(log_d), -1).T @ log_d
                if r["unseen"]:
                    weight = np.frombuffer(zlib.decompress(r["unseen"]), "<f8").reshape(-1, LARGE + 5)
                    kept = (d[weight[:, 1].astype(int), 1:] * np.arange(1, LARGE + 1) * weight[:, 2 : LARGE + 2]).sum(axis=1) + weight[:, LARGE + 2]
                    np.add.at(score, place[weight[:, 0].astype(np.int64)], np.log10((1 - kept / weight[:, LARGE + 3]) / (1 - weight[:, LARGE + 4])))
            else:
                base[rows] += _from_floats(r["seen"])
                known[rows] += _from_thin(r["unseen"])
        waiting.clear()
        n = len(docs)
        columns = [pa.array([r["doc_id"] for r in docs], pa.int64()), pa.array([r["held"] for r in docs], pa.bool_()), pa.array([r["n"] for r in docs], pa.int64()), pa.array(known), pa.array(np.full(n, tokens)), pa.array(base), pa.array(score)]
        return pa.record_batch(columns, names=names)

    for batch in batches:
        for r in batch.to_pylist():
            if waiting and waiting[0]["q"] != r["q"]:
                yield done()
            waiting.append(r)
    if waiting:
        yield done()


@dataclass
class Model:
    """The stored model: tables of unigrams (w, c), pair counts and scores' shares, and the bounded lexicon and backoff weights."""

    unigrams: DataFrame
    tallied: DataFrame
    lexicon: Lexicon
    discount: np.ndarray
    backoff: np.ndarray
    parts: int
    histories: DataFrame | None = None

    def pairs(self) -> DataFrame:
        """The pair table as rows (h, w, c) of symbols; of the whole model, the pairs of two words that every task knows."""
        symbols = self.lexicon.symbols

        def opened(batches):
            for batch in batches:
                for n, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    raw = zlib.decompress(raw)
                    keys = np.cumsum(np.frombuffer(raw[: 8 * n], "<u8"))
                    yield pa.record_batch([pa.array((keys // symbols).astype(np.int64)), pa.array((keys % symbols).astype(np.int64)), pa.array(np.frombuffer(raw[8 * n :], "<u4").astype(np.int64))], names=["h", "w", "c"])

        return self.tallied.filter(F.col("kind") == TABLE).select("n", "keys").mapInArrow(opened, "h long, w long, c long")

    def scores(self) -> DataFrame:
        d, backoff, tokens = self.discount, self.backoff, self.lexicon.tokens
        told = self.tallied if self.histories is None else self.tallied.unionByName(self.histories)
        rows = told.filter(F.col("kind").isin(DOC, PART)).select("kind", "q", "base", "docs", "sums", "seen", "unseen", "doc_id", "held", "n", "known", "score", "h")
        return rows.repartition(self.parts, "q").sortWithinPartitions("q").mapInArrow(lambda b: _finish(b, d, backoff, tokens), "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def fit(docs: DataFrame, classes: int = CLASSES, whole: bool = False) -> Model:
    """Counts all training documents and, in the same pass over pairs, gathers every document's shares.  whole: every word is a symbol, whatever ``classes``."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    unigrams = materialise(rows.mapInArrow(_count, "w long, c long").groupBy("w").agg(F.sum("c").alias("c")))
    lex = lexicon(unigrams, classes, whole)
    parts = max(48, -(-lex.tokens // 1_200_000))
    dealt = rows.mapInArrow(lambda b: _deal(b, lex, parts), _ROW).repartition(parts, "p").sortWithinPartitions("p")
    tallied = materialise(dealt.mapInArrow(lambda b: _tally(b, lex, parts), _OUT))
    history = tallied.filter(F.col("kind") == HISTORY).groupBy("h").agg(*[F.sum(F.col("r")[k]).alias(f"r{k}") for k in range(LARGE + 2)], F.sum("mass").alias("mass")).collect()  # a row for each class
    of = np.zeros((len(BANDS), LARGE + 2))
    for r in history:
        of[lex.band[r["h"]], 1:] += [r[f"r{k}"] for k in range(LARGE + 1)]
    histories = None
    if whole:
        back = tallied.filter(F.col("kind") == BACK).select("q", "keys", "docs").repartition(parts, "q").sortWithinPartitions("q")
        histories = materialise(back.mapInArrow(lambda b: _histories(b, lex), _OUT))
        for r in histories.filter(F.col("kind") == BAND).groupBy("h").agg(*[F.sum(F.col("r")[k]) for k in range(LARGE + 1)]).collect():  # a row for each band
            of[r[0], 1:] += r[1:]
    d = np.array([discounts(x.tolist()) for x in of])
    backoff = np.ones(lex.symbols)
    for r in history:
        kept = sum(d[lex.band[r["h"]], k] * k * r[f"r{k - 1}"] for k in range(1, LARGE + 1)) + r[f"r{LARGE + 1}"]
        backoff[r["h"]] = (1 - kept / lex.history[r["h"]]) / (1 - r["mass"])
    return Model(unigrams, tallied, lex, d, backoff, parts, histories)


def score(docs: DataFrame, classes: int = CLASSES) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score for every row of docs, by the whole model.

    Null or empty text is the end token alone; rows with null ids train and are not held out;
    repeated rows count and score each; without training rows base_score is by N = V = 0; an empty
    table gives no rows.
    """
    return fit(docs, classes, whole=True).scores()
