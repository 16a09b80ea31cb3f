"""N-best SentencePiece segmentation, and decoding.

A text's lattice falls apart at word starts, since no piece has the space mark after another
character (the vocabulary is checked for it).  Each unit is searched on its own: forward Viterbi
scores are the exact best cost to every position, and a backward A-star search that uses them as
its estimate takes segmentations from the end in order of their whole score.  The same search over
the chain of units, where every unit's best score is the estimate, gives the text's N best.
"""

from __future__ import annotations

import heapq
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MARK = "▁"
BEST = 4
REMEMBERED = 300_000


class Pieces:
    """A SentencePiece vocabulary: pieces with scores, a byte fallback, and its normaliser."""

    def __init__(self, path: str):
        import sentencepiece

        self.processor = p = sentencepiece.SentencePieceProcessor(model_file=path)
        self.ids = {p.id_to_piece(k): k for k in range(p.get_piece_size()) if not (p.is_control(k) or p.is_unknown(k) or p.is_unused(k) or p.is_byte(k))}
        self.scores = [p.get_score(k) for k in range(p.get_piece_size())]
        self.bytes = {int(p.id_to_piece(k)[3:5], 16): k for k in range(p.get_piece_size()) if p.is_byte(k)}
        self.of_byte = {k: b for b, k in self.bytes.items()}
        self.penalty = min(self.scores) - 10.0
        self.spelt = [bytes([self.of_byte[k]]) if k in self.of_byte else p.id_to_piece(k).encode() for k in range(p.get_piece_size())]
        self.root: dict = {}  # pieces by their characters; at "" a piece's (score, ids)
        for piece, k in self.ids.items():
            self._plant(piece, self.scores[k], (k,))
        self.known = {piece for piece in self.ids if len(piece) == 1}
        if any(MARK in piece.lstrip(MARK) for piece in self.ids):
            raise ValueError("a piece has the space mark after another character")
        self.memory: dict[str, tuple[float, float, bytes, bool]] = {}
        self.older: dict[str, tuple[float, float, bytes, bool]] = {}

    def _plant(self, piece: str, score: float, ids: tuple[int, ...]) -> None:
        node = self.root
        for c in piece:
            node = node.setdefault(c, {})
        node[""] = (score, ids)

    def _know(self, unit: str) -> None:
        """A character without a piece of its own becomes its bytes, at a penalty."""
        if not self.known.issuperset(unit):
            for c in set(unit) - self.known:
                self._plant(c, self.penalty, tuple(self.bytes[b] for b in c.encode("utf-8", "replace")))
                self.known.add(c)

    def normal(self, text: str) -> str:
        """Spaces as marks behind one leading mark; the empty text is empty."""
        return MARK + text.replace(" ", MARK) if text else ""

    def edges(self, unit: str) -> list[list[tuple[int, float, tuple[int, ...]]]]:
        """For each end position: (start, score, ids)."""
        self._know(unit)
        at: list[list] = [[] for _ in range(len(unit) + 1)]
        for start in range(len(unit)):
            node = self.root
            for end in range(start, len(unit)):
                node = node.get(unit[end])
                if node is None:
                    break
                if "" in node:
                    at[end + 1].append((start, *node[""]))
        return at

    def forward(self, unit: str) -> tuple[list[float], list[float], list[tuple]]:
        """Viterbi: to each position the best score, the best one by another last piece, and the best one's last (start, piece)."""
        self._know(unit)
        n, root, none = len(unit), self.root, -np.inf
        best, other, back = [0.0, *[none] * n], [none] * (n + 1), [()] * (n + 1)
        for start in range(n):
            here, node = best[start], root
            for end in range(start + 1, n + 1):
                node = node.get(unit[end - 1])
                if node is None:
                    break
                if "" in node:
                    piece = node[""]
                    score = here + piece[0]
                    if score > best[end]:
                        other[end], best[end], back[end] = best[end], score, (start, piece)
                    elif score > other[end]:
                        other[end] = score
        return best, other, back

    def search(self, unit: str, n: int, best: list[float] | None = None) -> list[tuple[float, tuple[int, ...]]]:
        """The n best segmentations of one unit with their scores, best first.

        Of equals the search goes on with the one nearest to the start, then the one met first, so
        that it takes no more steps than n paths have.  Partial paths are chains, not copies.
        """
        edges, best = self.edges(unit), best or self.forward(unit)[0]
        found, met, heap = [], 0, [(-best[-1], len(unit), 0, 0.0, None)]
        while heap and len(found) < n:
            _, at, _, score, chain = heapq.heappop(heap)
            if at == 0:
                ids = []
                while chain:
                    ids += chain[0]
                    chain = chain[1]
                found.append((score, tuple(ids)))
                continue
            for start, s, k in edges[at]:
                met += 1
                heapq.heappush(heap, (-(score + s + best[start]), start, met, score + s, (k, chain)))
        return found

    def word(self, word: str) -> tuple[float, float, bytes, bool]:
        """Of a unit without its first mark: best score, what the second choice costs more, the best one's ids packed, and whether they decode to the unit.

        The first step off the best path decides the second choice: its score is exact, as the
        forward scores are.  Only where it is as good as the best is the best left to the search.
        """
        known = self.older.get(word)
        if known is None:
            unit = MARK + word
            best, other, back = self.forward(unit)
            at, gap, chain = len(unit), np.inf, []
            while at:
                gap = min(gap, best[at] - other[at])
                at, piece = back[at]
                chain.append(piece[1])
            ids = [k for part in reversed(chain) for k in part] if gap > 0 else self.search(unit, 1, best)[0][1]
            same = b"".join([self.spelt[k] for k in ids]) == unit.encode("utf-8", "replace")
            known = (best[-1], gap, array("I", ids).tobytes(), same)
        if len(word) < 64:
            if len(self.memory) >= REMEMBERED:
                self.older, self.memory = self.memory, {}
            self.memory[word] = known
        return known

    def units(self, text: str) -> list[str]:
        """Runs of marks with what follows up to the next mark."""
        units, held = [], ""
        for k, part in enumerate(self.normal(text).split(MARK)):
            held += MARK if k else ""
            if part:
                units.append(held + part)
                held = ""
        return [*units, held] if held else units

    def words(self, text: str) -> list[str]:
        """The units without their first marks: of plain text its words."""
        plain = text and MARK not in text and "  " not in text and text[0] != " " != text[-1]
        return text.split(" ") if plain else [u[1:] for u in self.units(text)]

    def segment(self, text: str, n: int = BEST) -> tuple[list[tuple[float, bytes]], bool]:
        """The text's n best segmentations with their packed ids, and whether the best decodes to the text.

        The empty text has one, empty, of score 0.  Only the n - 1 units with the cheapest second
        choices can differ from the best one, so only they are searched for more than one.
        """
        words = self.words(text)
        if not words:
            return [(0.0, b"")], True
        first = list(map(self.memory.get, words))
        if None in first:
            first = [f or self.memory.get(w) or self.word(w) for f, w in zip(first, words)]
        scores, gaps, packed, same = zip(*first)
        total = sum(scores)
        cheap = heapq.nsmallest(n - 1, range(len(gaps)), key=gaps.__getitem__)
        more = {k: self.search(MARK + words[k], n) for k in cheap if gaps[k] < np.inf}
        open_ = [(0.0, ())]
        for k, found in more.items():
            open_ = heapq.nsmallest(n, [(cost + found[0][0] - score, (*taken, (k, r)) if r else taken) for cost, taken in open_ for r, (score, _) in enumerate(found)])
        out = []
        for cost, taken in open_:
            parts = list(packed) if taken else packed
            for k, r in taken:
                parts[k] = array("I", more[k][r][1]).tobytes()
            out.append((total - cost, b"".join(parts)))
        return out, all(same)

    def decode(self, ids: list[int]) -> str:
        """The text of a segmentation: bytes together as UTF-8, marks as spaces, the leading one dropped."""
        return b"".join([self.spelt[k] for k in ids]).decode("utf-8", "replace").replace(MARK, " ")[1:]


_PIECES: dict[str, Pieces] = {}


def pieces(path: str | None = None) -> Pieces:
    if path is None:
        from hybridscan import _tokenizer_assets

        path = _tokenizer_assets.path("piece_bpe_32k.model")
    if path not in _PIECES:
        _PIECES[path] = Pieces(path)
    return _PIECES[path]


def segmentations(docs: DataFrame, n: int = BEST, path: str | None = None, with_ids: bool = True) -> DataFrame:
    """(doc_id, n_pieces, scores, ids_crc32, round_trip[, ids]) for every row: its n best segmentations, best first.

    ids_crc32 is over little-endian 32-bit ids.  Null text has none (empty arrays, round_trip
    true); empty text has one, empty; ties go as in ``Pieces.search`` within a unit, and by position.
    """
    fields = "doc_id long, n_pieces int, scores array<double>, ids_crc32 array<long>, round_trip boolean" + (", ids array<array<int>>" if with_ids else "")
    names = [x.split()[0] for x in fields.split(", ")]
    kinds = [pa.int64(), pa.int32(), pa.list_(pa.float64()), pa.list_(pa.int64()), pa.bool_(), pa.list_(pa.list_(pa.int32()))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = pieces(path)
        for batch in batches:
            for part in (batch.slice(k, 256) for k in range(0, batch.num_rows, 256)):
                rows = []
                for doc, text in zip(part.column(0).to_pylist(), part.column(1)):
                    text = text.as_py()
                    found, same = ([], True) if text is None else vocabulary.segment(text, n)
                    row = (doc, len(found[0][1]) // 4 if found else 0, [s for s, _ in found], [zlib.crc32(ids) for _, ids in found], same)
                    rows.append((*row, [np.frombuffer(ids, "<u4") for _, ids in found]) if with_ids else row)
                yield pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows), kinds)], names=names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, fields)


def decoded(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """encoded (doc_id, ids array<int>) -> (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = pieces(path)
        for batch in batches:
            texts = [None if ids is None else vocabulary.decode(ids) for ids in batch.column(1).to_pylist()]
            yield pa.record_batch([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select(F.col("doc_id").cast("long").alias("doc_id"), "ids").mapInArrow(run, "doc_id long, text string")
