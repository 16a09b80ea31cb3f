"""Fixed-size training windows by multiway differencing.

Map-only: each task streams its documents, turns whole windows' worth of a long document into full
windows at once, and gathers the remainders into groups of ``WINDOWS`` windows.  A group is cut to
end just below its capacity (documents may be cut anywhere), a few remainders are cut into
geometrically smaller pieces, and the largest-differencing method (Karmarkar and Karp) deals the
pieces: partial partitions are merged with opposing imbalances until one near-equal partition is
left.  If any window then exceeds the capacity, the window count rises by one and it is dealt again.
"""

from __future__ import annotations

import heapq
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CAPACITY = 1024
WINDOWS = 64
SLACK = 32
FILLERS = 3
END = b"\x00\x00\x00\x00"
FIELDS = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
_NAMES = [x.split()[0] for x in FIELDS.split(", ")]


class Encoder:
    """Whole texts to little-endian 32-bit ids with the ``tokenizers`` vocabulary file.

    The file's vocabulary is run by the byte-pair engine of tiktoken, several times faster than the
    library that the file is made for and with the same ids; every encoder holds its first texts
    against that library and raises on a difference.  Texts that hold an added token, or a run of
    white space that is too long for the fast engine, go to the library itself.
    """

    CHECKED = 3
    LONG_RUN = 100_000

    def __init__(self, path: str):
        import tiktoken
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        # The printable stand-ins of byte-level vocabularies: visible Latin-1 characters for themselves, 256 and up for the rest.
        visible = {*range(33, 127), *range(161, 173), *range(174, 256)}
        stand_in = {chr(b): b for b in visible} | {chr(256 + k): b for k, b in enumerate(b for b in range(256) if b not in visible)}
        special = {t.content for t in self.tokenizer.get_added_tokens_decoder().values()}
        ranks = {bytes(map(stand_in.__getitem__, piece)): k for piece, k in self.tokenizer.get_vocab().items() if piece not in special}
        pattern = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"  # the vocabulary's fixed pattern
        self.fast = tiktoken.Encoding("file", pat_str=pattern, mergeable_ranks=ranks, special_tokens={}).encode_ordinary
        self.left = self.CHECKED
        self.added = sorted(special)

    def odd(self, text: str) -> bool:
        """Whether the fast engine may differ or give up."""
        return any(a in text for a in self.added) or len(text) >= self.LONG_RUN and any(m.end() - m.start() >= self.LONG_RUN for m in re.finditer(r"\s+", text))

    def exact(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def __call__(self, text: str | None) -> bytes:
        if not text:
            return END
        if self.odd(text):
            return self.exact(text) + END
        ids = np.array(self.fast(text), "<u4").tobytes()
        if self.left:
            self.left -= 1
            if ids != self.exact(text):
                raise ValueError("the two byte-pair engines differ")
        return ids + END


_ENCODERS: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def deal(sizes: list[int], ways: int) -> tuple[int, list[int]]:
    """Largest differencing over ``ways`` parts: the largest part's sum, and each item's part."""
    heap = [(-size, k, (size,), (k,)) for k, size in enumerate(sizes)]
    heapq.heapify(heap)
    tick = len(sizes)
    while len(heap) > 1:
        _, _, sums, sets = heapq.heappop(heap)
        _, _, more, others = heapq.heappop(heap)
        over = len(sums) + len(more) - ways
        if over <= 0:
            pairs = list(zip(sums + more, sets + others))
        else:  # with the empty parts counted, the smallest of one meet the largest of the other
            free = len(sums) - over
            pairs = list(zip(sums[:free], sets[:free]))
            alone = len(more) - over
            pairs += zip(map(int.__add__, sums[free:], more[alone:][::-1]), zip(sets[free:], others[alone:][::-1]))
            pairs += zip(more[:alone], others[:alone])
        pairs.sort(key=lambda p: -p[0])
        sums, sets = zip(*pairs)
        low = sums[-1] if len(sums) == ways else 0
        heapq.heappush(heap, (low - sums[0], tick, sums, sets))
        tick += 1
    _, _, sums, sets = heap[0]
    part = [0] * len(sizes)
    for k, tree in enumerate(sets):
        stack = [tree]
        while stack:
            node = stack.pop()
            if isinstance(node, tuple):
                stack.extend(node)
            else:
                part[node] = k
    return sums[0], part


def windows(pieces: list[int], capacity: int = CAPACITY) -> list[int]:
    """Window of each piece (each at most ``capacity``); the count rises whenever the capacity is exceeded."""
    ways = max(1, -(-sum(pieces) // capacity))
    while True:
        most, part = deal(pieces, ways)
        if most <= capacity:
            return part
        ways += 1


def _pack(batches: Iterator[pa.RecordBatch], path: str, capacity: int) -> Iterator[pa.RecordBatch]:
    encode = encoder(path)
    sequence = TaskContext.get().partitionId() << 36
    rows: list[tuple] = []
    group: list[tuple] = []  # doc_id, start, ids, doc tokens
    gathered, full = 0, WINDOWS * capacity - SLACK

    def put(doc, start, ids, total, sequence_id, offset):
        rows.append((doc, start, len(ids) // 4, zlib.crc32(ids), total, sequence_id, offset))

    def flush():
        nonlocal sequence, gathered
        pieces = []
        for k, (doc, start, ids, total) in enumerate(group):
            if k % FILLERS == 0:
                while len(ids) >= 16:
                    half = len(ids) // 8 * 4
                    pieces.append((doc, start, ids[:half], total))
                    start, ids = start + half // 4, ids[half:]
            pieces.append((doc, start, ids, total))
        part = windows([len(p[2]) // 4 for p in pieces], capacity)
        offsets = [0] * (max(part) + 1)
        for p, w in zip(pieces, part):
            put(*p, sequence + w, offsets[w])
            offsets[w] += len(p[2]) // 4
        sequence += len(offsets)
        group.clear()
        gathered = 0

    for batch in batches:
        for doc, text in zip(batch.column(0).to_pylist(), batch.column(1)):
            ids = encode(text.as_py())
            total, start = len(ids) // 4, 0
            while total - start >= capacity:
                put(doc, start, ids[4 * start : 4 * (start + capacity)], total, sequence, 0)
                start, sequence = start + capacity, sequence + 1
            while start < total:
                take = min(total - start, full - gathered)
                group.append((doc, start, ids[4 * start : 4 * (start + take)], total))
                start, gathered = start + take, gathered + take
                if gathered == full:
                    flush()
            if len(rows) >= 20_000:
                yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*rows)], names=_NAMES)
                rows.clear()
    if group:
        flush()
    if rows:
        yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*rows)], names=_NAMES)


def pack(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """One row for each piece.  Null or empty text is the end id alone; repeated rows are packed each; an empty table gives no rows."""
    if path is None:
        from hybridscan import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_50k.json")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(lambda b: _pack(b, path, capacity), FIELDS)
