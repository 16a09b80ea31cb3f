"""SimHash near-duplicates by tiled exact comparison.

A fingerprint is compared only inside the four blocks that share one of its 16-bit quarters: two
fingerprints within three differing bits agree on at least one quarter, so nothing is lost.  Blocks
are compared in tiles with exclusive-or and bit counts, tiles sorted by population count, and tile
pairs whose population counts differ by more than the radius are skipped.  A block beyond one tile
is dealt by (population count, salt) to several tiles, and each admissible tile pair is a task's
unit, so a hot block spreads.  A tile pair reports a spanning star of its links, never all pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, sifted, words_of
from .components import components
from .setjoin import families

SHINGLE = 3
SEED = 42
RADIUS = 3
TILE = 1024
QUARTERS = 4


def hashes_of(words: list[bytes], width: int = SHINGLE) -> np.ndarray:
    """XXH64 of every shingle; a shorter sequence is one shingle; none: empty."""
    n = len(words)
    if n == 0:
        return np.empty(0, np.uint64)
    digest = xxhash.xxh64_intdigest
    if n <= width:
        return np.array([digest(b" ".join(words), SEED)], np.uint64)
    joined = b" ".join(words)
    lengths = np.fromiter(map(len, words), np.int64, n)
    starts = np.concatenate(([0], np.cumsum(lengths + 1)[:-1]))
    ends = starts[width - 1 :] + lengths[width - 1 :]
    return np.array([digest(joined[a:b], SEED) for a, b in zip(starts[: n - width + 1].tolist(), ends.tolist())], np.uint64)


def fingerprint(hashes: np.ndarray) -> int:
    """Bit set where it is set in over half of the hashes; zero without any."""
    n = len(hashes)
    if n == 0:
        return 0
    ones = np.zeros(64, np.int64)
    for at in range(0, n, 1 << 16):
        ones += np.unpackbits(hashes[at : at + (1 << 16)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > n, bitorder="little").view("<u8")[0])


def _fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        prints = np.fromiter((fingerprint(hashes_of(words_of(t.as_py()))) for t in batch.column(1)), np.uint64, batch.num_rows)
        yield pa.record_batch([batch.column(0), pa.array(prints.view(np.int64))], names=["doc_id", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fp BIGINT bit pattern), one row per input row; null text counts as no words."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(_fingerprints, "doc_id long, fp long")


def _near(own: np.ndarray, other: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs within the radius.  Both sides sorted by population count; strips that cannot match are skipped."""
    pop_own, pop_other = np.bitwise_count(own), np.bitwise_count(other)
    left, right = [], []
    for at in range(0, len(own), 256):
        strip = own[at : at + 256]
        lo = np.searchsorted(pop_other, max(0, int(pop_own[at]) - radius))
        hi = np.searchsorted(pop_other, int(pop_own[min(at + 256, len(own)) - 1]) + radius, side="right")
        if lo < hi:
            i, j = np.nonzero(np.bitwise_count(strip[:, None] ^ other[None, lo:hi]) <= radius)
            left.append(i + at)
            right.append(j + lo)
    empty = np.empty(0, np.int64)
    return (np.concatenate(left), np.concatenate(right)) if left else (empty, empty)


def forest(n: int, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Least reachable index of each of n nodes by vectorised label halving over the given links."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[left], label[right])
        new = label.copy()
        np.minimum.at(new, left, low)
        np.minimum.at(new, right, low)
        new = new[new]
        if np.array_equal(new, label):
            return label
        label = new


def _links(batches: Iterator[pa.RecordBatch], radius: int = RADIUS) -> Iterator[pa.RecordBatch]:
    """Rows sorted by unit (block and tile pair); compares within each unit and yields spanning links of ids."""

    def compare(unit: np.ndarray, fp: np.ndarray, rep: np.ndarray) -> pa.RecordBatch:
        cuts = np.flatnonzero(np.any(unit[1:] != unit[:-1], axis=1)) + 1
        starts, ends = np.concatenate(([0], cuts)), np.concatenate((cuts, [len(fp)]))
        size = ends - starts
        of = np.repeat(np.arange(len(starts)), size)
        a, b = [], []
        small = np.repeat(size <= 32, size)
        for shift in range(1, int(min(32, size.max(initial=1)))):
            i = np.flatnonzero((of[shift:] == of[:-shift]) & small[shift:])
            i = i[np.bitwise_count(fp[i] ^ fp[i + shift]) <= radius]
            a.append(rep[i])
            b.append(rep[i + shift])
        for k in np.flatnonzero(size > 32):
            s = slice(starts[k], ends[k])
            order = np.argsort(np.bitwise_count(fp[s]), kind="stable")
            mine, ids = fp[s][order], rep[s][order]
            i, j = _near(mine, mine, radius)
            root = forest(len(mine), i, j)
            moved = np.flatnonzero(root != np.arange(len(root)))
            a.append(ids[moved])
            b.append(ids[root[moved]])
        none = [np.empty(0, np.int64)]
        return pa.record_batch([pa.array(np.concatenate(a or none)), pa.array(np.concatenate(b or none))], names=["a", "b"])

    kept = None
    for batch in batches:
        unit = np.column_stack([batch.column(k).to_numpy() for k in range(3)])
        fp, rep = batch.column(3).to_numpy().view(np.uint64), batch.column(4).to_numpy()
        if kept is not None:
            unit, fp, rep = np.concatenate((kept[0], unit)), np.concatenate((kept[1], fp)), np.concatenate((kept[2], rep))
        if not len(fp):
            continue
        last = int(np.flatnonzero(np.any(unit != unit[-1], axis=1))[-1]) + 1 if np.any(unit[0] != unit[-1]) else 0
        if last:
            yield compare(unit[:last], fp[:last], rep[:last])
        kept = (unit[last:], fp[last:], rep[last:])
    if kept is not None and len(kept[1]):
        yield compare(*kept)


def near_links(prints: DataFrame, tile: int = TILE) -> DataFrame:
    """prints (fp, rep), fp distinct -> spanning links (a, b) of rep ids within the radius."""
    pop = F.bit_count("fp").cast("int")
    quarters = prints.select(
        "fp", "rep", pop.alias("pop"),
        F.posexplode(F.array(*[F.shiftrightunsigned("fp", 16 * q).bitwiseAND(0xFFFF) for q in range(QUARTERS)])).alias("quarter", "value"),
    ).select("fp", "rep", "pop", (F.col("quarter") * 65536 + F.col("value")).cast("int").alias("block"))
    by_pop = quarters.groupBy("block", "pop").agg(F.count("*").alias("n"))
    hot = (
        by_pop.groupBy("block").agg(F.sum("n").alias("total"), F.collect_list(F.struct("pop", F.ceil(F.col("n") / tile).cast("int").alias("salts"))).alias("pops"))
        .filter(F.col("total") > tile)
        .select("block", F.map_from_entries("pops").alias("pops"))
    )  # a map entry for each of at most 65 population counts
    dealt = quarters.join(hot, "block", "left")
    salts = F.coalesce(F.element_at("pops", F.col("pop")), F.lit(1))
    mine = F.col("pop") * 65536 + F.pmod(F.xxhash64("fp"), salts).cast("int")
    near_pops = F.filter(F.map_keys("pops"), lambda p: F.abs(p - F.col("pop")) <= RADIUS)
    partners = F.flatten(F.transform(near_pops, lambda p: F.transform(F.sequence(F.lit(0), F.element_at("pops", p) - 1), lambda s: p * 65536 + s)))
    units = dealt.select(
        "block", "fp", "rep", F.when(F.col("pops").isNull(), F.lit(0)).otherwise(mine).alias("mine"),
        F.explode(F.when(F.col("pops").isNull(), F.array(F.lit(0))).otherwise(partners)).alias("other"),
    ).select("block", F.least("mine", "other").alias("t1"), F.greatest("mine", "other").alias("t2"), "fp", "rep")
    return units.repartition("block", "t1", "t2").sortWithinPartitions("block", "t1", "t2").mapInArrow(_links, "a long, b long")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row.

    Null or empty text has fingerprint zero and links like any other; rows with null ids get a
    fingerprint, link nothing and have a null component unless their fingerprint is shared; ties
    and repeated rows share the least id; an empty table gives no rows.
    """
    prints = materialise(fingerprints(docs))
    classes = materialise(prints.groupBy("fp").agg(F.min("doc_id").alias("rep")))
    found = components(near_links(classes.filter("rep is not null")))
    rooted = classes.join(found, F.col("rep") == F.col("node"), "left").select("fp", F.coalesce("component", "rep").alias("component_id"))
    return prints.join(rooted, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """One row of each family of near duplicates: SimHash candidates, confirmed and made whole by ``setjoin``
    (five-word shingles, Jaccard 0.8 or more, and chains of such).

    Rows are told apart by all their columns, not by id: the least id stays (null ids last, ties by the row's hash),
    of wholly equal rows one.  Null texts and texts without words are one family; further columns may have any names.
    """
    hashed = [F.col(f"`{f.name}`") for f in docs.schema.fields if "map<" not in f.dataType.simpleString()]
    keyed = docs.select(F.struct("*").alias("row"), F.xxhash64(*hashed).alias("h"), F.xxhash64(F.lit(1), *hashed).alias("g"))
    rows = keyed.select("h", "g", F.col("row.doc_id").cast("long").alias("doc_id"), F.col("row.text").cast("string").alias("text"))
    judged = materialise(families(rows).groupBy("h", "g").agg(F.count("*").alias("n"), F.min("doc_id").alias("doc_id"), F.min("family").alias("family")))
    best = judged.groupBy("family").agg(F.min(F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "h", "g")).alias("best")).select("family", F.col("best.h").alias("bh"), F.col("best.g").alias("bg"))
    marks = materialise(judged.join(best, "family").select("h", "g", ((F.col("h") != F.col("bh")) | (F.col("g") != F.col("bg"))).alias("out"), "n").filter("out or n > 1"))
    parted = sifted(keyed, marks, ["h", "g"])
    sure, asked = parted.filter("not maybe"), parted.filter("maybe")
    once = sure.unionByName(asked.join(marks, ["h", "g"], "left_anti").select(*sure.columns))
    again = asked.join(marks.filter("not out"), ["h", "g"], "left_semi").dropDuplicates(["h", "g"])
    return once.select("row.*").unionByName(again.select("row.*"))
