"""Exact cosine links by dual traversal of cover trees.

Vectors of a label are dealt to tiles of bounded size; each pair of tiles is one unit of work, so
a label with a third of all rows spreads.  A unit builds a cover tree for each side (nested levels,
radii halved from one to the next, tight covering radii) and walks both at once: a pair of nodes is
dropped when its centres are farther apart than both radii and the link distance together, taken
whole when even its farthest members must link, and else split at the wider node.  Equal vectors
are one class; classes report counts and a spanning star of their links, never all pairs.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise
from .components import components
from .simhash import forest

COSINE = 0.98
TILE = 1024
LEAF = 32
#: Distances come from cosines: near zero their error is the root of a cosine's.
_SAFE = 1e-7


class CoverTree:
    """Nodes over unit vectors: centre (a row), covering radius, children; a node without children holds at most LEAF rows."""

    def __init__(self, unit: np.ndarray):
        self.unit = unit
        self.centre: list[int] = []
        self.radius: list[float] = []
        self.children: list[list[int]] = []
        self.members: list[np.ndarray] = []
        everything = np.arange(len(unit))
        away = self.distances(0, everything)
        todo = [(self.node(0, everything, away), away)]
        while todo:
            node, away = todo.pop()
            members = self.members[node]
            if len(members) <= LEAF:
                continue
            # The next level's separation: half of this radius, at the centre first, then at the farthest rows left.
            step, rest, left = self.radius[node] / 2, members, away
            centre = self.centre[node]
            while len(rest):
                d = left if centre == self.centre[node] else self.distances(centre, rest)
                near = d <= step
                near[rest == centre] = True
                if near.all() and len(rest) == len(members):  # all at one place: leaves of them
                    for k in range(0, len(members), LEAF):
                        self.children[node].append(self.node(int(members[k]), members[k : k + LEAF], left[k : k + LEAF] + self.distances(int(members[k]), members[k : k + LEAF])))
                    break
                child = self.node(centre, rest[near], d[near])
                self.children[node].append(child)
                todo.append((child, d[near]))
                rest, left = rest[~near], left[~near]
                if len(rest):
                    centre = int(rest[np.argmax(left)])

    def distances(self, centre: int, rows: np.ndarray) -> np.ndarray:
        return np.sqrt(np.maximum(0, 2 - 2 * (self.unit[rows] @ self.unit[centre])))

    def node(self, centre: int, members: np.ndarray, away: np.ndarray) -> int:
        self.centre.append(centre)
        self.radius.append(float(away.max()))
        self.children.append([])
        self.members.append(members)
        return len(self.centre) - 1

    def flat(self) -> tuple[np.ndarray, ...]:
        counts = np.array([len(c) for c in self.children])
        return np.array(self.centre), np.array(self.radius), counts, np.concatenate(([0], np.cumsum(counts)[:-1])), np.array([c for cs in self.children for c in cs], np.int64)


def _centres_apart(a: np.ndarray, b: np.ndarray, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Cosines of rows i of a with rows j of b: by one product where most pairs of distinct rows are asked for, else pair by pair."""
    ui, ki = np.unique(i, return_inverse=True)
    uj, kj = np.unique(j, return_inverse=True)
    if len(ui) * len(uj) <= 8 * len(i):
        return (a[ui] @ b[uj].T)[ki, kj]
    return np.concatenate([np.einsum("ij,ij->i", a[i[k : k + 8192]], b[j[k : k + 8192]]) for k in range(0, len(i), 8192)] or [np.empty(0)])


def dual(one: CoverTree, two: CoverTree, cosine: float = COSINE) -> tuple[list[tuple[np.ndarray, np.ndarray]], np.ndarray, np.ndarray]:
    """Blocks of rows that all link, and single row pairs to be tested exactly; each pair of (row of one, row of two) at most once."""
    reach = float(np.sqrt(max(0.0, 2 - 2 * cosine)))
    c1, r1, n1, s1, k1 = one.flat()
    c2, r2, n2, s2, k2 = two.flat()
    p, q = np.zeros(1, np.int64), np.zeros(1, np.int64)
    blocks, left, right = [], [], []
    while len(p):
        d = np.sqrt(np.maximum(0, 2 - 2 * _centres_apart(one.unit, two.unit, c1[p], c2[q])))
        keep = d - r1[p] - r2[q] <= reach + _SAFE
        p, q, d = p[keep], q[keep], d[keep]
        whole = d + r1[p] + r2[q] < reach - _SAFE
        leaves = (n1[p] == 0) & (n2[q] == 0) & ~whole
        for x, y in zip(p[leaves], q[leaves]):
            left.append(np.repeat(one.members[x], len(two.members[y])))
            right.append(np.tile(two.members[y], len(one.members[x])))
        blocks += [(one.members[x], two.members[y]) for x, y in zip(p[whole], q[whole])]
        p, q = p[~leaves & ~whole], q[~leaves & ~whole]
        first = (n1[p] > 0) & ((n2[q] == 0) | (r1[p] >= r2[q]))

        def split(node, other, counts, starts, kids):
            n = counts[node]
            at = np.repeat(starts[node] - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum()) if len(n) else np.empty(0, np.int64)
            return kids[at], np.repeat(other, n)

        pa_, qa = split(p[first], q[first], n1, s1, k1)
        qb, pb = split(q[~first], p[~first], n2, s2, k2)
        p, q = np.concatenate((pa_, pb)), np.concatenate((qa, qb))
    none = np.empty(0, np.int64)
    return blocks, np.concatenate([none, *left]), np.concatenate([none, *right])


def _unit(table: pa.Table, cosine: float) -> pa.Table:
    """A pair of tiles: columns tile, t1, t2, rep, copies, embedding -> (a, b, n): links counted for class a, and its root here."""
    tile, t1, t2 = table["tile"].to_numpy(), table["t1"][0].as_py(), table["t2"][0].as_py()
    rep, copies = table["rep"].to_numpy(), table["copies"].to_numpy()
    flat = table["embedding"].combine_chunks()
    vectors = flat.flatten().to_numpy().astype(np.float64).reshape(len(rep), -1)
    unit = vectors / np.sqrt((vectors**2).sum(axis=1))[:, None]
    mine, other = np.flatnonzero(tile == t1), np.flatnonzero(tile == t2)
    if not len(mine) or not len(other):
        return pa.table({"a": pa.array([], pa.int64()), "b": pa.array([], pa.int64()), "n": pa.array([], pa.int64())})
    same = t1 == t2
    one = CoverTree(unit[mine])
    two = one if same else CoverTree(unit[other])
    blocks, i, j = dual(one, two, cosine)
    good = _centres_apart(unit, unit, mine[i], other[j]) >= cosine
    left, right = mine[i[good]], other[j[good]]
    n = np.zeros(len(rep), np.int64)
    distinct = left != right
    np.add.at(n, left[distinct], copies[right[distinct]])
    if not same:
        np.add.at(n, right, copies[left])
    star = [(left, right)]
    for x, y in blocks:
        x, y = mine[x], other[y]
        n[x] += copies[y].sum()
        if same:  # a block of a tree with itself may hold a row on both sides
            both = np.intersect1d(x, y)
            n[both] -= copies[both]
        else:
            n[y] += copies[x].sum()
        star += [(x, np.full(len(x), y[0])), (np.full(len(y), x[0]), y)]
    root = forest(len(rep), np.concatenate([s[0] for s in star]), np.concatenate([s[1] for s in star]))
    told = np.flatnonzero((n > 0) | (root != np.arange(len(rep))))
    return pa.table({"a": rep[told], "b": rep[root[told]], "n": n[told]})


def near_vectors(vectors: DataFrame, cosine: float = COSINE, tile: int = TILE) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row.

    Rows with a null label, or with null, empty, zero or non-finite vectors, link nothing; vectors
    of different lengths don't link; equal vectors are links of one another; repeated ids are rows
    of their own that share what their least id reaches; an empty table gives no rows.
    """
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label").alias("label"), F.col("embedding").cast("array<float>").alias("embedding"))
    whole = F.col("embedding").isNotNull() & F.col("label").isNotNull() & F.col("vec_id").isNotNull()
    finite = F.forall("embedding", lambda x: x.isNotNull() & (F.abs(x) < F.lit(float("inf"))) & ~F.isnan(x)) & F.exists("embedding", lambda x: x != 0)
    sound = F.coalesce(whole & finite, F.lit(False))
    # -0.0 and 0.0 are one value for grouping already; the text of a vector isn't needed.
    classes = materialise(rows.filter(sound).groupBy("label", "embedding").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies")))
    shape = F.size("embedding").alias("dim")
    tiles = classes.groupBy("label", shape).agg(F.ceil(F.count("*") / tile).cast("int").alias("tiles"))
    dealt = classes.withColumn("dim", shape).join(tiles, ["label", "dim"]).withColumn("tile", F.pmod(F.xxhash64("rep"), F.col("tiles")).cast("int"))
    units = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))).select(
        "label", "dim", F.least("tile", "other").alias("t1"), F.greatest("tile", "other").alias("t2"), "tile", "rep", "copies", "embedding"
    )
    # Dealt by the pair of tiles: classes joined with their tiles' number may lie by label, and a grouping would leave a whole label in one task.
    units = units.repartition("label", "dim", "t1", "t2")
    found = materialise(units.groupBy("label", "dim", "t1", "t2").applyInArrow(lambda t: _unit(t, cosine), "a long, b long, n long"))
    roots = components(found.filter("a <> b").select("a", "b"))
    links = found.groupBy("a").agg(F.sum("n").alias("n"))
    judged = (
        classes.join(links, F.col("rep") == F.col("a"), "left").join(roots, F.col("rep") == F.col("node"), "left")
        .select("label", "embedding", (F.coalesce("n", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    )
    known = rows.filter(sound).join(judged, ["label", "embedding"]).select("vec_id", "n_links", "component_id")
    alone = rows.filter(~sound).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return known.union(alone).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(False)))
