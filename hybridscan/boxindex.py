"""The box index as tables: page entries in depth-first order, nodes with subtree statistics, and metadata."""

from __future__ import annotations

import json
from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import packing
from .geometry import mbr_agg, sides
from .layouts import LAYOUTS
from .packing import preorder_id
from .storage import written

DRIVER_NODES = 200_000


@dataclass
class BoxIndex:
    """leaves (page_id, pos, obj_id, box) and nodes (page_lev, pos, page_id, lvl, box, first_leaf, last_leaf, n_obj, n_dir, n_leaf, extent)."""

    dims: tuple[str, ...]
    fan: int
    n: int
    pages: list[int]  # pages of each level, leaf level first
    leaves: DataFrame
    nodes: DataFrame
    packed: int = 0  # leaf pages when the whole was last packed; the pages after them were appended
    _held: dict[str, np.ndarray] | None = field(default=None, repr=False)

    @property
    def levels(self) -> int:
        return len(self.pages)

    def entries(self) -> DataFrame:
        """The four-column form: page_lev, page_id, son_id, box."""
        low = self.leaves.select(F.lit(0).alias("page_lev"), "page_id", F.col("obj_id").alias("son_id"), "box")
        child = self.nodes.filter(F.col("page_lev") < self.levels - 1)
        for level in range(self.levels - 1):
            of = child.filter(F.col("page_lev") == level)
            parent = preorder_id(level + 1, packing._div(F.col("pos"), self.fan), self.fan, self.levels)
            low = low.unionByName(of.select(F.lit(level + 1).alias("page_lev"), parent.cast("long").alias("page_id"), F.col("page_id").alias("son_id"), "box"))
        return low

    @property
    def fits(self) -> bool:
        """Whether the directory may be held on the driver."""
        return sum(self.pages) <= DRIVER_NODES

    def held(self) -> dict[str, np.ndarray]:
        """The nodes as arrays on the driver, for planning without jobs; only up to DRIVER_NODES (``frontiers`` plans beyond)."""
        if self._held is None:
            if not self.fits:
                raise ValueError("too many nodes for the driver")
            flat = [F.col(f"box.{d}_{e}").alias(f"{d}_{e}") for d in self.dims for e in ("lo", "hi")]
            rows = self.nodes.select("page_lev", "pos", "page_id", "lvl", "first_leaf", "last_leaf", "n_obj", "n_dir", "n_leaf", *flat, *[F.col("extent")[k].alias(f"extent_{d}") for k, d in enumerate(self.dims)]).orderBy("page_lev", "pos").collect()
            names = ["page_lev", "pos", "page_id", "lvl", "first_leaf", "last_leaf", "n_obj", "n_dir", "n_leaf", *[f"{d}_{e}" for d in self.dims for e in ("lo", "hi")], *[f"extent_{d}" for d in self.dims]]
            self._held = {n: np.array([r[n] for r in rows]) for n in names}
        return self._held

    def root(self) -> list[tuple[float, float]]:
        """The sides of the root's box, without the other nodes; none for an empty index."""
        if not self.n:
            return []
        row = self.nodes.filter(F.col("page_lev") == self.levels - 1).select("box.*").first()
        return [(row[f"{d}_lo"], row[f"{d}_hi"]) for d in self.dims]

    def save(self, path: str) -> None:
        """Leaves by page_id in ranges, nodes by level, metadata beside."""
        self.leaves.write.mode("overwrite").parquet(f"{path}/leaves")
        self.nodes.write.mode("overwrite").partitionBy("page_lev").parquet(f"{path}/nodes")
        spark = self.leaves.sparkSession
        meta = json.dumps({"dims": self.dims, "fan": self.fan, "n": self.n, "pages": self.pages, "packed": self.packed})
        spark.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")

    @staticmethod
    def load(spark: SparkSession, path: str) -> BoxIndex:
        meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
        return BoxIndex(tuple(meta["dims"]), meta["fan"], meta["n"], meta["pages"], spark.read.parquet(f"{path}/leaves"), spark.read.parquet(f"{path}/nodes"), meta.get("packed", meta["pages"][0]))

    def validate(self) -> DataFrame:
        """(violation, page_lev, page_id): no rows when the index is sound."""
        wrong = None
        for level in range(self.levels):
            if level:
                below = self.nodes.filter(F.col("page_lev") == level - 1).groupBy(packing._div(F.col("pos"), self.fan).alias("pos")).agg(
                    mbr_agg(F.col("box"), self.dims).alias("b"), F.sum("n_obj").alias("o"), F.sum("n_leaf").alias("l"), (F.sum("n_dir") + 1).alias("d"), F.min("first_leaf").alias("f"), F.max("last_leaf").alias("t"), F.count("*").alias("c"))
            else:
                below = self.leaves.groupBy("pos").agg(mbr_agg(F.col("box"), self.dims).alias("b"), F.count("*").alias("o"), F.lit(1).alias("l"), F.lit(1).alias("d"), F.min("page_id").alias("f"), F.max("page_id").alias("t"), F.count("*").alias("c"))
            both = self.nodes.filter(F.col("page_lev") == level).join(below, "pos", "full")
            tests = {"box": F.col("box") == F.col("b"), "objects": F.col("n_obj") == F.col("o"), "leaves": F.col("n_leaf") == F.col("l"), "pages": F.col("n_dir") == F.col("d"), "range": (F.col("first_leaf") == F.col("f")) & (F.col("last_leaf") == F.col("t")), "fill": F.col("c").between(1, self.fan)}
            for name, good in tests.items():
                found = both.filter(~F.coalesce(good, F.lit(False))).select(F.lit(name).alias("violation"), F.lit(level).alias("page_lev"), "page_id")
                wrong = found if wrong is None else wrong.union(found)
        twice = self.leaves.groupBy("obj_id").count().filter("count > 1").select(F.lit("object twice").alias("violation"), F.lit(0).alias("page_lev"), F.col("obj_id").alias("page_id"))
        return twice if wrong is None else wrong.union(twice)

    def append(self, objects: DataFrame, rebuild: float = 1.0) -> BoxIndex:
        """New objects (obj_id, box) as delta pages after the old ones; packed anew once the delta exceeds ``rebuild`` times the packed pages.

        Old leaves are neither read nor written, and of the directory only nodes on the path to the
        delta are made again.  When the tree gains a level, which takes fan times the pages, the
        page ids of all change and the leaves are written once more.
        """
        old, fan, dims = self.pages[0], self.fan, self.dims
        more = packing.pack_arrival(objects).withColumn("rank", F.col("rank") + old * fan).withColumn("pos", packing._div(F.col("rank"), fan))
        more = written(more, "delta")
        low = written(_summed(more, dims), "pages")
        top = low.agg(F.max("pos"), F.sum("n_obj")).first()
        if top[0] is None:
            return self
        if top[0] + 1 - self.packed > rebuild * self.packed:
            return self._packed_anew(self.leaves.select("obj_id", "box").unionByName(more.select("obj_id", "box")), self.n + top[1])
        pages = _sizes(top[0] + 1, fan)
        levels, same = len(pages), len(pages) == self.levels
        held = self.nodes.withColumn("sums", F.transform("extent", lambda e: e * F.col("n_obj"))).select("page_lev", *_NODE)
        made, kept, first, fresh = None, None, old, low.select(*_NODE)
        for level in range(levels):
            if level:
                # Nodes under the leftmost new parent that the delta doesn't touch: fewer than fan.
                beside = held.filter((F.col("page_lev") == level - 1) & F.col("pos").between(first // fan * fan, first - 1)).select(*_NODE)
                fresh, first = _parents(fresh.unionByName(beside), dims, fan), first // fan
            rows = _placed(fresh, level, pages, fan)
            made = rows if made is None else made.unionByName(rows)
            if level < self.levels and first:
                whole = (F.col("page_lev") == level) & (F.col("pos") < first)
                rows = self.nodes.filter(whole).select(*rows.columns) if same else _placed(held.filter(whole), level, pages, fan)
                kept = rows if kept is None else kept.unionByName(rows)
        made = written(made, "nodes")
        nodes = made if kept is None else made.unionByName(kept)
        if same:
            leaves = self.leaves.unionByName(_stored(more, pages, fan))
        else:
            leaves, nodes = _stored(self.leaves.drop("page_id").unionByName(more), pages, fan), written(nodes, "nodes")
        return BoxIndex(dims, fan, self.n + top[1], pages, leaves, nodes, self.packed)

    def _packed_anew(self, objects: DataFrame, n: int) -> BoxIndex:
        return build_ranked(packing.pack_tiles(objects, self.dims, self.fan, n), self.dims, self.fan)

    def compact(self) -> BoxIndex:
        return self._packed_anew(self.leaves.select("obj_id", "box"), self.n)


_NODE = ("pos", "box", "n_obj", "sums", "n_dir", "n_leaf")


def _sizes(pages: int, fan: int) -> list[int]:
    """Pages of each level."""
    sizes = [pages]
    while sizes[-1] > 1:
        sizes.append(-(-sizes[-1] // fan))
    return sizes


def _summed(leaves: DataFrame, dims: Sequence[str]) -> DataFrame:
    """A node for each leaf page."""
    sums = F.array(*[F.sum(hi - lo) for lo, hi in sides(F.col("box"), dims)])
    one = F.lit(1).cast("long")
    return leaves.groupBy("pos").agg(mbr_agg(F.col("box"), dims).alias("box"), F.count("*").alias("n_obj"), sums.alias("sums")).select("pos", "box", "n_obj", "sums", one.alias("n_dir"), one.alias("n_leaf"))


def _parents(below: DataFrame, dims: Sequence[str], fan: int) -> DataFrame:
    return below.groupBy(packing._div(F.col("pos"), fan).alias("pos")).agg(
        mbr_agg(F.col("box"), dims).alias("box"), F.sum("n_obj").alias("n_obj"), F.array(*[F.sum(F.col("sums")[k]) for k in range(len(dims))]).alias("sums"), (F.sum("n_dir") + 1).alias("n_dir"), F.sum("n_leaf").alias("n_leaf"))


def _placed(level_nodes: DataFrame, level: int, pages: Sequence[int], fan: int) -> DataFrame:
    """Page ids and leaf ranges by the depth-first numbering of a tree with so many pages."""
    levels, first = len(pages), F.col("pos") * fan**level
    last = F.least(F.lit(pages[0] - 1).cast("long"), first + (fan**level - 1))
    return level_nodes.select(
        F.lit(level).alias("page_lev"), "pos", preorder_id(level, F.col("pos"), fan, levels).cast("long").alias("page_id"), F.lit(level + 1).alias("lvl"), "box",
        preorder_id(0, first, fan, levels).cast("long").alias("first_leaf"), preorder_id(0, last, fan, levels).cast("long").alias("last_leaf"), "n_obj", "n_dir", "n_leaf",
        F.transform("sums", lambda s: s / F.col("n_obj")).alias("extent"))


def _stored(leaves: DataFrame, pages: Sequence[int], fan: int) -> DataFrame:
    """Leaves (obj_id, box, rank, pos) written by ranges of page ids."""
    parts = int(leaves.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = leaves.select("obj_id", "box", "rank", "pos", preorder_id(0, F.col("pos"), fan, len(pages)).cast("long").alias("page_id"))
    return written(rows.repartitionByRange(parts, "page_id").sortWithinPartitions("page_id", "rank"), "leaves")


def build_ranked(ranked: DataFrame, dims: Sequence[str], fan: int) -> BoxIndex:
    """Pages of ``fan`` by rank, then parents of ``fan`` pages until one page is left."""
    if fan < 2:
        raise ValueError("a page must hold more than one entry")
    leaves = ranked.withColumn("pos", packing._div(F.col("rank"), fan))
    level_nodes = written(_summed(leaves, dims), "pages")
    top = level_nodes.agg(F.max("pos"), F.sum("n_obj")).first()
    n, pages = top[1] or 0, _sizes(top[0] + 1 if top[0] is not None else 0, fan)
    nodes = None
    for level in range(len(pages)):
        if level:
            level_nodes = _parents(level_nodes, dims, fan)
            level_nodes = written(level_nodes, "level") if pages[level - 1] > 10_000 else level_nodes
        rows = _placed(level_nodes, level, pages, fan)
        nodes = rows if nodes is None else nodes.unionByName(rows)
    return BoxIndex(tuple(dims), fan, n, pages, _stored(leaves, pages, fan), written(nodes, "nodes"), pages[0])


_BUILT: dict[tuple, BoxIndex] = {}


def index_for(spark: SparkSession, sf_dir: str, layout: str, fan: int | None = None, how: str = "tiles") -> BoxIndex:
    """The index of a layout, built once for each session and kept in the shared folder."""
    shape = LAYOUTS[layout]
    fan = fan or shape.fan
    key = (spark.sparkContext.applicationId, sf_dir, layout, fan, how)
    if key not in _BUILT:
        objects = written(shape.objects(spark, sf_dir), "objects")
        if how == "tiles":
            ranked = packing.pack_tiles(objects, shape.dims, fan, objects.count())
        elif how == "morton":
            ranked = packing.pack_morton(objects, shape.dims, shape.domain)
        elif how == "hilbert":
            ranked = packing.pack_hilbert(objects, shape.dims, shape.domain)
        else:
            ranked = packing.pack_arrival(objects)
        _BUILT[key] = build_ranked(ranked, shape.dims, fan)
    return _BUILT[key]


def from_entries(entries: DataFrame, dims: Sequence[str]) -> DataFrame:
    """Nodes of a hand-made index table (page_lev, page_id, son_id, box): own box, levels and subtree leaf range and counts, level by level."""
    nodes = None
    below = None
    for level in range((entries.agg(F.max("page_lev")).first()[0] or 0) + 1):
        own = entries.filter(F.col("page_lev") == level)
        if below is None:
            level_nodes = own.groupBy("page_id").agg(mbr_agg(F.col("box"), dims).alias("box"), F.count("*").alias("n_obj"), F.lit(1).cast("long").alias("n_dir"), F.lit(1).cast("long").alias("n_leaf")).withColumn("first_leaf", F.col("page_id")).withColumn("last_leaf", F.col("page_id"))
        else:
            son = below.select(F.col("page_id").alias("son_id"), "n_obj", "n_dir", "n_leaf", "first_leaf", "last_leaf")
            level_nodes = own.join(son, "son_id").groupBy("page_id").agg(mbr_agg(F.col("box"), dims).alias("box"), F.sum("n_obj").alias("n_obj"), (F.sum("n_dir") + 1).alias("n_dir"), F.sum("n_leaf").alias("n_leaf"), F.min("first_leaf").alias("first_leaf"), F.max("last_leaf").alias("last_leaf"))
        rows = level_nodes.select(F.lit(level).alias("page_lev"), "page_id", F.lit(level + 1).alias("lvl"), "box", "first_leaf", "last_leaf", "n_obj", "n_dir", "n_leaf")
        nodes = rows if nodes is None else nodes.unionByName(rows)
        below = level_nodes
    return nodes


def imported(entries: DataFrame, dims: Sequence[str]) -> BoxIndex:
    """A hand-made index table (page_lev, page_id, son_id, box) as an index that can be queried.

    Leaf pages stay as they are, in the order of their ids, which such tables give depth-first; the
    levels above are made anew with the greatest fan found, so that subtrees are regular ranges of
    leaves.  The table that ``entries`` gives comes back page by page.
    """
    fan = entries.groupBy("page_lev", "page_id").count().agg(F.max("count")).first()[0] or 0
    low = entries.filter(F.col("page_lev") == 0).select("page_id", F.col("son_id").alias("obj_id"), "box")
    numbered = packing.global_order(low.select("page_id").distinct(), ["page_id"], "page")
    inside = F.row_number().over(Window.partitionBy("page_id").orderBy("obj_id")) - 1  # a page has at most fan rows
    fan = max(2, fan)
    ranked = low.withColumn("at", inside).join(numbered, "page_id").select("obj_id", "box", (F.col("page") * fan + F.col("at")).alias("rank"))
    return build_ranked(ranked, dims, fan)
