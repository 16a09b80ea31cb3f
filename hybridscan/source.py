"""A saved box index as a data source and as a table function: each plans on the saved directory, spans are what is read."""

from __future__ import annotations

import json
from collections.abc import Iterator
from functools import reduce
from operator import and_, or_

import numpy as np
import pyarrow.dataset as ds
import pyarrow.fs as pafs
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.functions import udtf

from .boxindex import BoxIndex
from .collide import MOST_RANGES, THIRD, _between
from .estimators import VolumeShare
from .frontiers import _Held
from .geometry import Box


def opened(path: str) -> tuple[BoxIndex, pafs.FileSystem, str]:
    """What an index that ``BoxIndex.save`` wrote says of itself, without a session and without its tables."""
    files, root = pafs.FileSystem.from_uri(path)
    found = [f for f in files.get_file_info(pafs.FileSelector(f"{root}/meta")) if f.base_name.startswith("part-") and f.size]
    with files.open_input_stream(found[0].path) as said:
        meta = json.loads(said.read())
    return BoxIndex(tuple(meta["dims"]), meta["fan"], meta["n"], meta["pages"], None, None), files, root


def _meeting(boxes: ds.Dataset, bounds: str) -> ds.Expression:
    dims = [f.name[:-3] for f in boxes.schema.field("box").type if f.name.endswith("_lo")]
    sides = [(ds.field("box", f"{d}_lo") <= float(hi)) & (ds.field("box", f"{d}_hi") >= float(lo)) for d, (lo, hi) in zip(dims, json.loads(bounds))]
    return reduce(and_, sides)


def planned(path: str, bounds: str, walked: bool) -> tuple[BoxIndex, list[tuple[int, int, int]]]:
    """Runs (first, last, rows) of leaf positions in order: of the spans, and of the walked leaf pages if asked for.

    The decisions of ``collide.plan``, level by level on the stored directory.  A level is read in batches, of
    which only nodes that meet the query under an opened parent stay, so the directory may have any size.
    """
    index, files, root = opened(path)
    q = Box(tuple((float(lo), float(hi)) for lo, hi in json.loads(bounds)))
    nodes = ds.dataset(f"{root}/nodes", filesystem=files, partitioning="hive") if index.n else None
    runs, up = [], np.zeros(1, np.int64)
    for level in range(index.levels - 1, -1, -1):
        if not len(up):
            break
        test = (ds.field("page_lev") == level) & _meeting(nodes, bounds)
        if level < index.levels - 1:
            test = test & (ds.field("pos") >= int(up[0]) * index.fan) & (ds.field("pos") < (int(up[-1]) + 1) * index.fan)
        opening = []
        for batch in nodes.to_batches(columns=["pos", "box", "lvl", "n_dir", "n_obj"], filter=test):
            held = {c: batch.column(c).to_numpy() for c in ("pos", "lvl", "n_dir", "n_obj")}
            rows = np.arange(batch.num_rows)
            if level < index.levels - 1:
                rows = rows[np.isin(held["pos"] // index.fan, up)]
            if level:
                view = _Held(index.dims, index.fan, index.pages, held | {n: batch.column("box").field(n).to_numpy(zero_copy_only=False) for d in index.dims for n in (f"{d}_lo", f"{d}_hi")})
                scan = np.broadcast_to(THIRD({k: held[k][rows] for k in ("lvl", "n_dir", "n_obj")}, VolumeShare()(view, q, rows)), rows.shape)
                opening.append(held["pos"][rows[~scan]])
                rows = rows[scan]
            if level or walked:
                first = held["pos"][rows] * index.fan**level
                runs += zip(first.tolist(), (np.minimum(first + index.fan**level, index.pages[0]) - 1).tolist(), held["n_obj"][rows].tolist())
        up = np.sort(np.concatenate(opening)) if opening else np.empty(0, np.int64)
    merged: list[tuple[int, int, int]] = []
    for a, b, n in sorted(runs):
        if merged and a == merged[-1][1] + 1:
            merged[-1] = (merged[-1][0], b, merged[-1][2] + n)
        else:
            merged.append((a, b, n))
    return index, merged


class Span(InputPartition):
    def __init__(self, *runs: tuple[int, int]):
        super().__init__(runs)


class BoxIndexReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.bounds = options["path"], options["bounds"]

    def partitions(self) -> list[Span]:
        """``MOST_RANGES`` runs of leaf pages each; a query that meets nothing has one without runs."""
        index, runs = planned(self.path, self.bounds, walked=True)
        ids = _between(index, [(a, b) for a, b, _ in runs])
        return [Span(*ids[k : k + MOST_RANGES]) for k in range(0, len(ids), MOST_RANGES)] or [Span()]

    def read(self, partition: Span) -> Iterator:
        if not partition.value:
            return
        files, root = pafs.FileSystem.from_uri(self.path)
        leaves = ds.dataset(f"{root}/leaves", filesystem=files)
        within = reduce(or_, [(ds.field("page_id") >= a) & (ds.field("page_id") <= b) for a, b in partition.value])
        yield from leaves.to_batches(columns=["obj_id"], filter=within & _meeting(leaves, self.bounds))


class BoxIndexSource(DataSource):
    """format("boxindex") with options path (a saved index) and bounds (JSON, a pair for each dimension): the hits."""

    @classmethod
    def name(cls) -> str:
        return "boxindex"

    def schema(self) -> str:
        return "obj_id long"

    def reader(self, schema) -> BoxIndexReader:
        return BoxIndexReader(self.options)


@udtf(returnType="first_pos: bigint, last_pos: bigint, n_rows: bigint")
class PlanSpans:
    """plan_spans(path, bounds): the spans a query scans, as leaf positions with their rows."""

    def eval(self, path: str, bounds: str):
        yield from planned(path, bounds, walked=False)[1]
