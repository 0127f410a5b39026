"""A search in one task whose edges are on disk: memory grows with vertices only.

Targets are spooled to a file of the task as they arrive; a source's edges are one
or more runs of that file. A level reads the runs of its frontier, so many that
they hold ``AT_ONCE`` edges at a time. For the baseline of one task, and for the
many thin levels of deep graphs.
"""

from __future__ import annotations

import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

AT_ONCE = 2_000_000
#: What stands in place of a target in rows that tell of a vertex.
SEEN, START = -1, -2
FOUND = "v long, level int, parent long, reads long, offers long"


def _flat(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """starts[0], starts[0] + 1, ... for each range in turn."""
    return np.arange(int(counts.sum())) - np.repeat(np.cumsum(counts) - counts, counts) + np.repeat(starts, counts)


class Spool:
    """Runs (source, first place, length) over a file of targets; vertices seen
    before and those to start from."""

    def __init__(self, batches: Iterator[pa.RecordBatch]):
        self.file = tempfile.TemporaryFile()
        runs, told = [], {SEEN: [], START: []}
        size = 0
        for batch in batches:
            src, dst = (batch.column(i).to_numpy() for i in (0, 1))
            for kind in told:
                told[kind].append(src[dst == kind])
            src, dst = src[dst >= 0], dst[dst >= 0]
            if len(src):
                dst.tofile(self.file)
                first = np.flatnonzero(np.append(True, src[1:] != src[:-1]))
                runs.append((src[first], first + size, np.diff(np.append(first, len(src)))))
                size += len(src)
        self.file.flush()
        none = [np.zeros(0, np.int64)]
        source, place, length = (np.concatenate([r[i] for r in runs] or none) for i in range(3))
        self.seen, self.start = (np.unique(np.concatenate(told[kind] or none)) for kind in (SEEN, START))
        self.targets = np.memmap(self.file, np.int64, "r") if size else none[0]
        order = np.argsort(source, kind="stable")
        self.place, self.length = place[order], length[order]
        self.ids = self._vertices(np.unique(source), size)
        at = np.searchsorted(source[order], self.ids, side="left")
        self.first_run, self.run_count = at, np.searchsorted(source[order], self.ids, side="right") - at

    def _vertices(self, sources: np.ndarray, size: int) -> np.ndarray:
        """All ids in their order: by marks where ids are dense, else by merging."""
        chunks = [sources, self.seen, self.start, *(self.targets[a : a + AT_ONCE] for a in range(0, size, AT_ONCE))]
        top = max((int(c.max()) for c in chunks if len(c)), default=-1)
        if top < 8 * size + 1_000_000:
            marks = np.zeros(top + 1, bool)
            for chunk in chunks:
                marks[chunk] = True
            return np.flatnonzero(marks)
        ids = np.zeros(0, np.int64)
        for chunk in chunks:
            ids = np.union1d(ids, chunk)
        return ids

    def search(self, level: int, max_level: int | None, target: int | None, largest: bool) -> Iterator[pa.RecordBatch]:
        """Rows of FOUND for what is found below ``level``, where the start is; a
        row tells its edges and how many reached it. Starts come with offers null."""
        ids = self.ids
        levels, parent = np.full(len(ids), -1, np.int32), np.full(len(ids), -1, np.int64)
        offers = np.zeros(len(ids), np.int64)
        levels[np.searchsorted(ids, self.seen)] = level
        now = np.searchsorted(ids, self.start)
        levels[now] = level
        yield self._rows(now, levels, None, None)
        while len(now) and (max_level is None or level < max_level):
            level += 1
            new = []
            # Parents come in their order, so the first offer is the wanted one.
            now = now[::-1] if largest else now
            runs = _flat(self.first_run[now], self.run_count[now])
            of = np.repeat(now, self.run_count[now])
            ends = np.cumsum(self.length[runs])
            while len(runs):
                part = max(1, int(np.searchsorted(ends, AT_ONCE, side="right")))
                length = self.length[runs[:part]]
                got = np.asarray(self.targets[_flat(self.place[runs[:part]], length)])
                value, first, count = np.unique(got, return_index=True, return_counts=True)
                code = np.searchsorted(ids, value)
                open_ = (levels[code] < 0) | ((levels[code] == level) & (parent[code] >= 0))
                offers[code[open_]] += count[open_]
                fresh = levels[code] < 0
                code, first = code[fresh], first[fresh]
                levels[code] = level
                parent[code] = np.repeat(of[:part], length)[first]
                new.append(code)
                runs, of, ends = runs[part:], of[part:], ends[part:] - ends[part - 1]
            now = np.sort(np.concatenate(new or [np.zeros(0, np.int64)]))
            if len(now):
                yield self._rows(now, levels, parent, offers)
            if target is not None and np.isin(target, ids[now]):
                break

    def _rows(self, codes: np.ndarray, levels: np.ndarray, parent: np.ndarray | None, offers: np.ndarray | None) -> pa.RecordBatch:
        total = np.append(0, np.cumsum(self.length))
        reads = total[self.first_run[codes] + self.run_count[codes]] - total[self.first_run[codes]]
        none = pa.nulls(len(codes), pa.int64())
        columns = [pa.array(self.ids[codes]), pa.array(levels[codes]), none if parent is None else pa.array(self.ids[parent[codes]]), pa.array(reads), none if offers is None else pa.array(offers[codes])]
        return pa.RecordBatch.from_arrays(columns, names=["v", "level", "parent", "reads", "offers"])


def search_in_task(edges: DataFrame, start: DataFrame, seen: DataFrame | None = None, *, level: int = 0, max_level: int | None = None, target: int | None = None, largest: bool = False) -> DataFrame:
    """FOUND for all levels from ``level`` on, where the column v of ``start`` is;
    ``seen`` (v) was found before. Edges (src, dst) of a source should lie together."""
    told = start.select(F.col("v").alias("src"), F.lit(START).cast("long").alias("dst"))
    if seen is not None:
        told = told.unionAll(seen.select("v", F.lit(SEEN).cast("long")))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for found in Spool(batches).search(level, max_level, target, largest):
            for low in range(0, found.num_rows, 100_000):
                yield found.slice(low, 100_000)

    return edges.select("src", "dst").unionAll(told).coalesce(1).mapInArrow(work, FOUND)
