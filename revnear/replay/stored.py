"""Page trees of any size: points in files of the shared folder, in Hilbert order; a task holds the boxes and a few blocks.

Executors sort the points and write one file for each partition, under a name of their own attempt; only the files that
a task returned count. The tree is the same as `PageTree` packs in memory, page for page.
"""

from __future__ import annotations

import uuid
from collections import OrderedDict

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame

from revnear.geom.kernels import hilbert
from revnear.plans.shared import new_path
from revnear.replay.tree import PageTree

#: Points of a block, and blocks that a task holds of one set (1.5 MB each).
BLOCK, HELD = 1 << 16, 64


def opened(path: str):
    fs, inner = pafs.FileSystem.from_uri(path if "://" in path or path.startswith("file:") else f"file://{path}")
    return fs, inner


class Blocks:
    """Rows id, x, y over several files, read by blocks and forgotten least recently used first."""

    def __init__(self, files: list[tuple[str, int]]):
        self.files = [p for p, n in files if n]
        self.ends = np.cumsum([0, *[n for _, n in files if n]])
        self.held: OrderedDict[int, np.ndarray] = OrderedDict()

    def __len__(self):
        return int(self.ends[-1])

    def __getstate__(self):
        return self.__dict__ | {"held": OrderedDict()}

    def block(self, b: int) -> np.ndarray:
        if b in self.held:
            self.held.move_to_end(b)
            return self.held[b]
        start, stop, parts = b * BLOCK, min((b + 1) * BLOCK, len(self)), []
        for f in range(int(np.searchsorted(self.ends, start, "right")) - 1, len(self.files)):
            low = int(self.ends[f])
            if low >= stop:
                break
            first, last = max(start, low) - low, min(stop, int(self.ends[f + 1])) - low
            fs, inner = opened(self.files[f])
            with fs.open_input_file(inner) as file:
                parts.append(np.frombuffer(file.read_at((last - first) * 24, first * 24), np.int64).reshape(-1, 3))
        own = self.held[b] = np.concatenate(parts)
        if len(self.held) > HELD:
            self.held.popitem(last=False)
        return own

    def rows(self, start: int, stop: int) -> np.ndarray:
        parts = [self.block(b)[max(0, start - b * BLOCK) : stop - b * BLOCK] for b in range(start // BLOCK, -(-stop // BLOCK))]
        return parts[0] if len(parts) == 1 else np.concatenate(parts or [np.zeros((0, 3), np.int64)])

    def take(self, at: np.ndarray) -> np.ndarray:
        out, own = np.zeros((len(at), 3), np.int64), at // BLOCK
        for b in np.unique(own):
            on = own == b
            out[on] = self.block(int(b))[at[on] - b * BLOCK]
        return out


class Columns:
    """Some columns of the blocks, indexed like an array by a row, a slice or an array of rows."""

    def __init__(self, blocks: Blocks, columns):
        self.blocks, self.columns = blocks, columns

    def __len__(self):
        return len(self.blocks)

    def __getitem__(self, at):
        if isinstance(at, slice):
            start, stop, _ = at.indices(len(self.blocks))
            return self.blocks.rows(start, max(start, stop))[:, self.columns]
        if isinstance(at, (int, np.integer)):
            return self.blocks.block(int(at) // BLOCK)[int(at) % BLOCK, self.columns]
        return self.blocks.take(np.asarray(at, np.int64))[:, self.columns]


class StoredTree(PageTree):
    def __init__(self, files: list[tuple[str, int]], leaves: np.ndarray, fanout: int):
        self.blocks, self.fanout = Blocks(files), fanout
        self.ids, self.xy = Columns(self.blocks, 0), Columns(self.blocks, slice(1, 3))
        self.pack(leaves)

    def rows_of(self, ids: np.ndarray) -> np.ndarray:
        found = [a + np.flatnonzero(np.isin(self.ids[a : a + BLOCK], ids)) for a in range(0, len(self.blocks), BLOCK)]
        return np.concatenate(found or [np.zeros(0, np.int64)])


def written(rows: DataFrame) -> list[tuple[str, int]]:
    """Write the rows (id, x, y) as they lie in their partitions: (path, rows) of each file, in that order."""
    folder = new_path(rows.sparkSession, "points")

    def write(batches):
        n, path = 0, f"{folder}/{uuid.uuid4().hex}.i8"
        fs, inner = opened(path)
        fs.create_dir(inner.rsplit("/", 1)[0], recursive=True)
        with fs.open_output_stream(inner) as out:
            for batch in batches:
                out.write(np.stack([batch.column(c).to_numpy() for c in ("id", "x", "y")], 1).astype("<i8").tobytes())
                n += batch.num_rows
        yield pa.RecordBatch.from_pylist([{"part": TaskContext.get().partitionId(), "path": path, "n": n}])

    found = rows.mapInArrow(write, "part long, path string, n long").collect()
    return [(r["path"], r["n"]) for r in sorted(found, key=lambda r: r["part"])]


def store(points: DataFrame, low: tuple[int, int], fanout: int) -> StoredTree:
    """Sort the points (id, x, y) and write them; low: the least x and y."""
    spark = points.sparkSession

    def keyed(batches):
        for batch in batches:
            x, y = (batch.column(c).to_numpy() - v for c, v in zip(("x", "y"), low))
            yield pa.RecordBatch.from_arrays([pa.array(hilbert(x, y)), *[batch.column(c) for c in ("id", "x", "y")]], ["h", "id", "x", "y"])

    rows = points.select("id", "x", "y").mapInArrow(keyed, "h long, id long, x long, y long")
    files = written(rows.repartitionByRange("h", "id").sortWithinPartitions("h", "id"))
    blocks = Blocks(files)

    def boxes(batches):
        for batch in batches:
            for start in batch.column("start").to_pylist():
                xy = blocks.rows(start, min(start + fanout * step, len(blocks)))[:, 1:]
                cuts = np.arange(0, len(xy), fanout)
                own = np.c_[np.minimum.reduceat(xy, cuts), np.maximum.reduceat(xy, cuts)]
                yield pa.RecordBatch.from_pylist([{"start": start, "boxes": own.astype("<i8").tobytes()}])

    step = 1024  # leaves
    starts = spark.range(0, len(blocks), fanout * step).withColumnRenamed("id", "start")
    found = sorted(starts.mapInArrow(boxes, "start long, boxes binary").collect(), key=lambda r: r["start"])
    return StoredTree(files, np.concatenate([np.frombuffer(r["boxes"], np.int64).reshape(-1, 4) for r in found]), fanout)
