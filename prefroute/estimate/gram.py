"""Columns of the behaviours' Gram matrix, some at a time, from files of the user-behaviour matrix.

A task holds `CELLS` numbers at most (behaviours x columns) and reads the matrix some users at a time, so that neither the
matrix is in one place nor pairs of behaviours are made as rows."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow.parquet as pq
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from prefroute.session import materialise, opened

CELLS = 1 << 24
ROWS = 500_000  # entries of the matrix in a file
PAIRS = 1 << 16  # pairs of entries looked at together, so that they stay in cache


def read(path: str, columns: list[str] | None = None) -> list[np.ndarray]:
    with opened(path) as f:
        return [c.to_numpy() for c in pq.ParquetFile(f).read(columns).columns]


def users(files: list[str]) -> Iterator[tuple]:
    """A file's users, the start and end of each one's entries, and its columns."""
    for path in files:
        uid, *columns = read(path)
        if len(uid):
            starts = np.flatnonzero(np.diff(uid, prepend=-1))
            yield uid[starts], starts, np.append(starts[1:], len(uid)), columns


def by_user(df: DataFrame, entries: int) -> list[str]:
    """Files of df by user: all entries of a user are in one, in order."""
    parts = max(4 * df.sparkSession.sparkContext.defaultParallelism, -(-entries // ROWS))
    return sorted(materialise(df.repartition(parts, "uid").sortWithinPartitions("uid", "bid")).inputFiles())


def ways(norm: str, size: np.ndarray, bid, f, starts, ends) -> tuple[np.ndarray, np.ndarray]:
    """The entries' weights from user to behaviour and back; size is a behaviour's total, or its sum of squares."""
    if norm == "dot":
        return f, f
    if norm == "cosine":
        w = f / np.sqrt(size[bid])
        return w, w
    total = np.repeat(np.add.reduceat(f, starts), ends - starts)
    if norm == "shared":
        w = f / total
        return w, w
    if norm == "two_sided":
        return f / total, f / size[bid]
    if norm == "symmetric":
        w = f / np.sqrt(total * size[bid])
        return w, w
    raise ValueError(norm)


def paired(starts, ends, at) -> Iterator[tuple]:
    """Some of the entries `at` and their users, with all entries of the same user: their places, how many and where they begin."""
    own = np.searchsorted(starts, at, "right") - 1
    n = ends[own] - starts[own]
    upto = np.cumsum(n)
    low = 0
    while low < len(at):
        high = max(low + 1, int(np.searchsorted(upto, (upto[low - 1] if low else 0) + PAIRS, "right")))
        count = n[low:high]
        first = np.cumsum(count) - count
        yield at[low:high], own[low:high], np.arange(count.sum()) + np.repeat(starts[own[low:high]] - first, count), count, first
        low = high


def runs(starts, ends, entries: int = 16384) -> Iterator[tuple[int, int]]:
    """Runs of neighbouring users with about so many entries."""
    low = 0
    while low < len(starts):
        high = max(low + 1, int(np.searchsorted(ends, starts[low] + entries, "right")))
        yield low, high
        low = high


class Gram:
    """The matrix in files, and the blocks of columns that tasks make of it. With norm "cosine" no behaviour is like itself."""

    def __init__(self, files: list[str], norm: str, size: np.ndarray, cells: int | None = None):
        self.files, self.norm, self.size, self.behaviors = files, norm, size, len(size)
        self.width = max(1, min(self.behaviors, (cells or CELLS) // max(1, self.behaviors)))
        self.blocks = -(-self.behaviors // self.width)

    def read(self, low: int) -> Iterator[tuple]:
        """Users, starts, ends, behaviours, counts, weights there and back, and the entries inside the block from low, file by file."""
        for uid, starts, ends, (bid, f) in users(self.files):
            bid = bid.astype(np.int64)
            w, p = ways(self.norm, self.size, bid, f, starts, ends)
            yield uid, starts, ends, bid, f, w, p, np.flatnonzero((bid >= low) & (bid < low + self.width))

    def made(self, low: int) -> np.ndarray:
        """Behaviours x columns: sums over users of the weight back from a behaviour times that to the column."""
        width = min(self.width, self.behaviors - low)
        out = np.zeros((self.behaviors, width))
        flat = out.reshape(-1)
        for _, starts, ends, bid, _, w, p, inside in self.read(low):
            to = bid * width
            for at, _, each, n, _ in paired(starts, ends, inside):
                np.add.at(flat, to[each] + np.repeat(bid[at] - low, n), p[each] * np.repeat(w[at], n))
        if self.norm == "cosine":
            out[np.arange(low, low + width), np.arange(width)] = 0
        return out


def gram(ub: DataFrame, norm: str, cells: int | None = None, positive: bool = False) -> Gram | None:
    """None if positive and some count is not over zero."""
    size = F.col("f") * F.col("f") if norm in ("cosine", "dot") else F.col("f")
    t = ub.groupBy("bid").agg(F.sum(size).cast("double").alias("size"), F.count(F.lit(1)).alias("n"), F.min("f").alias("least")).toArrow()
    bid, sizes, n = (t.column(k).to_numpy() for k in range(3))
    if positive and len(bid) and not t.column(3).to_numpy().min() > 0:
        return None
    size = np.zeros(int(bid.max(initial=-1)) + 1)
    size[bid] = sizes
    return Gram(by_user(ub.select(F.col("uid").cast("bigint"), F.col("bid").cast("int"), F.col("f").cast("double")), int(n.sum())), norm, size, cells)


def over_blocks(ub: DataFrame, g: Gram, solve: Callable, schema: str) -> DataFrame:
    """solve(gram, first columns of its blocks) yields the frames of a task."""
    spark = ub.sparkSession
    shared = spark.sparkContext.broadcast(g)
    tasks = max(1, min(g.blocks, 2 * spark.sparkContext.defaultParallelism))

    def run(parts):
        yield from solve(shared.value, [k * shared.value.width for pdf in parts for k in pdf.id.tolist()])

    return spark.range(0, g.blocks, 1, tasks).mapInPandas(run, schema)
