"""Bounded breadth-first search of a resident graph: many queries on an adjacency that fits a task."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.masks import mask_rows, words_of
from ..operators.graph import LabelGraph

#: Edge masks of a graph that one task holds, at 12 bytes each beside its vertices, whatever the width of a mask.
RESIDENT_EDGES = 20_000_000


class OutOfBudget(RuntimeError):
    """What a method must keep resident exceeds its memory."""


class Adjacency:
    """Edges by source, one row for each (edge, mask); ``mask`` has the distinct masks, as rows of words, and ``code`` the
    place there of each row's own."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, mask: np.ndarray, code: np.ndarray | None = None):
        if code is None:
            mask, code = np.unique(mask, axis=0, return_inverse=True) if len(mask) else (mask, np.zeros(0, np.int64))
        if (src[1:] < src[:-1]).any():
            order = np.argsort(src, kind="stable")
            src, dst, code = src[order], dst[order], code[order]
        self.names = np.union1d(src, dst)
        self.dst, self.mask, self.code = np.searchsorted(self.names, dst).astype(np.int32), mask, code.reshape(-1).astype(np.int32)
        self.start = np.searchsorted(src, self.names, "left")
        self.end = np.searchsorted(src, self.names, "right")

    @classmethod
    def of(cls, g: LabelGraph, limit: int = RESIDENT_EDGES) -> Adjacency:
        """On the driver: for small graphs."""
        p = check_resident(g, limit).edges.select("src", "dst", F.explode("phi").alias("mask")).toPandas()
        return cls(p["src"].to_numpy(np.int64), p["dst"].to_numpy(np.int64), mask_rows(p["mask"]))

    def index(self, vertices: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(self.names, vertices), max(len(self.names) - 1, 0))
        return at[self.names[at] == vertices] if len(self.names) else np.zeros(0, np.int64)

    def levels(self, seeds: np.ndarray, delta: int | np.ndarray):
        """Vertex positions first reached at distance 0, 1, 2, ... from the seeds within delta."""
        seen, able = np.zeros(len(self.names), bool), ~(self.mask & ~words_of(delta, self.mask.shape[1])).any(1)
        at = np.unique(self.index(seeds))
        while len(at):
            seen[at] = True
            yield at
            size = self.end[at] - self.start[at]
            rows = np.repeat(self.start[at] - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())
            to = self.dst[rows[able[self.code[rows]]]]
            at = np.unique(to[~seen[to]])

    def reach(self, seeds: np.ndarray, delta: int | np.ndarray) -> np.ndarray:
        """Ids reached, with the seeds, known here or not."""
        found = list(self.levels(seeds, delta))
        return np.unique(np.concatenate([seeds, *[self.names[x] for x in found]]))


def edge_masks(g: LabelGraph) -> int:
    return g.edges.agg(F.coalesce(F.sum(F.size("phi")), F.lit(0))).first()[0]


def check_resident(g: LabelGraph, limit: int = RESIDENT_EDGES) -> LabelGraph:
    """The graph, if a task can hold it."""
    if (n := edge_masks(g)) > limit:
        raise OutOfBudget(f"{n} edge masks; {limit} may be resident")
    return g


def _masks(column: pa.Array) -> np.ndarray:
    """A column of masks of either kind as a matrix of a row each."""
    if not pa.types.is_list(column.type):
        return column.to_numpy(zero_copy_only=False).astype(np.int64).reshape(-1, 1)
    width = int(pc.max(pc.list_value_length(column)).as_py() or 1)
    if pc.min(pc.list_value_length(column)).as_py() == width:
        return column.flatten().to_numpy(zero_copy_only=False).astype(np.int64).reshape(-1, width)
    return np.array([words_of(x, width) for x in column.to_pylist()], np.int64).reshape(-1, width)


class _Gathered:
    """Edge rows as they come, in the order of their sources, and an adjacency of them."""

    def __init__(self):
        self.parts, self.known = [], {}

    def add(self, src: np.ndarray, dst: np.ndarray, mask: np.ndarray) -> None:
        mask = np.ascontiguousarray(mask)
        kinds, own = np.unique(mask.view(np.dtype((np.void, 8 * mask.shape[1]))).reshape(-1), return_inverse=True)
        at = np.array([self.known.setdefault(x.tobytes(), len(self.known)) for x in kinds], np.int32)
        self.parts.append((src.copy(), dst.copy(), at[own]))

    def adjacency(self) -> Adjacency:
        mask = np.array([np.frombuffer(x, np.int64) for x in self.known], np.int64) if self.known else np.zeros((0, 1), np.int64)
        columns = [np.concatenate([np.zeros(0, np.int64), *(p[i] for p in self.parts)]) for i in range(3)]
        self.parts = []
        return Adjacency(columns[0], columns[1], mask, columns[2])


def in_task(g: LabelGraph, answer: Callable, schema: str, asked: DataFrame | None = None) -> DataFrame:
    """Frames that ``answer`` gives of a graph and of ``asked`` (qid, s, t, delta), if any, in a task that reads both: nothing
    passes the driver. It takes the adjacency and arrays qid, s, t and delta (a row of words each); callers check the size."""
    kind = g.edges.schema["phi"].dataType.elementType
    rows = g.edges.select(F.lit(0).alias("kind"), "src", "dst", F.explode("phi").alias("mask"), F.lit(0).cast("bigint").alias("qid"))
    if asked is not None:
        rows = rows.union(asked.select(F.lit(1), "s", "t", F.col("delta").cast(kind), "qid"))

    def work(batches):
        edges, waiting = _Gathered(), []
        for b in batches:
            n = int(np.searchsorted(b.column(0).to_numpy(), 1))
            src, dst, qid = (b.column(i).to_numpy() for i in (1, 2, 4))
            if n:
                edges.add(src[:n], dst[:n], _masks(b.column(3).slice(0, n)))
            if n < b.num_rows:
                waiting.append((qid[n:].copy(), src[n:].copy(), dst[n:].copy(), _masks(b.column(3).slice(n))))
        adjacency, width = edges.adjacency(), max((w[3].shape[1] for w in waiting), default=1)
        delta = [np.pad(w[3], ((0, 0), (0, width - w[3].shape[1]))) for w in waiting]
        table = [np.concatenate([np.zeros(0, np.int64), *(w[i] for w in waiting)]) for i in range(3)]
        for frame in answer(adjacency, *table, np.concatenate([np.zeros((0, width), np.int64), *delta])):
            yield pa.RecordBatch.from_pandas(frame, preserve_index=False)

    return rows.repartition(1).sortWithinPartitions("kind", "src").mapInArrow(work, schema)


def expand(seeds: DataFrame, g: LabelGraph) -> DataFrame:
    """(qid, v) reached from seeds (qid, v, delta), which are part of the result."""

    def answer(adjacency, qid, s, t, delta):
        order = np.argsort(qid, kind="stable")
        for part in np.split(order, np.flatnonzero(np.diff(qid[order])) + 1):
            if len(part):
                yield pd.DataFrame({"qid": qid[part[0]], "v": adjacency.reach(s[part], delta[part[0]])})

    return in_task(g, answer, "qid bigint, v bigint", seeds.select("qid", F.col("v").alias("s"), F.col("v").alias("t"), "delta"))
