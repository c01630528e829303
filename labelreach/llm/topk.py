"""Exact top-k inner products by block-at-a-time pruning.

Vectors become integers floor(scale * x). They are clustered over the whole table: range-partitioned by their best pivot,
then by a hash, so that a pivot of very many vectors is split too; each partition sorts its rows by pivot and cuts blocks
of ``BLOCK_ROWS``: ids, a forward index (the vectors themselves) and the largest and smallest value of every term.
A block's bound for a query is the sum over terms of the query's weight times the maximum (the minimum for a negative
weight). ``GROUP_BLOCKS`` blocks in a row are a group, and groups fall into at most ``CELLS`` cells.

A pilot of bounded size gives every query a floor for its kth score. The cells' term maxima, a bounded number, tell which
cells a query need be sent to. A task then reads the blocks of one group, which are sent once, and after them the group's
queries in batches: it takes each query's blocks by falling bound, scores them through the forward index, and leaves off
once the bound is below the kth score so far. The k best of each group are merged; window group limits keep k rows of a
query in each task before the shuffle.

Defined cases: vectors that are null or hold null or non-finite components, and rows with a null id, take no part;
shorter vectors count as filled up with zeros; rows with a query's id are its own and never its answers; of rows that
share an id one is the query, all are candidates for others; ties go to the smaller id; an empty table gives an empty
result; other columns don't travel. Components must stay under 2**62 / scale, scores within a long.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import settle

BLOCK_ROWS, GROUP_BLOCKS, CELLS = 64, 512, 2048
#: Pivots that the table is clustered by, and rows scored first for a floor; both are bounded samples chosen by hash.
PIVOTS, PILOT = 128, 2048


def to_matrix(vectors: pa.Array, dims: int, scale: float) -> np.ndarray:
    """Integer matrix of list values; the lists hold finite numbers."""
    size = np.diff(vectors.offsets.to_numpy())
    values = np.floor(np.asarray(vectors.flatten().to_numpy(zero_copy_only=False), np.float64) * scale).astype(np.int64)
    if len(size) and (size == dims).all():
        return values.reshape(len(size), dims)
    out = np.zeros((len(size), dims), np.int64)
    at = np.repeat(np.arange(len(size)), size)
    out[at, np.arange(len(values)) - np.repeat(np.cumsum(size) - size, size)] = values
    return out


def product(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Exact integer a @ b.T: in doubles where all sums stay under 2**53."""
    top = float(np.abs(a).max(initial=0)) * float(np.abs(b).max(initial=0)) * max(a.shape[1], 1)
    return (a.astype(np.float64) @ b.T.astype(np.float64)).astype(np.int64) if top < 2**53 else a @ b.T


def best_of(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k best columns of every row, ties to smaller ids. Absent entries have the id -1 and come last."""
    order = np.lexsort((ids, -scores), axis=-1)[:, :k]
    return np.take_along_axis(scores, order, 1), np.take_along_axis(ids, order, 1)


def bounds(queries: np.ndarray, upper: np.ndarray, lower: np.ndarray) -> np.ndarray:
    """The most that each query can score in each block."""
    return product(np.maximum(queries, 0), upper) + product(np.minimum(queries, 0), lower)


NONE = -(1 << 62)


class Search:
    """Running k best of a chunk of queries."""

    def __init__(self, ids: np.ndarray, matrix: np.ndarray, floor: np.ndarray, k: int):
        self.ids, self.matrix, self.k, self.floor = ids, matrix, k, floor
        self.scores, self.found = np.full((len(ids), k), NONE, np.int64), np.full((len(ids), k), np.iinfo(np.int64).max, np.int64)
        self.real, self.top, self.scored = matrix.astype(np.float64), float(np.abs(matrix).max(initial=0)), 0

    def limit(self, rows=slice(None)) -> np.ndarray:
        return np.maximum(self.scores[rows, -1], self.floor[rows])

    def score(self, rows: np.ndarray, ids: np.ndarray, vectors: np.ndarray) -> None:
        if self.top * float(np.abs(vectors).max(initial=0)) * max(vectors.shape[1], 1) < 2**53:  # exact in doubles
            got = (self.real[rows] @ vectors.T.astype(np.float64)).astype(np.int64)
        else:
            got = self.matrix[rows] @ vectors.T
        got[self.ids[rows][:, None] == ids[None, :]] = NONE
        self.scored += got.size
        hopeful = got.max(1, initial=NONE) >= self.limit(rows)
        rows, got = rows[hopeful], got[hopeful]
        if len(rows):
            names = np.broadcast_to(ids, got.shape)
            self.scores[rows], self.found[rows] = best_of(np.hstack([self.scores[rows], got]), np.hstack([self.found[rows], names]), self.k)

    def run(self, blocks: list[tuple[np.ndarray, np.ndarray]], upper: np.ndarray, lower: np.ndarray) -> None:
        """blocks: ids and vectors; upper and lower: a row of term maxima and minima for each. Every query takes its blocks
        by falling bound, a few more each turn, and leaves once a bound is below its limit; queries that take one block in
        the same turn are scored together, if the block's bound still passes."""
        bound = bounds(self.matrix, upper, lower)
        order = np.argsort(-bound, axis=1, kind="stable")
        live, at, width = np.arange(len(self.ids)), 0, 1
        while at < len(blocks):
            live = live[bound[live, order[live, at]] >= self.limit(live)]
            if not len(live):
                break
            chosen = order[live, at : at + width]
            block, row = chosen.ravel(), np.repeat(live, chosen.shape[1])
            by = np.argsort(block, kind="stable")
            for part in np.split(by, np.flatnonzero(np.diff(block[by])) + 1):
                rows, b = row[part], block[part[0]]
                rows = rows[bound[rows, b] >= self.limit(rows)]
                if len(rows):
                    self.score(rows, *blocks[b])
            at, width = at + width, min(2 * width, 64)


def usable(vectors: DataFrame, id_col: str, vector: str) -> DataFrame:
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))
    return vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector).cast("array<double>").alias("vector")).filter(F.col("vec_id").isNotNull() & F.col("vector").isNotNull() & F.forall("vector", finite))


def exact_topk(vectors: DataFrame, is_query: Column, k: int = 20, scale: float = 64.0, id_col: str = "vec_id", vector: str = "embedding", stats: bool = False) -> DataFrame:
    """(query_id, rank, vec_id, score): the k best rows for each row that ``is_query`` (over vec_id) holds for. ``stats``:
    instead (groups, met, scored), one row: groups that queries were sent to, rows in these, and rows scored there."""
    rows = usable(vectors, id_col, vector)
    facts = rows.agg(F.max(F.size("vector")).alias("dims"), F.count("*").alias("n")).first()
    dims, n = facts["dims"] or 0, facts["n"]
    sample = pa.Table.from_pandas(rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(PILOT).toPandas())
    pilot_ids = np.array(sample.column("vec_id").to_pylist(), np.int64)
    pilot = to_matrix(sample.column("vector").combine_chunks().cast(pa.list_(pa.float64())), dims, scale) if len(pilot_ids) else np.zeros((0, dims), np.int64)
    pivots = pilot[:PIVOTS]
    spark = vectors.sparkSession

    def nearest(batches):
        for b in batches:
            matrix = to_matrix(b.column(1), dims, scale)
            best = product(matrix, pivots).argmax(1) if len(pivots) else np.zeros(len(matrix), np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), packed(matrix), pa.array(best.astype(np.int32))], names=["vec_id", "body", "pivot"])

    def packed(matrix: np.ndarray) -> pa.Array:
        return pa.array([r.tobytes() for r in np.ascontiguousarray(matrix)], pa.binary())

    def cut(batches):
        task, number, held, ids, bodies = TaskContext.get().partitionId(), 0, 0, [], []

        def block():
            nonlocal number
            name, body = np.concatenate(ids), np.vstack(bodies)
            for i in range(0, len(name), BLOCK_ROWS):
                part = body[i : i + BLOCK_ROWS]
                yield (task << 32) + number // GROUP_BLOCKS, name[i : i + BLOCK_ROWS].tobytes(), part.tobytes(), part.max(0).tobytes(), part.min(0).tobytes()
                number += 1

        def batch(made):
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*made, strict=True), [pa.int64(), *[pa.binary()] * 4], strict=True)], names=["part", "ids", "body", "upper", "lower"])

        for b in batches:
            if b.num_rows:
                ids.append(b.column(0).to_numpy())
                bodies.append(np.frombuffer(b"".join(b.column(1).to_pylist()), np.int64).reshape(b.num_rows, dims))
                held += b.num_rows
            if held >= 8192:  # whole blocks go, the rest waits for its neighbours
                name, body, whole = np.concatenate(ids), np.vstack(bodies), held // BLOCK_ROWS * BLOCK_ROWS
                ids, bodies = [name[:whole]], [body[:whole]]
                yield batch(list(block()))
                ids, bodies, held = [name[whole:]], [body[whole:]], held - whole
        if held:
            yield batch(list(block()))

    near = rows.mapInArrow(nearest, "vec_id long, body binary, pivot int")
    # As many partitions as give each some groups; every one of them is cut by itself.
    pieces = max(1, min(4096, math.ceil(n / (4 * BLOCK_ROWS * GROUP_BLOCKS))), min(int(spark.conf.get("spark.sql.shuffle.partitions")), math.ceil(n / (4 * BLOCK_ROWS))))
    spread = near.withColumn("mix", F.xxhash64("vec_id")).repartitionByRange(pieces, "pivot", "mix").sortWithinPartitions("pivot", "mix")
    blocks = settle(spread.select("vec_id", "body").mapInArrow(cut, "part long, ids binary, body binary, upper binary, lower binary"), "blocks")
    parts = blocks.select("part").distinct()

    # Cells: groups by a hash of no more than CELLS values; their term maxima are what the driver holds, CELLS rows at most.
    cell = F.pmod(F.xxhash64("part"), F.lit(CELLS)).cast("int")

    def widest(batches):
        top: dict = {}
        for b in batches:
            for c, u, w in zip(*[x.to_pylist() for x in b.columns], strict=True):
                u, w = np.frombuffer(u, np.int64), np.frombuffer(w, np.int64)
                held = top.get(c)
                top[c] = (u, w) if held is None else (np.maximum(held[0], u), np.minimum(held[1], w))
        yield pa.RecordBatch.from_arrays([pa.array(list(top), pa.int32()), pa.array([x.tobytes() for x, _ in top.values()], pa.binary()), pa.array([x.tobytes() for _, x in top.values()], pa.binary())], names=["cell", "upper", "lower"])

    wide = blocks.select(cell.alias("cell"), "upper", "lower").mapInArrow(widest, "cell int, upper binary, lower binary")
    top: dict = {}
    for r in wide.repartition(min(pieces, 64), "cell").sortWithinPartitions("cell").mapInArrow(widest, "cell int, upper binary, lower binary").toLocalIterator():
        top[r["cell"]] = (np.frombuffer(r["upper"], np.int64), np.frombuffer(r["lower"], np.int64))
    cells = np.array(sorted(top), np.int32)
    cell_upper, cell_lower = (np.vstack([top[c][i] for c in cells.tolist()]) if top else np.zeros((0, dims), np.int64) for i in (0, 1))

    def floors(batches):
        """Queries with a floor from the pilot and the cells that may hold better rows."""
        for b in batches:
            if not b.num_rows:
                continue
            every, whole = b.column(0).to_numpy(), to_matrix(b.column(1), dims, scale)
            for i in range(0, len(every), 512):
                ids, matrix = every[i : i + 512], whole[i : i + 512]
                start = Search(ids, matrix, np.full(len(ids), NONE), k)
                if len(pilot_ids):
                    start.score(np.arange(len(ids)), pilot_ids, pilot)
                floor = start.limit()
                able = bounds(matrix, cell_upper, cell_lower) >= floor[:, None]
                yield pa.RecordBatch.from_arrays([pa.array(ids), packed(matrix), pa.array(floor), pa.array([cells[a].tolist() for a in able], pa.list_(pa.int32()))], names=["vec_id", "body", "floor", "cells"])

    asked = settle(rows.filter(is_query).dropDuplicates(["vec_id"]).mapInArrow(floors, "vec_id long, body binary, floor long, cells array<int>"), "queries")
    none = lambda t: F.lit(None).cast(t)
    sent = asked.select("vec_id", "body", "floor", F.explode("cells").alias("cell")).join(parts.withColumn("cell", cell), "cell")
    both = blocks.select("part", F.lit(0).alias("kind"), "ids", "body", "upper", "lower", none("long").alias("vec_id"), none("long").alias("floor")).unionByName(
        sent.select("part", F.lit(1).alias("kind"), none("binary").alias("ids"), "body", none("binary").alias("upper"), none("binary").alias("lower"), "vec_id", "floor")
    )

    def answer(batches):
        part, held, ready = None, [], None
        for b in batches:
            parts, kinds = b.column(0).to_numpy(), b.column(1).to_numpy()
            cuts = np.flatnonzero((np.diff(parts) != 0) | (np.diff(kinds) != 0)) + 1
            for i, j in zip([0, *cuts.tolist()], [*cuts.tolist(), b.num_rows], strict=True):
                if i == j:
                    continue
                if parts[i] != part:
                    part, held, ready = parts[i], [], None
                some = b.slice(i, j - i)
                if kinds[i] == 0:
                    held += list(zip(*[some.column(c).to_pylist() for c in (2, 3, 4, 5)], strict=True))
                    continue
                if ready is None:
                    members = [np.frombuffer(x[0], np.int64) for x in held]
                    ready = [(m, np.frombuffer(x[1], np.int64).reshape(len(m), dims)) for m, x in zip(members, held, strict=True)], *(np.vstack([np.frombuffer(x[c], np.int64) for x in held]) for c in (2, 3))
                ids = some.column(6).to_numpy()
                matrix = np.frombuffer(b"".join(some.column(3).to_pylist()), np.int64).reshape(len(ids), dims)
                search = Search(ids, matrix, some.column(7).to_numpy(), k)
                search.run(*ready)
                if stats:
                    yield pa.RecordBatch.from_arrays([pa.array([len(ids)]), pa.array([len(ids) * sum(len(m) for m, _ in ready[0])]), pa.array([search.scored])], names=["groups", "met", "scored"])
                    continue
                have = (search.scores > NONE) & (search.scores >= search.floor[:, None])
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(ids, have.sum(1))), pa.array(search.found[have]), pa.array(search.scores[have])], names=["query_id", "vec_id", "score"])

    ordered = both.repartition("part").sortWithinPartitions("part", "kind", "vec_id")
    if stats:
        return ordered.mapInArrow(answer, "groups long, met long, scored long").groupBy().sum().toDF("groups", "met", "scored")
    near = ordered.mapInArrow(answer, "query_id long, vec_id long, score long")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return near.withColumn("rank", rank).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def oracle(k: int = 20, every: int = 20, scale: int = 64) -> str:
    """DuckDB SQL: all scores of all queries."""
    return f"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor({scale} * x::DOUBLE)::BIGINT) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_sum(list_transform(range(1, len(q.e) + 1), lambda i: q.e[i] * c.e[i]))::BIGINT AS score
  FROM v q JOIN v c ON q.vec_id % {every} = 0 AND c.vec_id <> q.vec_id)
SELECT query_id, rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INT AS rank FROM s) WHERE rank <= {k}"""
