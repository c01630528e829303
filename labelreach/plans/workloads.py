"""Experiment workloads: deterministic query groups, and runs of all methods over them.

Queries are chosen by integer mixing of vertex ranks, so that SQL finds the same ones. Each run_* function gives rows of
measures; timings are in them for reports and are left out of compared results.
"""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.masks import admits, whole
from ..operators.graph import LabelGraph
from ..storage import settle
from . import baselines, cost
from .hierarchy import Hierarchy, Options, build_index
from .search import OutOfBudget, check_resident, in_task
from .sweep import reach_batch

LIMIT_SECONDS = 10_000


def numbered(g: LabelGraph) -> DataFrame:
    """(v, r): vertices with an edge, numbered by id from 0. For query generation on test-sized graphs."""
    ends = g.edges.select(F.col("src").alias("v")).union(g.edges.select("dst")).distinct()
    return ends.select("v", (F.row_number().over(Window.orderBy("v")) - 1).cast("bigint").alias("r"))


def mixed_queries(g: LabelGraph, count: int, labels: int, width: int = 4) -> DataFrame:
    """(qid, s, t, delta): ends by mixing of ranks, delta of ``width`` labels in a row from qid on, in a ring."""
    v = settle(numbered(g), "numbered")
    n = max(v.count(), 1)
    q = g.edges.sparkSession.range(count).select(F.col("id").alias("qid"), F.pmod(7919 * F.col("id") + 13, F.lit(n)).alias("rs"), F.pmod(104729 * F.col("id") + 7, F.lit(n)).alias("rt"))
    bits = [F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod(F.col("qid") + i, F.lit(labels)).cast("int")) for i in range(min(width, labels))]
    delta = bits[0]
    for b in bits[1:]:
        delta = delta.bitwiseOR(b)
    q = q.join(v.select(F.col("r").alias("rs"), F.col("v").alias("s")), "rs").join(v.select(F.col("r").alias("rt"), F.col("v").alias("t")), "rt")
    return q.select("qid", "s", "t", delta.alias("delta"))


def queries_sql(count: int, labels: int, width: int = 4) -> str:
    """DuckDB twin of mixed_queries over ``e(src, dst, mask)``: subqueries vtx and q."""
    delta = " | ".join(f"(1::BIGINT << ((x + {i}) % {labels})::INT)" for i in range(min(width, labels)))
    return f"""vtx AS (SELECT v, row_number() OVER (ORDER BY v) - 1 AS r FROM (SELECT src AS v FROM e UNION SELECT dst FROM e)),
q AS (SELECT x AS qid, a.v AS s, b.v AS t, ({delta})::BIGINT AS delta FROM (SELECT unnest(range({count})) AS x)
  JOIN vtx a ON a.r = (7919 * x + 13) % (SELECT count(*) FROM vtx) JOIN vtx b ON b.r = (104729 * x + 7) % (SELECT count(*) FROM vtx))"""


def by_distance(g: LabelGraph, labels: int, groups: tuple[int, ...] = (2, 4, 6, 8, 10), count: int = 100, width: int = 4, bounded: bool = False) -> DataFrame:
    """(qid, s, t, delta, distance): pairs at plain distance, any labels; several sources, targets in id order. ``bounded``:
    pairs at that distance over the labels of their delta, so that every query is positive. A group has fewer than
    ``count`` queries where the graph has no more such pairs."""
    every, ring = (1 << 62) - 1, lambda q: sum({1 << ((q + k) % labels) for k in range(min(width, labels))})

    def choose(adjacency, *_):
        n, rows, need = len(adjacency.names), [], {d: count for d in groups}
        for i in range(n):
            if not any(need.values()):
                break
            s = int(adjacency.names[(7919 * i + 13) % n])
            for d, at in enumerate(adjacency.levels(np.array([s], np.int64), ring(i) if bounded else every)):
                if d > max(groups):
                    break
                for t in at[: min(4, need.get(d, 0))].tolist():
                    rows.append((len(rows), s, int(adjacency.names[t]), ring(i if bounded else len(rows)), d))
                    need[d] -= 1
        yield chosen(rows, "distance")

    return in_task(check_resident(g), choose, "qid bigint, s bigint, t bigint, delta bigint, distance int")


def chosen(rows: list[tuple], by: str) -> pd.DataFrame:
    return pd.DataFrame(rows, columns=["qid", "s", "t", "delta", by]).astype("int64").astype({by: "int32"})


def by_labels(g: LabelGraph, labels: int, sizes: tuple[int, ...] = (2, 4, 6, 8), count: int = 100, steps: int = 12) -> DataFrame:
    """(qid, s, t, delta, size): positive queries by walking from s and collecting labels up to a size."""
    def choose(adjacency, *_):
        n, rows = len(adjacency.names), []
        for size in sizes if n else ():
            made, i = 0, 0
            while made < count and i < 50 * count:
                at, mask = (7919 * i + 13) % n, 0
                s = at
                for k in range(steps):
                    ways = range(int(adjacency.start[at]), int(adjacency.end[at]))
                    able = [w for w in ways if bin(mask | whole(adjacency.mask[adjacency.code[w]])).count("1") <= size]
                    if not able:
                        break
                    w = able[(31 * i + k) % len(able)]
                    at, mask = int(adjacency.dst[w]), mask | whole(adjacency.mask[adjacency.code[w]])
                i += 1
                if at == s:
                    continue
                for b in range(labels):
                    if bin(mask).count("1") < min(size, labels):
                        mask |= 1 << b
                rows.append((len(rows), int(adjacency.names[s]), int(adjacency.names[at]), mask, size))
                made += 1
        yield chosen(rows, "size")

    return in_task(check_resident(g), choose, "qid bigint, s bigint, t bigint, delta bigint, size int")


def run_methods(g: LabelGraph, h: Hierarchy, queries: DataFrame, group: str, memory: int = 1 << 21, methods: tuple[str, ...] = ("sweep", "external", "semi_external", "two_hop")) -> list[dict]:
    """A row for each method: group, method, queries, seconds a query, modelled blocks, status, positives."""
    out = []
    n = queries.count()
    # Searches scan the edges that some query admits, and keep what they visit.
    admitted = g.edges.join(F.broadcast(queries.select("delta").distinct()), admits(F.col("phi"), F.col("delta")), "left_semi")
    size = admitted.agg(F.coalesce(F.sum(16 + 8 * F.size("phi")), F.lit(0))).first()[0]
    for m in methods:
        began, status, blocks, answers = time.perf_counter(), "ok", 0, None
        try:
            if m == "sweep":
                answers, blocks = reach_batch(h, queries), cost.sweep_blocks(h)
            elif m == "external":
                answers, run = baselines.external_bfs(g, queries, time_limit=LIMIT_SECONDS)
                status, blocks = run.status, cost.external_blocks(run.rounds, size, run.visited, memory)
            elif m == "semi_external":
                answers, run = baselines.semi_external_bfs(g, queries)
                status, blocks = run.status, cost.semi_external_blocks(run.rounds, size)
            else:
                answers = baselines.HubLabels.build(g, memory).query(queries)
        except OutOfBudget:
            status = "over_memory"
        positives = answers.filter("reachable").count() if answers is not None else None
        out.append({"group": group, "method": m, "queries": n, "seconds": (time.perf_counter() - began) / max(n, 1), "blocks": blocks, "status": status, "positives": positives})
    return out


def run_distance(g: LabelGraph, labels: int, options: Options | None = None, count: int = 100) -> list[dict]:
    """Time and blocks of every method by distance, over positive queries."""
    h, q = build_index(g, options=options), settle(by_distance(g, labels, count=count, bounded=True), "by-distance")
    return [r for d in (2, 4, 6, 8, 10) for r in run_methods(g, h, q.filter(F.col("distance") == d), f"distance {d}")]


def run_labels(g: LabelGraph, labels: int, options: Options | None = None, count: int = 100) -> list[dict]:
    """Time and blocks of every method by size of delta, positive queries."""
    h, q = build_index(g, options=options), settle(by_labels(g, labels, count=count), "by-labels")
    return [r for s in (2, 4, 6, 8) for r in run_methods(g, h, q.filter(F.col("size") == s), f"labels {s}")]


def run_memory(g: LabelGraph, labels: int, count: int = 100, fractions: tuple[float, ...] = (1 / 16, 1 / 8, 1 / 4, 1 / 2)) -> list[dict]:
    """Time of the sweep and the disk searches by memory: one build to the smallest budget holds the indexes of all."""
    size = g.edges.agg(F.sum(16 + 8 * F.size("phi"))).first()[0] or 0
    q = settle(mixed_queries(g, count, labels), "by-memory")
    full = build_index(g, int(size * min(fractions)))
    return [r | {"budget": int(size * f), "k": h.k, "stopped": h.stopped} for f in fractions for h in [full.at_budget(int(size * f))] for r in run_methods(g, h, q, f"memory {f:g}", methods=("sweep", "external", "semi_external"))]


def run_build(g: LabelGraph, layers: int = 7, **options) -> list[dict]:
    """Size of the graph after each round, and seconds."""
    return build_index(g, 0, max_layers=layers, min_shrink=-1e9, **options).trace_rows
