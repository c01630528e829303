"""Independent sets of vertices: the greedy maximal set in ascending (degree, tie, id) order, and variants.

The greedy set of a fixed order is unique, so rounds that settle every vertex whose earlier neighbours are all settled
give the set of the sequential scan. Each round works on pairs of undecided vertices alone.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import release, settle, settle_measured
from .graph import LabelGraph, both_ways, degrees

#: What the scan in one task may hold: 16 bytes for each neighbour it may have to block. Beyond, rounds give the same set.
ONE_TASK_BYTES = 16 << 20
MAX_ROUNDS = 10_000


def visit_rank(g: LabelGraph, tie: str = "id", seed: int = 0) -> DataFrame:
    """(v, rank): a struct that orders vertices. tie: id, hash (few rounds where ids form chains) or random (no degree)."""
    mix = F.xxhash64("v", F.lit(seed))
    key = {"id": (F.col("deg"), F.col("v").alias("tie")), "hash": (F.col("deg"), mix.alias("tie")), "random": (F.lit(0).cast("bigint").alias("deg"), mix.alias("tie"))}[tie]
    return degrees(g).select("v", F.struct(*key, F.col("v").alias("id")).alias("rank"))


def orient(g: LabelGraph, rank: DataFrame) -> DataFrame:
    """(a, b): neighbouring vertices, the earlier one first, each pair once."""
    pairs = both_ways(g.edges).filter("v < nbr")
    ranked = pairs.join(rank.select("v", F.col("rank").alias("rv")), "v").join(rank.select(F.col("v").alias("nbr"), F.col("rank").alias("rn")), "nbr")
    first = F.col("rv") < F.col("rn")
    return ranked.select(F.when(first, F.col("v")).otherwise(F.col("nbr")).alias("a"), F.when(first, F.col("nbr")).otherwise(F.col("v")).alias("b"))


def oriented(g: LabelGraph, tie: str = "id", seed: int = 0) -> DataFrame:
    """What orient gives of visit_rank, as a table and from pairs alone: a rank follows from a vertex and the number of its
    pairs."""
    near = pairs = settle(g.edges.select(F.least("src", "dst").alias("v"), F.greatest("src", "dst").alias("nbr")).filter("v < nbr").distinct(), "neighbours")
    count = pairs.select("v").union(pairs.select("nbr")).groupBy("v").agg(F.count("*").alias("deg"))

    def order(v: str, deg: str) -> list:
        mix = F.xxhash64(v, F.lit(seed))
        return {"id": [F.col(deg), F.col(v)], "hash": [F.col(deg), mix, F.col(v)], "random": [mix, F.col(v)]}[tie]

    if tie != "random":
        count = settle(count, "degrees")
        pairs = pairs.join(count.withColumnRenamed("deg", "dv"), "v").join(count.select(F.col("v").alias("nbr"), F.col("deg").alias("dn")), "nbr")
    first = F.struct(*[c.alias(f"c{i}") for i, c in enumerate(order("v", "dv"))]) < F.struct(*[c.alias(f"c{i}") for i, c in enumerate(order("nbr", "dn"))])
    out = settle(pairs.select(F.when(first, F.col("v")).otherwise(F.col("nbr")).alias("a"), F.when(first, F.col("nbr")).otherwise(F.col("v")).alias("b")), "pairs")
    release(near, count)
    return out


def greedy_mis(g: LabelGraph, tie: str = "id", mode: str = "auto", fill_cap: int | None = None, seed: int = 0, edges: int | None = None) -> DataFrame:
    """(v): the greedy set. mode: rounds (distributed), forward (one task, chosen vertices telling their neighbours) or auto
    by the memory that a task would need. ``fill_cap`` leaves out vertices whose contraction would give more shortcuts; the
    set stays independent. ``edges``: how many there are, if known."""
    if mode == "forward" or (mode == "auto" and 32 * (g.edges.count() if edges is None else edges) <= ONE_TASK_BYTES):
        return _forward(g, tie, fill_cap, seed)
    pairs = oriented(g, tie, seed)
    allowed = g.vertices.select("v")
    if fill_cap is not None:
        allowed = settle(degrees(g).filter(F.col("d_in") * F.col("d_out") <= fill_cap).select("v"), "allowed")
        pairs = pairs.join(allowed.select(F.col("v").alias("a")), "a", "left_semi").join(allowed.select(F.col("v").alias("b")), "b", "left_semi").select("a", "b")
    return _rounds(pairs, allowed, 0 if mode == "rounds" else ONE_TASK_BYTES)


def luby_mis(g: LabelGraph, seed: int = 0) -> DataFrame:
    """Maximal set by hashed priorities instead of degrees."""
    return greedy_mis(g, tie="random", seed=seed)


def _rest_in_task(pairs: DataFrame) -> DataFrame:
    """(v): the set among the vertices of pairs that fit one task."""

    def work(batches):
        table = np.concatenate([np.zeros((2, 0), np.int64), *[np.stack([b.column(i).to_numpy() for i in (0, 1)]) for b in batches]], 1)
        names, at = np.unique(table, return_inverse=True)
        a, b = at.reshape(2, -1)
        chosen, settled = np.zeros(len(names), bool), np.zeros(len(names), bool)
        while not settled.all():
            waits = np.zeros(len(names), bool)
            waits[b] = True
            picked = ~settled & ~waits
            chosen |= picked
            settled |= picked
            settled[b[picked[a]]] = True
            live = ~(settled[a] | settled[b])
            a, b = a[live], b[live]
        yield pa.RecordBatch.from_arrays([pa.array(names[chosen])], names=["v"])

    return pairs.select("a", "b").repartition(1).mapInArrow(work, "v bigint")


def _rounds(pairs: DataFrame, vertices: DataFrame, in_task_bytes: int = 0) -> DataFrame:
    """The set by rounds over pairs (a, b), a earlier; what is left once its pairs fit one task is settled there."""
    chosen = vertices.join(pairs.select(F.col("a").alias("v")).union(pairs.select("b")).distinct(), "v", "left_anti")
    parts, left, round_ = [settle(chosen, "free")], pairs.select(F.col("a").alias("v")).union(pairs.select("b")).distinct(), 0
    while not pairs.isEmpty():
        round_ += 1
        if round_ > MAX_ROUNDS:
            raise RuntimeError("the set isn't settled; use tie='hash'")
        picked = left.join(pairs.select(F.col("b").alias("v")), "v", "left_anti")
        beaten = pairs.join(picked.select(F.col("v").alias("a")), "a", "left_semi").select(F.col("b").alias("v")).distinct()
        done = settle(picked.select("v", F.lit(True).alias("chosen")).union(beaten.select("v", F.lit(False))), "decided")
        parts.append(done.filter("chosen").select("v"))
        before = left, pairs
        left = settle(left.join(done, "v", "left_anti"), "undecided")
        pairs, seen = settle_measured(pairs.join(done.select(F.col("v").alias("a")), "a", "left_anti").join(done.select(F.col("v").alias("b")), "b", "left_anti").select("a", "b"), "pairs", F.count("*").alias("n"))
        release(*before)
        lonely = settle(left.join(pairs.select(F.col("a").alias("v")).union(pairs.select("b")).distinct(), "v", "left_anti"), "lonely")
        parts.append(lonely)
        left = left.join(lonely, "v", "left_anti")
        if 32 * seen["n"] <= in_task_bytes:
            parts.append(_rest_in_task(pairs))
            break
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return settle(out, "mis")


def _forward(g: LabelGraph, tie: str, fill_cap: int | None, seed: int) -> DataFrame:
    """The scan itself, in one job: vertices in order with their neighbours, each chosen one blocking these. For graphs
    within one task's memory."""
    one, zero = F.lit(1).cast("bigint"), F.lit(0).cast("bigint")
    ends = g.edges.select(F.col("src").alias("v"), F.col("dst").alias("nbr"), zero.alias("i"), one.alias("o")).union(g.edges.select("dst", "src", one, zero))
    own = ends.groupBy("v").agg(F.collect_set("nbr").alias("nbrs"), F.sum("i").alias("i"), F.sum("o").alias("o"))
    rows = g.vertices.join(own, "v", "left").withColumn("deg", F.coalesce(F.size("nbrs"), F.lit(0)))
    if fill_cap is not None:
        rows = rows.filter(F.coalesce(F.col("i") * F.col("o"), zero) <= fill_cap)
    mix = F.xxhash64("v", F.lit(seed))
    order = {"id": ["deg", "v"], "hash": ["deg", mix, "v"], "random": [mix, "v"]}[tie]

    def scan(batches):
        blocked: set[int] = set()
        for batch in batches:
            chosen = []
            for v, nbrs in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if v not in blocked:
                    chosen.append(v)
                    blocked.update(nbrs or ())
            yield pa.RecordBatch.from_arrays([pa.array(chosen, pa.int64())], names=["v"])

    return settle(rows.repartition(1).sortWithinPartitions(*order).select("v", "nbrs").mapInArrow(scan, "v bigint"), "mis")


def mis_violations(g: LabelGraph, mis: DataFrame) -> DataFrame:
    """One row: adjacent pairs within the set, and vertices outside it that have no neighbour in it."""
    near = both_ways(g.edges)
    inside = near.filter("v < nbr").join(mis.select("v"), "v", "left_semi").join(mis.select(F.col("v").alias("nbr")), "nbr", "left_semi")
    beside = near.join(mis.select(F.col("v").alias("nbr")), "nbr", "left_semi").select("v").distinct()
    loose = g.vertices.join(mis, "v", "left_anti").join(beside, "v", "left_anti")
    return inside.agg(F.count("*").alias("adjacent")).crossJoin(loose.agg(F.count("*").alias("not_covered")))


def greedy_bound(g: LabelGraph) -> DataFrame:
    """One row: largest degree D and the approximation factor (D + 1) / 3 of the greedy set on graphs of such degree."""
    return degrees(g).agg(F.max("deg").alias("d_max")).select("d_max", F.round((F.col("d_max") + 1) / 3, 6).alias("factor"))

