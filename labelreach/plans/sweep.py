"""Queries on the layered index.

A batch of bounded-reach queries shares one pass over the up file in rising layer order, a search of the core, and one
pass over the down file in falling order. Along an up row the layer strictly rises, so one pass settles every chain of
them. The down pass starts from everything reached, as the highest vertex of a path may lie below the core.

Special cases: s = t holds for any delta; an unknown s or t reaches nothing but itself; an empty delta admits no edge;
with no layers the core search is all.
"""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.masks import algebra, is_wide, whole
from ..operators.graph import LabelGraph, label_mask
from ..storage import settle
from .hierarchy import Hierarchy
from .search import RESIDENT_EDGES, Adjacency, edge_masks, expand


def _hop(reached: DataFrame, rows: DataFrame, near: str = "src", far: str = "dst") -> DataFrame:
    """(qid, v, delta) one admitted edge on."""
    step = reached.join(rows.select(F.col(near).alias("v"), F.col(far).alias("to"), "phi"), "v")
    return step.filter(algebra(rows).admits(F.col("phi"), F.col("delta"))).select("qid", F.col("to").alias("v"), "delta")


def spread(reached: DataFrame, edges: DataFrame) -> DataFrame:
    """Everything reached over edges of any size, level by level with tables between: for cores beyond one task."""
    front = reached
    while not front.isEmpty():
        front = settle(_hop(front, edges).distinct().join(reached.select("qid", "v"), ["qid", "v"], "left_anti").select("qid", "v", "delta"), "front")
        reached = settle(reached.union(front), "reached")
    return reached


def core_reach(core: LabelGraph, seeds: DataFrame, resident: int = RESIDENT_EDGES) -> DataFrame:
    """(qid, v, delta) reached from seeds (qid, v, delta) over core edges; the seeds are part of it."""
    if edge_masks(core) > resident:
        return spread(seeds, core.edges)
    # Seeds outside the core stay as they are; only those within it are grouped.
    inside = seeds.join(core.vertices, "v", "left_semi")
    deltas = seeds.select("qid", "delta").distinct()
    found = expand(inside.select("qid", "v", "delta"), core).join(deltas, "qid").select("qid", "v", "delta")
    return seeds.select("qid", "v", "delta").union(found).distinct()


def reached_by(h: Hierarchy, queries: DataFrame, with_target: bool = True, prune_layers: bool = True) -> DataFrame:
    """(qid, v, delta) met by the sweep. What a layer adds is written once and never again; queries that have met their
    target leave before the core and before the down file."""
    start = queries.select("qid", F.col("s").alias("v"), "delta")
    lo_up, lo_down = 0, 0
    if prune_layers and h.k:
        # Layers below those of the sources, or of the targets, hold no row that can matter.
        ends = queries.select(F.col("s").alias("v"), F.lit("s").alias("end")).union(queries.select("t", F.lit("t"))) if with_target else queries.select(F.col("s").alias("v"), F.lit("s").alias("end"))
        lows = {r["end"]: r["low"] for r in ends.join(h.layers, "v").groupBy("end").agg(F.min("layer").alias("low")).collect()}
        lo_up, lo_down = lows.get("s", h.k), (lows.get("t", h.k) if with_target else 0)
    target = queries.select("qid", F.col("t").alias("v"))
    met = lambda r: r.join(target, ["qid", "v"], "left_semi").select("qid", "v", "delta")

    def grown(reached: DataFrame, rows: DataFrame, label: str) -> DataFrame:
        new = _hop(reached, rows).distinct().join(reached.select("qid", "v"), ["qid", "v"], "left_anti").select("qid", "v", "delta")
        return reached.union(settle(new, label))

    def left(reached: DataFrame, hits: list[DataFrame]) -> DataFrame:
        """What is reached for queries still open; those that end are added to ``hits``."""
        if not with_target:
            return reached
        hits.append(settle(met(reached), "met"))
        return reached.join(hits[-1].select("qid"), "qid", "left_anti").select("qid", "v", "delta")

    hits: list[DataFrame] = []
    reached = start.distinct()
    for i in range(lo_up, h.k):
        reached = grown(reached, h.up.filter(F.col("layer") == i), "up")
    reached = settle(core_reach(h.core, left(reached, hits)), "core")
    if with_target:
        reached = settle(left(reached, hits), "open")
    for i in reversed(range(lo_down, h.k)):
        reached = grown(reached, h.down.filter(F.col("layer") == i), "down")
    for x in hits:
        reached = reached.union(x)
    return reached


def answers_of(queries: DataFrame, reached: DataFrame) -> DataFrame:
    hits = reached.join(queries.select("qid", F.col("t").alias("v")), ["qid", "v"], "left_semi").select("qid", F.lit(True).alias("hit")).distinct()
    return queries.join(hits, "qid", "left").select("qid", "s", "t", "delta", (F.coalesce("hit", F.lit(False)) | (F.col("s") == F.col("t"))).alias("reachable"))


def reach_batch(h: Hierarchy, queries: DataFrame, mode: str = "layers", prune_layers: bool = True) -> DataFrame:
    """(qid, s, t, delta, reachable). mode: layers, single_pass or cones."""
    queries = settle(queries.select("qid", "s", "t", "delta"), "queries")
    if mode == "single_pass":
        return answers_of(queries, _single_pass(h, queries))
    if mode == "cones":
        return answers_of(queries, _cones(h, queries))
    return answers_of(queries, reached_by(h, queries, True, prune_layers))


def _single_pass(h: Hierarchy, queries: DataFrame) -> DataFrame:
    """(qid, v): the literal form, one ordered stream over up file, core and down file in one task with a set for each
    query. For indexes that one task can stream."""
    waiting = [(r["qid"], r["s"], r["delta"]) for r in queries.collect()]
    core = Adjacency.of(h.core)
    up = h.up.select(F.lit(0).alias("phase"), F.col("layer").alias("pos"), "src", "dst", "phi")
    middle = h.spark.range(1).select(F.lit(1).alias("phase"), F.lit(0).alias("pos"), F.lit(None).cast("bigint").alias("src"), F.lit(None).cast("bigint").alias("dst"), F.array().cast(h.phi_type).alias("phi"))
    down = h.down.select(F.lit(2).alias("phase"), (-F.col("layer")).alias("pos"), "src", "dst", "phi")

    def stream(batches):
        sets = {q: {s} for q, s, _ in waiting}
        for f in batches:
            for phase, src, dst, phi in zip(f["phase"], f["src"], f["dst"], f["phi"], strict=True):
                masks = [whole(x) for x in phi]
                if phase == 1:
                    for q, _, delta in waiting:
                        sets[q].update(core.reach(np.array(sorted(sets[q]), np.int64), delta).tolist())
                    continue
                for q, _, delta in waiting:
                    if src in sets[q] and any(x & ~whole(delta) == 0 for x in masks):
                        sets[q].add(int(dst))
        yield pd.DataFrame([(q, v) for q, s in sets.items() for v in s], columns=["qid", "v"]).astype("int64")

    one = up.union(middle).union(down).repartition(1).sortWithinPartitions("phase", "pos", "src", "dst")
    return one.mapInPandas(stream, "qid bigint, v bigint")


def _cones(h: Hierarchy, queries: DataFrame) -> DataFrame:
    """(qid, t) of queries whose forward cone from s and backward cone from t meet, below the core or through it."""
    ahead = queries.select("qid", F.col("s").alias("v"), "delta")
    back = queries.select("qid", F.col("t").alias("v"), "delta")
    for i in range(h.k):
        ahead = settle(ahead.union(_hop(ahead, h.up.filter(F.col("layer") == i))).distinct(), "ahead")
        back = settle(back.union(_hop(back, h.down.filter(F.col("layer") == i), "dst", "src")).distinct(), "back")
    through = core_reach(h.core, ahead)
    meet = through.join(back.select("qid", "v"), ["qid", "v"], "left_semi").select("qid").distinct()
    return queries.join(meet, "qid", "left_semi").select("qid", F.col("t").alias("v"))


def every_label(h: Hierarchy) -> int | list[int]:
    """The mask that admits every edge of an index."""
    word = (1 << 62) - 1
    if not is_wide(h.core.edges):
        return word
    width = h.core.edges.select("phi").union(h.up.select("phi")).union(h.down.select("phi")).select(F.size(F.col("phi")[0])).first()
    return [word] * (width[0] if width else 1)


def reach(h: Hierarchy, s: int, t: int, delta: int | list[int] | None) -> bool:
    """One query; delta None admits every label."""
    delta = every_label(h) if delta is None else delta
    one = h.spark.createDataFrame([(0, s, t, delta)], f"qid bigint, s bigint, t bigint, delta {'bigint' if isinstance(delta, int) else 'array<bigint>'}")
    return bool(reach_batch(h, one).first()["reachable"])


def reach_set(h: Hierarchy, queries: DataFrame) -> DataFrame:
    """(qid, v): every vertex that s of (qid, s, delta) reaches, s included."""
    return reached_by(h, queries.withColumn("t", F.col("s")), with_target=False).select("qid", "v").distinct()


def expression_mask(expression: str, codes: DataFrame) -> int | list[int]:
    """Mask of an alternation under a star, as in (a|b|c)*. Labels that aren't in the graph are left out."""
    m = re.fullmatch(r"\s*\(?\s*([^()*]*?)\s*\)?\s*\*\s*", expression)
    if not m:
        raise ValueError(f"not an alternation under a star: {expression!r}")
    wanted = [x.strip() for x in m[1].split("|") if x.strip()]
    return label_mask(codes, wanted)


def reach_expr(h: Hierarchy, codes: DataFrame, s: int, t: int, expression: str) -> bool:
    return reach(h, s, t, expression_mask(expression, codes))


def frontier(g: LabelGraph, s: int) -> DataFrame:
    """(t, phi): minimal masks from s to every vertex it reaches, t <> s, by rounds over changed vertices."""
    masks = algebra(g.edges)
    known = settle(g.edges.filter(F.col("src") == s).select(F.col("dst").alias("t"), "phi"), "frontier")
    front = known
    while not front.isEmpty():
        step = front.join(g.edges.select(F.col("src").alias("t"), F.col("dst").alias("to"), F.col("phi").alias("p")), "t").filter(F.col("to") != s).select(F.col("to").alias("t"), masks.cross(F.col("phi"), F.col("p")).alias("phi"))
        merged = settle(known.union(step).groupBy("t").agg(masks.merge_agg(F.col("phi")).alias("phi")), "frontier")
        front = settle(merged.join(known.select("t", F.col("phi").alias("old")), "t", "left").filter("NOT (phi <=> old)").select("t", "phi"), "front")
        known = merged
    return known
