"""Pruning: an edge goes when a two-hop detour covers all its masks.

Deleting all dominated edges at once loses paths, since two of them may justify each other. In a round an edge is
deleted only if some detour's two edges are each no candidate, or later in a fixed order. Then the deleted edges can be
put back from last to first, each having a living detour, so no bounded reach is lost; the earliest candidate always
goes, so rounds end. Deletions make no new candidates, so triangles are found once and rounds work on them alone.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.masks import algebra, whole
from ..storage import settle, settle_measured
from .graph import LabelGraph, degrees, ego
from .independent import ONE_TASK_BYTES

#: What a detour takes in a task that settles all of them.
WAY_BYTES = 256

def triangles(g: LabelGraph, targets: DataFrame | None = None, touched: DataFrame | None = None) -> DataFrame:
    """(u, v, w, over, phi): edges u-v of ``targets`` (or all) with a detour over w; ``over`` is the detour's frontier.
    With ``touched``, those triangles only that have a touched edge: the search begins at these, in each of the three
    places that they may have. A pair of ends is completed from the one with fewer edges, so a hub is expanded only where
    its partner is a greater one."""
    e = g.edges.select("src", "dst", "phi")
    out = e.groupBy(F.col("src").alias("x")).agg(F.count("*").alias("n"))
    into = e.groupBy(F.col("dst").alias("x")).agg(F.count("*").alias("n"))
    if touched is None:
        begun = [((e if targets is None else targets).select(F.col("src").alias("a"), F.col("dst").alias("b")), "goal")]
    else:
        begun = [(touched.select(F.col("src").alias("a"), F.col("dst").alias("b")), role) for role in ("goal", "first", "second")]
    # A known edge a-b and a third vertex x: as the goal over x, as the first leg to x, as the second leg from x.
    sides = {"goal": (out, into), "first": (out, out), "second": (into, into)}
    rows = None
    for pairs, role in begun:
        at_a, at_b = sides[role]
        sized = pairs.join(at_a.select(F.col("x").alias("a"), F.col("n").alias("na")), "a").join(at_b.select(F.col("x").alias("b"), F.col("n").alias("nb")), "b")
        from_a = F.col("na") <= F.col("nb")
        forward = F.when(from_a, at_a is out).otherwise(at_b is out)
        part = sized.select("a", "b", F.lit(role).alias("role"), F.when(from_a, F.col("a")).otherwise(F.col("b")).alias("key"), forward.alias("forward"))
        rows = part if rows is None else rows.union(part)
    near = e.select(F.col("src").alias("key"), F.lit(True).alias("forward"), F.col("dst").alias("x")).union(e.select("dst", F.lit(False), "src"))
    found = rows.join(near, ["key", "forward"]).filter("x <> a AND x <> b")
    pick = lambda goal, first, second, name: F.when(F.col("role") == "goal", F.col(goal)).when(F.col("role") == "first", F.col(first)).otherwise(F.col(second)).alias(name)
    triples = found.select(pick("a", "a", "x", "u"), pick("b", "x", "b", "v"), pick("x", "b", "a", "w"))
    if touched is not None:
        triples = triples.distinct()
    leg = lambda x, y, name: e.select(F.col("src").alias(x), F.col("dst").alias(y), F.col("phi").alias(name))
    whole = triples.join(leg("u", "w", "p"), ["u", "w"]).join(leg("w", "v", "q"), ["w", "v"])
    goal = e if targets is None else e.join(targets.select("src", "dst"), ["src", "dst"], "left_semi")
    return whole.join(goal.select(F.col("src").alias("u"), F.col("dst").alias("v"), "phi"), ["u", "v"]).select("u", "v", "w", algebra(e).cross(F.col("p"), F.col("q")).alias("over"), "phi")


def _goals(g: LabelGraph, touched: DataFrame | None = None) -> DataFrame:
    """(src, dst, sig, near, into, onward, forward, n, bytes): edges with the common labels of their masks, whether they are touched (by a
    mark ``changed`` of theirs; all, if none are named), the labels that all edges into src share and that all edges out of dst share (every bit, if there are none), the side from which third vertices are fewer, as its direction and
    their number, and what the edge takes."""
    masks = algebra(g.edges)
    near = F.col("changed") if "changed" in g.edges.columns else F.lit(True)
    e = g.edges.select("src", "dst", masks.common(F.col("phi")).alias("sig"), near.alias("near"), (16 + 8 * masks.words(F.col("phi"))).alias("bytes"))
    if touched is not None:
        e = e.drop("near").join(touched.select("src", "dst", F.lit(True).alias("near")).distinct(), ["src", "dst"], "left").withColumn("near", F.coalesce("near", F.lit(False)))
    ends = e.select(F.col("src").alias("x"), F.lit(1).alias("o"), F.lit(0).alias("i"), F.col("sig").alias("so"), F.lit(-1).cast("bigint").alias("si")).union(e.select("dst", F.lit(0), F.lit(1), F.lit(-1).cast("bigint"), "sig"))
    known = ends.groupBy("x").agg(F.sum("o").alias("o"), F.sum("i").alias("i"), F.bit_and("so").alias("so"), F.bit_and("si").alias("si"))
    at_src, at_dst = known.select(F.col("x").alias("src"), F.col("o").alias("n_out"), F.col("si").alias("into")), known.select(F.col("x").alias("dst"), F.col("i").alias("n_in"), F.col("so").alias("onward"))
    sized = e.join(at_src, "src").join(at_dst, "dst")
    return sized.select("src", "dst", "sig", "near", "into", "onward", (F.col("n_out") <= F.col("n_in")).alias("forward"), F.least("n_out", "n_in").alias("n"), "bytes")


def edges_sought(g: LabelGraph, touched: DataFrame | None = None) -> DataFrame:
    """What a search of detours goes through, as a table."""
    return settle(_goals(g, touched), "goals")


def _detours_of(g: LabelGraph, goals: DataFrame, legs: DataFrame) -> DataFrame:
    """(u, v, w) of ``goals`` over ``legs``, both as _goals gives them."""
    masks, within = algebra(g.edges), lambda leg: F.col(leg).bitwiseAND(F.bitwise_not(F.col("sig"))) == 0
    asked = goals.select(F.col("src").alias("u"), F.col("dst").alias("v"), "sig", "near", "forward", F.when(F.col("forward"), F.col("src")).otherwise(F.col("dst")).alias("key"))
    sides = legs.select(F.col("src").alias("key"), F.lit(True).alias("forward"), F.col("dst").alias("w"), F.col("sig").alias("leg"), F.col("near").alias("near1"), F.col("onward").alias("beyond")).union(legs.select("dst", F.lit(False), "src", "sig", "near", "into"))
    found = asked.join(sides, ["key", "forward"]).filter(within("leg") & within("beyond") & (F.col("w") != F.col("u")) & (F.col("w") != F.col("v")))
    open_ = found.select("u", "v", "w", "sig", (F.col("near") | F.col("near1")).alias("near"), F.when(F.col("forward"), F.col("w")).otherwise(F.col("u")).alias("x"), F.when(F.col("forward"), F.col("v")).otherwise(F.col("w")).alias("y"))
    last = legs.select(F.col("src").alias("x"), F.col("dst").alias("y"), F.col("sig").alias("leg"), F.col("near").alias("near2"))
    ways = open_.join(last, ["x", "y"]).filter(within("leg") & (F.col("near") | F.col("near2"))).select("u", "v", "w")
    phi = lambda x, y, name: g.edges.select(F.col("src").alias(x), F.col("dst").alias(y), F.col("phi").alias(name))
    known = ways.join(phi("u", "v", "phi"), ["u", "v"]).join(phi("u", "w", "p"), ["u", "w"]).join(phi("w", "v", "q"), ["w", "v"])
    return known.filter(masks.covers(F.col("p"), F.col("phi")) & masks.covers(F.col("q"), F.col("phi"))).select("u", "v", "w")


def detours(g: LabelGraph, targets: DataFrame | None = None, touched: DataFrame | None = None) -> DataFrame:
    """(u, v, w): dominated edges and the vertices whose detour covers them; with ``touched``, where one of the three edges is
    of these. A detour covers an edge just if each of its legs does, as a union lies within a mask if both parts do. So
    third vertices are sought from the lesser side and go on only over a leg that may cover the edge, to a vertex whose edges on
    the other side may."""
    legs = _goals(g, touched)
    return _detours_of(g, legs if targets is None else legs.join(targets.select("src", "dst"), ["src", "dst"], "left_semi"), legs)


def stays_beyond(g: LabelGraph, goals: DataFrame, size: int, limit: int) -> bool:
    """Whether edges without any detour, which every pruning leaves, take over ``limit`` of the ``size`` bytes of a graph. Only
    as many edges are tried as may show it, those with few third vertices and few labels; False also means that they didn't."""
    if size <= limit or 1.1 * limit > 0.8 * size:
        return False
    cost = F.col("n") * F.call_function("shiftleft", F.lit(1).cast("bigint"), F.least(F.bit_count("sig"), F.lit(30)))
    cut = goals.agg(F.percentile_approx(cost, F.lit(1.1 * limit / size), F.lit(10_000))).first()[0]
    few = goals.filter(cost <= cut)
    most = few.agg(F.max(F.bit_count("sig"))).first()[0]  # a leg has no more labels than its goal
    covered = _detours_of(g, few, goals.filter(F.bit_count("sig") <= most)).select(F.col("u").alias("src"), F.col("v").alias("dst")).distinct()
    return (few.join(covered, ["src", "dst"], "left_anti").agg(F.sum("bytes")).first()[0] or 0) > limit


def prune_one(g: LabelGraph, u: int, v: int) -> LabelGraph:
    """The graph without edge u-v if a detour covers it."""
    target = g.edges.filter((F.col("src") == u) & (F.col("dst") == v))
    gone = detours(g, target).select(F.col("u").alias("src"), F.col("v").alias("dst")).distinct()
    return LabelGraph(g.vertices, g.edges.join(gone, ["src", "dst"], "left_anti").select("src", "dst", "phi"))


def prune_each(g: LabelGraph) -> LabelGraph:
    """Edge after edge in (src, dst) order, each against what is left: the plain form, for small graphs."""
    for r in g.edges.select("src", "dst").orderBy("src", "dst").collect():
        g = prune_one(g, r["src"], r["dst"])
        g = LabelGraph(g.vertices, settle(g.edges, "each"))
    return g


def _key(order: str, src: str, dst: str):
    return F.struct(F.col(src).alias("x"), F.col(dst).alias("y")) if order == "id" else F.struct(F.xxhash64(src, dst).alias("h"), F.col(src).alias("x"), F.col(dst).alias("y"))


def _rounds_in_task(ways: DataFrame, order: str, rounds: int | None) -> DataFrame:
    """(src, dst, round): the rounds over detours (u, v, w) that fit one task."""
    mixed = (lambda x, y: F.xxhash64(x, y)) if order == "hash" else (lambda x, y: F.lit(0).cast("bigint"))
    rows = ways.select(mixed("u", "v").alias("g"), "u", "v", mixed("u", "w").alias("a"), "w", mixed("w", "v").alias("b"))

    def work(batches):
        table = np.concatenate([np.zeros((6, 0), np.int64), *[np.stack([b.column(i).to_numpy() for i in range(6)]) for b in batches]], 1)
        g, u, v, a, w, b = table
        keys, rank = np.unique(np.concatenate([np.stack([g, u, v], 1), np.stack([a, u, w], 1), np.stack([b, w, v], 1)]), axis=0, return_inverse=True)
        goal, first, second = rank.reshape(3, -1)
        alive, dead, doomed, number, nth = np.ones(len(goal), bool), np.zeros(len(keys), bool), [], [], 0
        while alive.any() and (rounds is None or nth < rounds):
            nth += 1
            candidate = np.zeros(len(keys), bool)
            candidate[goal[alive]] = True
            usable = alive & (~candidate[first] | (first > goal)) & (~candidate[second] | (second > goal))
            gone = np.unique(goal[usable])
            dead[gone] = True
            doomed.append(gone)
            number.append(np.full(len(gone), nth, np.int32))
            alive &= ~(dead[goal] | dead[first] | dead[second])
        at = np.concatenate([np.zeros(0, np.int64), *doomed])
        yield pa.RecordBatch.from_arrays([pa.array(keys[at, 1]), pa.array(keys[at, 2]), pa.array(np.concatenate([np.zeros(0, np.int32), *number]))], names=["src", "dst", "round"])

    return rows.repartition(1).mapInArrow(work, "src bigint, dst bigint, round int")


def prune(g: LabelGraph, order: str = "hash", touched: DataFrame | None = None, detour: str = "single", rounds: int | None = None, mode: str = "auto", goals: DataFrame | None = None) -> tuple[LabelGraph, DataFrame]:
    """The pruned graph and what was deleted (src, dst, round). order: id or hash. detour: single, or pooled, where the
    detours over several vertices cover an edge together. touched: search only near these edges. mode: rounds (joins) or
    auto, where detours within one task's memory are settled there; both delete the same edges. goals: edges_sought of the
    graph, if at hand."""
    pooled, masks = detour == "pooled", algebra(g.edges)
    if pooled:
        found = triangles(g, None, touched)
        whole = found.groupBy("u", "v").agg(masks.merge_agg(F.col("over")).alias("all"), F.first("phi").alias("phi0"))
        able = whole.filter(masks.covers(F.col("all"), F.col("phi0"))).select("u", "v")
        found = found.join(able, ["u", "v"], "left_semi")
    else:
        legs = edges_sought(g, touched) if goals is None else goals
        found = _detours_of(g, legs, legs)
    size = F.count("*").alias("n")
    ways, seen = settle_measured(found, "detours", size)
    gone, round_ = [], 0
    if mode == "auto" and not pooled and WAY_BYTES * seen["n"] <= ONE_TASK_BYTES:
        gone, seen = [settle(_rounds_in_task(ways, order, rounds), "doomed")] if seen["n"] else [], {"n": 0}
    while (rounds is None or round_ < rounds) and seen["n"]:
        round_ += 1
        candidates = ways.select("u", "v").distinct()
        own = _key(order, "u", "v")
        flag = lambda a, b, name: candidates.select(F.col("u").alias(a), F.col("v").alias(b), F.lit(True).alias(name))
        flagged = ways.join(flag("u", "w", "c1"), ["u", "w"], "left").join(flag("w", "v", "c2"), ["w", "v"], "left")
        usable = flagged.filter((F.col("c1").isNull() | (_key(order, "u", "w") > own)) & (F.col("c2").isNull() | (_key(order, "w", "v") > own)))
        if pooled:
            usable = usable.groupBy("u", "v").agg(masks.merge_agg(F.col("over")).alias("all"), F.first("phi").alias("phi")).filter(masks.covers(F.col("all"), F.col("phi")))
        doomed = settle(usable.select("u", "v").distinct(), "doomed")
        gone.append(doomed.select(F.col("u").alias("src"), F.col("v").alias("dst"), F.lit(round_).alias("round")))
        for a, b in (("u", "v"), ("u", "w"), ("w", "v")):
            ways = ways.join(doomed.select(F.col("u").alias(a), F.col("v").alias(b)), [a, b], "left_anti")
        if pooled:  # what is left must still be able to cover
            able = ways.groupBy("u", "v").agg(masks.merge_agg(F.col("over")).alias("all"), F.first("phi").alias("phi0")).filter(masks.covers(F.col("all"), F.col("phi0"))).select("u", "v")
            ways = ways.join(able, ["u", "v"], "left_semi")
        ways, seen = settle_measured(ways, "detours", size)
    deleted = g.edges.sparkSession.createDataFrame([], "src bigint, dst bigint, round int") if not gone else gone[0]
    for d in gone[1:]:
        deleted = deleted.union(d)
    return LabelGraph(g.vertices, g.edges.join(deleted, ["src", "dst"], "left_anti").select("src", "dst", "phi")), deleted


def prune_batched(g: LabelGraph, memory_bytes: int, fraction: float = 0.5) -> tuple[LabelGraph, int, DataFrame]:
    """Seed batches with their ego subgraphs, one after the other, each seeing what the ones before deleted. Gives the
    graph, the number of batches and the deletions (src, dst, batch). A batch's seeds have no more than fraction *
    memory_bytes of edges by the degree sum; the ego subgraph is one group of one task."""
    import pandas as pd
    from pyspark.sql.window import Window

    quota = max(1, int(memory_bytes * fraction) // 24)
    running = F.sum("deg").over(Window.orderBy("v").rowsBetween(Window.unboundedPreceding, 0))
    seeds = settle(degrees(g).select("v", F.floor((running - 1) / quota).cast("int").alias("batch")).withColumn("batch", F.greatest("batch", F.lit(0))), "seeds")
    batches = [r["batch"] for r in seeds.select("batch").distinct().orderBy("batch").collect()]

    def work(rows: pd.DataFrame) -> pd.DataFrame:
        phi = {(s, d): [whole(x) for x in p] for s, d, p in zip(rows["src"].tolist(), rows["dst"].tolist(), rows["phi"], strict=True)}
        out: dict = {}
        into: dict = {}
        for s, d in phi:
            out.setdefault(s, set()).add(d)
            into.setdefault(d, set()).add(s)
        gone = []
        for s, d in sorted(phi):
            # The lesser of both sides is gone through, so an edge of a hub costs no more than its other end.
            for w in sorted(out[s] & into[d]):
                over = [a | b for a in phi[s, w] for b in phi[w, d]]
                if all(any(x & ~y == 0 for x in over) for y in phi[s, d]):
                    gone.append((s, d))
                    out[s].discard(d)
                    into[d].discard(s)
                    break
        return pd.DataFrame(gone, columns=["src", "dst"]).astype("int64")

    left, deleted = g, g.edges.sparkSession.createDataFrame([], "src bigint, dst bigint, batch int")
    for b in batches:
        near = ego(left, seeds.filter(F.col("batch") == b))
        gone = settle(near.edges.withColumn("batch", F.lit(b)).groupBy("batch").applyInPandas(work, "src bigint, dst bigint"), "gone")
        left = LabelGraph(g.vertices, settle(left.edges.join(gone, ["src", "dst"], "left_anti").select("src", "dst", "phi"), "left"))
        deleted = deleted.union(gone.select("src", "dst", F.lit(b).alias("batch")))
    return left, len(batches), deleted


def prune_residue(g: LabelGraph) -> DataFrame:
    """One row: edges that a detour still covers."""
    return detours(g).select("u", "v").distinct().agg(F.count("*").alias("dominated"))


def ego_estimate(g: LabelGraph, seeds: DataFrame) -> DataFrame:
    """One row: edges that the ego subgraph of seeds is expected to have, average degree times seeds over two."""
    average = degrees(g).agg(F.avg("deg").alias("a"))
    return seeds.agg(F.count("*").alias("seeds")).crossJoin(average).select("seeds", F.round(F.col("a") * F.col("seeds") / 2, 6).alias("edges"))
