"""What the index is compared with: disk searches, the resident two-hop label index, resident search, recursive SQL."""

from __future__ import annotations

import heapq
import time
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.masks import WORD, algebra, is_wide, mask_rows, subset, whole, wide_or, wide_subset, words_of
from ..operators.graph import LabelGraph
from ..storage import settle, settle_measured
from .search import RESIDENT_EDGES, OutOfBudget, check_resident, edge_masks, in_task
from .sweep import answers_of

#: Rows of edges, or of visited pairs, in a part of a disk search's tables.
DEALT_ROWS = 200_000
#: Rows of visited pairs that a level may write anew.
RECENT_ROWS = 50_000


@dataclass
class RunOutcome:
    """How a run ended: ok, over_time or over_memory; its rounds and the (query, vertex) pairs it visited."""

    status: str
    rounds: int = 0
    seconds: float = 0.0
    visited: int = 0


def external_bfs(g: LabelGraph, queries: DataFrame, max_rounds: int = 10_000, time_limit: float | None = None) -> tuple[DataFrame, RunOutcome]:
    """Neither vertices nor edges resident: each level joins the front with the edges and takes off what was visited. Queries
    are bits of words, so a vertex has a row for up to 62 of them: (v, word, bits), and an edge knows the queries that it
    admits. Edges, and what was visited, are dealt by vertex on disk; a level scans them, shuffles its candidates and what the
    last levels visited, and writes one table of these. Once that is a part of what was visited before, both are put together."""
    queries = settle(queries.select("qid", "s", "t", "delta"), "queries")
    began, rounds, status, spark = time.perf_counter(), 0, "ok", queries.sparkSession
    number = F.dense_rank().over(Window.orderBy("qid", "delta")) - 1
    asked = queries.withColumn("n", number).select("qid", "s", "t", "delta", F.floor(F.col("n") / WORD).cast("int").alias("word"), F.call_function("shiftleft", F.lit(1).cast("bigint"), (F.col("n") % WORD).cast("int")).alias("bit"))
    asked, told = settle_measured(asked, "asked", F.coalesce(F.max("word") + 1, F.lit(0)).alias("words"))
    kinds = g.edges.select("phi").distinct().crossJoin(asked.select("word", "bit", "delta").distinct()).filter(algebra(g.edges).admits(F.col("phi"), F.col("delta")))
    admitted = g.edges.join(kinds.groupBy("phi", "word").agg(F.bit_or("bit").alias("able")), "phi").select(F.col("src").alias("v"), F.col("dst").alias("to"), "word", "able")
    parts = max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-g.edges.count() * told["words"] // DEALT_ROWS)))
    dealt = lambda rows: rows.repartition(parts, "v", "word").sortWithinPartitions("v", "word").persist(StorageLevel.DISK_ONLY)
    nothing, n = F.lit(0).cast("bigint"), F.count("*").alias("n")
    without = lambda bits, gone: F.col(bits).bitwiseAND(F.bitwise_not(F.coalesce(F.col(gone), nothing)))
    held, targets = dealt(admitted), asked.groupBy(F.col("t").alias("v"), "word").agg(F.bit_or("bit").alias("goal"))
    starts = asked.groupBy(F.col("s").alias("v"), "word").agg(F.bit_or("bit").alias("bits"))
    # One table tells a level all it needs: what the last levels visited, the front in it, and the queries that end at a vertex.
    first = starts.join(targets, ["v", "word"], "full").select("v", "word", F.coalesce("bits", nothing).alias("bits"), F.coalesce("bits", nothing).alias("fresh"), F.coalesce("goal", nothing).alias("goal"))
    fresh = F.count_if(F.col("fresh") != 0).alias("fresh")
    recent, size = settle_measured(first, "visited", n, fresh, write=settle)
    old, old_dealt, rows = None, None, 0
    front = recent.filter("fresh <> 0").select("v", "word", "fresh")
    while size["fresh"] and rounds < max_rounds:
        if time_limit is not None and time.perf_counter() - began > time_limit:
            status = "over_time"
            break
        rounds += 1
        step = front.join(held, ["v", "word"]).select(F.col("to").alias("v"), "word", F.col("fresh").bitwiseAND(F.col("able")).alias("new"), nothing.alias("bits"), nothing.alias("goal")).filter("new <> 0")
        both = step.union(recent.select("v", "word", nothing, "bits", "goal")).groupBy("v", "word").agg(*[F.bit_or(c).alias(c) for c in ("new", "bits", "goal")])
        if old is not None:
            both = both.join(old_dealt.select("v", "word", F.col("bits").alias("was")).hint("merge"), ["v", "word"], "left").withColumn("new", without("new", "was"))
        met = both.select("v", "word", F.col("bits").bitwiseOR(F.col("new")).alias("bits"), without("new", "bits").alias("fresh"), "goal").filter("bits <> 0 OR goal <> 0")
        hits = F.count_if(F.col("fresh").bitwiseAND(F.col("goal")) != 0).alias("hits")
        recent, size = settle_measured(met, "visited", n, fresh, hits, write=settle)
        front = recent.filter("fresh <> 0").select("v", "word", "fresh")
        if size["hits"]:
            ended = recent.groupBy("word").agg(F.bit_or(F.col("fresh").bitwiseAND(F.col("goal"))).alias("gone"))
            front, seen = settle_measured(front.join(ended, "word").select("v", "word", without("fresh", "gone").alias("fresh")).filter("fresh <> 0"), "front", n, write=settle)
            size["fresh"] = seen["n"]
        if size["n"] > max(RECENT_ROWS, rows // 4):
            every = recent if old is None else old.union(recent.select("v", "word", "bits"))
            old, seen = settle_measured(every.filter("bits <> 0").groupBy("v", "word").agg(F.bit_or("bits").alias("bits")), "visited", n, write=settle)
            if old_dealt is not None:
                old_dealt.unpersist()
            old_dealt, rows = dealt(old), seen["n"]
            recent = settle(recent.filter("goal <> 0").select("v", "word", nothing.alias("bits"), nothing.alias("fresh"), "goal"), "visited")
    held.unpersist()
    if old_dealt is not None:
        old_dealt.unpersist()
    every = recent.select("v", "word", "bits") if old is None else old.union(recent.select("v", "word", "bits"))
    reached = every.join(asked.select("qid", F.col("t").alias("v"), "word", "bit"), ["v", "word"]).filter(F.col("bits").bitwiseAND(F.col("bit")) != 0).select("qid", "v")
    pairs = every.agg(F.coalesce(F.sum(F.bit_count("bits")), nothing)).first()[0]
    return answers_of(queries, reached), RunOutcome(status, rounds, time.perf_counter() - began, pairs)


def semi_external_bfs(g: LabelGraph, queries: DataFrame, hops_per_pass: int = 4, max_passes: int = 10_000, state_bytes: int = 1 << 28, time_limit: float | None = None) -> tuple[DataFrame, RunOutcome]:
    """Vertex states resident, edges scanned again and again: every pass sends the visited sets of all queries to the edge
    partitions, each of which may carry them several hops on by its own edges. Over ``state_bytes`` of states, the run
    ends as over_memory and the answers are those of external_bfs."""
    queries = settle(queries.select("qid", "s", "t", "delta"), "queries")
    began, spark = time.perf_counter(), g.edges.sparkSession
    asked = {r["qid"]: r["delta"] for r in queries.select("qid", "delta").collect()}
    edges = settle(g.edges, "scan")
    state = {q: np.array([s], np.int64) for q, s in [(r["qid"], r["s"]) for r in queries.select("qid", "s").collect()]}
    passes, status = 0, "ok"
    while passes < max_passes:
        if time_limit is not None and time.perf_counter() - began > time_limit:
            status = "over_time"
            break
        if 8 * sum(map(len, state.values())) > state_bytes:
            return external_bfs(g, queries)[0], RunOutcome("over_memory", passes, time.perf_counter() - began)
        passes += 1
        shared = spark.sparkContext.broadcast(state)

        def scan(batches, shared=shared):
            held = dict(shared.value)
            fresh: list = []
            for f in batches:
                size = f["phi"].map(len).to_numpy()
                src, dst = (np.repeat(f[c].to_numpy(np.int64), size) for c in ("src", "dst"))
                mask = mask_rows(x for phi in f["phi"] for x in phi)
                for q, delta in asked.items():
                    able = ~(mask & ~words_of(delta, mask.shape[1])).any(1)
                    a, b = src[able], dst[able]
                    for _ in range(hops_per_pass):
                        new = np.setdiff1d(b[np.isin(a, held[q])], held[q])
                        if not len(new):
                            break
                        held[q] = np.union1d(held[q], new)
                        fresh.append(np.stack([np.full(len(new), q), new]))
            got = np.concatenate([np.zeros((2, 0), np.int64), *fresh], 1)
            yield pd.DataFrame({"qid": got[0], "v": got[1]})

        new = edges.mapInPandas(scan, "qid bigint, v bigint").distinct().toPandas()
        shared.unpersist()
        grown = False
        for q, part in new.groupby("qid"):
            merged = np.union1d(state[q], part["v"].to_numpy(np.int64))
            grown |= len(merged) > len(state[q])
            state[q] = merged
        if not grown:
            break
    reached = spark.createDataFrame(pd.DataFrame([(q, v) for q, vs in state.items() for v in vs.tolist()], columns=["qid", "v"]).astype("int64"), "qid bigint, v bigint")
    return answers_of(queries, reached), RunOutcome(status, passes, time.perf_counter() - began, sum(map(len, state.values())))


def memory_bfs(g: LabelGraph, queries: DataFrame, resident: int = RESIDENT_EDGES) -> DataFrame:
    """Answers by search of the resident graph, in the task that holds it: the ground truth. Those on a graph that a task
    can't hold are of external_bfs."""
    asked = queries.select("qid", "s", "t", "delta")
    if edge_masks(g) > resident:
        return external_bfs(g, asked)[0]

    def answer(adjacency, qid, s, t, delta):
        hit = [a == b or bool(np.isin(b, adjacency.reach(np.array([a], np.int64), d))) for a, b, d in zip(s.tolist(), t.tolist(), delta, strict=True)]
        yield pd.DataFrame({"qid": qid, "s": s, "t": t, "delta": delta[:, 0] if narrow else list(delta), "reachable": np.array(hit, bool)})

    kind, narrow = asked.schema["delta"].dataType.simpleString(), not is_wide(g.edges)
    return in_task(g, answer, f"qid bigint, s bigint, t bigint, delta {kind}, reachable boolean", asked)


class HubLabels:
    """Two-hop labels: every vertex lists hubs it reaches and hubs that reach it, with minimal masks. Hubs are taken by
    falling degree, and an entry that earlier hubs already answer is pruned. Resident: build raises OutOfBudget beyond
    its memory."""

    def __init__(self, rows: pd.DataFrame, spark, wide: bool = False):
        self.rows, self.spark, self.wide = rows, spark, wide

    @classmethod
    def build(cls, g: LabelGraph, memory_bytes: int = 1 << 28) -> HubLabels:
        n = g.edges.count()
        if 24 * n > memory_bytes:
            raise OutOfBudget(f"{24 * n} bytes of edges")
        p = g.edges.select("src", "dst", F.explode("phi").alias("mask")).toPandas()
        out: dict = {}
        into: dict = {}
        for s, d, m in zip(p["src"].tolist(), p["dst"].tolist(), map(whole, p["mask"]), strict=True):
            out.setdefault(s, []).append((d, m))
            into.setdefault(d, []).append((s, m))
        names = set(out) | set(into)
        hubs = sorted(names, key=lambda v: (-len(out.get(v, ())) - len(into.get(v, ())), v))
        sides: tuple[dict, dict] = ({v: {} for v in names}, {v: {} for v in names})  # hubs reached, hubs that reach
        entries = 0

        def answered(a: int, b: int, mask: int) -> bool:
            left, right = sides[0][a], sides[1][b]
            small, large = (left, right) if len(left) < len(right) else (right, left)
            return any((x | y) & ~mask == 0 for h in small if h in large for x in small[h] for y in large[h])

        for hub in hubs:
            for side in sides:
                side[hub].setdefault(hub, []).append(0)
            for forward, step in ((True, out), (False, into)):
                side = sides[1 if forward else 0]
                todo = [(0, 0, hub)]
                while todo:
                    _, mask, v = heapq.heappop(todo)  # fewest labels first, so that most entries are minimal when made
                    for w, m in step.get(v, ()):
                        both = mask | m
                        if w == hub or (answered(hub, w, both) if forward else answered(w, hub, both)):
                            continue
                        held = side[w].setdefault(hub, [])
                        held[:] = [x for x in held if both & ~x != 0] + [both]
                        entries += 1
                        if 24 * entries > memory_bytes:
                            raise OutOfBudget(f"over {memory_bytes} bytes of labels")
                        heapq.heappush(todo, (bin(both).count("1"), both, w))
        rows = [(v, h, name, m) for name, side in (("out", sides[0]), ("in", sides[1])) for v, hs in side.items() for h, ms in hs.items() for m in ms]
        if wide := is_wide(g.edges):
            width = -(-max((r[3].bit_length() for r in rows), default=1) // WORD)
            rows = [(*r[:3], [r[3] >> (WORD * i) & ((1 << WORD) - 1) for i in range(width)]) for r in rows]
        return cls(pd.DataFrame(rows, columns=["v", "hub", "side", "mask"]), g.edges.sparkSession, wide)

    def query(self, queries: DataFrame) -> DataFrame:
        """Answers by a join on common hubs."""
        rows = self.spark.createDataFrame(self.rows, f"v bigint, hub bigint, side string, mask {'array<bigint>' if self.wide else 'bigint'}")
        a = rows.filter("side = 'out'").select(F.col("v").alias("s"), "hub", F.col("mask").alias("x"))
        b = rows.filter("side = 'in'").select(F.col("v").alias("t"), "hub", F.col("mask").alias("y"))
        x, y, delta = F.col("x"), F.col("y"), F.col("delta")
        hits = queries.join(a, "s").join(b, ["t", "hub"]).filter(wide_subset(wide_or(x, y), delta) if self.wide else subset(x.bitwiseOR(y), delta)).select("qid", F.lit(True).alias("hit")).distinct()
        return queries.join(hits, "qid", "left").select("qid", "s", "t", "delta", (F.coalesce("hit", F.lit(False)) | (F.col("s") == F.col("t"))).alias("reachable"))


def two_hop(g: LabelGraph, queries: DataFrame, memory_bytes: int = 1 << 28) -> tuple[DataFrame, str]:
    """Answers by the two-hop index and ok; of a graph whose labels are over the memory, by memory_bfs and over_memory."""
    try:
        return HubLabels.build(g, memory_bytes).query(queries), "ok"
    except OutOfBudget:
        return memory_bfs(g, queries), "over_memory"


def sql_bfs(g: LabelGraph, queries: DataFrame, depth: int = 6) -> DataFrame:
    """(qid, v) within ``depth`` hops by recursive SQL. Recursion is UNION ALL only, so depth bounds it."""
    g.edges.select("src", "dst", F.explode("phi").alias("mask")).createOrReplaceTempView("lr_edges")
    queries.createOrReplaceTempView("lr_queries")
    admitted = "NOT exists(zip_with(e.mask, w.delta, (x, y) -> coalesce(x, 0L) & ~coalesce(y, 0L)), z -> z <> 0)" if is_wide(g.edges) else "(e.mask & ~w.delta) = 0"
    return g.edges.sparkSession.sql(f"""
      WITH RECURSIVE walk(qid, v, delta, hops) AS (
        SELECT qid, s, delta, 0 FROM lr_queries
        UNION ALL SELECT w.qid, e.dst, w.delta, w.hops + 1 FROM walk w JOIN lr_edges e ON e.src = w.v AND {admitted} WHERE w.hops < {depth})
      SELECT DISTINCT qid, v FROM walk""")


def hops(g: LabelGraph, queries: DataFrame) -> DataFrame:
    """(qid, hops): distance from s to t within delta, null if there is no path. For graphs that a task can hold."""

    def far(adjacency, s: int, t: int, d: np.ndarray) -> int | None:
        if s == t:
            return 0
        goal = adjacency.index(np.array([t], np.int64))
        return next((i for i, at in enumerate(adjacency.levels(np.array([s], np.int64), d)) if len(goal) and goal[0] in at), None)

    def answer(adjacency, qid, s, t, delta):
        yield pd.DataFrame({"qid": qid, "hops": pd.array([far(adjacency, a, b, d) for a, b, d in zip(s.tolist(), t.tolist(), delta, strict=True)], "Int32")})

    return in_task(check_resident(g), answer, "qid bigint, hops int", queries.select("qid", "s", "t", "delta"))
