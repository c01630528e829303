"""The layered index: rounds of contraction and pruning until what is left fits a budget.

``stopped`` tells how a build ended: fits, stalled (a round no longer made the graph smaller by ``min_shrink``, or no
vertex could be contracted) or limit (``max_layers``). A build for a small budget holds those for all larger ones, as
their rounds are its first ones: ``at_budget`` and ``at_layers`` give them.

Each round writes the out-edges of its contracted vertices to the up file and their in-edges to the down file, both
partitioned by layer. Every round ends in a table, so plans don't grow and a lost executor costs one round at most. The
driver holds a manifest of a row for each layer.
"""

from __future__ import annotations

import json
import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.masks import algebra
from ..operators import contract as C
from ..operators.graph import LabelGraph, merge_rows
from ..operators.independent import greedy_mis
from ..operators.prune import edges_sought, prune, prune_each, stays_beyond
from ..schema import LAYERS
from ..storage import new_path, release, settle, settle_measured


def _sizes(edges: DataFrame) -> list:
    """Measures of an edge table."""
    return [F.count("*").alias("m"), F.coalesce(F.sum(algebra(edges).words(F.col("phi"))), F.lit(0)).alias("masks")]


def graph_bytes(g: LabelGraph) -> tuple[int, int, int, int]:
    """(n, m, masks, bytes): 16 bytes an edge and 8 a mask, or a word of a wide one."""
    n = g.vertices.count()
    m, masks = g.edges.agg(*_sizes(g.edges)).first()
    return n, m, masks, 16 * m + 8 * masks


@dataclass
class Options:
    core_budget_bytes: int = 1 << 20
    reserve_fraction: float = 0.0
    order: str = "contract_first"
    prune_scope: str = "touched"
    detour: str = "single"
    tie: str = "hash"
    prune_order: str = "hash"
    fill_cap: int | None = None
    max_layers: int = 1000
    min_shrink: float = 0.02


@dataclass
class Hierarchy:
    """Layers 0 to k-1 in the files, layer k is the core."""

    path: str
    spark: SparkSession
    trace_rows: list[dict] = field(default_factory=list)
    options: dict = field(default_factory=dict)
    stopped: str = "fits"
    #: The graph before each round and at the end, while the session has them.
    graphs: list = field(default_factory=list)

    @property
    def k(self) -> int:
        return len([r for r in self.trace_rows if r["kept"]])

    def _read(self, name: str, schema: str) -> DataFrame:
        if not self.k:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(f"{self.path}/{name}").filter(F.col("layer") < self.k)

    @property
    def phi_type(self) -> str:
        return self.core.edges.schema["phi"].dataType.simpleString()

    @property
    def up(self) -> DataFrame:
        return self._read("up", f"src bigint, dst bigint, phi {self.phi_type}, layer int")

    @property
    def down(self) -> DataFrame:
        return self._read("down", f"src bigint, dst bigint, phi {self.phi_type}, layer int")

    @property
    def core(self) -> LabelGraph:
        if self.graphs:
            return self.graphs[self.k]
        return LabelGraph(self.spark.read.parquet(f"{self.path}/core_v"), self.spark.read.parquet(f"{self.path}/core_e"))

    @property
    def fits(self) -> bool:
        """Whether the core is within its budget."""
        return self.stopped == "fits"

    def at_layers(self, k: int) -> Hierarchy:
        """The index of the first k rounds."""
        if k >= self.k:
            return self
        last = self.trace_rows[k] | {"mis": 0, "pruned": 0, "fill": 0, "seconds": 0.0, "kept": False}
        return Hierarchy(self.path, self.spark, [*self.trace_rows[:k], last], dict(self.options), "limit", self.graphs[: k + 1])

    def at_budget(self, size: int) -> Hierarchy:
        """The index that a build for a larger budget gives."""
        k = next((i for i, r in enumerate(self.trace_rows) if r["bytes"] <= size), None)
        h = self.at_layers(self.k if k is None else k)
        return Hierarchy(h.path, h.spark, h.trace_rows, h.options | {"core_budget_bytes": size}, self.stopped if k is None else "fits", h.graphs)

    @property
    def layers(self) -> DataFrame:
        """(v, layer): core vertices have layer k."""
        core = self.core.vertices.select("v", F.lit(self.k).alias("layer"))
        return core if not self.k else self._read("mis", LAYERS).select("v", "layer").union(core)

    @property
    def trace(self) -> DataFrame:
        """(layer, n, m, masks, bytes, mis, fill, pruned, seconds): sizes before each round, and of the core; vertices and
        shortcut candidates of the round's set, edges it pruned, and its time."""
        names = ("layer", "n", "m", "masks", "bytes", "mis", "fill", "pruned", "seconds")
        return self.spark.createDataFrame([tuple(r[x] for x in names) for r in self.trace_rows], "layer int, n bigint, m bigint, masks bigint, bytes bigint, mis bigint, fill bigint, pruned bigint, seconds double")

    def graph_at(self, layer: int) -> LabelGraph:
        """A graph that reaches as the one before round ``layer`` did, on its vertices: core and file rows from that layer on."""
        rows = self.core.edges
        for f in (self.up, self.down):
            rows = rows.union(f.filter(F.col("layer") >= layer).select("src", "dst", "phi"))
        return LabelGraph(self.layers.filter(F.col("layer") >= layer).select("v"), merge_rows(rows))

    def size_bytes(self) -> int:
        """Modelled bytes of up and down file."""
        both = self.up.select("phi").union(self.down.select("phi"))
        m, masks = both.agg(*_sizes(both)).first()
        return 16 * m + 8 * masks

    def manifest(self) -> dict:
        return {"path": self.path, "trace": self.trace_rows, "options": self.options}

    def save(self, path: str) -> None:
        """Copies the index, bucketed by nothing but its layers, and writes the manifest beside it."""
        for name in (["up", "down", "mis"] if self.k else []):
            self.spark.read.parquet(f"{self.path}/{name}").filter(F.col("layer") < self.k).write.mode("overwrite").partitionBy("layer").parquet(f"{path}/{name}")
        self.core.vertices.write.mode("overwrite").parquet(f"{path}/core_v")
        self.core.edges.write.mode("overwrite").parquet(f"{path}/core_e")
        text = json.dumps({"trace": self.trace_rows, "options": self.options, "stopped": self.stopped})
        self.spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Hierarchy:
        told = json.loads(spark.read.text(f"{path}/manifest").first()[0])
        return cls(path, spark, told["trace"], told["options"], told["stopped"])

    def register(self, prefix: str = "") -> None:
        """Temporary views up, down, core and layers for SQL."""
        for name, df in (("up", self.up), ("down", self.down), ("core", self.core.edges), ("layers", self.layers)):
            df.createOrReplaceTempView(prefix + name)


def _emit(df: DataFrame, path: str, layer: int, keys: list[str]) -> None:
    df.sortWithinPartitions(*keys).write.mode("overwrite").parquet(f"{path}/layer={layer}")


def build_index(g: LabelGraph, core_budget_bytes: int | None = None, path: str | None = None, options: Options | None = None, **more) -> Hierarchy:
    """Rounds until the graph fits the budget, or no round makes it smaller; ``stopped`` of the result says which."""
    o = options or Options(**({"core_budget_bytes": core_budget_bytes} if core_budget_bytes is not None else {}) | more)
    spark = g.edges.sparkSession
    h = Hierarchy(path or new_path(spark, "index"), spark, options=dict(vars(o)))
    budget = int(o.core_budget_bytes * (1 - o.reserve_fraction))
    g = g.settled("g0")
    pruned_first = 0
    n, m, masks, size = graph_bytes(g)
    if o.order == "prune_first" and o.prune_scope != "none":
        edges, seen = settle_measured(prune(g, o.prune_order, None, o.detour)[0].edges, "g0", *_sizes(g.edges))
        pruned_first = m - seen["m"]
        g, m, masks = LabelGraph(g.vertices, edges), seen["m"], seen["masks"]
        size = 16 * m + 8 * masks
    h.graphs.append(g)
    layer = 0
    while size > budget and n > 1:
        if layer >= o.max_layers:
            h.stopped = "limit"
            break
        began = time.perf_counter()
        mis = greedy_mis(g, tie=o.tie, fill_cap=o.fill_cap, edges=m)
        count = mis.count()
        if not count:
            h.stopped = "stalled"
            break
        ends = settle(C.ends_in(g, mis), "ends")
        made = C.contract(g, mis, ends)
        merged, seen = settle_measured(made.merged, "contracted", *_sizes(g.edges))
        vertices, pruned = settle(made.graph.vertices, "vertices"), 0
        if o.prune_scope != "none":
            # Marks of changed edges, if only detours near these can be new.
            marked = o.prune_scope == "touched" and (layer > 0 or o.order == "prune_first")
            before, grown = seen["m"], LabelGraph(vertices, merged if marked else merged.select("src", "dst", "phi"))
            single = o.detour == "single"
            goals = edges_sought(grown) if single else None
            if layer > 0 and single and stays_beyond(grown, goals, 16 * seen["m"] + 8 * seen["masks"], int(size * (1 - o.min_shrink))):
                h.stopped = "stalled"
                break
            near = merged.filter("changed").select("src", "dst") if marked and not single else None
            small = prune(grown, o.prune_order, near, o.detour, goals=goals)[0]
            edges, seen = settle_measured(small.edges, "pruned", *_sizes(g.edges))
            pruned = before - seen["m"]
            release(goals, merged)
        else:
            edges = merged.select("src", "dst", "phi")
        size2 = 16 * seen["m"] + 8 * seen["masks"]
        if size2 > size * (1 - o.min_shrink) and layer > 0:
            h.stopped = "stalled"
            break
        _emit(made.up, f"{h.path}/up", layer, ["src", "dst"])
        _emit(made.down, f"{h.path}/down", layer, ["dst", "src"])
        mis.write.mode("overwrite").parquet(f"{h.path}/mis/layer={layer}")
        fill = C.fill_of(made).first()["fill"]
        release(ends)
        h.trace_rows.append({"layer": layer, "n": n, "m": m, "masks": masks, "bytes": size, "mis": count, "fill": fill, "pruned": pruned + (pruned_first if not layer else 0), "seconds": time.perf_counter() - began, "kept": True})
        g, n, m, masks, size = LabelGraph(vertices, edges), n - count, seen["m"], seen["masks"], size2
        h.graphs.append(g)
        layer += 1
    h.trace_rows.append({"layer": layer, "n": n, "m": m, "masks": masks, "bytes": size, "mis": 0, "fill": 0, "pruned": 0, "seconds": 0.0, "kept": False})
    if path is not None:
        g.vertices.write.mode("overwrite").parquet(f"{h.path}/core_v")
        g.edges.write.mode("overwrite").parquet(f"{h.path}/core_e")
    return h


def reduce_until(g: LabelGraph, step: Callable[[LabelGraph], LabelGraph], fits: Callable[[LabelGraph], bool], limit: int = 50) -> LabelGraph:
    """Any reduction, again and again until the graph fits."""
    for _ in range(limit):
        if fits(g):
            break
        g = step(g).settled("reduced")
    return g


def build_reference(g: LabelGraph, stop_vertices: int) -> tuple[list[DataFrame], LabelGraph]:
    """The plain builder, one vertex and one edge at a time: the sets of each round and the core. For tiny graphs."""
    sets = []
    while g.vertices.count() > stop_vertices:
        mis = greedy_mis(g, tie="id")
        sets.append(mis)
        g = prune_each(C.contract_each(g, mis)).settled("reference")
    return sets, g


def file_order_violations(h: Hierarchy) -> DataFrame:
    """One row: up rows that don't lead to a higher layer, down rows that don't come from one, and vertices without exactly
    one layer. All are 0 in a sound index."""
    layers = h.layers

    def wrong(rows: DataFrame, near: str, far: str) -> DataFrame:
        ends = rows.join(layers.select(F.col("v").alias(near), F.col("layer").alias("l1")), near, "left").join(layers.select(F.col("v").alias(far), F.col("layer").alias("l2")), far, "left")
        return ends.filter("l1 IS NULL OR l2 IS NULL OR l1 <> layer OR l2 <= l1").agg(F.count("*").alias("n"))

    twice = layers.groupBy("v").count().filter("count > 1").agg(F.count("*").alias("twice"))
    return wrong(h.up, "src", "dst").withColumnRenamed("n", "up_rows").crossJoin(wrong(h.down, "dst", "src").withColumnRenamed("n", "down_rows")).crossJoin(twice)


def closure(g: LabelGraph) -> DataFrame:
    """(s, t, phi): minimal masks over all pairs, s <> t, by doubling. For small graphs."""
    known = settle(g.edges.select(F.col("src").alias("s"), F.col("dst").alias("t"), "phi"), "closure")
    masks, before = algebra(known), -1
    while True:
        far = known.alias("a").join(known.alias("b"), F.col("a.t") == F.col("b.s")).filter(F.col("a.s") != F.col("b.t")).select(F.col("a.s").alias("s"), F.col("b.t").alias("t"), masks.cross(F.col("a.phi"), F.col("b.phi")).alias("phi"))
        known = settle(known.union(far).groupBy("s", "t").agg(masks.merge_agg(F.col("phi")).alias("phi")), "closure")
        mark = known.agg(F.sum(F.xxhash64("s", "t", "phi").cast("decimal(38,0)"))).first()[0]
        if mark == before:
            return known
        before = mark


def preservation_violations(before: LabelGraph, after: LabelGraph) -> DataFrame:
    """One row: vertex pairs of ``after`` whose minimal masks differ between the two graphs."""
    keep = after.vertices
    both = closure(before).join(keep.select(F.col("v").alias("s")), "s", "left_semi").join(keep.select(F.col("v").alias("t")), "t", "left_semi")
    pair = both.select("s", "t", F.col("phi").alias("p")).join(closure(after).select("s", "t", F.col("phi").alias("q")), ["s", "t"], "full")
    return pair.filter("NOT (p <=> q)").agg(F.count("*").alias("violations"))
