"""Labelled graphs as two frames: vertices (v) and edges (src, dst, phi)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.masks import WORD, algebra, bits_mask, wide_of
from ..schema import MAX_LABELS, MAX_WIDE_LABELS
from ..storage import settle


def label_codes(raw: DataFrame) -> DataFrame:
    """(label, bit): dense rank of label text. One row for each label; more than MAX_WIDE_LABELS is an error."""
    return raw.select("label").distinct().select("label", (F.row_number().over(Window.orderBy("label")) - 1).cast("int").alias("bit"))


def check_alphabet(codes: DataFrame) -> int:
    n = codes.count()
    if n > MAX_WIDE_LABELS:
        raise ValueError(f"{n} labels; masks hold {MAX_WIDE_LABELS}")
    return n


def label_mask(codes: DataFrame, labels: list[str]) -> int | list[int]:
    """Mask of label texts, wide where the graph's are. Labels that aren't in the graph are left out."""
    return bits_mask([r["bit"] for r in codes.filter(F.col("label").isin(labels)).collect()], codes.count())


@dataclass
class LabelGraph:
    vertices: DataFrame
    edges: DataFrame

    @classmethod
    def from_raw(cls, raw: DataFrame, codes: DataFrame, extra_vertices: DataFrame | None = None) -> LabelGraph:
        """Loops dropped, parallel rows merged; vertices are all ends and the extra ones. Alphabets beyond MAX_LABELS have
        wide masks."""
        labels = check_alphabet(codes)  # bounds what is broadcast
        bit = F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("bit")) if labels <= MAX_LABELS else wide_of(F.array("bit"), -(-labels // WORD))
        masks = raw.filter("src IS NOT NULL AND dst IS NOT NULL AND label IS NOT NULL").join(F.broadcast(codes.select("label", bit.alias("mask"))), "label").select("src", "dst", "mask")
        # Single labels are an antichain when distinct.
        edges = masks.filter("src <> dst").groupBy("src", "dst").agg(F.array_sort(F.collect_set("mask")).alias("phi"))
        vertices = raw.select(F.col("src").alias("v")).union(raw.select("dst"))
        if extra_vertices is not None:
            vertices = vertices.union(extra_vertices.select("v"))
        return cls(vertices.filter("v IS NOT NULL").distinct(), edges)

    def settled(self, label: str = "graph") -> LabelGraph:
        return LabelGraph(settle(self.vertices, f"{label}-v"), settle(self.edges, f"{label}-e"))


def merge_rows(rows: DataFrame) -> DataFrame:
    """Edges with one merged frontier for each pair. Masks are made distinct before they are gathered, map-side first, so a
    pair with very many parallel shortcuts holds its distinct masks only."""
    return rows.select("src", "dst", F.explode("phi").alias("mask")).groupBy("src", "dst").agg(algebra(rows).minimal(F.collect_set("mask")).alias("phi"))


def merge_sorted(rows: DataFrame) -> DataFrame:
    """The same from rows sorted by pair, gathered as lists: the sort-based form."""
    return rows.repartition("src", "dst").sortWithinPartitions("src", "dst").groupBy("src", "dst").agg(algebra(rows).minimal(F.flatten(F.collect_list("phi"))).alias("phi"))


def merge_salted(rows: DataFrame, salts: int = 8) -> DataFrame:
    """The same in two phases with salted pairs, for pairs that many rows share."""
    salted = rows.withColumn("salt", F.pmod(F.xxhash64("phi"), F.lit(salts)))
    merged = algebra(rows).merge_agg(F.col("phi")).alias("phi")
    return salted.groupBy("src", "dst", "salt").agg(merged).groupBy("src", "dst").agg(merged)


def both_ways(edges: DataFrame) -> DataFrame:
    """(v, nbr) for every edge from either end, each pair once."""
    return edges.select(F.col("src").alias("v"), F.col("dst").alias("nbr")).union(edges.select(F.col("dst").alias("v"), F.col("src").alias("nbr"))).distinct()


def neighbours(g: LabelGraph, side: str = "both") -> DataFrame:
    """(v, nbrs): sorted neighbour lists on one side or both."""
    rows = {"out": lambda: g.edges.select(F.col("src").alias("v"), F.col("dst").alias("nbr")), "in": lambda: g.edges.select(F.col("dst").alias("v"), F.col("src").alias("nbr")), "both": lambda: both_ways(g.edges)}[side]()
    return rows.groupBy("v").agg(F.array_sort(F.collect_set("nbr")).alias("nbrs"))


def degrees(g: LabelGraph) -> DataFrame:
    """(v, d_in, d_out, deg): deg counts distinct neighbours; isolated vertices have zeros."""
    one, zero = F.lit(1).cast("bigint"), F.lit(0).cast("bigint")
    ends = g.edges.select(F.col("src").alias("v"), F.col("dst").alias("nbr"), zero.alias("i"), one.alias("o")).union(g.edges.select("dst", "src", one, zero))
    pairs = ends.groupBy("v", "nbr").agg(F.sum("i").alias("i"), F.sum("o").alias("o"))
    counted = pairs.groupBy("v").agg(F.sum("i").alias("d_in"), F.sum("o").alias("d_out"), F.count("*").alias("deg"))
    fill = lambda c: F.coalesce(c, zero).alias(c)
    return g.vertices.join(counted, "v", "left").select("v", fill("d_in"), fill("d_out"), fill("deg"))


def induce(g: LabelGraph, keep: DataFrame) -> LabelGraph:
    """The subgraph on vertices ``keep`` (v)."""
    edges = g.edges.join(keep.select(F.col("v").alias("src")), "src", "left_semi").join(keep.select(F.col("v").alias("dst")), "dst", "left_semi")
    return LabelGraph(g.vertices.join(keep.select("v"), "v", "left_semi"), edges.select("src", "dst", "phi"))


def ego(g: LabelGraph, seeds: DataFrame) -> LabelGraph:
    """The subgraph on seeds and all their neighbours."""
    near = both_ways(g.edges).join(seeds.select("v"), "v", "left_semi").select(F.col("nbr").alias("v"))
    return induce(g, near.union(seeds.select("v")).distinct())


def restrict(g: LabelGraph, delta: int | list[int] | Column) -> LabelGraph:
    """Edges that some mask within delta admits."""
    mask = delta if isinstance(delta, Column) else F.lit(delta).cast("bigint" if isinstance(delta, int) else "array<bigint>")
    return LabelGraph(g.vertices, g.edges.filter(algebra(g.edges).admits(F.col("phi"), mask)))


def stats(g: LabelGraph) -> DataFrame:
    """One row: n, m, d_max, m_per_n, masks (words of wide ones), bytes."""
    d = degrees(g).agg(F.count("*").alias("n"), F.max("deg").alias("d_max"))
    e = g.edges.agg(F.count("*").alias("m"), F.coalesce(F.sum(algebra(g.edges).words(F.col("phi"))), F.lit(0)).cast("bigint").alias("masks"))
    return d.crossJoin(e).select("n", "m", "d_max", F.round(F.col("m") / F.col("n"), 6).alias("m_per_n"), "masks", (16 * F.col("m") + 8 * F.col("masks")).alias("bytes"))


def path_label(g: LabelGraph, paths: DataFrame) -> DataFrame:
    """(pid, hops, phi): frontier of each vertex list in ``paths`` (pid, path); null where an edge is missing."""
    steps = paths.select("pid", F.posexplode("path").alias("pos", "src")).withColumn("dst", F.lead("src").over(Window.partitionBy("pid").orderBy("pos"))).filter("dst IS NOT NULL")
    known = steps.join(g.edges, ["src", "dst"], "left")
    gathered = known.groupBy("pid").agg(F.count("*").alias("hops"), F.count("phi").alias("have"), F.sort_array(F.collect_list(F.struct("pos", "phi"))).alias("steps"))
    masks = algebra(g.edges)
    start = F.array(masks.nothing())
    folded = F.aggregate("steps", start, lambda a, s: masks.cross(a, F.coalesce(s["phi"], start)))
    return gathered.select("pid", "hops", F.when(F.col("hops") == F.col("have"), folded).alias("phi"))
