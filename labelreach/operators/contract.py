"""Contraction: independent vertices are bypassed by shortcuts from their in- to their out-neighbours.

The in- and out-edges of different vertices of an independent set are disjoint, so one join contracts them all.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.masks import algebra
from .graph import LabelGraph, degrees


@dataclass
class Contracted:
    graph: LabelGraph
    up: DataFrame
    down: DataFrame
    merged: DataFrame

    @property
    def touched(self) -> DataFrame:
        """Edges that are new or whose frontier changed."""
        return self.merged.filter("changed").select("src", "dst")


def incident(g: LabelGraph, mis: DataFrame) -> DataFrame:
    """Edges with an end in the set."""
    return g.edges.join(mis.select(F.col("v").alias("src")), "src", "left_semi").unionByName(g.edges.join(mis.select(F.col("v").alias("dst")), "dst", "left_semi")).select("src", "dst", "phi")


def ends_in(g: LabelGraph, mis: DataFrame) -> DataFrame:
    """(src, dst, phi, from_set, to_set): edges, and which of their ends are in the set."""
    inside = lambda end, name: mis.select(F.col("v").alias(end), F.lit(True).alias(name))
    both = g.edges.join(inside("src", "from_set"), "src", "left").join(inside("dst", "to_set"), "dst", "left")
    return both.select("src", "dst", "phi", F.coalesce("from_set", F.lit(False)).alias("from_set"), F.coalesce("to_set", F.lit(False)).alias("to_set"))


def contract(g: LabelGraph, mis: DataFrame, ends: DataFrame | None = None) -> Contracted:
    """Without the set: shortcuts merged into what is left; the removed out- and in-edges; the merged edges with
    a mark at those that are new or whose frontier changed. Vertices that lack in- or out-edges fall out of the join, their edges just go.
    ends: ends_in of both, where it is a table."""
    masks = algebra(g.edges)
    ends = ends_in(g, mis) if ends is None else ends
    up, down = ends.filter("from_set").select("src", "dst", "phi"), ends.filter("to_set").select("src", "dst", "phi")
    left = down.select(F.col("dst").alias("v"), F.col("src").alias("u"), F.col("phi").alias("p"))
    right = up.select(F.col("src").alias("v"), F.col("dst").alias("w"), F.col("phi").alias("q"))
    shortcuts = left.join(right, "v").filter("u <> w").select(F.col("u").alias("src"), F.col("w").alias("dst"), masks.cross(F.col("p"), F.col("q")).alias("phi"))
    rest = ends.filter("NOT from_set AND NOT to_set").select("src", "dst", "phi")
    rows = rest.select("src", "dst", F.explode("phi").alias("mask"), F.lit(1).alias("old")).union(shortcuts.select("src", "dst", F.explode("phi"), F.lit(0)))
    # Distinct (pair, mask, old) map-side first: a pair holds its distinct masks however many shortcuts meet there.
    gathered = rows.groupBy("src", "dst").agg(masks.minimal(F.collect_set("mask")).alias("phi"), F.array_sort(F.collect_set(F.when(F.col("old") == 1, F.col("mask")))).alias("was"))
    merged = gathered.select("src", "dst", "phi", (F.col("phi") != F.col("was")).alias("changed"))
    vertices = g.vertices.join(mis, "v", "left_anti")
    return Contracted(LabelGraph(vertices, merged.select("src", "dst", "phi")), up, down, merged)


def contract_one(g: LabelGraph, v: int) -> LabelGraph:
    """One vertex bypassed."""
    return contract(g, g.vertices.filter(F.col("v") == v)).graph


def contract_each(g: LabelGraph, mis: DataFrame) -> LabelGraph:
    """Vertex after vertex, a pass over the edges for each: the plain form, for small graphs."""
    for r in mis.orderBy("v").collect():
        g = contract_one(g, r["v"]).settled("each")
    return g


def fill_of(made: Contracted) -> DataFrame:
    """The same, from the edges that a contraction took away."""
    into = made.down.groupBy(F.col("dst").alias("v")).agg(F.count("*").alias("i"))
    out = made.up.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("o"))
    return into.join(out, "v").agg(F.coalesce(F.sum(F.col("i") * F.col("o")), F.lit(0)).cast("bigint").alias("fill"))


def fill_estimate(g: LabelGraph, mis: DataFrame) -> DataFrame:
    """One row: shortcut candidates of the set, the sum of d_in * d_out."""
    return degrees(g).join(mis, "v", "left_semi").agg(F.coalesce(F.sum(F.col("d_in") * F.col("d_out")), F.lit(0)).cast("bigint").alias("fill"))
