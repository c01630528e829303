"""Block-transfer cost model: deterministic counts of 8 KiB blocks for builds and queries."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.masks import admits
from ..operators.graph import LabelGraph
from .hierarchy import Hierarchy

BLOCK = 8192


def scan_blocks(size: int, block: int = BLOCK) -> int:
    """Blocks of one sequential pass over ``size`` bytes."""
    return math.ceil(size / block)


def sort_blocks(size: int, memory: int, block: int = BLOCK) -> int:
    """Blocks that an external merge sort moves: the file's blocks times its merge levels, one at least."""
    blocks = scan_blocks(size, block)
    return blocks * max(1, math.ceil(math.log(max(blocks, 1)) / math.log(max(memory / block, 2)) - 1e-9))


def build_blocks(h: Hierarchy, memory: int, batches: int = 1) -> int:
    """Over all rounds, a sort of the graph and ``batches`` scans of it."""
    return sum(sort_blocks(r["bytes"], memory) + batches * scan_blocks(r["bytes"]) for r in h.trace_rows if r["kept"])


def sweep_blocks(h: Hierarchy) -> int:
    """Blocks of one pass over up and down file: what a query, or a batch, reads."""
    return scan_blocks(h.size_bytes())


def admitted_bytes(g: LabelGraph, delta: int) -> int:
    """Bytes of the edges that a delta admits."""
    return 24 * g.edges.filter(admits(F.col("phi"), F.lit(delta).cast("bigint"))).count()


def external_blocks(rounds: int, edge_bytes: int, visited: int, memory: int) -> int:
    """Disk search with nothing resident: every level scans the edges, sorts the candidates and scans what was visited."""
    return rounds * (scan_blocks(edge_bytes) + sort_blocks(max(8 * visited // max(rounds, 1), 1), memory) + scan_blocks(8 * visited))


def semi_external_blocks(passes: int, edge_bytes: int) -> int:
    """Disk search with resident vertex states: every pass scans the edges."""
    return passes * scan_blocks(edge_bytes)


def disagreements(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: queries that two answer sets see differently; 0 for exact methods."""
    both = a.select("qid", F.col("reachable").alias("x")).join(b.select("qid", F.col("reachable").alias("y")), "qid", "full")
    return both.filter("NOT (x <=> y)").agg(F.count("*").alias("disagreements"))
