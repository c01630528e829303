"""Front door: a graph, its index, and questions in labels."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .operators.graph import LabelGraph, label_codes, label_mask
from .plans import sweep
from .plans.hierarchy import Hierarchy, Options, build_index


class Reachability:
    """From raw edges (src, dst, label) to answers: ``Reachability(raw).index().reach(s, t, ["a", "b"])``."""

    def __init__(self, raw: DataFrame, extra_vertices: DataFrame | None = None):
        self.spark: SparkSession = raw.sparkSession
        self.codes = label_codes(raw)
        self.graph = LabelGraph.from_raw(raw, self.codes, extra_vertices)
        self.hierarchy: Hierarchy | None = None

    def index(self, core_budget_bytes: int = 1 << 20, path: str | None = None, **options) -> Reachability:
        self.hierarchy = build_index(self.graph, path=path, options=Options(core_budget_bytes=core_budget_bytes, **options))
        return self

    def mask(self, labels: list[str] | None) -> int | list[int]:
        """Labels that aren't in the graph are left out; None is every label."""
        return sweep.every_label(self._index()) if labels is None else label_mask(self.codes, labels)

    def reach(self, s: int, t: int, labels: list[str] | None) -> bool:
        return sweep.reach(self._index(), s, t, self.mask(labels))

    def reach_expr(self, s: int, t: int, expression: str) -> bool:
        return sweep.reach_expr(self._index(), self.codes, s, t, expression)

    def reach_batch(self, queries: DataFrame, mode: str = "layers") -> DataFrame:
        return sweep.reach_batch(self._index(), queries, mode)

    def _index(self) -> Hierarchy:
        if self.hierarchy is None:
            raise ValueError("call index() first")
        return self.hierarchy
