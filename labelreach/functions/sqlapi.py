"""SQL surface: mask functions that Catalyst inlines, and a table function over a resident core."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

SQL_FUNCTIONS = [
    """CREATE OR REPLACE TEMPORARY FUNCTION mask_minimal(a ARRAY<BIGINT>) RETURNS ARRAY<BIGINT>
       RETURN array_sort(filter(array_distinct(a), x -> NOT exists(a, y -> y <> x AND (y & ~x) = 0)))""",
    """CREATE OR REPLACE TEMPORARY FUNCTION mask_cross(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS ARRAY<BIGINT>
       RETURN mask_minimal(flatten(transform(a, x -> transform(b, y -> x | y))))""",
    "CREATE OR REPLACE TEMPORARY FUNCTION mask_merge(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS ARRAY<BIGINT> RETURN mask_minimal(concat(a, b))",
    "CREATE OR REPLACE TEMPORARY FUNCTION mask_admits(a ARRAY<BIGINT>, delta BIGINT) RETURNS BOOLEAN RETURN exists(a, x -> (x & ~delta) = 0)",
    "CREATE OR REPLACE TEMPORARY FUNCTION mask_covers(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BOOLEAN RETURN forall(b, y -> exists(a, x -> (x & ~y) = 0))",
]


def register_functions(spark: SparkSession) -> None:
    """mask_minimal, mask_cross, mask_merge, mask_admits and mask_covers for SQL text."""
    for text in SQL_FUNCTIONS:
        spark.sql(text)


def register_reach_from(spark: SparkSession, graph, name: str = "reach_from") -> None:
    """Table function name(s, delta) -> v over a resident graph, whose size is checked."""
    from ..plans.search import Adjacency

    shared = spark.sparkContext.broadcast(Adjacency.of(graph))

    @udtf(returnType="v: bigint")
    class ReachFrom:
        def eval(self, s: int, delta: int):
            for v in shared.value.reach(np.array([s], np.int64), delta).tolist():
                yield (v,)

    spark.udtf.register(name, ReachFrom)
