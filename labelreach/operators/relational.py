"""Relational operators around the graph methods, as DataFrame plans: range and as-of joins, samples, label subsets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def range_pairs(events: DataFrame, minutes: int) -> DataFrame:
    """(a, b): events of one user at most ``minutes`` apart, a first. Time is cut into buckets of that length, so the join
    is an equi-join on user and bucket, and only neighbouring buckets meet."""
    width = minutes * 60
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    base = events.select("user_id", "event_id", at.alias("at"), F.floor(at / (width * 1_000_000)).alias("bucket"))
    later = base.select("user_id", F.col("event_id").alias("b"), F.col("at").alias("bt"), F.explode(F.array("bucket", F.col("bucket") - 1)).alias("bucket"))
    near = base.join(later, ["user_id", "bucket"])
    first = (F.col("at") < F.col("bt")) | ((F.col("at") == F.col("bt")) & (F.col("event_id") < F.col("b")))
    return near.filter(first & (F.col("bt") - F.col("at") <= width * 1_000_000)).select(F.col("event_id").alias("a"), "b")


def asof_previous(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """Every row of ``left`` (key, at, id) with the last ``value`` of ``right`` at or before it: one sort of both sides."""
    both = left.select(key, at, "id", F.lit(None).cast(right.schema[value].dataType).alias(value), F.lit(1).alias("side")).union(right.select(key, at, F.lit(None).cast(left.schema["id"].dataType), value, F.lit(0)))
    w = Window.partitionBy(key).orderBy(at, "side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("found", F.last(value, True).over(w)).filter("side = 1").select("id", F.col("found").alias(value))


def label_subsets(codes: DataFrame, size: int) -> DataFrame:
    """(delta): every label set of a size, by repeated cross joins of the label dictionary, which has a row for each label."""
    one = codes.select(F.col("bit").alias("top"), F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("bit")).alias("mask"))
    sets = one.select("top", F.col("mask").alias("delta"))
    for _ in range(size - 1):
        sets = sets.alias("a").join(one.alias("b"), F.col("a.top") < F.col("b.top")).select(F.col("b.top").alias("top"), F.col("a.delta").bitwiseOR(F.col("b.mask")).alias("delta"))
    return sets.select("delta")


def sample_vertices(vertices: DataFrame, every: int) -> DataFrame:
    """Vertices whose id a number divides: a sample that SQL finds again."""
    return vertices.filter(F.col("v") % every == 0)
