"""Edge files: delimited edge lists, JSON lines, triples, bucketed tables, and a Python data source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..schema import RAW_EDGES


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t") -> DataFrame:
    """src, dst, label lines; lines that begin with # are comments."""
    return spark.read.schema(RAW_EDGES).option("comment", "#").csv(path, sep=sep)


def write_edge_list(raw: DataFrame, path: str, sep: str = "\t") -> None:
    raw.select("src", "dst", "label").write.mode("overwrite").csv(path, sep=sep)


def read_edge_json(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(RAW_EDGES).json(path)


def write_edge_json(raw: DataFrame, path: str) -> None:
    raw.select("src", "dst", "label").write.mode("overwrite").json(path)


def read_triples(spark: SparkSession, path: str) -> DataFrame:
    """Lines of subject, relation and object between white space, ids in the ends: natural-label graphs."""
    p = F.split(F.trim("value"), "\\s+")
    return spark.read.text(path).select(p[0].cast("bigint").alias("src"), p[2].cast("bigint").alias("dst"), p[1].alias("label")).filter("src IS NOT NULL AND dst IS NOT NULL")


def write_triples(raw: DataFrame, path: str) -> None:
    raw.select(F.concat_ws(" ", F.col("src").cast("string"), "label", F.col("dst").cast("string"))).write.mode("overwrite").text(path)


def save_bucketed(edges: DataFrame, name: str, buckets: int = 8) -> None:
    """Tables name_by_src and name_by_dst, bucketed and sorted, so that joins on either end need no shuffle."""
    for key in ("src", "dst"):
        edges.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(f"{name}_by_{key}")


class _Rows(DataSourceReader):
    def __init__(self, rows: list[tuple[int, int, str]], parts: int):
        self.rows, self.parts = rows, parts

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        yield from self.rows[partition.value :: self.parts]


class EdgeSource(DataSource):
    """spark.read.format("label_edges").option("graph", "paper12"): the constant graphs as a data source."""

    @classmethod
    def name(cls) -> str:
        return "label_edges"

    def schema(self) -> str:
        return RAW_EDGES

    def reader(self, schema):
        from .views import FAMILY, PAPER12

        return _Rows({"paper12": PAPER12, "family": FAMILY}[self.options.get("graph", "paper12")], int(self.options.get("parts", "2")))
