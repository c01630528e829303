"""Shared pieces of the training-data operators: table access, a text expression, durable intermediate tables."""

from __future__ import annotations

import ctypes
import gc
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import settle

__all__ = ["cut", "framed", "lower_ascii", "released", "settle", "table"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lower_ascii(text: Column) -> Column:
    """Lower case for A-Z alone. A text of ASCII characters takes the quicker function, which does the same to it."""
    each = F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.when(F.octet_length(text) == F.length(text), F.lower(text)).otherwise(each)


#: Rows of a batch that ``framed`` gives, and of the parts that ``cut`` makes.
FRAME_ROWS, CUT_ROWS = 1000, 500


def cut(batches: Iterator) -> Iterator:
    """Batches in parts of few rows: Spark's may have all texts of a task, whose Python values are then never there at once."""
    for b in batches:
        for i in range(0, b.num_rows, CUT_ROWS):
            yield b.slice(i, CUT_ROWS)


def framed(work: Callable[[Iterator], Iterator], schema: str) -> Callable[[Iterator], Iterator]:
    """A mapper of Arrow batches out of one of frames, which gives rows of ``schema``. A column that Arrow makes in several
    chunks leaves as several batches; the mapper of frames that Spark has fails there."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    fields = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches):
        for frame in work(b.to_pandas() for b in batches):
            for i in range(0, len(frame), FRAME_ROWS):
                part = frame.iloc[i : i + FRAME_ROWS]
                yield from pa.Table.from_arrays([pa.array(part[f.name], f.type) for f in fields], schema=fields).to_batches()

    return run


def released(work: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """A mapper that gives its memory back to the system at its end, as workers live on between stages."""

    def run(batches):
        yield from work(batches)
        gc.collect()
        pa.default_memory_pool().release_unused()
        try:
            ctypes.CDLL(None).malloc_trim(0)
        except (AttributeError, OSError):  # a C library without it
            pass

    return run
