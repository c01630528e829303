"""Sharding by sampled splitters: shards of near equal bytes that are key ranges.

Keys are sampled with a chance in proportion to the size of their record, the quantiles of the sample bound fine ranges
(``cells_per_shard`` for each shard), and exact sizes of the ranges are summed over all rows. A range that came out
overfull, as that of a key borne by a third of all rows does, is sampled again on (key, id hash) and subdivided. Runs of
ranges then make up the shards. The sample is bounded by a parameter; everything else sees all rows. What the driver
holds is one row for each range: shards * cells_per_shard and the subdivisions, whatever the size of the table.

Rows of one key lie side by side; they leave their shard only where a range is subdivided. Slots number the rows of a
shard in key order, by counting within ranges, so no task sorts a whole shard.

Defined cases: null keys and ids count as zero; a null size counts as zero; repeated rows each get a slot of their own;
an empty table gives an empty result; other columns pass through, and columns named shard or slot are replaced.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from .common import settle

#: Most keys drawn for the splitters of a pass.
SAMPLE_KEYS = 60_000
#: A range is overfull beyond this many times its share.
OVERFULL = 1.5


def _drawn(df: DataFrame, total: int, want: int, salt: int) -> DataFrame:
    """Rows with chance want * size / total, decided by a hash, so that a rerun task draws the same."""
    u = F.pmod(F.xxhash64("_id", "_key", F.lit(salt)), F.lit(1 << 30)) / float(1 << 30)
    return df.filter(u < F.col("_size") * F.lit(want / max(total, 1))).select("_key", "_mix")


def _quantiles(pairs: list[tuple[int, int]], parts: int) -> list[tuple[int, int]]:
    pairs = sorted(pairs)
    return sorted({pairs[len(pairs) * i // parts] for i in range(1, parts)}) if pairs else []


def _with_cell(df: DataFrame, bounds: list[tuple[int, int]]) -> DataFrame:
    """Adds the number of splitters at or below a row's (key, mix)."""
    keys, mixes = np.array([b[0] for b in bounds], np.int64), np.array([b[1] for b in bounds], np.int64)
    edges = np.unique(keys)
    first, last = np.searchsorted(keys, edges, "left"), np.searchsorted(keys, edges, "right")

    def place(batches):
        for b in batches:
            k, m = (b.column(i).to_numpy(zero_copy_only=False) for i in (b.schema.get_field_index("_key"), b.schema.get_field_index("_mix")))
            cell = np.searchsorted(keys, k, "left")
            at = np.searchsorted(edges, k)
            equal = (at < len(edges)) & (edges[np.minimum(at, max(len(edges) - 1, 0))] == k) if len(edges) else np.zeros(len(k), bool)
            for e in np.unique(at[equal]):
                rows = np.flatnonzero(equal & (at == e))
                cell[rows] = first[e] + np.searchsorted(mixes[first[e] : last[e]], m[rows], "right")
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(cell.astype(np.int32))], names=[*b.schema.names, "_cell"])

    return df.mapInArrow(place, T.StructType([*df.schema.fields, T.StructField("_cell", T.IntegerType())]))


def split_by_size(df: DataFrame, key: str, id_col: str, size: str, shards: int = 40, cells_per_shard: int = 64, passes: int = 3) -> DataFrame:
    """Adds shard (int) and slot (long, gapless from 0 in each shard) by size-weighted splitters over ``key``."""
    own = [c for c in df.columns if c not in ("shard", "slot")]
    zero = F.lit(0).cast("long")
    rows = settle(df.select(*own, F.coalesce(F.col(key).cast("long"), zero).alias("_key"), F.coalesce(F.col(id_col).cast("long"), zero).alias("_id"), F.coalesce(F.col(size).cast("long"), zero).alias("_size")).withColumn("_mix", F.xxhash64("_id")), "shard-rows")
    total = rows.agg(F.sum("_size")).first()[0] or 0
    cells = shards * cells_per_shard
    lowest = -(1 << 63)
    bounds = [(k, lowest) for k, _ in _quantiles([tuple(r) for r in _drawn(rows, total, SAMPLE_KEYS, 0).collect()], cells)]
    for again in range(1, passes + 1):
        placed = _with_cell(rows, sorted(set(bounds)))
        bounds = sorted(set(bounds))
        sums = {r["_cell"]: (r["bytes"], r["n"]) for r in placed.groupBy("_cell").agg(F.sum("_size").alias("bytes"), F.count("*").alias("n")).collect()}
        overfull = [c for c, (b, n) in sums.items() if n > 1 and b > OVERFULL * total / cells]
        if not overfull or again == passes:
            break
        inside = sum(sums[c][0] for c in overfull)
        for r in _drawn(placed.filter(F.col("_cell").isin(overfull)).select("_id", "_key", "_mix", "_size"), inside, SAMPLE_KEYS, again).transform(lambda d: _with_cell(d, bounds)).groupBy("_cell").agg(F.collect_list(F.struct("_key", "_mix")).alias("pairs")).collect():
            bounds += _quantiles([tuple(p) for p in r["pairs"]], max(2, round(sums[r["_cell"]][0] * cells / max(total, 1)) + 1))
    plan, before, filled = [], 0, [0] * shards
    for c in sorted(sums):
        b, n = sums[c]
        shard = min(shards - 1, int((before + b / 2) * shards / total)) if total else 0
        plan.append((c, shard, filled[shard]))
        before, filled[shard] = before + b, filled[shard] + n
    plan_df = df.sparkSession.createDataFrame(plan, "_cell int, _shard int, _from long")
    order = Window.partitionBy("_cell").orderBy("_key", "_mix", "_id")
    # The plan has a row for each range, a number fixed by the parameters.
    return placed.withColumn("_nth", F.row_number().over(order)).join(F.broadcast(plan_df), "_cell").select(*own, F.col("_shard").alias("shard"), (F.col("_from") + F.col("_nth") - 1).cast("long").alias("slot"))


def write_shards(df: DataFrame, path: str) -> None:
    """Writes rows that have shard and slot as one folder for each shard, in slot order within files."""
    df.repartition("shard", F.floor(F.col("slot") / 100_000)).sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
