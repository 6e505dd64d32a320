"""Sharding by bytes: global prefix sums of document sizes, cut at equal targets into contiguous shards.

Each document's size and checksum are taken in one pass over the texts; only these few bytes for each document are range-partitioned by
doc_id. The sizes of the partitions (one row each) give each partition's place in the global order, and a document belongs to the shard
in whose target range the middle of its bytes falls. So shards are contiguous in doc_id order, and each one's bytes differ from
the target by less than one document at either end.

Defined results: a null text has only the fixed overhead and the checksum of no bytes. Null doc_ids come first; rows with equal
doc_ids keep the order in which they were read. An empty table gives an empty result. Columns other than doc_id and text are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .runtime import cut, ship, with_columns
from .worker import tidy

SHARDS = 24
OVERHEAD = 8
#: Rows of the size table for each partition, about.
PART_ROWS = 200_000

SIZED = "doc_id long, size long, text_crc32 long"


def sizes(docs: DataFrame) -> DataFrame:
    """doc_id, size in bytes and CRC-32 of each text's UTF-8 bytes."""
    text = F.coalesce(F.col("text"), F.lit(""))
    own = with_columns(docs, ["doc_id", "text"])
    return own.select(F.col("doc_id").cast("long"), (F.octet_length(text) + F.lit(OVERHEAD)).cast("long").alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"))


def _assign(start: dict[int, int], total: int, shards: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before = None
        for batch in batches:
            if not batch.num_rows:
                continue
            size, part = np.asarray(batch.column(1)), int(batch.column(3)[0].as_py())
            before = start[part] if before is None else before
            end = before + np.cumsum(size)
            middle2 = 2 * end - size  # twice the middle
            # Python integers: twice the total times the shards may pass 64 bits.
            edges = np.array([-(-2 * total * k // shards) for k in range(1, shards)], dtype=np.uint64)
            shard = np.searchsorted(edges, middle2.astype(np.uint64), side="right").astype(np.int32)
            before = int(end[-1])
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(shard)], [*batch.schema.names, "shard"])

    return run


def _slots(base: dict[tuple[int, int], int]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[int, int] = {}
        for batch in batches:
            if not batch.num_rows:
                continue
            shard, part = np.asarray(batch.column(4)), int(batch.column(3)[0].as_py())
            slot = np.zeros(len(shard), dtype=np.int64)
            for s in np.unique(shard).tolist():
                at = np.flatnonzero(shard == s)
                first = seen.get(s, base[part, s])
                slot[at] = first + np.arange(len(at))
                seen[s] = first + len(at)
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(shard), pa.array(slot)], ["doc_id", "size", "text_crc32", "shard", "slot"])

    return run


def shard(spark: SparkSession, docs: DataFrame, shards: int = SHARDS) -> DataFrame:
    """doc_id, size, text_crc32, shard and slot (gapless from 0 in each shard) of every document."""
    ship(spark)
    sized = cut(spark, sizes(docs).withColumn("line", F.monotonically_increasing_id()))
    parts = max(1, -(-sized.count() // PART_ROWS), int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = sized.repartitionByRange(parts, F.col("doc_id").asc_nulls_first(), "line").sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "line")
    ordered = cut(spark, dealt.select("doc_id", "size", "text_crc32", F.spark_partition_id().alias("part")))
    # One row for each partition of the size table, whatever its rows.
    start, total = {}, 0
    for part, own in sorted(map(tuple, ordered.groupBy("part").agg(F.sum("size")).collect())):
        start[part], total = total, total + own
    placed = ordered.mapInArrow(tidy(_assign(start, total, shards)), SIZED + ", part int, shard int")
    base: dict[tuple[int, int], int] = {}
    count: dict[int, int] = {}
    for part, s, n in sorted(map(tuple, placed.groupBy("part", "shard").count().collect())):
        base[part, s] = count.get(s, 0)
        count[s] = base[part, s] + n
    return placed.mapInArrow(tidy(_slots(base)), SIZED + ", shard int, slot long")
