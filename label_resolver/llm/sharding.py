"""Contiguous shards of near-equal bytes, cut from global prefix sums.

Rows are put in id order by range partitions; each partition sums its own bytes, the few
partition totals are summed in order, and the resulting global offset of a row picks its
shard. The only thing shuffled is (id, size, checksum), never the text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .support import ROW, batch_of, materialise, own_names_aside, with_row

#: Bytes that a row costs besides its text.
ROW_BYTES = 16

_LOCAL = pa.schema([("doc_id", pa.int64()), ("size", pa.int64()), ("text_crc32", pa.int64()), ("part", pa.int64()), ("local_start", pa.int64()), ("local_index", pa.int64())])


def _running(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    part, total, index = TaskContext.get().partitionId(), 0, 0
    for b in batches:
        size = b.column("size").to_numpy(zero_copy_only=False)
        ends = np.cumsum(size)
        yield batch_of({"doc_id": b.column("doc_id"), "size": size, "text_crc32": b.column("text_crc32"), "part": np.full(len(size), part), "local_start": total + ends - size, "local_index": index + np.arange(len(size))}, _LOCAL)
        total, index = total + int(size.sum()), index + len(size)


@own_names_aside
def shard(docs: DataFrame, shards: int = 40) -> DataFrame:
    """``doc_id, size, text_crc32, shard, slot``: row order is id, then checksum, then input order.

    A row goes to the shard in which the middle of its bytes falls, so a shard misses its
    target by at most half a row at either end; a row longer than a target can leave a
    shard empty. Null ids come first, null texts have no bytes and checksum 0, equal ids
    are legal. An empty table gives no rows.
    """
    text = F.coalesce(F.col("text"), F.lit(""))
    sized = with_row(docs).select("doc_id", (F.octet_length(text).cast("long") + ROW_BYTES).alias("size"), F.crc32(F.encode(text, "UTF-8")).alias("text_crc32"), ROW)
    keys = ["doc_id", "text_crc32", ROW]
    local = sized.repartitionByRange(*keys).sortWithinPartitions(*keys).drop(ROW)
    local = materialise(local.mapInArrow(_running, "doc_id long, size long, text_crc32 long, part long, local_start long, local_index long"), "shard-local")
    # One row per partition, so the ordered window below works on a list as long as the partition count.
    totals = local.groupBy("part").agg(F.sum("size").alias("bytes"), F.count("*").alias("rows"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select("part", F.coalesce(F.sum("bytes").over(before), F.lit(0)).alias("_bytes"), F.coalesce(F.sum("rows").over(before), F.lit(0)).alias("_rows"), F.sum("bytes").over(Window.partitionBy()).alias("_all"))
    # Whole numbers throughout: doubles would round offsets beyond 2^53 bytes.
    placed = local.join(F.broadcast(offsets), "part").select(
        "doc_id", "size", "text_crc32", (F.col("_rows") + F.col("local_index")).alias("_index"),
        F.least(F.expr(f"(cast(_bytes + local_start + (size div 2) as decimal(38, 0)) * {int(shards)}) div _all"), F.lit(shards - 1)).cast("int").alias("shard"),
    )
    firsts = placed.groupBy("shard").agg(F.min("_index").alias("_first"))
    return placed.join(F.broadcast(firsts), "shard").select("doc_id", "size", "text_crc32", "shard", (F.col("_index") - F.col("_first")).alias("slot"))


def report(docs: DataFrame) -> DataFrame:
    return shard(docs).select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
