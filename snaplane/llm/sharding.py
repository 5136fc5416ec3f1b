"""Karmarkar-Karp differencing of indivisible groups into byte-balanced shards.

Groups are dealt to buckets by hash, about BUCKET_GROUPS to each however many there are;
every bucket is differenced in its own task into a fixed number of bundles. Bundles are items
of the next level, dealt to buckets of their own, until at most DRIVER_ITEMS are left, which
the driver differences into shards. Equal texts form one group and never part. Slots come
from counts per (shard, lot of rows), about LOT_ROWS to a lot, so no task sees a shard.

Rules for special input: null texts form one group of size 1 each row; repeated rows are
placed and numbered each by itself; an empty table gives an empty result; other columns of
the input are not looked at.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snaplane.session import Scratch


BUCKET_GROUPS = 1 << 14
DRIVER_ITEMS = 1 << 14
LOT_ROWS = 1 << 17


def difference(sizes: Sequence[int] | np.ndarray, width: int) -> np.ndarray:
    """The part, 0 to width - 1, of each item: the two partial partitions of largest spread are combined, oppositely ordered.

    A partial partition is a row of sums, largest first. What its parts are called is told
    from the last combination backwards, by the order that each one brought about.
    """
    n = len(sizes)
    if not n:
        return np.zeros(0, np.int64)
    held = {i: [int(s)] + [0] * (width - 1) for i, s in enumerate(sizes)}
    heap = [(-sums[0] if width > 1 else 0, i) for i, sums in held.items()]
    heapq.heapify(heap)
    order = np.zeros((max(0, n - 1), width), np.int16)
    left, right = np.zeros(max(0, n - 1), np.int64), np.zeros(max(0, n - 1), np.int64)
    for turn in range(n - 1):
        a, b = heapq.heappop(heap)[1], heapq.heappop(heap)[1]
        joined = [x + y for x, y in zip(held.pop(a), reversed(held.pop(b)), strict=True)]
        rank = sorted(range(width), key=lambda k: -joined[k])
        order[turn], left[turn], right[turn] = rank, a, b
        held[n + turn] = sums = [joined[k] for k in rank]
        heapq.heappush(heap, (sums[-1] - sums[0], n + turn))
    names = np.zeros((2 * n - 1, width), np.int16)
    names[-1] = np.arange(width)
    for turn in range(n - 2, -1, -1):
        spot = np.empty(width, np.int16)
        spot[order[turn]] = names[n + turn]
        names[left[turn]], names[right[turn]] = spot, spot[::-1]
    return names[:n, 0].astype(np.int64)


def _bundle(bundles: int):
    def run(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches)).sort_by([("bytes", "descending"), ("item", "ascending")])
        cells = difference(table.column("bytes").to_numpy(), bundles)
        yield pa.RecordBatch.from_arrays([table.column("item").combine_chunks(), pa.array([key[0].as_py()] * len(cells), pa.int64()), pa.array(cells, pa.int32()), table.column("bytes").combine_chunks()], names=["item", "bucket", "cell", "bytes"])

    return run


def _dealt(items: DataFrame, count: int, most: int) -> DataFrame:
    return items.withColumn("bucket", F.pmod(F.xxhash64("item"), F.lit(max(1, -(-count // most)))))


def place_groups(groups: DataFrame, shards: int, work: Scratch, bundles: int = 32, bucket_groups: int = BUCKET_GROUPS, driver_items: int = DRIVER_ITEMS) -> DataFrame:
    """(item, shard) of (item, bytes), level after level; what reaches the driver is at most ``driver_items`` sums."""
    if driver_items < 2 * bundles or bucket_groups < 2 * bundles:
        raise ValueError("buckets and the driver need room for the bundles of two buckets")
    name, levels = "items-0", []
    items = work.save(groups.select(F.col("item").cast("string").alias("item"), "bytes"), name)
    count = items.count()
    while count > driver_items:
        placed = work.save(_dealt(items, count, bucket_groups).groupBy("bucket").applyInArrow(_bundle(bundles), "item string, bucket long, cell int, bytes long"), f"placed-{len(levels)}")
        bundle = F.concat_ws("-", "bucket", "cell")
        levels.append(placed.select("item", bundle.alias("bundle")))
        work.free(name)
        name = f"items-{len(levels)}"
        items = work.save(placed.groupBy(bundle.alias("item")).agg(F.sum("bytes").alias("bytes")), name)
        count = items.count()
    left = items.toArrow().sort_by([("bytes", "descending"), ("item", "ascending")])
    moves = left.select(["item"]).append_column("shard", pa.array(difference(left.column("bytes").to_numpy(), shards), pa.int32()))
    found = work.spark.createDataFrame(moves, "item string, shard int")
    for placed in reversed(levels):
        found = placed.join(found.withColumnRenamed("item", "bundle"), "bundle").select("item", "shard")
    return found


def shard_by_bytes(spark: SparkSession, rows: DataFrame, shards: int = 8, bundles: int = 32, bucket_groups: int = BUCKET_GROUPS, driver_items: int = DRIVER_ITEMS, lot_rows: int = LOT_ROWS) -> DataFrame:
    """(doc_id, size, grp, ...) to the same rows with ``shard`` and ``slot``."""
    work = Scratch(spark, "sharding")
    base = work.save(rows.withColumn("__row", F.monotonically_increasing_id()), "rows")
    groups = base.groupBy(F.col("grp").alias("item")).agg(F.sum("size").alias("bytes"))
    located = place_groups(groups, shards, work, bundles, bucket_groups, driver_items).withColumnRenamed("item", "grp")
    lots = max(1, -(-base.count() // (shards * lot_rows)))
    joined = work.save(base.join(located, "grp").withColumn("lot", F.pmod(F.xxhash64("__row"), F.lit(lots)).cast("int")), "placed")
    counts = joined.groupBy("shard", "lot").agg(F.count(F.lit(1)).alias("n"))  # one row per lot
    before = counts.withColumn("before", F.sum("n").over(Window.partitionBy("shard").orderBy("lot").rowsBetween(Window.unboundedPreceding, -1)))
    inside = Window.partitionBy("shard", "lot").orderBy("doc_id", "grp", "__row")
    out = joined.withColumn("nth", F.row_number().over(inside) - 1).join(before.select("shard", "lot", F.coalesce("before", F.lit(0)).alias("before")), ["shard", "lot"])
    result = out.withColumn("slot", (F.col("before") + F.col("nth")).cast("long")).drop("lot", "nth", "before", "__row")
    work.keep_only("placed")
    return result


def shard_documents(spark: SparkSession, docs: DataFrame, shards: int = 8, **options: int) -> DataFrame:
    """Shard documents by text group: size is UTF-8 bytes plus one. ``options`` are those of ``shard_by_bytes``."""
    text = docs["text"].cast("string")
    rows = docs.select(
        docs["doc_id"].cast("long").alias("doc_id"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long").alias("size"),
        F.coalesce(F.crc32(F.encode(text, "UTF-8")), F.lit(0)).cast("long").alias("text_crc32"),
        F.when(text.isNull(), F.lit("null")).otherwise(F.sha2(F.encode(text, "UTF-8"), 256)).alias("grp"),
    )
    return shard_by_bytes(spark, rows, shards, **options)
