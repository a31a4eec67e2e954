"""Sharding by longest-processing-time scheduling.

Rows with equal texts form a group that stays together. Groups go, largest
first, to the least-loaded shard, which a heap finds. Groups of at least
1 / ``HEAP`` of all bytes or rows take one step of the heap each; there are at
most 2 ``HEAP`` of them whatever the data, and the driver sees them. The others,
each below 1 / 4096 of a shard of 16, are scheduled by cells: geometric size
classes (``CLASSES`` per doubling), dealt by hash into cells of about
``CELL_GROUPS`` groups. The driver sees one row a cell and goes on with the loads
that the heap has left: a cell is a level fill followed by heap steps for what is
left, which is what the heap does with equal sizes. Within a cell, groups are
dealt in order of size.

Slots number a shard's rows 0, 1, ... : rows are dealt by their place, not by
their text, to counters of about ``CELL_ROWS`` rows, whose starts are running
sums. So a text or a row that a third of the table repeats is summed before the
shuffle, meets its shard by broadcast and is numbered by many tasks.

Nulls: a null text is a group of its own of size 1, apart from the empty text;
null doc_ids are kept. Repeated rows are rows. Groups of equal size go in order
of their texts' SHA-256, and of equally loaded shards the lowest comes first. An
empty table gives an empty result. Columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from rankstream.plans.stage import cut

SHARDS = 16
HEAP = 65_536
CLASSES = 8
CELL_GROUPS = CELL_ROWS = 1 << 18


def largest_first(sizes: list[int], loads: list[float]) -> list[int]:
    """The shard of each size, given in falling order; ``loads`` are raised."""
    heap = [(load, s) for s, load in enumerate(loads)]
    heapq.heapify(heap)
    out = []
    for size in sizes:
        load, s = heap[0]
        out.append(s)
        loads[s] = load + size
        heapq.heapreplace(heap, (loads[s], s))
    return out


def schedule(cells: list[tuple[int, int]], loads: list[float]) -> list[list[int]]:
    """Quotas by cell and shard for cells of (groups, bytes), given in falling order of mean size; ``loads`` are raised."""
    plan = []
    for groups, size in cells:
        quota, mean = [0] * len(loads), size / groups
        by = sorted(range(len(loads)), key=lambda s: (loads[s], s))
        # The level to which equal pieces would raise the lowest shards.
        total, level = 0.0, 0.0
        for i, s in enumerate(by):
            total += loads[s]
            level = (total + size) / (i + 1)
            if i + 1 == len(by) or level <= loads[by[i + 1]]:
                break
        left = groups
        for s in by:
            quota[s] = min(left, max(0, int((level - loads[s]) / mean)))
            left -= quota[s]
            loads[s] += quota[s] * mean
        for s in largest_first([mean] * left, loads):
            quota[s] += 1
        plan.append(quota)
    return plan


def assign(documents: DataFrame, shards: int = SHARDS) -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard), law ``bytes``."""
    spark = documents.sparkSession
    raw = F.col("text").cast("string").cast("binary")
    slim = documents.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.coalesce(F.octet_length(F.col("text").cast("string")), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce(raw, F.lit(b""))).alias("text_crc32"),
        F.coalesce(F.unhex(F.sha2(raw, 256)), F.lit(b"")).alias("key"),
        F.monotonically_increasing_id().alias("place"),
    )
    rows = cut(slim, "shard-rows")
    groups = cut(rows.groupBy("key").agg(F.sum("size").alias("bytes"), F.count("*").alias("n")), "shard-groups")
    all_ = groups.agg(F.sum("bytes").alias("bytes"), F.sum("n").alias("n")).first()
    is_large = (F.col("bytes") * HEAP >= (all_["bytes"] or 0)) | (F.col("n") * HEAP >= (all_["n"] or 0))
    loads = [0.0] * shards
    first = groups.where(is_large).orderBy(F.desc("bytes"), "key").select("key", "bytes").toArrow()
    chosen = largest_first(first.column("bytes").to_pylist(), loads)
    large = spark.createDataFrame(list(zip(first.column("key").to_pylist(), chosen, strict=True)), "key binary, shard int")

    small = groups.where(~is_large).withColumn("class", F.floor(F.log2("bytes") * CLASSES).cast("int"))
    cells_of = {r["class"]: -(-r["n"] // CELL_GROUPS) for r in small.groupBy("class").agg(F.count("*").alias("n")).collect()}
    # A row for each of at most 64 * CLASSES classes.
    salts = F.broadcast(spark.createDataFrame(list(cells_of.items()), "class int, salts long"))
    small = cut(small.join(salts, "class").select("key", "bytes", "class", F.pmod(F.xxhash64("key"), F.col("salts")).alias("cell")), "shard-cells")
    cells = small.groupBy("class", "cell").agg(F.count("*").alias("n"), F.sum("bytes").alias("b")).collect()
    cells.sort(key=lambda c: (-c["b"] / c["n"], c["class"], c["cell"]))
    starts = list(loads)
    plan = schedule([(c["n"], c["b"]) for c in cells], loads)
    dealt = []
    for c, quota in zip(cells, plan, strict=True):
        # Shards with less so far come first, so the larger groups of a cell go there.
        order = sorted((s for s in range(shards) if quota[s]), key=lambda s: (starts[s], s))
        for s in order:
            starts[s] += quota[s] * c["b"] / c["n"]
        least = min(quota[s] for s in order)
        ends, end = [], 0
        for s in order:
            end += quota[s] - least
            ends.append(end)
        dealt.append((c["class"], c["cell"], order, least, ends))
    quotas = spark.createDataFrame(dealt, "class int, cell long, shards array<int>, least long, ends array<long>")
    # Ranks go to and fro over the cell's shards while each has some left, the rest (its smallest groups) by what remains.
    rank0, k = F.col("rank") - 1, F.size("shards")
    place = F.pmod(rank0, k)
    swept = F.when(F.floor(rank0 / k) % 2 == 0, place).otherwise(k - 1 - place)
    rest = rank0 - F.col("least") * k
    spot = F.when(rest < 0, swept).otherwise(F.size(F.filter("ends", lambda x: x <= rest)))
    ranked = small.withColumn("rank", F.row_number().over(Window.partitionBy("class", "cell").orderBy(F.desc("bytes"), "key")))
    placed = ranked.join(F.broadcast(quotas), ["class", "cell"]).select("key", F.get("shards", spot.cast("int")).alias("shard"))

    counters = -(-(all_["n"] or 0) // (shards * CELL_ROWS)) or 1
    both = rows.join(F.broadcast(large), "key").unionByName(rows.join(F.broadcast(large), "key", "left_anti").join(placed, "key"))
    salted = cut(both.withColumn("salt", F.pmod(F.xxhash64("place"), F.lit(counters)).cast("int")), "shard-placed")
    bases, s0 = [], {}
    for s, salt, n in sorted(tuple(r) for r in salted.groupBy("shard", "salt").agg(F.count("*").alias("n")).collect()):
        bases.append((s, salt, s0.get(s, 0)))
        s0[s] = s0.get(s, 0) + n
    base = spark.createDataFrame(bases, "shard int, salt int, base long")
    within = F.row_number().over(Window.partitionBy("shard", "salt").orderBy("place"))
    out = salted.withColumn("within", within).join(F.broadcast(base), ["shard", "salt"])
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("base") + F.col("within") - 1).alias("slot"), F.lit(None).cast("int").alias("grown_shard"))


def balance(assigned: DataFrame) -> DataFrame:
    """Bytes and rows by shard, and each shard's bytes over the mean."""
    by = assigned.groupBy("shard").agg(F.sum("size").alias("bytes"), F.count("*").alias("n_rows"))
    mean = by.agg(F.avg("bytes").alias("mean"))
    return by.join(F.broadcast(mean)).withColumn("over_mean", F.col("bytes") / F.col("mean")).drop("mean")
