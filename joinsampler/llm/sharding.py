"""Sharding: groups that must stay together, largest first, to the least loaded shard."""

from __future__ import annotations

import heapq
import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import materialize, with_rank

#: Size classes keep this many leading bits, so that there are under 2**MANTISSA * 64 of them at any scale.
MANTISSA = 10
#: Rows of a group from which on it may be dealt to several tasks.
HOT = 1000


def plan_shards(classes: list[tuple[int, int, int]], shards: int) -> list[list[int]]:
    """Longest processing time over classes (class, groups, bytes), the largest class first: groups for each shard.

    A class of few groups goes group by group through the heap; a large one is poured up to a level first, which
    is what the heap would do with equal groups, and its last groups go through the heap.
    """
    loads = [(0, s) for s in range(shards)]
    out = []
    for _, n, total in classes:
        mean, counts = total / n, [0] * shards
        if n > 64 * shards:
            low, high = 0.0, max(x for x, _ in loads) + total
            for _ in range(200):
                mid = (low + high) / 2
                if sum(max(0, math.floor((mid - x) / mean)) for x, _ in loads) <= n:
                    low = mid
                else:
                    high = mid
            for x, s in loads:
                counts[s] = max(0, math.floor((low - x) / mean))
            loads = [(x + counts[s] * mean, s) for x, s in loads]
        heapq.heapify(loads)
        for _ in range(n - sum(counts)):
            x, s = heapq.heappop(loads)
            counts[s] += 1
            heapq.heappush(loads, (x + mean, s))
        out.append(counts)
    return out


def shard_documents(docs: DataFrame, shards: int = 8) -> DataFrame:
    """doc_id, size, text_crc32, group_sha256, law, shard, slot, grown_shard for every row of ``docs``.

    Groups are equal texts; null texts are a group of their own of size 1 a row. Sizes are UTF-8 bytes plus 1,
    the law is ``bytes``. Repeated rows keep a slot each; a null doc_id stays null. Slots count from 0 in each
    shard without gaps. An empty table gives an empty result. Extra columns are not read.

    Only size classes (a bounded number) reach the driver. Texts are read and digested once, and never shuffled:
    their digest, size and checksum are. Rows of a group that holds over a thousandth of all are dealt to several
    tasks by salt; there are under a thousand such groups.
    """
    spark = docs.sparkSession
    rows = docs.select(
        F.col("doc_id"),
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")).alias("text_crc32"),
        F.coalesce(F.sha2(F.col("text").cast("binary"), 256), F.lit("null")).alias("group_sha256"),
    )
    rows = materialize(rows, "shard-rows")
    total = rows.count()
    groups = rows.groupBy("group_sha256").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("members"))
    scale = f"cast(greatest(0, length(bin(bytes)) - {MANTISSA}) as int)"
    groups = materialize(groups.withColumn("class", F.expr(f"shiftright(bytes, {scale}) + {1 << MANTISSA}L * {scale}")), "shard-groups")
    classes = [(r["class"], r["n"], r["b"]) for r in groups.groupBy("class").agg(F.count(F.lit(1)).alias("n"), F.sum("bytes").alias("b")).orderBy(F.desc("class")).collect()]
    plan = [(c, s, k) for (c, _, _), counts in zip(classes, plan_shards(classes, shards), strict=True) for s, k in enumerate(counts) if k]
    plan_df = spark.createDataFrame(plan, "class long, shard int, k long")
    upto = Window.partitionBy("class").orderBy("shard").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    plan_df = plan_df.select("class", "shard", F.sum("k").over(upto).alias("hi"))
    where = F.xxhash64("group_sha256")
    ranked = with_rank(groups.select("class", "group_sha256", "members"), ["class"], where, [where, F.col("group_sha256")], sum(n for _, n, _ in classes), "rank")
    placed = ranked.join(F.broadcast(plan_df.groupBy("class").agg(F.collect_list(F.struct("hi", "shard")).alias("plan"))), "class")
    hot = max(HOT, total // 1000)
    salts = F.when(F.col("members") > hot, F.ceil(F.col("members") / hot)).otherwise(1).cast("int")
    placed = placed.select("group_sha256", F.expr("array_min(filter(plan, p -> p.hi > rank)).shard").alias("shard"), F.explode(F.sequence(F.lit(0), salts - 1)).alias("salt"))
    crowds = groups.filter(F.col("members") > hot).select("group_sha256", salts.alias("salts"))
    spread = F.xxhash64("doc_id", "text_crc32")
    salted = rows.join(F.broadcast(crowds), "group_sha256", "left").withColumn("salt", F.pmod(spread, F.coalesce("salts", F.lit(1))).cast("int"))
    sharded = salted.join(placed, ["group_sha256", "salt"]).drop("salt", "salts")
    out = with_rank(sharded, ["shard"], spread, [spread, F.col("doc_id"), F.col("group_sha256")], total, "slot")
    return out.select("doc_id", "size", "text_crc32", "group_sha256", F.lit("bytes").alias("law"), F.col("shard").cast("int"), F.col("slot").cast("long"), F.lit(None).cast("int").alias("grown_shard"))
