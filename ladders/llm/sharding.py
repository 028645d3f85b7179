"""Sharding by longest processing time.

Groups of rows that must stay together are taken by falling size, and each goes to the
shard with the least load, which a heap gives. Groups of one size are interchangeable,
so the driver walks over the distinct sizes, not over the groups: a run of equal groups
is dealt at once, exactly as one after the other would be.
"""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, numbered, require

SHARDS = 16
#: Rows that one task numbers.
NUMBERED = 1 << 18
#: Sizes below are told apart exactly, larger ones to 1 part in 2**16, so that the number
#: of distinct sizes is bounded whatever the input.
EXACT_BITS = 16


def deal(sizes: list[tuple[int, int]], shards: int) -> tuple[list[list[int]], list[int]]:
    """Groups per shard for each (size, count), largest first, and the final loads.

    A heap of loads takes one group after another while a run is short. In a long run
    every shard first gets what the level it would be filled to allows, less one.
    """
    heap = [(0, s) for s in range(shards)]
    out = []
    for size, count in sizes:
        got = [0] * shards
        if count > 4 * shards:
            loads = {s: load for load, s in heap}
            lo, hi = min(loads.values()), max(loads.values()) + size * count
            while lo < hi:  # the highest level with at most count groups below it
                level = (lo + hi + 1) // 2
                if sum(max(0, (level - load) // size) for load in loads.values()) <= count:
                    lo = level
                else:
                    hi = level - 1
            for s, load in loads.items():
                got[s] = max(0, (lo - load) // size)
            if sum(got) > count:
                raise AssertionError("level too high")
            heap = [(load + size * got[s], s) for s, load in loads.items()]
            count -= sum(got)
        heapq.heapify(heap)
        for _ in range(count):
            load, s = heap[0]
            got[s] += 1
            heapq.heapreplace(heap, (load + size, s))
        out.append(got)
    loads = [0] * shards
    for load, s in heap:
        loads[s] = load
    return out, loads


def _class(size: str):
    """A size itself below 2**EXACT_BITS, else its leading bits."""
    drop = f"greatest(0, length(bin({size})) - {EXACT_BITS + 1})"
    return F.expr(f"shiftleft(shiftright({size}, {drop}), {drop})")


def shards(docs: DataFrame, group: str | None = None, count: int = SHARDS) -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot) with nearly equal bytes per shard.

    Rows with equal ``group`` (by default equal texts; null counts as empty) share a
    shard. Size is the text's UTF-8 bytes plus 1. Slots of a shard are gapless from 0.
    Repeated rows stay together and get a slot each; an empty table gives no rows; other
    columns are ignored; a very long text is measured whole. Groups of one size are dealt
    in the order of their hash, and of equally loaded shards the lowest number takes the
    next group. Texts are hashed where they are read, once, and never shuffled: their
    measures are kept in the shared folder, so that numbers given to rows stay theirs if
    a stage runs again. The driver gathers one count per distinct size of a group.
    """
    require(docs, "doc_id", "text")
    text = F.coalesce("text", F.lit(""))
    key = F.col(group) if group else text
    rows = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(F.encode(text, "utf-8")).alias("text_crc32"),
        F.xxhash64(key).alias("g1"), F.xxhash64(F.lit(17), key, F.length(key.cast("string"))).alias("g2"), F.monotonically_increasing_id().alias("copy"),
    )
    rows = durable(rows)
    groups = rows.groupBy("g1", "g2").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("rows")).withColumn("class", _class("bytes"))
    classes = groups.groupBy("class").agg(F.count(F.lit(1)).alias("n"), F.sum("rows").alias("rows")).collect()
    table = sorted(((r["class"], r["n"]) for r in classes), reverse=True)
    dealt, _ = deal(table, count)
    tasks = 64 + sum(r["rows"] for r in classes) // NUMBERED
    ends = []
    for (size, _), got in zip(table, dealt):
        at, upto = 0, []
        for n in got:
            at += n
            upto.append(at)
        ends.append((size, upto))
    plan = docs.sparkSession.createDataFrame(ends, "class long, upto array<long>")
    ranked = numbered(groups.drop("rows"), ["class"], ["g1", "g2"], "number", "g1", tasks)
    placed = ranked.join(plan, "class").select("g1", "g2", F.expr("cast(size(filter(upto, u -> u <= number)) as int)").alias("shard"))
    out = rows.join(placed, ["g1", "g2"])
    out = numbered(out, ["shard"], ["doc_id", "copy"], "slot", "copy", tasks)
    return out.select("doc_id", "size", "text_crc32", "shard", F.col("slot").cast("long").alias("slot"))
