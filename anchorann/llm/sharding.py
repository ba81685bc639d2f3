"""Sharding: contiguous partition with the smallest possible largest shard.

Documents with equal texts form one atomic group. Groups are ordered by a 63-bit hash of the text, so
a cut point is a number and a document's shard is a comparison with the cut points. The smallest
capacity for which greedy filling needs at most `shards` shards is found by binary search. Sums over
runs of the order are taken on the cluster and at most RUNS of them are looked at on the driver; runs
in which a cut may fall are split further until the cuts are exact.

Nulls: a null text has no bytes and all null texts form one group; size is bytes + 1. Repeated rows
are rows of the same group. Empty tables give empty results. Columns added here replace columns of
the same name. With fewer groups than shards some shards are empty.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

#: Runs of the order whose sums the driver holds at once (24 bytes each).
RUNS = 1 << 16
#: Ranges of the order that one round of sums asks for.
RANGES = 64
#: Bits of the order key.
KEY_BITS = 63
#: Rows of a shard that one task numbers at a time.
BLOCK_ROWS = 50_000


def order_key(text) -> F.Column:
    """Place of a text in the order of groups: equal texts, equal places."""
    return F.when(text.isNull(), F.lit(0)).otherwise(F.shiftrightunsigned(F.xxhash64(text), 64 - KEY_BITS))


class Run:
    """Groups whose keys lie in [first, first + 2**bits) and the sum of their sizes."""

    __slots__ = ("first", "bits", "size")

    def __init__(self, first: int, bits: int, size: int) -> None:
        self.first, self.bits, self.size = first, bits, size


def fill(runs: list[Run], capacity: int, shards: int, whole: bool) -> list[int] | None:
    """Greedy filling: indexes of runs at which shards after the first begin, None if `shards` don't do.

    whole: a run can't be cut (what this finds is possible); else a run of more than one key may be
    cut anywhere (what this rejects is impossible)."""
    starts: list[int] = []
    used = 0
    for i, run in enumerate(runs):
        if used + run.size <= capacity:
            used += run.size
            continue
        if whole or run.bits == 0:
            if run.size > capacity:
                return None
            starts.append(i)
            used = run.size
        else:
            over = used + run.size - capacity
            more = -(-over // capacity)
            starts += [i] * more
            used = over - (more - 1) * capacity
        if len(starts) >= shards:
            return None
    return starts


def least(runs: list[Run], shards: int, whole: bool, low: int, high: int) -> int:
    """Binary search for the smallest capacity in [low, high] that fill() accepts."""
    while low < high:
        mid = (low + high) // 2
        if fill(runs, mid, shards, whole) is None:
            low = mid + 1
        else:
            high = mid
    return low


def sums(rows: DataFrame, asked: list[tuple[int, int]], bits: int) -> dict[int, int]:
    """Sizes by run of 2**bits keys, within the asked key ranges [first, end); at most RUNS runs."""
    key = F.col("order_key")
    if asked != [(0, 1 << KEY_BITS)]:
        inside = F.lit(False)
        for first, end in asked:
            inside = inside | ((key >= F.lit(first)) & (key <= F.lit(end - 1)))
        rows = rows.where(inside)
    found = rows.groupBy(F.shiftright(key, bits).alias("run")).agg(F.sum("size").alias("size"))
    return {r["run"]: r["size"] for r in found.collect()}


def minimax_cuts(rows: DataFrame, shards: int, runs_at_once: int = RUNS) -> tuple[list[int], int]:
    """First keys of shards 1, 2, ... and the smallest capacity, for rows (order_key, size)."""
    step = max(1, (runs_at_once // 2).bit_length() - 1)
    bits = KEY_BITS - step
    runs = [Run(k << bits, bits, s) for k, s in sorted(sums(rows, [(0, 1 << KEY_BITS)], bits).items())]
    while True:
        total = sum(r.size for r in runs)
        if not total:
            return [], 0
        low = least(runs, shards, False, -(-total // shards), total)
        high = least(runs, shards, True, low, total)
        early, late = fill(runs, low, shards, False), fill(runs, high, shards, True)
        if low == high and all(runs[i].bits == 0 or fill(runs, low, shards, False) == late for i in early):
            break
        # whatever the capacity in [low, high] is, its j-th cut lies between the j-th cuts of both
        doubtful: set[int] = set()
        for j in range(max(len(early), len(late))):
            a = early[j] if j < len(early) else len(runs) - 1
            b = late[j] if j < len(late) else len(runs) - 1
            doubtful.update(range(max(0, min(a, b) - 1), min(len(runs), max(a, b) + 2)))
        # neighbouring runs of one width are asked for together: a cut takes a few ranges at most
        ranges: list[list[int]] = []
        for i in sorted(i for i in doubtful if runs[i].bits > 0):
            if ranges and ranges[-1][-1] == i - 1 and runs[i].bits == runs[i - 1].bits:
                ranges[-1].append(i)
            else:
                ranges.append([i])
        if not ranges:
            break
        ranges.sort(key=lambda x: -sum(runs[i].size for i in x))
        ranges = ranges[:RANGES]
        picked = {i for x in ranges for i in x}
        widest = max(runs[i].bits for i in picked)
        finer = 0
        while finer < widest - 1 and sum(1 << max(0, runs[i].bits - finer) for i in picked) > max(runs_at_once, 4 * len(picked)):
            finer += 1
        asked = [(runs[x[0]].first, runs[x[-1]].first + (1 << runs[x[-1]].bits)) for x in ranges if runs[x[0]].bits > finer]
        found = sums(rows, asked, finer)
        runs = [r for i, r in enumerate(runs) if i not in picked or r.bits <= finer]
        runs += [Run(k << finer, finer, s) for k, s in found.items()]
        runs.sort(key=lambda r: r.first)
    capacity = least(runs, shards, True, low, max(high, low))
    return [runs[i].first for i in fill(runs, capacity, shards, True) or []], capacity


def shard(docs: DataFrame, shards: int = 8, id_col: str = "doc_id", text_col: str = "text", columns: list[str] | None = None) -> DataFrame:
    """docs (the named columns, else all) with size, text_crc32, shard and slot (gapless in its shard)."""
    text = F.col(text_col)
    bare = docs.drop("size", "text_crc32", "order_key", "shard", "slot")
    rows = bare.withColumns(
        {
            "size": (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long"),
            "text_crc32": F.coalesce(F.crc32(text.cast("binary")), F.lit(0)).cast("long"),
            "order_key": order_key(text),
        }
    )
    # cuts need 16 bytes a row: the texts are read once for them, not once a round
    slim = common.materialise(rows.select(F.col(id_col), "size", "text_crc32", "order_key"), "shard-rows")
    cuts, _ = minimax_cuts(slim, shards)
    at = F.lit(0)
    for cut in cuts:
        at = at + (F.col("order_key") >= F.lit(cut)).cast("int")
    if columns is not None and set(columns) <= {id_col, "size", "text_crc32"}:
        rows = slim
    elif columns is not None:
        rows = rows.select(*dict.fromkeys([*columns, id_col, "size", "text_crc32", "order_key"]))
    rows = rows.withColumn("shard", at)
    # slots: runs of a shard are numbered apart, after the rows of the runs before them; rows without an id are dealt by text
    blocks = max(1, -(-slim.count() // BLOCK_ROWS))
    block = F.pmod(F.xxhash64(F.col(id_col), F.when(F.col(id_col).isNull(), F.col("order_key"))), F.lit(blocks)).cast("int")
    slim = slim.withColumns({"shard": at, "__block": block})
    counts = slim.groupBy("shard", "__block").agg(F.count("*").alias("n"))
    before = Window.partitionBy("shard").orderBy("__block").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select(F.col("shard").alias("__c_shard"), F.col("__block").alias("__c_block"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("__first"))
    inside = Window.partitionBy("shard", "__block").orderBy(id_col, "order_key")
    placed = rows.withColumn("__block", block).withColumn("__nth", F.row_number().over(inside) - 1)
    placed = placed.join(counts, (F.col("shard") == F.col("__c_shard")) & (F.col("__block") == F.col("__c_block")), "left")
    return placed.withColumn("slot", (F.col("__first") + F.col("__nth")).cast("long")).drop("__c_shard", "__c_block", "__first", "__nth", "__block", "order_key")
