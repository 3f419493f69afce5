"""Sharding by best-fit-decreasing bin packing.

Groups of equal texts are indivisible. Groups sorted by size enter the bin with the tightest remaining capacity that
still takes them; bins are found in a balanced tree ordered by remaining capacity. For a fixed number of shards the
capacity is the smallest that best-fit-decreasing needs, found by bisection, so shard sizes come out near equal; a
group larger than an even share gets a shard of its own and the rest is packed into the others.

Scale: the plan needs only the histogram of group sizes (different sizes s1 < s2 < … sum to the input at most, so
there are at most sqrt(2 x bytes) of them, in practice far fewer); equal sizes are placed as runs. The plan's runs,
at most (sizes + shards) of them, are joined back by the rank of a group within its size; ranks and slots are counted in
buckets, so no task holds a whole size or a whole shard.

Defined results: a null text has 8 bytes and crc32 0, and null texts are one group, apart from empty texts; repeated rows
are in one group; an empty table gives no rows.
"""

from __future__ import annotations

import random
from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from packedmatch.llm.common import documents, gapless

SHARDS = 24
OVERHEAD = 8


class Treap:
    """A balanced search tree of (remaining, bin) pairs: insert, delete and the least pair not below a bound, in O(log n)."""

    def __init__(self, seed: int = 7):
        self.root, self.draw = None, random.Random(seed).random

    def _split(self, node, key):
        if node is None:
            return None, None
        if node[0] < key:
            node[3], right = self._split(node[3], key)
            return node, right
        left, node[2] = self._split(node[2], key)
        return left, node

    def _join(self, a, b):
        if a is None or b is None:
            return a or b
        if a[1] > b[1]:
            a[3] = self._join(a[3], b)
            return a
        b[2] = self._join(a, b[2])
        return b

    def insert(self, key) -> None:
        left, right = self._split(self.root, key)
        self.root = self._join(self._join(left, [key, self.draw(), None, None]), right)

    def delete(self, key) -> None:
        left, rest = self._split(self.root, key)
        _, right = self._split(rest, (key[0], key[1] + 1))
        self.root = self._join(left, right)

    def ceiling(self, key):
        node, best = self.root, None
        while node is not None:
            if node[0] < key:
                node = node[3]
            else:
                best, node = node[0], node[2]
        return best


def best_fit_decreasing(sizes: Iterable[tuple[int, int]], capacity: int, most: int | None = None):
    """Pack (size, count) classes into bins of `capacity`.

    Gives (runs, remaining): runs are (size, first rank, end rank, bin) and remaining is what each opened bin has
    left; None if more than `most` bins would be needed. Items of equal size are placed together: the tightest bin that takes
    one goes on being the tightest that does until it takes no more.
    """
    tree, remaining, runs = Treap(), [], []
    for size, count in sorted(sizes, reverse=True):
        done = 0
        while done < count:
            found = tree.ceiling((size, -1))
            if found is None:
                if most is not None and len(remaining) >= most or size > capacity:
                    return None
                found = (capacity, len(remaining))
                remaining.append(capacity)
            else:
                tree.delete(found)
            room, b = found
            n = min(count - done, room // size) if size else count - done
            runs.append((size, done, done + n, b))
            done, remaining[b] = done + n, room - n * size
            tree.insert((remaining[b], b))
    return runs, remaining


def pack(sizes: list[tuple[int, int]], shards: int) -> list[tuple[int, int, int, int]]:
    """Runs (size, first rank, end rank, shard) over `shards` shards at the smallest capacity that best-fit-decreasing manages."""
    left = sorted(((s, c) for s, c in sizes if c), reverse=True)
    runs, first, taken = [], 0, {}
    while left and shards - first > 1:
        total = sum(s * c for s, c in left)
        s, c = left[0]
        if s * (shards - first) <= total:
            break
        runs.append((s, taken.get(s, 0), taken.get(s, 0) + 1, first))
        taken[s] = taken.get(s, 0) + 1
        first += 1
        left = ([(s, c - 1)] if c > 1 else []) + left[1:]
    if not left:
        return runs
    total, largest, n = sum(s * c for s, c in left), left[0][0], shards - first
    low, high = max(-(-total // n), largest), max(-(-total // n) + largest, largest)
    best = None
    while best is None:  # such a capacity always suffices: a bin is left only when under `largest` remains
        best = best_fit_decreasing(left, high, n)
        high, top = high * 2, high
    high = top
    while low < high:
        mid = (low + high) // 2
        got = best_fit_decreasing(left, mid, n)
        if got:
            best, high = got, mid
        else:
            low = mid + 1
    return runs + [(s, a + taken.get(s, 0), e + taken.get(s, 0), b + first) for s, a, e, b in best[0]]


def shard(docs: DataFrame, shards: int = SHARDS, id_col: str = "doc_id", text_col: str = "text", order: tuple[Column, Column] | None = None) -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard): every row in a shard, slots from 0 without gaps.

    Slots follow hash buckets of doc_id, or `order`: a coarse whole number and a finer order within it.
    """
    spark = docs.sparkSession
    coarse, fine = order or (F.xxhash64(F.col(id_col)), F.col(id_col))
    rows = docs.select(
        F.col(id_col),
        (F.coalesce(F.octet_length(text_col), F.lit(0)) + OVERHEAD).cast("long").alias("size"),
        F.coalesce(F.crc32(text_col), F.lit(0)).cast("long").alias("text_crc32"),
        F.coalesce(F.unhex(F.sha2(text_col, 256)), F.lit(b"")).alias("_group"),
        coarse.alias("_coarse"),
        fine.alias("_fine"),
    )
    groups = rows.groupBy("_group").agg(F.sum("size").alias("_bytes"))
    sizes = [(r[0], r[1]) for r in groups.groupBy("_bytes").agg(F.count(F.lit(1))).collect()]
    runs = pack(sizes, shards)
    plan = spark.createDataFrame(runs or [(0, 0, 0, 0)], "_size long, _from long, _to long, shard int")
    ranked = gapless(groups, ["_bytes"], [F.col("_group")], "_rank", F.crc32("_group"))
    placed = ranked.join(plan, (F.col("_bytes") == F.col("_size")) & (F.col("_rank") >= F.col("_from")) & (F.col("_rank") < F.col("_to"))).select(F.col("_group").alias("_g"), "shard")
    sharded = rows.join(placed, F.col("_group") == F.col("_g")).drop("_g", "_group")
    slotted = gapless(sharded, ["shard"], [F.col("_fine"), F.col(id_col)], "slot", F.col("_coarse"), 1 << 30 if order else 256)
    return slotted.select(id_col, "size", "text_crc32", F.lit("bytes").alias("law"), F.col("shard").cast("int").alias("shard"), "slot", F.lit(None).cast("int").alias("grown_shard"))


def op2_best_fit_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shard(documents(spark, sf_dir))
