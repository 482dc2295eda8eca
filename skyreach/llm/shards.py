"""Sharding by best-fit-decreasing bin packing.

Rows with equal texts form a group that stays together. Groups are packed by decreasing size, each into the bin whose
remaining capacity is the tightest that still takes it; a balanced tree keeps the bins by remaining capacity. A group
larger than a bin cannot stay together: its rows enter one by one.

Items of one size are interchangeable, so the packing itself works on a histogram of sizes: at most 2^16 exact classes and
2^12 classes for each further doubling, whatever the number of rows. It says how many items of each class go to which
bin; rows get their places by distributed ranking, without a task that holds a class, a bin or a group.
"""

from __future__ import annotations

import random

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from skyreach.llm.common import settle

EXACT = 1 << 16
FINE_BITS = 12


class BinTree:
    """Bins ordered by (remaining, bin) in a treap: insert, remove and lower bound in expected logarithmic time."""

    def __init__(self, seed: int = 7) -> None:
        self._random = random.Random(seed)
        self._root: list | None = None  # [key, priority, left, right]

    def _split(self, node: list | None, key: tuple) -> tuple[list | None, list | None]:
        """Keys below `key`, and the others."""
        if node is None:
            return None, None
        if node[0] < key:
            node[3], rest = self._split(node[3], key)
            return node, rest
        rest, node[2] = self._split(node[2], key)
        return rest, node

    def _merge(self, a: list | None, b: list | None) -> list | None:
        if a is None or b is None:
            return a or b
        if a[1] > b[1]:
            a[3] = self._merge(a[3], b)
            return a
        b[2] = self._merge(a, b[2])
        return b

    def insert(self, key: tuple[int, int]) -> None:
        low, high = self._split(self._root, key)
        self._root = self._merge(self._merge(low, [key, self._random.random(), None, None]), high)

    def remove(self, key: tuple[int, int]) -> None:
        low, rest = self._split(self._root, key)
        _, high = self._split(rest, (key[0], key[1] + 1))
        self._root = self._merge(low, high)

    def tightest(self, need: int) -> tuple[int, int] | None:
        """Smallest (remaining, bin) with remaining >= need."""
        node, best = self._root, None
        while node is not None:
            if node[0][0] >= need:
                best, node = node[0], node[2]
            else:
                node = node[3]
        return best

    def roomiest(self) -> tuple[int, int]:
        node = self._root
        while node[3] is not None:
            node = node[3]
        return node[0]


def pack(histogram: list[tuple[int, int]], capacity: int, n_bins: int | None = None) -> list[tuple[int, int, int, int]]:
    """Best-fit-decreasing over (size, count) pairs: (size, first, stop, bin) says where the items ranked so go.

    With n_bins the bins are given, and what fits nowhere goes to the roomiest one; without, bins are opened as needed,
    and an item larger than the capacity gets a bin of its own.
    """
    tree, opened, out = BinTree(), 0, []
    if n_bins:
        for b in range(n_bins):
            tree.insert((capacity, b))
        opened = n_bins
    for size, count in sorted(histogram, reverse=True):
        done = 0
        while done < count:
            spot = tree.tightest(size)
            if spot is None and not n_bins:
                spot = (max(capacity, size), opened)
                opened += 1
                tree.insert(spot)
            if spot is None:
                spot, take = tree.roomiest(), 1
            else:
                take = min(count - done, spot[0] // size)
            tree.remove(spot)
            tree.insert((spot[0] - take * size, spot[1]))
            if out and out[-1][0] == size and out[-1][3] == spot[1]:
                out[-1] = (size, out[-1][1], done + take, spot[1])
            else:
                out.append((size, done, done + take, spot[1]))
            done += take
    return out


def level(histogram: list[tuple[int, int]], n_bins: int) -> int:
    """Capacity at which n_bins fill evenly: the mean, without the items that are larger than it and their bins."""
    total, bins = sum(s * n for s, n in histogram), n_bins
    for size, count in sorted(histogram, reverse=True):
        for _ in range(min(count, n_bins)):
            if bins == 1 or size * bins <= total:
                return max(1, -(-total // bins))
            total, bins = total - size, bins - 1
    return 1


def size_class(size: Column) -> Column:
    """The size itself below EXACT, else rounded up to a multiple of its leading part: at most 1 / 2^FINE_BITS more."""
    step = F.pow(F.lit(2.0), F.greatest(F.floor(F.log2(size.cast("double"))) - FINE_BITS, F.lit(0))).cast("long")
    return F.when(size < EXACT, size).otherwise(F.ceil(size / step).cast("long") * step)


def ranked(df: DataFrame, keys: list[str], order: list[str], name: str, per_part: int = 2_000, most_parts: int = 20_000) -> DataFrame:
    """df with a gapless 0-based rank within keys, however many rows share a key.

    Rows are dealt by key and hash of the order columns; only counts of such parts are put together. df must be settled.
    """
    parts = min(max(1, df.count() // per_part), most_parts)
    dealt = df.withColumn("_part", F.pmod(F.xxhash64(*order), F.lit(parts)))
    sizes = dealt.groupBy(*keys, "_part").agg(F.count("*").alias("_n"))
    before = W.partitionBy(*keys).orderBy("_part").rowsBetween(W.unboundedPreceding, -1)
    starts = sizes.select(*[F.col(k).alias(f"_k{i}") for i, k in enumerate(keys)], F.col("_part").alias("_p"), F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_from"))
    own = dealt.withColumn("_row", F.row_number().over(W.partitionBy(*keys, "_part").orderBy(*order)) - 1)
    same = F.col("_part") == F.col("_p")
    for i, k in enumerate(keys):
        same = same & F.col(k).eqNullSafe(F.col(f"_k{i}"))
    out = own.join(starts, same)
    return out.withColumn(name, (F.col("_row") + F.col("_from")).cast("long")).drop("_part", "_p", "_row", "_from", *[f"_k{i}" for i in range(len(keys))])


def shard(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", n_shards: int | None = 24, capacity: int | None = None, overhead: int = 8) -> DataFrame:
    """One row per input row: doc_id, size, text_crc32, group_key, shard, slot (gapless from 0 in each shard).

    size is the UTF-8 length plus `overhead`; a null text counts as empty. With n_shards, capacity is the mean load
    (rows larger than it aside) and shard sizes come out nearly equal; with capacity instead, as few shards as the packing needs are opened. Rows of
    equal text share a shard unless they exceed one. Repeated rows and null ids are placed like others. An empty table
    gives no rows. Other columns are ignored.
    """
    body = F.coalesce(F.col(text), F.lit("")).cast("binary")
    rows = docs.select(F.col(doc_id).alias("doc_id"), (F.length(body) + overhead).cast("long").alias("size"), F.crc32(body).alias("text_crc32"), F.unhex(F.substring(F.sha2(body, 256), 1, 32)).alias("group_key"))
    rows = settle(rows)
    room = capacity or level([(r.c, r.n) for r in rows.groupBy(size_class(F.col("size")).alias("c")).agg(F.count("*").alias("n")).collect()], n_shards)
    groups = rows.groupBy("group_key").agg((F.count("*") * F.first("size")).alias("bytes"), F.first("size").alias("size"))
    # Fewer groups than bins can exceed a bin, or as many as total / capacity.
    large = settle(groups.where(F.col("bytes") > room).select(F.col("group_key").alias("large_key")))
    hot = F.broadcast(large) if n_shards else large
    loose = rows.join(hot, F.col("group_key") == F.col("large_key"), "left_semi").select("group_key", "doc_id", "size", "text_crc32", F.col("size").alias("bytes"))
    bound = groups.where(F.col("bytes") <= room).select("group_key", F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("long").alias("size"), F.lit(None).cast("long").alias("text_crc32"), "bytes")
    items = settle(loose.withColumn("doc_id", F.col("doc_id").cast("long")).withColumn("loose", F.lit(True)).unionByName(bound.withColumn("loose", F.lit(False))).withColumn("class", size_class(F.col("bytes"))))
    histogram = [(r["class"], r["n"]) for r in items.groupBy("class").agg(F.count("*").alias("n")).collect()]
    plan = pack(histogram, room, n_shards)
    spark = docs.sparkSession
    spots = F.broadcast(spark.createDataFrame([(c, a, b, s) for c, a, b, s in plan], "pclass long, first long, stop long, shard int"))
    placed = ranked(items, ["class"], ["group_key", "doc_id"], "place")
    placed = settle(placed.join(spots, (F.col("class") == F.col("pclass")) & (F.col("place") >= F.col("first")) & (F.col("place") < F.col("stop"))).select("group_key", "doc_id", "size", "text_crc32", "loose", "shard"))
    whole = rows.join(placed.where(~F.col("loose")).select("group_key", "shard"), "group_key")
    single = placed.where("loose").select("group_key", "doc_id", "size", "text_crc32", "shard")
    out = settle(whole.select("doc_id", "size", "text_crc32", "group_key", "shard").unionByName(single))
    return ranked(out, ["shard"], ["group_key", "doc_id"], "slot")
