r"""Benchmark decontamination by winnowing.

Words are runs of `[0-9a-z]` and non-ASCII characters after A-Z are lower-cased. A window is `span` consecutive words of
an item (an item of fewer words is one window). Fingerprints: of every `span - k + 1` consecutive k-grams the minimum hash
is kept, so each window that occurs in a document shares an aligned fingerprint with its item. Fingerprints are joined,
and every hit is extended word by word to both sides; only matching runs of at least a window count, so hash collisions
have no effect. Shorter items are fingerprinted with k = their own length, at every position.

A bitmap of the benchmark's fingerprints, of about eight bits each, drops most document fingerprints before they become
rows; it grows with the benchmark up to 2 MB, past which it drops fewer and no result changes. Native: built-in functions only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skyreach.llm.common import ascii_lower, bounded, row_key, settle

SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
BITMAP_WORDS, BITMAP_MOST = 1 << 10, 1 << 18  # of 64 bits: at least, at most


def words_of(text: Column) -> Column:
    """Words of a text; null has none."""
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), SEPARATORS, -1), "")


def _kgrams(words: Column, k: int) -> Column:
    """Hash of each k-gram, by position; empty when there are fewer words."""
    last = F.size(words) - F.lit(k)
    return F.when(last >= 0, F.transform(F.sequence(F.lit(1), last + 1), lambda i: F.xxhash64(F.slice(words, i, k)))).otherwise(F.array().cast("array<bigint>"))


def _mark(words: Column, k: int, need: int):
    """A document fingerprint with as many words around it as an extension can need."""

    def mark(p: Column) -> Column:
        left, core, right = _around(words, p, k, need - k)
        return F.struct(F.lit(need).alias("need"), p.alias("p"), F.xxhash64(core).alias("h"), left.alias("l"), core.alias("c"), right.alias("r"))

    return mark


def _selected(hashes: Column, window: int, bitmap: tuple[Column, int] | None = None) -> Column:
    """0-based positions of the leftmost minimum of each window, distinct; with a bitmap, of those minima that it has."""
    spots = F.when(F.size(hashes) >= window, F.sequence(F.lit(1), F.size(hashes))).otherwise(F.array().cast("array<int>"))
    if bitmap is not None:  # first, as it leaves few positions
        spots = F.filter(spots, lambda i: _bit(F.get(hashes, i - 1), bitmap))

    def leftmost_of_one(i: Column) -> Column:
        first, last = F.greatest(i - F.lit(window - 1), F.lit(1)), F.least(i, F.size(hashes) - F.lit(window - 1))
        return F.exists(F.sequence(first, last), lambda j: F.struct(F.array_min(F.slice(hashes, j, window)), F.array_position(F.slice(hashes, j, window), F.get(hashes, i - 1)).cast("int")) == F.struct(F.get(hashes, i - 1), i - j + 1))

    return F.transform(F.filter(spots, leftmost_of_one), lambda i: i - 1)


def _around(words: Column, p: Column, k: int, reach: int) -> tuple[Column, Column, Column]:
    """Up to `reach` words before position p (0-based), the k-gram, and up to `reach` words after it."""
    left = F.least(p, F.lit(reach))
    return F.slice(words, p - left + 1, left), F.slice(words, p + 1, k), F.slice(words, p + F.lit(k + 1), reach)


def _bit(h: Column, bitmap: tuple[Column, int]) -> Column:
    """The bitmap's bit for a hash: the low 6 bits choose the bit, the next ones the word."""
    bits, n = bitmap
    word = F.element_at(bits, (F.shiftright(h, 6).bitwiseAND(F.lit(n - 1)) + 1).cast("int"))
    return F.getbit(word, h.bitwiseAND(F.lit(63)).cast("int")) == 1


def _bitmap(marks: DataFrame) -> tuple[Column, int]:
    """The bitmap as one literal, and its number of words. Put together on the executors; at most BITMAP_MOST words travel."""
    n, total = BITMAP_WORDS, marks.count()
    while n < BITMAP_MOST and 64 * n < 8 * total:
        n *= 2
    words = marks.groupBy(F.shiftright("h", 6).bitwiseAND(F.lit(n - 1)).alias("at")).agg(F.expr("bit_or(shiftleft(1L, CAST(h & 63 AS INT)))").alias("bits"))
    bits = [0] * n
    for r in words.collect():
        bits[r["at"]] = r["bits"]
    return F.split(F.lit(",".join(map(str, bits))), ",").cast("array<bigint>"), n


def _matched_left(a: Column, b: Column, reach: int) -> Column:
    """How many words agree, going left from the ends of a and b."""
    return F.aggregate(F.sequence(F.lit(1), F.lit(reach)), F.lit(0), lambda n, i: F.when((n == i - 1) & (F.get(a, F.size(a) - i) == F.get(b, F.size(b) - i)), i).otherwise(n))


def _matched_right(a: Column, b: Column, reach: int) -> Column:
    return F.aggregate(F.sequence(F.lit(1), F.lit(reach)), F.lit(0), lambda n, i: F.when((n == i - 1) & (F.get(a, i - 1) == F.get(b, i - 1)), i).otherwise(n))


def decontaminate(docs: DataFrame, bench: DataFrame, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", span: int = 10, k: int = 5) -> DataFrame:
    """One row per document row: doc_id, row_key, n_words, n_hit, item_ids (array, sorted as strings), contaminated.

    A document word inside any occurrence of an item's window is hit. Null or empty texts have no words and no hits;
    items without words have no window. Repeated document rows give repeated result rows; repeated items count once by
    id. Null ids are kept. Empty tables give no rows, or no hits. Other columns are ignored.
    """
    if not 0 < k <= span:
        raise ValueError("k must be between 1 and span")
    items = settle(bench.select(F.col(item_id).alias("item"), words_of(F.col(item_text)).alias("w")).where(F.size("w") > 0))
    short = [r.n for r in items.where(F.size("w") < span).select(F.size("w").alias("n")).distinct().collect()]
    plans = [(k, span - k + 1, span)] + [(n, 1, n) for n in sorted(short)]

    marks = None
    for kk, window, need in plans:
        mine = items.where(F.size("w") >= span if need == span else F.size("w") == need)
        reach = need - kk
        at = mine.select("item", "w", F.explode(_selected(_kgrams(F.col("w"), kk), window)).alias("p"))
        left, core, right = _around(F.col("w"), F.col("p"), kk, reach)
        one = at.select("item", F.lit(kk).alias("k"), F.lit(need).alias("need"), F.xxhash64(core).alias("h"), left.alias("il"), core.alias("ic"), right.alias("ir"))
        marks = one if marks is None else marks.unionByName(one)
    marks = settle(marks.distinct())

    base = docs.select(F.col(doc_id).alias("doc_id"), row_key(F.col(doc_id), F.col(text)).alias("row_key"), words_of(F.col(text)).alias("w"))
    cols = base.select("doc_id", "row_key", "w", *[_kgrams(F.col("w"), kk).alias(f"h{i}") for i, (kk, _, _) in enumerate(plans)])
    found = None
    for i, (kk, window, need) in enumerate(plans):
        bits = _bitmap(marks.where((F.col("need") == need) & (F.col("k") == kk)))
        spots = _selected(F.col(f"h{i}"), window, bits)
        own = F.transform(spots, _mark(F.col("w"), kk, need))
        found = own if found is None else F.concat(found, own)
    # The first row of each document stands for the document itself; its random hash meets no item.
    first = F.struct(F.lit(0).alias("need"), F.lit(-1).alias("p"), F.col("row_key").alias("h"), *[F.array().cast("array<string>").alias(c) for c in "lcr"])
    spread = cols.select("doc_id", "row_key", F.size("w").cast("long").alias("n_words"), F.explode(F.concat(F.array(first), found)).alias("m")).select("doc_id", "row_key", "n_words", "m.*")
    hits = spread.join(bounded(marks.withColumnsRenamed({"h": "ih", "need": "ineed"})), (F.col("h") == F.col("ih")) & (F.col("need") == F.col("ineed")) & (F.col("c") == F.col("ic")), "left")
    reach = span - 1
    hits = hits.withColumn("a", F.when(F.col("item").isNotNull() | F.col("ic").isNotNull(), _matched_left(F.col("l"), F.col("il"), reach))).withColumn("b", F.when(F.col("ic").isNotNull(), _matched_right(F.col("r"), F.col("ir"), reach)))
    good = F.col("ic").isNotNull() & (F.col("a") + F.size("c") + F.col("b") >= F.col("need"))
    runs = hits.groupBy("doc_id", "row_key", "n_words").agg(
        F.sum(F.when((F.col("p") == -1) & F.col("ic").isNull(), 1).otherwise(0)).alias("copies"),
        F.collect_set(F.when(good, F.struct((F.col("p") - F.col("a")).alias("start"), (F.col("p") + F.size("c") + F.col("b")).alias("stop")))).alias("runs"),
        F.collect_set(F.when(good, F.col("item").cast("string"))).alias("ids"),
    )
    covered = F.aggregate(
        F.array_sort("runs"),
        F.struct(F.lit(0).alias("upto"), F.lit(0).cast("long").alias("n")),
        lambda a, r: F.struct(F.greatest(a["upto"], r["stop"]).alias("upto"), (a["n"] + F.greatest(F.lit(0), r["stop"] - F.greatest(a["upto"], r["start"]))).cast("long").alias("n")),
        lambda a: a["n"],
    )
    out = runs.select("doc_id", "row_key", "n_words", covered.alias("n_hit"), F.array_sort("ids").alias("item_ids"), F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))).alias("copy"))
    return out.drop("copy").withColumn("contaminated", F.col("n_hit") > 0)
