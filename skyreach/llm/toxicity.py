"""Toxic passages as maximum-scoring segments of token log-odds.

Tokens are lower-cased words, and the first letters of longer ones. From labelled rows, each token's log-odds of toxic
against other text is estimated with a Dirichlet prior in proportion to the token's overall count; tokens whose log-odds
are far from 0 in units of their standard error carry a score, all other words cost a little. Counts are of distinct
(token, word before) contexts, so copies of a text count once. One scan per text finds all maximal segments in linear
time. With lambda solving sum_i p_i exp(lambda s_i) = 1 over scores in texts labelled 0, a segment of score S in n words
has the normalised score lambda S - ln(K n), whose tail follows the extreme-value law: P(>= x) ~ 1 - exp(-exp(-x)).
Segments with a tail below `level` are significant. A text's best normalised score and the sum over its significant
segments are turned into a probability by a logistic fit on the labelled rows.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skyreach.llm.common import at_most, compact_batches, settle, slices

WORD = re.compile(r"[^\W\d_]+")
PREFIX = 5
K = 0.1


def tokens_of(text: str | None) -> list[str]:
    return WORD.findall(text.lower()) if text else []


def maximal_segments(places: list[int], scores: list[float], n: int, cost: float) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (first word, last word, score), by a single scan.

    places: words of positive score, ascending, of n words; every other word costs `cost`. Candidates are kept with their
    cumulated score left and right; a new one joins the nearest earlier candidate from which the total keeps rising.
    """
    kept: list[tuple[int, int, float, float]] = []  # first, last, total before, total after
    before_at: list[int] = []  # for each kept one: the nearest kept one with a smaller total before it, or -1
    total, last = 0.0, -1
    for at, s in zip(places, scores):
        total -= cost * (at - last - 1)
        first, low = at, total
        total += s
        last = at
        stop, high = at, total
        while True:
            j = len(kept) - 1
            while j >= 0 and kept[j][2] >= low:
                j = before_at[j]
            if j < 0 or kept[j][3] >= high:
                kept.append((first, stop, low, high))
                before_at.append(j)
                break
            first, low = kept[j][0], kept[j][2]
            del kept[j:]
            del before_at[j:]
    return [(a, b, high - low) for a, b, low, high in kept]


def find_lambda(rates: list[tuple[float, float]], cost: float) -> float:
    """The positive root of sum p exp(lambda s) = 1; rates: (score, probability) of scoring words, the rest cost."""
    rest = 1.0 - sum(p for _, p in rates)
    f = lambda x: sum(p * math.exp(min(x * s, 600)) for s, p in rates) + rest * math.exp(-x * cost) - 1
    low, high = 1e-6, 1.0
    while f(high) < 0 and high < 64:
        high *= 2
    for _ in range(80):
        mid = (low + high) / 2
        low, high = (mid, high) if f(mid) < 0 else (low, mid)
    return high


class Scanner:
    """Scores of texts: normalised best segment, sum of significant ones, and the segments themselves."""

    def __init__(self, weights: dict[str, float], cost: float, lam: float, level: float) -> None:
        self.weights, self.cost, self.lam, self.level = weights, cost, lam, level

    def weight(self, word: str) -> float:
        w = self.weights.get(word)
        if len(word) > PREFIX and (p := self.weights.get(word[:PREFIX] + "*")) is not None:
            return p if w is None or p > w else w
        return w or 0.0

    def segments(self, words: list[str], cache: dict[str, float]) -> list[tuple[int, int, float]]:
        if len(cache) > 200_000:
            cache.clear()
        places, scores = [], []
        for i, w in enumerate(words):
            s = cache.get(w)
            if s is None:
                s = cache[w] = self.weight(w)
            if s:
                places.append(i)
                scores.append(s)
        if not places:
            return []
        room = math.log(K * max(len(words), 10))
        return [(a, b, self.lam * s - room) for a, b, s in maximal_segments(places, scores, len(words), self.cost)]

    def look(self, words: list[str], cache: dict[str, float]) -> tuple[float, float, int]:
        found = self.segments(words, cache)
        if not found:
            return 0.0, 0.0, 0
        good = [x for _, _, x in found if -math.expm1(-math.exp(-min(max(x, -30), 30))) < self.level]
        return max(max(x for _, _, x in found), 0.0), sum(good), len(good)


def _contexts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, 0, 1 << 22):
        seen: dict[tuple[str, int], int] = {}
        for text, toxic in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            before = ""
            for w in tokens_of(text):
                c = xxhash.xxh32_intdigest(before)
                for t in (w, w[:PREFIX] + "*") if len(w) > PREFIX else (w,):
                    seen[t, c] = seen.get((t, c), 0) | (1 << toxic)
                before = w
        yield pa.RecordBatch.from_arrays([pa.array([t for t, _ in seen], pa.string()), pa.array([c for _, c in seen], pa.int64()), pa.array(list(seen.values()), pa.int32())], names=["token", "context", "mask"])


def fit_scanner(train: DataFrame, most: int = 50_000, prior: float = 0.1, z_least: float = 3.0, top: float = 6.0, cost: float = 0.2, level: float = 0.05) -> Scanner:
    """Scanner from (text, toxic) rows, a bounded sample. At most `most` tokens, the surest ones, carry scores."""
    seen = train.mapInArrow(_contexts, "token string, context long, mask int").groupBy("token", "context").agg(F.bit_or("mask").alias("mask"))
    counts = settle(seen.groupBy("token").agg(F.sum((F.col("mask").bitwiseAND(2) > 0).cast("long")).alias("y1"), F.sum((F.col("mask").bitwiseAND(1) > 0).cast("long")).alias("y0")))
    n = counts.agg(F.sum("y1").alias("n1"), F.sum("y0").alias("n0")).first()
    n1, n0 = n.n1 or 0, n.n0 or 0
    if not n1 or not n0:
        return Scanner({}, cost, 1.0, level)
    alpha = F.lit(prior) * (F.col("y1") + F.col("y0"))  # the prior weighs as much as this share of all counts
    odds = lambda y, total: F.log((y + alpha) / (F.lit(total + prior * (n1 + n0)) - y - alpha))
    delta = odds(F.col("y1"), n1) - odds(F.col("y0"), n0)
    z = delta / F.sqrt(1 / (F.col("y1") + alpha) + 1 / (F.col("y0") + alpha))
    found = counts.select("token", "y0", "y1", delta.alias("delta"), z.alias("z")).where((F.col("z") >= z_least) & (F.col("delta") >= 1.0)).orderBy(F.desc("z"), "token").limit(most).collect()
    weights = {r.token: min(float(r.delta), top) for r in found}
    by_score: dict[float, float] = {}
    for r in found:
        s = round(weights[r.token], 1)
        by_score[s] = by_score.get(s, 0.0) + (r.y0 + 0.05) / (n0 + 1.0)
    return Scanner(weights, cost, find_lambda(list(by_score.items()), cost), level)


def _logistic(x: np.ndarray, y: np.ndarray, rounds: int = 100) -> np.ndarray:
    """Newton's method with a small ridge; the last coefficient is the intercept."""
    a = np.column_stack([x, np.ones(len(x))])
    w = np.zeros(a.shape[1])
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        step = np.linalg.solve((a * (p * (1 - p) + 1e-6)[:, None]).T @ a + 1e-2 * np.eye(len(w)), a.T @ (y - p) - 1e-2 * w)
        w += step
        if np.abs(step).max() < 1e-9:
            break
    return w


def _shape(best: np.ndarray, total: np.ndarray) -> np.ndarray:
    return np.column_stack([np.minimum(best, 40.0), np.log1p(total)])


def score_toxicity(docs: DataFrame, labels: DataFrame, doc_id: str = "doc_id", text: str = "text", label: str = "toxic", fit_rows: int = 20_000, cut: float = 0.7) -> DataFrame:
    """One row per row: doc_id, held_out, score, predicted, n_segments (significant ones).

    Rows whose crc32 of the id as text leaves 1 modulo 3 are held out: their labels are never read. The model is fitted
    on at most fit_rows of the other labelled rows, chosen by a hash of the id, and of the row where ids repeat. Null ids are not held out and never
    labelled; null and empty texts have no segments and get the lowest score; repeated rows are scored alike; with no
    usable labels every score is 0. Empty tables give no rows.
    """
    rows = compact_batches(docs).select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    known = labels.select(F.col("doc_id").alias("known"), F.col(label).cast("int").alias("toxic"))
    usable = known.where(F.col("known").isNotNull() & F.col("toxic").isin(0, 1) & (F.crc32(F.col("known").cast("string").cast("binary")) % 3 != 1))
    picked = settle(usable.groupBy("known").agg(F.max("toxic").alias("toxic")).orderBy(F.xxhash64("known"), "known").limit(fit_rows))
    train = at_most(rows.join(F.broadcast(picked), F.col("doc_id") == F.col("known")).select("text", "toxic"), fit_rows)
    scanner = fit_scanner(train)

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache: dict[str, float] = {}
        for batch in slices(batches, 0):
            got = [scanner.look(tokens_of(t), cache) for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([g[0] for g in got], pa.float64()), pa.array([g[1] for g in got], pa.float64()), batch.column(1)], names=["best", "total", "toxic"])

    own = train.mapInArrow(look, "best double, total double, toxic int").toPandas()
    fitted = _logistic(_shape(own.best.to_numpy(), own.total.to_numpy()), own.toxic.to_numpy(np.float64)) if scanner.weights else None

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache: dict[str, float] = {}
        for batch in slices(batches, 1):
            got = [scanner.look(tokens_of(t), cache) for t in batch.column(1).to_pylist()]
            x = _shape(np.array([g[0] for g in got]), np.array([g[1] for g in got])) if got else np.zeros((0, 2))
            p = 1 / (1 + np.exp(-np.clip(np.column_stack([x, np.ones(len(x))]) @ fitted, -30, 30))) if fitted is not None else np.zeros(len(got))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p, pa.float64()), pa.array([g[2] for g in got], pa.int64())], names=["doc_id", "score", "n_segments"])

    out = rows.mapInArrow(score, "doc_id long, score double, n_segments long")
    return out.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"), "n_segments")
