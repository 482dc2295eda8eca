"""Weak-label quality classifier.

Heuristic labellers vote junk, good or nothing on each text. Their votes overlap; expectation-maximisation over the counts
of vote patterns (of all rows) estimates what each labeller votes on either class, and so a posterior of junk for every
pattern. A linear scorer over hashed word shapes is trained on the posteriors of all rows and scores all texts: shapes are
hashed once and written, and every step of the training sums gradients over all of them. Texts whose score passes a threshold
are rejected; the threshold is at least 0.5 and, an exact quantile over all rows labelled good, lets at most `max_loss` of
these be rejected.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skyreach.llm.common import at_most, bounded, compact_batches, quantile_higher, row_key, settle, slices
from skyreach.llm.rules import FEATURES, features, text_counts

#: Labellers: feature, junk range (outside = no junk vote), good range. A value in neither gives no vote.
LABELLERS: list[tuple[str, tuple[float, float], tuple[float, float]]] = [
    ("symbols", (0.05, np.inf), (-1.0, 0.002)),
    ("pipes", (0.1, np.inf), (-1.0, 0.001)),
    ("upper", (0.3, np.inf), (-1.0, 0.08)),
    ("digits", (0.3, np.inf), (-1.0, 0.05)),
    ("dup_lines", (0.4, np.inf), (-1.0, 0.01)),
    ("repeats", (0.3, np.inf), (-1.0, 0.01)),
    ("word_length", (6.8, np.inf), (4.5, 6.0)),
    ("marks", (0.08, np.inf), (0.012, 0.05)),
    ("words", (-1.0, 1.7), (3.0, np.inf)),
]
BUCKETS = 1 << 14
SHAPE = bytes(65 if 65 <= b <= 90 else 97 if 97 <= b <= 122 or b >= 128 else 48 if 48 <= b <= 57 else b for b in range(256))


def votes(x: np.ndarray) -> np.ndarray:
    """Per row of features and labeller: 0 good, 1 junk, 2 no vote."""
    out = np.full((len(x), len(LABELLERS)), 2, np.int64)
    for k, (name, junk, good) in enumerate(LABELLERS):
        v = x[:, FEATURES.index(name)]
        out[(v >= good[0]) & (v < good[1]), k] = 0
        out[(v >= junk[0]) & (v < junk[1]), k] = 1
    return out


def pattern_of(v: np.ndarray) -> np.ndarray:
    return v @ (3 ** np.arange(v.shape[1]))


def fit_labellers(patterns: np.ndarray, counts: np.ndarray, n: int, rounds: int = 200) -> tuple[np.ndarray, np.ndarray]:
    """Posterior of junk by pattern, and the table [class, labeller, vote] of vote rates, by expectation-maximisation."""
    v = (patterns[:, None] // 3 ** np.arange(n)[None, :]) % 3
    junk, good = (v == 1).sum(axis=1), (v == 0).sum(axis=1)
    post = (junk + 0.5) / (junk + good + 1.0)
    post = np.where(junk == 0, 0.02, np.maximum(post, 0.5))
    rates = np.zeros((2, n, 3))
    for _ in range(rounds):
        before = post
        for c, w in enumerate((counts * (1 - post), counts * post)):
            for k in range(n):
                seen = np.bincount(v[:, k], w, 3) + 0.5
                rates[c, k] = seen / seen.sum()
        prior = (counts @ post + 1.0) / (counts.sum() + 2.0)
        log = [np.log(p) + np.log(rates[c][np.arange(n)[None, :], v]).sum(axis=1) for c, p in enumerate((1 - prior, prior))]
        post = 1.0 / (1.0 + np.exp(np.clip(log[0] - log[1], -500, 500)))
        if np.abs(post - before).max() < 1e-7:
            break
    return post, rates


def hashed(raw: bytes | None, seen: dict[bytes, int]) -> tuple[list[int], list[int], int]:
    """Hashed shapes of word ends, how many words have each, and the number of words. seen caches hashes and is emptied when
    it grows large."""
    words = raw.translate(SHAPE).split() if raw else []
    if len(seen) > 100_000:
        seen.clear()
    total: dict[int, int] = {}
    for w, c in Counter([w[-4:] for w in words]).items():
        k = seen.get(w)
        if k is None:
            k = seen[w] = zlib.crc32(w) % BUCKETS
        total[k] = total.get(k, 0) + c
    return list(total), list(total.values()), len(words)


HASHED = "doc_id long, row_key long, pattern long, n_words long, at array<int>, times array<int>"


def _flat(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of a batch of HASHED: bucket, share of the words and row, one entry for each bucket of each row."""
    at, times = batch.column("at"), batch.column("times")
    row = np.repeat(np.arange(batch.num_rows), at.value_lengths().to_numpy(zero_copy_only=False))
    n = np.maximum(batch.column("n_words").to_numpy(), 1)
    return at.flatten().to_numpy(), times.flatten().to_numpy() / n[row], row


def margins(batch: pa.RecordBatch, w: np.ndarray, b: float) -> np.ndarray:
    at, share, row = _flat(batch)
    return np.bincount(row, w[at] * share, batch.num_rows) + b


def descend(evaluate: Callable[[np.ndarray], tuple[float, np.ndarray]], size: int, rounds: int = 30, memory: int = 10, least: float = 1e-6) -> np.ndarray:
    """Where a smooth convex function is least, from its values and gradients: limited-memory quasi-Newton steps."""
    x = np.zeros(size)
    f, g = evaluate(x)
    pairs: list[tuple[np.ndarray, np.ndarray]] = []
    for _ in range(rounds):
        if np.abs(g).max() < least:
            break
        step, used = -g, []
        for s, y in reversed(pairs):
            a = s @ step / (s @ y)
            step = step - a * y
            used.append(a)
        step = step * (pairs[-1][0] @ pairs[-1][1] / (pairs[-1][1] @ pairs[-1][1]) if pairs else 1.0 / np.linalg.norm(g))
        for (s, y), a in zip(pairs, reversed(used)):
            step = step + (a - y @ step / (s @ y)) * s
        for _ in range(20):
            f2, g2 = evaluate(x + step)
            if f2 <= f + 1e-4 * (g @ step):
                break
            step = step / 2
        else:
            break
        if step @ (g2 - g) > 0:
            pairs = [*pairs, (step, g2 - g)][-memory:]
        x, f, g = x + step, f2, g2
    return x


def train_linear(rows: DataFrame, keys: np.ndarray, post: np.ndarray, decay: float = 1e-5) -> tuple[np.ndarray, float]:
    """Logistic regression of the patterns' posteriors on all rows of HASHED (settled): weights and intercept."""
    part = rows.select("pattern", "n_words", "at", "times").coalesce(rows.sparkSession.sparkContext.defaultParallelism)

    def evaluate(x: np.ndarray) -> tuple[float, np.ndarray]:
        w, b = x[:-1], float(x[-1])

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            g, loss, n = np.zeros(BUCKETS + 1), 0.0, 0
            for batch in batches:
                at, share, row = _flat(batch)
                z = np.bincount(row, w[at] * share, batch.num_rows) + b
                target = post[np.searchsorted(keys, batch.column("pattern").to_numpy())]
                loss += float((np.logaddexp(0, z) - target * z).sum())
                err = 1 / (1 + np.exp(-np.clip(z, -500, 500))) - target
                g[:-1] += np.bincount(at, err[row] * share, BUCKETS)
                g[-1] += err.sum()
                n += batch.num_rows
            yield pa.RecordBatch.from_arrays([pa.array([loss]), pa.array([n]), pa.array([g.tobytes()], pa.binary())], names=["loss", "n", "g"])

        parts = part.mapInArrow(run, "loss double, n long, g binary").collect()
        n = max(sum(r.n for r in parts), 1)
        g = sum((np.frombuffer(r.g) for r in parts), np.zeros(BUCKETS + 1)) / n
        g[:-1] += decay * w
        return sum(r.loss for r in parts) / n + decay / 2 * float(w @ w), g

    x = descend(evaluate, BUCKETS + 1)
    return x[:-1], float(x[-1])


def classify(docs: DataFrame, labels: DataFrame | None, doc_id: str = "doc_id", text: str = "text", good: str = "quality", fit_rows: int | None = None, label_rows: int | None = None, max_loss: float = 0.005) -> DataFrame:
    """One row per row: doc_id, row_key, posterior (label model), score (scorer; both: of junk), accepted.

    labels has doc_id and `good`; only rows with good = 1 are used, for the threshold, from 50 of them on. Null and empty
    texts have no words: they get the score of the intercept. Null ids are scored, not labelled. Repeated rows are scored
    alike and count as often in the patterns and in the training. An empty table gives no rows. fit_rows and label_rows, if
    given, bound the rows of the training (to 2 * fit_rows) and of the threshold; without them all rows count.
    """
    rows = compact_batches(docs).select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))

    def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache: dict[bytes, int] = {}
        for batch in slices(batches, 1):
            raws = batch.column(1).cast(pa.binary()).to_pylist()
            c = np.array([text_counts(x) for x in raws], np.float64).reshape(len(raws), -1)
            shapes = [hashed(x, cache) for x in raws]
            lists = [pa.array([s[i] for s in shapes], pa.list_(pa.int32())) for i in (0, 1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(pattern_of(votes(features(c.T)))), pa.array([s[2] for s in shapes], pa.int64()), *lists], names=["doc_id", "row_key", "pattern", "n_words", "at", "times"])

    seen = settle(rows.withColumn("row_key", row_key("doc_id", "text")).mapInArrow(look, HASHED))
    found = seen.groupBy("pattern").agg(F.count("*").alias("n")).orderBy("pattern").collect()
    keys = np.array([r.pattern for r in found], np.int64)
    post, _ = fit_labellers(keys, np.array([r.n for r in found], np.float64), len(LABELLERS)) if len(keys) else (np.zeros(0), None)
    w, b = train_linear(at_most(seen, 2 * fit_rows) if fit_rows else seen, keys, post) if len(keys) else (np.zeros(BUCKETS), 0.0)

    def clean(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(margins(batch, w, b))], names=["z"])

    most = 0.0
    if labels is not None:
        known = settle(labels.where((F.col(good) == 1) & F.col("doc_id").isNotNull()).select("doc_id").distinct())
        those = seen.join(bounded(known), "doc_id", "left_semi").select("n_words", "at", "times")
        z = settle((at_most(those, label_rows) if label_rows else those).mapInArrow(clean, "z double"))
        if z.limit(50).count() == 50:
            most = max(0.0, quantile_higher(z, "z", 1 - max_loss))

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p, z = batch.column("pattern").to_numpy(), margins(batch, w, b)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(post[np.searchsorted(keys, p)] if len(p) else np.zeros(0)), pa.array(1 / (1 + np.exp(-np.clip(z, -50, 50)))), pa.array(z <= most)],
                names=["doc_id", "row_key", "posterior", "score", "accepted"],
            )

    return seen.mapInArrow(score, "doc_id long, row_key long, posterior double, score double, accepted boolean")
