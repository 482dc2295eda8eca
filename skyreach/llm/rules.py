r"""Quality rules, and an isolation forest on their statistics.

Words are runs of characters other than ASCII space. The forest grows from rows labelled good, so that rows unlike them
isolate soon: every tree draws its own 256 rows, as the method has it, from all of one half of them. A row's score is
2 ** (-mean path length / expected length), higher for anomalous rows. Whatever the base rules reject is rejected; of the
others those whose score exceeds a threshold are. The threshold is an exact quantile of the scores of all rows labelled good
of the other half: `max_loss` of them exceed it. With fewer than 100 rows labelled good the trees draw from all rows that the
base rules let pass, and reject nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skyreach.llm.common import at_most, compact_batches, quantile_higher, settle, slices

COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_upper", "n_letters", "n_digits", "n_marks", "n_pipes", "n_lines"]
FEATURES = ["words", "word_length", "symbols", "dup_lines", "repeats", "upper", "digits", "marks", "pipes", "line_length"]

#: Least margin of each feature, in its own unit.
MARGIN = np.array([0.3, 0.3, 0.03, 0.1, 0.1, 0.1, 0.05, 0.02, 0.05, 0.3])

_SPACE, _SYMBOL, _UPPER, _LOWER, _DIGIT, _MARK, _TAIL, _HIGH, _OTHER, _PIPE = range(10)


def _classes() -> np.ndarray:
    c = np.full(256, _OTHER, np.uint8)
    c[0x80:0xC0], c[0xC0:] = _TAIL, _HIGH
    for chars, k in ((b" \t\n\x0b\x0c\r", _SPACE), (b"#*$%&<>", _SYMBOL), (b"|", _PIPE), (b"!?.,;:", _MARK)):
        c[list(chars)] = k
    for first, last, k in ((b"A", b"Z", _UPPER), (b"a", b"z", _LOWER), (b"0", b"9", _DIGIT)):
        c[first[0] : last[0] + 1] = k
    return c


CLASS = _classes()
_M = np.uint64(0x9E3779B97F4A7C15)


def repeated_words(words: list[bytes], window: int = 8) -> int:
    """Words inside windows of consecutive words that the text holds twice or more, first ones included."""
    n = len(words) - window + 1
    if n < 2:
        return 0
    ids: dict[bytes, int] = {}
    h = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.uint64, len(words))
    acc = np.zeros(n, np.uint64)
    for i in range(window):
        acc = (acc ^ h[i : n + i]) * _M
        acc ^= acc >> np.uint64(31)
    _, back, counts = np.unique(acc, return_inverse=True, return_counts=True)
    twice = counts[back] > 1
    if not twice.any():
        return 0
    edge = np.zeros(len(words) + 1, np.int64)
    np.add.at(edge, np.flatnonzero(twice), 1)
    np.add.at(edge, np.flatnonzero(twice) + window, -1)
    return int((np.cumsum(edge[:-1]) > 0).sum())


def text_counts(raw: bytes | None) -> tuple[int, ...]:
    """COUNTS of a UTF-8 text; null counts as empty."""
    if not raw:
        return (0,) * len(COUNTS)
    words = raw.split()
    by = np.bincount(CLASS[np.frombuffer(raw, np.uint8)], minlength=10)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    points = len(raw) - int(by[_TAIL])
    return (
        len(words), points - int(by[_SPACE]), int(by[_SYMBOL] + by[_PIPE]), len(lines) - len(set(lines)), repeated_words(words),
        int(by[_UPPER]), int(by[_UPPER] + by[_LOWER] + by[_HIGH]), int(by[_DIGIT]), int(by[_MARK]), int(by[_PIPE]), len(lines),
    )


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches, 1):
        rows = [text_counts(raw) for raw in batch.column(1).cast(pa.binary()).to_pylist()]
        cols = np.array(rows, np.int64).reshape(-1, len(COUNTS)).T
        yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(np.ascontiguousarray(c)) for c in cols]], names=["doc_id", *COUNTS])


def rule_statistics(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id and COUNTS, one row per row."""
    rows = compact_batches(docs).select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(_count, "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS))


def features(counts: np.ndarray) -> np.ndarray:
    """FEATURES from COUNTS, by column; ratios of nothing are 0."""
    c = dict(zip(COUNTS, counts.astype(np.float64)))
    part = lambda a, b: a / np.maximum(b, 1.0)
    return np.column_stack([
        np.log1p(c["n_words"]), part(c["word_chars"], c["n_words"]), part(c["n_symbols"], c["word_chars"]), part(c["n_dup_lines"], c["n_lines"]),
        part(c["n_repeat_words"], c["n_words"]), part(c["n_upper"], c["n_letters"]), part(c["n_digits"], c["word_chars"]),
        part(c["n_marks"], c["word_chars"]), part(c["n_pipes"], c["n_words"]), np.log1p(part(c["word_chars"], c["n_lines"])),
    ])


def _expected(n: np.ndarray | float) -> np.ndarray:
    """Mean path length of an unsuccessful search among n rows."""
    n = np.asarray(n, np.float64)
    return np.where(n > 2, 2 * (np.log(np.maximum(n - 1, 1)) + 0.5772156649) - 2 * (n - 1) / np.maximum(n, 1), np.where(n == 2, 1.0, 0.0))


class Forest:
    """Random axis-parallel splits; every tree is arrays of feature, cut, left child (right is next) and leaf length.

    Cuts are drawn from the rows' range widened by a margin, so that a value never seen in the sample can be split off
    even where the sample is constant. `drawn`: the rows of each tree; `span`: of each feature, over all rows drawn from.
    """

    def __init__(self, drawn: list[np.ndarray], span: np.ndarray, seed: int = 11) -> None:
        rng = np.random.default_rng(seed)
        self.size = len(drawn[0]) if drawn else 0
        self.depth = int(np.ceil(np.log2(max(self.size, 2)))) + 4
        self.margin = np.maximum(0.1 * span, MARGIN)
        self.trees = [self._grow(x, rng) for x in drawn]

    def _grow(self, x: np.ndarray, rng: np.random.Generator) -> tuple[np.ndarray, ...]:
        feature, cut, left, length = [0], [0.0], [0], [0.0]
        todo = [(0, x, 0)]
        while todo:
            at, rows, depth = todo.pop()
            if depth >= self.depth or len(rows) < 2:
                left[at], length[at] = at, depth + float(_expected(len(rows)))
                continue
            f = int(rng.integers(rows.shape[1]))
            c = float(rng.uniform(rows[:, f].min() - self.margin[f], rows[:, f].max() + self.margin[f]))
            feature[at], cut[at], left[at] = f, c, len(left)
            for part in (rows[rows[:, f] <= c], rows[rows[:, f] > c]):
                for xs in (feature, cut, left, length):
                    xs.append(0)
                todo.append((len(left) - 1, part, depth + 1))
        return np.array(feature), np.array(cut), np.array(left), np.array(length)

    def scores(self, x: np.ndarray) -> np.ndarray:
        if not self.trees or not len(x):
            return np.zeros(len(x))
        total, rows = np.zeros(len(x)), np.arange(len(x))
        for feature, cut, left, length in self.trees:
            at = np.zeros(len(x), np.int64)
            for _ in range(self.depth):
                inner = left[at] != at
                at = np.where(inner, left[at] + (x[rows, feature[at]] > cut[at]), at)
            total += length[at]
        return 2.0 ** (-total / len(self.trees) / max(float(_expected(self.size)), 1e-9))


TREES, DRAWN = 200, 256


def _matrix(rows: list) -> np.ndarray:
    return features(np.array([[r[c] for c in COUNTS] for r in rows], np.float64).reshape(-1, len(COUNTS)).T)


def _spans(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        if batch.num_rows:
            x = features(np.array([c.to_numpy() for c in batch.columns]))
            yield pa.RecordBatch.from_arrays([pa.array([v.tolist()]) for v in (x.min(axis=0), x.max(axis=0))], names=["low", "high"])


def grow_forest(rows: DataFrame, seed: int = 11) -> Forest:
    """A forest of rows with COUNTS: TREES draws of DRAWN rows each, without replacement, from all of them; fewer rows are
    all of every tree. Of more rows than the trees take together, draws do not overlap: they are the rows of smallest hash."""
    want = TREES * DRAWN
    drawn = _matrix(rows.orderBy(F.xxhash64("doc_id", F.lit(seed)), F.xxhash64(*COUNTS)).limit(want).collect())
    if not len(drawn):
        return Forest([], np.zeros(len(FEATURES)))
    ends = rows.select(*COUNTS).mapInArrow(_spans, "low array<double>, high array<double>")
    low, high = ([f(F.get(side, i)).alias(f"{side}{i}") for i in range(len(FEATURES))] for side, f in (("low", F.min), ("high", F.max)))
    r = ends.agg(*low, *high).first()
    span = np.array([r[f"high{i}"] - r[f"low{i}"] for i in range(len(FEATURES))])
    rng = np.random.default_rng(seed)
    size = min(DRAWN, len(drawn))
    apart = len(drawn) == want
    mixed = rng.permutation(len(drawn))
    return Forest([drawn[mixed[t * size : (t + 1) * size] if apart else rng.choice(len(drawn), size, replace=False)] for t in range(TREES)], span, seed)


def apply_rules(docs: DataFrame, labels: DataFrame | None, doc_id: str = "doc_id", text: str = "text", good: str = "quality", fit_rows: int | None = None, label_rows: int | None = None, max_loss: float = 0.005) -> DataFrame:
    """One row per row: doc_id, the counts, base_failed, score (of the forest), kept.

    labels has doc_id and the column `good` (1: a good text). Statistics and scores cover all rows; the forest draws from, and
    the threshold is set on, all rows labelled good, halved by a hash of the id. Null texts have no words and fail the base
    rules. Null ids are kept and never labelled; repeated rows are scored alike; an empty table gives no rows. fit_rows and
    label_rows, if given, bound the rows without and with labels that are drawn from; without them all rows count.
    """
    stats = settle(rule_statistics(docs, doc_id, text))
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    passed = stats.where(~failed)
    clean = None
    if labels is not None:
        known = labels.where(F.col(good) == 1).select(F.col("doc_id").alias("known")).where(F.col("known").isNotNull()).distinct()
        clean = passed.join(known, passed.doc_id == known.known, "left_semi")
        clean = at_most(clean, label_rows) if label_rows else settle(clean)
    half = F.pmod(F.xxhash64("doc_id", F.lit("half")), F.lit(2))
    fitted = clean is not None and clean.limit(100).count() == 100
    forest = grow_forest(clean.where(half == 0) if fitted else at_most(passed, fit_rows) if fit_rows else passed)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            counts = np.array([batch.column(i + 1).to_numpy() for i in range(len(COUNTS))])
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(forest.scores(features(counts)))], names=[*batch.schema.names, "score"])

    scores = lambda rows: rows.mapInArrow(score, "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS) + ", score double")
    most = quantile_higher(settle(scores(clean.where(half == 1)).select("score")), "score", 1 - max_loss) if fitted else None
    return scores(stats).select("*", failed.alias("base_failed"), (~failed & (F.col("score") <= F.lit(np.inf if most is None else most))).alias("kept"))
