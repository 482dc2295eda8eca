"""SentencePiece segmentations sampled from the piece lattice, and lossless decoding.

The lattice of a text holds every way to cover it with pieces of a given vocabulary; a character that no piece covers is
spelled in byte pieces. Piece scores, scaled by `alpha`, are turned into log probabilities. Forward filtering sums the
weight of all paths to each position, backward sampling then draws pieces from the end. Since pieces hold spaces only at
their start, the lattice falls apart into units (spaces and what follows, or a control character), so the forward pass
runs once for each distinct unit of a chunk, and all its occurrences are drawn together. Random numbers are a hash of
seed, row key, unit number and step: a row's segmentation depends on nothing else, wherever and whenever it is drawn.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import chain

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skyreach.llm.common import compact_batches, slices

UNITS = re.compile(r" *[^ \x00-\x1f]+|[\x00-\x1f]| +")
CHUNK_BYTES = 3 << 18

_B = np.uint64(0x100000001B3)
_G, _M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


@dataclass(frozen=True)
class Vocabulary:
    """surfaces: bytes that each id stands for; hashes: sorted keys of whole pieces; prefixes: sorted keys of all starts."""

    surfaces: list[bytes]
    hashes: np.ndarray
    ids: np.ndarray
    weights: np.ndarray
    prefixes: np.ndarray
    bytes_at: int
    byte_weight: float
    longest: int


def _keys(text: str) -> list[int]:
    """Rolling keys of all prefixes."""
    out, h = [], 0
    for c in text:
        h = ((h + ord(c) + 1) * int(_B)) & 0xFFFFFFFFFFFFFFFF
        out.append(h)
    return out


def load_vocabulary(path: str, alpha: float = 1e-3) -> Vocabulary:
    """Read a SentencePiece model on the driver; executors get plain arrays."""
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=path)
    n = m.get_piece_size()
    surfaces, whole, starts, scores, bytes_at = [], {}, set(), [], None
    for i in range(n):
        if m.is_byte(i):
            bytes_at = i if bytes_at is None else bytes_at
            surfaces.append(bytes([int(m.id_to_piece(i)[3:5], 16)]))
        elif m.is_control(i) or m.is_unknown(i) or m.is_unused(i):
            surfaces.append(b"")
        else:
            s = m.id_to_piece(i).replace("▁", " ")
            surfaces.append(s.encode())
            keys = _keys(s)
            starts.update(keys)
            whole[keys[-1]] = (i, m.get_score(i))
    # Pieces with a forbidding score (runs of spaces in some models) stay usable, at the end of the order.
    low = min((x for _, x in whole.values() if x > -1e8), default=0.0)
    hashes = np.array(sorted(whole), np.uint64)
    scores = np.array([max(whole[int(h)][1], low) for h in hashes])
    z = alpha * scores
    z -= np.log(np.exp(z - z.max()).sum()) + z.max()
    return Vocabulary(surfaces, hashes, np.array([whole[int(h)][0] for h in hashes], np.int32), z, np.array(sorted(starts), np.uint64), bytes_at, float(z.min()), max(len(s.decode()) for s in surfaces if len(s) > 1))


class Prefixes:
    """Hash table of all piece starts: one look tells whether pieces go on from here, and which piece ends here."""

    BITS = 21

    def __init__(self, v: Vocabulary) -> None:
        self.keys = v.prefixes
        at = np.minimum(np.searchsorted(v.hashes, self.keys), len(v.hashes) - 1)
        self.piece = np.where(v.hashes[at] == self.keys, at, -1).astype(np.int32)
        slot = self._slot(self.keys)
        self.table = np.full(1 << self.BITS, -1, np.int32)
        self.table[slot[::-1]] = np.arange(len(slot), dtype=np.int32)[::-1]
        rest = self.table[slot] != np.arange(len(slot))
        self.crowded = np.zeros(1 << self.BITS, bool)
        self.crowded[slot[rest]] = True
        self.other = np.flatnonzero(rest).astype(np.int32)

    def _slot(self, h: np.ndarray) -> np.ndarray:
        return ((h * _M1) >> np.uint64(64 - self.BITS)).astype(np.int64)

    def find(self, h: np.ndarray) -> np.ndarray:
        """Place of each key among the starts, or -1."""
        slot = self._slot(h)
        at = self.table[slot]
        at = np.where(self.keys[at] == h, at, -1)
        ask = np.flatnonzero((at < 0) & self.crowded[slot])
        if len(ask) and len(self.other):
            keys = self.keys[self.other]
            i = np.minimum(np.searchsorted(keys, h[ask]), len(keys) - 1)
            at[ask] = np.where(keys[i] == h[ask], self.other[i], -1)
        return at


class Lattices:
    """Lattices of distinct units: nodes are positions, edges into a node carry cumulative probabilities."""

    def __init__(self, units: list[str], v: Vocabulary, starts: Prefixes | None = None) -> None:
        starts = starts or Prefixes(v)
        text = "".join(units)
        points = np.frombuffer(text.encode("utf-32-le"), np.uint32).astype(np.uint64)
        lengths = np.fromiter(map(len, units), np.int64, len(units))
        stops = np.cumsum(lengths)
        self.first = stops - lengths + np.arange(len(units))  # node of each unit's start
        self.last = self.first + lengths
        room = np.repeat(stops, lengths) - np.arange(len(text))  # characters left in the unit
        unit = np.repeat(np.arange(len(units)), lengths)
        edges = []  # one entry for each length of a piece, so no node occurs twice as an end within an entry
        at, h = np.arange(len(text)), np.zeros(len(text), np.uint64)
        single = np.zeros(len(text), bool)
        for n in range(1, v.longest + 1):
            alive = room[at] >= n
            at, h = at[alive], h[alive]
            if not len(at):
                break
            h = (h + points[at + n - 1] + np.uint64(1)) * _B
            place = starts.find(h)
            alive = place >= 0
            at, h = at[alive], h[alive]
            hit = starts.piece[place[alive]]
            got = hit >= 0
            here, hit = at[got], hit[got]
            if n == 1:
                single[here] = True
            edges.append((here + unit[here], n, v.ids[hit], v.weights[hit]))
        # Characters without a piece of their own: one edge, spelled in bytes (id -1).
        lone = np.flatnonzero(~single)
        edges.append((lone + unit[lone], 1, np.full(len(lone), -1, np.int32), np.full(len(lone), v.byte_weight * 3)))
        self.points = points
        del at, h, room, unit, single, lone
        self._place(edges, len(text) + len(units))

    def _place(self, edges: list[tuple], nodes: int) -> None:
        """Lay the edges out by the distance of their end from the unit's start, those into one node side by side."""
        depth = np.zeros(nodes, np.int64)
        depth[self.first] = self.first
        depth = np.arange(nodes) - np.maximum.accumulate(depth)
        far = int(depth.max()) if nodes else 0
        by_depth = np.argsort(depth.astype(np.uint16) if far < 1 << 16 else depth, kind="stable")
        levels = np.r_[0, np.cumsum(np.bincount(depth, minlength=far + 1))]
        del depth
        self.many = np.zeros(nodes, np.int32)
        for src, n, _, _ in edges:
            self.many[src + n] += 1
        size = self.many[by_depth]
        ends = np.cumsum(size, dtype=np.int64)
        self.head = np.empty(nodes, np.int64)
        self.head[by_depth] = ends - size
        total = int(ends[-1]) if nodes else 0
        self.src, self.ids, w = np.empty(total, np.int64), np.empty(total, np.int32), np.empty(total)
        free = self.head.copy()
        while edges:
            src, n, ids, weights = edges.pop(0)
            to = src + n
            place = free[to]
            free[to] += 1
            self.src[place], self.ids[place], w[place] = src, ids, weights
        del free
        self._filter(w, by_depth, size, ends, levels)

    def _filter(self, w: np.ndarray, by_depth: np.ndarray, size: np.ndarray, ends: np.ndarray, levels: np.ndarray) -> None:
        """Log weight of all paths to each node, a distance at a time over all units, and the share of each edge in it."""
        total = np.zeros(len(by_depth))
        share = np.empty(len(w))
        for a, b in zip(levels[1:-1], levels[2:]):
            low, high = int(ends[a] - size[a]), int(ends[b - 1])
            many = size[a:b]
            heads = ends[a:b] - many - low
            x = total[self.src[low:high]] + w[low:high]
            top = np.maximum.reduceat(x, heads)
            x -= np.repeat(top, many)
            np.exp(x, out=x)
            whole = np.add.reduceat(x, heads)
            total[by_depth[a:b]] = top + np.log(whole)
            np.divide(x, np.repeat(whole, many), out=share[low:high])
        # Sums within each node alone, so that they do not depend on what else is in the chunk.
        heads, left = ends - size, size - 1
        for k in range(1, int(size.max()) if len(size) else 0):
            more = left >= k
            heads, left = heads[more], left[more]
            share[heads + k] += share[heads + k - 1]
        self.cumulative = share
        self.total = total

    def draw(self, unit: np.ndarray, seed: np.ndarray, step_seed: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For occurrences of units: edges of a drawn path each, in text order, and how many each has."""
        n = len(unit)
        node, start = self.last[unit], self.first[unit]
        alive, step = np.arange(n), 0
        occ, edges, counts = [], [], np.zeros(n, np.int64)
        while len(alive):
            at = node[alive]
            e = self.head[at]
            several = np.flatnonzero(self.many[at] > 1)
            if len(several):
                u = _uniform(seed[alive[several]], step_seed[alive[several]] + np.uint64(step))
                low, count = e[several].copy(), self.many[at[several]]
                for k in range(int(count.max()) - 1):  # edges of a node are few
                    go = (k < count - 1) & (u >= self.cumulative[np.minimum(e[several] + k, len(self.cumulative) - 1)])
                    low += go
                e[several] = low
            occ.append(alive)
            edges.append(e)
            counts[alive] += 1
            node[alive] = self.src[e]
            alive = alive[node[alive] != start[alive]]
            step += 1
        ends = np.cumsum(counts)
        out = np.empty(int(counts.sum()), np.int64)
        for k, (o, e) in enumerate(zip(occ, edges)):
            out[ends[o] - 1 - k] = e
        return out, counts


def _uniform(seed: np.ndarray, count: np.ndarray) -> np.ndarray:
    z = seed + (count + np.uint64(1)) * _G
    z = (z ^ (z >> np.uint64(30))) * _M1
    z = (z ^ (z >> np.uint64(27))) * _M2
    return ((z ^ (z >> np.uint64(31))) >> np.uint64(11)).astype(np.float64) * 2.0**-53


def segments(text: str, most: int = CHUNK_BYTES) -> Iterator[tuple[str, int]]:
    """Runs of whole units of a text after the space that encoding puts first, and how many units precede; about `most` characters each."""
    line, at, first, count = " " + text, 0, 0, 0
    for k, m in enumerate(UNITS.finditer(line)):
        if m.end() - at > most and m.start() > at:
            yield line[at : m.start()], first
            at, first = m.start(), k
        count = k
    if count >= first and len(line) > at:
        yield line[at:], first


def sample_long(key: int, text: str, v: Vocabulary, seed: int, starts: Prefixes | None = None, most: int = CHUNK_BYTES) -> np.ndarray:
    """As sample_chunk for one text, a segment at a time, so that memory does not grow with the text's lattice."""
    return np.concatenate([sample_chunk([key], [part], v, seed, starts, [first])[0] for part, first in segments(text, most)])


def sample_chunk(keys: list[int], texts: list[str], v: Vocabulary, seed: int, starts: Prefixes | None = None, first_units: list[int] | None = None) -> list[np.ndarray]:
    """Ids of each text. keys: what a row's random numbers depend on. first_units: texts are segments, after so many units."""
    found = [UNITS.findall(t if first_units else " " + t) if t else [] for t in texts]
    sizes = list(map(len, found))
    known = dict.fromkeys(chain.from_iterable(found))
    if not known:
        return [np.empty(0, np.int32) for _ in texts]
    lattices = Lattices(list(known), v, starts)
    known = dict(zip(known, range(len(known))))
    unit = np.fromiter(map(known.__getitem__, chain.from_iterable(found)), np.int64, sum(sizes))
    del known, found
    row_seed = np.array([xxhash.xxh3_64_intdigest(k.to_bytes(8, "little", signed=True), seed) for k in keys], np.uint64)
    starts = np.cumsum([0, *sizes])
    seeds = np.repeat(row_seed, sizes)
    number = (np.arange(len(unit)) - np.repeat(starts[:-1] - np.array(first_units or 0), sizes)).astype(np.uint64) << np.uint64(24)
    by_unit = np.argsort(unit, kind="stable")  # neighbours then read the same lattice
    edges, counts = lattices.draw(unit[by_unit], seeds[by_unit], number[by_unit])
    ids = lattices.ids[edges]
    # Byte spelling: an edge of id -1 becomes its character's bytes.
    spelled = ids < 0
    own = np.repeat(np.arange(len(unit)), counts)
    if spelled.any():
        src = lattices.src[edges[spelled]]
        char = lattices.points[src - _unit_of_node(lattices, src)]
        raw = [chr(int(c)).encode("utf-8") for c in char]
        width = np.ones(len(ids), np.int64)
        width[spelled] = [len(r) for r in raw]
        wide = np.repeat(ids, width)
        wide[np.repeat(spelled, width)] = np.frombuffer(b"".join(raw), np.uint8).astype(np.int32) + v.bytes_at
        own, ids = np.repeat(own, width), wide
    counts = np.bincount(own, minlength=len(unit))
    place = np.empty(len(unit), np.int64)  # where each occurrence's ids start in `ids`
    place[by_unit] = np.cumsum(counts) - counts
    in_order = np.empty(len(unit), np.int64)
    in_order[by_unit] = counts
    ends = np.cumsum(in_order)
    take = np.arange(int(ends[-1])) - np.repeat(ends - in_order, in_order) + np.repeat(place, in_order)
    ids = ids[take]
    cuts = np.r_[0, ends][starts]
    return [ids[a:b] for a, b in zip(cuts[:-1], cuts[1:])]


def _unit_of_node(lattices: Lattices, node: np.ndarray) -> np.ndarray:
    return np.searchsorted(lattices.first, node, side="right") - 1


def decode(ids: list[int] | np.ndarray, v: Vocabulary) -> bytes:
    """The UTF-8 text of a segmentation; the space that encoding puts first is taken off."""
    return b"".join(map(v.surfaces.__getitem__, ids))[1:]


def encode_sampled(docs: DataFrame, vocabulary: Vocabulary, doc_id: str = "doc_id", text: str = "text", seed: int = 17, keep: list[str] | None = None) -> DataFrame:
    """One row per row: doc_id, the columns in keep, pieces array<int>, n_pieces, lossless (decoding gave the text back).

    A null or empty text has no pieces. A null id counts as -1 for the random numbers. Repeated rows are segmented alike.
    An empty table gives no rows. A very long text is segmented whole, a run of units at a time. keep must not name the
    result's own columns; other columns are ignored.
    """
    v = vocabulary
    keep = keep or []
    made = {"doc_id", "pieces", "n_pieces", "lossless"} & set(keep)
    if made:
        raise ValueError(f"kept columns take names of the result: {sorted(made)}")
    kinds = {f.name: f.dataType.simpleString() for f in docs.schema.fields}
    # By place, so that kept columns may have any name.
    frame = compact_batches(docs).select(F.col(doc_id).cast("long").alias("_0"), F.col(text).alias("_1"), *[F.col(f"`{k}`").alias(f"_{i}") for i, k in enumerate(keep, 2)])

    def chunk(batch: pa.RecordBatch, starts: Prefixes) -> pa.RecordBatch:
        texts = [t or "" for t in batch.column(1).to_pylist()]
        keys = [-1 if k is None else k for k in batch.column(0).to_pylist()]
        found = [sample_long(keys[0], texts[0], v, seed, starts)] if len(texts) == 1 and len(texts[0]) > CHUNK_BYTES else sample_chunk(keys, texts, v, seed, starts)
        flat = np.concatenate(found) if found else np.empty(0, np.int32)
        ends = np.cumsum([0, *map(len, found)])
        ok = [decode(x.tolist(), v) == t.encode() for x, t in zip(found, texts)]
        return pa.RecordBatch.from_arrays(
            [batch.column(0), *[batch.column(2 + i) for i in range(len(keep))], pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat, pa.int32())), pa.array(np.diff(ends)), pa.array(ok)],
            names=["doc_id", *keep, "pieces", "n_pieces", "lossless"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        starts = Prefixes(v)
        for part in slices(batches, 1, CHUNK_BYTES):
            yield chunk(part, starts)

    return frame.mapInArrow(run, ", ".join(["doc_id long", *[f"`{k}` {kinds[k]}" for k in keep], "pieces array<int>", "n_pieces long", "lossless boolean"]))
