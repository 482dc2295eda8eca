"""Cells: a clustered layout of a point set with a two-level min/max catalogue, and searches that read few cells.

A cell has tight bounds and a row count; blocks of cells have bounds of their own. A search looks at blocks first and opens
those it cannot rule out, prunes their cells, reads the rest from the nearest on, and settles windows without reading rows
where it can. With sketches at hand it opens windows only for candidates that these leave undecided.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from skyreach.functions.geometry import PLAIN, Offset, cols, in_window
from skyreach.functions.scratch import small, written
from skyreach.operators.skyline import global_skyline
from skyreach.sources.space import PointSpace, queries_from

#: Catalogue entries that the driver holds at a time: all cells, or where there are more, all blocks and the cells of open ones.
CATALOGUE_CELLS = 200_000
#: Members that prune on the driver: beyond it the two-phase search takes over.
MEMBERS = 100_000
#: Cells of a block in each dimension.
FAN = 4
#: How many cells of an undecided window are read at a time, nearest first; what is settled needs no more.
WINDOW_WAVES = (1, 4, 1 << 30)


@dataclass
class Log:
    """What a search read: cell ids in order, and counts by stage."""

    visits: list[int] = field(default_factory=list)
    window_cells: set[int] = field(default_factory=set)
    window_visits: list[int] = field(default_factory=list)  # a cell once for each window that needs it
    counts: dict[str, int] = field(default_factory=dict)

    @property
    def cells_read(self) -> int:
        return len(set(self.visits) | self.window_cells)


@dataclass
class Boxes:
    """Catalogue entries on the driver."""

    key: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    n: np.ndarray

    def at(self, which: np.ndarray) -> Boxes:
        return Boxes(self.key[which], self.lo[which], self.hi[which], self.n[which])


@dataclass
class CellIndex:
    """Point rows with their cell and block, the blocks' catalogue, and the cells' one: whole, or opened block by block."""

    space: PointSpace
    rows: DataFrame
    entries: DataFrame
    blocks: Boxes
    cells: Boxes | None
    block_of: np.ndarray | None

    @property
    def bytes_per_row(self) -> int:
        return 8 * (self.space.d + 1)

    def opened(self, which: np.ndarray) -> Boxes:
        """Cells of the blocks at these places."""
        keys = self.blocks.key[which]
        if self.cells is not None:
            return self.cells.at(np.isin(self.block_of, keys))
        part = self.entries.where(F.col("block").isin([int(k) for k in keys]))
        if part.limit(CATALOGUE_CELLS + 1).count() > CATALOGUE_CELLS:
            raise ValueError("too many cells open at once; use the two-phase search")
        return _boxes(part.orderBy("cell").toPandas(), "cell", self.space.d)

    def pages(self, cells, page: int = 4096) -> int:
        """Pages of `page` bytes that the given cells fill."""
        own = self.cells if self.cells is not None else _boxes(self.entries.where(F.col("cell").isin([int(c) for c in set(cells)])).toPandas(), "cell", self.space.d)
        size = dict(zip(own.key.tolist(), own.n.tolist()))
        return int(sum(-(-size[c] * self.bytes_per_row // page) for c in cells))


def _place(x: str, cuts: list) -> Column:
    """How many of the cuts, in order, a value is above: groups of cuts first, then those of one group."""
    step = math.isqrt(len(cuts))
    groups = [cuts[i : i + step] for i in range(0, len(cuts), step)]
    group = F.lit(0)
    for g in groups[:-1]:
        group = group + F.when(F.col(x) > g[-1], 1).otherwise(0)
    own = F.get(F.array(*[F.array(*[F.lit(c) for c in g]) for g in groups]), group)
    below = lambda c: c < F.col(x)  # noqa: E731  one argument only: a second one would be the place in the array
    return group * step + F.size(F.filter(own, below))


def with_cells(p: PointSpace, per_dim: int = 8, target_rows: int | None = None) -> DataFrame:
    """Rows with the numbers of their cell and block: per-dimension quantile cuts, digits put together.

    target_rows chooses the cuts so that a cell holds about as many rows.
    """
    if target_rows:
        per_dim = max(1, math.ceil((max(p.points().count(), 1) / target_rows) ** (1 / p.d)))
    cuts = p.points().select(*[F.percentile_approx(x, [i / per_dim for i in range(1, per_dim)] or [0.5], 10_000).alias(x) for x in p.dims]).first()
    code, block = F.lit(0).cast("long"), F.lit(0).cast("long")
    for x in p.dims:
        at = sorted(set(cuts[x] or [])) if per_dim > 1 else []
        place = F.lit(0)
        if len(at) <= 64:
            for c in at:
                place = place + F.when(F.col(x) > c, 1).otherwise(0)
        else:  # coarse cuts first, so that a row meets few comparisons
            place = _place(x, at)
        code = code * per_dim + place
        block = block * (-(-per_dim // FAN)) + F.floor(place / FAN)
    return p.df.withColumns({"cell": code.cast("long"), "block": block.cast("long")})


def catalogue(rows: DataFrame, d: int, keys: tuple[str, ...] = ("cell",)) -> DataFrame:
    """The keys, lo1.., hi1.., n."""
    aggs = [F.min(f"x{i}").alias(f"lo{i}") for i in range(1, d + 1)] + [F.max(f"x{i}").alias(f"hi{i}") for i in range(1, d + 1)]
    return rows.groupBy(*keys).agg(*aggs, F.count("*").alias("n"))


def write_cells(p: PointSpace, path: str, per_dim: int = 8, target_rows: int | None = None) -> None:
    """Parquet clustered by block and cell: a predicate on either then skips files and row groups."""
    with_cells(p, per_dim, target_rows).repartitionByRange("block", "cell").sortWithinPartitions("block", "cell").write.parquet(path)


def open_cells(spark: SparkSession, path: str, d: int, mode: str = "bag") -> CellIndex:
    rows = spark.read.parquet(path)
    return _index(PointSpace(rows.drop("cell", "block"), d, mode), rows)


def build_cells(p: PointSpace, per_dim: int = 8, target_rows: int | None = None) -> CellIndex:
    """Index in the shared scratch folder, clustered by cell."""
    rows = written(with_cells(p, per_dim, target_rows).repartitionByRange("block", "cell").sortWithinPartitions("block", "cell"))
    return _index(p, rows)


def _boxes(t: pd.DataFrame, key: str, d: int) -> Boxes:
    side = lambda k: t[[f"{k}{i}" for i in range(1, d + 1)]].to_numpy()
    return Boxes(t[key].to_numpy(), side("lo"), side("hi"), t["n"].to_numpy())


def _index(p: PointSpace, rows: DataFrame) -> CellIndex:
    d = p.d
    entries = written(catalogue(rows, d, ("block", "cell")))
    ends = [F.min(f"lo{i}").alias(f"lo{i}") for i in range(1, d + 1)] + [F.max(f"hi{i}").alias(f"hi{i}") for i in range(1, d + 1)]
    coarse = entries.groupBy("block").agg(*ends, F.sum("n").alias("n"))
    if coarse.limit(CATALOGUE_CELLS + 1).count() > CATALOGUE_CELLS:
        raise ValueError("too many blocks for the driver: choose larger cells")
    blocks = _boxes(coarse.orderBy("block").toPandas(), "block", d)
    if entries.limit(CATALOGUE_CELLS + 1).count() > CATALOGUE_CELLS:
        return CellIndex(p, rows, entries, blocks, None, None)
    t = entries.orderBy("cell").toPandas()
    return CellIndex(p, rows, entries, blocks, _boxes(t, "cell", d), t["block"].to_numpy())


def _offsets(x: np.ndarray, c: np.ndarray, offset: Offset) -> np.ndarray:
    lw = np.array([offset.weights(i)[0] for i in range(x.shape[-1])])
    rw = np.array([offset.weights(i)[1] for i in range(x.shape[-1])])
    return np.where(x < c, lw * (c - x), rw * (x - c))


def _box_dominated(lo: np.ndarray, hi: np.ndarray, q: np.ndarray, prune_side: np.ndarray, prune_off: np.ndarray) -> np.ndarray:
    """Which boxes every part of which, side by side of q, lies beyond some pruner of that side.

    prune_side: side as bits (1: at or above q), prune_off: unweighted offsets that a pruner is at most away.
    """
    d = lo.shape[1]
    out = np.ones(len(lo), bool)
    for s in range(2**d):
        up = np.array([(s >> i) & 1 for i in range(d)], bool)
        low = np.where(up, np.maximum(lo, q), lo)
        high = np.where(up, hi, np.minimum(hi, q))
        there = (low <= high).all(axis=1)
        near = np.where(up, low - q, q - high)
        own = prune_off[prune_side == s]
        idx = np.flatnonzero(there & out)
        if not len(idx):
            continue
        if not len(own):
            out[idx] = False
            continue
        for a in range(0, len(idx), 1024):
            part = idx[a : a + 1024]
            le = (own[None] <= near[part][:, None]).all(axis=2)
            lt = (own[None] < near[part][:, None]).any(axis=2)
            out[part] &= (le & lt).any(axis=1)
    return out


def _member_sides(x: np.ndarray, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Every closed side that each member lies on, and its offsets there; members on q prune nothing."""
    x = x[(x != q).any(axis=1)]
    d = x.shape[1]
    sides, offs = [], []
    for s in range(2**d):
        up = np.array([(s >> i) & 1 for i in range(d)], bool)
        on = np.where(up, x >= q, x <= q).all(axis=1)
        sides.append(np.full(int(on.sum()), s))
        offs.append(np.abs(x[on] - q))
    return np.concatenate(sides), np.concatenate(offs)


def prune_catalogue(boxes: Boxes, q: np.ndarray, spare: int | None = None) -> np.ndarray:
    """Entries that another whole one does not rule out. Only an entry within one closed side, without q, may prune; nor
    may `spare`, the entry of a row that is left out, since its bounds may rest on that row."""
    lo, hi = boxes.lo, boxes.hi
    mute = ((lo <= q) & (q <= hi)).all(axis=1) | (boxes.key == spare if spare is not None else False)
    sides, offs = [], []
    for s in range(2 ** len(q)):
        up = np.array([(s >> i) & 1 for i in range(len(q))], bool)
        on = np.where(up, lo >= q, hi <= q).all(axis=1) & ~mute
        sides.append(np.full(int(on.sum()), s))
        offs.append(np.where(up, hi[on] - q, q - lo[on]))
    sides, offs = np.concatenate(sides), np.concatenate(offs)
    return ~_box_dominated(lo, hi, q, sides, offs)


def _home(ix: CellIndex, row_id: int | None) -> tuple[int | None, int | None]:
    """Cell and block of a row."""
    r = ix.rows.where(F.col("id") == row_id).select("cell", "block").first() if row_id is not None else None
    return (r.cell, r.block) if r else (None, None)


def _rows_of(ix: CellIndex, cells: list[int]) -> DataFrame:
    """Rows of the cells; few are literals that skip files, many are a broadcast table behind the range of their numbers."""
    if len(cells) <= 1000:
        return ix.rows.where(F.col("cell").isin(cells))
    named = ix.rows.sparkSession.createDataFrame(pd.DataFrame({"of": np.array(cells, np.int64)}))
    return ix.rows.where(F.col("cell").between(min(cells), max(cells))).join(small(named), F.col("cell") == F.col("of"), "left_semi")


def global_candidates(ix: CellIndex, q: list[int], wave: int = 8, recheck: bool = True, exclude: int | None = None, log: Log | None = None) -> list:
    """Rows of the closed global skyline, reading cells in waves from the nearest on; wave sizes double.

    Blocks, then cells, are pruned before anything is read; after each wave the members found prune what is left.
    recheck=False leaves the first test only.
    """
    log = log or Log()
    spark = ix.rows.sparkSession
    at = np.array(q)
    cell, block = _home(ix, exclude)
    cells = ix.opened(prune_catalogue(ix.blocks, at, block))
    log.counts["cells_opened"] = len(cells.key)
    cells = cells.at(prune_catalogue(cells, at, cell))
    cells = cells.at(np.argsort(np.maximum(np.maximum(cells.lo - at, at - cells.hi), 0).astype(np.float64).sum(axis=1), kind="stable"))
    members: list = []
    qdf = queries_from(spark, [q], [exclude])
    while len(cells.key):
        now, cells = cells.key[:wave].tolist(), cells.at(np.arange(min(wave, len(cells.key)), len(cells.key)))
        wave *= 2
        log.visits += now
        part = PointSpace(_rows_of(ix, now).drop("cell", "block"), ix.space.d, ix.space.mode)
        found = global_skyline(part, qdf, closed=True).select(*ix.space.df.columns).limit(MEMBERS + 1).collect()
        if len(found) > MEMBERS:
            raise ValueError("too many members; use the two-phase search")
        members = _merge(members + found, ix.space, at)
        if recheck and len(cells.key) and members:
            x = np.array([[r[c] for c in ix.space.dims] for r in members])
            cells = cells.at(~_box_dominated(cells.lo, cells.hi, at, *_member_sides(x, at)))
    log.counts["candidates"] = len(members)
    return members


def _merge(rows: list, p: PointSpace, q: np.ndarray) -> list:
    """Closed global skyline of collected rows: a row goes if on each side it lies on, some row is nearer."""
    if not rows:
        return rows
    x = np.array([[r[c] for c in p.dims] for r in rows])
    sides, offs = _member_sides(x, q)
    on_q = (x == q).all(axis=1)
    gone = _box_dominated(x, x, q, sides, offs) & ~on_q
    return [r for r, g in zip(rows, gone) if not g]


def empty_windows(ix: CellIndex, q: list[int], cands: list, offset: Offset = PLAIN, mode: str = "bool", exclude: int | None = None, log: Log | None = None, sketches: dict | None = None) -> dict:
    """For each candidate: blocked or not (bool), or by how many rows (count).

    A cell apart from the window is skipped; one strictly inside it, or with a whole face strictly inside, settles the
    candidate unread (never its own cell, nor that of an excluded row). What remains is read by cell, nearest to the
    candidate first, and a candidate that is settled needs no more cells.
    sketches: offsets of sampled skyline members by id; rows that lie below one cannot exist and are not looked for.
    """
    log = log or Log()
    if not cands:
        return {}
    d, at = ix.space.d, np.array(q)
    cell, _ = _home(ix, exclude)
    ids = [r["id"] for r in cands]
    x = np.array([[r[c] for c in ix.space.dims] for r in cands])
    qo = _offsets(at, x, offset)
    lw, rw = (np.array([offset.weights(i)[k] for i in range(d)]) for k in (0, 1))
    lo, hi = x - -(-qo // lw), x + -(-qo // rw)
    box = ix.opened(((ix.blocks.hi >= lo.min(axis=0)) & (ix.blocks.lo <= hi.max(axis=0))).all(axis=1))
    verdict: dict = {}
    todo: dict[int, np.ndarray] = {}  # cells left to read by candidate, nearest first
    step = max(1, 4_000_000 // max(len(box.key) * d, 1))
    for a in range(0, len(cands), step):
        part = slice(a, a + step)
        c, co, cl, ch = x[part, None], qo[part, None], lo[part, None], hi[part, None]
        meets = ((box.hi[None] >= cl) & (box.lo[None] <= ch)).all(axis=2)
        settled = np.zeros(len(meets), bool)
        if mode == "bool":
            own = ((box.lo[None] <= c) & (c <= box.hi[None])).all(axis=2) | (box.key == cell if cell is not None else False)
            in_lo = (box.lo[None] > cl) & (box.lo[None] < ch) & (_offsets(box.lo[None], c, offset) < co)
            in_hi = (box.hi[None] > cl) & (box.hi[None] < ch) & (_offsets(box.hi[None], c, offset) < co)
            whole = in_lo & in_hi
            face = np.zeros(meets.shape, bool)
            for i in range(d):
                face |= np.delete(whole, i, axis=2).all(axis=2) & (in_lo | in_hi)[:, :, i]
            settled = (meets & face & ~own).any(axis=1)
        for k in range(len(meets)):
            rid = ids[a + k]
            if settled[k]:
                verdict[rid] = True
                continue
            verdict[rid] = False if mode == "bool" else 0
            mine = np.flatnonzero(meets[k])
            if len(mine) and sketches and len(sketches.get(rid, ())):
                mine = mine[~_ruled_out(box.at(mine), x[a + k], np.array(sketches[rid]), offset)]
            if len(mine):
                far = np.maximum(np.maximum(box.lo[mine] - x[a + k], x[a + k] - box.hi[mine]), 0).astype(np.float64).sum(axis=1)
                todo[a + k] = mine[np.argsort(far, kind="stable")]
    log.counts["settled"] = sum(1 for v in verdict.values() if v is True)
    log.counts["windows_read"] = len(todo)
    log.counts["window_pairs"] = 0
    spark, names = ix.rows.sparkSession, [f"c{i}" for i in range(1, d + 1)]
    done = 0
    for wave in WINDOW_WAVES if mode == "bool" else (1 << 30,):
        now = {k: cells[done : done + wave] for k, cells in todo.items() if not verdict[ids[k]] or mode != "bool"}
        now = {k: cells for k, cells in now.items() if len(cells)}
        done += wave
        if not now:
            break
        of = np.repeat(np.fromiter(now, np.int64, len(now)), [len(v) for v in now.values()])
        read = box.key[np.concatenate(list(now.values()))]
        log.window_cells |= set(read.tolist())
        log.window_visits += read.tolist()
        log.counts["window_pairs"] += len(read)
        found = spark.createDataFrame(pd.DataFrame({"w_cell": read, "cid": np.array(ids, np.int64)[of]} | {n: x[of, i] for i, n in enumerate(names)}))
        hit = (F.col("cell") == F.col("w_cell")) & (F.col("id") != F.col("cid")) & in_window(ix.space.x, cols("c", d), [F.lit(int(v)) for v in q], offset)
        if exclude is not None:
            hit = hit & (F.col("id") != exclude)
        for r in _rows_of(ix, sorted(set(read.tolist()))).join(small(found), hit).groupBy("cid").agg(F.count("*").alias("n")).collect():
            verdict[r.cid] = True if mode == "bool" else r.n
    return verdict


def _ruled_out(boxes: Boxes, x: np.ndarray, sketch: np.ndarray, offset: Offset) -> np.ndarray:
    """Cells all of whose offsets about x lie at or below a sampled member, but for the member's own place."""
    far = np.maximum(_offsets(boxes.lo, x, offset), _offsets(boxes.hi, x, offset))
    return ((far[:, None, :] <= sketch[None]).all(axis=2) & (far[:, None, :] < sketch[None]).any(axis=2)).any(axis=1)


def pruned_reverse_skyline(ix: CellIndex, q: list[int], wave: int = 8, recheck: bool = True, offset: Offset = PLAIN, exclude: int | None = None, mode: str = "bool", log: Log | None = None) -> DataFrame:
    """Branch-and-bound search over blocks and cells: (qid, point columns)."""
    log = log or Log()
    cands = global_candidates(ix, q, wave, recheck, exclude, log)
    blocked = empty_windows(ix, q, cands, offset, mode, exclude, log)
    kept = [r for r in cands if not blocked[r["id"]]]
    log.counts["results"] = len(kept)
    return _frame(ix, kept)


def sketched_reverse_skyline(ix: CellIndex, sketches: DataFrame, q: list[int], wave: int = 8, offset: Offset = PLAIN, exclude: int | None = None, mode: str = "two_step", log: Log | None = None) -> DataFrame:
    """Candidates over cells, their sketches looked up by id, and windows only for the undecided: (qid, point columns).

    mode: 'full' opens the whole window of an undecided candidate; 'two_step' accepts it unread if no cell meets the whole
    window, and else reads the cells that the sketch does not rule out. A sketch may rest on an excluded row, so with one
    every candidate is undecided.
    """
    if mode not in ("full", "two_step"):
        raise ValueError("mode is 'full' or 'two_step'")
    from skyreach.operators.sketch import filter_verdict

    log = log or Log()
    spark = ix.rows.sparkSession
    cands = global_candidates(ix, q, wave, exclude=exclude, log=log)
    if not cands:
        return _frame(ix, [])
    verdicts: dict = {}
    if exclude is None:
        frame = spark.createDataFrame([tuple(r) for r in cands], ix.space.df.schema).crossJoin(queries_from(spark, [q]).drop("exclude_id"))
        verdicts = {r.id: r for r in filter_verdict(frame, sketches, ix.space.d, offset).select("id", "verdict", "sketch").collect()}
    log.counts["looked_up"] = len(verdicts)
    log.counts |= {f"n_{t}": sum(v.verdict == t for v in verdicts.values()) for t in ("drop", "accept", "refine")}
    left = [r for r in cands if r["id"] not in verdicts or verdicts[r["id"]].verdict == "refine"]
    known = {i: [s.o for s in v.sketch] for i, v in verdicts.items()} if mode == "two_step" else None
    blocked = empty_windows(ix, q, left, offset, exclude=exclude, log=log, sketches=known)
    kept = [r for r in cands if not blocked.get(r["id"], verdicts[r["id"]].verdict == "drop" if r["id"] in verdicts else False)]
    log.counts["results"] = len(kept)
    return _frame(ix, kept)


def _frame(ix: CellIndex, rows: list) -> DataFrame:
    spark = ix.rows.sparkSession
    schema = ix.space.df.schema
    return spark.createDataFrame([tuple(r) for r in rows], schema).select(F.lit(0).cast("long").alias("qid"), *ix.space.df.columns)
