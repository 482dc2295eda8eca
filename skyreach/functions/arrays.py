"""NumPy kernels: skyline masks, zone volumes and the choice of sampled members."""

from __future__ import annotations

import heapq
from itertools import combinations

import numpy as np


def skyline_mask(x: np.ndarray, block: int = 512) -> np.ndarray:
    """Which rows no other row dominates (smaller is better). Equal rows do not dominate each other."""
    n = len(x)
    keep = np.zeros(n, bool)
    if n == 0:
        return keep
    if x.shape[1] == 2:
        return _mask_2d(x)
    at, total = np.arange(n), x.astype(np.float64).sum(axis=1)
    if n > 64:  # a few strong rows drop most of the others; column by column, on what is left
        left, rank, used = [np.ascontiguousarray(c) for c in x.T], total, np.zeros(n, bool)
        for _ in range(8):
            i = int(np.argmin(np.where(used, np.inf, rank)))
            beaten, same = np.ones(len(at), bool), np.ones(len(at), bool)
            for c in left:
                beaten &= c >= c[i]
                same &= c == c[i]
            used |= same
            stay = ~beaten | same
            at, left, rank, used = at[stay], [c[stay] for c in left], rank[stay], used[stay]
            if used.all():
                break
    order = at[np.lexsort([*x[at].T[::-1], total[at]])]  # who dominates comes first
    n = len(order)
    sky = np.empty((0, x.shape[1]), x.dtype)
    for a in range(0, n, block):
        at = order[a : a + block]
        alive = np.ones(len(at), bool)
        for b in range(0, len(sky), 4096):
            s = sky[b : b + 4096]
            rest = np.flatnonzero(alive)
            if not len(rest):
                break
            c = x[at[rest]]
            le = np.ones((len(rest), len(s)), bool)
            lt = np.zeros((len(rest), len(s)), bool)
            for k in range(x.shape[1]):
                le &= s[None, :, k] <= c[:, None, k]
                lt |= s[None, :, k] < c[:, None, k]
            alive[rest] = ~(le & lt).any(axis=1)
        at = at[alive]
        c = x[at]
        le = (c[None, :, :] <= c[:, None, :]).all(axis=2)
        lt = (c[None, :, :] < c[:, None, :]).any(axis=2)
        at = at[~(le & lt).any(axis=1)]
        keep[at] = True
        sky = np.concatenate([sky, x[at]])
    return keep


def _mask_2d(x: np.ndarray) -> np.ndarray:
    """By one sort: a row stays if it is lowest among its first coordinate and lower than all before."""
    order = np.lexsort((x[:, 1], x[:, 0]))
    a, b = x[order, 0], x[order, 1]
    starts = np.flatnonzero(np.r_[True, a[1:] != a[:-1]])
    low = np.minimum.accumulate(b)
    first = b[starts]
    good = np.ones(len(starts), bool)
    good[1:] = first[1:] < low[starts[1:] - 1]
    group = np.repeat(np.arange(len(starts)), np.diff(np.r_[starts, len(a)]))
    keep = np.zeros(len(x), bool)
    keep[order] = good[group] & (b == first[group])
    return keep


def union_volume(points: np.ndarray, bound: np.ndarray) -> float:
    """Volume of the union of the boxes between each point and the bound above it, by slices along the last dimension."""
    p = np.asarray(points, np.float64)
    p = p[(p < bound).all(axis=1)] if len(p) else p
    if not len(p):
        return 0.0
    if p.shape[1] == 1:
        return float(bound[0] - p.min())
    order = np.argsort(p[:, -1], kind="stable")
    p = p[order]
    cuts = np.append(p[:, -1], bound[-1])
    if p.shape[1] == 2:
        low = np.minimum.accumulate(p[:, 0])
        return float(((bound[0] - low) * np.diff(cuts)).sum())
    return float(sum(union_volume(p[: i + 1, :-1], bound[:-1]) * (cuts[i + 1] - cuts[i]) for i in range(len(p)) if cuts[i + 1] > cuts[i]))


def dominated_volume(o: np.ndarray, bound: np.ndarray) -> float:
    """Volume of the places that a member dominates, up to the bound."""
    return union_volume(o, np.asarray(bound, np.float64))


def empty_volume(o: np.ndarray) -> float:
    """Volume of the places that dominate a member: boxes from 0 up to each member, mirrored for union_volume."""
    o = np.asarray(o, np.float64)
    return union_volume(-o, np.zeros(o.shape[1])) if len(o) else 0.0


def kept_volume(o: np.ndarray, bound: np.ndarray, objective: str) -> float:
    both = {"dominated": (1, 0), "empty": (0, 1), "both": (1, 1)}[objective]
    return both[0] * dominated_volume(o, bound) + both[1] * empty_volume(o)


def staircase_losses(o: np.ndarray, bound: np.ndarray, objective: str) -> np.ndarray:
    """loss[i, j]: volume lost when the 2-D members strictly between positions i and j are left out.

    Positions 0 and m + 1 stand for the ends (beyond the first and the last member). Members ascend in the first and
    descend in the second dimension.
    """
    m = len(o)
    x = np.concatenate([[0.0], o[:, 0], [bound[0]]]).astype(np.float64)
    y = np.concatenate([[bound[1]], o[:, 1], [0.0]]).astype(np.float64)
    loss = np.zeros((m + 2, m + 2))
    up = np.concatenate([[0.0], np.cumsum(np.diff(x)[1 : m + 1] * (bound[1] - y[1 : m + 1]))])  # dominated area right of each member, up to the next
    down = np.concatenate([[0.0], np.cumsum(x[1 : m + 1] * -np.diff(y)[1 : m + 1])])  # empty area below each member, down to the next
    for i in range(m + 2):
        for j in range(i + 1, m + 2):
            if j == i + 1:
                continue
            if objective in ("dominated", "both"):
                # Without the members between, the strip from x[i + 1] to x[j] falls back to the height of i (or none).
                whole = up[j - 1] - up[i]
                top = (bound[1] - y[i]) * (x[j] - x[i + 1]) if i > 0 else 0.0
                loss[i, j] += whole - top
            if objective in ("empty", "both"):
                # What members i + 1 .. j - 1 cover between y[j] and y[j - 1 .. i + 1], less what i covers of it.
                whole = down[j - 1] - down[i]
                base = x[i] * (y[i + 1] - y[j]) if i > 0 else 0.0
                loss[i, j] += whole - base
    return loss


def choose_optimal_2d(o: np.ndarray, k: int, bound: np.ndarray, objective: str = "dominated", counter: list[int] | None = None) -> tuple[np.ndarray, float]:
    """Positions of k members that lose the least volume, and the loss: dynamic programming over the last chosen one.

    counter[0] grows with each pair of places that is compared.
    """
    order = np.lexsort((o[:, 1], o[:, 0]))
    s, first = np.unique(o[order], axis=0, return_index=True)
    m = len(s)
    if m <= k:
        return np.arange(len(o)), 0.0
    loss = staircase_losses(s, bound, objective)
    best = np.full((m + 1, k + 1), np.inf)
    back = np.zeros((m + 1, k + 1), np.int64)
    best[0, 0] = 0.0
    for t in range(1, k + 1):
        for i in range(1, m + 1):
            cost = best[:i, t - 1] + loss[:i, i]
            if counter is not None:
                counter[0] += i
            back[i, t] = int(np.argmin(cost))
            best[i, t] = cost[back[i, t]]
    ends = best[:, k] + loss[: m + 1, m + 1]
    i = int(np.argmin(ends))
    total, picks, t = float(ends[i]), [], k
    while t:
        picks.append(i - 1)
        i, t = back[i, t], t - 1
    return order[first[np.array(picks[::-1], np.int64)]], total


def exclusive_volume(x: np.ndarray, chosen: np.ndarray, bound: np.ndarray) -> float:
    """Volume between x and the bound that no chosen point covers."""
    if (x >= bound).any():
        return 0.0
    own = float(np.prod(bound - x))
    if not len(chosen):
        return own
    inside = np.maximum(chosen, x)
    inside = inside[(inside < bound).all(axis=1)]
    return own - union_volume(inside[skyline_mask(inside)], bound) if len(inside) else own


def choose_greedy(o: np.ndarray, k: int, bound: np.ndarray, objective: str = "both", counter: list[int] | None = None) -> np.ndarray:
    """Positions of k members, each the one that adds most volume to those chosen before; ties go to the first.

    Gains only shrink as more is chosen, so a member is looked at again only when its last known gain leads. counter[0]
    grows with each gain that is computed.
    """
    low, up = np.asarray(o, np.float64), np.asarray(bound, np.float64)
    high, zero = -low, np.zeros(low.shape[1])

    def gain(j: int, picks: list[int]) -> float:
        if counter is not None:
            counter[0] += 1
        out = exclusive_volume(low[j], low[picks], up) if objective != "empty" else 0.0
        return out + (exclusive_volume(high[j], high[picks], zero) if objective != "dominated" else 0.0)

    picks: list[int] = []
    heap = [(-gain(j, []), j, 0) for j in range(len(low))]
    heapq.heapify(heap)
    while heap and len(picks) < min(k, len(low)):
        g, j, seen = heapq.heappop(heap)
        if seen == len(picks):
            picks.append(j)
        else:
            heapq.heappush(heap, (-gain(j, picks), j, len(picks)))
    return np.array(picks, np.int64)


def choose_probed(o: np.ndarray, k: int, bound: np.ndarray, objective: str = "both", probes: int = 4096, seed: int = 5) -> np.ndarray:
    """As choose_greedy, volumes counted on places drawn evenly below the bound; far faster from three dimensions on."""
    at = np.random.default_rng(seed).random((probes, o.shape[1])) * np.asarray(bound, np.float64)
    over, under = np.ones((len(o), probes), bool), np.ones((len(o), probes), bool)
    for i in range(o.shape[1]):
        over &= o[:, i, None] <= at[None, :, i]
        under &= at[None, :, i] <= o[:, i, None]
    zones = over | under if objective == "both" else over if objective == "dominated" else under
    left, free, picks = np.ones(probes, bool), np.ones(len(o), bool), []
    for _ in range(min(k, len(o))):
        gains = np.where(free, (zones & left).sum(axis=1), -1)
        picks.append(int(np.argmax(gains)))
        free[picks[-1]] = False
        left &= ~zones[picks[-1]]
    return np.array(picks, np.int64)


def choose_exhaustive(o: np.ndarray, k: int, bound: np.ndarray, objective: str = "dominated", most: int = 200_000) -> np.ndarray:
    """The best of all k-subsets; for checks on small sets."""
    from math import comb

    if comb(len(o), min(k, len(o))) > most:
        raise ValueError("too many subsets")
    return np.array(max(combinations(range(len(o)), min(k, len(o))), key=lambda c: kept_volume(o[list(c)], bound, objective)), np.int64)


class Spots:
    """Points by distinct coordinates. A point that shares its spot with another has that one for its whole skyline, since
    nothing is nearer than a copy; so only points alone on their spot are held against the other spots."""

    def __init__(self, ids: np.ndarray, xs: np.ndarray) -> None:
        order = np.lexsort((ids, *xs.T[::-1]))
        self.ids, xs = ids[order], xs[order]
        fresh = np.ones(len(xs), bool)
        fresh[1:] = (xs[1:] != xs[:-1]).any(axis=1)
        self.starts = np.flatnonzero(fresh)
        self.ends = np.r_[self.starts[1:], len(xs)].astype(np.int64)
        self.x = xs[self.starts]
        self.spot = np.cumsum(fresh) - 1
        self.by_id = np.argsort(self.ids, kind="stable")

    def of(self, own: int) -> np.ndarray:
        """Spots of the rows with an id."""
        a, b = (np.searchsorted(self.ids, own, side, sorter=self.by_id) for side in ("left", "right"))
        return self.spot[self.by_id[a:b]]

    def around(self, own: int, x: np.ndarray, gone: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(ids at x, other spots), both without the rows own and gone. The spots are not looked for where there are ids."""
        lost = np.concatenate([self.of(i) for i in {own, own if gone is None else gone}])
        here = next((int(g) for g in lost if (self.x[g] == x).all()), None)
        if here is None:
            at = np.flatnonzero((self.x == x).all(axis=1))
            here = int(at[0]) if len(at) else None
        copies = self.ids[self.starts[here] : self.ends[here]] if here is not None else self.ids[:0]
        copies = copies[(copies != own) & (copies != (own if gone is None else gone))]
        if len(copies):
            return copies, np.empty(0, np.int64)
        left = self.ends - self.starts
        np.subtract.at(left, lost, 1)
        return copies, np.flatnonzero(left > 0)

    def rows(self, spots: np.ndarray, own: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids at the spots without own, and which of the spots each is at."""
        n = self.ends[spots] - self.starts[spots]
        which = np.repeat(np.arange(len(spots)), n)
        ids = self.ids[self.starts[spots][which] + np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n)]
        return ids[ids != own], which[ids != own]


def mix64(*parts: np.ndarray | int) -> np.ndarray:
    """A 64-bit hash of integers, the same on every machine."""
    z = np.uint64(0x243F6A8885A308D3)
    for p in parts:
        z = (z ^ np.asarray(p).astype(np.int64).view(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        z = (z ^ (z >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
        z = z ^ (z >> np.uint64(27))
    return z
