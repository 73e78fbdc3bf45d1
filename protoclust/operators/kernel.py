"""Prototype methods on one block of rows held in memory, in numpy.

A kernel has ``init``, ``fit`` and ``stats``; engines hand it a block of patch rows on top of carried pseudo-points and take
sums and masses back, so another prototype method is another kernel.
"""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass
from functools import lru_cache
from math import exp
from threading import get_ident
from typing import Protocol

import numpy as np

#: Rows whose distances are held at once.
ROWS = 1 << 14
#: Rows that a slice of a sliced epoch holds at least.
SLICE_ROWS = 60
TINY = 1e-300
#: Entries of a block's matrix of dissimilarities at most.
ROW_PAIRS = 1 << 26
#: Centres up to which ranks come from comparing each pair, and movement, in parts of the rows' spread, at which ranks are taken to settle.
PAIRED, STILL = 16, 1e-9
#: Rows and steps from which a block of rows of two values is cut in a grid, about how many rows a cell of it has, and rounding of places in parts of the rows' reach.
GRID, CELL_ROWS, ROUNDING = (50_000, 10), 4, 1e-12
#: Part of a centre's mass that what its further ranks weigh has to stay below to go unseen in doubles.
UNSEEN = 1e-18
#: Rows of a run of gradient steps at first and at most, and rows at most that go one by one until the next run.
RUN = 128, 2048, 1 << 14


def sq_distances(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Squared distances, rows by centres; exact differences for few dimensions, else by products about the mean."""
    if x.shape[1] <= 8:
        d, diff = np.zeros((len(x), len(w))), np.empty((min(len(x), 64), len(w)))
        for a in range(0, len(x), 64):
            part, to = d[a : a + 64], diff[: len(x) - a]
            for i in range(x.shape[1]):
                np.subtract(x[a : a + 64, i, None], w[:, i], out=to)
                to *= to
                part += to
        return d
    mean = w.mean(axis=0)
    x, w = x - mean, w - mean
    return np.maximum(np.einsum("ij,ij->i", x, x)[:, None] - x @ (2 * w).T + (w * w).sum(axis=1), 0.0)


def ranks(d: np.ndarray, mode: str = "inclusive") -> np.ndarray:
    k = d.shape[1]
    if mode == "dense_order" or k > 16:
        order = np.argsort(d, axis=1, kind="stable")
        place = np.empty_like(order)
        np.put_along_axis(place, order, np.broadcast_to(np.arange(1, k + 1), d.shape), axis=1)
        if mode == "dense_order":
            return place
        s = np.take_along_axis(d, order, axis=1)
        run = np.broadcast_to(np.arange(1, k + 1), d.shape).copy()
        for j in range(k - 2, -1, -1) if mode == "inclusive" else ():
            run[:, j] = np.where(s[:, j] == s[:, j + 1], run[:, j + 1], run[:, j])
        if mode == "strict":
            run -= 1
            for j in range(1, k):
                run[:, j] = np.where(s[:, j] == s[:, j - 1], run[:, j - 1], run[:, j])
        out = np.empty_like(run)
        np.put_along_axis(out, order, run, axis=1)
        return out
    close = np.less_equal if mode == "inclusive" else np.less
    out = np.zeros(d.shape, np.int64)
    for j in range(k):
        out += close(d[:, j, None], d)
    return out


def weights(d: np.ndarray, lam: float, mode: str = "inclusive", shift: str = "row") -> np.ndarray:
    """Rank weights; below LAM about 1/6 all but the least rank weigh nothing in doubles, so only the least is looked for."""
    if shift == "row" and (lam == 0 or lam * lam * 745 < 1):
        return (d == d.min(axis=1, keepdims=True)).astype(float)
    r = ranks(d, mode)
    off = {"none": 0, "one": 1}.get(shift)
    off = r.min(axis=1, keepdims=True) if off is None else off
    return (r == r.min(axis=1, keepdims=True)).astype(float) if lam == 0 else np.exp(-(r - off) / (lam * lam))


def _blocks(x: np.ndarray, m: np.ndarray):
    for a in range(0, len(x), ROWS):
        yield x[a : a + ROWS], m[a : a + ROWS]


@lru_cache(maxsize=16)
def _held(k: int, _thread: int) -> list[np.ndarray]:
    return [np.empty(k * ROWS) for _ in range(3)]


def _room(k: int, n: int) -> list[np.ndarray]:
    """Three matrices of k by n that a thread's next blocks take again: fresh memory costs more than the sums in it."""
    return [v[: k * n].reshape(k, n) for v in _held(k, get_ident())] if n <= ROWS else [np.empty((k, n)) for _ in range(3)]


def _columns(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Squared distances, centres by rows: each centre's are contiguous, so that comparing two centres is one fast pass.

    For few dimensions they are in memory that the next call takes again.
    """
    if x.shape[1] > 8:
        return np.ascontiguousarray(sq_distances(x, w).T)
    d, diff, _ = _room(len(w), len(x))
    for i in range(x.shape[1]):
        to = diff if i else d
        np.subtract(np.ascontiguousarray(x[:, i]), w[:, i, None], out=to)
        to *= to
        if i:
            d += diff
    return d


def _forms(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    """What distances differ by within a row, centres by rows: squared ones less that to the centres' mean, in memory that is taken again."""
    mean = w.mean(axis=0)
    off = w - mean
    g = _room(len(w), len(x))[0]
    g[:] = (x @ (-2.0 * off).T).T
    g += np.einsum("ij,ij->i", off, w + mean)[:, None]
    seen: dict[bytes, int] = {}
    for j, v in enumerate(w):  # products may round the same centre in two ways
        if (i := seen.setdefault(v.tobytes(), j)) < j:
            g[j] = g[i]
    return g


def _ordered(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Values, centres by rows, that order a row's centres as its distances do."""
    return _columns(x, w) if x.shape[1] <= 8 else _forms(x, w)


def _least(x: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(flags of the nearest centres, centres by rows, all of equal ones; rows that have several)."""
    d = _ordered(x, w)
    at = d == d.min(axis=0)
    return at, np.flatnonzero(at.view(np.uint8).sum(axis=0, dtype=np.uint8) > 1)


def _column_weights(d: np.ndarray, lam: float, mode: str, shift: str) -> np.ndarray:
    """``weights`` by columns; inclusive ranks of few centres by comparing each pair, and as many exponentials as ranks."""
    k = len(d)
    out = _room(*d.shape)[2]
    if shift == "row" and (lam == 0 or lam * lam * 745 < 1):
        out[:] = d == d.min(axis=0)
        return out
    if mode != "inclusive" or k > PAIRED or lam == 0:
        return weights(np.ascontiguousarray(d.T), lam, mode, shift).T
    r = _column_ranks(d)
    off = {"none": 0, "one": 1}.get(shift)
    if off is None:
        off, r = 0, r - r.min(axis=0)
    return np.take(np.exp(-(np.arange(k + 1) - off) / (lam * lam)), r, out=out, mode="clip")


def _column_ranks(d: np.ndarray) -> np.ndarray:
    """Inclusive ranks by columns, a centre against all before it at once."""
    r = np.ones(d.shape, np.uint8)
    for i in range(1, len(d)):
        r[i] += (d[:i] <= d[i]).view(np.uint8).sum(axis=0, dtype=np.uint8)
        r[:i] += (d[i] <= d[:i]).view(np.uint8)
    return r


def partial_sums(x: np.ndarray, m: np.ndarray, w: np.ndarray, lam: float, mode: str = "inclusive", shift: str = "row") -> tuple[np.ndarray, np.ndarray]:
    """Rank-weighted vector sums and masses of a block, one row a centre."""
    if mode == "inclusive" and shift == "row" and len(w) <= PAIRED and len(x):
        if _only_least(lam):
            top, low = _sums(x, m, w, None)
            if _unseen(lam, float(m.sum()), low):
                return top, low
        return _sums(x, m, w, _by_rank(len(w), lam))
    top, low = np.zeros_like(w, dtype=float), np.zeros(len(w))
    for xs, ms in _blocks(x, m):
        h = _column_weights(_columns(xs, w), lam, mode, shift)
        h *= ms
        top += h @ xs
        low += h.sum(axis=1)
    return top, low


def _second(lam: float) -> float:
    return exp(-1.0 / (lam * lam)) if lam * lam * 745 >= 1 else 0.0


def _only_least(lam: float) -> bool:
    """Whether further ranks may weigh too little to be seen, so that the nearest centres alone are tried first."""
    return _second(lam) <= UNSEEN


def _unseen(lam: float, mass: float, low: np.ndarray) -> bool:
    """Whether they do: no centre is so light that what all rows weigh for it at a second rank would count."""
    return _second(lam) * mass <= UNSEEN * float(low.min())


def _by_rank(k: int, lam: float) -> np.ndarray:
    """Weights of the ranks 0 to k, where 1 is the least one."""
    at = np.maximum(np.arange(k + 1) - 1, 0)
    return np.exp(-at / (lam * lam)) if lam * lam * 745 >= 1 else (at == 0).astype(float)


def _sums(x: np.ndarray, m: np.ndarray, w: np.ndarray, by_rank: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Sums and masses of rows that weigh for a centre what its rank says; without ``by_rank`` those of the nearest ones alone."""
    top, low = np.zeros_like(w, dtype=float), np.zeros(len(w))
    for xs, ms in _blocks(x, m):
        _add(_weights_of(xs, w, by_rank), xs, ms, top, low)
    return top, low


def _weights_of(x: np.ndarray, w: np.ndarray, by_rank: np.ndarray | None) -> np.ndarray:
    """Weights by columns, in memory that the next call takes again."""
    h = _room(len(w), len(x))[2]
    if by_rank is None:
        h[:] = _least(x, w)[0]
        return h
    r = _column_ranks(_ordered(x, w))
    if int(r.sum(dtype=np.int64)) > len(x) * len(w) * (len(w) + 1) // 2:  # where some are equal, the least rank may be above 1
        r -= r.min(axis=0) - np.uint8(1)
    return np.take(by_rank, r, out=h, mode="clip")


def _add(h: np.ndarray, xs: np.ndarray, ms: np.ndarray, top: np.ndarray, low: np.ndarray) -> None:
    if (ms != 1).any():
        top += h @ (xs * ms[:, None]) if xs.shape[1] < len(h) else (h * ms) @ xs
        low += h @ ms
    else:
        top += h @ xs
        low += h.sum(axis=1)


class Settled:
    """Sums and masses of a block's rows by centre and rank, which give the sums of any range while no rank changes.

    Two distances of a row change their order only if their centres move by more than the gap between them, so the sums hold
    until the centres have moved by half of the least gap of all rows; half of that is given to rounding.
    """

    def __init__(self, x: np.ndarray, m: np.ndarray, w: np.ndarray):
        k, n = w.shape
        self.sums, self.gap, self.moved = np.zeros((k, k + 1, n + 1)), np.inf, 0.0
        for xs, ms in _blocks(x, m):
            d = _columns(xs, w)
            r = _column_ranks(d)
            r -= r.min(axis=0)
            each = [ms * xs[:, i] for i in range(n)] + [ms]
            for j in range(k):
                self.sums[j] += np.stack([np.bincount(r[j], v, k + 1) for v in each], axis=1)
            self.gap = min(self.gap, np.diff(np.sqrt(np.sort(d, axis=0)), axis=0).min(initial=np.inf))

    def follow(self, old: np.ndarray, new: np.ndarray) -> bool:
        """Takes note of a move of the centres; whether the sums still hold."""
        self.moved += float(np.sqrt(((new - old) ** 2).sum(axis=1)).max())
        return 4 * self.moved < self.gap

    def partial_sums(self, lam: float) -> tuple[np.ndarray, np.ndarray]:
        at = np.arange(self.sums.shape[1])
        h = (at == 0).astype(float) if lam == 0 or lam * lam * 745 < 1 else np.exp(-at / (lam * lam))
        v = (self.sums * h[:, None]).sum(axis=1)
        return v[:, :-1], v[:, -1]


class Grid:
    """Rows of two values in strips by the second one and cells by the first, with running sums over the cells of a strip.

    The rank of a centre changes only across lines of points equally far from two centres. Cells of a strip that no such line
    crosses and no crossed one parts have the same ranks, so that running sums stand for all their rows; rows in crossed cells
    are ranked one by one.
    """

    def __init__(self, x: np.ndarray, m: np.ndarray):
        n = len(x)
        sides = max(1, int((n / CELL_ROWS) ** 0.5))
        self.mid, self.low, self.high = x.mean(axis=0), x.min(axis=0), x.max(axis=0)
        self.edges, self.strips = (np.unique(np.sort(x[:, i])[np.arange(1, sides) * n // sides]) for i in range(2))
        self.shape = (len(self.strips) + 1, len(self.edges) + 1)
        cell = np.searchsorted(self.strips, x[:, 1], "right") * self.shape[1] + np.searchsorted(self.edges, x[:, 0], "right")
        order = np.argsort(cell, kind="stable")
        self.x, self.m, self.mass = x[order], m[order], float(m.sum())
        self.at = np.concatenate([[0], np.cumsum(np.bincount(cell, minlength=self.shape[0] * self.shape[1]))])
        self.sums = np.zeros((3, self.shape[0], self.shape[1] + 1))
        for i, v in enumerate((*((x - self.mid) * m[:, None]).T, m)):
            np.cumsum(np.bincount(cell, v, len(self.at) - 1).reshape(self.shape), axis=1, out=self.sums[i, :, 1:])
        self.sums = np.ascontiguousarray(self.sums.reshape(3, -1).T)

    def crossed(self, w: np.ndarray) -> np.ndarray | None:
        """Flags of the cells that a line may cross, or None where centres are too close to tell."""
        w = w - self.mid
        i, j = np.triu_indices(len(w), 1)
        ok = (w[i] != w[j]).any(axis=1)
        i, j = i[ok], j[ok]
        a, c = w[i] - w[j], (w[i] + w[j]) / 2
        c = (a * c).sum(axis=1)
        reach = float(np.abs([self.low - self.mid, self.high - self.mid]).max())
        if np.abs(a).max(axis=1, initial=0.0).min(initial=np.inf) <= 1e3 * ROUNDING * reach:
            return None
        ends = np.concatenate([self.low[1:], self.strips]), np.concatenate([self.strips, self.high[1:]])
        off = np.sort(np.stack([c[:, None] - a[:, 1:] * (y - self.mid[1]) for y in ends]), axis=0)
        tiny = ROUNDING * (np.abs(c) + np.abs(a).max(axis=1) * reach)[:, None]
        with np.errstate(divide="ignore", invalid="ignore"):
            at = [v / a[:, :1] + self.mid[0] for v in (off[0] - tiny, off[1] + tiny)]
        pad = ROUNDING * (reach + abs(self.mid[0]))
        left, right = np.minimum(*at) - pad, np.maximum(*at) + pad
        unknown = np.isnan(left) | np.isnan(right)
        left[unknown], right[unknown] = -np.inf, np.inf
        line, strip = np.nonzero((right >= self.low[0]) & (left <= self.high[0]))
        wide = self.shape[1] + 1
        first, last = (np.searchsorted(self.edges, v[line, strip], "right") + strip * wide for v in (left, right))
        size = self.shape[0] * wide
        open_ = np.cumsum(np.bincount(first, minlength=size) - np.bincount(last + 1, minlength=size))
        return open_.reshape(self.shape[0], wide)[:, :-1] > 0

    def partial_sums(self, w: np.ndarray, lam: float) -> tuple[np.ndarray, np.ndarray]:
        """Rank-weighted vector sums and masses of all rows."""
        crossed = self.crossed(w)
        if crossed is None:
            return partial_sums(self.x, self.m, w, lam)
        flat = crossed.ravel()
        new = np.ones(len(flat), bool)
        np.not_equal(flat[1:], flat[:-1], out=new[1:])
        new[:: self.shape[1]] = True
        first = np.flatnonzero(new)
        last = np.append(first[1:], len(flat))
        some = self.at[last] > self.at[first]
        first, last = first[some], last[some]
        each = flat[first]
        begin, count = self.at[first[each]], (self.at[last] - self.at[first])[each]
        rows = np.repeat(begin - np.cumsum(count) + count, count) + np.arange(count.sum())
        x, m = self.x[rows], self.m[rows]
        by_rank = None if _only_least(lam) else _by_rank(len(w), lam)
        top, low = _sums(x, m, w, by_rank)
        first, last = first[~each], last[~each]
        v, of = self.sums[last + (last - 1) // self.shape[1]] - self.sums[first + first // self.shape[1]], self.x[self.at[first]]
        for s in range(0, len(v), ROWS):
            got = _weights_of(of[s : s + ROWS], w, by_rank) @ v[s : s + ROWS]
            top += got[:, :2] + got[:, 2:] * self.mid
            low += got[:, 2]
        return (top, low) if by_rank is not None or _unseen(lam, self.mass, low) else partial_sums(self.x, self.m, w, lam)


def step(top: np.ndarray, low: np.ndarray, w: np.ndarray) -> np.ndarray:
    """Weighted means; a centre without weight stays."""
    ok = low > TINY
    return np.where(ok[:, None], top / np.where(ok, low, 1.0)[:, None], w)


def batch_ng(x, m, w, lambdas, mode: str = "inclusive", shift: str = "row", tol: float | None = None) -> np.ndarray:
    settled, tries = None, 2 if mode == "inclusive" and shift == "row" and len(w) <= PAIRED and len(x) else 0
    # from this step on all have the nearest rows' weights, so that a codebook which a step leaves as it is stays so
    lasting = next((i for i in range(len(lambdas)) if all(map(_only_least, lambdas[i:]))), None) if tries else None
    mass = float(m.sum())
    still = STILL * float(np.ptp(x, axis=0).max()) if tries else 0.0
    grid = Grid(x, m) if tries and x.shape[1] == 2 and len(x) >= GRID[0] and len(lambdas) >= GRID[1] else None
    for i, lam in enumerate(lambdas):
        top, low = settled.partial_sums(lam) if settled else grid.partial_sums(w, lam) if grid else partial_sums(x, m, w, lam, mode, shift)
        new = step(top, low, w)
        moved = float(np.abs(new - w).max(initial=0.0))
        if settled and not settled.follow(w, new):
            settled = None
        elif not settled and tries and moved <= still and len(lambdas) - i > 5:
            settled, tries = Settled(x, m, new), tries - 1
        done = moved == 0 and lasting is not None and i >= lasting and _unseen(lam, mass, low)
        w = new
        if done or tol is not None and moved <= tol and lam == lambdas[-1]:
            break
    return w


def sliced_ng(x, m, carry: tuple | None, w, lambdas_of, epochs: int, hard: int, slices: int) -> tuple[np.ndarray, int]:
    """(centres, rows seen): batch epochs of which all but the last ``hard`` go through the block in slices.

    The centres move and the range falls after every slice, so a pass takes as many annealing steps as it has slices, at the
    cost of one pass. Carried points (centres, masses) are in each slice with their share of the mass. The last epochs take
    the whole block under the last range. ``lambdas_of(n)`` is the schedule over n steps; slices hold SLICE_ROWS or more, and
    four times the carried points.
    """
    cx, cm = (carry[0], carry[1]) if carry is not None and len(carry[0]) else (np.empty((0, x.shape[1])), np.empty(0))
    slices, hard = max(1, min(slices, len(x) // max(SLICE_ROWS, 4 * len(cx)))), min(hard, epochs)
    steps, seen = (epochs - hard) * slices, 0
    lambdas = lambdas_of(steps) or lambdas_of(1)
    parts = [(np.vstack([x[a::slices], cx]), np.concatenate([m[a::slices], cm / slices])) for a in range(min(slices, steps))]
    for i, lam in enumerate(lambdas[:steps]):
        xs, ms = parts[i % slices]
        w = step(*partial_sums(xs, ms, w, lam), w)
        seen += len(xs)
    del parts  # as large as the block, which is put together next
    x, m = np.vstack([x, cx]), np.concatenate([m, cm])
    for _ in range(hard):
        w = step(*partial_sums(x, m, w, lambdas[-1]), w)
        seen += len(x)
    return w, seen


def _row_by_row(x: np.ndarray, w: np.ndarray, lam: np.ndarray, eps: np.ndarray) -> np.ndarray:
    """``online_ng`` in plain numbers: for a few centres and values a call of numpy costs more than its sums."""
    each, cols = range(len(w)), w.T.tolist()
    for row, scale, e in zip(x.tolist(), (-1.0 / lam**2).tolist(), eps.tolist(), strict=True):
        d = [0.0] * len(w)
        for c, v in zip(cols, row, strict=True):
            d = [s + (p - v) * (p - v) for s, p in zip(d, c, strict=True)]
        order = sorted(d)
        first = bisect_right(order, order[0])
        by_rank = [e * exp(j * scale) for j in each]
        h = [by_rank[bisect_right(order, s) - first] for s in d]
        cols = [[p + g * (v - p) for p, g in zip(c, h, strict=True)] for c, v in zip(cols, row, strict=True)]
    return np.array(cols).T


def online_ng(x: np.ndarray, w: np.ndarray, lam: np.ndarray, eps: np.ndarray) -> np.ndarray:
    """The centres after a gradient step for each row, one after the other; ``lam`` and ``eps`` are those of each row.

    Ranks are guessed for a run of rows. Given them, a centre's way through the run is a linear recurrence, which sums along
    the run solve, and gives the ranks anew. Up to the first row whose ranks differ all is as row after row. Late in a fit a
    run settles in a few tries; while large steps keep ranks changing, rows go one by one, and a run is tried now and then.
    """
    at, size, pause = 0, RUN[0], RUN[0]
    ranked = _column_ranks if len(w) <= PAIRED else lambda d: ranks(np.ascontiguousarray(d.T)).T
    while at < len(x):
        n = min(size, len(x) - at)
        xs, scale, e = np.ascontiguousarray(x[at : at + n].T), -1.0 / lam[at : at + n] ** 2, eps[at : at + n]
        way = np.repeat(w.T[:, :, None], n + 1, axis=2)  # values by centres by rows: where a centre is before each row, and after all
        r, good = None, 0
        for _ in range(6):
            new = ranked(((xs[:, None] - way[:, :, :-1]) ** 2).sum(axis=0))
            differ = np.ones(n, bool) if r is None else (new != r).any(axis=0)
            good = int(differ.argmax()) if differ.any() else n
            if good == n:
                break
            r = new
            a = e * np.exp((r - r.min(axis=0)) * scale)
            left = np.cumprod(1.0 - a, axis=1)
            if left[:, -1].min() < 1e-200:  # too far back to be told by one product
                good = 0
                break
            way[:, :, 1:] = left * (way[:, :, :1] + np.cumsum(a / left * xs[:, None], axis=2))
        w, at = way[:, :, good].T.copy(), at + good
        if good == n:
            size, pause = min(RUN[1], 2 * size), RUN[0]
        elif 2 * good < n:
            w, at = _row_by_row(x[at : at + pause], w, lam[at : at + pause], eps[at : at + pause]), at + pause
            size, pause = RUN[0], min(RUN[2], 2 * pause)
    return w


def batch_kmeans(x, m, w, epochs: int) -> np.ndarray:
    for _ in range(epochs):
        s, n = stats(x, m, w)
        w = step(s, n, w)
    return w


def nearest(x: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(winner, squared distance to it) of each row; ties go to the first centre."""
    parts = [(d.argmin(axis=0), d.min(axis=0)) for d in (_columns(x[a : a + ROWS], w) for a in range(0, len(x), ROWS))]
    return np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])


def winners(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    return nearest(x, w)[0] if len(x) else np.empty(0, np.int64)


def stats(x: np.ndarray, m: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(vector sums, masses) of hard clusters; ties go to the first centre, so mass is kept."""
    top, low = np.zeros_like(w, dtype=float), np.zeros(len(w))
    for xs, ms in _blocks(x, m):
        at, several = _least(xs, w)
        if len(several):
            at[:, several] = np.arange(len(w))[:, None] == at[:, several].argmax(axis=0)
        h = _room(len(w), len(xs))[2]
        h[:] = at
        _add(h, xs, ms, top, low)
    return top, low


def quantization_error(x: np.ndarray, m: np.ndarray, w: np.ndarray) -> float:
    return float(sum((_columns(xs, w).min(axis=0) * ms).sum() for xs, ms in _blocks(x, m)) / m.sum())


class PrototypeKernel(Protocol):
    """What an engine asks of a prototype method."""

    def fit(self, x: np.ndarray, m: np.ndarray, w: np.ndarray) -> np.ndarray: ...

    def stats(self, x: np.ndarray, m: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]: ...


@dataclass(frozen=True)
class NgKernel:
    lambdas: tuple[float, ...]
    mode: str = "inclusive"
    shift: str = "row"

    def fit(self, x, m, w):
        return batch_ng(x, m, w, self.lambdas, self.mode, self.shift)

    stats = staticmethod(stats)


@dataclass(frozen=True)
class KMeansKernel:
    epochs: int = 10

    def fit(self, x, m, w):
        return batch_kmeans(x, m, w, self.epochs)

    stats = staticmethod(stats)


@dataclass(frozen=True)
class SomKernel:
    """Self-organising map on a rectangular lattice: weights fall with lattice distance to the winner."""

    grid: tuple[int, int]
    lambdas: tuple[float, ...]

    def lattice(self) -> np.ndarray:
        a = np.stack(np.meshgrid(np.arange(self.grid[0]), np.arange(self.grid[1]), indexing="ij"), axis=-1).reshape(-1, 2)
        return ((a[:, None] - a[None]) ** 2).sum(axis=2).astype(float)

    def fit(self, x, m, w):
        far = self.lattice()
        for lam in self.lambdas:
            near = np.exp(-far / (2 * lam * lam)) if lam > 0.03 else (far == 0).astype(float)
            s, n = stats(x, m, w)  # weights depend on the winner alone, so hard sums are enough
            w = step(near.T @ s, near.T @ n, w)
        return w

    stats = staticmethod(stats)


@dataclass(frozen=True)
class RelationalKernel:
    """Prototypes from dissimilarities of a block's rows alone; what is kept and carried are exemplars, rows themselves.

    ``dissimilarity`` takes two blocks of rows. A block's matrix is held in memory, so patches are to be small (ROW_PAIRS).
    """

    lambdas: tuple[float, ...]
    dissimilarity: object = sq_distances

    def fit(self, x, m, w):
        if len(x) ** 2 > ROW_PAIRS:
            raise ValueError(f"{len(x)} rows are too many for a matrix of dissimilarities; cut the points in more patches")
        first = self.dissimilarity(w, x).argmin(axis=1)
        return x[relational_ng(self.dissimilarity(x, x), m, np.eye(len(x))[first], self.lambdas)[1]]

    def stats(self, x, m, w):
        """Masses of the exemplars, and these as often as that: rows of no vector space have no sums."""
        own = self.dissimilarity(x, w).argmin(axis=1)
        n = np.bincount(own, weights=m, minlength=len(w))
        return w * n[:, None], n


@dataclass(frozen=True)
class FuzzyKernel:
    """Fuzzy k-means: memberships from inverse distances."""

    epochs: int = 10
    fuzz: float = 2.0

    def memberships(self, x, w):
        d = np.maximum(sq_distances(x, w), 1e-12) ** (-1.0 / (self.fuzz - 1.0))
        return d / d.sum(axis=1, keepdims=True)

    def fit(self, x, m, w):
        for _ in range(self.epochs):
            u = self.memberships(x, w) ** self.fuzz * m[:, None]
            w = step(u.T @ x, u.sum(axis=0), w)
        return w

    stats = staticmethod(stats)


def with_labels(x: np.ndarray, labels: np.ndarray, classes: int, beta: float) -> np.ndarray:
    """Rows with their class appended one-hot, scaled so that two classes are ``beta`` apart in squared distance."""
    return np.hstack([x, np.eye(classes)[labels] * np.sqrt(beta / 2)])


def supervised_ng(x, m, labels, classes: int, w, lambdas, beta: float) -> tuple[np.ndarray, np.ndarray]:
    """(centres, label parts): the batch method in the space of rows and weighted labels; ``beta`` 0 leaves labels out."""
    both = batch_ng(with_labels(x, labels, classes, beta), m, np.hstack([w, np.full((len(w), classes), np.sqrt(beta / 2) / classes)]), lambdas)
    return both[:, : x.shape[1]], both[:, x.shape[1] :] / (np.sqrt(beta / 2) or 1.0)


def relational_ng(d: np.ndarray, m: np.ndarray, coef: np.ndarray, lambdas, mode: str = "inclusive") -> tuple[np.ndarray, np.ndarray]:
    """(coefficients, exemplars) from squared dissimilarities alone.

    A prototype is a convex combination of rows; its dissimilarity to a row is D a - a' D a / 2. On squared Euclidean
    distances this is the vector method.
    """

    def from_rows() -> np.ndarray:
        to = coef @ d
        to -= 0.5 * np.einsum("kj,kj->k", to, coef)[:, None]
        return to

    for lam in lambdas:
        h = _column_weights(from_rows(), lam, mode, "row") * m
        low = h.sum(axis=1)
        coef = np.where((low > TINY)[:, None], h / np.where(low > TINY, low, 1.0)[:, None], coef)
    return coef, from_rows().argmin(axis=1)
