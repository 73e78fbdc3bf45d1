"""Merging the statistics of parallel runs: arrays of (run, sums, masses), small enough for the driver."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from . import kernel
from ..functions.neighborhood import schedule

#: Statistics beyond which greedy merging goes by pairs of runs, in a tree.
TREE_RUNS = 64


@dataclass
class Stats:
    """Vector sums and masses, one row a cluster, with the run that made it."""

    vsum: np.ndarray
    n: np.ndarray
    run: np.ndarray

    def centers(self) -> np.ndarray:
        return self.vsum / self.n[:, None]

    def __len__(self) -> int:
        return len(self.n)

    def live(self) -> Stats:
        """Without empty clusters."""
        ok = self.n > 0
        return Stats(self.vsum[ok], self.n[ok], self.run[ok])

    def by_run(self) -> list[Stats]:
        return [Stats(self.vsum[self.run == r], self.n[self.run == r], self.run[self.run == r]) for r in np.unique(self.run)]


def together(parts: list[Stats]) -> Stats:
    return Stats(np.concatenate([p.vsum for p in parts]), np.concatenate([p.n for p in parts]), np.concatenate([p.run for p in parts]))


def scaled(st: Stats, receivers: int) -> Stats:
    """Masses and sums over the number of runs that will each receive all of them."""
    return Stats(st.vsum / receivers, st.n / receivers, st.run)


def concat(st: Stats, receivers: int) -> Stats:
    """All statistics side by side, scaled; ``receivers`` 1 leaves out the scaling (early rows then count ever more)."""
    return scaled(st.live(), receivers)


def fuse_two(a: Stats, b: Stats, k: int) -> Stats:
    """Closest pairs of the two sides first, each cluster once; left-overs stay while under ``k``, else join their nearest."""
    d = kernel.sq_distances(a.centers(), b.centers())
    order = np.lexsort((np.tile(np.arange(len(b)), len(a)), np.repeat(np.arange(len(a)), len(b)), d.ravel()))
    free_a, free_b = np.ones(len(a), bool), np.ones(len(b), bool)
    vsum, n = a.vsum.copy(), a.n.copy()
    for i, j in zip(*np.unravel_index(order, d.shape), strict=True):
        if free_a[i] and free_b[j]:
            free_a[i] = free_b[j] = False
            vsum[i] += b.vsum[j]
            n[i] += b.n[j]
    for j in np.flatnonzero(free_b):
        if len(n) < k:
            vsum, n = np.vstack([vsum, b.vsum[j]]), np.append(n, b.n[j])
        else:
            i = kernel.sq_distances(b.centers()[j : j + 1], vsum / n[:, None])[0].argmin()
            vsum[i] += b.vsum[j]
            n[i] += b.n[j]
    return Stats(vsum, n, np.zeros(len(n), np.int64))


def _within(st: Stats, k: int) -> Stats:
    """At most ``k`` clusters, the lightest joined to their nearest."""
    vsum, n = st.vsum.copy(), st.n.copy()
    while len(n) > k:
        i = int(n.argmin())
        d = kernel.sq_distances(vsum[i : i + 1] / n[i], vsum / n[:, None])[0]
        d[i] = np.inf
        j = int(d.argmin())
        vsum[j] += vsum[i]
        n[j] += n[i]
        vsum, n = np.delete(vsum, i, 0), np.delete(n, i)
    return Stats(vsum, n, np.zeros(len(n), np.int64))


def greedy(st: Stats, k: int) -> Stats:
    """Runs folded in their order into ``k`` clusters by weighted means of closest pairs."""
    runs = st.live().by_run()
    if len(runs) > TREE_RUNS:
        return greedy_tree(st, k)
    out = _within(runs[0], k)
    for r in runs[1:]:
        out = fuse_two(out, r, k)
    return out


def greedy_tree(st: Stats, k: int) -> Stats:
    """The same pair by pair, so that merging many runs has a logarithmic depth."""
    runs = [_within(r, k) for r in st.live().by_run()]
    while len(runs) > 1:
        runs = [fuse_two(runs[i], runs[i + 1], k) if i + 1 < len(runs) else runs[i] for i in range(0, len(runs), 2)]
    return runs[0]


def recluster(st: Stats, k: int, epochs: int | str = "sqrt") -> Stats:
    """Batch clustering of the statistics' centres; the result is their hard sums, so mass and mean are kept."""
    st = st.live()
    c = st.centers()
    t = max(1, int(np.ceil(np.sqrt(len(c))))) if epochs == "sqrt" else int(epochs)
    start = c[np.argsort(-st.n, kind="stable")[:k]]
    w = kernel.batch_ng(c, st.n, start, schedule(epochs=t))
    own = kernel.winners(c, w)
    n = np.bincount(own, weights=st.n, minlength=len(w))
    vsum = np.stack([np.bincount(own, weights=st.vsum[:, i], minlength=len(w)) for i in range(c.shape[1])], axis=1)
    return Stats(vsum, n, np.zeros(len(n), np.int64)).live()


def aligned(st: Stats, k: int) -> Stats:
    """Clusters of all runs summed up by their number: for lattices, whose places mean the same in each run."""
    if len(st) % k:
        raise ValueError("runs of other sizes than k")
    vsum, n = st.vsum.reshape(-1, k, st.vsum.shape[1]).sum(axis=0), st.n.reshape(-1, k).sum(axis=0)
    return Stats(vsum, n, np.zeros(k, np.int64))


HOW = {"greedy": greedy, "tree": greedy_tree, "recluster": recluster, "aligned": aligned}


def midway(st: Stats, how: str, k: int, receivers: int) -> Stats:
    """What the runs of the next round receive."""
    if how == "unscaled":
        return concat(st, 1)
    return concat(st, receivers) if how == "concat" else scaled(HOW[how](st, k).live(), receivers)


def finalize(st: Stats, k: int, how: str = "greedy") -> Stats:
    return HOW[how](st, k)


def decay(st: Stats, gamma: float) -> Stats:
    """Statistics that forget: older rows weigh ``gamma`` less each round."""
    return Stats(st.vsum * gamma, st.n * gamma, st.run)
