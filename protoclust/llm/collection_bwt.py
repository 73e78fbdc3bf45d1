"""Column-wise construction of the Burrows-Wheeler transform and common-prefix array of a collection of short strings.

All strings grow to the left together, one symbol a round. The transform, the capped common prefixes and the name of the
window at each row are three sequential files in a scratch folder of the task; a round scans the old files once to place
the new rows and once to write the new files, holding a chunk of rows and a few numbers per string in memory.
"""

from __future__ import annotations

import os

import numpy as np

#: Rows of a file that are held at once.
CHUNK = 1 << 22
#: Row that stands for a suffix shorter than a window.
NO_WINDOW = np.uint32(0xFFFFFFFF)


class CollectionBwt:
    """``body`` holds the strings' bytes one after another (never 0xFF), ``lengths`` their lengths; ``window`` caps prefixes.

    Windows are numbered string by string: string i has lengths[i] - window + 1 of them.
    """

    def __init__(self, body: np.ndarray, lengths: np.ndarray, window: int, folder: str, chunk: int = CHUNK):
        self.symbols = body + np.uint8(1)
        self.lengths = lengths.astype(np.int64)
        self.start = np.concatenate([[0], np.cumsum(self.lengths)[:-1]])
        self.first_window = np.concatenate([[0], np.cumsum(self.lengths - window + 1)[:-1]])
        self.window, self.folder, self.chunk = window, folder, chunk
        self.n = n = len(lengths)
        self.rows = n
        self.at, self.who = np.arange(n), np.arange(n)
        self.side = 0
        last = self._symbol(self.who, 0)
        self.count = np.bincount(last, minlength=256)
        self._paths(0)
        last.tofile(self.path("bwt"))
        np.zeros(n, np.uint8).tofile(self.path("lcp"))
        self.last = last
        for length in range(1, int(self.lengths.max(initial=0)) + 1):
            self._round(length)

    def path(self, name: str, side: int | None = None) -> str:
        return os.path.join(self.folder, f"{name}{self.side if side is None else side}")

    def _paths(self, side: int) -> None:
        self.side = side

    def _no_windows(self) -> None:
        with open(self.path("win"), "wb") as out:
            for x in range(0, self.rows, self.chunk):
                np.full(min(self.chunk, self.rows - x), NO_WINDOW).tofile(out)

    def _symbol(self, who: np.ndarray, length: int) -> np.ndarray:
        """The symbol left of each string's suffix of ``length``; 0 left of a whole string."""
        left = self.lengths[who] - 1 - length
        return np.where(left >= 0, self.symbols[np.maximum(self.start[who] + left, 0)], 0).astype(np.uint8)

    def _round(self, length: int) -> None:
        go = self.last != 0
        at, who = self.at[go], self.who[go]
        rows, values, source = self._place(at)
        fresh = source >= 0
        order = np.argsort(rows[fresh], kind="stable")
        new_rows, new_values, new_who = rows[fresh][order], values[fresh][order], who[source[fresh][order]]
        later = np.argsort(rows[~fresh], kind="stable")
        symbols = self._symbol(new_who, length)
        new = {"bwt": symbols, "lcp": new_values}
        if length >= self.window:
            new["win"] = (self.first_window[new_who] + self.lengths[new_who] - length).astype(np.uint32)
            if length == self.window:
                self._no_windows()
        self._write(new_rows, new, rows[~fresh][later], values[~fresh][later])
        self.rows += len(new_rows)
        self.count += np.bincount(symbols, minlength=256)
        self.at, self.who, self.last = new_rows, new_who, symbols

    def _place(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Where the suffixes one longer go, their common prefix with the row before, and the place in ``at`` they come from.

        Rows that follow a new one and were there before get a new prefix too; they have source -1.
        """
        below = self.n + np.cumsum(self.count) - self.count
        below -= self.count[0]
        seen = np.zeros(256, np.int64)
        least = np.full(256, 255, np.uint8)
        asked = np.zeros(256, bool)
        out: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        with open(self.path("bwt"), "rb") as bwt, open(self.path("lcp"), "rb") as lcp:
            for a in range(0, self.rows, self.chunk):
                t = np.fromfile(bwt, np.uint8, self.chunk)
                p = np.fromfile(lcp, np.uint8, self.chunk)
                m = len(t)
                k0, k1 = np.searchsorted(at, (a, a + m))
                ask = np.zeros(m, bool)
                ask[at[k0:k1] - a] = True
                order = np.argsort(t, kind="stable")
                here = np.bincount(t, minlength=256)
                group = np.cumsum(here) - here
                got = np.flatnonzero(here)
                q = ask[order]
                before = np.empty(m, bool)
                before[1:] = q[:-1]
                before[group[got]] = asked[got]
                pick = np.flatnonzero(q | before)
                pick = pick[pick >= here[0]]
                row = order[pick]
                sym = t[row]
                first = pick == group[sym]
                low = np.where(first, row, order[pick - 1] + 1)
                value = np.empty(len(row), np.uint8)
                if len(row):
                    place = np.empty(m, np.int64)
                    place[row] = np.arange(len(row))
                    touched = np.zeros(m, bool)
                    touched[row] = True
                    down = place[np.flatnonzero(touched)[::-1]]  # from the last row up, so that no span between two is walked
                    spans = np.column_stack([low[down], row[down] + 1]).ravel()
                    value[down] = np.minimum.reduceat(np.append(p, np.uint8(255)), spans)[::2]
                f = np.flatnonzero(first)
                if len(f):
                    upto = np.minimum.accumulate(p)
                    value[f] = np.minimum(least[sym[f]], upto[row[f]])
                value = np.minimum(value, self.window - 1) + np.uint8(1)
                value[f[seen[sym[f]] == 0]] = 0
                origin = np.full(m, -1)
                origin[at[k0:k1] - a] = np.arange(k0, k1)
                source = origin[row]
                out.append((below[sym] + seen[sym] + pick - group[sym], value, source))
                after = np.append(np.minimum.accumulate(p[::-1])[::-1], np.uint8(255))
                least = np.minimum(least, after[0])
                end = order[group[got] + here[got] - 1]
                least[got] = after[end + 1]
                asked[got] = ask[end]
                seen += here
        return tuple(np.concatenate(x) for x in zip(*out, strict=True))

    def _write(self, rows: np.ndarray, new: dict[str, np.ndarray], later: np.ndarray, prefix: np.ndarray) -> None:
        total, to = self.rows + len(rows), 1 - self.side
        for name, values in new.items():
            with open(self.path(name), "rb") as old, open(self.path(name, to), "wb") as out:
                for x in range(0, total, self.chunk):
                    y = min(total, x + self.chunk)
                    k0, k1 = np.searchsorted(rows, (x, y))
                    stay = np.ones(y - x, bool)
                    stay[rows[k0:k1] - x] = False
                    block = np.empty(y - x, values.dtype)
                    block[stay] = np.fromfile(old, values.dtype, y - x - (k1 - k0))
                    block[rows[k0:k1] - x] = values[k0:k1]
                    if name == "lcp":
                        j0, j1 = np.searchsorted(later, (x, y))
                        block[later[j0:j1] - x] = prefix[j0:j1]
                    block.tofile(out)
        self._paths(to)

    def repeats(self) -> tuple[np.ndarray, np.ndarray]:
        """(group, window) of every window that occurs more than once; equal windows share a group."""
        groups, windows = [], []
        group, open_window = 0, None
        with open(self.path("lcp"), "rb") as lcp, open(self.path("win"), "rb") as win:
            for _ in range(0, self.rows, self.chunk):
                same = np.fromfile(lcp, np.uint8, self.chunk) >= self.window
                w = np.fromfile(win, np.uint32, self.chunk)
                g = group + np.cumsum(~same)
                more = same.copy()
                more[:-1] |= same[1:]
                groups.append(g[more])
                windows.append(w[more])
                if same[0] and open_window is not None:  # its first row was the last one of the chunk before
                    groups.append(np.array([group]))
                    windows.append(np.array([open_window]))
                group, open_window = int(g[-1]), (None if more[-1] else w[-1])
        return (np.concatenate(groups), np.concatenate(windows).astype(np.int64)) if groups else (np.empty(0, np.int64), np.empty(0, np.int64))
