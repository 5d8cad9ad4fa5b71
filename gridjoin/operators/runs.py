"""Joining two sorted runs: exclusion by first and last cell, halving, and leaves with staged distances (sections 3.3 and 4)."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

#: Pairs of runs that are looked at together, and pairs of points (unless one leaf has more).
BLOCK, POINT_PAIRS = 8192, 1 << 17
#: Dimensions, the first in separation order, that are added up for all pairs of a leaf before any is left out.
EARLY = 3


def spread_of(first: np.ndarray, last: np.ndarray) -> int:
    differ = np.flatnonzero(first != last)
    return int(differ[0]) if len(differ) else len(first)


def rank_dims(first_a, spread_a: int, first_b, spread_b: int) -> list[int]:
    """As grid.separation_rank, for one pair of runs."""
    def place(i):
        if i < spread_a and i < spread_b:
            return 3 if first_a[i] == first_b[i] else 0
        return 2 if i in (spread_a, spread_b) else 1

    return sorted(range(len(first_a)), key=lambda i: (place(i), i))


@dataclass
class Run:
    """Points in cell order."""

    ids: np.ndarray
    x: np.ndarray
    cells: np.ndarray


@dataclass
class RunJoin:
    """Joins runs by halving pairs of them, many pairs at a time.

    Pairs of runs are rows (start and end in a, start and end in b, the same run?) of a block. A block is tested for exclusion as
    a whole, its leaves are compared, and the halves of the rest go back on the stack in blocks, the last first, so
    what is held grows with the logarithm of a run's length. leaf_capacity: two runs that both are this
    short are compared point by point. exclusion: "fixed" looks at dimensions fixed in both runs, "fixed+spread" at the first spread
    one too. Counters are kept in `counts`; with count_steps also the coordinates that a staged distance adds, in
    natural and in separation order.
    """

    eps: float
    leaf_capacity: int = 16
    exclusion: str = "fixed+spread"
    metric: str = "l2"
    count_steps: bool = False
    counts: dict = field(default_factory=lambda: dict.fromkeys(("visited", "excluded", "leaves", "distances", "steps_natural", "steps_ranked", "depth"), 0))

    def _ends(self, a: Run, b: Run, block: np.ndarray):
        """First and last cells of both runs of each row, and their numbers of leading dimensions in which they agree."""
        fa, la, fb, lb = a.cells[block[:, 0]], a.cells[block[:, 1] - 1], b.cells[block[:, 2]], b.cells[block[:, 3] - 1]
        spreads = [np.where(differ.any(axis=1), differ.argmax(axis=1), fa.shape[1]) for differ in (fa != la, fb != lb)]
        return fa, la, fb, lb, *spreads

    def excluded(self, a: Run, b: Run, block: np.ndarray) -> np.ndarray:
        fa, la, fb, lb, sa, sb = self._ends(a, b, block)
        upto, d = np.minimum(sa, sb), fa.shape[1]
        out = ((np.abs(fa - fb) >= 2) & (np.arange(d) < upto[:, None])).any(axis=1)
        if self.exclusion == "fixed+spread":
            rows, at = np.arange(len(block)), np.minimum(upto, d - 1)
            out |= (upto < d) & ((fa[rows, at] - lb[rows, at] >= 2) | (fb[rows, at] - la[rows, at] >= 2))
        return out

    def _order(self, a: Run, b: Run, block: np.ndarray) -> np.ndarray:
        """For each row, its dimensions in separation order, as rank_dims gives them."""
        fa, _, fb, _, sa, sb = self._ends(a, b, block)
        dims = np.arange(fa.shape[1])
        fixed = dims < np.minimum(sa, sb)[:, None]
        first_spread = (dims == sa[:, None]) | (dims == sb[:, None])
        return np.argsort(np.where(fixed, np.where(fa == fb, 3, 0), np.where(first_spread, 2, 1)), axis=1, kind="stable")

    def _term(self, a: Run, b: Run, rows: np.ndarray, columns: np.ndarray, dim: np.ndarray | int) -> np.ndarray:
        d = a.x.shape[1]
        gap = a.x.ravel()[rows * d + dim] - b.x.ravel()[columns * d + dim]
        return gap * gap if self.metric == "l2" else np.abs(gap)

    def _count_steps(self, a: Run, b: Run, block: np.ndarray, order: np.ndarray, limit: float) -> None:
        nb = block[:, 3] - block[:, 2]
        sizes = (block[:, 1] - block[:, 0]) * nb
        leaf = np.repeat(np.arange(len(block)), sizes)
        r, c = np.divmod(np.arange(len(leaf)) - np.repeat(np.cumsum(sizes) - sizes, sizes), nb[leaf])
        live = (block[leaf, 4] == 0) | (r < c)
        leaf, rows, columns = leaf[live], (block[leaf, 0] + r)[live], (block[leaf, 2] + c)[live]
        d = order.shape[1]
        part = np.stack([self._term(a, b, rows, columns, t) for t in range(d)], axis=1)
        for name, p in (("steps_natural", part), ("steps_ranked", np.take_along_axis(part, order[leaf], axis=1))):
            over = np.cumsum(p, axis=1) > limit
            self.counts[name] += int(np.where(over.any(axis=1), over.argmax(axis=1) + 1, d).sum())

    def _leaves(self, a: Run, b: Run, block: np.ndarray):
        """Compares all points of each row by partial sums in separation order: the first EARLY dimensions for all pairs at once, the
        others for those still within the limit."""
        na, nb = block[:, 1] - block[:, 0], block[:, 3] - block[:, 2]
        same, d = block[:, 4] == 1, a.x.shape[1]
        self.counts["leaves"] += len(block)
        self.counts["distances"] += int(np.where(same, na * (na - 1) // 2, na * nb).sum())
        limit = self.eps * self.eps if self.metric == "l2" else self.eps
        slack = limit * (1 + 1e-12)
        order, add = self._order(a, b, block), np.maximum if self.metric == "linf" else np.add
        if self.count_steps:
            self._count_steps(a, b, block, order, limit)
        across, down = np.arange(nb.max()), np.arange(na.max())
        rows, columns = block[:, :1] + down, block[:, 2:3] + across
        here, there = down < na[:, None], across < nb[:, None]
        rows, columns = np.minimum(rows, len(a.ids) - 1), np.minimum(columns, len(b.ids) - 1)
        partial = None
        for t in range(min(d, EARLY)):
            gap = a.x[rows, order[:, t : t + 1]][:, :, None] - b.x[columns, order[:, t : t + 1]][:, None, :]
            term = np.multiply(gap, gap, out=gap) if self.metric == "l2" else np.abs(gap, out=gap)
            partial = term if partial is None else add(partial, term, out=partial)
        live = partial <= slack
        live &= here[:, :, None] & there[:, None, :]
        if same.any():
            live[same] &= down[:, None] < across
        leaf, r, c = np.nonzero(live)
        rows, columns, partial = rows[leaf, r], columns[leaf, c], partial[live]
        for t in range(EARLY, d):
            partial = add(partial, self._term(a, b, rows, columns, order[leaf, t]))
            near = np.flatnonzero(partial <= slack)
            rows, columns, leaf, partial = rows[near], columns[near], leaf[near], partial[near]
        total = np.zeros(len(rows))
        for t in range(d):  # the outcome does not depend on the order of the dimensions
            total = add(total, self._term(a, b, rows, columns, t))
        hit = np.flatnonzero(total <= limit)
        return a.ids[rows[hit]], b.ids[columns[hit]], np.sqrt(total[hit]) if self.metric == "l2" else total[hit]

    def _halves(self, block: np.ndarray) -> np.ndarray:
        cap = self.leaf_capacity
        same = block[:, 4] == 1
        i, j, k, m, _ = block[same].T
        mid, other = (i + j) // 2, (k + m) // 2
        zero, one = np.zeros_like(i), np.ones_like(i)
        out = [np.stack(x, axis=1) for x in ((i, mid, k, other, one), (i, mid, other, m, zero), (mid, j, other, m, one))]
        rest = block[~same]
        for start, end in ((0, 1), (2, 3)):
            wide = rest[:, end] - rest[:, start] > cap
            low, high = rest[wide], rest[wide].copy()
            low[:, end] = high[:, start] = (low[:, start] + low[:, end]) // 2
            rest = np.concatenate([rest[~wide], low, high])
        return np.concatenate([*out, rest])

    def join(self, a: Run, b: Run | None = None):
        """Yields (ids of a, ids of b, distances). Without b: each pair of different points of a once."""
        same = b is None
        b = a if same else b
        yield from self.join_all(a, b, np.array([[0, len(a.ids), 0, len(b.ids), int(same)]]))

    def join_all(self, a: Run, b: Run, block: np.ndarray):
        """The same for each row of a block; rows with a last 1 are a run with itself, and each runs over points sorted by cell."""
        block = block[(block[:, 1] > block[:, 0]) & (block[:, 3] > block[:, 2])]
        cap = self.leaf_capacity
        stack = [block[p : p + BLOCK] for p in range(0, len(block), BLOCK)]
        while stack:
            self.counts["depth"] = max(self.counts["depth"], len(stack))
            block = stack.pop()
            self.counts["visited"] += len(block)
            out = (block[:, 4] == 0) & self.excluded(a, b, block)
            self.counts["excluded"] += int(out.sum())
            block = block[~out]
            short = (block[:, 1] - block[:, 0] <= cap) & (block[:, 3] - block[:, 2] <= cap)
            leaves = block[short]
            widest = int((leaves[:, 1:4:2] - leaves[:, 0:4:2]).max(initial=1))
            rows = max(1, POINT_PAIRS // (widest * widest))
            for p in range(0, len(leaves), rows):
                found = self._leaves(a, b, leaves[p : p + rows])
                if len(found[0]):
                    yield found
            halves = self._halves(block[~short])
            stack += [halves[p : p + BLOCK] for p in range(0, len(halves), BLOCK)]


def sorted_run(ids: np.ndarray, x: np.ndarray, eps: float) -> Run:
    cells = np.floor(x / eps).astype(np.int64)
    order = np.lexsort((ids, *cells.T[::-1]))
    return Run(ids[order], x[order], cells[order])
