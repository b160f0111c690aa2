"""Growing one dense leaf from a leader document."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class Settings:
    """How leaves are grown. ``decay_cols`` lowers the column threshold as well, as a method without distinction of rows and columns would."""

    alpha: float = 20.0
    decay: float = 0.9
    max_cycles: int | None = None
    overshoot: str = "keep"
    decay_cols: bool = False
    jump: bool = True


@dataclass
class Leaf:
    rows: np.ndarray
    cols: np.ndarray
    density: float
    cycles: int
    idle_cycles: int
    stop_reason: str
    additions: int = 0


class Packed:
    """A matrix as arrays, by rows and by columns; rows and columns are numbered from 0."""

    def __init__(self, row: np.ndarray, col: np.ndarray, value: np.ndarray, d: int, n: int, full_density: float | None = None):
        order = np.lexsort((col, row))
        row, col, value = row[order], col[order], value[order]
        self.d, self.n = d, n
        self.indptr = np.searchsorted(row, np.arange(d + 1))
        self.idx, self.val = col, value
        by_col = np.lexsort((row, col))
        self.cptr = np.searchsorted(col[by_col], np.arange(n + 1))
        self.crow, self.cval = row[by_col], value[by_col]
        self.density = float(value.sum()) / (d * n) if full_density is None and d and n else float(full_density or 0.0)

    @staticmethod
    def _spans(ptr: np.ndarray, at: np.ndarray) -> np.ndarray:
        sizes = ptr[at + 1] - ptr[at]
        return np.repeat(ptr[at] - np.concatenate(([0], np.cumsum(sizes)[:-1])), sizes) + np.arange(int(sizes.sum())) if len(at) else np.zeros(0, np.int64)

    def add_rows(self, sums: np.ndarray, at: np.ndarray) -> int:
        """Adds the entries of the rows ``at`` to sums over columns; returns how many."""
        where = self._spans(self.indptr, at)
        sums += np.bincount(self.idx[where], self.val[where], self.n)
        return len(where)

    def add_cols(self, sums: np.ndarray, at: np.ndarray) -> int:
        where = self._spans(self.cptr, at)
        sums += np.bincount(self.crow[where], self.cval[where], self.d)
        return len(where)


def grow_leaf(m: Packed, leader: int, settings: Settings = Settings(), candidates: np.ndarray | None = None) -> Leaf:
    """The leaf that holds ``leader``.

    Rows and columns are added in turn where their density over the other side
    reaches its threshold, both starting at alpha times the matrix's density.
    A cycle that adds nothing lowers the row threshold. Growth ends when a
    cycle leaves the density under the target, when no candidate row is left
    that shares a column (``exhausted``), or at ``max_cycles``. A leader none
    of whose entries reaches the threshold starts with its largest
    (``seeded``). Sums are kept and only new rows and columns are added up.
    """
    target = settings.alpha * m.density
    t_row = t_col = target
    in_row, in_col = np.zeros(m.d, bool), np.zeros(m.n, bool)
    free = np.ones(m.d, bool) if candidates is None else candidates.copy()
    free[leader] = False
    in_row[leader] = True
    over_cols, over_rows = np.zeros(m.d), np.zeros(m.n)  # each row's sum over the columns, each column's over the rows
    work = m.add_rows(over_rows, np.array([leader]))
    cycles = idle = 0
    reason, last = "", None
    n_rows, n_cols, density = 1, 0, 0.0
    while not reason:
        cycles += 1
        cols = np.flatnonzero(~in_col & (over_rows > 0) & (over_rows / n_rows >= t_col))
        if cycles == 1 and not len(cols):
            own = m.idx[m.indptr[leader] : m.indptr[leader + 1]]
            if not len(own):
                return Leaf(np.array([leader]), own, 0.0, 1, 0, "empty", work)
            cols, seeded = own[[int(np.argmax(over_rows[own]))]], True
        elif cycles == 1:
            seeded = False
        in_col[cols] = True
        n_cols += len(cols)
        work += m.add_cols(over_cols, cols)
        rows = np.flatnonzero(free & (over_cols > 0) & (over_cols / n_cols >= t_row))
        in_row[rows] = True
        free[rows] = False
        n_rows += len(rows)
        work += m.add_rows(over_rows, rows)
        density = float(over_rows[in_col].sum()) / (n_rows * n_cols)
        if density < target:
            reason = "seeded" if seeded and cycles == 1 else "density"
            break
        if settings.overshoot == "rollback":
            last = in_row.copy(), in_col.copy(), density
        if len(rows) or len(cols):
            if settings.max_cycles and cycles >= settings.max_cycles:
                reason = "max_cycles"
            continue
        idle += 1
        waiting = over_cols[free]
        best = float(waiting.max(initial=0.0)) / n_cols
        if best <= 0 and not (settings.decay_cols and (over_rows[~in_col] > 0).any()):
            reason = "exhausted"
            break
        t_row *= settings.decay
        if settings.decay_cols:
            t_col *= settings.decay
        if settings.jump and not settings.decay_cols:
            # nothing but the threshold moves in an idle cycle: go on to the last one before something enters
            while best < t_row and not (settings.max_cycles and cycles >= settings.max_cycles):
                cycles, idle = cycles + 1, idle + 1
                t_row *= settings.decay
        if settings.max_cycles and cycles >= settings.max_cycles:
            reason = "max_cycles"
    if settings.overshoot == "rollback" and reason == "density" and last is not None:
        in_row, in_col, density = last
    return Leaf(np.flatnonzero(in_row), np.flatnonzero(in_col), density, cycles, idle, reason, work)
