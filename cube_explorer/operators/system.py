"""A system of facts about regions in one task's memory: rescaling, rewriting of nested facts, and pruned sweeps."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from itertools import groupby

import numpy as np
import pandas as pd


@dataclass
class Counters:
    sweeps: int = 0
    applications: int = 0
    entries: int = 0  # region entries rescaled
    skipped: int = 0  # facts that a sweep left out
    dropped: int = 0  # facts that rewriting removed


@dataclass
class Fact:
    rows: np.ndarray
    target: float
    n_cells: float
    dirty: bool = True
    view: int = -1  # sums of one view never overlap
    seen_at: float = 0.0  # the estimate's running sum when it was last applied

    @staticmethod
    def of(rows: np.ndarray, system: System) -> Fact:
        return Fact(rows, float(system.actual[rows].sum()), float(system.n[rows].sum()))


def _flat(facts: Sequence[Fact]) -> tuple[np.ndarray, np.ndarray]:
    """The rows of all facts, one after another, and the place of the fact that each belongs to."""
    rows = np.concatenate([f.rows for f in facts]) if facts else np.zeros(0, np.int64)
    return rows, np.repeat(np.arange(len(facts)), [len(f.rows) for f in facts])


class Sums:
    """Sums over the rows of many facts in one pass, for as long as their rows stay; facts without rows are left out."""

    def __init__(self, n: np.ndarray, facts: Sequence[Fact]) -> None:
        self.facts = [f for f in facts if len(f.rows)]
        self.flat, _ = _flat(self.facts)
        self.begin = np.concatenate(([0], np.cumsum([len(f.rows) for f in self.facts])[:-1])).astype(np.int64)
        self.n, self.target = n[self.flat], np.array([f.target for f in self.facts])
        self.n_cells = np.maximum([f.n_cells for f in self.facts], 1.0)

    def __call__(self, values: np.ndarray) -> np.ndarray:
        return np.add.reduceat(self.n * values[self.flat], self.begin) if self.facts else np.zeros(0)


@dataclass
class System:
    n: np.ndarray
    actual: np.ndarray
    expected: np.ndarray  # for each cell of the region
    facts: list[Fact] = field(default_factory=list)
    originals: list[Fact] = field(default_factory=list)
    counters: Counters = field(default_factory=Counters)
    n_views: int = 0

    @staticmethod
    def of_rows(pdf: pd.DataFrame) -> System:
        return System(pdf["n_cells"].to_numpy(float), pdf["actual"].to_numpy(float), pdf["expected"].to_numpy(float).copy())

    def add(self, new: list[Fact], rewrite: bool = False) -> None:
        """Takes in the sums of one view, which never overlap each other; with ``rewrite`` nested facts are made disjoint."""
        for f in new:
            f.view = self.n_views
        self.n_views += 1
        self.originals += [Fact(f.rows, f.target, f.n_cells) for f in new]
        if rewrite:
            new = self._rewrite(new)
        self.facts = [*new, *self.facts]

    def _rewrite(self, new: list[Fact]) -> list[Fact]:
        """One subtraction at a time on the facts as they are.

        A known fact that holds all of the view's cells (or all of one of its sums) keeps the rest only, and goes if nothing is left. A
        known fact inside one of the sums stays, and the sum keeps the rest. A fact that changed must be
        applied once even if nothing overlaps it, since what it lost is about to move.
        """
        owner = np.full(len(self.n), -1)
        for i, f in enumerate(new):
            owner[f.rows] = i
        size, target = np.array([len(f.rows) for f in new]), np.array([f.target for f in new])
        flat, which = _flat(self.facts)
        own = owner[flat]
        inside = np.flatnonzero(own >= 0)
        pairs, of, counts = np.unique(which[inside] * len(new) + own[inside], return_inverse=True, return_counts=True)
        holds = counts == size[pairs % max(1, len(new))]  # pairs whose known fact has all rows of the new one
        whole = np.bincount(which[inside], minlength=len(self.facts)) == (owner >= 0).sum() if len(inside) else np.zeros(len(self.facts), bool)
        lost = np.bincount(pairs[holds] // max(1, len(new)), target[pairs[holds] % max(1, len(new))], len(self.facts))
        lost[whole] = target.sum()
        stay = np.ones(len(flat), bool)
        stay[inside] = ~(holds[of] | whole[which[inside]])
        changed = np.zeros(len(self.facts), bool)
        changed[which[~stay]] = True
        for i in np.flatnonzero(changed):
            begin, end = np.searchsorted(which, (i, i + 1))
            old = self.facts[i]
            old.rows = old.rows[stay[begin:end]]
            old.target, old.n_cells, old.dirty = max(0.0, old.target - float(lost[i])), float(self.n[old.rows].sum()), True
        kept = [f for f in self.facts if len(f.rows)]
        self.counters.dropped += len(self.facts) - len(kept)
        self.facts = kept
        cut: set[int] = set()
        flat, which = _flat(kept)
        begin = np.searchsorted(which, np.arange(len(kept)))
        low, high = (f.reduceat(owner[flat], begin) if kept else begin for f in (np.minimum, np.maximum))
        for i in np.flatnonzero((low == high) & (low >= 0)):  # what's finer inside one sum of the view
            old, own = kept[i], owner[kept[i].rows]
            if (own == low[i]).all():  # unless an earlier one took some of its rows
                f = new[low[i]]
                f.target = max(0.0, f.target - old.target)
                owner[old.rows] = -1
                cut.add(int(low[i]))
        for i in cut:
            f = new[i]
            f.rows = f.rows[owner[f.rows] == i]
            f.n_cells = float(self.n[f.rows].sum())
        out = [f for f in new if len(f.rows)]
        self.counters.dropped += len(new) - len(out)
        return out

    def refine(self, parent: np.ndarray, n: np.ndarray, actual: np.ndarray) -> None:
        """Rows become finer: row ``i`` was part of row ``parent[i]``, whose expectation it keeps. Known facts hold the same cells."""
        self.expected, self.n, self.actual = self.expected[parent], n, actual
        children, counts = np.argsort(parent, kind="stable"), np.bincount(parent)
        begin = np.cumsum(counts) - counts
        facts = [*self.facts, *self.originals]
        flat, which = _flat(facts)
        more = counts[flat]
        ends = np.cumsum(more)
        rows = children[np.arange(more.sum()) - np.repeat(ends - more - begin[flat], more)]
        at = np.searchsorted(np.repeat(which, more), np.arange(1, len(facts)))
        for f, own in zip(facts, np.split(rows, at), strict=False):
            f.rows = own

    def apply(self, f: Fact) -> float:
        """Rescales the fact's regions to its target; returns the largest change of a cell."""
        rows = f.rows
        e = float(self.n[rows] @ self.expected[rows])
        self.counters.applications += 1
        self.counters.entries += len(rows)
        f.dirty = False
        if e <= 0:
            return 0.0
        ratio = f.target / e
        change = float(np.abs(self.expected[rows]).max() * abs(ratio - 1.0)) if len(rows) else 0.0
        self.expected[rows] *= ratio
        return change

    def residual(self, facts: list[Fact] | None = None) -> float:
        return self._worst(Sums(self.n, self.facts if facts is None else facts))

    def _worst(self, sums: Sums) -> float:
        return float((np.abs(sums(self.expected) - sums.target) / np.where(sums.target > 0, sums.target, 1.0)).max(initial=0.0))

    def fit(self, tol: float = 1e-6, max_sweeps: int = 200) -> int:
        """Full sweeps in the order of submission (oldest first), until no fact is off by more than ``tol``."""
        order, sums = list(reversed(self.facts)), Sums(self.n, self.facts)
        for sweep in range(max_sweeps):
            for f in order:
                self.apply(f)
            self.counters.sweeps += 1
            if tol >= 0 and self._worst(sums) <= tol:
                return sweep + 1
        return max_sweeps

    def fit_pruned(self, n_new: int, tol: float = 1e-6, eps: float | None = None, max_sweeps: int = 200, carry_over: bool = True, by_estimate: bool = False) -> int:
        """The newest facts first, then only those whose estimated change exceeds ``eps`` (a ten-thousandth of a mean cell).

        A fact's estimate is the mean over its cells of the changes that facts applied before made there: each of
        these counts with the share of the fact's cells that it covers. One running sum a region holds them, so that estimates
        cost no pairs, and since the sums of one view never overlap, all of its estimates are read at once.
        ``carry_over`` counts what happened since the fact was last applied; else only this sweep.
        """
        mean = float(self.n @ self.expected) / max(1.0, float(self.n.sum()))
        eps = 1e-4 * mean if eps is None else eps
        moved = np.zeros(len(self.n))
        new, old = self.facts[:n_new], self.facts[n_new:]
        fresh, everything = set(map(id, new)), Sums(self.n, self.facts)
        by_view = lambda facts: [Sums(self.n, list(g)) for _, g in groupby(facts, lambda f: f.view)]
        newest, known = by_view(new), by_view(reversed(old))
        for f in self.facts:
            f.seen_at = 0.0
        for sweep in range(max_sweeps):
            base = moved.copy() if not carry_over else None
            applied = 0
            if by_estimate:
                all_old = Sums(self.n, old)
                due = all_old(moved) / all_old.n_cells - [f.seen_at for f in all_old.facts]
                known = [Sums(self.n, [all_old.facts[i]]) for i in np.argsort(-due, kind="stable")]
            for group in [*newest, *known] if sweep == 0 else [*known, *newest]:
                reading = group(moved) / group.n_cells
                before = np.array([f.seen_at for f in group.facts]) if carry_over else group(base) / group.n_cells
                must = [f.dirty or (sweep == 0 and id(f) in fresh) for f in group.facts]
                due = np.flatnonzero((reading - before > eps) | must)
                self.counters.skipped += len(group.facts) - len(due)
                for i in due:
                    f = group.facts[i]
                    change = self.apply(f)
                    moved[f.rows] += change
                    f.seen_at = float(reading[i]) + change
                applied += len(due)
            self.counters.sweeps += 1
            if not applied or self._worst(everything) <= tol:
                return sweep + 1
        return max_sweeps
