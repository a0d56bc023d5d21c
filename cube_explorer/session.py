"""Submitting views without waiting: a queue, a worker, and a barrier before every query."""

from __future__ import annotations

import threading
import time
from collections.abc import Callable

from pyspark.sql import DataFrame

from .operators import regions, topn
from .operators.cube import Cube
from .operators.scaling import Model, apply_view, fit_pruned, fit_regions
from .plans.relations import redundant
from .plans.rewrite import parts, take
from .spark import cut
from .spec import ViewSpec


class Session:
    """One user's exploration of one cube. ``submit`` returns at once; a thread of its own takes views from the queue.

    While views wait, each is applied once; the full fit runs when the queue is empty: of the parts that rewriting leaves, new and changed ones
    first, others where it's worth it (``optimise=False``: of all views, in full sweeps). Views that a later one in
    the queue makes redundant are dropped. ``query`` waits for all earlier submissions.
    """

    def __init__(self, cube: Cube, tol: float = 1e-6, policy: str = "apply_then_fit", optimise: bool = True) -> None:
        self.cube, self.tol, self.policy, self.optimise = cube, tol, policy, optimise
        self.store = regions.init(cube)
        self.views: list[ViewSpec] = []
        self.parts = self._met = parts([])
        self.fitted = self.store
        self.model = Model("regions", self.store.rows)
        self.queue: list[tuple[int, ViewSpec]] = []
        self.log: list[dict] = []
        self._tickets, self._fresh, self._error = 0, True, None
        self._ready = threading.Condition()
        self._closed = False
        self._worker = threading.Thread(target=self._run, daemon=True)
        self._worker.start()

    def submit(self, view: ViewSpec, sync: bool = False) -> int:
        self.cube.spec.validate(view)
        began = time.perf_counter()
        with self._ready:
            self._tickets += 1
            ticket = self._tickets
            self.queue.append((ticket, view))
            self._fresh = False
            self._ready.notify_all()
        if sync:
            self.drain()
        self.log.append({"ticket": ticket, "view": view, "seconds": time.perf_counter() - began})
        return ticket

    def drain(self) -> None:
        """Returns when everything submitted before is part of the model."""
        with self._ready:
            self._ready.wait_for(lambda: self._fresh or self._error)
        if self._error:
            raise RuntimeError("a submitted view couldn't be taken in") from self._error

    def query(self, ask: Callable[[DataFrame], DataFrame]) -> DataFrame:
        self.drain()
        return ask(self.expected())

    def best(self, n: int = 10, kind: str = "two_sided", within: ViewSpec | None = None) -> DataFrame:
        return self.query(lambda cells: topn.cells(cells, self.cube.spec, n, kind, within))

    def expected(self) -> DataFrame:
        """Cells with their regions' expectations: a join for each stratum, by the levels that it uses."""
        from pyspark.sql import functions as F

        out, now = None, self.fitted  # strata and rows of one fit, whatever the worker does meanwhile
        for s in now.strata:
            own = now.rows.where(F.col("stratum") == s.number).select(*[F.col(c).alias(f"_k_{c}") for c in s.levels], "expected")
            cells = self.cube.base.where(s.holds())
            cond = F.lit(True)
            for c in s.levels:
                cond = cond & cells[c].eqNullSafe(own[f"_k_{c}"])
            part = cells.join(own, cond).drop(*(f"_k_{c}" for c in s.levels)).withColumn("n_cells", F.lit(1).cast("long"))
            out = part if out is None else out.unionByName(part)
        return out

    def close(self) -> None:
        with self._ready:
            self._closed = True
            self._ready.notify_all()
        self._worker.join()

    def _run(self) -> None:
        while True:
            with self._ready:
                self._ready.wait_for(lambda: self.queue or self._closed)
                if self._closed and not self.queue:
                    return
                waiting = [v for _, v in self.queue]
                keep = redundant(waiting)
                self.queue.clear()
            try:
                for view in keep:
                    if view in self.views:
                        continue
                    self.store = regions.refine(self.cube, self.store, view)
                    self.views.append(view)
                    self.parts = take(self.parts, view)
                    rows = apply_view(self.store.rows, view) if self.policy == "apply_then_fit" else self.store.rows
                    self.store = regions.Store(self.store.strata, cut(rows), self.store.levels)
                with self._ready:
                    more = bool(self.queue)
                if not more:
                    if self.optimise:
                        fitted = fit_pruned(self.store.rows, self.parts, [p for p in self.parts if p not in self._met], self.tol)
                        self._met = self.parts
                    else:
                        fitted = fit_regions(self.store.rows, self.views, self.tol)
                    self.store = regions.Store(self.store.strata, fitted.store, self.store.levels)
                    self.fitted = self.store
                    self.model = Model("regions", self.store.rows, fitted.residual, fitted.counters)
            except Exception as e:  # noqa: BLE001  handed to whoever waits
                self._error = e
            with self._ready:
                if not self.queue:
                    self._fresh = True
                self._ready.notify_all()
                if self._error:
                    return
