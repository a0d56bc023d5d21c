"""Maximum-entropy expectations by iterative scaling: per cell, per region, factored, in parallel, or in one task."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.rewrite import Part
from ..spark import cut, discard
from ..spec import ViewSpec
from .cube import Cube
from .system import Counters, Fact, System
from .views import inside

#: Views after which the lineage of a chain of rescalings ends.
CUT_EVERY = 4
#: Sweeps at most, whatever solver runs.
MAX_SWEEPS = 200


@dataclass(frozen=True)
class Model:
    """A store of rows with ``actual``, ``n_cells`` and ``expected`` (for each cell, in the measure's unit), or factors over the base cube."""

    kind: str  # detailed, regions, factored
    store: DataFrame
    residual: float = 0.0
    counters: Counters = field(default_factory=Counters)
    factors: tuple[tuple[ViewSpec, DataFrame], ...] = ()
    base: float = 0.0


def start(cube: Cube, prior: DataFrame | str | tuple[str, str] = "uniform") -> DataFrame:
    """Cells with ``n_cells`` 1 and the expectation before anything is seen.

    ``prior``: uniform, ``('carry', level)`` for each combination's value at the member before (the next smaller) of that level, or a
    DataFrame of the finest levels and ``prior``. A prior is scaled to the total; cells that it misses get its mean.
    """
    levels = cube.spec.levels
    cells = cube.base.withColumn("n_cells", F.lit(1).cast("long"))
    if isinstance(prior, str):
        one = cube.base.agg((F.sum("actual") / F.count("*")).alias("expected"))
        return cells.crossJoin(F.broadcast(one))
    if isinstance(prior, tuple):
        from pyspark.sql import Window

        level = prior[1]
        rest = [d.finest for d in cube.spec.dimensions if level not in d.levels]
        cells = cells.withColumn("prior", F.lag("actual").over(Window.partitionBy(*rest).orderBy(level)).cast("double"))
    else:
        keys = list(cube.spec.finest)
        cells = cells.join(prior.select(*keys, F.col("prior").cast("double")), keys, "left")
    filled = cells.agg(F.avg("prior").alias("mean"), F.count("*").alias("n"), F.count("prior").alias("k"), F.sum("prior").alias("s"), F.sum("actual").alias("t"))
    filled = filled.select(F.coalesce("mean", F.lit(1.0)).alias("mean"), (F.col("t") / (F.coalesce("s", F.lit(0.0)) + (F.col("n") - F.col("k")) * F.coalesce("mean", F.lit(1.0)))).alias("scale"))
    return cells.crossJoin(F.broadcast(filled)).withColumn("expected", F.coalesce("prior", "mean") * F.col("scale")).select(*levels, "actual", "n_cells", "expected")


def _outside(without: Sequence[ViewSpec]) -> Column:
    out = F.lit(True)
    for w in without:
        out = out & ~inside(w)
    return out


def seen_and_expected(store: DataFrame, view: ViewSpec, without: Sequence[ViewSpec] = (), *more: Column) -> DataFrame:
    """Each sum of the view, of its cells outside ``without``, with ``_t``, what was seen or is wanted, and ``_e``, what's expected."""
    part = store.where(inside(view) & _outside(without)) if view.pins or view.where or without else store
    seen = F.sum("actual").cast("double") if view.target is None else F.lit(float(view.target))
    return part.groupBy(*view.shown).agg(seen.alias("_t"), F.sum(F.col("expected") * F.col("n_cells")).alias("_e"), *more)


def ratios(store: DataFrame, view: ViewSpec) -> DataFrame:
    """For each sum of the view what the expectation must be multiplied by. A sum of zero gives 0; nothing expected leaves it."""
    sums = seen_and_expected(store, view)
    return sums.select(*view.shown, F.when(F.col("_e") > 0, F.col("_t") / F.col("_e")).otherwise(1.0).alias("_r"))


def _null_safe(left: DataFrame, right: DataFrame, keys: Sequence[str]) -> Column:
    cond = F.lit(True)
    for k in keys:
        cond = cond & left[k].eqNullSafe(right[f"_k_{k}"])
    return cond


def apply_view(store: DataFrame, view: ViewSpec) -> DataFrame:
    """One rescaling of all of a view's sums, which never overlap: an aggregate, and a join back on the shown members."""
    r = ratios(store, view)
    names = {k: f"_k_{k}" for k in view.shown}
    r = r.withColumnsRenamed(names)
    joined = store.join(r, _null_safe(store, r, view.shown), "left") if view.shown else store.crossJoin(F.broadcast(r))
    factor = F.when(inside(view), F.coalesce("_r", F.lit(1.0))).otherwise(1.0)
    return joined.withColumn("expected", F.col("expected") * factor).drop("_r", *names.values())


def residual(store: DataFrame, views: Iterable[ViewSpec | Part]) -> float:
    """The largest share of itself (of 1 for a sum of zero) by which a sum of the views is missed, in one job."""
    off = F.abs(F.col("_e") - F.col("_t")) / F.when(F.col("_t") > 0, F.col("_t")).otherwise(1.0)
    each = [seen_and_expected(store, *((v.view, v.without) if isinstance(v, Part) else (v,))).agg(F.max(off).alias("r")) for v in views]
    out = each[0]
    for x in each[1:]:
        out = out.unionByName(x)
    return out.agg(F.max("r")).first()[0] or 0.0


def sweep(store: DataFrame, views: Sequence[ViewSpec], sweeps: int, at: int = 0) -> DataFrame:
    """A fixed number of sweeps, with the lineage cut every few views; no driver round trip."""
    for _ in range(sweeps):
        for view in views:
            store = apply_view(store, view)
            at += 1
            if at % CUT_EVERY == 0:
                store = cut(store)
    return store


def fit_detailed(cube: Cube, views: Sequence[ViewSpec], tol: float = 1e-6, max_sweeps: int = MAX_SWEEPS, prior: DataFrame | str | tuple[str, str] = "uniform", sweeps: int | None = None, normalise: str = "constraint") -> Model:
    """Cyclic scaling over single cells: every view in turn until no sum is off by more than ``tol``, or for ``sweeps`` sweeps.

    ``normalise='constraint'`` counts the total as the first thing seen; ``'sweep'`` rescales to the total after each sweep.
    Inconsistent sums end at ``max_sweeps`` with the residual that's left.
    """
    return _fit("detailed", start(cube, prior), views, tol, max_sweeps, sweeps, normalise)


def _fit(kind: str, store: DataFrame, views: Sequence[ViewSpec], tol: float, max_sweeps: int, sweeps: int | None, normalise: str) -> Model:
    total = ViewSpec()
    order = [total, *(v for v in views if v != total)] if normalise == "constraint" else [*(v for v in views if v != total), total]
    if sweeps is not None:
        done = cut(sweep(store, order, sweeps))
        return Model(kind, done, residual(done, order), Counters(sweeps=sweeps, applications=sweeps * len(order)))
    counters, off = Counters(), float("inf")
    while counters.sweeps < max_sweeps and off > tol:
        last, store = store, cut(sweep(store, order, 1))
        discard(last)
        off = residual(store, order)
        counters.sweeps += 1
        counters.applications += len(order)
    return Model(kind, store, off, counters)


def fit_regions(store: DataFrame, views: Sequence[ViewSpec], tol: float = 1e-6, max_sweeps: int = MAX_SWEEPS, sweeps: int | None = None, normalise: str = "constraint", solver: str = "auto", cells_in_task: int = 2_000_000) -> Model:
    """The same on regions: one entry for all cells that share an expectation, weighted by their number.

    ``solver``: ``distributed`` runs a job a view; ``single_task`` one numpy loop in one task; ``auto`` takes the task while
    regions times views stay under ``cells_in_task``, which bounds its memory. Both stop by the same rule and report the same residual and counters.
    """
    if solver == "auto":
        solver = "single_task" if store.count() * (len(views) + 1) <= cells_in_task else "distributed"
    if solver == "single_task":
        return fit_single_task(store, views, tol, max_sweeps if sweeps is None else sweeps, exact_sweeps=sweeps is not None, normalise=normalise)
    return _fit("regions", store, views, tol, max_sweeps, sweeps, normalise)


def fit_single_task(store: DataFrame, views: Sequence[ViewSpec], tol: float = 1e-6, max_sweeps: int = MAX_SWEEPS, exact_sweeps: bool = False, by: Sequence[str] = (), normalise: str = "constraint") -> Model:
    """Numpy sweeps in one task a group of ``by`` (cube and user, so that many users' models are fitted in one job).

    The residual is that of the worst group, sweeps those of the slowest, applications and entries those of all.
    """
    total = ViewSpec()
    order = [total, *(v for v in views if v != total)] if normalise == "constraint" else [*(v for v in views if v != total), total]
    return _in_task(store, [Part(v) for v in order], lambda own: own.fit(-1.0 if exact_sweeps else tol, max_sweeps), by)


def _in_task(store: DataFrame, order: Sequence[Part], solve: Callable[[System], object], by: Sequence[str] = (), must: Sequence[Part] | None = None) -> Model:
    """One task a group of ``by``: its rows as a system of the parts' sums, the oldest first. Sums of parts that are not in ``must`` are taken as met."""
    names = list(store.columns)
    marks = {p.view: f"_in{i}" for i, p in enumerate(order) if p.view.where}
    marked = store.withColumns({name: inside(v) for v, name in marks.items()}) if marks else store

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        own = System.of_rows(pdf)
        for p in order:
            facts = [Fact.of(m, own) for m in members(pdf, p.view, marks.get(p.view), p.without)]
            for f in facts:
                f.target = f.target if p.view.target is None else float(p.view.target)
                f.dirty = must is None or p in must
            own.add(facts)
        solve(own)
        pdf["expected"] = own.expected
        counts = {"_off": own.residual(), "_sweeps": own.counters.sweeps, "_applied": own.counters.applications, "_entries": own.counters.entries, "_skipped": own.counters.skipped}
        return pdf[names].assign(**{c: [v] + [0] * (len(pdf) - 1) for c, v in counts.items()})

    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in store.schema), "_off double, _sweeps long, _applied long, _entries long, _skipped long"])
    done = cut(marked.groupBy(*by).applyInPandas(run, schema))
    told = done.agg(F.max("_off").alias("off"), F.max("_sweeps").alias("s"), F.sum("_applied").alias("a"), F.sum("_entries").alias("e"), F.sum("_skipped").alias("k")).first()
    return Model("regions", done.select(*names), told.off or 0.0, Counters(told.s or 0, told.a or 0, told.e or 0, told.k or 0))


def fit_pruned(store: DataFrame, order: Sequence[Part], must: Sequence[Part] | None = None, tol: float = 1e-6, eps: float | None = None, max_sweeps: int = MAX_SWEEPS, solver: str = "auto", cells_in_task: int = 2_000_000) -> Model:
    """The fit of rewritten views (:func:`rewrite.parts`): new and changed ones first, then only sums whose estimated change is worth it.

    A sum is due if it is one of ``must`` (None: of all) and hasn't been applied yet, or if the changes that others made to its cells
    since it was last applied come to more than ``eps`` a cell in the mean (``tol`` of a mean cell). A running sum of changes in each
    region, ``_moved``, holds them, and a column a part what it was at the last application, so no pairs of sums are formed. Parts without a due sum cost one
    aggregate and are neither joined nor written. What pruning leaves off by more than ``tol`` is finished by plain sweeps.
    The store may hold the expectations of an earlier fit of the parts that aren't in ``must``.
    """
    must = tuple(order) if must is None else tuple(must)
    if solver == "auto":
        solver = "single_task" if store.count() * len(order) <= cells_in_task else "distributed"
    if solver == "single_task":
        n_must = [p for p in order if p in must]
        first = [p for p in order if p not in must]

        def solve(own: System) -> None:
            step = eps if eps is not None else tol * float(own.n @ own.expected) / max(1.0, float(own.n.sum()))
            own.fit_pruned(sum(f.dirty for f in own.facts), tol, step, max_sweeps)
            if own.residual() > tol and own.counters.sweeps < max_sweeps:
                own.fit(tol, max_sweeps - own.counters.sweeps)

        return _in_task(store, [*first, *n_must], solve, must=must)
    names, counters = store.columns, Counters()
    if eps is None:
        eps = tol * (store.agg(F.sum(F.col("expected") * F.col("n_cells")) / F.sum("n_cells")).first()[0] or 0.0)
    seen = {p: f"_s{i}" for i, p in enumerate(order)}
    store = store.withColumns({"_moved": F.lit(0.0)} | {c: F.lit(0.0) for c in seen.values()})
    newest, known = [p for p in reversed(order) if p in must], [p for p in order if p not in must]
    waiting, off, stuck = set(must), float("inf"), False
    while counters.sweeps < max_sweeps and off > tol:
        applied = 0
        for p in [*newest, *known] if counters.sweeps == 0 else [*known, *newest]:
            store, n = _apply_due(store, p, seen[p], -1.0 if p in waiting or stuck else eps, counters)
            waiting.discard(p)
            applied += n
        counters.sweeps += 1
        off, stuck = residual(store, order), stuck or not applied
    return Model("regions", store.select(*names), off, counters)


def _apply_due(store: DataFrame, part: Part, seen: str, eps: float, counters: Counters) -> tuple[DataFrame, int]:
    """Rescales those sums of a part whose estimate exceeds ``eps`` (below 0: all) and says how many."""
    shown = part.view.shown
    weighted = (F.sum(F.col("_moved") * F.col("n_cells")) / F.sum("n_cells")).alias("_m")
    sums = seen_and_expected(store, part.view, part.without, weighted, F.max(seen).alias("_at"), F.max("expected").alias("_x"), F.count("*").alias("_n")).where("_n > 0")
    ratio = F.when(F.col("_e") > 0, F.col("_t") / F.col("_e")).otherwise(1.0)
    due = F.lit(True) if eps < 0 else F.col("_m") - F.col("_at") > eps
    sums = cut(sums.select(*[F.col(c).alias(f"_k_{c}") for c in shown], ratio.alias("_r"), (F.col("_x") * F.abs(ratio - 1)).alias("_d"), "_m", "_n", due.alias("_due")))
    told = sums.agg(F.count_if("_due").alias("due"), F.count("*").alias("all"), F.sum(F.when(F.col("_due"), F.col("_n"))).alias("n")).first()
    counters.skipped += told["all"] - told.due
    if not told.due:
        discard(sums)
        return store, 0
    counters.applications += told.due
    counters.entries += told.n
    r = sums.where("_due").drop("_due", "_n")
    joined = store.join(r, _null_safe(store, r, shown), "left") if shown else store.crossJoin(F.broadcast(r))
    on = inside(part.view) & _outside(part.without) & F.col("_r").isNotNull()
    out = joined.withColumns({
        "expected": F.when(on, F.col("expected") * F.col("_r")).otherwise(F.col("expected")),
        "_moved": F.when(on, F.col("_moved") + F.col("_d")).otherwise(F.col("_moved")),
        seen: F.when(on, F.col("_m") + F.col("_d")).otherwise(F.col(seen)),
    }).select(*store.columns)
    last, out = store, cut(out)
    discard(last)
    discard(sums)
    return out, told.due


def fit_cells(cube: Cube, views: Sequence[ViewSpec], tol: float = 1e-6, cells_in_task: int = 2_000_000) -> Model:
    """Cells with expectations, fitted in one task while cells times views stay under ``cells_in_task``, else by a job a view."""
    if cube.n_cells * (len(views) + 1) <= cells_in_task:
        done = fit_single_task(start(cube), views, tol)
        return Model("detailed", done.store, done.residual, done.counters)
    return fit_detailed(cube, views, tol)


def pinned(pdf: pd.DataFrame, view: ViewSpec) -> np.ndarray:
    """Which rows lie in the view's pinned part."""
    on = np.ones(len(pdf), bool)
    for level, member in view.pins:
        on &= (pdf[level].isna() if member is None else pdf[level] == member).to_numpy(bool, na_value=False)
    return on


def members(pdf: pd.DataFrame, view: ViewSpec, mark: str | None = None, without: Sequence[ViewSpec] = ()) -> list:
    """Row numbers of each sum of a view, over rows that hold its levels; ``mark`` is a column that says which rows its ``where`` holds for."""
    on = pinned(pdf, view)
    if mark:
        on &= pdf[mark].to_numpy(bool)
    for w in without:
        on &= ~pinned(pdf, w)
    rows = np.flatnonzero(on)
    if not view.shown:
        return [rows] if len(rows) else []
    codes = pdf.iloc[rows].groupby(list(view.shown), sort=True, dropna=False).ngroup().to_numpy()
    order = np.argsort(codes, kind="stable")
    return [rows[x] for x in np.split(order, np.flatnonzero(np.diff(codes[order])) + 1)] if len(rows) else []


def fit_factors(store: DataFrame, views: Sequence[ViewSpec], tol: float = 1e-6, max_sweeps: int = MAX_SWEEPS) -> tuple[DataFrame, float]:
    """The fit with each view's log factor of every row beside it, as ``_f0`` (the total's) and on, and the residual."""
    order = [ViewSpec(), *(v for v in views if v != ViewSpec())]
    store, off = store.withColumns({f"_f{i}": F.lit(0.0) for i in range(len(order))}).withColumn("_base", F.col("expected")), float("inf")
    for _ in range(max_sweeps):
        last = store
        for i, view in enumerate(order):
            store = apply_view(store.withColumn("_old", F.col("expected")), view)
            step = F.when(F.col("_old") > 0, F.when(F.col("expected") > 0, F.ln(F.col("expected") / F.col("_old"))).otherwise(F.lit(float("-inf")))).otherwise(0.0)
            store = store.withColumn(f"_f{i}", F.col(f"_f{i}") + step).drop("_old")
        store = cut(store)
        discard(last)
        off = residual(store, order)
        if off <= tol:
            break
    return store, off


def fit_parallel(store: DataFrame, views: Sequence[ViewSpec], sweeps: int = 20) -> Model:
    """All views at once: the mean of their log ratios. One job a sweep, more sweeps; another baseline for the cyclic order."""
    views = [ViewSpec(), *(v for v in views if v != ViewSpec())]
    for _ in range(sweeps):
        out = store
        for i, view in enumerate(views):
            names = {k: f"_k_{k}" for k in view.shown}
            r = ratios(store, view).withColumnsRenamed(names | {"_r": f"_r{i}"})
            out = out.join(r, _null_safe(out, r, view.shown), "left") if view.shown else out.crossJoin(F.broadcast(r))
            out = out.withColumn(f"_r{i}", F.when(inside(view), F.coalesce(f"_r{i}", F.lit(1.0))).otherwise(1.0)).drop(*names.values())
        factor = F.lit(1.0)
        for i in range(len(views)):
            factor = factor * F.pow(F.col(f"_r{i}"), F.lit(1.0 / len(views)))
        store = cut(out.withColumn("expected", F.col("expected") * factor).drop(*(f"_r{i}" for i in range(len(views)))))
    return Model("regions", store, residual(store, views), Counters(sweeps=sweeps, applications=sweeps * len(views)))


def fit_factored(cube: Cube, views: Sequence[ViewSpec], sweeps: int = 5) -> Model:
    """Only the factors are kept: one small table of ``log_mu`` a view. A cell's expectation is computed when it's scanned."""
    total = ViewSpec()
    order = [total, *(v for v in views if v != total)]
    cube = Cube(cube.spec, cut(cube.base), cube.version)  # every step scans it
    first = cube.total / cube.n_cells if cube.n_cells else 0.0
    tables: dict[ViewSpec, DataFrame] = {}
    for _ in range(sweeps):
        for view in order:
            store = attach_expected(cube, Model("factored", cube.base, factors=tuple(tables.items()), base=first))
            step = ratios(store, view).select(*view.shown, F.when(F.col("_r") > 0, F.ln("_r")).otherwise(F.lit(float("-inf"))).alias("log_mu"))
            if view in tables:
                old = tables[view].withColumnsRenamed({k: f"_k_{k}" for k in view.shown} | {"log_mu": "_old"})
                both = step.join(old, _null_safe(step, old, view.shown), "left") if view.shown else step.crossJoin(old)
                step = both.select(*view.shown, (F.col("log_mu") + F.coalesce("_old", F.lit(0.0))).alias("log_mu"))
            tables[view] = cut(step)
    return Model("factored", cube.base, float("nan"), Counters(sweeps=sweeps, applications=sweeps * len(order)), tuple(tables.items()), first)


def attach_expected(cube: Cube, model: Model) -> DataFrame:
    """Cells with ``expected``, whatever form the model has: one scan and a join for each factor table."""
    if model.kind != "factored":
        return model.store
    cells = cube.base.withColumns({"n_cells": F.lit(1).cast("long"), "_log": F.lit(0.0)})
    for view, table in model.factors:
        names = {k: f"_k_{k}" for k in view.shown}
        t = table.withColumnsRenamed(names)
        cells = cells.join(t, _null_safe(cells, t, view.shown), "left") if view.shown else cells.crossJoin(F.broadcast(t))
        cells = cells.withColumn("_log", F.col("_log") + F.when(inside(view), F.coalesce("log_mu", F.lit(0.0))).otherwise(0.0)).drop("log_mu", *names.values())
    return cells.withColumn("expected", F.exp("_log") * model.base).drop("_log")


def closed_form(cube: Cube, views: Sequence[ViewSpec]) -> DataFrame:
    """Cells with ``expected`` where no iteration is needed: nothing but the total, one view, or two views of independent levels on
    dense support (the product of the margins over the total)."""
    cells = cube.base.withColumn("n_cells", F.lit(1).cast("long"))
    views = [v for v in views if v != ViewSpec()]
    if not views:
        return start(cube)
    if len(views) == 1 and not views[0].pins:
        mean = cells.groupBy(*views[0].shown).agg((F.sum("actual") / F.sum("n_cells")).alias("expected"))
        return _attach(cells, mean, views[0].shown)
    if len(views) == 2 and cube.spec.support == "dense" and not any(v.pins for v in views) and not {cube.spec.dimension_of(c).name for c in views[0].shown} & {cube.spec.dimension_of(c).name for c in views[1].shown}:
        total = cube.base.agg(F.sum("actual").alias("_t"), F.count("*").alias("_n"))
        out = cells
        for i, v in enumerate(views):
            out = _attach(out, cells.groupBy(*v.shown).agg(F.sum("actual").alias(f"_s{i}"), F.count("*").alias(f"_c{i}")), v.shown)
        return out.crossJoin(F.broadcast(total)).withColumn("expected", (F.col("_s0") / F.col("_c0")) * (F.col("_s1") / F.col("_c1")) / (F.col("_t") / F.col("_n"))).drop("_s0", "_s1", "_c0", "_c1", "_t", "_n")
    raise ValueError("these views need iterations")


def _attach(left: DataFrame, right: DataFrame, keys: Sequence[str]) -> DataFrame:
    names = {k: f"_k_{k}" for k in keys}
    r = right.withColumnsRenamed(names)
    return left.join(r, _null_safe(left, r, keys), "left").drop(*names.values()) if keys else left.crossJoin(F.broadcast(r))
