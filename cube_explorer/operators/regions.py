"""Regions: one entry for all cells that any model of the views seen so far gives the same expectation."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import ViewSpec
from .cube import Cube
from .views import inside


@dataclass(frozen=True)
class Stratum:
    """Cells inside some pinned parts and outside others, stored at the same levels."""

    number: int
    within: tuple[ViewSpec, ...] = ()
    without: tuple[ViewSpec, ...] = ()
    levels: tuple[str, ...] = ()

    def holds(self) -> Column:
        out = F.lit(True)
        for v in self.within:
            out = out & inside(v)
        for v in self.without:
            out = out & ~inside(v)
        return out

    def possible(self) -> bool:
        pins: dict[str, object] = {}
        for v in self.within:
            for level, member in v.pins:
                if pins.setdefault(level, member) != member:
                    return False
        return not any(all(pins.get(c, v) == m for c, m in v.pins) and all(c in pins for c, _ in v.pins) for v in self.without)


@dataclass(frozen=True)
class Store:
    """Strata and the regions' rows: ``stratum``, the levels in use (null: any), ``actual``, ``n_cells``, ``actual_sq``, ``a_ln_a``, ``expected``."""

    strata: tuple[Stratum, ...]
    rows: DataFrame
    levels: tuple[str, ...]


def _plan(strata: Sequence[Stratum], view: ViewSpec) -> tuple[Stratum, ...]:
    """Splits the strata that a pinned view touches; a view without pins adds its levels to every stratum."""
    out: list[Stratum] = []
    add = lambda levels, more: tuple(dict.fromkeys([*levels, *more]))
    for s in strata:
        if not view.pins:
            out.append(replace(s, levels=add(s.levels, view.columns)))
            continue
        pinned = ViewSpec((), view.pins)
        if pinned in s.within:
            out.append(replace(s, levels=add(s.levels, view.columns)))
            continue
        if pinned in s.without:
            out.append(s)
            continue
        into = replace(s, within=(*s.within, pinned), levels=add(s.levels, view.columns))
        rest = replace(s, without=(*s.without, pinned))
        out += [x for x in (into, rest) if x.possible()]
    return tuple(replace(s, number=i) for i, s in enumerate(out))


def _rows(cube: Cube, strata: Sequence[Stratum], cells: DataFrame | None = None) -> tuple[DataFrame, tuple[str, ...]]:
    """All regions from one scan: a cell's stratum is a CASE, and levels that its stratum doesn't use become null."""
    levels = tuple(c for c in cube.spec.levels if any(c in s.levels for s in strata))
    number = F.lit(None).cast("int")
    for s in reversed(strata):
        number = F.when(s.holds(), F.lit(s.number)).otherwise(number)
    df = (cube.base if cells is None else cells).withColumn("stratum", number)
    shown = [F.when(F.col("stratum").isin([s.number for s in strata if c in s.levels]), F.col(c)).alias(c) for c in levels]
    extra = [] if cells is None else ["expected"]
    df = df.select("stratum", *shown, F.col("actual").cast("double").alias("_a"), *extra)
    out = df.groupBy("stratum", *levels, *extra).agg(F.sum("_a").alias("actual"), F.count("*").alias("n_cells"), F.sum(F.col("_a") * F.col("_a")).alias("actual_sq"), F.sum(F.when(F.col("_a") > 0, F.col("_a") * F.ln("_a")).otherwise(0.0)).alias("a_ln_a"))
    return out, levels


def init(cube: Cube) -> Store:
    """Nothing seen: one region with the mean as expectation."""
    rows, levels = _rows(cube, (Stratum(0),))
    return Store((Stratum(0),), rows.withColumn("expected", F.col("actual") / F.col("n_cells")), levels)


def refine(cube: Cube, store: Store, view: ViewSpec) -> Store:
    """The regions after one more view, with the old expectations carried into the parts of each old region.

    Regions of strata that the view leaves alone are taken as they are. Touched ones are aggregated anew from the cells inside
    the pins; what stays outside keeps its row with these cells taken off, and goes if none is left.
    """
    strata = _plan(store.strata, view)
    if not view.pins:
        rows, levels = _rows(cube, strata)
        return Store(strata, _inherit(rows, store, strata, levels), levels)
    return split(cube, store, strata, view)


def _parent(s: Stratum, old: Sequence[Stratum]) -> Stratum:
    """The old stratum that a new one is or was part of."""
    return next(o for o in old if set(o.within) <= set(s.within) and set(o.without) <= set(s.without) and set(o.levels) <= set(s.levels) and len(s.within) + len(s.without) - len(o.within) - len(o.without) <= 1)


def _inherit(rows: DataFrame, store: Store, strata: Sequence[Stratum], levels: Sequence[str]) -> DataFrame:
    """Attaches each region's old expectation: stratum by stratum the old key is a part of the new one, so joins are by equality."""
    out = None
    for s in strata:
        o = _parent(s, store.strata)
        old = store.rows.where(F.col("stratum") == o.number).select(*[F.col(c).alias(f"_k_{c}") for c in o.levels], "expected")
        mine = rows.where(F.col("stratum") == s.number)
        cond = F.lit(True)
        for c in o.levels:
            cond = cond & mine[c].eqNullSafe(old[f"_k_{c}"])
        part = mine.join(old, cond).drop(*(f"_k_{c}" for c in o.levels))
        out = part if out is None else out.unionByName(part)
    return out.select("stratum", *levels, "actual", "n_cells", "actual_sq", "a_ln_a", "expected")


def split(cube: Cube, store: Store, strata: Sequence[Stratum], view: ViewSpec) -> Store:
    """De-aggregation by a pinned view: only its cells are scanned, with the pins pushed to the scan."""
    pinned = ViewSpec((), view.pins)
    part = Cube(cube.spec, cube.base.where(inside(pinned)))
    into = [s for s in strata if pinned in s.within]
    fresh, _ = _rows(part, into)
    levels = tuple(c for c in cube.spec.levels if any(c in s.levels for s in strata))
    for c in levels:
        if c not in fresh.columns:
            fresh = fresh.withColumn(c, F.lit(None).cast(cube.base.schema[c].dataType))
    fresh = _inherit(fresh, store, into, levels)
    out = fresh
    for s in strata:
        if pinned in s.within:
            continue
        o = _parent(s, store.strata)
        mine = store.rows.where(F.col("stratum") == o.number)
        gone_from = next((x for x in into if _parent(x, store.strata) == o and pinned not in o.within), None)
        if gone_from is not None:
            gone = fresh.where(F.col("stratum") == gone_from.number).groupBy(*[F.col(c).alias(f"_k_{c}") for c in o.levels]).agg(*[F.sum(c).alias(f"_{c}") for c in ("actual", "n_cells", "actual_sq", "a_ln_a")])
            cond = F.lit(True)
            for c in o.levels:
                cond = cond & mine[c].eqNullSafe(gone[f"_k_{c}"])
            mine = mine.join(gone, cond, "left")
            mine = mine.withColumns({c: F.col(c) - F.coalesce(F.col(f"_{c}"), F.lit(0)) for c in ("actual", "n_cells", "actual_sq", "a_ln_a")}).where("n_cells > 0")
        for c in levels:
            if c not in mine.columns:
                mine = mine.withColumn(c, F.lit(None).cast(cube.base.schema[c].dataType))
        out = out.unionByName(mine.withColumn("stratum", F.lit(s.number)).select(*out.columns))
    return Store(tuple(strata), out, levels)


def of_views(cube: Cube, views: Sequence[ViewSpec]) -> Store:
    """The regions of a list of views in one scan, nothing fitted yet."""
    strata: tuple[Stratum, ...] = (Stratum(0),)
    for v in views:
        strata = _plan(strata, v)
    rows, levels = _rows(cube, strata)
    mean = cube.base.agg((F.sum("actual") / F.count("*")).alias("expected"))
    return Store(strata, rows.crossJoin(F.broadcast(mean)), levels)


def signature(cube: Cube, views: Sequence[ViewSpec]) -> DataFrame:
    """The coarsest exact form: cells grouped by which sums they belong to, contiguous or not."""
    marks = [F.when(inside(v), F.concat_ws("|", F.lit(str(i)), *[F.coalesce(F.col(c).cast("string"), F.lit("∅")) for c in v.shown])).otherwise(F.lit("")) for i, v in enumerate(views)]
    return cube.base.withColumn("signature", F.array(*marks) if marks else F.array().cast("array<string>")).groupBy("signature").agg(F.sum("actual").alias("actual"), F.count("*").alias("n_cells"))
