"""Views as constraints."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import ViewSpec
from .cube import Cube


def inside(view: ViewSpec) -> Column:
    """Whether a row lies in the view's pinned part."""
    out = F.lit(True)
    for level, member in view.pins:
        out = out & (F.col(level).isNull() if member is None else F.coalesce(F.col(level) == F.lit(member), F.lit(False)))
    return out & F.coalesce(F.expr(view.where), F.lit(False)) if view.where else out


def resolve(cube: Cube, view: ViewSpec) -> DataFrame:
    """One row for each disjoint sum of the view: the shown members, ``target`` and ``n_cells``. The pins reach the scan."""
    cube.spec.validate(view)
    part = cube.base.where(inside(view)) if view.pins or view.where else cube.base
    return part.groupBy(*view.shown).agg(F.sum("actual").alias("target"), F.count("*").alias("n_cells"))


def resolve_part(cube: Cube, view: ViewSpec, without: Sequence[ViewSpec]) -> DataFrame:
    """What :func:`resolve` gives, of the cells outside the pinned parts ``without``; a sum without such cells has no row."""
    part = cube.base
    for w in without:
        part = part.where(~inside(w))
    return resolve(Cube(cube.spec, part, cube.version), view)


def resolve_many(cube: Cube, views: Sequence[ViewSpec]) -> DataFrame:
    """All sums of views that pin nothing, from one scan by grouping sets: ``view_id``, their levels (null: summed over), ``target``, ``n_cells``."""
    if any(v.pins for v in views):
        raise ValueError("views with pins have scans of their own")
    levels = list(dict.fromkeys(c for v in views for c in v.shown))
    if not levels:
        return resolve(cube, ViewSpec()).select(F.lit(0).alias("view_id"), "*")
    mask = lambda v: sum((c not in v.shown) << (len(levels) - 1 - i) for i, c in enumerate(levels))
    sets = {mask(v): v for v in views}
    grouped = cube.base.groupingSets([[F.col(c) for c in v.shown] for v in sets.values()], *levels).agg(F.sum("actual").alias("target"), F.count("*").alias("n_cells"), F.grouping_id().alias("_g"))
    number = {mask(v): i for i, v in reversed(list(enumerate(views)))}
    view_id = F.create_map(*[F.lit(x) for kv in number.items() for x in kv])[F.col("_g").cast("int")]
    return grouped.select(view_id.alias("view_id"), *levels, "target", "n_cells")
