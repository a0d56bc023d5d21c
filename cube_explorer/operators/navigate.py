"""Navigation as ever: drill down, roll up, pivot, select."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import ViewSpec
from .cube import Cube
from .views import inside


def aggregate(cube: Cube, levels: Sequence[str], pins: dict[str, object] | None = None) -> DataFrame:
    part = cube.base.where(inside(ViewSpec.of(**pins))) if pins else cube.base
    return part.groupBy(*levels).agg(F.sum("actual").alias("actual"), F.count("*").alias("n_cells"))


def drill(cube: Cube, view: ViewSpec, level: str, member: object) -> ViewSpec:
    """From a member of a shown level to the members of the next finer level below it."""
    levels = cube.spec.dimension_of(level).levels
    at = levels.index(level)
    finer = levels[at - 1] if at else level
    return ViewSpec(tuple(finer if c == level else c for c in view.shown), tuple(sorted({**dict(view.pins), level: member}.items())))


def roll(cube: Cube, view: ViewSpec, level: str) -> ViewSpec:
    """From a shown level to the next coarser one, or to all; pins of the dimension below it go."""
    levels = cube.spec.dimension_of(level).levels
    at = levels.index(level)
    coarser = levels[at + 1 : at + 2]
    shown = tuple(x for c in view.shown for x in (coarser if c == level else (c,)))
    return ViewSpec(shown, tuple((c, m) for c, m in view.pins if c not in coarser and c not in levels[:at]))


def select(view: ViewSpec, **pins: object) -> ViewSpec:
    """Slice and dice."""
    return ViewSpec(view.shown, tuple(sorted({**dict(view.pins), **pins}.items())))


def pivot(cube: Cube, rows: str, columns: str, members: Sequence[object]) -> DataFrame:
    """A two-dimensional view as a grid; the members are named, so that no pass is needed to find them."""
    return cube.base.groupBy(rows).pivot(columns, list(members)).agg(F.sum("actual"))


def all_levels(cube: Cube, levels: Sequence[str]) -> DataFrame:
    return cube.base.cube(*levels).agg(F.sum("actual").alias("actual"), F.grouping_id().alias("level"))


def rollup(cube: Cube, levels: Sequence[str]) -> DataFrame:
    return cube.base.rollup(*levels).agg(F.sum("actual").alias("actual"), F.grouping_id().alias("level"))
