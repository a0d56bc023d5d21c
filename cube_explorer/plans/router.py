"""Answers from saved aggregates where one covers what's asked."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.cube import Cube
from ..operators.views import inside
from ..spec import ViewSpec


@dataclass(frozen=True)
class Cuboid:
    levels: tuple[str, ...]
    rows: int
    table: DataFrame  # levels, actual, n_cells


def build(cube: Cube, levels: tuple[str, ...], rows: int | None = None) -> Cuboid:
    table = cube.base.groupBy(*levels).agg(F.sum("actual").alias("actual"), F.count("*").alias("n_cells"))
    return Cuboid(levels, table.count() if rows is None else rows, table)


def route(view: ViewSpec, catalogue: list[Cuboid]) -> Cuboid | None:
    """The smallest cuboid that has every level which the view shows or pins."""
    fit = [c for c in catalogue if set(view.columns) <= set(c.levels)]
    return min(fit, key=lambda c: (c.rows, c.levels), default=None)


def answer(cube: Cube, view: ViewSpec, catalogue: list[Cuboid]) -> DataFrame:
    """The view's sums from the smallest covering cuboid, else from the cells."""
    found = route(view, catalogue)
    source = found.table if found else cube.base.withColumn("n_cells", F.lit(1).cast("long"))
    part = source.where(inside(view)) if view.pins else source
    return part.groupBy(*view.shown).agg(F.sum("actual").alias("target"), F.sum("n_cells").alias("n_cells"))
