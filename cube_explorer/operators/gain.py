"""Candidate sums at every level combination, and what each would teach."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.gains import gain
from ..spec import CubeSpec


def candidates(store: DataFrame, spec: CubeSpec, level_sets: Sequence[Sequence[str]] | None = None, kind: str = "two_sided", most: int | None = None) -> DataFrame:
    """Every candidate sum of a store of cells: its members (null: summed over), ``grouping``, ``actual, expected, n_cells, gain``.

    One pass with grouping sets; only sets that take at most one level of each dimension are asked, so that no sum is named
    twice. The old factors are held fixed, which makes a gain an aggregate.
    """
    sets = [tuple(s) for s in (level_sets if level_sets is not None else spec.level_sets(most))]
    levels = [c for c in spec.levels if any(c in s for s in sets)]
    total = store.agg(F.sum("actual").cast("double").alias("_total"))
    if not levels:
        g = store.agg(F.sum("actual").cast("double").alias("actual"), F.sum(F.col("expected") * F.col("n_cells")).alias("expected"), F.sum("n_cells").alias("n_cells")).withColumn("grouping", F.lit(""))
    else:
        grouped = store.groupingSets([[F.col(c) for c in s] for s in sets], *levels).agg(F.sum("actual").cast("double").alias("actual"), F.sum(F.col("expected") * F.col("n_cells")).alias("expected"), F.sum("n_cells").alias("n_cells"), F.grouping_id().alias("_g"))
        name = F.concat_ws("*", *[F.when(F.col("_g").bitwiseAND(1 << (len(levels) - 1 - i)) == 0, F.lit(c)) for i, c in enumerate(levels)])
        g = grouped.withColumn("grouping", name).drop("_g")
    out = g.crossJoin(F.broadcast(total)).withColumn("gain", gain(F.col("actual"), F.col("expected"), kind, F.col("_total")))
    return out.select("grouping", *levels, "actual", "expected", "n_cells", "gain")


def exact_gain(cube, views, view, tol: float = 1e-9) -> float:  # type: ignore[no-untyped-def]
    """The fall of the divergence when the view is taken in and everything is fitted again; for small cubes and tests."""
    from .metrics import summary
    from .scaling import fit_detailed

    at = lambda vs: summary(fit_detailed(cube, vs, tol, 500).store).first().divergence * cube.total
    return at(list(views)) - at([*views, view])
