"""Where to look next from a view: ranked dimensions, best sums inside a view, mixed-level summaries."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.gains import gain
from ..spec import CubeSpec, ViewSpec
from .topn import one_pass
from .views import inside


def rank_paths(store: DataFrame, spec: CubeSpec, start: ViewSpec | None = None, kind: str = "two_sided") -> DataFrame:
    """``dimension, level, gain, n_members``: what each level that the view doesn't show would teach, best first.

    All levels come from one scan with grouping sets under one expectation; the sums of one view never overlap, so their gains add up.
    """
    start = start or ViewSpec()
    used = {spec.dimension_of(c).name for c in start.columns}
    part = store.where(inside(ViewSpec((), start.pins))) if start.pins else store
    levels = [c for c in spec.levels if spec.dimension_of(c).name not in used]
    shown = list(start.shown)
    grouped = part.groupingSets([[F.col(c) for c in (*shown, level)] for level in levels], *shown, *levels).agg(F.sum("actual").cast("double").alias("a"), F.sum(F.col("expected") * F.col("n_cells")).alias("e"), F.grouping_id().alias("_g"))
    n = len(shown) + len(levels)
    which = F.coalesce(*[F.when(F.col("_g").bitwiseAND(1 << (n - 1 - len(shown) - i)) == 0, F.lit(c)) for i, c in enumerate(levels)])
    dim = F.create_map(*[F.lit(x) for c in levels for x in (c, spec.dimension_of(c).name)])
    out = grouped.select(which.alias("level"), gain(F.col("a"), F.col("e"), kind).alias("gain")).groupBy("level").agg(F.sum("gain").alias("gain"), F.count("*").alias("n_members"))
    return out.select(dim[F.col("level")].alias("dimension"), "level", "gain", "n_members").orderBy(F.desc("gain"), "level")


def best_in_view(store: DataFrame, view: ViewSpec, n: int, kind: str = "two_sided") -> DataFrame:
    """The ``n`` sums of one view that teach most; they don't overlap, so the best alone are the best together."""
    part = store.where(inside(view)) if view.pins else store
    sums = part.groupBy(*view.shown).agg(F.sum("actual").cast("double").alias("actual"), F.sum(F.col("expected") * F.col("n_cells")).alias("expected"), F.sum("n_cells").alias("n_cells"))
    return sums.withColumn("gain", gain(F.col("actual"), F.col("expected"), kind)).orderBy(F.desc("gain"), *view.shown).limit(n)


def summarise(store: DataFrame, spec: CubeSpec, dimension: str, n: int, start: ViewSpec | None = None, kind: str = "two_sided") -> DataFrame:
    """At most ``n`` rows at any level of a dimension, and one for all that's left; values are means over cells.

    ``'(each)'`` stands for all members below that no other row covers.
    """
    levels = list(reversed(next(d for d in spec.dimensions if d.name == dimension).levels))
    part = store.where(inside(start)) if start else store
    rows = one_pass(part, spec, n, levels, kind)
    listed = rows.select(*[F.coalesce(F.col(c), F.lit("(each)")).alias(c) for c in levels], "actual", "expected", "n_cells", "gain")
    everything = part.agg(F.sum("actual").cast("double").alias("ta"), F.sum(F.col("expected") * F.col("n_cells")).alias("te"), F.sum("n_cells").alias("tn"))
    told = listed.agg(F.coalesce(F.sum("actual"), F.lit(0.0)).alias("a"), F.coalesce(F.sum("expected"), F.lit(0.0)).alias("e"), F.coalesce(F.sum("n_cells"), F.lit(0)).alias("n"))
    rest = everything.crossJoin(told).select(*[F.lit("(each)").alias(c) for c in levels], (F.col("ta") - F.col("a")).alias("actual"), (F.col("te") - F.col("e")).alias("expected"), (F.col("tn") - F.col("n")).alias("n_cells"), F.lit(0.0).alias("gain")).where("n_cells > 0")
    mean = lambda c: (F.col(c) / F.col("n_cells")).alias(c)
    return rest.unionByName(listed).select(*levels, mean("actual"), mean("expected"), "gain", "n_cells")


def autopilot(cube, steps: int, kind: str = "two_sided", tol: float = 1e-5, known: Sequence[ViewSpec] = ()) -> list[dict]:  # type: ignore[no-untyped-def]
    """Takes the user through the most informative views in turn, each marked as visited: the view, its gain, and what's captured then."""
    from . import metrics
    from .scaling import fit_cells

    views, out = list(known), []
    store = fit_cells(cube, views, tol).store
    first = metrics.summary(fit_cells(cube, [], tol).store).first().divergence
    for step in range(steps):
        tried = {v.shown for v in views if not v.pins}
        ranked = [r for r in rank_paths(store, cube.spec, kind=kind).collect() if (r["level"],) not in tried]
        if not ranked:
            break
        view = ViewSpec((ranked[0]["level"],))
        views.append(view)
        store = fit_cells(cube, views, tol).store
        now = metrics.summary(store).first()
        out.append({"step": step, "view": view, "gain": ranked[0]["gain"], "captured": metrics.captured(now.divergence, first), "square_error": now.square_error})
    return out
