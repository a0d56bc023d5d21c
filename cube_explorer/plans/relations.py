"""How views relate: the same cells, more detail, nested, apart or overlapping. Algebra on specifications only."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import ViewSpec


def subsumes(outer: ViewSpec, inner: ViewSpec) -> bool:
    """Every cell of ``inner`` lies in ``outer``'s pinned part."""
    return set(outer.pins) <= set(inner.pins)


def same_cells(a: ViewSpec, b: ViewSpec) -> bool:
    return set(a.pins) == set(b.pins)


def more_detailed(a: ViewSpec, b: ViewSpec) -> bool:
    """Over the same cells ``a`` splits the sums of ``b`` further."""
    return not (a.where or b.where) and same_cells(a, b) and set(b.shown) < set(a.columns) | {c for c, _ in a.pins} and set(b.shown) <= set(a.columns) and len(a.shown) > len(b.shown)


def apart(a: ViewSpec, b: ViewSpec) -> bool:
    """No cell in common: one level is pinned to two members."""
    pins = dict(a.pins)
    return any(c in pins and pins[c] != m for c, m in b.pins)


def classify(views: Sequence[ViewSpec]) -> list[tuple[int, int, str]]:
    """The relation of each pair of views, by index."""
    out = []
    for i, a in enumerate(views):
        for j, b in enumerate(views[:i]):
            kind = "same" if a == b else "apart" if apart(a, b) else "more_detailed" if more_detailed(a, b) else "less_detailed" if more_detailed(b, a) else "subsumed_by" if subsumes(b, a) and not subsumes(a, b) else "subsumes" if subsumes(a, b) and not subsumes(b, a) else "overlaps"
            out.append((i, j, kind))
    return out


def redundant(queue: Sequence[ViewSpec]) -> list[ViewSpec]:
    """The queue without views that a later one over the same cells repeats or splits further."""
    return [v for i, v in enumerate(queue) if not any(w == v or more_detailed(w, v) for w in queue[i + 1 :])]


def incidence(rows: DataFrame, views: Sequence[ViewSpec], row_id: str) -> DataFrame:
    """``row_id, constraint, n_cells``: which sum of each view each region or cell belongs to, by name of the sum."""
    from ..operators.views import inside

    def name(i: int, v: ViewSpec) -> Column:
        return F.when(inside(v), F.concat_ws("|", F.lit(str(i)), *[F.coalesce(F.col(c).cast("string"), F.lit("∅")) for c in v.shown]))

    marks = F.array(*[name(i, v) for i, v in enumerate(views)])
    return rows.select(row_id, "n_cells", F.explode(marks).alias("constraint")).where("constraint is not null")


def influence(inc: DataFrame, row_id: str) -> DataFrame:
    """``i, k, influence``: the share of the cells of ``k`` that lie in ``i`` too; pairs that share none have no row."""
    sizes = inc.groupBy(F.col("constraint").alias("k")).agg(F.sum("n_cells").alias("n_k"))
    a, b = inc.select(row_id, F.col("constraint").alias("i")), inc.select(row_id, F.col("constraint").alias("k"), "n_cells")
    both = a.join(b, row_id).where("i <> k").groupBy("i", "k").agg(F.sum("n_cells").alias("shared"))
    return both.join(sizes, "k").select("i", "k", (F.col("shared") / F.col("n_k")).alias("influence"))


def estimate(pairs: DataFrame, changes: DataFrame) -> DataFrame:
    """``k, estimate``: the sum over applied facts ``i`` of their share of ``k`` times their largest change, from ``changes(i, delta)``."""
    return pairs.join(changes, "i").groupBy("k").agg(F.sum(F.col("influence") * F.col("delta")).alias("estimate"))
