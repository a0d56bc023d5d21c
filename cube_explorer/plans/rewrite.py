"""Nested overlap between known sums and a new view, taken out of the known sums (distributed form)."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.cube import Cube
from ..operators.views import inside, resolve
from ..spec import ViewSpec
from .relations import apart, subsumes


@dataclass(frozen=True)
class Part:
    """What is left of a view's sums: their cells outside the pinned parts ``without``."""

    view: ViewSpec
    without: tuple[ViewSpec, ...] = ()


def subtract_covered(cube: Cube, known: ViewSpec, new: ViewSpec) -> DataFrame:
    """The sums of ``known`` after ``new`` is taken in: members, ``target, n_cells, dirty, dropped``.

    A sum of ``known`` that holds cells of the new view keeps the rest if all of the new view's cells that it can hold at all are its own:
    its target and cells fall by what's covered, and it's marked dirty, since it must be applied once even if
    nothing overlaps it any more. A sum with nothing left is dropped. Partial overlaps are left alone.
    """
    sums = resolve(cube, known)
    fixed = dict(new.pins)
    nested = set(known.pins) <= set(new.pins) and all(c in fixed for c in known.shown)
    if not nested:
        return sums.withColumns({"dirty": F.lit(False), "dropped": F.lit(False)})
    covered = cube.base.where(inside(ViewSpec((), new.pins))).agg(F.coalesce(F.sum("actual"), F.lit(0)).alias("c_sum"), F.count("*").alias("c_n"))
    hit = inside(ViewSpec((), tuple((c, fixed[c]) for c in known.shown)))
    out = sums.crossJoin(F.broadcast(covered))
    cut = lambda c, by: F.when(hit, F.col(c) - F.col(by)).otherwise(F.col(c)).alias(c)
    return out.select(*known.shown, cut("target", "c_sum"), cut("n_cells", "c_n"), hit.alias("dirty")).withColumn("dropped", F.col("n_cells") == 0)


def nested(inner: ViewSpec, outer: ViewSpec) -> bool:
    """Each sum of ``inner`` lies in one sum of ``outer``, whatever the data. Constraints of the user's own never do."""
    fixed = {*inner.shown, *(c for c, _ in inner.pins)}
    return not (inner.where or outer.where) and subsumes(outer, inner) and set(outer.shown) <= fixed


def take(known: Sequence[Part], new: ViewSpec) -> tuple[Part, ...]:
    """The parts after ``new`` is taken in, oldest first; what changed is what wasn't there before.

    Known sums that hold whole sums of ``new`` leave out its cells, and go if they have no others; ``new`` leaves out known views
    that lie in its sums. A part that's left out twice must be apart from the others left out, or hold them: what two parts share isn't
    known, so such overlaps stay. Every sum ever seen remains a sum of parts, so the model that fits them is the same.
    """
    if any(p.view == new for p in known):
        return tuple(known)
    pins = ViewSpec((), new.pins)
    inner: list[ViewSpec] = []
    for p in known:
        if nested(p.view, new):
            if subsumes(p.view, new):  # the same cells in more detail are known
                return tuple(known)
            inner = _leave_out(inner, ViewSpec((), p.view.pins)) or inner
    out = []
    for p in known:
        if nested(new, p.view):
            if subsumes(new, p.view):
                continue
            left = _leave_out(p.without, pins)
            out.append(p if left is None else Part(p.view, tuple(left)))
        else:
            out.append(p)
    return (*out, Part(new, tuple(inner)))


def _leave_out(already: Sequence[ViewSpec], more: ViewSpec) -> list[ViewSpec] | None:
    """``already`` with ``more`` in place of what it holds; None if it shares cells with another in any other way."""
    rest = [w for w in already if not subsumes(more, w)]
    return [*rest, more] if all(apart(w, more) for w in rest) else None


def parts(views: Sequence[ViewSpec]) -> tuple[Part, ...]:
    """The parts of views taken in one after another, after the total."""
    out: tuple[Part, ...] = (Part(ViewSpec()),)
    for v in views:
        out = take(out, v)
    return out
