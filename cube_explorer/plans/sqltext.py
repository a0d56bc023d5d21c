"""The work as SQL text, for engines that the cube lives in: one rescaling, and a fit of so many sweeps as a chain."""

from __future__ import annotations

from collections.abc import Sequence

from ..spec import ViewSpec


def literal(member: object) -> str:
    if member is None:
        return "NULL"
    return str(member) if isinstance(member, (int, float)) else "'" + str(member).replace("'", "''") + "'"


def where(view: ViewSpec) -> str:
    return " AND ".join(f"{c} = {literal(m)}" for c, m in view.pins) or "TRUE"


def update_step(view: ViewSpec, source: str, levels: Sequence[str]) -> str:
    """A query over ``source(levels, actual, n_cells, expected)`` that aggregates to the view, takes the ratios and multiplies by a join."""
    keys = ", ".join(view.shown)
    inner = f"SELECT {keys + ', ' if keys else ''}sum(actual) / nullif(sum(expected * n_cells), 0) AS ratio FROM {source} WHERE {where(view)}" + (f" GROUP BY {keys}" if keys else "")
    on = " AND ".join([*(f"s.{c} IS NOT DISTINCT FROM r.{c}" for c in view.shown), *(f"s.{c} = {literal(m)}" for c, m in view.pins)]) or "TRUE"
    cols = ", ".join(f"s.{c}" for c in levels)
    return f"SELECT {cols}, s.actual, s.n_cells, s.expected * coalesce(r.ratio, 1) AS expected FROM {source} s LEFT JOIN ({inner}) r ON {on}"


def fit(cells: str, levels: Sequence[str], views: Sequence[ViewSpec], sweeps: int, tail: str = "SELECT * FROM {last}") -> str:
    """``cells`` is a query of ``levels, actual``. The chain applies the total first, then the views, ``sweeps`` times."""
    order = [ViewSpec(), *(v for v in views if v != ViewSpec())]
    ctes = [f"cells AS ({cells})", "s0 AS (SELECT *, 1 AS n_cells, (SELECT sum(actual) * 1.0 / count(*) FROM cells) AS expected FROM cells)"]
    n = 0
    for _ in range(sweeps):
        for v in order:
            ctes.append(f"s{n + 1} AS ({update_step(v, f's{n}', levels)})")
            n += 1
    return "WITH " + ",\n".join(ctes) + "\n" + tail.format(last=f"s{n}")
