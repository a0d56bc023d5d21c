"""The N most informative sums: one, one after another, or N nested-or-disjoint ones at once in one pass."""

from __future__ import annotations

import itertools
import math
import pickle
from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.gains import gain, gain_value
from ..spec import CubeSpec, ViewSpec
from .cube import Cube
from .gain import candidates
from .views import inside


def _order(levels: Sequence[str]) -> list:
    """Largest gain first; ties (of sums over the same cells, whatever the order of their additions) by grouping and members, so that an answer is always the same."""
    return [F.desc(F.round("gain", 6)), F.asc("grouping"), *[F.asc_nulls_first(c) for c in levels]]


def best(store: DataFrame, spec: CubeSpec, n: int = 1, kind: str = "two_sided", most: int | None = None, seen: Sequence[ViewSpec] = ()) -> DataFrame:
    """The ``n`` best single sums, each judged alone. Spark keeps ``n`` rows a task, so nothing is sorted whole."""
    c = candidates(store, spec, kind=kind, most=most)
    return c.orderBy(*_order([x for x in c.columns if x in spec.levels])).limit(n)


def as_view(row, spec: CubeSpec) -> ViewSpec:  # type: ignore[no-untyped-def]
    """The single sum of an answer row as something that can be visited."""
    return ViewSpec((), tuple(sorted((c, row[c]) for c in (row["grouping"].split("*") if row["grouping"] else []))))


def sequential(cube: Cube, views: Sequence[ViewSpec], n: int, kind: str = "two_sided", refit: str = "full", most: int | None = None, tol: float = 1e-6) -> list[ViewSpec]:
    """Best sum, fit, next best, and so on: ``n`` scans and fits. ``refit='one_step'`` only applies the new sum."""
    from .scaling import apply_view, fit_cells

    known, out = list(views), []
    store = fit_cells(cube, known, tol).store
    for _ in range(n):
        row = best(store, cube.spec, 1, kind, most).first()
        if row is None:
            break
        view = as_view(row, cube.spec)
        known.append(view)
        out.append(view)
        store = fit_cells(cube, known, tol).store if refit == "full" else apply_view(store, view)
    return out


def cells(store: DataFrame, spec: CubeSpec, n: int = 10, kind: str = "two_sided", within: ViewSpec | None = None) -> DataFrame:
    """The ``n`` cells from anywhere whose actual value would teach most."""
    part = store.where(inside(within)) if within else store
    out = part.select(*spec.levels, F.col("actual").cast("double").alias("actual"), "expected", gain(F.col("actual"), F.col("expected"), kind).alias("gain"), "n_cells")
    return out.orderBy(F.desc("gain"), *[F.asc_nulls_first(c) for c in spec.levels]).limit(n)


# --- N at once -------------------------------------------------------------------------------------------------------


#: Ratios that keep the answer within 2 % of the optimum on small trees; the one-sided gain needs a finer grid.
RATIOS = {"two_sided": 17, "literal": 33}


def grid(g: int = 17, widest: float = 32.0, low: float = 1.0, high: float = 1.0) -> np.ndarray:
    """Ratios that a chosen row may have in the search, geometric around 1: ``g`` between ``1 / widest`` and ``widest``, and on at the same
    step as far as ``low`` and ``high``."""
    step = 2 * math.log(widest) / (g - 1)
    below, above = (max(0, math.ceil((abs(math.log(x)) - math.log(widest)) / step - 1e-9)) for x in (min(low, 1.0), max(high, 1.0)))
    return np.exp(-math.log(widest) + step * np.arange(-below, g + above))


def _ends(flat: DataFrame) -> tuple[float, float]:
    """Smallest and largest ``actual / expected`` of the cells, between which those of all sums lie; nothing actual counts as 1/1024."""
    ratio = F.when((F.col("expected") > 0) & (F.col("actual") >= 0), F.greatest(F.col("actual"), F.col("expected") / 1024) / F.col("expected"))
    exact = F.when((F.col("expected") > 0) & (F.col("actual") > 0), F.col("actual") / F.col("expected"))
    ends = flat.agg(F.least(F.min(ratio), F.min(exact)).alias("low"), F.max(exact).alias("high")).first()
    return ends.low or 1.0, ends.high or 1.0


def bracket(a: np.ndarray | float, e: np.ndarray | float, kind: str, ratios: np.ndarray) -> np.ndarray:
    """What a part with actual ``a`` and expected ``e`` earns under each ratio of the row that covers it, and last under none.

    Both kinds of gain are the largest of these over the ratio, and for a fixed ratio these add up over parts. So what's left of
    a row when finer rows take their parts out needs no bookkeeping.
    """
    a, e = np.asarray(a, float)[..., None], np.asarray(e, float)[..., None]
    v = a * np.log(ratios) - (ratios - 1) * e if kind == "two_sided" else a * np.log(ratios) + a - ratios * e
    return np.concatenate([v, np.zeros((*v.shape[:-1], 1))], axis=-1)


@dataclass
class Table:
    """Best worth of a finished subtree for each inherited ratio (last: none) and number of rows used, with those rows."""

    worth: np.ndarray  # (G + 1) x (N + 1)
    rows: list  # (G + 1) lists of N + 1 tuples of (path, ratio index)


def leaves(paths: list[tuple], a: np.ndarray, e: np.ndarray, n: int, kind: str, ratios: np.ndarray) -> Table:
    """All leaves of one parent at once: for each inherited ratio the leaves that gain most by a row of their own."""
    v = bracket(a, e, kind, ratios)
    own, at = v[:, :-1].max(1), v[:, :-1].argmax(1)
    base = v.sum(0)
    lift = own[:, None] - v
    k = min(n, len(paths))
    order = np.argsort(-lift, axis=0, kind="stable")[:k]
    gains = np.maximum(np.take_along_axis(lift, order, 0), 0.0)  # a row that would lose is left out
    add = np.concatenate([np.zeros((1, v.shape[1])), np.cumsum(gains, axis=0)])
    worth = np.empty((v.shape[1], n + 1))
    worth[:, : k + 1] = base[:, None] + add.T
    worth[:, k + 1 :] = worth[:, k : k + 1]
    rows = []
    for g in range(v.shape[1]):
        mine = [(paths[i], int(at[i])) for i, x in zip(order[:, g], gains[:, g], strict=True) if x > 0]
        rows.append([tuple(mine[:j]) for j in range(n + 1)])
    return Table(worth, rows)


def merge(x: Table, y: Table) -> Table:
    """Two sibling subtrees: the rows are split between them in the best way, for each inherited ratio."""
    n = x.worth.shape[1] - 1
    worth, pick = x.worth[:, :1] + y.worth, np.zeros(x.worth.shape, int)
    for i in range(1, n + 1):
        v = x.worth[:, i : i + 1] + y.worth[:, : n + 1 - i]
        better = v > worth[:, i:] + 1e-12
        worth[:, i:] = np.where(better, v, worth[:, i:])
        pick[:, i:] = np.where(better, i, pick[:, i:])
    rows = [[x.rows[g][pick[g, j]] + y.rows[g][j - pick[g, j]] for j in range(n + 1)] for g in range(len(x.rows))]
    return Table(worth, rows)


def choose(t: Table, path: tuple) -> Table:
    """The node itself may be a row: it costs one, and the best ratio then stands for the inherited one below it."""
    n = t.worth.shape[1] - 1
    worth, rows = t.worth.copy(), [list(r) for r in t.rows]
    for j in range(1, n + 1):
        g = int(t.worth[:-1, j - 1].argmax())
        better = t.worth[g, j - 1] > worth[:, j] + 1e-12
        worth[better, j] = t.worth[g, j - 1]
        for h in np.flatnonzero(better):
            rows[h][j] = (*t.rows[g][j - 1], (path, g))
    return Table(worth, rows)


def fold(path: tuple, tables: list[Table]) -> Table:
    out = tables[0]
    for t in tables[1:]:
        out = merge(out, t)
    return choose(out, path)


def one_pass(store: DataFrame, spec: CubeSpec, n: int = 10, order: Sequence[str] | None = None, kind: str = "two_sided", ratios: int | None = None, within: ViewSpec | None = None) -> DataFrame:
    """At most ``n`` sums along one roll-up order that are nested or disjoint and together teach most; each cell counts for the
    finest of them that covers it. ``actual, expected, gain, n_cells`` of each are those of the part that's left to it.

    The cells of one lowest inner node fold in one task into a table of fixed size; from there each level groups the tables by
    their parent, so what a level shuffles is nodes, not cells. With the store sorted by the order the first shuffle falls away.
    """
    order = list(order or [level for d in spec.dimensions for level in reversed(d.levels)])
    part = store.where(inside(within)) if within else store
    flat = part.groupBy(*order).agg(F.sum("actual").cast("double").alias("actual"), F.sum(F.col("expected") * F.col("n_cells")).alias("expected"))
    low, high = _ends(flat)
    r = grid(ratios or RATIOS[kind], low=low, high=high)
    depth = len(order) - 1
    keys = [f"_{i}" for i in range(len(order))]
    flat = flat.select(*[F.coalesce(F.col(c).cast("string"), F.lit("\0")).alias(k) for c, k in zip(order, keys, strict=True)], "actual", "expected")
    schema = lambda d: ", ".join([*(f"{k} string" for k in keys[:d]), "packed binary"])

    def bottom(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(keys[depth])
        paths = [(*key[:depth], m) for m in pdf[keys[depth]]]
        t = leaves(paths, pdf["actual"].to_numpy(), pdf["expected"].to_numpy(), n, kind, r)
        t = choose(t, tuple(key[:depth]))
        return pd.DataFrame({**{k: [key[i]] for i, k in enumerate(keys[:depth])}, "packed": [pickle.dumps(t)]})

    def upper(d: int):  # type: ignore[no-untyped-def]
        def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
            pdf = pdf.sort_values(keys[d])
            t = fold(tuple(key[:d]), [pickle.loads(x) for x in pdf["packed"]])
            return pd.DataFrame({**{k: [key[i]] for i, k in enumerate(keys[:d])}, "packed": [pickle.dumps(t)]})

        return run

    group = lambda df, d: df.groupBy(*keys[:d])
    tables = group(flat, depth).applyInPandas(bottom, schema(depth))
    for d in range(depth - 1, -1, -1):
        tables = group(tables, d).applyInPandas(upper(d), schema(d))
    top = tables.first()
    chosen = pickle.loads(top.packed).rows[-1][n] if top else ()
    return _scored(part, order, [p for p, _ in chosen], kind)


def _scored(part: DataFrame, order: Sequence[str], chosen: list[tuple], kind: str) -> DataFrame:
    """The chosen rows with the exact sums of what's left to each; every cell goes to the longest chosen path that it starts with."""
    spark = part.sparkSession
    shown = {c: F.coalesce(F.col(c).cast("string"), F.lit("\0")) for c in order}
    number = F.lit(None).cast("int")
    for i in sorted(range(len(chosen)), key=lambda i: len(chosen[i])):
        cond = F.lit(True)
        for c, m in zip(order, chosen[i], strict=False):
            cond = cond & (shown[c] == F.lit(m))
        number = F.when(cond, F.lit(i)).otherwise(number)
    sums = part.withColumn("_row", number).where("_row is not null").groupBy("_row").agg(F.sum("actual").cast("double").alias("actual"), F.sum(F.col("expected") * F.col("n_cells")).alias("expected"), F.sum("n_cells").alias("n_cells"))
    names = ", ".join(["_row int", *(f"`{c}` string" for c in order)])
    listed = spark.createDataFrame([(i, *[p[j] if j < len(p) else None for j in range(len(order))]) for i, p in enumerate(chosen)], names)
    out = listed.join(sums, "_row").select(*order, "actual", "expected", gain(F.col("actual"), F.col("expected"), kind).alias("gain"), "n_cells")
    return out.orderBy(F.desc("gain"), *order)


def best_of(store: DataFrame, spec: CubeSpec, n: int, orders: Sequence[Sequence[str]], kind: str = "two_sided", ratios: int | None = None) -> DataFrame:
    """The pass along several roll-up orders, and the answer that teaches most."""
    answers = [one_pass(store, spec, n, o, kind, ratios) for o in orders]
    worth = [a.agg(F.coalesce(F.sum("gain"), F.lit(0.0)).alias("g")).first().g for a in answers]
    return answers[int(np.argmax(worth))]


def brute_force(paths: list[tuple], a: np.ndarray, e: np.ndarray, n: int, kind: str = "two_sided") -> tuple[float, tuple]:
    """The optimum over all nested-or-disjoint sets of a small tree, with true ratios."""
    nodes = sorted({p[:i] for p in paths for i in range(len(paths[0]) + 1)})
    best = (0.0, ())
    for k in range(1, n + 1):
        for chosen in itertools.combinations(nodes, k):
            own: dict[tuple, list[float]] = {c: [0.0, 0.0] for c in chosen}
            for p, x, y in zip(paths, a, e, strict=True):
                cover = max((c for c in chosen if p[: len(c)] == c), key=len, default=None)
                if cover is not None:
                    own[cover][0] += x
                    own[cover][1] += y
            worth = sum(gain_value(x, y, kind) for x, y in own.values() if y > 0)
            best = max(best, (worth, chosen), key=lambda t: t[0])
    return best
