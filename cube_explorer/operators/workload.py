"""Users to simulate: navigation walks, timed walks, random sums, personas, bursts, planted surprises."""

from __future__ import annotations

import random
from collections.abc import Sequence

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import CubeSpec, ViewSpec
from .cube import Cube
from .gain import candidates
from .views import resolve


def member(cube: Cube, level: str, seed: int, step: int) -> object:
    """One member of a level, any as likely as any other: the first in the order of a seeded hash; None where the level has none."""
    key = F.xxhash64(F.col(level).cast("string"), F.lit(seed), F.lit(step))
    row = cube.base.select(level).where(F.col(level).isNotNull()).distinct().orderBy(key, level).first()
    return row[0] if row else None


def walk(cube: Cube, steps: int, seed: int = 1, pin_share: float = 0.5) -> list[ViewSpec]:
    """A walk from the fully aggregated view: at most two dimensions are shown; a move swaps one for another, and the one that goes is
    pinned to one of its members or aggregated. The first two moves add a dimension; levels are drawn evenly."""
    r, spec = random.Random(seed), cube.spec
    shown: list[str] = []
    pins: dict[str, object] = {}
    out = [ViewSpec()]
    for step in range(steps):
        used = {spec.dimension_of(c).name for c in shown}
        free = [d for d in spec.dimensions if d.name not in used]
        if not free:
            break
        come = r.choice(free)
        if len(shown) >= min(2, len(spec.dimensions) - 1):
            go = shown.pop(r.randrange(len(shown)))
            if r.random() < pin_share and (one := member(cube, go, seed, step)) is not None:
                pins[go] = one
        for c in [c for c in pins if spec.dimension_of(c).name == come.name]:
            del pins[c]
        shown.append(r.choice(come.levels))
        out.append(ViewSpec(tuple(sorted(shown)), tuple(sorted(pins.items()))))
    return out


def view_cells(cube: Cube, views: Sequence[ViewSpec]) -> list[int]:
    """How many cells each view shows, in one job."""
    out = None
    for i, v in enumerate(views):
        n = resolve(cube, v).agg(F.lit(i).alias("i"), F.count("*").alias("n"))
        out = n if out is None else out.unionByName(n)
    return [r.n for r in sorted(out.collect(), key=lambda r: r.i)] if out is not None else []


def timed_walk(cube: Cube, steps: int, seed: int = 1, sizes: Sequence[int] | None = None) -> list[dict]:
    """The walk on a simulated clock: a view is looked at for 0 to 2 seconds a cell, and after 1 to 10 moves a query is put."""
    r, draws, clock = random.Random(seed + 1), np.random.default_rng(seed + 1), 0.0
    views = walk(cube, steps, seed)
    left = r.randint(1, 10)
    out = []
    for i, (v, n) in enumerate(zip(views, sizes or view_cells(cube, views), strict=True)):
        for at in range(0, n, 1 << 20):
            clock += float(draws.uniform(0, 2, min(1 << 20, n - at)).sum())
        left -= 1
        out.append({"step": i, "view": v, "n_cells": n, "at": clock, "query": left == 0})
        if left == 0:
            left = r.randint(1, 10)
    return out


def random_sums(store: DataFrame, spec: CubeSpec, n: int, seed: int = 1, most: int | None = None) -> DataFrame:
    """``n`` candidate sums in the order of a digest: the same for a seed on any engine, and any candidate as likely as any other."""
    c = candidates(store, spec, most=most)
    levels = [x for x in c.columns if x in spec.levels]
    key = F.md5(F.concat_ws("|", F.lit(str(seed)), "grouping", *[F.coalesce(F.col(x).cast("string"), F.lit("∅")) for x in levels]))
    return c.orderBy(key, "grouping", *levels).limit(n)


def persona(cube: Cube, kind: str, **of: object) -> list[ViewSpec]:
    """``newcomer`` knows nothing; ``executive`` the coarsest levels by pairs; ``manager`` one member in every detail."""
    spec = cube.spec
    top = [d.levels[-1] for d in spec.dimensions]
    if kind == "newcomer":
        return []
    if kind == "executive":
        return [ViewSpec((a, b)) for a, b in zip(top, top[1:], strict=False)]
    if kind == "manager":
        return [ViewSpec(tuple(c for c in spec.finest), tuple(sorted(of.items())))]
    raise ValueError(kind)


def informed(cube: Cube, level: str, known: Sequence[object], totals: Sequence[object]) -> list[ViewSpec]:
    """All detail of some members of a level (years, say), and only the totals of others."""
    detail = [ViewSpec(cube.spec.finest, ((level, m),)) for m in known]
    return [*detail, *(ViewSpec((), ((level, m),)) for m in totals)]


def burst(levels: Sequence[str]) -> list[ViewSpec]:
    """Each view followed soon by a finer one over the same cells."""
    return [ViewSpec(tuple(levels[: i + 1])) for i in range(len(levels))]


def plant(cube: Cube, pins: dict[str, object], factor: int = 5) -> Cube:
    """The cube with a known sub-cube multiplied: what a search must bring back."""
    from .views import inside

    actual = F.when(inside(ViewSpec.of(**pins)), F.col("actual") * factor).otherwise(F.col("actual"))
    return Cube(cube.spec, cube.base.withColumn("actual", actual), cube.version)
