"""Base cubes: one row for each cell, every level as a column, and the summed measure."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import CubeSpec


@dataclass(frozen=True)
class Cube:
    spec: CubeSpec
    base: DataFrame  # level columns, actual
    version: int = 0

    @cached_property
    def facts(self) -> tuple[float, int]:
        """Total and number of cells, in one aggregate."""
        r = self.base.agg(F.sum("actual").alias("t"), F.count("*").alias("n")).first()
        return (r.t or 0), r.n

    @property
    def total(self) -> float:
        return self.facts[0]

    @property
    def n_cells(self) -> int:
        return self.facts[1]


def build_cube(spec: CubeSpec, facts: DataFrame, measure: str = "measure") -> Cube:
    """Sums ``measure`` for each combination of members of ``facts``.

    Coarser levels depend on the finest, so grouping by all of them costs no more rows. Sums below zero are rejected (entropy needs
    none), or with ``negatives='split'`` turned into a cube of gains and losses with a level ``sign``. A dense cube also
    holds the combinations that no fact has, with 0; members without a name take part as null.
    """
    sums = facts.groupBy(*spec.levels).agg(F.sum(measure).alias("actual"))
    if spec.negatives == "split":
        from ..spec import Dimension

        sign = F.when(F.col("actual") < 0, "loss").otherwise("gain")
        sums = sums.withColumn("sign", sign).withColumn("actual", F.abs("actual"))
        spec = CubeSpec(spec.name, (*spec.dimensions, Dimension("sign", ("sign",))), spec.support, "split", spec.tables)
    else:
        sums = sums.withColumn("actual", F.when(F.col("actual") < 0, F.raise_error(F.lit(f"{spec.name}: a cell sums below zero"))).otherwise(F.coalesce("actual", F.lit(0))))
    if spec.support == "dense":
        members = [sums.select(*d.levels).distinct() for d in spec.dimensions]
        every = members[0]
        for m in members[1:]:
            every = every.crossJoin(m)
        known = sums.withColumnsRenamed({c: f"_k_{c}" for c in spec.levels})
        cond = F.lit(True)
        for c in spec.levels:
            cond = cond & F.col(c).eqNullSafe(F.col(f"_k_{c}"))
        sums = every.join(known, cond, "left").select(*spec.levels, F.coalesce("actual", F.lit(0)).alias("actual"))
    return Cube(spec, sums.select(*spec.levels, "actual"))


def proportions(cube: Cube) -> DataFrame:
    """The cube with each cell's share of the total; the total is a scalar aggregate, not a window over all rows."""
    total = cube.base.agg(F.sum("actual").alias("_t"))
    return cube.base.crossJoin(F.broadcast(total)).withColumn("share", F.col("actual") / F.col("_t")).drop("_t")


def append_facts(cube: Cube, facts: DataFrame, measure: str = "measure") -> Cube:
    """The next version of a cube: new facts summed first, then into the cells."""
    more = build_cube(cube.spec, facts, measure).base
    both = cube.base.unionByName(more).groupBy(*cube.spec.levels).agg(F.sum("actual").alias("actual"))
    return Cube(cube.spec, both, cube.version + 1)
