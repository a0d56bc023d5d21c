"""Measures of a model: entropy, divergence, square error, captured information, and what they cost."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window

from .cube import Cube


def _sums() -> list[Column]:
    a, e, n = F.col("actual").cast("double"), F.col("expected"), F.col("n_cells")
    return [F.sum("actual").cast("double").alias("t"), F.sum(e * n).alias("et"), F.sum(n).alias("n"), F.sum(F.when(e > 0, n * e * F.ln("expected")).otherwise(0.0)).alias("e_ln_e"), F.sum(F.when((a > 0) & (e > 0), a * F.ln("expected")).when(a > 0, F.lit(float("-inf"))).otherwise(0.0)).alias("a_ln_e"), F.sum(a * e).alias("ae"), F.sum(n * e * e).alias("ee")]


def summary(store: DataFrame) -> DataFrame:
    """One row: ``entropy, divergence, square_error`` of a store of cells or regions, in one aggregate.

    Regions carry the sums over their cells of the squares and of a ln a, so no cell is scanned. With p the expected and q the actual
    share: entropy is -sum p ln p; divergence sum q ln(q/p), infinite where something is seen that's held impossible; square
    error sum (a - e)^2 / sum a^2.
    """
    a = F.col("actual").cast("double")
    per_region = "actual_sq" in store.columns
    sq = F.sum("actual_sq") if per_region else F.sum(a * a)
    a_ln_a = F.sum("a_ln_a") if per_region else F.sum(F.when(a > 0, a * F.ln(a)).otherwise(0.0))
    s = store.agg(*_sums(), sq.alias("aa"), a_ln_a.alias("a_ln_a"))
    entropy = F.ln("et") - F.col("e_ln_e") / F.col("et")
    divergence = (F.col("a_ln_a") - F.col("a_ln_e")) / F.col("t") + F.ln(F.col("et") / F.col("t"))
    error = (F.col("aa") - 2 * F.col("ae") + F.col("ee")) / F.col("aa")
    return s.select(entropy.alias("entropy"), divergence.alias("divergence"), error.alias("square_error"), F.col("n").alias("n_cells"))


def generalised_divergence(store: DataFrame) -> DataFrame:
    """Sum of a ln(a/e) - a + e over cells, in the measure's unit; it never grows over a rescaling."""
    a, e = F.col("actual").cast("double"), F.col("expected")
    return store.agg(F.sum(F.when(a > 0, a * F.ln(a / e)).otherwise(0.0) - a + e * F.col("n_cells")).alias("divergence"))


def captured(now: float, at_total: float) -> float:
    """The progress bar: the share of the divergence left by the total alone that is gone."""
    return 1.0 - now / at_total if at_total > 0 else 1.0


def storage(n_regions: int, cube: Cube) -> float:
    return n_regions / cube.n_cells if cube.n_cells else 0.0


def shown(n_sums: int, cube: Cube) -> float:
    return n_sums / cube.n_cells if cube.n_cells else 0.0


def transfer_rate(curve: DataFrame) -> DataFrame:
    """The fall of the error for each further sum, along one curve of few steps for each method."""
    w = Window.partitionBy("method").orderBy("step")
    drop = F.lag("square_error").over(w) - F.col("square_error")
    return curve.withColumn("rate", drop / F.nullif(F.col("n_constraints") - F.lag("n_constraints").over(w), F.lit(0)))


def selection_quality(gain_found: float, gain_best: float, gain_sequential: float | None = None, found: list | None = None, planted: list | None = None) -> dict[str, float]:
    """A selection against the optimum, against one sum after another, and the share of planted sums that it names."""
    out = {"of_best": gain_found / gain_best if gain_best else 1.0}
    if gain_sequential is not None:
        out["of_sequential"] = gain_found / gain_sequential if gain_sequential else 1.0
    if planted:
        out["precision"] = len([x for x in planted if x in (found or [])]) / len(planted)
    return out
