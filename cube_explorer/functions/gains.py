"""How much a sum would teach: kinds of gain as column expressions, all in the unit of the measure."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

KINDS = ("literal", "two_sided", "renormalised", "absolute")


def _log_ratio(a: Column, e: Column) -> Column:
    return F.when((a > 0) & (e > 0), a * F.ln(a / e)).when(a > 0, F.lit(float("inf"))).otherwise(F.lit(0.0))


def gain(a: Column, e: Column, kind: str = "two_sided", total: Column | float | None = None) -> Column:
    """Gain of a sum with actual ``a`` and expected ``e``.

    ``literal``: a ln(a/e), which is negative where less is seen than expected. ``two_sided`` adds e - a, so that drops
    teach too. ``renormalised`` adds what the rest of the cube moves by (it needs ``total``). ``absolute``: |a ln(a/e)|.
    An actual of 0 gives 0 for the first and ``e`` for the second; an expectation of 0 below an actual gives infinity.
    """
    a, e = a.cast("double"), e.cast("double")
    if kind == "literal":
        return _log_ratio(a, e)
    if kind == "two_sided":
        return _log_ratio(a, e) - a + e
    if kind == "absolute":
        return F.abs(_log_ratio(a, e))
    if kind == "renormalised":
        t = F.lit(total) if isinstance(total, (int, float)) else total
        return _log_ratio(a, e) + _log_ratio(t - a, t - e)
    raise ValueError(f"{kind} is none of {KINDS}")


def gain_value(a: float, e: float, kind: str = "two_sided", total: float = 1.0) -> float:
    """The same for two numbers."""
    log_ratio = lambda x, y: 0.0 if x <= 0 else math.inf if y <= 0 else x * math.log(x / y)
    return {"literal": log_ratio(a, e), "two_sided": log_ratio(a, e) - a + e, "absolute": abs(log_ratio(a, e)), "renormalised": log_ratio(a, e) + log_ratio(total - a, total - e)}[kind]


def register_sql(spark: SparkSession) -> None:
    """Temporary SQL functions of the same kinds, inlined by the analyser."""
    log_ratio = "CASE WHEN a > 0 AND e > 0 THEN a * ln(a / e) WHEN a > 0 THEN double('Infinity') ELSE 0D END"
    for kind, body in (("literal", log_ratio), ("two_sided", f"({log_ratio}) - a + e"), ("absolute", f"abs({log_ratio})")):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION gain_{kind}(a DOUBLE, e DOUBLE) RETURNS DOUBLE RETURN {body}")


def divergence_udaf():  # type: ignore[no-untyped-def]
    """A grouped pandas aggregate of p ln(p/q); the composed built-in sum is faster and is what the measures use."""
    @F.pandas_udf("double")
    def kl(p: pd.Series, q: pd.Series) -> float:
        p, q = p.to_numpy(float), q.to_numpy(float)
        on = p > 0
        return float(np.sum(p[on] * np.log(p[on] / q[on])))

    return kl
