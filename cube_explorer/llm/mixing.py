"""Mixing sources to target weights: repetition rates from one aggregate, copies from one expression a document."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, materialise

#: Weights of the sources in order, repeating.
WEIGHTS = (1, 2, 3)
#: A source gives at most so many times its size.
MOST = 3
SEED = "mix-1"
#: A source's seed is one of so many turns of the draws.
SPINS = 32
#: Up to so many sources (about 10 MB) the rates are broadcast; beyond, they're joined by a shuffle.
BROADCAST_SOURCES = 100_000


def words(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


def source_rates(sized: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """``source, source_size, target, rate`` from ``sized(source, size)``.

    Shares by weight stop at ``most`` times the source's size. Sources that reach this first have the smallest cap for
    their weight, so in that order one running sum decides each: it's capped if what is left over before it, shared
    among it and those after it, would exceed its cap. There's one row for each source from here on.
    """
    sums = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    by_name, everything = Window.orderBy(F.col("source").isNull(), "source"), Window.partitionBy()
    place = F.row_number().over(by_name) - 1
    weight = F.element_at(F.array(*[F.lit(w) for w in weights]), (place % len(weights) + 1).cast("int")).cast("long")
    s = sums.withColumns({"weight": weight, "cap": F.col("source_size") * most})
    before = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), "source").rowsBetween(Window.unboundedPreceding, -1)
    left = F.sum("source_size").over(everything) - F.coalesce(F.sum("cap").over(before), F.lit(0))
    left_weight = F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0))
    s = s.withColumn("capped", F.col("weight") * left > F.col("cap") * left_weight)
    rest = F.sum("source_size").over(everything) - F.sum(F.when(F.col("capped"), F.col("cap")).otherwise(0)).over(everything)
    rest_weight = F.sum(F.when(F.col("capped"), 0).otherwise(F.col("weight"))).over(everything)
    share = (F.col("weight") * rest).cast("double") / F.when(rest_weight > 0, rest_weight)
    s = s.withColumn("target", F.when(F.col("capped"), F.col("cap").cast("double")).otherwise(F.coalesce(share, F.lit(0.0))))
    rate = F.when(F.col("source_size") > 0, F.least(F.lit(float(most)), F.col("target") / F.col("source_size"))).otherwise(0.0)
    return s.select("source", "source_size", "target", rate.alias("rate"))


def draw(key: Column, seed: str = SEED) -> Column:
    """A number in [0, 1) from 52 bits of a digest of the seed and the key: the same on every run and engine."""
    text = F.concat(F.lit(seed + "|"), F.coalesce(key.cast("string"), F.lit("null")))
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long") / F.lit(float(2**52))


def turned(u: Column, spin: Column | int) -> Column:
    """The draw moved on by ``spin`` of :data:`SPINS` parts of the circle: as even as the draw itself."""
    at = u + (F.lit(spin) if isinstance(spin, int) else spin) / F.lit(float(SPINS))
    return F.when(at >= 1.0, at - 1.0).otherwise(at)


def _copies(u: Column) -> Column:
    whole = F.floor("rate")
    return whole + F.when(u < F.col("rate") - whole, 1).otherwise(0)


def _joined(left: DataFrame, rates: DataFrame, small: bool) -> DataFrame:
    right = rates.withColumnRenamed("source", "_source")
    return left.join(F.broadcast(right) if small else right, left["source"].eqNullSafe(F.col("_source"))).drop("_source")


def spun_rates(sized: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, seed: str = SEED) -> tuple[DataFrame, bool]:
    """The rates with each source's ``spin``, and whether they're few enough to broadcast.

    A source's words under each spin are sums of one aggregate; the spin that comes nearest to the target is the source's seed,
    the smaller of equal ones. Every document still has one draw from its digest, taken with the fraction's probability.
    """
    rates = materialise(source_rates(sized, weights, most), "rates")
    small = rates.count() <= BROADCAST_SOURCES
    drawn = _joined(sized, rates.select("source", "rate"), small).select("source", "size", "rate", draw(F.col("doc_id"), seed).alias("u"))
    taken = drawn.groupBy("source").agg(*[F.sum(F.col("size") * _copies(turned(F.col("u"), j))).alias(f"t{j}") for j in range(SPINS)])
    off = F.array_min(F.array(*[F.struct(F.abs(F.col(f"t{j}") - F.col("target")).alias("off"), F.lit(j).alias("spin")) for j in range(SPINS)]))
    spins = taken.withColumnRenamed("source", "_s")
    best = rates.join(spins, rates["source"].eqNullSafe(F.col("_s"))).select("source", "source_size", "target", "rate", off["spin"].alias("spin"))
    return materialise(best, "spins"), small


def mixture(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, seed: str = SEED, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """``doc_id, size, source_size, target, taken`` for every row of ``docs``.

    Null texts have size 0; documents without a source are a source of their own, last in order. Each row is drawn by its
    id alone, so repeated ids share a draw and null ids share one too. A source of size 0 takes nothing; an empty table gives no
    rows. Other columns are ignored.
    """
    sized = materialise(docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), words(F.col(text_col)).alias("size")), "sizes")
    rates, small = spun_rates(sized, weights, most, seed)
    taken = (F.col("size") * _copies(turned(draw(F.col("doc_id"), seed), F.col("spin")))).cast("long")
    return _joined(sized, rates, small).select("doc_id", "size", "source_size", "target", taken.alias("taken"))


def emit(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, seed: str = SEED, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """``docs`` with every document as often as the mix takes it, in the same columns."""
    sized = materialise(docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), words(F.col(text_col)).alias("size")), "sizes")
    rates, small = spun_rates(sized, weights, most, seed)
    inner = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"))
    joined = _joined(inner.select("_row", F.col("_row")[source_col].alias("source")), rates, small)
    copies = _copies(turned(draw(F.col("_row")[id_col], seed), F.col("spin"))).cast("int")
    return joined.select("_row", F.explode(F.array_repeat(F.lit(0), copies)).alias("_copy")).select("_row.*")
