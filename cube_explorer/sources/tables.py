"""The cubes on the given tables. Every measure is summed as an integer, so that any engine gets the same sums."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.cube import Cube, build_cube
from ..spec import CubeSpec, Dimension


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _sales(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with the columns that any sales cube needs; Catalyst prunes what a cube leaves out."""
    t = lambda name: read(spark, sf_dir, name)
    nation = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    return t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(nation, F.col("c_nationkey") == F.col("n_nationkey"))


def _length_bucket(n):  # type: ignore[no-untyped-def]
    return F.floor(F.log2(n)).cast("int")


def _grocery(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sales(spark, sf_dir).select("p_name", F.split_part("p_name", F.lit(" "), F.lit(2)).alias("noun"), "n_name", "r_name", F.col("c_mktsegment").alias("segment"), F.col("l_returnflag").alias("flag"), F.year("o_orderdate").alias("year"), F.col("l_quantity").cast("long").alias("measure"))


def _big(spark: SparkSession, sf_dir: str) -> DataFrame:
    date = F.col("o_orderdate")
    return _sales(spark, sf_dir).select("l_partkey", "p_name", F.split_part("p_name", F.lit(" "), F.lit(2)).alias("noun"), "o_custkey", "n_name", "r_name", F.col("l_returnflag").alias("flag"), (F.year(date) * 100 + F.month(date)).alias("month"), (F.year(date) * 10 + F.quarter(date)).alias("quarter"), F.year(date).alias("year"), F.col("l_quantity").cast("long").alias("measure"))


def _brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sales(spark, sf_dir).select(F.col("p_brand").alias("brand"), "n_name", "r_name", F.col("o_orderpriority").alias("priority"), F.year("o_orderdate").alias("year"), F.col("l_quantity").cast("long").alias("measure"))


def _orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda name: read(spark, sf_dir, name)
    nation = t("nation").join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    full = t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
    return full.select(F.col("c_mktsegment").alias("segment"), "n_name", "r_name", F.col("o_orderpriority").alias("priority"), F.col("o_orderstatus").alias("status"), F.year("o_orderdate").alias("year"), F.lit(1).cast("long").alias("measure"))


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "documents").where("n_chars > 0").select("lang", "source", _length_bucket(F.col("n_chars")).alias("len_bucket"), F.col("n_chars").alias("measure"))


def _chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = F.length("text")
    return read(spark, sf_dir, "conversations").where(n > 0).select("role", "turn", F.least(F.lit(12), _length_bucket(n)).alias("len_bucket"), n.cast("long").alias("measure"))


def _daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events").select("event_type", "user_id", F.dayofyear("ts").alias("day"), F.weekofyear("ts").alias("week"), F.lit(1).cast("long").alias("measure"))


def _hourly(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "events").select("event_type", F.hour("ts").alias("hour"), F.dayofyear("ts").alias("day"), F.round(F.col("value") * 100).cast("long").alias("measure"))


def _quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels")
    show = lambda c: F.coalesce(F.col(c).cast("string"), F.lit("∅")).alias(c)
    return docs.join(labels, "doc_id", "left").select(show("quality"), show("toxic"), show("lang"), show("source"), F.lit(1).cast("long").alias("measure"))


def _pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    url = F.col("url")
    host = F.regexp_extract(url, r"^[a-z]+://([^/:?#]+)", 1)
    return read(spark, sf_dir, "pages").select(F.split_part(url, F.lit("://"), F.lit(1)).alias("scheme"), host.alias("host"), F.substring_index(host, ".", -2).alias("suffix"), F.regexp_extract(url, r"^[a-z]+://[^/]+/([^/?#]*)", 1).alias("path"), F.lit(1).cast("long").alias("measure"))


def _peaks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "embeddings").select(F.col("label").cast("string").alias("label"), F.array_position("embedding", F.array_max("embedding")).cast("int").alias("peak"), F.lit(1).cast("long").alias("measure"))


def _bench(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "benchmark").where(F.length("text") > 0).select(_length_bucket(F.length("text")).alias("len_bucket"), F.lit(1).cast("long").alias("measure"))


def _dims(*levels: str) -> tuple[Dimension, ...]:
    return tuple(Dimension(x.split(">")[0], tuple(x.split(">"))) for x in levels)


_CUBES: dict[str, tuple[CubeSpec, Callable[[SparkSession, str], DataFrame]]] = {
    spec.name: (spec, facts)
    for spec, facts in (
        (CubeSpec("grocery_like", _dims("p_name>noun", "n_name>r_name", "segment", "flag", "year")), _grocery),
        (CubeSpec("big_sales", _dims("l_partkey>p_name>noun", "o_custkey>n_name>r_name", "flag", "month>quarter>year")), _big),
        (CubeSpec("brand_sales", _dims("brand", "n_name>r_name", "priority", "year")), _brand),
        (CubeSpec("orders_mix", _dims("segment", "n_name>r_name", "priority", "status", "year")), _orders),
        (CubeSpec("docs_volume", _dims("lang", "source", "len_bucket")), _docs),
        (CubeSpec("chat_volume", _dims("role", "turn", "len_bucket")), _chat),
        (CubeSpec("events_daily", _dims("event_type", "user_id", "day>week")), _daily),
        (CubeSpec("events_hourly", _dims("event_type", "hour", "day")), _hourly),
        (CubeSpec("docs_quality", _dims("quality", "toxic", "lang", "source")), _quality),
        (CubeSpec("pages_site", _dims("scheme", "host>suffix", "path")), _pages),
        (CubeSpec("vec_peaks", _dims("label", "peak")), _peaks),
        (CubeSpec("bench_len", _dims("len_bucket")), _bench),
    )
}
NAMES = tuple(_CUBES)


def cube(spark: SparkSession, sf_dir: str, name: str, support: str = "nonempty") -> Cube:
    """The named cube; ``support='dense'`` adds every combination of members with measure 0."""
    spec, facts = _CUBES[name]
    if support != spec.support:
        spec = CubeSpec(spec.name, spec.dimensions, support, spec.negatives)
    return build_cube(spec, facts(spark, sf_dir))


def ten_cells(spark: SparkSession, sf_dir: str) -> Cube:
    """Ten cells along one dimension, for the worked example: quantity sold by bands of five pieces a line."""
    n = F.col("l_quantity")
    facts = read(spark, sf_dir, "lineitem").where((n > 0) & (n <= 50)).select(F.ceil(n / 5).cast("int").alias("cell"), n.cast("long").alias("measure"))
    return build_cube(CubeSpec("ten_cell", _dims("cell")), facts)
