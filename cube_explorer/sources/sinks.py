"""Where profiles, models and answers go."""

from __future__ import annotations

from pyspark.sql import DataFrame


def parquet(df: DataFrame, path: str, by: tuple[str, ...] = ("cube_id", "user_id")) -> None:
    """Partitioned Parquet; only the partitions that ``df`` holds are replaced."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*by).parquet(path)


def answers(df: DataFrame, path: str, form: str = "json") -> None:
    df.write.mode("overwrite").format(form).options(header=True).save(path)


def bucketed(df: DataFrame, name: str, buckets: int, *keys: str) -> None:
    """A table bucketed and sorted by ``keys``: later joins and aggregates on them need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
