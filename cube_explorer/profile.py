"""What a user has seen: profiles from visit logs, saved, loaded, forgotten and faded."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .operators.cube import Cube
from .operators.scaling import Model, fit_factors, fit_regions
from .operators import regions
from .sources import sinks
from .spec import ViewSpec

#: A view counts as visited when looked at for so long, or when marked.
MIN_DWELL_S = 600
MARK = "purchase"


def dwell(events: DataFrame, min_dwell: int = MIN_DWELL_S, mark: str = MARK) -> DataFrame:
    """``user_id, event_id, dwell_s, marked, visited``: how long each look lasted, up to the user's next event; one sort a user."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    seconds = F.unix_timestamp(F.lead("ts").over(w).cast("timestamp")) - F.unix_timestamp(F.col("ts").cast("timestamp"))
    out = events.select("user_id", "event_id", "ts", seconds.alias("dwell_s"), (F.col("event_type") == mark).alias("marked"))
    return out.select("user_id", "event_id", "dwell_s", "marked", (F.col("marked") | F.coalesce(F.col("dwell_s") >= min_dwell, F.lit(False))).alias("visited"))


@dataclass
class Profile:
    cube_id: str
    user_id: int
    views: list[ViewSpec] = field(default_factory=list)
    weights: dict[str, float] = field(default_factory=dict)  # of faded views

    def forget(self, view: ViewSpec) -> Profile:
        """Without a view; the model is fitted again from the rest."""
        return Profile(self.cube_id, self.user_id, [v for v in self.views if v != view], dict(self.weights))

    def fade(self, age: dict[ViewSpec, float], half_life: float) -> Profile:
        """Views count half as much after each half life: their log factors are scaled by the weight."""
        return Profile(self.cube_id, self.user_id, list(self.views), {v.to_json(): 0.5 ** (age.get(v, 0.0) / half_life) for v in self.views})

    def model(self, cube: Cube, tol: float = 1e-6) -> Model:
        store = regions.of_views(cube, self.views)
        full = fit_regions(store.rows, self.views, tol)
        if not self.weights:
            return full
        # each view's own factors count as much as its weight says, then the total is met again
        fitted, off = fit_factors(store.rows, self.views, tol)
        order = [ViewSpec(), *(v for v in self.views if v != ViewSpec())]
        log = F.lit(0.0)
        for i, v in enumerate(order):
            w = self.weights.get(v.to_json(), 1.0)
            log = log + F.col(f"_f{i}") * w if w else log
        faded = fitted.withColumn("expected", F.col("_base") * F.exp(log))
        scale = faded.agg((F.sum("actual") / F.sum(F.col("expected") * F.col("n_cells"))).alias("_s"))
        return Model("regions", faded.crossJoin(F.broadcast(scale)).withColumn("expected", F.col("expected") * F.col("_s")).select(*store.rows.columns), off, full.counters)

    def save(self, spark: SparkSession, path: str, model: Model | None = None) -> None:
        """The list of views, and the regions with their expectations; only this cube's and user's partitions are replaced."""
        rows = [(self.cube_id, self.user_id, i, v.to_json(), self.weights.get(v.to_json())) for i, v in enumerate(self.views)]
        schema = "cube_id string, user_id long, seq int, view string, weight double"
        sinks.parquet(spark.createDataFrame(rows, schema), f"{path}/views")
        if model is not None:
            sinks.parquet(model.store.withColumns({"cube_id": F.lit(self.cube_id), "user_id": F.lit(self.user_id).cast("long")}), f"{path}/regions")

    @staticmethod
    def load(spark: SparkSession, path: str, cube_id: str, user_id: int) -> Profile:
        rows = spark.read.parquet(f"{path}/views").where((F.col("cube_id") == cube_id) & (F.col("user_id") == user_id)).orderBy("seq").collect()
        return Profile(cube_id, user_id, [ViewSpec.from_json(r["view"]) for r in rows], {r["view"]: r["weight"] for r in rows if r["weight"] is not None})

    @staticmethod
    def resume(spark: SparkSession, path: str, cube_id: str, user_id: int) -> tuple[Profile, Model]:
        """The profile with its saved expectations: nothing is fitted again at login."""
        own = Profile.load(spark, path, cube_id, user_id)
        store = spark.read.parquet(f"{path}/regions").where((F.col("cube_id") == cube_id) & (F.col("user_id") == user_id)).drop("cube_id", "user_id")
        return own, Model("regions", store)

    def __repr__(self) -> str:
        return json.dumps({"cube": self.cube_id, "user": self.user_id, "views": len(self.views)})
