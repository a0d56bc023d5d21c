"""Table functions: walks and view specifications as rows, for SQL and lateral joins."""

from __future__ import annotations

import json
import random
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="step int, shown string, gone string")
class WalkViews:
    """A walk over dimensions: at each step the two shown and the one that went; the same for a seed."""

    def eval(self, dimensions: str, seed: int, steps: int) -> Iterator[tuple]:
        r, names = random.Random(seed), dimensions.split(",")
        shown: list[str] = []
        for step in range(steps):
            free = [d for d in names if d not in shown]
            if not free:
                return
            gone = shown.pop(r.randrange(len(shown))) if len(shown) >= 2 else None
            shown.append(r.choice(free))
            yield step, "*".join(sorted(shown)), gone


@udtf(returnType="part string, level string, member string")
class ExpandView:
    """The shown and pinned levels of a saved view."""

    def eval(self, spec: str) -> Iterator[tuple]:
        x = json.loads(spec)
        for level in x["shown"]:
            yield "shown", level, None
        for level, member in x["pins"]:
            yield "pin", level, str(member)


def register(spark: SparkSession) -> None:
    spark.udtf.register("walk_views", WalkViews)
    spark.udtf.register("expand_view", ExpandView)
