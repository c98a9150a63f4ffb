"""Functions for the SQL front end: a distance, the nearest and the earliest center, a machine's radius and its centers."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from equicenter.functions.metrics import block
from equicenter.operators.traversal import farthest_first_block


def _rows(vec: pd.Series) -> np.ndarray:
    return np.stack(vec.to_numpy()).astype(float) if len(vec) else np.empty((0, 0))


def nearest_center(centers: np.ndarray, metric: str = "euclidean"):
    """Arrow UDF: index of the nearest of a few given centers."""

    @F.pandas_udf("int")
    def nearest(vec: pd.Series) -> pd.Series:
        return pd.Series(block(metric, _rows(vec), centers).argmin(1) if len(vec) else [], dtype="int32")

    return nearest


def earliest_center(centers: np.ndarray, reach: float, metric: str = "euclidean"):
    """Arrow UDF: index of the first center within reach, null if there is none."""

    @F.pandas_udf("int")
    def earliest(vec: pd.Series) -> pd.Series:
        near = block(metric, _rows(vec), centers) <= reach
        return pd.Series(np.where(near.any(1), near.argmax(1), -1)).astype("Int32").where(near.any(1))

    return earliest


def local_radius(k: int, metric: str = "euclidean"):
    """Grouped aggregate: radius of a machine's own k centers."""

    @F.pandas_udf("double")
    def radius(ids: pd.Series, vec: pd.Series) -> float:
        return float(farthest_first_block(_rows(vec), k, metric, ids.to_numpy()).radii[-1])

    return radius


class LocalCenters:
    """Table function over a partitioned table (part, id, vec, k): the partition's centers in order."""

    def __init__(self):
        self.part, self.k, self.ids, self.vec = None, 0, [], []

    def eval(self, row):
        self.part, self.k = row["part"], row["k"]
        self.ids.append(row["id"])
        self.vec.append(row["vec"])

    def terminate(self):
        if self.ids:
            ids = np.array(self.ids)
            for step, at in enumerate(farthest_first_block(np.array(self.vec, float), self.k, "euclidean", ids).picked):
                yield int(self.part), step, int(ids[at])


class GuessLadder:
    """Table function: rows of a ladder of guesses."""

    def eval(self, low: float, high: float, eps: float):
        from equicenter.operators.ladder import guess_ladder

        for i, g in enumerate(guess_ladder(low, high, eps)):
            yield i, float(g)


def register(spark: SparkSession) -> None:
    """Register l2(a, b), local_centers(TABLE(...)) and guess_ladder(low, high, eps)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION l2(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, x) -> s + x))")
    spark.udtf.register("local_centers", F.udtf(LocalCenters, returnType="part int, step int, center_id long"))
    spark.udtf.register("guess_ladder", F.udtf(GuessLadder, returnType="guess_ix int, guess double"))
