"""Distances and similarities: Column expressions (double arithmetic) and the numpy block forms."""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

DISTANCES = ("l2", "l1", "linf", "lp")
SIMILARITIES = ("cosine", "dot")


def _zip_sum(a, b, term) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: term(x.cast("double"), y.cast("double"))), F.lit(0.0), lambda s, x: s + x)


def l2(a, b) -> Column:
    return F.sqrt(_zip_sum(a, b, lambda x, y: (x - y) * (x - y)))


def lp(a, b, p: float) -> Column:
    """Minkowski distance; p may be infinity."""
    if p == float("inf"):
        return F.array_max(F.zip_with(a, b, lambda x, y: F.abs(x.cast("double") - y.cast("double"))))
    return F.pow(_zip_sum(a, b, lambda x, y: F.pow(F.abs(x - y), F.lit(float(p)))), F.lit(1.0 / p))


def dot(a, b) -> Column:
    return _zip_sum(a, b, lambda x, y: x * y)


def cosine(a, b) -> Column:
    return dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def jaccard(a, b) -> Column:
    return F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b))


def normalise(df: DataFrame, vec: str = "vec") -> DataFrame:
    """Unit vectors; rows with a zero vector are left out, as no angle is defined for them."""
    norm = F.sqrt(dot(vec, vec))
    return df.where(norm > 0).withColumn(vec, F.transform(F.col(vec), lambda x: x.cast("double") / norm))


def cosine_threshold_to_l2(t: float) -> float:
    """On unit vectors, cosine above t is distance below this."""
    return float(np.sqrt(max(0.0, 2 - 2 * t)))


def block(metric: str, x: np.ndarray, q: np.ndarray, p: float = 2.0) -> np.ndarray:
    """Value of the metric for every row of ``q`` (first axis) and of ``x``."""
    if metric == "dot":
        return q @ x.T
    if metric == "cosine":
        with np.errstate(divide="ignore", invalid="ignore"):
            return (q @ x.T) / np.linalg.norm(q, axis=1)[:, None] / np.linalg.norm(x, axis=1)
    if metric == "l2":
        return np.sqrt(np.maximum((q * q).sum(1)[:, None] + (x * x).sum(1) - 2 * (q @ x.T), 0))
    out = np.empty((len(q), len(x)))
    for i, row in enumerate(q):
        d = np.abs(x - row)
        out[i] = d.max(1) if metric == "linf" else d.sum(1) if metric == "l1" else (d**p).sum(1) ** (1 / p)
    return out


def exact(metric: str, a: np.ndarray, b: np.ndarray, p: float = 2.0) -> np.ndarray:
    """Value of the metric for rows of equal place; no cancellation, unlike the block form of l2."""
    if metric == "l2":
        return np.sqrt(((a - b) ** 2).sum(1))
    if metric == "dot":
        return (a * b).sum(1)
    if metric == "cosine":
        return (a * b).sum(1) / np.sqrt((a * a).sum(1)) / np.sqrt((b * b).sum(1))
    d = np.abs(a - b)
    return d.max(1) if metric == "linf" else d.sum(1) if metric == "l1" else (d**p).sum(1) ** (1 / p)


def register(spark: SparkSession) -> None:
    """vec_l2, vec_cosine, vec_dot, vec_lp and set_jaccard for SQL, as Arrow functions."""
    def pairwise(metric):
        def f(a: pd.Series, b: pd.Series) -> pd.Series:
            return pd.Series(exact(metric, np.stack(a).astype(float), np.stack(b).astype(float)) if len(a) else [], dtype=float)

        return F.pandas_udf(f, T.DoubleType())

    def power(a: pd.Series, b: pd.Series, p: pd.Series) -> pd.Series:
        return pd.Series([float(exact("lp", np.array([x], float), np.array([y], float), r)[0]) for x, y, r in zip(a, b, p)], dtype=float)

    def sets(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([len(set(x) & set(y)) / max(1, len(set(x) | set(y))) for x, y in zip(a, b)], dtype=float)

    for name in ("l2", "cosine", "dot"):
        spark.udf.register(f"vec_{name}", pairwise(name))
    spark.udf.register("vec_lp", F.pandas_udf(power, T.DoubleType()))
    spark.udf.register("set_jaccard", F.pandas_udf(sets, T.DoubleType()))


def l2_norm(a) -> Column:
    return F.sqrt(F.aggregate(F.transform(a, lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda s, x: s + x))


def register_aggregates(spark: SparkSession) -> None:
    """vec_mean for SQL: the mean of a group's vectors, which must fit one task; long groups do better by position and avg."""
    def mean(v: pd.Series) -> list:
        return np.stack(v).astype(float).mean(axis=0).tolist()

    mean.__annotations__ = {"v": pd.Series, "return": float}
    spark.udf.register("vec_mean", F.pandas_udf(mean, T.ArrayType(T.DoubleType()), F.PandasUDFType.GROUPED_AGG))


class SimilaritySearch:
    """Rows (part, obj_id, vec) of one partition: the ``k`` nearest to ``query`` by L2, ties by id."""

    def __init__(self):
        self.best: list[tuple[float, int, int]] = []

    def eval(self, row, query, k):
        d = float(np.sqrt(((np.asarray(row["vec"], float) - np.asarray(query, float)) ** 2).sum()))
        key = (-d, -row["obj_id"], row["part"])
        if len(self.best) < k:
            heapq.heappush(self.best, key)
        elif k:
            heapq.heappushpop(self.best, key)

    def terminate(self):
        for d, i, part in sorted(self.best, reverse=True):
            yield part, -i, -d


def register_table_functions(spark: SparkSession) -> None:
    """similarity_search(TABLE(t) PARTITION BY (part), query, k) for SQL; memory holds k rows a partition."""
    spark.udtf.register("similarity_search", F.udtf(SimilaritySearch, returnType="part long, obj_id long, dist double"))
