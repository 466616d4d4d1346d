"""A threshold per class from the distribution of its dot products with all classes."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from taxalign.category.similarity import dot

RULES = ("steepest", "knee", "tail")


def dot_moments(va: DataFrame, vb: DataFrame) -> DataFrame:
    """``c1, mean, var`` of the dot products of a class with every class of ``vb``, zeros included.

    Zero products are never made: sums run over shared attributes, the count is that of classes.
    """
    n = vb.select("cat_id").distinct().agg(F.count(F.lit(1)).alias("n"))
    sums = dot(va, vb).groupBy("c1").agg(F.sum("dot").alias("s"), F.sum(F.col("dot") * F.col("dot")).alias("q"))
    every = va.select(F.col("cat_id").alias("c1")).distinct().join(sums, "c1", "left").crossJoin(F.broadcast(n))  # one row
    mean = F.coalesce("s", F.lit(0.0)) / F.col("n")
    return every.select("c1", mean.alias("mean"), (F.coalesce("q", F.lit(0.0)) / F.col("n") - mean * mean).alias("var"))


def fit_ig(moments: DataFrame) -> DataFrame:
    """``c1, mean, var, shape, mode`` of an inverse Gaussian with these moments; null where there is none."""
    ok = (F.col("mean") > 0) & (F.col("var") > 1e-15)
    shape = F.when(ok, F.pow("mean", F.lit(3.0)) / F.col("var"))
    ratio = 1.5 * F.col("mean") / shape
    mode = F.col("mean") * (F.sqrt(1 + ratio * ratio) - ratio)
    return moments.select("c1", "mean", "var", shape.alias("shape"), mode.alias("mode"))


def density(x: np.ndarray, mean: float, shape: float) -> np.ndarray:
    return np.sqrt(shape / (2 * np.pi * x**3)) * np.exp(-shape * (x - mean) ** 2 / (2 * mean**2 * x))


def survival(x: np.ndarray, mean: float, shape: float) -> np.ndarray:
    cdf = np.vectorize(lambda z: 0.5 * math.erfc(-z / math.sqrt(2)))
    root = np.sqrt(shape / x)
    tail = np.exp(np.minimum(2 * shape / mean + np.log(np.maximum(cdf(-root * (x / mean + 1)), 1e-300)), 0))
    return np.clip(1 - cdf(root * (x / mean - 1)) - tail, 0, 1)


def threshold(mean: float, shape: float, mode: float, rule: str, alpha: float, grid: int) -> float:
    """Where the density changes: its steepest fall, the point farthest from its chord, or a tail of ``alpha``."""
    sd = math.sqrt(mean**3 / shape)
    x = np.linspace(mode, mean + 6 * sd, grid)
    if rule == "tail":
        below = np.flatnonzero(survival(x, mean, shape) <= alpha)
        return float(x[below[0]] if len(below) else x[-1])
    y = density(x, mean, shape)
    if rule == "steepest":
        return float(x[1:][np.argmin(np.diff(y))])
    if rule == "knee":
        return float(x[np.argmax(y[0] * (1 - (x - x[0]) / (x[-1] - x[0])) - y)])
    raise ValueError(f"rule must be one of {RULES}")


def pick_threshold(fit: DataFrame, rule: str = "steepest", alpha: float = 0.05, grid: int = 2000) -> DataFrame:
    """``c1, t, reason``: one threshold per fitted class, null with a reason where no fit exists."""

    @F.pandas_udf("double")
    def pick(mean: pd.Series, shape: pd.Series, mode: pd.Series) -> pd.Series:
        rows = zip(mean, shape, mode, strict=True)
        return pd.Series([None if s is None or np.isnan(s) else threshold(m, s, o, rule, alpha, grid) for m, s, o in rows], dtype="float64")

    reason = F.when(F.col("mean") <= 0, "no shared attribute").when(F.col("shape").isNull(), "constant").otherwise(rule)
    t = F.when(F.col("shape").isNotNull(), pick("mean", "shape", "mode"))
    return fit.select("c1", t.alias("t"), reason.alias("reason"))
