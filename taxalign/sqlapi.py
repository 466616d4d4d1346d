"""SQL surface: relations as temporary views, and the methods' formulas as SQL functions."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from taxalign.baselines.jaro_winkler import jaro_winkler
from taxalign.evidence.positive import PATTERNS


def register_views(spark: SparkSession, **relations: DataFrame) -> None:
    """``claim``, ``edge``, ``bag``, ``catpair`` or any other relation by its keyword."""
    for name, df in relations.items():
        df.createOrReplaceTempView(name)


def _noisy(a: pd.Series) -> float:
    return float(1 - (1 - a.fillna(0)).prod())


def register_functions(spark: SparkSession) -> None:
    """``count_weight(t)``, ``jaro_winkler(a, b)``, the aggregate ``noisy_or_agg(a)`` and the table function ``extract_claims(text)``.

    The first is a SQL expression; the aggregate shows the same as ``1 - product(1 - a)``.
    """
    spark.sql("create or replace temporary function count_weight(t bigint) returns double return if(t <= 0, 0D, 1D / (1D + exp(1D - t)))")

    def score(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else jaro_winkler(x, y) for x, y in zip(a, b, strict=True)], dtype="float64")

    spark.udf.register("jaro_winkler", F.pandas_udf(score, DoubleType()))
    spark.udf.register("noisy_or_agg", F.pandas_udf(_noisy, DoubleType(), F.PandasUDFType.GROUPED_AGG))

    class ExtractClaims:
        def eval(self, text: str):
            for name, pattern in PATTERNS.items():
                for m in re.finditer(pattern, text or ""):
                    yield m.group(1).strip(), m.group(2).strip(), name

    spark.udtf.register("extract_claims", F.udtf(ExtractClaims, returnType="x string, y string, pattern string"))
