"""Functions beside the built-in ones: a table function, group functions, and sketches that merge."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StringType, StructType
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult


class WordGrams:
    """word_grams(text, n): one row (place, gram) for each n-gram of white-space words; null text or n below 1 gives none."""

    @staticmethod
    def analyze(text: AnalyzeArgument, n: AnalyzeArgument) -> AnalyzeResult:
        return AnalyzeResult(StructType().add("place", IntegerType()).add("gram", StringType()))

    def eval(self, text: str, n: int) -> Iterator[tuple[int, str]]:
        words = (text or "").split()
        if n is not None and n > 0:
            for i in range(len(words) - n + 1):
                yield i, " ".join(words[i : i + n])


def register_tables(spark: SparkSession) -> None:
    spark.udtf.register("word_grams", F.udtf(WordGrams))


def median_deviation(values: Column) -> Column:
    """Median absolute deviation of a group, which one task holds: for groups of bounded size."""

    def mad(v: pd.Series) -> float:
        v = v.dropna().to_numpy("float64")
        return float(np.median(np.abs(v - np.median(v)))) if len(v) else None

    mad.__annotations__ = {"v": pd.Series, "return": float}
    return F.pandas_udf(mad, "double")(values)


def least_of_each(signature: Column, k: int) -> Column:
    """Aggregate: the element-wise least of signatures of k numbers, as sets' MinHash signatures merge.  Partial before the shuffle."""
    return F.array(*[F.min(F.get(signature, F.lit(i))) for i in range(k)])


def gap_to_partner(left: DataFrame, right: DataFrame, key: str, value: str) -> DataFrame:
    """key, gap: difference of a value's means in two tables, group by group (cogrouped); a key of one side only has none."""
    schema = f"{key} {dict(left.dtypes)[key]}, gap double"

    def gap(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        one = a if len(a) else b
        both = len(a) and len(b)
        return pd.DataFrame({key: one[key].iloc[:1], "gap": [float(a[value].mean() - b[value].mean()) if both else None]})

    return left.groupBy(key).cogroup(right.groupBy(key)).applyInPandas(gap, schema)
