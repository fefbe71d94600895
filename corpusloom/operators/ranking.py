"""Ranks over more rows than one task should hold."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corpusloom.session import written


def ranked(rows: DataFrame, by: list[str], order: list, name: str = "rank") -> DataFrame:
    """Rows with their place from 1 within ``by`` in the given order, which must be total.

    A range sort, written once, gives each row a partition; counts of the
    partitions give offsets, and a window runs inside a partition only.
    """
    parts = written(rows.orderBy(*by, *order).withColumn("__part", F.spark_partition_id()), "ranked")
    earlier = Window.partitionBy(*by).orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = parts.groupBy(*by, "__part").agg(F.count(F.lit(1)).alias("__n")).withColumn("__base", F.coalesce(F.sum("__n").over(earlier), F.lit(0))).drop("__n")
    place = F.row_number().over(Window.partitionBy(*by, "__part").orderBy(*order))
    return parts.withColumn(name, place).join(offsets, [*by, "__part"]).withColumn(name, F.col("__base") + F.col(name)).drop("__part", "__base")


def best(scored: DataFrame, n: int, bins: int = 1 << 16) -> DataFrame:
    """The n rows of highest score (0 to 1), ties by doc_id.  A histogram finds the bin where the n-th row lies; only that bin is ranked."""
    rows = scored.withColumn("__bin", F.floor(F.col("score") * bins))
    above = Window.orderBy(F.desc("__bin")).rowsBetween(Window.unboundedPreceding, -1)
    hist = rows.groupBy("__bin").agg(F.count(F.lit(1)).alias("__n")).withColumn("before", F.coalesce(F.sum("__n").over(above), F.lit(0)))
    edge = hist.filter(F.col("before") < n).agg(F.min("__bin").alias("bin"), F.max("before").alias("before")).first()
    if edge["bin"] is None:
        return rows.drop("__bin").limit(0)
    whole = rows.filter(F.col("__bin") > edge["bin"]).drop("__bin")
    part = ranked(rows.filter(F.col("__bin") == edge["bin"]).drop("__bin"), [], [F.desc("score"), F.col("doc_id")], "__place").filter(F.col("__place") <= n - edge["before"])
    return whole.unionByName(part.drop("__place"))
