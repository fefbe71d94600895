"""Joins that Spark has no operator for: as-of by union and window, and salting for skewed keys."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def last_before(left: DataFrame, right: DataFrame, key: str, ts: str, values: list[str]) -> DataFrame:
    """Each left row with the values of the last right row of its key at or before its time (null without one).

    One shuffle and one sort; linear in both sides however many rows a key has.
    """
    both = left.withColumns({v: F.lit(None).cast(right.schema[v].dataType) for v in values} | {"__left": F.lit(1)}).unionByName(right.select(key, ts, *values).withColumn("__left", F.lit(0)), allowMissingColumns=True)
    upto = Window.partitionBy(key).orderBy(ts, "__left").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumns({v: F.last(v, ignorenulls=True).over(upto) for v in values}).filter("__left = 1").drop("__left")


def salted_join(big: DataFrame, small: DataFrame, key: str, salts: int) -> DataFrame:
    """Inner join whose hot keys are spread over ``salts`` parts; the small side is repeated for each."""
    left = big.withColumn("__salt", F.pmod(F.xxhash64(*big.columns), F.lit(salts)))
    right = small.withColumn("__salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salts - 1).cast("long"))))
    return left.join(right.hint("shuffle_hash"), [key, "__salt"]).drop("__salt")
