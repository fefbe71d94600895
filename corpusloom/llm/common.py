"""Small helpers shared by the operators of this subpackage."""

from __future__ import annotations

import gc
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from corpusloom.session import shared_folder as shared_dir
from corpusloom.session import ship, written

__all__ = ["arrow_batches", "ascii_lower", "dropped", "for_python", "released", "shared_dir", "u01", "written"]

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()
#: Raw bytes of text that one Arrow batch may hold before it is handed to Python.
ARROW_BATCH_BYTES = 8 << 20
ROWS, BYTES = "spark.sql.execution.arrow.maxRecordsPerBatch", "spark.sql.execution.arrow.maxBytesPerBatch"


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z and leave every other character alone."""
    return F.translate(c, UPPER, LOWER)


def u01(seed: int, *keys: Column) -> Column:
    """Uniform in (0, 1) that depends on the keys and the seed alone; a null key counts as empty.

    52 bits of an md5, so any engine and any partitioning give the same value.
    """
    text = F.concat_ws(":", *[F.coalesce(k.cast("string"), F.lit("")) for k in keys], F.lit(str(seed)))
    return (F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long") + F.lit(0.5)) / F.lit(float(1 << 52))


def for_python(spark: SparkSession) -> None:
    """Before Python runs on executors: the package is there, and Arrow batches are bounded by bytes as well as rows.

    The settings stay, as the frames that an operator returns run after it has returned.
    """
    ship(spark)
    spark.conf.set(ROWS, "1000")
    spark.conf.set(BYTES, str(ARROW_BATCH_BYTES))


@contextmanager
def arrow_batches(spark: SparkSession, rows: int) -> Iterator[None]:
    """The package is on the executors, and Arrow batches of steps written inside have so many rows at most."""
    ship(spark)
    before = {name: spark.conf.get(name, None) for name in (ROWS, BYTES)}
    spark.conf.set(ROWS, str(rows))
    spark.conf.set(BYTES, str(ARROW_BATCH_BYTES))
    try:
        yield
    finally:
        for name, value in before.items():
            spark.conf.unset(name) if value is None else spark.conf.set(name, value)


def dropped(df: DataFrame) -> None:
    """Delete a table that ``written`` made, once nothing needs it any more."""
    jvm = df.sparkSession._jvm
    for name in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(name)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def released(spark: SparkSession) -> None:
    """Let Spark's cleaner remove the shuffle files of finished steps now, not whenever the driver happens to collect garbage."""
    gc.collect()
    spark._jvm.System.gc()
