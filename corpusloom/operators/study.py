"""Human-study statistics from sufficient statistics, sampling from word distributions, and text measures."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corpusloom.operators.ranking import ranked


def group_stats(rows: DataFrame, group: str, value: str) -> DataFrame:
    return rows.groupBy(F.col(group).alias("grp")).agg(F.count(value).alias("n"), F.avg(value).alias("mean"), F.var_samp(value).alias("var"))


def t_test(rows: DataFrame, group: str, value: str, control: str, equal_var: bool = True) -> DataFrame:
    """grp, n, mean, var, t, df of each group against the control; only sufficient statistics are shuffled."""
    stats = group_stats(rows, group, value)
    c = stats.filter(F.col("grp") == control).select(F.col("n").alias("n0"), F.col("mean").alias("m0"), F.col("var").alias("v0"))
    both = stats.filter(F.col("grp") != control).join(F.broadcast(c))
    n, v, n0, v0 = (F.col(x) for x in ("n", "var", "n0", "v0"))
    if equal_var:
        pooled = ((n - 1) * v + (n0 - 1) * v0) / (n + n0 - 2)
        se, df = F.sqrt(pooled * (1 / n + 1 / n0)), (n + n0 - 2).cast("double")
    else:
        se = F.sqrt(v / n + v0 / n0)
        df = F.pow(v / n + v0 / n0, F.lit(2.0)) / (F.pow(v / n, F.lit(2.0)) / (n - 1) + F.pow(v0 / n0, F.lit(2.0)) / (n0 - 1))
    r = lambda c, name: F.round(c, 6).alias(name)
    return both.select("grp", "n", r(F.col("mean"), "mean"), r(v, "var"), r((F.col("mean") - F.col("m0")) / se, "t"), F.round(df, 4).alias("df"))


def t_tail(t: float, df: float) -> float:
    """Two-sided p value by the incomplete beta function (continued fraction)."""
    x = df / (df + t * t)
    a, b = df / 2, 0.5
    if x in (0.0, 1.0):
        return x
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log(1 - x))

    def fraction(a: float, b: float, x: float) -> float:
        c, d = 1.0, 1 - (a + b) * x / (a + 1)
        d = 1 / (d if abs(d) > 1e-300 else 1e-300)
        h = d
        for m in range(1, 500):
            for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
                d, c = 1 + num * d, 1 + num / c
                d = 1 / (d if abs(d) > 1e-300 else 1e-300)
                h *= d * c
            if abs(d * c - 1) < 1e-14:
                break
        return h

    return front * fraction(a, b, x) / a if x < (a + 1) / (a + b + 2) else 1 - front * fraction(b, a, 1 - x) / b


def with_p(tests: DataFrame) -> DataFrame:
    """The rows of ``t_test`` with their two-sided p value; one row a group, so Python sees few."""
    def tails(t: pd.Series, df: pd.Series) -> pd.Series:
        return pd.Series([None if pd.isna(x) or pd.isna(d) else t_tail(x, d) for x, d in zip(t, df, strict=True)], dtype="float64")

    return tests.withColumn("p", F.round(F.pandas_udf(tails, "double")("t", "df"), 6))


def log_line(rows: DataFrame, x: str, y: str, z: float | None = None) -> DataFrame:
    """size_, n, fit, lo, hi at each value of x: the least-squares line of y on ln x with the 95 % band of its mean.

    Only counts and sums by value of x are shuffled; the line comes from those.
    Values of x that are not above zero are left out.
    """
    z = Z95 if z is None else z
    lx, v = F.ln("size_"), F.col("y")
    by = rows.select(F.col(x).cast("double").alias("size_"), F.col(y).cast("double").alias("y")).filter("size_ > 0 AND y IS NOT NULL").groupBy("size_").agg(F.count(v).alias("n"), F.sum(v).alias("sy"), F.sum(v * v).alias("syy"))
    n = F.col("n")
    s = by.agg(F.sum(n).alias("m"), F.sum(n * lx).alias("sx"), F.sum(n * lx * lx).alias("sxx"), F.sum("sy").alias("ty"), F.sum("syy").alias("tyy"), F.sum(lx * F.col("sy")).alias("sxy"))
    s = s.withColumns({"cxx": F.expr("sxx - sx * sx / m"), "cxy": F.expr("sxy - sx * ty / m"), "cyy": F.expr("tyy - ty * ty / m")})
    s = s.withColumns({"slope": F.expr("cxy / nullif(cxx, 0)"), "s2": F.expr("(cyy - cxy * cxy / nullif(cxx, 0)) / nullif(m - 2, 0)")})
    fit = F.expr("ty / m + slope * (ln(size_) - sx / m)")
    half = F.expr(t_quantile_sql("nullif(m - 2, 0)", z)) * F.expr("sqrt(s2 * (1 / m + pow(ln(size_) - sx / m, 2) / cxx))")
    r = lambda c, name: F.round(c, 5).alias(name)
    return by.join(F.broadcast(s)).select("size_", "n", r(fit, "fit"), r(fit - half, "lo"), r(fit + half, "hi"))


#: Two-sided 95 % quantile of the normal distribution.
Z95 = 1.959963984540054


def t_quantile_sql(df: str, z: float = Z95) -> str:
    """SQL of the t quantile that belongs to the normal quantile z: the first four terms of its series in 1 / df, to 0.002 from five degrees of freedom on."""
    terms = [(z**3 + z) / 4, (5 * z**5 + 16 * z**3 + 3 * z) / 96, (3 * z**7 + 19 * z**5 + 17 * z**3 - 15 * z) / 384, (79 * z**9 + 776 * z**7 + 1482 * z**5 - 1920 * z**3 - 945 * z) / 92160]
    return f"({z!r}e0 + " + " + ".join(f"{c!r}e0 / pow({df}, {k})" for k, c in enumerate(terms, 1)) + ")"


def mean_ci(rows: DataFrame, group: str, value: str, z: float = Z95) -> DataFrame:
    """Mean with its interval from the t distribution; groups of one row have no interval."""
    s = group_stats(rows, group, value)
    half = F.when(F.col("n") > 1, F.expr(t_quantile_sql("(CASE WHEN n > 1 THEN n - 1 END)", z)) * F.sqrt(F.col("var") / F.col("n")))
    return s.select("grp", F.round("mean", 6).alias("mean"), F.round(F.col("mean") - half, 6).alias("lo"), F.round(F.col("mean") + half, 6).alias("hi"))


def nucleus(dist: DataFrame, p: float = 0.9, by: str = "lang", temperature: float = 1.0) -> DataFrame:
    """The most likely tokens whose mass before them is under p, renormalised.  dist: by, token, n.

    Counts have few different values, so mass runs over those; tokens are ranked only at the count where the nucleus ends.
    """
    weight = F.pow(F.col("n").cast("double"), F.lit(1 / temperature))
    levels = dist.groupBy(by, "n").agg(F.count(F.lit(1)).alias("k")).withColumn("total", F.sum(F.col("k") * weight).over(Window.partitionBy(by))).withColumn("share", weight / F.col("total"))
    down = Window.partitionBy(by).orderBy(F.desc("n")).rowsBetween(Window.unboundedPreceding, -1)
    before = F.coalesce(F.sum(F.col("k") * F.col("share")).over(down), F.lit(0.0))
    taken = levels.withColumn("before", before).filter(F.col("before") < p - 1e-12).withColumn("take", F.least("k", F.ceil((p - 1e-12 - F.col("before")) / F.col("share"))))
    edge = taken.groupBy(by).agg(F.min("n").alias("edge"), F.min_by("take", "n").alias("take"), F.min_by("k", "n").alias("k"), F.sum(F.col("take") * F.col("share")).alias("mass"), F.max("total").alias("total"))
    kept = dist.join(edge, by).filter("n >= edge").withColumn("share", weight / F.col("total"))
    part = ranked(kept.filter("n = edge AND take < k"), [by], [F.col("token")], "place").filter(F.col("place") <= F.col("take")).drop("place")
    return kept.filter("n > edge OR take = k").unionByName(part).select(by, "token", "n", "share", (F.col("share") / F.col("mass")).alias("prob"))


def unigram_loss(train: DataFrame, held_out: DataFrame, by: str = "corpus") -> DataFrame:
    """Nats a word of an add-one unigram model of the training words on held-out words.  Both sides: rows of (…, word)."""
    counts = train.groupBy("word").count()
    total = counts.agg(F.sum("count").alias("total"), F.count(F.lit(1)).alias("kinds"))
    words = held_out.groupBy(by, "word").agg(F.count(F.lit(1)).alias("n")).join(counts, "word", "left").join(F.broadcast(total))
    loss = -F.ln((F.coalesce("count", F.lit(0)) + 1) / (F.col("total") + F.col("kinds") + 1))
    return words.groupBy(by).agg(F.sum("n").alias("n_words"), F.round(F.sum(F.col("n") * loss) / F.sum("n"), 6).alias("nll"))
