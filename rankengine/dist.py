"""Views of a distribution: cdf, interval masses, interquartile range, trimmed mean, Q-Q pairs, KS distance."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import exact
from .plans.store import written


def cdf(df: DataFrame, column: str, probes: list) -> DataFrame:
    """(x, F): the share of values that are at most x."""
    return exact.rank(df, column, probes).select("x", ((F.col("less") + F.col("equal")) / F.col("n")).alias("F"))


def pdf(df: DataFrame, column: str, edges: list) -> DataFrame:
    """(lo, hi, mass) of the half-open intervals between neighbouring edges."""
    w = Window.partitionBy(F.lit(0)).orderBy("x")  # the edges, not the data
    r = exact.rank(df, column, edges).withColumn("hi", F.lead("x").over(w)).withColumn("next", F.lead("less").over(w))
    return r.where("hi is not null").select(F.col("x").alias("lo"), "hi", ((F.col("next") - F.col("less")) / F.col("n")).alias("mass"))


def iqr(df: DataFrame, column: str, by: list[str] | None = None) -> DataFrame:
    q = exact.by_counts(df, column, ["0.25", "0.75"], by=by)
    return q.groupBy(*(by or [])).agg((F.max(F.when(F.col("phi") > 0.5, F.col("value"))) - F.max(F.when(F.col("phi") < 0.5, F.col("value")))).alias("iqr"))


def trimmed_mean(df: DataFrame, column: str, share: float = 0.05) -> DataFrame:
    """Mean of the values between the quantiles `share` and 1 - `share`, both included."""
    q = exact.by_counts(df, column, [str(share), str(1 - share)])
    bounds = q.agg(F.min("value").alias("low"), F.max("value").alias("high"))
    return df.where(F.col(column).isNotNull()).join(F.broadcast(bounds), (F.col(column) >= F.col("low")) & (F.col(column) <= F.col("high"))).agg(F.avg(column).alias("trimmed_mean"))


def qq(a: DataFrame, b: DataFrame, column: str, phis) -> DataFrame:
    """(phi, a, b): equal quantiles of two sets."""
    x = exact.by_counts(a, column, phis).withColumnRenamed("value", "a")
    y = exact.by_counts(b, column, phis).withColumnRenamed("value", "b")
    return x.join(y, "phi")


def ks(df: DataFrame, column: str, is_first: Column) -> DataFrame:
    """(ks): the largest distance of the two cdfs; prefix counts inside ranges and over range totals."""
    v = df.where(F.col(column).isNotNull()).groupBy(F.col(column).alias("v")).agg(F.count(F.when(is_first, 1)).alias("a"), F.count(F.when(~is_first, 1)).alias("b"))
    v = written(v, "counts")
    parts = min(4096, v.count() // exact.RANGE_ROWS + 1)
    dealt = v.withColumn("range", exact.locate(F.col("v"), exact._bounds(v, "v", parts)))
    totals = dealt.groupBy("range").agg(F.sum("a").alias("ta"), F.sum("b").alias("tb"))
    w = Window.partitionBy(F.lit(0))  # the ranges, not the data
    totals = totals.select("range", (F.sum("ta").over(w.orderBy("range")) - F.col("ta")).alias("ba"), (F.sum("tb").over(w.orderBy("range")) - F.col("tb")).alias("bb"), F.sum("ta").over(w).alias("na"), F.sum("tb").over(w).alias("nb"))
    inner = Window.partitionBy("range").orderBy("v")
    upto = dealt.select("range", F.sum("a").over(inner).alias("sa"), F.sum("b").over(inner).alias("sb")).join(F.broadcast(totals), "range")
    return upto.agg(F.max(F.abs((F.col("sa") + F.col("ba")) / F.col("na") - (F.col("sb") + F.col("bb")) / F.col("nb"))).alias("ks"))


def histogram(df: DataFrame, column: str, low: float, width: float) -> DataFrame:
    """(bin, cnt) of equal-width bins from `low`."""
    return df.where(F.col(column).isNotNull()).groupBy(F.floor((F.col(column) - F.lit(low)) / F.lit(width)).cast("long").alias("bin")).agg(F.count("*").alias("cnt"))
