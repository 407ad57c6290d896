"""Joins that Spark has no operator for: range joins and as-of joins, without nested loops."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def between_join(points: DataFrame, bands: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """Points with the bands that hold them (low <= at < high), by an equi-join on cells of `width`.

    A band enters each cell that it touches, so `width` should be about the bands' length.
    """
    p = points.withColumn("_cell", F.floor(F.col(at).cast("double") / width).cast("long"))
    first, last = F.floor(F.col(low).cast("double") / width).cast("long"), F.floor(F.col(high).cast("double") / width).cast("long")
    b = bands.withColumn("_cell", F.explode(F.sequence(first, last)))
    return p.join(b, "_cell").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("_cell")


def asof(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """Each left row with the right side's last `value` at or before it; one sort of the union, no pairs."""
    l = left.withColumn("_side", F.lit(1)).withColumn(value, F.lit(None).cast(right.schema[value].dataType))
    r = right.select(key, at, value, F.lit(0).alias("_side"))
    for c in l.columns:
        if c not in r.columns:
            r = r.withColumn(c, F.lit(None).cast(l.schema[c].dataType))
    w = Window.partitionBy(key).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    both = l.unionByName(r.select(*l.columns)).withColumn(value, F.last(F.when(F.col("_side") == 0, F.col(value)), ignorenulls=True).over(w))
    return both.where("_side = 1").drop("_side")


def rollup_quantiles(df: DataFrame, dims: list[str], column: str, eps: float, phis) -> DataFrame:
    """Quantiles of every prefix of `dims`: summaries of the finest groups, merged upwards, not rows."""
    import pandas as pd

    from ..summaries import band

    base = band.build(df, column, eps / 2, by=dims)
    schema = base.schema
    out = None
    def joiner(own: list[str]):
        def join(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
            state = band.merge([band._state(r) for r in rows.to_dict("records")], eps)
            row = dict(zip(own, key)) | {d: None for d in dims if d not in own} | band._row(state, "band_rollup")
            return pd.DataFrame([row], columns=schema.fieldNames())

        return join

    for k in range(len(dims), -1, -1):
        own = dims[:k]
        one = band.query(base.groupBy(*own).applyInPandas(joiner(own), schema), phis).withColumn("depth", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out
