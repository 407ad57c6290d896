"""Choices between equivalent plans by counts that are cheap to get."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..dyadic import sketch as dyadic


def counters(updates: DataFrame, sketch: dyadic.Sketch, item: str = "item", delta: str | None = None) -> DataFrame:
    """Compact first where items repeat, else the array kernel: both give equal counters."""
    seen = updates.agg(F.count(item).alias("n"), F.approx_count_distinct(item).alias("distinct")).first()
    if seen["distinct"] * 2 <= seen["n"] or sketch.kind == "subset":
        return dyadic.build(updates, sketch, item, delta)
    return dyadic.build_arrow(updates, sketch, item, delta)


def summarise_below(fact: DataFrame, dim: DataFrame, key: str, label: str, column: str, eps: float) -> DataFrame:
    """Summaries by a dimension's label without shuffling the fact rows to it: by key first, merged by label after."""
    import pandas as pd

    from ..summaries import band

    by_key = band.build(fact, column, eps / 2, by=[key])
    labelled = by_key.join(dim.select(key, label), key)
    schema = band.build(fact.limit(0).withColumn(label, F.lit("")), column, eps, by=[label]).schema

    def join(k: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        state = band.merge([band._state(r) for r in rows.to_dict("records")], eps)
        return pd.DataFrame([{label: k[0]} | band._row(state, "band_batch")], columns=schema.fieldNames())

    return labelled.groupBy(label).applyInPandas(join, schema)
