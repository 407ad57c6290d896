"""SQL functions: grouped quantile aggregates and a table function."""

from __future__ import annotations

from decimal import Decimal

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F


def band_quantile(phi, eps: float = 0.01):
    """A grouped aggregate over a double column, for groups that fit one task; larger ones take `band.build(by=...)`."""
    from ..summaries import band

    @F.pandas_udf("double")
    def quantile(values: pd.Series) -> float:
        clean = values.dropna().to_numpy(np.float64)
        return float(band.summarize(clean, eps).query([Decimal(str(phi))])[0]) if len(clean) else None

    return quantile


def halving_quantile(phi, eps: float = 0.01, seed: int = 1):
    from ..summaries import sampled

    @F.pandas_udf("double")
    def quantile(values: pd.Series) -> float:
        clean = values.dropna().to_numpy(np.float64)
        return float(sampled.summarize(clean, eps, "halving", seed).weighted().query([Decimal(str(phi))], len(clean))[0]) if len(clean) else None

    return quantile


def register(spark: SparkSession, eps: float = 0.01) -> None:
    """`band_median(x)`, `halving_median(x)` and the table function `quantile_table(TABLE(t) PARTITION BY k, column[, k])`."""
    spark.udf.register("band_median", band_quantile("0.5", eps))
    spark.udf.register("halving_median", halving_quantile("0.5", eps))
    spark.udtf.register("quantile_table", quantile_table(eps))


def quantile_table(eps: float = 0.01):
    from pyspark.sql.functions import udtf

    from ..summaries import band

    class QuantileTable:
        """Rows (part, phi, value) of the quartiles of a partition's column; `label` names a column to tell partitions apart."""

        def __init__(self):
            self.buffer: list[float] = []
            self.part = None
            self.state = band.Band(eps, values=np.empty(0, np.float64))

        def eval(self, row, column: str, label: str | None = None):
            if label and self.part is None and row[label] is not None:
                self.part = str(row[label])
            if row[column] is not None:
                self.buffer.append(float(row[column]))
            if len(self.buffer) >= 4096:
                self._flush()

        def _flush(self):
            self.state.insert_batch(np.array(self.buffer))
            self.buffer = []

        def terminate(self):
            self._flush()
            for phi, v in zip(("0.25", "0.5", "0.75"), self.state.query(["0.25", "0.5", "0.75"])):
                if v is not None:
                    yield self.part, float(phi), float(v)

    return udtf(QuantileTable, returnType="part string, phi double, value double")
