"""Cost and accuracy measures: space, time, rank errors and guarantees."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import exact

BYTES_PER_WORD = 4


def space(summary: DataFrame) -> DataFrame:
    """(algo, eps, n, bytes): 4 bytes for each element, counter and pointer, at the largest size reached."""
    words = "peak_words" if "peak_words" in summary.columns else "words"
    return summary.select("algo", "eps", "n", (F.col(words) * BYTES_PER_WORD).alias("bytes"))


def rank_error(df: DataFrame, column: str, answers: DataFrame, weight: str | None = None) -> DataFrame:
    """The answers (phi, value) with less, equal and err.

    err is the distance of phi * n from the ranks that the value takes, [less, less + equal - 1],
    or from `less` alone for a value that doesn't occur, as a share of n.
    """
    rows = answers.collect()  # one for each fraction; from here on they are literals, or the summary would be built again
    answers = answers.sparkSession.createDataFrame(rows, answers.schema)
    ranks = exact.rank(df, column, [r["value"] for r in rows if r["value"] is not None], weight)
    joined = answers.join(F.broadcast(ranks), answers["value"] == ranks["x"]).drop("x")
    target = F.col("phi").cast("double") * F.col("n")
    last = F.greatest(F.col("less"), F.col("less") + F.col("equal") - 1)
    return joined.withColumn("err", F.greatest(F.col("less") - target, target - last, F.lit(0.0)) / F.col("n"))


def max_error(errors: DataFrame, *by: str) -> DataFrame:
    return errors.groupBy(*by).agg(F.max("err").alias("max_err"))


def avg_error(errors: DataFrame, *by: str) -> DataFrame:
    return errors.groupBy(*by).agg(F.avg("err").alias("avg_err"))


def guarantee(errors: DataFrame, eps: float, *by: str) -> DataFrame:
    """Whether every answer is within eps; a hair of rounding is allowed."""
    return errors.groupBy(*by).agg((F.max("err") <= eps * (1 + 1e-9)).alias("ok"))


def repeat(run, seeds) -> DataFrame:
    """Answers or errors of a randomized method for several seeds, with a column `seed`."""
    out = None
    for s in seeds:
        one = run(s).withColumn("seed", F.lit(s))
        out = one if out is None else out.unionByName(one)
    return out


def relative(errors: DataFrame, base: DataFrame) -> DataFrame:
    """Average error of one method over that of another."""
    return avg_error(errors).crossJoin(avg_error(base).withColumnRenamed("avg_err", "base_err")).select((F.col("avg_err") / F.col("base_err")).alias("rel_err"))


def update_time(df: DataFrame, n: int) -> float:
    """Mean seconds for each element: the wall time of computing a frame, without keeping it."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - began) / max(1, n)


def throughput(df: DataFrame, n: int) -> float:
    return 1.0 / update_time(df, n)


def max_batch_ms(progress: list) -> int:
    """The longest pause of a stream: the largest batch duration of its progress reports."""
    return max((p["batchDuration"] if isinstance(p, dict) else p.batchDuration for p in progress), default=0)
