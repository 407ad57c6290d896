"""The experiments: data streams, error and space sweeps, tuning of the sketches, comparisons."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import measure
from .api import COMPARISON, SAMPLED, TURNSTILE, quantiles
from .blue import solve as blue
from .domain import STREAMS, Domain, grid
from .dyadic import hashing
from .dyadic import sketch as dyadic
from .sources import io
from .summaries import band, digest, sampled

INSERT_ONLY = ("band_batch", "band_heap", "band_theory", "halving", "collapse", "tree_digest")
UNIFORM = (2862933555, 3037000493)  # fixed coefficients of the synthetic streams


def stream(spark: SparkSession, folder: str, name: str) -> tuple[DataFrame, Domain]:
    """(item) of one of the columns in its code, and the universe of the codes: the listed one, wider if values need it."""
    table, column, domain = STREAMS[name]
    rows = io.table(spark, folder, table)
    domain = domain.fitting(rows, column)
    return domain.checked(rows, column).select("item"), Domain("integer", domain.log_u)


def _linear(x: str, k: int) -> str:
    """One of several fixed linear hashes of a row number, below the prime."""
    a, b = UNIFORM[0] + 7919 * k, UNIFORM[1] + 104729 * k
    return f"(({hashing.times(str(a), x)}) + {b % hashing.PRIME}) % {hashing.PRIME}"


def uniform_sql(x: str, log_u: int) -> str:
    return f"({_linear(x, 0)}) % {1 << log_u}"


def normal_sql(x: str, log_u: int, per_mille: int) -> str:
    """Twelve summed uniforms around the middle, scaled to a deviation of so many thousandths of the universe.

    What lies beyond an end wraps around, so that no value piles up there.
    """
    u = 1 << log_u
    total = " + ".join(f"(({_linear(x, k)}) % 65536)" for k in range(1, 13))
    return f"(({(u // 2 + 8 * u) * 65536} + (({total}) - 393216) * {u * per_mille // 1000}) // 65536) % {u}"


def uniform(spark: SparkSession, n: int, log_u: int) -> tuple[DataFrame, Domain]:
    return spark.range(n).select(F.expr(hashing.spark_sql(uniform_sql("id", log_u))).cast("long").alias("item"), F.col("id").alias("arrival")), Domain("integer", log_u)


def normal(spark: SparkSession, n: int, log_u: int, sigma: float) -> tuple[DataFrame, Domain]:
    return spark.range(n).select(F.expr(hashing.spark_sql(normal_sql("id", log_u, round(sigma * 1000)))).cast("long").alias("item"), F.col("id").alias("arrival")), Domain("integer", log_u)


def uniform_of(df: DataFrame, key: str, log_u: int) -> DataFrame:
    """(item): a uniform code of each row's key."""
    return df.select(F.expr(hashing.spark_sql(uniform_sql(key, log_u))).cast("long").alias("item"))


def normal_of(df: DataFrame, key: str, log_u: int, per_mille: int) -> DataFrame:
    """(item): a normal code of each row's key."""
    return df.select(F.expr(hashing.spark_sql(normal_sql(key, log_u, per_mille))).cast("long").alias("item"))


def histogram(df: DataFrame, column: str, bins: int) -> DataFrame:
    """(bin, cnt) over the column's own range."""
    from .dist import histogram as equal_width

    r = df.agg(F.min(column).alias("low"), F.max(column).alias("high")).first()
    return equal_width(df, column, float(r["low"]), (float(r["high"]) - float(r["low"])) / bins or 1.0)


def space_bytes(items: DataFrame, method: str, eps: float, domain: Domain, seed: int = 1) -> int:
    """What the method keeps, at 4 bytes a word: its largest size for data-driven ones, its sizes for fixed ones."""
    if method in COMPARISON:
        return measure.space(band.build(items, "item", eps, COMPARISON[method])).first()["bytes"]
    if method in SAMPLED:
        return measure.space(sampled.build(items, "item", eps, method, seed)).first()["bytes"]
    if method == "tree_digest":
        return 12 * digest.build(items, "item", domain.log_u, eps).count()
    return dyadic.params(TURNSTILE[method], domain.log_u, eps, seed=seed).bytes


def run_once(items: DataFrame, method: str, eps: float, domain: Domain, phis, delta: str | None = None, seed: int = 1) -> tuple[DataFrame, int]:
    """(answers, bytes) of a method; its summary is built once and then a literal."""
    if method in COMPARISON or method in SAMPLED:
        made = band.build(items, "item", eps, COMPARISON[method]) if method in COMPARISON else sampled.build(items, "item", eps, method, seed)
        made = items.sparkSession.createDataFrame(made.collect(), made.schema)  # one summary
        return (band if method in COMPARISON else sampled).query(made, phis), measure.space(made).first()["bytes"]
    if method == "tree_digest":
        made = digest.build(items, "item", domain.log_u, eps, weight=delta)
        nodes = items.sparkSession.createDataFrame(made.collect(), made.schema)  # log_u / eps nodes
        return digest.query(nodes, phis), 12 * nodes.count()
    return quantiles(items, "item", phis, method, eps, domain, delta, seed), space_bytes(items, method, eps, domain, seed)


def sweep(items: DataFrame, domain: Domain, methods, eps_list, seeds=(1,), delta: str | None = None, space: bool = False) -> DataFrame:
    """(algo, eps, seed, max_err, avg_err, ok[, bytes]) of each method, eps and seed."""
    spark, rows = items.sparkSession, []
    for method in methods:
        for eps in eps_list:
            for seed in seeds if method in SAMPLED or method in TURNSTILE else seeds[:1]:
                answers, size = run_once(items, method, eps, domain, grid(eps), delta, seed)
                e = measure.rank_error(items, "item", answers, delta).agg(F.max("err").alias("m"), F.avg("err").alias("a")).first()
                row = (method, float(eps), seed, float(e["m"]), float(e["a"]), bool(e["m"] <= eps * (1 + 1e-9)))
                rows.append(row + ((int(size),) if space else ()))
    return spark.createDataFrame(rows, "algo string, eps double, seed int, max_err double, avg_err double, ok boolean" + (", bytes long" if space else ""))


def space_curve(swept: DataFrame) -> DataFrame:
    """(algo, bytes, max_err, avg_err): error against space, seeds averaged."""
    return swept.groupBy("algo", "eps").agg(F.max("bytes").alias("bytes"), F.avg("max_err").alias("max_err"), F.avg("avg_err").alias("avg_err"))


def time_curve(items: DataFrame, domain: Domain, methods, eps_list) -> DataFrame:
    """(algo, eps, us_per_el, bytes): wall time of building a summary for each element."""
    n, rows = items.count(), []
    for method in methods:
        for eps in eps_list:
            began = time.perf_counter()
            size = space_bytes(items, method, eps, domain)
            if method in TURNSTILE:
                dyadic.build_arrow(items, dyadic.params(TURNSTILE[method], domain.log_u, eps)).write.format("noop").mode("overwrite").save()
            rows.append((method, float(eps), (time.perf_counter() - began) / max(1, n) * 1e6, int(size)))
    return items.sparkSession.createDataFrame(rows, "algo string, eps double, us_per_el double, bytes long")


def universe_sweep(spark: SparkSession, n: int, methods, log_us, eps: float, sigma: float = 0.15) -> DataFrame:
    """(log_u, algo, max_err, avg_err, bytes) on normal data in universes of several sizes."""
    out = None
    for log_u in log_us:
        items, domain = normal(spark, n, log_u, sigma)
        one = sweep(items, domain, methods, [eps], space=True).select(F.lit(log_u).alias("log_u"), "algo", "max_err", "avg_err", "bytes", "ok")
        out = one if out is None else out.unionByName(one)
    return out


def skew_sweep(spark: SparkSession, n: int, methods, sigmas, eps: float, log_u: int = 24) -> DataFrame:
    """(sigma, algo, max_err, avg_err, bytes) on normal data of several deviations."""
    out = None
    for sigma in sigmas:
        items, domain = normal(spark, n, log_u, sigma)
        one = sweep(items, domain, methods, [eps], space=True).select(F.lit(float(sigma)).alias("sigma"), "algo", "max_err", "avg_err", "bytes", "ok")
        out = one if out is None else out.unionByName(one)
    return out


def length_sweep(spark: SparkSession, ns, methods, eps: float, log_u: int = 32) -> DataFrame:
    """(n, algo, bytes, us_per_el) on uniform streams of several lengths."""
    out = None
    for n in ns:
        items, domain = uniform(spark, n, log_u)
        one = time_curve(items.select("item"), domain, methods, [eps]).select(F.lit(int(n)).cast("long").alias("n"), "algo", "bytes", "us_per_el")
        out = one if out is None else out.unionByName(one)
    return out


def order_sweep(spark: SparkSession, n: int, methods, eps: float, log_u: int = 32) -> DataFrame:
    """(order, algo, max_err, bytes) of one stream read at random, sorted, and sorted in chunks."""
    items, domain = uniform(spark, n, log_u)
    orders = {"random": ["arrival"], "sorted": ["item"], "chunks": ["chunk", "item"]}
    items = items.withColumn("chunk", F.floor(F.sqrt(F.col("arrival").cast("double"))))
    rows = []
    for name, keys in orders.items():
        for method in methods:
            builder = band.build if method in COMPARISON else sampled.build
            made = builder(items, "item", eps, COMPARISON.get(method, method), order_by=keys)
            answers = (band if method in COMPARISON else sampled).query(made, grid(eps))
            e = measure.rank_error(items, "item", answers).agg(F.max("err")).first()[0]
            rows.append((name, method, float(e), int(measure.space(made).first()["bytes"]), bool(e <= eps * (1 + 1e-9))))
    return spark.createDataFrame(rows, "order string, algo string, max_err double, bytes long, ok boolean")


def tune_depth(items: DataFrame, domain: Domain, kilobytes, depths, eps: float = 0.02, seeds=(1,)) -> DataFrame:
    """(d, kb, avg_err, max_err) of the signed sketch at equal space."""
    rows = []
    for kb in kilobytes:
        for d in depths:
            avg, most = 0.0, 0.0
            for seed in seeds:
                s = dyadic.sized("signed", domain.log_u, kb, d, seed)
                answers = dyadic.query(dyadic.build_arrow(items, s), grid(eps), s)
                e = measure.rank_error(items, "item", answers).agg(F.avg("err"), F.max("err")).first()
                avg, most = avg + e[0] / len(seeds), most + e[1] / len(seeds)
            rows.append((d, float(kb), float(avg), float(most)))
    return items.sparkSession.createDataFrame(rows, "d int, kb double, avg_err double, max_err double")


def eta_sweep(items: DataFrame, domain: Domain, eps_list, etas, seed: int = 1) -> DataFrame:
    """(eps, eta, tree_nodes, rel_size, rel_err): how much a larger tree gains over the raw sketch."""
    rows = []
    for eps in eps_list:
        s = dyadic.params("signed", domain.log_u, eps, seed=seed)
        counters = dyadic.build(items, s).cache()
        raw = measure.rank_error(items, "item", dyadic.query(counters, grid(eps), s)).agg(F.avg("err")).first()[0]
        for eta in etas:
            nodes = blue.tree(counters, s, eps, eta).count()
            err = measure.rank_error(items, "item", blue.query(counters, grid(eps), s, eps, eta)).agg(F.avg("err")).first()[0]
            rows.append((float(eps), float(eta), nodes, 4.0 * nodes / s.bytes, float(err / raw) if raw else 1.0))
        counters.unpersist()
    return items.sparkSession.createDataFrame(rows, "eps double, eta double, tree_nodes long, rel_size double, rel_err double")


def deletion_invariance(inserts: DataFrame, deletes: DataFrame, remaining: DataFrame, sketch: dyadic.Sketch) -> DataFrame:
    """Counters that differ between the stream with deletions and the remaining rows: none."""
    updates = inserts.select("item", F.lit(1).alias("delta")).unionByName(deletes.select("item", F.lit(-1).alias("delta")))
    a, b = dyadic.build(updates, sketch, delta="delta"), dyadic.build(remaining, sketch)
    return dyadic.subtract(a, b)


def class_ratio(insert_only: DataFrame, turnstile: DataFrame) -> DataFrame:
    """(ratio): space of the best turnstile method over the best insert-only one, at the tightest error both reach."""
    rows = [r.asDict() for r in insert_only.collect()], [r.asDict() for r in turnstile.collect()]
    reach = max(min(r["max_err"] for r in side) for side in rows)
    best = [min(r["bytes"] for r in side if r["max_err"] <= reach) for side in rows]
    return insert_only.sparkSession.createDataFrame([(float(reach), best[1] / best[0])], "max_err double, ratio double")
