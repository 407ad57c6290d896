"""One call for quantiles by any method."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import exact
from .blue import solve as blue
from .domain import Domain, fractions
from .dyadic import sketch as dyadic
from .plans.build import counters
from .summaries import band, digest, sampled

COMPARISON = {"band_batch": "batch", "band_heap": "heap", "band_theory": "theory"}
SAMPLED = ("halving", "collapse", "collapse_plain")
TURNSTILE = {"signed_dyadic": "signed", "min_dyadic": "min", "subset_dyadic": "subset", "signed_blue": "signed"}


def quantiles(df: DataFrame, column: str, phis, method: str = "band_batch", eps: float = 0.01, domain: Domain | None = None, delta: str | None = None, seed: int = 1, by: list[str] | None = None, scope: str = "grid", copies: int = 1, eta: float = 0.1, order_by: list[str] | None = None) -> DataFrame:
    """(by..., phi, value).

    `scope='all'` halves eps, so that fractions between grid points are within it too;
    `copies` runs a randomized method with several seeds and takes the median answer.
    Fixed-universe methods need a `domain` and answer in its codes; `delta` is +1 or -1.
    """
    phis = fractions(phis)
    eps = eps / 2 if scope == "all" else eps
    if copies > 1:
        runs = None
        for k in range(copies):
            one = quantiles(df, column, phis, method, eps, domain, delta, seed + k, by, "grid", 1, eta, order_by)
            runs = one if runs is None else runs.unionByName(one)
        return runs.groupBy(*(by or []), "phi").agg(F.get(F.sort_array(F.collect_list("value")), F.lit(copies // 2)).alias("value"))
    if method == "exact":
        return exact.by_counts(df, column, phis, by, weight=delta)
    if method in COMPARISON:
        if delta:
            raise ValueError("comparison-based summaries can't delete")
        return band.query(band.build(df, column, eps, COMPARISON[method], by, order_by), phis)
    if method in SAMPLED:
        if delta:
            raise ValueError("sampled summaries can't delete")
        return sampled.query(sampled.build(df, column, eps, method, seed, by, order_by), phis)
    if domain is None:
        raise ValueError(f"{method} needs a fixed universe: pass a domain")
    items = domain.checked(df, column)
    if method == "tree_digest":
        return digest.query(digest.build(items, "item", domain.log_u, eps, weight=delta), phis)
    if method in TURNSTILE:
        s = dyadic.params(TURNSTILE[method], domain.log_u, eps, seed=seed)
        made = counters(items, s, "item", delta)
        return blue.query(made, phis, s, eps, eta) if method == "signed_blue" else dyadic.query(made, phis, s)
    raise ValueError(f"no such method: {method}")
