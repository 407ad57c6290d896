"""Registered queries with, where SQL can express them, the DuckDB SQL of the same rows.

Approximate methods are compared through exact columns: a query returns the exact quantile and
whether the answer is within eps of it; the SQL derives the exact column by itself.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import dist, exact, measure, workloads
from .advisor import choose
from .api import quantiles
from .blue import solve as blue
from .domain import STREAMS, Domain, fractions, grid
from .dyadic import hashing
from .dyadic import sketch as dyadic
from .operators import joins
from .plans import build as plans
from .sources import io
from .streaming import streams
from .summaries import band, digest, sampled

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
QUARTILES = ["0.1", "0.25", "0.5", "0.75", "0.9"]

#: The streams' codes in DuckDB, as those of `domain.STREAMS`.
CODES = {
    "price": "select cast(round(l_extendedprice * 100) as bigint) as value from lineitem",
    "total": "select cast(round(o_totalprice * 100) as bigint) as value from orders",
    "value": "select cast(round(value * 100) as bigint) as value from events",
    "chars": "select n_chars as value from documents",
    "quantity": "select cast(l_quantity as bigint) as value from lineitem",
    "ts": "select date_diff('second', timestamp '2024-01-01 00:00:00', date_trunc('second', ts)) as value from events",
    "balance": "select cast(round(c_acctbal * 100) as bigint) + 100000 as value from customer",
}


def query(name: str, sql: str | None = None):
    def register(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = " ".join(sql.split())
        return f

    return register


def phi_values(phis) -> str:
    return ", ".join(f"(cast({p} as decimal(18,9)))" for p in fractions(phis))


def quantile_sql(source: str, phis, by: str = "", extra: str = "", value: str = "value") -> str:
    """Exact quantiles of `value` in a subquery, of each group `by`."""
    keys = f"{by}, " if by else ""
    part = f"partition by {by}" if by else ""
    return f"""with s as (select {keys}value, row_number() over ({part} order by value) - 1 as position, count(*) over ({part}) as n
        from ({source}) where value is not null), p(phi) as (values {phi_values(phis)})
        select {keys}cast(phi as double) as phi, value as {value}{extra} from p join s on s.position = cast(floor(phi * n) as bigint)"""


def shown(answers: DataFrame, *keys: str) -> DataFrame:
    return answers.select(*keys, F.col("phi").cast("double").alias("phi"), "value")


def checked(df: DataFrame, column: str, answers: DataFrame, eps: float, weight: str | None = None) -> DataFrame:
    """(phi, exact, within_eps) of approximate answers, which are computed once.

    The exact values are searched between the answers, whose true ranks the errors have.
    """
    errors = measure.rank_error(df, column, answers, weight).collect()  # one for each fraction
    rows = exact._rows(df, column, weight)
    n = errors[0]["n"] if errors else 0
    truth = exact.from_ranks(rows, {r["phi"]: int(r["phi"] * n) for r in errors}, list({(r["value"], r["less"], r["equal"]) for r in errors}))
    within = df.sparkSession.createDataFrame([(r["phi"], r["err"] <= eps * (1 + 1e-9)) for r in errors], "phi decimal(18,9), within_eps boolean")
    return truth.join(F.broadcast(within), "phi").select(F.col("phi").cast("double").alias("phi"), F.col("value").alias("exact"), "within_eps")


def guarantee_sql(source: str, phis) -> str:
    return quantile_sql(source, phis, extra=", true as within_eps", value="exact")


# ---------------------------------------------------------------- exact methods

PRICE = "select l_extendedprice as value from lineitem"


@query("exact_sort_price", quantile_sql(PRICE, QUARTILES))
def _(spark, d):
    return shown(exact.by_sort(io.table(spark, d, "lineitem"), "l_extendedprice", QUARTILES))


@query("exact_counts_value", quantile_sql("select value from events", QUARTILES))
def _(spark, d):
    return shown(exact.by_counts(io.table(spark, d, "events"), "value", QUARTILES))


@query("exact_by_segment", quantile_sql("select c_mktsegment, c_acctbal as value from customer", QUARTILES, by="c_mktsegment"))
def _(spark, d):
    return shown(exact.by_sort(io.table(spark, d, "customer"), "c_acctbal", QUARTILES, by=["c_mktsegment"]), "c_mktsegment")


@query("exact_counts_by_flag", quantile_sql("select l_returnflag, l_quantity as value from lineitem", QUARTILES, by="l_returnflag"))
def _(spark, d):
    return shown(exact.by_counts(io.table(spark, d, "lineitem"), "l_quantity", QUARTILES, by=["l_returnflag"]), "l_returnflag")


@query("exact_string_name", quantile_sql("select p_name as value from part", QUARTILES))
def _(spark, d):
    return shown(exact.by_sort(io.table(spark, d, "part"), "p_name", QUARTILES))


@query("exact_date_order", quantile_sql("select cast(o_orderdate as date) as value from orders", QUARTILES))
def _(spark, d):
    return shown(exact.by_sort(io.table(spark, d, "orders").select(F.to_date("o_orderdate").alias("day")), "day", QUARTILES))


@query("exact_decimal_price", quantile_sql("select cast(cast(l_extendedprice as decimal(12,2)) as double) as value from lineitem", QUARTILES))
def _(spark, d):
    df = io.table(spark, d, "lineitem").select(F.col("l_extendedprice").cast("decimal(12,2)").alias("v"))
    return shown(exact.by_counts(df, "v", QUARTILES).withColumn("value", F.col("value").cast("double")))


@query("exact_float_code", """with x as (select unnest(embedding) as v from embeddings), c as (select v, row_number() over (order by v) - 1 as position, count(*) over () as n from x)
    select cast(phi as double) as phi, cast(v as double) as value from (values """ + phi_values(QUARTILES) + """) p(phi) join c on position = cast(floor(phi * n) as bigint)""")
def _(spark, d):
    coded = Domain("float", 32)
    x = io.table(spark, d, "embeddings").select(F.explode("embedding").alias("v"))
    x = x.withColumn("code", coded.encode("v"))
    found = exact.by_counts(x, "code", QUARTILES)
    back = x.groupBy("code").agg(F.min("v").cast("double").alias("value"))
    return found.select("phi", F.col("value").alias("code")).join(back, "code").select(F.col("phi").cast("double").alias("phi"), "value")


PROBES = [1_000_000, 2_500_000, 5_000_000, 9_999_999]


@query("exact_rank_probe", f"select x, count(*) filter (value < x) as less, count(*) filter (value = x) as equal, count(*) as n from ({CODES['price']}), (values {', '.join(f'(cast({p} as bigint))' for p in PROBES)}) t(x) group by x")
def _(spark, d):
    return exact.rank(workloads.stream(spark, d, "price")[0], "item", PROBES)


@query("multipass_exact_price", quantile_sql(PRICE, QUARTILES))
def _(spark, d):
    return shown(exact.multipass(io.table(spark, d, "lineitem"), "l_extendedprice", QUARTILES))


@query("select_kth_total", "select o_totalprice as value from orders order by o_totalprice limit 1 offset 700")
def _(spark, d):
    return spark.createDataFrame([(exact.select_kth(io.table(spark, d, "orders"), "o_totalprice", 700),)], "value double")


@query("builtin_percentiles", "select quantile_disc(l_extendedprice, 0.5) as disc, quantile_cont(l_extendedprice, 0.5) as cont, median(l_extendedprice) as med, true as approx_ok, true as kll_ok from lineitem")
def _(spark, d):
    df = io.table(spark, d, "lineitem")
    got = df.agg(F.expr("percentile_disc(0.5) within group (order by l_extendedprice)").alias("disc"), F.expr("percentile(l_extendedprice, 0.5)").alias("cont"), F.median("l_extendedprice").alias("med"), F.percentile_approx("l_extendedprice", 0.5, 1000).alias("a"), F.expr("kll_sketch_get_quantile_double(kll_sketch_agg_double(l_extendedprice), 0.5)").alias("k"), F.count("*").alias("n"))
    r = got.first()
    ranks = exact.rank(df, "l_extendedprice", [r["a"], r["k"]]).collect()
    near = {x["x"]: abs(x["less"] - r["n"] / 2) / r["n"] for x in ranks}
    return got.select("disc", "cont", "med", F.lit(near[r["a"]] <= 0.002).alias("approx_ok"), F.lit(near[r["k"]] <= 0.05).alias("kll_ok"))


@query("small_universe_quantity", quantile_sql(CODES["quantity"], QUARTILES))
def _(spark, d):
    return shown(exact.small_universe(workloads.stream(spark, d, "quantity")[0], "item", QUARTILES))


# ---------------------------------------------------------------- turnstile streams

def _order_updates(spark, d):
    """Totals: all inserted, those of finished orders deleted again."""
    code = STREAMS["total"][2].encode("o_totalprice").alias("item")
    orders = io.table(spark, d, "orders")
    return orders.select(code, F.lit(1).alias("delta")).unionByName(orders.where("o_orderstatus = 'F'").select(code, F.lit(-1).alias("delta")))


@query("turnstile_remaining_orders", "select cast(round(o_totalprice * 100) as bigint) as item, count(*) as c from orders where o_orderstatus <> 'F' group by 1")
def _(spark, d):
    return exact.remaining(_order_updates(spark, d))


@query("turnstile_quantiles_orders", quantile_sql("select cast(round(o_totalprice * 100) as bigint) as value from orders where o_orderstatus <> 'F'", QUARTILES))
def _(spark, d):
    return shown(quantiles(_order_updates(spark, d), "item", QUARTILES, "exact", delta="delta"))


@query("turnstile_cancel_lineitem", "select 0 as level, 0 as row_no, 0 as bucket, 0 as c where false")
def _(spark, d):
    rows = io.table(spark, d, "lineitem").withColumn("item", STREAMS["price"][2].encode("l_extendedprice"))
    s = dyadic.params("signed", 24, 0.05)
    out = workloads.deletion_invariance(rows, rows.where("l_returnflag = 'R'"), rows.where("l_returnflag <> 'R'"), s)
    return out.select("level", F.col("row").alias("row_no"), F.col("bucket").cast("int").alias("bucket"), F.col("c").cast("int").alias("c"))


@query("turnstile_cancel_all_events", "select 0 as level, 0 as c where false")
def _(spark, d):
    items = workloads.stream(spark, d, "value")[0]
    s = dyadic.params("min", 16, 0.05)
    counters = dyadic.build(items, s)
    return dyadic.subtract(counters, counters).select("level", F.col("c").cast("int").alias("c"))


# ---------------------------------------------------------------- dyadic sketches

ITEMS_VALUE = f"select value as item, count(*) as c from ({CODES['value']}) group by 1"
EPS_VALUE = 0.05


def counters_sql(items: str, s: dyadic.Sketch) -> str:
    """(level, row_no, bucket, c) of a sketch in DuckDB."""
    w = 2 if s.kind == "subset" else s.w
    amount = f"c * ({hashing.sign_sql('node')})" if s.kind == "signed" else "c"
    only = "where bucket = 1" if s.kind == "subset" else ""
    coefficients = hashing.values_sql(s.sketched, s.d, s.seed)
    return f"""with items as ({items}), k(level, row_no, a, b, c3, c2, c1, c0) as (values {coefficients}),
        n as (select k.*, item >> level as node, c from items, k), h as (select level, row_no, {hashing.bucket_sql('node', str(w))} as bucket, {amount} as c from n)
        select level, row_no, bucket, cast(sum(c) as bigint) as c from h {only} group by all having sum(c) <> 0
        union all select level, -1 as row_no, bucket, c from (select level, item >> level as bucket, cast(sum(c) as bigint) as c from items, (select unnest(range({s.lowest_exact}, {s.log_u + 1}))::int as level) group by all having sum(c) <> 0)"""


def shown_counters(counters: DataFrame) -> DataFrame:
    return counters.select("level", F.col("row").alias("row_no"), "bucket", "c")


for _kind, _eps in (("signed", 0.05), ("min", 0.05), ("subset", 0.3)):
    _s = dyadic.params(_kind, 16, _eps)

    @query(f"{_kind}_counters_value", counters_sql(ITEMS_VALUE, _s))
    def _(spark, d, s=_s):
        return shown_counters(dyadic.build(workloads.stream(spark, d, "value")[0], s))


@query("signed_counters_arrow", counters_sql(ITEMS_VALUE, dyadic.params("signed", 16, 0.1)))
def _(spark, d):
    return shown_counters(plans.counters(workloads.stream(spark, d, "value")[0], dyadic.params("signed", 16, 0.1)))


@query("dyadic_counts_price", f"select level, item >> level as node, cast(sum(c) as bigint) as c from (select value as item, count(*) as c from ({CODES['price']}) group by 1), (select unnest(range(0, 25))::int as level) group by all")
def _(spark, d):
    return dyadic.levels(dyadic.compact(workloads.stream(spark, d, "price")[0]), 24)


NODES = [(l, n) for l in range(0, 17, 2) for n in range(0, min(12, 1 << (16 - l)))]


def estimates_sql(s: dyadic.Sketch, asked: str, items: str = ITEMS_VALUE) -> str:
    """(level, node, estimate) of a relation `asked(level, node)`."""
    sign = hashing.sign_sql("node") if s.kind == "signed" else "1"
    pick = f"list_sort(list(v))[{s.d // 2 + 1}]" if s.kind == "signed" else "min(v)"
    return f"""with counters as ({counters_sql(items, s)}), k(level, row_no, a, b, c3, c2, c1, c0) as (values {hashing.values_sql(s.sketched, s.d, s.seed)}), asked as ({asked}),
        probes as (select k.level, node, k.row_no, {hashing.bucket_sql('node', str(s.w))} as bucket, {sign} as sign from asked join k on asked.level = k.level),
        hashed as (select level, node, cast({pick} as bigint) as estimate from (select p.level, node, coalesce(c, 0) * sign as v from probes p left join counters q on p.level = q.level and p.row_no = q.row_no and p.bucket = q.bucket) group by all),
        estimated as (select * from hashed union all select asked.level, node, cast(coalesce(c, 0) as bigint) as estimate from asked left join counters q on asked.level = q.level and q.row_no = -1 and q.bucket = node where asked.level >= {s.lowest_exact})"""


ASKED = "select * from (values " + ", ".join(f"({l}, cast({n} as bigint))" for l, n in NODES) + ") t(level, node)"
for _kind in ("signed", "min"):
    _s = dyadic.params(_kind, 16, 0.1)

    @query(f"{_kind}_node_estimates", estimates_sql(_s, ASKED) + " select level, node, estimate from estimated")
    def _(spark, d, s=_s):
        asked = spark.createDataFrame(NODES, "level int, node long")
        return dyadic.node_estimates(dyadic.build(workloads.stream(spark, d, "value")[0], s), asked, s)


RANK_PROBES = [1, 100, 1234, 5000, 20000, 65535]
_pieces = f"select x, level, (x >> level) - 1 as node from (values {', '.join(f'(cast({x} as bigint))' for x in RANK_PROBES)}) t(x), (select unnest(range(0, 17))::int as level) where (x >> level) % 2 = 1"


@query("signed_rank_probe", estimates_sql(dyadic.params("signed", 16, 0.1), f"select distinct level, node from ({_pieces})") + f" select x, cast(sum(estimate) as bigint) as estimate from ({_pieces}) q join estimated using (level, node) group by x")
def _(spark, d):
    s = dyadic.params("signed", 16, 0.1)
    return dyadic.rank(dyadic.build(workloads.stream(spark, d, "value")[0], s), RANK_PROBES, s)


@query("signed_f2_by_level", "with counters as (" + counters_sql(ITEMS_VALUE, dyadic.params("signed", 16, 0.1)) + ") select level, f2, f2 / " + f"{float(dyadic.params('signed', 16, 0.1).w)}" + " as variance from (select level, cast(list_sort(list(s))[4] as bigint) as f2 from (select level, row_no, sum(c * c) as s from counters where row_no >= 0 group by all) group by level)")
def _(spark, d):
    s = dyadic.params("signed", 16, 0.1)
    return dyadic.level_variance(dyadic.build(workloads.stream(spark, d, "value")[0], s), s)


for _name, _method, _stream, _eps in (
    ("signed_quantiles_value", "signed_dyadic", "value", 0.05), ("min_quantiles_value", "min_dyadic", "value", 0.05), ("subset_quantiles_value", "subset_dyadic", "value", 0.2), ("blue_quantiles_value", "signed_blue", "value", 0.05),
    ("signed_quantiles_price", "signed_dyadic", "price", 0.05), ("min_quantiles_price", "min_dyadic", "price", 0.05), ("blue_quantiles_chars", "signed_blue", "chars", 0.05), ("tree_digest_price", "tree_digest", "price", 0.05), ("tree_digest_value_quantiles", "tree_digest", "value", 0.02),
):

    @query(_name, guarantee_sql(CODES[_stream], grid(_eps)))
    def _(spark, d, method=_method, stream=_stream, eps=_eps):
        items, domain = workloads.stream(spark, d, stream)
        return checked(items, "item", quantiles(items, "item", grid(eps), method, eps, domain), eps)


@query("signed_quantiles_deletions", guarantee_sql("select cast(round(o_totalprice * 100) as bigint) as value from orders where o_orderstatus <> 'F'", grid(0.05)))
def _(spark, d):
    updates = _order_updates(spark, d)
    s = dyadic.params("signed", 26, 0.05)
    left = exact.remaining(updates)
    return checked(left, "item", dyadic.query(dyadic.build(updates, s, delta="delta"), grid(0.05), s), 0.05, weight="c")


# ---------------------------------------------------------------- tree digest

def digest_sql(items: str, log_u: int, eps: float) -> str:
    k = digest.factor(log_u, eps)
    parts = [f"c0 as materialized (select value as node, count(*) as c from ({items}) group by 1)", f"t as (select sum(c) // {k} as limit_c from c0)"]
    for l in range(log_u):
        parts.append(f"p{l + 1} as materialized (select node >> 1 as node, sum(c) as c from c{l} group by 1)")
        parts.append(f"c{l + 1} as materialized (select node, c from p{l + 1}, t where c <= limit_c)")
    kept = [f"select {l} as level, x.node, x.c from c{l} x join p{l + 1} y on (x.node >> 1) = y.node, t where y.c > limit_c" for l in range(log_u)]
    kept.append(f"select {log_u} as level, node, c from c{log_u}")
    return f"with {', '.join(parts)} select level, node, cast(c as bigint) as c from ({' union all '.join(kept)})"


@query("tree_digest_value", digest_sql(CODES["value"], 16, 0.02))
def _(spark, d):
    return digest.build(workloads.stream(spark, d, "value")[0], "item", 16, 0.02)


@query("tree_digest_merge", guarantee_sql(CODES["value"], grid(0.05)))
def _(spark, d):
    items, _ = workloads.stream(spark, d, "value")
    even, odd = items.where("item % 2 = 0"), items.where("item % 2 = 1")
    both = digest.merge(digest.build(even, "item", 16, 0.025), digest.build(odd, "item", 16, 0.025), 16, 0.025)
    return checked(items, "item", digest.query(both, grid(0.05)), 0.05)


# ---------------------------------------------------------------- tree solver

#: The nine-node tree's inner nodes, and for each node the quantities from and below which its lines lie.
NINE = {1: (2, 3), 2: (4, 5), 3: (6, 7), 5: (8, 9)}
NINE_RANGES = {1: (1, 51), 2: (1, 26), 3: (26, 51), 4: (1, 13), 5: (13, 26), 6: (26, 38), 7: (38, 51), 8: (13, 19), 9: (19, 26)}


def _nine_sql() -> str:
    """Measurements of the nine nodes, and as estimates the linear map that the normal equations give."""
    import numpy as np

    leaves = [v for v in NINE_RANGES if v not in NINE]
    below = np.array([[float(NINE_RANGES[v][0] <= NINE_RANGES[u][0] < NINE_RANGES[v][1]) for u in leaves] for v in NINE_RANGES])
    free, total = below[1:], below[0]
    inverse = np.linalg.inv(free.T @ free)
    to_total = inverse @ total / (total @ inverse @ total)
    leaf = np.column_stack((to_total, inverse @ free.T - np.outer(to_total, total @ inverse @ free.T)))
    weights = below @ leaf
    rows = ", ".join(f"({v}, {u}, {float(weights[i, j])!r}::double)" for i, v in enumerate(NINE_RANGES) for j, u in enumerate(NINE_RANGES))
    ranges = ", ".join(f"({v}, {a}, {b})" for v, (a, b) in NINE_RANGES.items())
    return f"""with r(node, low, high) as (values {ranges}), w(node, source, weight) as (values {rows}),
        y as (select node, cast(sum(case when node = 1 or (l_orderkey + node) % 2 = 0 then if(node = 1, 1, 2) else 0 end) as double) as y from lineitem join r on l_quantity >= low and l_quantity < high group by node)
        select w.node, y.y, round(sum(w.weight * s.y), 3) as x from w join y on y.node = w.node join y s on s.node = w.source group by w.node, y.y"""


@query("blue_example", _nine_sql())
def _(spark, d):
    """The nine-node tree over line quantities: an exact root, below it twice the lines of half of the orders, reconciled."""
    ranges = spark.createDataFrame([(v, *r) for v, r in NINE_RANGES.items()], "node int, low int, high int")
    lines = io.table(spark, d, "lineitem").select("l_orderkey", "l_quantity").join(F.broadcast(ranges), F.expr("l_quantity >= low and l_quantity < high"))
    taken = F.when(F.col("node") == 1, 1).when((F.col("l_orderkey") + F.col("node")) % 2 == 0, 2).otherwise(0)
    y = {v: 0.0 for v in NINE_RANGES} | {r["node"]: float(r["y"]) for r in lines.groupBy("node").agg(F.sum(taken).alias("y")).collect()}
    s = blue.solve(NINE, y, dict.fromkeys(y, 2.0), 1)
    return spark.createDataFrame([(v, y[v], round(float(s.x[v]), 3)) for v in sorted(y)], "node int, y double, x double")


@query("blue_toy_variance", """with v as (select var_pop(l_quantity) as v from lineitem) select cast(round(v * 7 / 12, 3) as decimal(18,3)) as printed, cast(round(v * 10 / 21, 3) as decimal(18,3)) as optimal,
    cast(round(v / 3, 3) as decimal(18,3)) as with_exact_root, cast(round(v / 3, 3) as decimal(18,3)) as printed_with_exact_root from v""")
def _(spark, d):
    """Variances of estimators of an inner node where each measurement has the variance of the line quantities."""
    import numpy as np

    unit = io.table(spark, d, "lineitem").agg(F.var_pop("l_quantity")).first()[0] or 0.0

    # Seven nodes 1..7; leaves 4..7; equal variances. Rows: what each node measures of the leaves.
    a = np.array([[1, 1, 1, 1], [1, 1, 0, 0], [0, 0, 1, 1], [1, 0, 0, 0], [0, 1, 0, 0], [0, 0, 1, 0], [0, 0, 0, 1]], float)
    target = a[1]
    optimal = float(target @ np.linalg.inv(a.T @ a) @ target)
    # With the first measurement exact: the variance under its constraint.
    free = a[1:]
    inverse, one = np.linalg.inv(free.T @ free), a[0]
    pinned = inverse - np.outer(inverse @ one, one @ inverse) / (one @ inverse @ one)
    exact_root = float(target @ pinned @ target)
    # The example's estimator of node 2: half of the root, and what the two halves measure.
    weights = np.array([1 / 2, 1 / 3, -1 / 3, 1 / 6, 1 / 6, -1 / 6, -1 / 6])
    assert np.allclose(weights @ a, target)
    printed = float(weights @ weights)
    rows = [tuple(round(float(v) * unit, 3) for v in (printed, optimal, exact_root, printed - weights[0] ** 2))]
    names = ("printed", "optimal", "with_exact_root", "printed_with_exact_root")
    return spark.createDataFrame(rows, ", ".join(f"{c} double" for c in names)).select(*(F.col(c).cast("decimal(18,3)").alias(c) for c in names))


@query("blue_consistency", "select true as sums, true as roots, true as nonempty")
def _(spark, d):
    items, domain = workloads.stream(spark, d, "value")
    s = dyadic.params("signed", domain.log_u, EPS_VALUE)
    counters = dyadic.build(items, s)
    x = blue.estimates(blue.tree(counters, s, EPS_VALUE, 0.1))
    child = x.select("root", (F.col("level") + 1).cast("int").alias("level"), F.shiftright("node", 1).alias("node"), F.col("x").alias("cx")).groupBy("root", "level", "node").agg(F.sum("cx").alias("sum"))
    sums = x.join(child, ["root", "level", "node"]).agg(F.max(F.abs(F.col("x") - F.col("sum"))).alias("gap"), F.count("*").alias("n"))
    roots = x.where(F.col("level") == s.lowest_exact).agg(F.max(F.abs(F.col("x") - F.col("y"))).alias("root_gap"))
    return sums.crossJoin(roots).select((F.col("gap") < 1e-3).alias("sums"), (F.col("root_gap") < 1e-9).alias("roots"), (F.col("n") > 0).alias("nonempty"))


# ---------------------------------------------------------------- insert-only summaries

def _band_query(name: str, table: str, column: str, source: str, eps: float, variant: str = "batch", order: list[str] | None = None):
    @query(name, guarantee_sql(source, grid(eps)))
    def _(spark, d):
        df = io.table(spark, d, table)
        df = df.select(F.to_date(column).alias(column)) if column == "o_orderdate" else df
        answers = band.query(band.build(df, column, eps, variant, order_by=order), grid(eps))
        return checked(df, column, answers, eps)


_band_query("band_batch_price", "lineitem", "l_extendedprice", PRICE, 0.01)
_band_query("band_batch_total", "orders", "o_totalprice", "select o_totalprice as value from orders", 0.02)
_band_query("band_batch_value", "events", "value", "select value from events", 0.02)
_band_query("band_batch_name", "part", "p_name", "select p_name as value from part", 0.05)
_band_query("band_batch_date", "orders", "o_orderdate", "select cast(o_orderdate as date) as value from orders", 0.05)
_band_query("band_batch_sorted", "lineitem", "l_extendedprice", PRICE, 0.02, order=["l_extendedprice"])
_band_query("band_heap_value", "events", "value", "select value from events", 0.02, "heap")
_band_query("band_heap_total", "orders", "o_totalprice", "select o_totalprice as value from orders", 0.05, "heap")
_band_query("band_theory_value", "events", "value", "select value from events", 0.02, "theory")
_band_query("band_theory_total", "orders", "o_totalprice", "select o_totalprice as value from orders", 0.05, "theory")


@query("band_printed_rule", guarantee_sql("select value from events", grid(0.05)))
def _(spark, d):
    df = io.table(spark, d, "events")
    answers = band.query(band.build(df, "value", 0.04), grid(0.05), rule="printed")
    return checked(df, "value", answers, 0.05)


@query("band_grouped_segment", quantile_sql("select c_mktsegment, c_acctbal as value from customer", QUARTILES, by="c_mktsegment", extra=", true as within_eps", value="exact"))
def _(spark, d):
    df, eps = io.table(spark, d, "customer"), 0.05
    answers = band.query(band.build(df, "c_acctbal", eps, by=["c_mktsegment"]), QUARTILES)
    ranks = answers.join(df.select("c_mktsegment", "c_acctbal"), "c_mktsegment").groupBy("c_mktsegment", "phi", "value").agg(F.count(F.when(F.col("c_acctbal") < F.col("value"), 1)).alias("less"), F.count(F.when(F.col("c_acctbal") == F.col("value"), 1)).alias("equal"), F.count("*").alias("n"))
    target = F.col("phi").cast("double") * F.col("n")
    err = F.greatest(F.col("less") - target, target - (F.col("less") + F.col("equal") - 1), F.lit(0.0)) / F.col("n")
    truth = exact.by_sort(df, "c_acctbal", QUARTILES, by=["c_mktsegment"]).withColumnRenamed("value", "exact")
    return ranks.join(truth, ["c_mktsegment", "phi"]).select("c_mktsegment", F.col("phi").cast("double").alias("phi"), "exact", (err <= eps).alias("within_eps"))


@query("band_merge_parts", guarantee_sql("select value from events", grid(0.05)))
def _(spark, d):
    df = io.table(spark, d, "events")
    parts = [band.collect(band.build(df.where(f"event_id % 4 = {k}"), "value", 0.025)) for k in range(4)]
    merged = band.merge(parts, 0.05)
    answers = spark.createDataFrame([(p, float(v)) for p, v in zip(grid(0.05), merged.query(grid(0.05)))], "phi decimal(18,9), value double")
    return checked(df, "value", answers, 0.05)


@query("band_summarised_below_join", "select n_name, true as ok from nation where n_nationkey in (select c_nationkey from customer)")
def _(spark, d):
    c, n = io.table(spark, d, "customer"), io.table(spark, d, "nation")
    got = band.query(plans.summarise_below(c.withColumnRenamed("c_nationkey", "k"), n.select(F.col("n_nationkey").alias("k"), "n_name"), "k", "n_name", "c_acctbal", 0.05), ["0.5"])
    all_rows = c.join(n, c["c_nationkey"] == n["n_nationkey"]).select("n_name", "c_acctbal")
    ranks = got.join(all_rows, "n_name").groupBy("n_name", "value").agg(F.count(F.when(F.col("c_acctbal") < F.col("value"), 1)).alias("less"), F.count(F.when(F.col("c_acctbal") <= F.col("value"), 1)).alias("upto"), F.count("*").alias("n"))
    return ranks.select("n_name", ((F.col("less") - F.col("n") * 0.5 <= 0.05 * F.col("n") + 1) & (F.col("n") * 0.5 - F.col("upto") <= 0.05 * F.col("n"))).alias("ok"))


for _name, _kind, _table, _column, _eps in (("halving_price", "halving", "lineitem", "l_extendedprice", 0.05), ("halving_total", "halving", "orders", "o_totalprice", 0.05), ("halving_value", "halving", "events", "value", 0.05), ("collapse_price", "collapse", "lineitem", "l_extendedprice", 0.05), ("collapse_value", "collapse", "events", "value", 0.05), ("collapse_plain_value", "collapse_plain", "events", "value", 0.05)):

    @query(_name, guarantee_sql(f"select {_column} as value from {_table}", grid(_eps)))
    def _(spark, d, kind=_kind, table=_table, column=_column, eps=_eps):
        df = io.table(spark, d, table)
        return checked(df, column, sampled.query(sampled.build(df, column, eps / 2, kind), grid(eps)), eps)


_sample_hash = "((event_id + 1) * 2654435761 % 4294967311 * 40503) % 4294967311"


@query("uniform_sample_rows", f"select event_id as key, value from events order by {_sample_hash}, event_id limit {sampled.sample_size(0.1)}")
def _(spark, d):
    return sampled.uniform(io.table(spark, d, "events"), "value", "event_id", 0.1)


@query("uniform_sample_value", guarantee_sql("select value from events", grid(0.1)))
def _(spark, d):
    df = io.table(spark, d, "events")
    return checked(df, "value", exact.by_counts(sampled.uniform(df, "value", "event_id", 0.05), "value", grid(0.1)), 0.1)


@query("sample_band_value", guarantee_sql("select value from events", grid(0.1)))
def _(spark, d):
    df = io.table(spark, d, "events")
    return checked(df, "value", band.query(sampled.then_band(df, "value", "event_id", 0.1), grid(0.1)), 0.1)


# ---------------------------------------------------------------- distributions and operators

@query("hist_price", f"select cast(floor((l_extendedprice - 0) / 5000) as bigint) as bin, count(*) as cnt from lineitem group by 1")
def _(spark, d):
    return dist.histogram(io.table(spark, d, "lineitem"), "l_extendedprice", 0.0, 5000.0)


@query("hist_value", f"select cast(floor((value - 0) / 10) as bigint) as bin, count(*) as cnt from events group by 1")
def _(spark, d):
    return dist.histogram(io.table(spark, d, "events"), "value", 0.0, 10.0)


@query("cdf_value", "select x, count(*) filter (value <= x) / count(*) as share from events, (values (1.0::double), (50.0), (100.0), (300.0)) t(x) group by x")
def _(spark, d):
    return dist.cdf(io.table(spark, d, "events"), "value", [1.0, 50.0, 100.0, 300.0]).withColumnRenamed("F", "share")


@query("pdf_value", "select lo, hi, count(*) filter (value >= lo and value < hi) / count(*) as mass from events, (values (0.0::double, 10.0::double), (10.0, 50.0), (50.0, 200.0)) t(lo, hi) group by lo, hi")
def _(spark, d):
    return dist.pdf(io.table(spark, d, "events"), "value", [0.0, 10.0, 50.0, 200.0])


@query("iqr_by_type", f"with q as ({quantile_sql('select event_type, value from events', ['0.25', '0.75'], by='event_type')}) select event_type, max(value) filter (phi > 0.5) - max(value) filter (phi < 0.5) as iqr from q group by event_type")
def _(spark, d):
    return dist.iqr(io.table(spark, d, "events"), "value", by=["event_type"])


@query("trimmed_mean_value", f"with q as ({quantile_sql('select value from events', ['0.05', '0.95'])}), b as (select min(value) as lo, max(value) as hi from q) select round(avg(e.value), 6) as trimmed_mean from events e, b where e.value between lo and hi")
def _(spark, d):
    return dist.trimmed_mean(io.table(spark, d, "events"), "value").select(F.round("trimmed_mean", 6).alias("trimmed_mean"))


@query("qq_discount_flag", f"select x.phi, x.value as a, y.value as b from ({quantile_sql(PRICE + chr(32) + 'where l_returnflag = ' + chr(39) + 'R' + chr(39), QUARTILES)}) x join ({quantile_sql(PRICE + chr(32) + 'where l_returnflag = ' + chr(39) + 'N' + chr(39), QUARTILES)}) y on x.phi = y.phi")
def _(spark, d):
    df = io.table(spark, d, "lineitem")
    return dist.qq(df.where("l_returnflag = 'R'"), df.where("l_returnflag = 'N'"), "l_extendedprice", QUARTILES).select(F.col("phi").cast("double").alias("phi"), "a", "b")


@query("ks_flag_pair", """with v as (select l_extendedprice as v, count(*) filter (l_returnflag = 'R') as a, count(*) filter (l_returnflag <> 'R') as b from lineitem group by 1), s as (select sum(a) over (order by v) as sa, sum(b) over (order by v) as sb, sum(a) over () as na, sum(b) over () as nb from v)
    select round(max(abs(sa / na - sb / nb)), 9) as ks from s""")
def _(spark, d):
    return dist.ks(io.table(spark, d, "lineitem"), "l_extendedprice", F.col("l_returnflag") == "R").select(F.round("ks", 9).alias("ks"))


@query("rollup_median_nation", "select depth, cast(count(*) as bigint) as groups, true as ok from (select 2 as depth, c_mktsegment, c_nationkey from customer group by all union all select 1, c_mktsegment, null from customer group by all union all select 0, null, null) group by depth")
def _(spark, d):
    df, eps = io.table(spark, d, "customer"), 0.05
    got = joins.rollup_quantiles(df, ["c_mktsegment", "c_nationkey"], "c_acctbal", eps, ["0.5"])
    same = (F.col("g.c_mktsegment").isNull() | (F.col("g.c_mktsegment") == F.col("r.c_mktsegment"))) & (F.col("g.c_nationkey").isNull() | (F.col("g.c_nationkey") == F.col("r.c_nationkey")))
    ranks = F.broadcast(got).alias("g").join(df.alias("r"), same).groupBy("g.depth", "g.c_mktsegment", "g.c_nationkey", "g.value").agg(F.count(F.when(F.col("r.c_acctbal") < F.col("g.value"), 1)).alias("less"), F.count(F.when(F.col("r.c_acctbal") <= F.col("g.value"), 1)).alias("upto"), F.count("*").alias("n"))
    ok = (F.col("less") - F.col("n") * 0.5 <= eps * F.col("n") + 1) & (F.col("n") * 0.5 - F.col("upto") <= eps * F.col("n"))
    return ranks.groupBy("depth").agg(F.count("*").alias("groups"), F.min(ok.cast("int")).alias("m")).select("depth", "groups", (F.col("m") == 1).alias("ok"))


@query("asof_last_purchase", "select e.event_id, p.value as last_value from (select * from events where event_type = 'click') e asof left join (select user_id, ts, value from events where event_type = 'purchase') p on e.user_id = p.user_id and e.ts >= p.ts")
def _(spark, d):
    e = io.table(spark, d, "events")
    right = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("value").alias("last_value"))
    return joins.asof(e.where("event_type = 'click'").select("event_id", "user_id", "ts"), right, "user_id", "ts", "last_value").select("event_id", "last_value")


@query("range_join_bands", "select lo, count(*) as cnt from lineitem join (select unnest(range(0, 20)) * 5000.0::double as lo) b on l_extendedprice >= lo and l_extendedprice < lo + 7500 group by lo")
def _(spark, d):
    bands = spark.range(20).select((F.col("id") * 5000.0).alias("lo"), (F.col("id") * 5000.0 + 7500).alias("hi"))
    return joins.between_join(io.table(spark, d, "lineitem").select("l_extendedprice"), bands, "l_extendedprice", "lo", "hi", 7500.0).groupBy("lo").agg(F.count("*").alias("cnt"))


@query("sql_functions_by_type", "select event_type, true as band_ok, true as halving_ok from events group by event_type")
def _(spark, d):
    from .functions import sqlapi

    df = io.table(spark, d, "events")
    got = df.groupBy("event_type").agg(sqlapi.band_quantile("0.5", 0.05)("value").alias("b"))
    got = got.join(df.groupBy("event_type").agg(sqlapi.halving_quantile("0.5", 0.05)("value").alias("h")), "event_type")
    ranks = df.join(got, "event_type").groupBy("event_type").agg(F.avg((F.col("value") < F.col("b")).cast("int")).alias("rb"), F.avg((F.col("value") < F.col("h")).cast("int")).alias("rh"))
    return ranks.select("event_type", (F.abs(F.col("rb") - 0.5) <= 0.05).alias("band_ok"), (F.abs(F.col("rh") - 0.5) <= 0.1).alias("halving_ok"))


@query("table_function_quartiles", "select event_type, phi, true as ok from (select distinct event_type from events), (values (0.25::double), (0.5), (0.75)) t(phi)")
def _(spark, d):
    from .functions import sqlapi

    df = io.table(spark, d, "events")
    df.createOrReplaceTempView("rankengine_events")
    spark.udtf.register("quantile_table", sqlapi.quantile_table(0.02))
    got = spark.sql("select part as event_type, phi, value as quantile from quantile_table(table(select event_type, value from rankengine_events) partition by (event_type), 'value', 'event_type')")
    ranks = df.join(got, "event_type").groupBy("event_type", "phi").agg(F.avg((df["value"] < got["quantile"]).cast("int")).alias("r"))
    return ranks.select("event_type", "phi", (F.abs(F.col("r") - F.col("phi")) <= 0.05).alias("ok"))


# ---------------------------------------------------------------- experiments

def descent_sql(items: str, s: dyadic.Sketch, phis) -> str:
    """CTEs of a sketch over items(item, c) up to answers(phi, value): one step for each level, as the query descends."""
    sign = hashing.sign_sql("node") if s.kind == "signed" else "1"
    pick = f"list_sort(list(v))[{s.d // 2 + 1}]" if s.kind == "signed" else "min(v)"
    parts = [f"items as materialized ({items})", f"counters as materialized ({counters_sql('select * from items', s)})", f"p(phi) as (values {phi_values(phis)})"]
    if s.lowest_exact:
        parts.append(f"k(level, row_no, a, b, c3, c2, c1, c0) as (values {hashing.values_sql(s.sketched, s.d, s.seed)})")
    parts.append(f"t{s.log_u} as (select phi, cast(floor(phi * c) as bigint) as target, cast(0 as bigint) as node, cast(0 as bigint) as before from p, counters where level = {s.log_u} and row_no = -1)")
    for l in range(s.log_u - 1, -1, -1):
        if l >= s.lowest_exact:
            left = f"select t.phi, coalesce(q.c, 0) as amount from t{l + 1} t left join counters q on q.level = {l} and q.row_no = -1 and q.bucket = t.node * 2"
        else:
            probes = f"select n.node, k.row_no, {hashing.bucket_sql('node', str(s.w))} as bucket, {sign} as sign from (select distinct node * 2 as node from t{l + 1}) n, k where k.level = {l}"
            found = f"select h.node, {pick} as amount from (select x.node, coalesce(q.c, 0) * x.sign as v from ({probes}) x left join counters q on q.level = {l} and q.row_no = x.row_no and q.bucket = x.bucket) h group by h.node"
            left = f"select t.phi, e.amount from t{l + 1} t join ({found}) e on e.node = t.node * 2"
        parts.append(f"t{l} as materialized (select t.phi, t.target, t.node * 2 + case when t.before + g.amount <= t.target then 1 else 0 end as node, t.before + case when t.before + g.amount <= t.target then g.amount else 0 end as before from t{l + 1} t join ({left}) g on g.phi = t.phi)")
    return ", ".join([*parts, "answers as (select phi, node as value from t0)"])


def errors_sql(ctes: str, extra: str = "", tail: str = "") -> str:
    """Largest and average rank error of answers(phi, value) over items(item, c)."""
    return f"""with {ctes}, ranked as (select phi, value, coalesce(sum(c) filter (item < value), 0) as less, coalesce(sum(c) filter (item = value), 0) as same, sum(c) as n from answers, items group by phi, value),
        errors as (select greatest(less - cast(phi as double) * n, cast(phi as double) * n - greatest(less, less + same - 1), 0) / n as err from ranked)
        select {extra}round(max(err), 9) as max_err, round(avg(err), 9) as avg_err{tail} from errors"""


def digest_answers_sql(items: str, log_u: int, eps: float, phis) -> str:
    nodes = digest_sql("select item as value from items, range(items.c)", log_u, eps)
    return f"""items as materialized ({items}), nodes as materialized ({nodes}), prefix as (select ((node + 1) << level) - 1 as value, c, sum(c) over (order by ((node + 1) << level), level) as upto, sum(c) over () as n from nodes),
        p(phi) as (values {phi_values(phis)}), answers as (select phi, value from p join prefix on floor(phi * n) < upto and floor(phi * n) >= upto - c)"""


def _rounded(swept: DataFrame, *columns) -> DataFrame:
    return swept.select(*columns, F.round("max_err", 9).alias("max_err"), F.round("avg_err", 9).alias("avg_err"), "bytes")


def _counted(source: str) -> str:
    return f"select value as item, count(*) as c from ({source}) group by 1"


def _error_query(name: str, items: str, method: str, log_u: int, eps: float, stream) -> None:
    """One point of the error and space curves; hashes, digests, errors and bytes are derived in SQL as well."""
    if method == "tree_digest":
        sql = errors_sql(digest_answers_sql(items, log_u, eps, grid(eps)), tail=", (select 12 * count(*) from nodes) as bytes")
    else:
        s = dyadic.params(method, log_u, eps)
        sql = errors_sql(descent_sql(items, s, grid(eps)), tail=f", {_sketch_bytes_sql(method, str(log_u), str(eps))} as bytes")

    @query(name, sql)
    def _(spark, d):
        rows, domain = stream(spark, d)
        domain = Domain("integer", log_u) if method == "tree_digest" else domain  # a digest takes several roots
        return _rounded(workloads.sweep(rows, domain, [method if method == "tree_digest" else f"{method}_dyadic"], [eps], space=True))


def _sketch_bytes_sql(kind: str, log_u: str, eps: str) -> str:
    """Bytes of a sketch of depth 7 from the sizes that eps gives, in SQL arithmetic."""
    w = f"cast(ceil({'sqrt(' + log_u + ')' if kind == 'signed' else log_u} / ({eps}::double)) as bigint)"
    low = f"greatest(0, {log_u} - cast(floor(log2({w} * 7)) as bigint))"
    return f"cast(4 * ({w} * 7 * {low} + (1::bigint << ({log_u} - {low} + 1)) - 1) as bigint)"


for _stream, _log_u in (("value", 16), ("total", 26)):
    for _method in ("min", "signed", "tree_digest"):
        for _eps in (0.1, 0.05):
            _error_query(f"errors_{_method}_{_stream}_{str(_eps)[2:]}", _counted(CODES[_stream]), _method, _log_u, _eps, lambda spark, d, stream=_stream: workloads.stream(spark, d, stream))


def _rows_of(spark, d) -> int:
    return io.table(spark, d, "lineitem").count()


def _synthetic(log_u: int, per_mille: int):
    return lambda spark, d: (lambda x: (x[0].select("item"), x[1]))(workloads.normal(spark, _rows_of(spark, d), log_u, per_mille / 1000))


def _synthetic_sql(log_u: int, per_mille: int) -> str:
    return _counted(f"select {workloads.normal_sql('id', log_u, per_mille)} as value from (select unnest(range(0, (select count(*) from lineitem))) as id)")


for _method in ("tree_digest", "signed", "min"):
    for _log_u in (16, 24, 32):
        _error_query(f"universe_{_method}_{_log_u}", _synthetic_sql(_log_u, 150), _method, _log_u, 0.05, _synthetic(_log_u, 150))
    for _per_mille in (50, 250):
        _error_query(f"skew_{_method}_{_per_mille}", _synthetic_sql(24, _per_mille), _method, 24, 0.05, _synthetic(24, _per_mille))

for _per_mille in (50, 250):
    _s = dyadic.params("signed", 24, 0.05)

    @query(f"skew_f2_{_per_mille}", f"with counters as ({counters_sql(_synthetic_sql(24, _per_mille), _s)}) select level, cast(list_sort(list(s))[4] as bigint) as f2 from (select level, row_no, sum(c * c) as s from counters where row_no >= 0 group by all) group by level")
    def _(spark, d, s=_s, per_mille=_per_mille):
        return dyadic.level_variance(dyadic.build(_synthetic(24, per_mille)(spark, d)[0], s), s).select("level", "f2")


@query("errors_insert_only")
def _(spark, d):
    """Errors and bytes of the insert-only methods on two streams."""
    out = None
    for name, methods in (("price", ("band_batch", "halving", "collapse")), ("total", workloads.INSERT_ONLY)):
        items, domain = workloads.stream(spark, d, name)
        swept = workloads.sweep(items, domain, methods, [0.05], space=True)
        one = workloads.space_curve(swept).select(F.lit(name).alias("stream"), "algo", "eps", "bytes", "max_err", "avg_err")
        out = one if out is None else out.unionByName(one)
    return out


@query("errors_blue")
def _(spark, d):
    """Raw and reconciled answers of equal sketches, over seeds: (eps, seed, max_err, avg_err, rel_err)."""
    items, domain = workloads.stream(spark, d, "value")
    swept = workloads.sweep(items, domain, ["signed_dyadic", "signed_blue"], [0.05], seeds=(1, 2, 3))
    raw, post = (swept.where(F.col("algo") == a) for a in ("signed_dyadic", "signed_blue"))
    return post.join(raw.select("eps", "seed", F.col("avg_err").alias("raw")), ["eps", "seed"]).select("eps", "seed", "max_err", "avg_err", (F.col("avg_err") / F.col("raw")).alias("rel_err"))


_h, _el = "ceil(log2(1 / eps))", "cast(ceil(1 / eps * sqrt(log2(1 / eps))) as bigint)"


@query("space_fixed_sizes", f"with u as (select greatest(24, length(ltrim(bin(max(value)), '0'))) as log_u from ({CODES['price']})) select eps, cast(4 * ({_h} + 1) * {_el} as bigint) as halving, {_sketch_bytes_sql('signed', 'log_u', 'eps')} as signed_b, {_sketch_bytes_sql('min', 'log_u', 'eps')} as min_b from (values (0.1::double), (0.01), (0.001)) t(eps), u")
def _(spark, d):
    """Bytes at three eps in the universe that the line prices need."""
    log_u = workloads.stream(spark, d, "price")[1].log_u
    rows = [(e, sampled.fixed_bytes(e), dyadic.params("signed", log_u, e).bytes, dyadic.params("min", log_u, e).bytes) for e in (0.1, 0.01, 0.001)]
    return spark.createDataFrame(rows, "eps double, halving long, signed_b long, min_b long")


KILOBYTES, DEPTHS = (64, 256, 1024), (3, 7, 13)


@query("tune_d")
def _(spark, d):
    """Errors at equal space over sizes and depths, on a uniform stream in a universe of 2^32."""
    items, domain = workloads.uniform(spark, _rows_of(spark, d), 32)
    return workloads.tune_depth(items.select("item"), domain, KILOBYTES, DEPTHS, eps=0.01)


for _d in (3, 7, 13):
    _s = dyadic.sized("signed", 32, 64, _d)

    @query(f"tune_d_{_d}_64", errors_sql(descent_sql(_counted(f"select {workloads.uniform_sql('id', 32)} as value from (select unnest(range(0, (select count(*) from lineitem))) as id)"), _s, grid(0.05)), extra=f"{_d} as d, "))
    def _(spark, d, depth=_d):
        items, domain = workloads.uniform(spark, _rows_of(spark, d), 32)
        return workloads.tune_depth(items.select("item"), domain, [64], [depth], eps=0.05).select("d", F.round("max_err", 9).alias("max_err"), F.round("avg_err", 9).alias("avg_err"))


@query("eta_sweep")
def _(spark, d):
    """Tree size and error against the raw sketch for several thresholds."""
    items, domain = workloads.stream(spark, d, "value")
    return workloads.eta_sweep(items, domain, [0.1, 0.01], [1.0, 0.1, 0.01])


@query("order_effect")
def _(spark, d):
    """Errors and bytes of every summary of one stream read at random, sorted, and sorted in chunks, in one task each."""
    return workloads.order_sweep(spark, min(_rows_of(spark, d), 100_000), ["band_batch", "band_theory", "halving", "collapse"], 0.05)


@query("length_effect")
def _(spark, d):
    """Bytes and microseconds for each element of uniform streams of growing length."""
    n = _rows_of(spark, d)
    return workloads.length_sweep(spark, [n // 10, n], ["band_batch", "halving", "tree_digest"], 0.01)


# The streams' codes of keys that the events have, a code for each row.

@query("synthetic_uniform", f"select item, count(*) as c from (select {workloads.uniform_sql('event_id', 16)} as item from events) group by 1")
def _(spark, d):
    return workloads.uniform_of(io.table(spark, d, "events"), "event_id", 16).groupBy("item").agg(F.count("*").alias("c"))


@query("synthetic_normal", f"select item, count(*) as c from (select {workloads.normal_sql('event_id', 16, 150)} as item from events) group by 1")
def _(spark, d):
    return workloads.normal_of(io.table(spark, d, "events"), "event_id", 16, 150).groupBy("item").agg(F.count("*").alias("c"))


@query("class_space_ratio")
def _(spark, d):
    """How many times the space of the best insert-only summary the best turnstile sketch takes at equal error."""
    items, domain = workloads.stream(spark, d, "price")
    a = workloads.sweep(items, domain, ["band_batch", "halving"], [0.1, 0.05], space=True)
    b = workloads.sweep(items, domain, ["signed_dyadic", "min_dyadic"], [0.1, 0.05], space=True)
    return workloads.class_ratio(a, b)


def _log_u_sql(name: str) -> str:
    return f"select greatest({STREAMS[name][2].log_u}, length(ltrim(bin(max(value)), '0'))) as log_u from ({CODES[name]})"


@query("advice", f"""with price as ({_log_u_sql('price')}), quantity as ({_log_u_sql('quantity')})
    select 'deletions' as case_name, case when 4 * (1::bigint << log_u) <= greatest(262144, {_sketch_bytes_sql('signed', 'log_u', '0.01')}) then 'small_universe' else 'signed_blue' end as method from price
    union all select 'guarantee', 'band_batch' union all select 'space cap', 'halving' union all select 'strings and deletions', 'exact'
    union all select 'small universe', case when 4 * (1::bigint << log_u) <= greatest(262144, {_sketch_bytes_sql('signed', 'log_u', '0.01')}) then 'small_universe' else 'signed_blue' end from quantity""")
def _(spark, d):
    """Advice on columns of the tables: line prices and quantities in the universes that their values need, and names."""
    log_u = {name: workloads.stream(spark, d, name)[1].log_u for name in ("price", "quantity")}
    cases = {"deletions": dict(deletions=True, log_u=log_u["price"]), "guarantee": dict(deletions=False, guarantee=True), "space cap": dict(deletions=False, hard_space_cap=True), "strings and deletions": dict(deletions=True), "small universe": dict(deletions=True, log_u=log_u["quantity"])}
    return spark.createDataFrame([(k, choose(**v)[0]) for k, v in cases.items()], "case_name string, method string")


# ---------------------------------------------------------------- streams

_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


@query("stream_counters_events", counters_sql(ITEMS_VALUE, dyadic.params("signed", 16, 0.1)))
def _(spark, d):
    live = io.stream(spark, d, "events", _SCHEMA).select(STREAMS["value"][2].encode("value").alias("item"))
    return shown_counters(io.run_available(streams.counters(live, dyadic.params("signed", 16, 0.1)), "complete").where("c <> 0"))


@query("stream_window_counts", "select date_trunc('day', ts) as day, event_type, count(*) as n, round(sum(value), 4) as total from events group by all")
def _(spark, d):
    live = streams.timed(io.stream(spark, d, "events", _SCHEMA))
    made = live.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    return io.run_available(made, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("day"), "event_type", "n", F.round("total", 4).alias("total"))


@query("stream_sliding_counts", "select w as day, count(*) as n from (select ts, unnest([date_trunc('day', ts), date_trunc('day', ts) - interval 1 day]) as w from events) group by w")
def _(spark, d):
    made = streams.windowed(io.stream(spark, d, "events", _SCHEMA), "ts", "2 days", "1 day").agg(F.count("*").alias("n"))
    return io.run_available(made, "complete").select(F.col("window.start").cast("timestamp_ntz").alias("day"), "n")


_SLIDING = "select unnest([date_trunc('day', ts), date_trunc('day', ts) - interval 1 day]) as day, value from events"


@query("stream_window_median", quantile_sql(_SLIDING, ["0.25", "0.5", "0.75"], by="day", extra=", true as within_eps", value="exact"))
def _(spark, d):
    phis, eps = ["0.25", "0.5", "0.75"], 0.05
    state = streams.SlidingSummary("value", eps, phis)
    live = io.stream(spark, d, "events", _SCHEMA).select("ts", "value")
    live.writeStream.foreachBatch(state).trigger(availableNow=True).start().awaitTermination()
    rows = [(day, p, float(v)) for day, _, found in state.answers() for p, v in zip(fractions(phis), found)]
    answers = spark.createDataFrame(rows, "day timestamp_ntz, phi decimal(18,9), answer double")
    events = io.table(spark, d, "events").where("value is not null").select(F.explode(F.expr("array(date_trunc('day', ts), date_trunc('day', ts) - interval 1 day)")).alias("day"), "value").withColumn("day", F.col("day").cast("timestamp_ntz"))
    ranks = events.join(F.broadcast(answers), "day").groupBy("day", "phi").agg(F.sum((F.col("value") < F.col("answer")).cast("long")).alias("less"), F.sum((F.col("value") == F.col("answer")).cast("long")).alias("equal"), F.count("*").alias("n"))
    target, last = F.col("phi").cast("double") * F.col("n"), F.greatest(F.col("less"), F.col("less") + F.col("equal") - 1)
    within = F.greatest(F.col("less") - target, target - last, F.lit(0.0)) / F.col("n") <= eps * (1 + 1e-9)
    truth = exact.by_counts(events, "value", phis, by=["day"]).withColumnRenamed("value", "exact")
    return truth.join(ranks, ["day", "phi"], "left").select("day", F.col("phi").cast("double").alias("phi"), "exact", F.coalesce(within, F.lit(False)).alias("within_eps"))


@query("sessions_by_user", """with e as (select user_id, ts, value, case when ts - lag(ts) over w < interval 30 minutes then 0 else 1 end as fresh from events window w as (partition by user_id order by ts)),
    s as (select *, sum(fresh) over (partition by user_id order by ts) as k from e) select user_id, min(ts) as started, count(*) as n, round(sum(value), 4) as total from s group by user_id, k""")
def _(spark, d):
    made = streams.sessions(io.table(spark, d, "events"))
    return made.select("user_id", F.col("start").cast("timestamp_ntz").alias("started"), "n", F.round("total", 4).alias("total"))


@query("stream_running_quantiles", quantile_sql("select value from events", QUARTILES, extra=", true as within_eps", value="exact"))
def _(spark, d):
    state = streams.RunningSummary("value", 0.05, QUARTILES)
    live = io.stream(spark, d, "events", _SCHEMA).select("value")
    live.writeStream.foreachBatch(state).trigger(availableNow=True).start().awaitTermination()
    last = state.answers[-1]
    answers = spark.createDataFrame([(p, float(v)) for p, v in zip(fractions(QUARTILES), last[2])], "phi decimal(18,9), value double")
    return checked(io.table(spark, d, "events"), "value", answers, 0.05)


@query("stream_state_quantiles", quantile_sql("select event_type, value from events", QUARTILES, by="event_type", extra=", true as within_eps", value="exact"))
def _(spark, d):
    live = io.stream(spark, d, "events", _SCHEMA).select("event_type", "value")
    found = io.run_available(streams.stateful_quantiles(live, "value", 0.05, QUARTILES, by=["event_type"]), "update")
    last = found.groupBy("event_type", "phi").agg(F.max_by("value", "n").alias("answer"))  # an answer for each trigger
    events = io.table(spark, d, "events").select("event_type", "value")
    ranks = events.join(F.broadcast(last), "event_type").groupBy("event_type", "phi").agg(F.sum((F.col("value") < F.col("answer")).cast("long")).alias("less"), F.sum((F.col("value") == F.col("answer")).cast("long")).alias("equal"), F.count("*").alias("n"))
    target = F.col("phi").cast("double") * F.col("n")
    within = F.greatest(F.col("less") - target, target - F.greatest(F.col("less"), F.col("less") + F.col("equal") - 1), F.lit(0.0)) / F.col("n") <= 0.05 * (1 + 1e-9)
    truth = exact.by_counts(events, "value", QUARTILES, by=["event_type"]).withColumnRenamed("value", "exact")
    return truth.join(ranks, ["event_type", "phi"], "left").select("event_type", F.col("phi").cast("double").alias("phi"), "exact", F.coalesce(within, F.lit(False)).alias("within_eps"))
