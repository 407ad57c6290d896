import numpy as np
import pytest
from pyspark.sql import functions as F

from rankengine import exact, measure
from rankengine.domain import Domain, fractions, grid
from rankengine.summaries import digest


def test_positions(spark):
    df = spark.createDataFrame([(v,) for v in [5, 1, 4, 4, None, 2, 3, 9, 9, 9, 0]], "v int")
    s = sorted([5, 1, 4, 4, 2, 3, 9, 9, 9, 0])
    for phi in ("0.1", "0.25", "0.5", "0.7", "0.999"):
        want = s[int(float(phi) * 10 + 1e-12)]
        for f in (exact.by_sort, exact.by_counts):
            assert f(df, "v", [phi]).first()["value"] == want
        assert exact.multipass(df, "v", [phi]).first()["value"] == want
    assert [exact.select_kth(df, "v", k) for k in range(10)] == s
    with pytest.raises(IndexError):
        exact.select_kth(df, "v", 10)


def test_empty_one_row_and_bad_fractions(spark):
    df = spark.createDataFrame([(None,), (3.0,)], "v double")
    assert exact.by_sort(df, "v", ["0.5"]).collect()[0]["value"] == 3.0
    for f in (exact.by_sort, exact.by_counts, exact.multipass):
        assert f(df.where("v > 5"), "v", ["0.5"]).collect() == []
    for phi in (0, 1, -0.1, 1.5):
        with pytest.raises(ValueError):
            fractions([phi])
    with pytest.raises(TypeError):
        exact.by_sort(spark.sql("select map(1, 2) as m"), "m", ["0.5"])


def test_rank_interval_of_ties(spark):
    df = spark.createDataFrame([(v,) for v in [1, 2, 2, 2, 3]], "v int")
    got = {r["x"]: (r["less"], r["equal"], r["n"]) for r in exact.rank(df, "v", [0, 2, 3, 7]).collect()}
    assert got == {0: (0, 0, 5), 2: (1, 3, 5), 3: (4, 1, 5), 7: (5, 0, 5)}
    answers = spark.sql("select cast(0.6 as decimal(18,9)) as phi, 2 as value union all select cast(0.2 as decimal(18,9)), 3")
    errors = {float(r["phi"]): r["err"] for r in measure.rank_error(df, "v", answers).collect()}
    assert errors[0.6] == 0 and errors[0.2] == pytest.approx(0.6)


def test_no_negative_multiplicities(spark):
    bad = spark.createDataFrame([(1, 1), (1, -1), (2, -1)], "item long, delta int")
    with pytest.raises(Exception, match="more deletions than insertions"):
        exact.remaining(bad).collect()
    assert exact.remaining(bad.where("item = 1")).collect() == []


def test_domains(spark):
    df = spark.createDataFrame([(0.29,), (104999.91,), (None,)], "v double")
    assert [r["item"] for r in Domain("cents", 24).checked(df, "v").orderBy("item").collect()] == [29, 10499991]
    with pytest.raises(Exception, match="outside the universe"):
        Domain("cents", 8).checked(df, "v").collect()
    values = [-np.inf, -3.5e38 / 2, -1.0, -1e-40, -0.0, 0.0, 1e-45, 1e-38, 0.1, 1.0, 1.0000001, 16777216.0, 3e38, np.inf, np.nan]
    f = spark.createDataFrame([(i, float(np.float32(v))) for i, v in enumerate(values)], "i int, v float")
    codes = [r["c"] for r in f.select("i", Domain("float", 32).encode("v").alias("c")).orderBy("i").collect()]
    assert codes == sorted(codes) and codes[4] == codes[5] and len(set(codes)) == len(values) - 1
    bits = np.array([1.0, 0.1, -1.0], np.float32).view(np.uint32)
    assert codes[9] == int(bits[0]) + 2**31 and codes[8] == int(bits[1]) + 2**31 and codes[2] == 2**32 - 1 - int(bits[2])


def test_no_single_task_sort_of_rows(spark):
    df = spark.range(100_000).withColumn("v", F.rand(1))
    plan = exact.by_sort(df, "v", ["0.5"])._jdf.queryExecution().executedPlan().toString()
    assert "SinglePartition" not in plan


@pytest.mark.parametrize("eps", [0.1, 0.02])
def test_digest(spark, eps):
    items = spark.range(20_000).selectExpr("cast(pow(rand(3), 3) * 65535 as long) as item").cache()
    made = digest.build(items, "item", 16, eps, middle=8).cache()
    assert made.agg(F.sum("c")).first()[0] == 20_000 and made.count() <= 3 * digest.factor(16, eps)
    assert {tuple(r) for r in made.collect()} == {tuple(r) for r in digest.build(items, "item", 16, eps, middle=14).collect()}
    assert measure.guarantee(measure.rank_error(items, "item", digest.query(made, grid(eps))), eps).first()["ok"]
