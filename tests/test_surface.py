import math

import pytest
from pyspark.sql import functions as F

from privmargins.functions.noise import NoiseSource
from privmargins.operators import hist, measures
from privmargins.operators.accountant import Budget
from privmargins.operators.cube import release_cube
from privmargins.operators.domain import Domain
from privmargins.plans import fixtures as fx
from privmargins.plans import release as rel
from privmargins.sources import tables

SF = "/root/testdata/sf0.001"
NONE = NoiseSource("x", "none")


def test_coverage_and_negativity(spark):
    errors = spark.createDataFrame([(r, m, 10.0 * r) for r in range(4) for m in (1, 2)], "run int, mask bigint, l1 double")
    assert measures.coverage(errors, {1: 25.0, 2: 15.0}).first().asDict() == {"runs": 4, "exceeded": 0.5}
    runs = spark.createDataFrame([(0, 1.0), (0, -1.0), (1, 2.0)], "run int, cnt double")
    assert measures.negativity_rate(runs).first().asDict() == {"runs": 2, "rate": 0.5}


def test_noise_rarely_breaks_the_bound_in_spark(spark):
    """Noisy coefficients read back without a fit stay under the bound of the fitted ones in nearly all runs."""
    f, masks = fx.F2, [7]
    df = f.rows(spark, SF)
    h = rel.cut(hist.histogram(df, f.domain), "h")
    true, out = hist.marginals(h, masks), None
    for run in range(6):
        one = measures.l1_error(true, rel.release_independent(df, f.domain, masks, 1.0, NoiseSource(f"r{run}"), hist=h).marginals).withColumn("run", F.lit(run))
        out = one if out is None else out.unionByName(one)
    assert measures.coverage(out, {7: measures.bound_marginal_lp(3, masks, 1.0, 0.05)}).first()["exceeded"] == 0


def test_small_formulas():
    assert measures.workload_size([3, 5], [0, 1, 2, 3, 4, 5]) == {"requested": 2, "needed": 6, "cells": 8}
    assert measures.laplace_variance(3.0) == 18.0
    g = measures.fit_guarantee([10, 0], [13, -4], [12, 0], "max")
    assert g["fit_to_truth"] <= g["twice_noise"] and g["noise"] == 4
    assert measures.fit_guarantee([1, 1], [2, 3], [1, 2], "sum")["noise"] == 3
    assert measures.bound_rough(2, 10, 1.0, 0.05) == pytest.approx(32 * 10 * math.log(200) + 10)


def test_cube_navigation(spark):
    t = {n: tables.load(spark, SF, n) for n in ("customer", "nation", "region")}
    dims = [(t["nation"], F.expr("c_nationkey = n_nationkey")), (t["region"], F.expr("n_regionkey = r_regionkey"))]
    budget = Budget(1e9)
    cube = release_cube(t["customer"], dims, fx.F4.domain, [["region", "nation_in_region"], ["segment", "region"]], 1e6, "coefficient_lp", NONE, budget, where=F.expr("c_acctbal >= 0"))
    truth = t["customer"].where("c_acctbal >= 0").join(t["nation"], F.expr("c_nationkey = n_nationkey"))
    want = {(str(r["n_regionkey"]), r["c_mktsegment"]): r["n"] for r in truth.groupBy("n_regionkey", "c_mktsegment").agg(F.count("*").alias("n")).collect()}
    got = {(r["region"], r["segment"]): r["cnt"] for r in cube.level("segment", "region").where("not unused and cnt > 0").collect()}
    assert got == want
    assert cube.slice({"region": "1"}, "segment").where("not unused").agg(F.sum("cnt")).first()[0] == sum(v for (r, _), v in want.items() if r == "1")
    assert cube.dice({"region": ["1", "2"]}, "segment").agg(F.sum("cnt")).first()[0] == sum(v for (r, _), v in want.items() if r in "12")
    up = cube.roll_up(cube.level("segment", "region"), "region").where("region = '3'").first()["cnt"]
    assert up == sum(v for (r, _), v in want.items() if r == "3")
    assert cube.drill_down("4", "region", "nation_in_region").where("not unused").count() == 5
    assert budget.spent == 1e6


def test_sources_and_sinks(spark, tmp_path):
    r = rel.release_exact(fx.F1.rows(spark, SF), fx.F1.domain, [3, 28]).marginals
    tables.save(r, str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == r.count()
    tables.load(spark, SF, "region").write.option("header", True).csv(str(tmp_path / "region.csv"))
    assert tables.load(spark, str(tmp_path), "region", "csv", "r_regionkey int, r_name string").count() == 5
    with pytest.raises(ValueError):
        tables.load(spark, str(tmp_path), "region", "csv")
    tables.register_views(spark, SF)
    assert spark.sql("SELECT count(*) FROM nation").first()[0] == 25
    assert tables.star(spark, SF, ["l_quantity", "r_name"]).count() == tables.load(spark, SF, "lineitem").count()


def test_plans_push_down_and_prune(spark):
    rows = fx.F1.rows(spark, SF).where("o_totalprice > 1000")
    plan = hist.histogram(rows, fx.F1.domain)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_totalprice), GreaterThan(o_totalprice,1000.0)]" in plan
    assert "o_custkey" not in plan and "partial_count" in plan and "Python" not in plan


def test_unused_codes_are_structural_zeros(spark):
    d = Domain([fx.FLAG])
    r = rel.release_marginals(fx.F2.rows(spark, SF), d, [3], 0.01, source=NoiseSource("s"))
    assert r.marginals.where("cell = 3").first()["cnt"] == 0
    fast = rel.release_marginals_fast(fx.F2.rows(spark, SF), d, [3], 0.01, source=NoiseSource("s"))
    assert d.decode(fast.marginals).where("unused").count() == 1
