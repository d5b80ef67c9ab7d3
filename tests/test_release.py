import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from privmargins.functions.bits import closure, i_way, submasks
from privmargins.functions.noise import NoiseSource
from privmargins.operators import attacks, baselines, hist, lp, measures, mechanism, synthetic, units, walsh, wide
from privmargins.operators.accountant import AlreadyReleased, Budget, BudgetExceeded, Ledger, group_epsilon
from privmargins.plans import fixtures as fx
from privmargins.plans import release as rel

SF = "/root/testdata/sf0.001"
S = NoiseSource("s42")


def brute_max(rows, target):
    """Optimum of the largest residual over non-negative tables, over all supports: min over vertices by a fine dual search."""
    best = math.inf
    n = rows.shape[1]
    for size in range(n + 1):
        for cells in itertools.combinations(range(n), size):
            for fixed in itertools.combinations(range(len(target)), size + 1):
                for signs in itertools.product((1, -1), repeat=size + 1):
                    a = np.array([[*rows[i, list(cells)], s] for i, s in zip(fixed, signs, strict=True)], float)
                    if abs(np.linalg.det(a)) < 1e-9:
                        continue
                    x = np.linalg.solve(a, target[list(fixed)])
                    w = np.zeros(n)
                    w[list(cells)] = x[:-1]
                    if (w >= -1e-9).all():
                        best = min(best, np.abs(target - rows @ w).max())
    return best


@pytest.mark.parametrize("seed", range(6))
def test_fit_is_optimal_by_enumeration(seed):
    rng = np.random.default_rng(seed)
    parities = [(m, None) for m in range(3 + seed % 2)]
    target = rng.normal(0, 10, len(parities))
    term = lp.Term(parities, target, "max")
    rows = term.rows(np.arange(4))
    assert lp.solve([term], lp.Cells(2)).value == pytest.approx(brute_max(rows, target), abs=1e-6)


def test_fit_closed_form():
    for chi, b, table in (((4, 10), 3, {0: 7}), ((-5, 2), 5, {}), ((4, 2), 0, {0: 3, 1: 1})):
        out = lp.solve([lp.Term([(0, None), (1, None)], np.array(chi, float), "max")], lp.Cells(1))
        assert out.value == pytest.approx(b) and out.gap == pytest.approx(0, abs=1e-6)
        assert {c: pytest.approx(w) for c, w in table.items()} == out.table or b > 0


@pytest.mark.parametrize(("k", "i"), [(3, 2), (5, 2), (8, 2)])
def test_fit_properties(k, i):
    rng = np.random.default_rng(k)
    cells, masks = np.arange(1 << k), closure(i_way(k, i))
    parities = [(m, None) for m in masks]
    rows = lp.Term(parities, np.zeros(0), "max").rows(cells)
    x = rng.multinomial(5000, rng.dirichlet(np.full(1 << k, 0.2)))
    truth = rows @ x
    for scale in (1, 100, 4000):
        noisy = truth + rng.laplace(0, scale, len(masks))
        for norm in ("max", "sum"):
            term = lp.Term(parities, noisy, norm)
            out = lp.solve([term], lp.Cells(k))
            assert out.status == "optimal" and out.gap == pytest.approx(0, abs=1e-5 * max(1, out.value))
            assert out.value <= lp.norm_of(noisy - truth, term) + 1e-6
            assert len(out.table) <= len(masks) and all(w > 0 for w in out.table.values())
            assert lp.rounding_change(out.table) <= len(masks) / 2
            w = np.array([out.table.get(int(c), 0.0) for c in cells])
            assert out.gap >= -1e-9
            assert lp.norm_of(rows @ w - truth, term) <= 2 * lp.norm_of(noisy - truth, term) + 1e-6


def test_pricing_agrees(spark):
    duals = {m: float(m % 7) - 3 for m in i_way(10, 2)}
    every = lp.price_all(duals, 10)
    got = lp.price_distributed(spark, duals, 10, 5).collect()
    assert [r["price"] for r in got] == sorted(every.tolist(), reverse=True)[:5]
    assert all(every[r["cell"]] == r["price"] for r in got)


def test_objectives_and_lexicographic(spark):
    meas = mechanism.measure_coefficients(fx.F2.rows(spark, SF), fx.F2.domain, [7], 0.05, S)
    assert meas.allowed == [0, 1, 2, 4, 5, 6]
    first = lp.fit(meas, "max_coef")
    both = lp.fit(meas, lexicographic=["max_coef", "sum_cell"])
    held = lp.norm_of(both.residuals[1], lp.term_for(meas, "max_coef"))
    assert held <= first.value * (1 + 1e-5) + 1e-4 and both.value >= lp.fit(meas, "sum_cell").value - 1e-4
    assert both.value <= lp.norm_of(lp.term_for(meas, "sum_cell").target - lp.term_for(meas, "sum_cell").rows(np.array(list(first.table))) @ np.array(list(first.table.values())), lp.term_for(meas, "sum_cell")) + 1e-4
    assert lp.fit(meas, {"max_coef": 1.0, "sum_coef": 0.5}).status == "optimal"
    with pytest.raises(ValueError):
        lp.fit(meas, "nothing")


def test_bounds_hold_over_many_seeds(spark):
    f, masks = fx.F2, [7]
    df = f.rows(spark, SF)
    h = rel.cut(hist.histogram(df, f.domain), "h")
    true = {r["cell"]: r["cnt"] for r in hist.marginals(h, masks).collect()}
    chi = {r["mask"]: r["chi"] for r in walsh.coefficients(h, closure(masks)).collect()}
    allowed = f.domain.allowed()
    bound = measures.bound_coefficient_lp(3, 8, 1.0, 0.05)
    assert bound == pytest.approx(2606, abs=1)
    over = 0
    for seed in range(200):
        source = NoiseSource(f"seed{seed}")
        noisy = np.array([chi[m] + source.number(16.0, m) for m in sorted(chi)])
        table = lp.round_table(lp.solve([lp.Term([(m, None) for m in sorted(chi)], noisy, "max")], lp.Cells(f.domain.k, allowed)).table)
        over += sum(abs(true[c] - table.get(c, 0)) for c in true) > bound
    assert over / 200 <= 0.05


def test_shift_makes_tables_non_negative():
    """The zero table is the worst case: all negativity is noise."""
    rng, k = np.random.default_rng(9), 6
    needed = closure(i_way(k, 2))
    for t in (1.0, 2.0, 3.0):
        bad = 0
        for _ in range(400):
            chi = np.zeros(1 << k)
            chi[needed] = rng.laplace(0, 2 * len(needed), len(needed))
            chi[0] += rel.shift_amount(len(needed), 1.0, t)
            bad += walsh.fwht(chi).min() < 0
        assert bad / 400 <= math.exp(-t)


def test_exact_shift_theorem():
    rng, k = np.random.default_rng(3), 5
    for _ in range(200):
        x = rng.integers(0, 4, 1 << k)
        masks = rng.choice(1 << k, 9, replace=False)
        delta = np.zeros(1 << k)
        delta[masks] = rng.laplace(0, 5, 9)
        chi = walsh.fwht(x.astype(float)) + delta
        chi[0] += np.abs(delta).sum()
        assert walsh.fwht(chi).min() / (1 << k) >= -1e-9


def test_release_shapes(spark):
    f, masks = fx.F1, i_way(5, 2)
    df = f.rows(spark, SF)
    budget = Budget(3.0)
    r = rel.release_marginals(df, f.domain, masks, 1.0, source=S, budget=budget)
    assert budget.left == pytest.approx(2.0)
    assert r.marginal(1).agg(F.sum("cnt")).first()[0] == sum(r.table.values())
    assert r.bound(1, 0.05) < r.bound(3, 0.05)
    assert {round(x["s"], 6) for x in r.percent().groupBy("mask").agg(F.sum("percent").alias("s")).collect()} == {100.0}
    fast = rel.release_marginals_fast(df, f.domain, masks, 1.0, source=S)
    sub = fast.marginal(1).agg(F.sum("cnt")).first()[0]
    n = df.count()
    assert abs(sub - n - rel.shift_amount(16, 1.0, 3.0)) < 32 * 20
    with pytest.raises(ValueError):
        fast.marginal(31)
    for bad in (lambda: rel.release_marginals(df, f.domain, masks, 0.0), lambda: rel.shift_amount(4, 1.0, 0.5), lambda: measures.bound_rough(2, 4, 1.0, 1.0), lambda: rel.release_marginals(df, f.domain, [99], 1.0)):
        with pytest.raises(ValueError):
            bad()


def test_no_raw_table_behind_a_measurement(spark):
    f = fx.F1
    df = f.rows(spark, SF)
    for meas in (mechanism.measure_coefficients(df, f.domain, [3], 1.0, S), mechanism.measure_marginals(df, f.domain, [3], 1.0, S)):
        files = meas.table.inputFiles()
        assert files and not any("testdata" in x for x in files)
        plan = rel.shift_nonneg(meas, 3.0).table if meas.kind == "chi" else meas.table
        assert not any("testdata" in x for x in plan.inputFiles())


def test_budget_and_ledger(spark, tmp_path):
    ledger = Ledger(spark, str(tmp_path / "ledger"), 1.0)
    assert ledger.spend("a", 0.5) and not ledger.spend("a", 0.5)
    again = Ledger(spark, str(tmp_path / "ledger"), 1.0)
    assert again.left == pytest.approx(0.5)
    with pytest.raises(BudgetExceeded):
        again.spend("b", 0.6)
    with pytest.raises(ValueError):
        again.spend("a", 0.1)
    assert group_epsilon(0.5, 3) == 1.5
    meas = mechanism.measure_marginals(fx.F1.rows(spark, SF), fx.F1.domain, [3], 1.0, S)
    meas.save(str(tmp_path / "m"))
    back = mechanism.NoisyMeasurements.load(spark, str(tmp_path / "m"))
    assert back.values() == meas.values() and back.requested == [3]


def test_every_release_is_charged(spark):
    f, df = fx.F2, fx.F2.rows(spark, SF)
    budget = Budget(1.0)
    rel.release_marginals_fast(df, f.domain, [3], 0.9, budget=budget)
    assert budget.spent == pytest.approx(0.9)
    for masks in ([3], [4], [7]):
        with pytest.raises(BudgetExceeded):
            rel.release_marginals_fast(df, f.domain, masks, 0.9, budget=budget)
    budget = Budget(10.0)
    for k, make in enumerate([rel.release_marginals, rel.release_marginals_direct, rel.release_marginals_fast, rel.release_independent, rel.release_cells]):
        make(df, f.domain, [3], 0.5, budget=budget)
        assert budget.spent == pytest.approx(0.5 * (k + 1))
    rel.release_by_order(df, f.domain, [3], {1: 0.25, 2: 0.25}, budget=budget)
    assert budget.spent == pytest.approx(3.0)


def test_a_named_release_is_replayed_and_never_drawn_twice(spark):
    f, df, budget = fx.F2, fx.F2.rows(spark, SF), Budget(2.0)
    named = NoiseSource("s42", release="first", population="orders of May")
    one = rel.release_independent(df, f.domain, [3], 0.5, named, budget)
    two = rel.release_independent(df.limit(0), f.domain, [3], 0.5, named, budget)
    assert one.measurements.values() == two.measurements.values() and budget.spent == 0.5
    rel.release_independent(df, f.domain, [3], 0.25, named, budget)
    assert budget.spent == 0.75
    restarted = Budget(2.0, dict(budget.entries))
    with pytest.raises(AlreadyReleased):
        rel.release_independent(df, f.domain, [3], 0.5, named, restarted)


def test_noise_differs_by_release_table_kind_and_epsilon(spark):
    f, df = fx.F2, fx.F2.rows(spark, SF)
    truth = {(r["mask"], r["cell"]): r["cnt"] for r in rel.release_exact(df, f.domain, [3]).marginals.collect()}

    def noise(source, masks=(3,), eps=1.0):
        m = mechanism.measure_marginals(df, f.domain, list(masks), eps, source)
        return [round((v - truth[key]) / m.scale, 9) for key, v in sorted(m.values().items()) if key in truth]

    same = NoiseSource("s", release="a")
    assert noise(same) == noise(same)
    others = [noise(x) for x in (same, S, S, NoiseSource("s", release="b"), NoiseSource("s", release="a", population="other"))] + [noise(same, eps=2.0), noise(same, masks=(3, 4))]
    assert len({tuple(x) for x in others}) == len(others)
    cells = rel.release_cells(df, f.domain, [3], 1.0, same).measurements
    whole = mechanism.measure_marginals(df, f.domain, [7], 1.0, same)
    assert all(abs(v - whole.values()[key]) > 1e-6 for key, v in cells.values().items())


def test_bounds_by_method(spark):
    f, masks = fx.F1, i_way(5, 2)
    df = f.rows(spark, SF)
    true = rel.release_exact(df, f.domain, masks)
    assert true.bound(1, 0.05) == 0 and true.marginal(1).agg(F.sum("cnt")).first()[0] == df.count()
    made = [rel.release_marginals(df, f.domain, masks, 1.0, o, S) for o in (*lp.OBJECTIVES, {"max_coef": 1.0, "sum_cell": 0.01})]
    made += [rel.release_marginals_direct(df, f.domain, masks, 1.0, o, S) for o in ("max_cell", "sum_cell", "max_marginal_l1")]
    made += [rel.release_marginals_fast(df, f.domain, masks, 1.0, 3.0, S), rel.release_independent(df, f.domain, masks, 1.0, S), rel.release_cells(df, f.domain, masks, 1.0, S)]
    made += [rel.release_by_order(df, f.domain, masks, {1: 0.7, 2: 0.3}, source=S), rel.release_marginals(df, f.domain, masks, 1.0, source=S, lexicographic=["max_coef", "sum_cell"])]
    for r in made:
        for e in measures.l1_error(true.marginals, r.marginals).collect():
            assert e["l1"] <= r.bound(e["mask"], 0.05), (r.method, r.objective)
    assert made[9].method == "fast" and made[9].bound(3, 0.05) > rel.shift_amount(16, 1.0, 3.0)
    fixed = rel.project_consistent(spark, made[10].measurements.table, f.domain, masks, 1.0)
    with pytest.raises(ValueError):
        fixed.bound(3, 0.05)


def test_rows_outside_the_domain_are_counted_apart(spark):
    f = fx.F2
    df = spark.createDataFrame([("A", "F"), ("R", "O"), ("Z", "O"), (None, "F")], "l_returnflag string, l_linestatus string")
    h = hist.histogram(df, f.domain, "other")
    assert {r["cell"]: r["cnt"] for r in h.collect()} == {-1: 2, 0: 1, 6: 1}
    assert hist.marginals(h, [7]).agg(F.sum("cnt")).first()[0] == 2
    for plan in ("cells", "kernel", "sets"):
        assert hist.counted(df, f.domain, [7, 1], plan, "other").where("mask = 1").agg(F.sum("cnt")).first()[0] == 2
    assert {r["mask"]: r["chi"] for r in walsh.coefficients(h, [0, 4]).collect()} == {0: 2, 4: 0}
    assert [tuple(r) for r in f.domain.check(df).collect()] == [(2, 0)]


def test_linear_program_on_many_cells(spark):
    rng, k = np.random.default_rng(4), 22
    cells = rng.integers(0, 1 << k, 400)
    masks = closure(i_way(k, 1))
    chi = (1 - 2 * (np.bitwise_count(np.array(masks)[:, None] & cells[None, :]).astype(int) & 1)).sum(1)
    noisy = chi + rng.laplace(0, 2 * len(masks), len(masks))
    term = lp.Term([(m, None) for m in masks], noisy, "max")
    out = lp.solve([term], lp.Cells(k))
    assert out.status == "optimal" and 0 <= out.gap <= 1e-5 * max(1.0, out.value) and len(out.table) <= len(masks)
    assert out.value <= np.abs(noisy - chi).max() + 1e-6
    far = lp.solve([lp.Term(term.functionals[:5], noisy[:5], "max")], lp.Cells(25, spark=spark), batch=4)
    assert far.status == "optimal"
    with pytest.raises(ValueError):
        lp.Cells(40, spark=spark)


def test_cell_prices_as_coefficients():
    rng, k = np.random.default_rng(8), 6
    pairs = [(m, c) for m in (3, 12, 52) for c in submasks(m)]
    y = rng.normal(size=len(pairs))
    duals = {}
    term = lp.Term(pairs, np.zeros(len(pairs)), "max", scale=rng.random(len(pairs)) + 0.5)
    term.add_duals(y, duals)
    assert np.allclose(lp.price_all(duals, k), y @ term.rows(np.arange(1 << k)))


def test_sensitivity_by_moving_a_row():
    rng, k = np.random.default_rng(5), 4
    masks = closure(i_way(k, 2))
    for _ in range(50):
        x = rng.integers(0, 5, 1 << k)
        y = x.copy()
        a, b = rng.integers(0, 1 << k, 2)
        y[a] -= 1
        y[b] += 1
        moved = np.abs(walsh.fwht(x) - walsh.fwht(y))[masks].sum()
        assert moved <= mechanism.sensitivity("chi", len(masks))
        assert moved / 2 ** (k / 2) <= mechanism.sensitivity("phi", len(masks), k)
    assert mechanism.sensitivity("marginals", 10, neighbours="add_remove") == 10


def test_measures_numbers():
    assert measures.bound_coefficient_lp(2, 16, 1, 0.05) == pytest.approx(2969, abs=1)
    assert measures.bound_marginal_lp(2, i_way(5, 2), 1, 0.05) == pytest.approx(2179, abs=1)
    assert measures.bound_coefficient_lp(2, 16, 1, 0.05, tight=True) < 2969
    assert measures.equivalent_rows(16, 1.0)["shifted"] == 3072
    assert measures.cell_noise_variance(5, 2, 1.0) == 8 * 8
    for k, i, order in ((5, 2, "cells"), (8, 1, "coefficient"), (8, 2, "cells"), (16, 2, "coefficient")):
        masks = i_way(k, i)
        sd = {r: measures.expected_sd(r, k, masks, masks[0], 1.0) for r in rel.METHODS}
        assert min(sd, key=sd.get) == order
        assert (sd["coefficient"] < sd["cells"]) == (len(closure(masks)) < 2 ** (k / 2))
    assert rel.choose_method(fx.F6.domain, fx.F6.domain.attr_i_way(2), 1.0)[0]["method"] == "fast"
    assert measures.perturbation_norm(4, 2, 1.0)["sd"] == pytest.approx(2 * 4)


def test_direct_release_shows_inconsistency(spark):
    f, masks = fx.F1, i_way(5, 2)
    r = rel.release_independent(f.rows(spark, SF), f.domain, masks, 1.0, S)
    assert measures.consistency_gap(r.marginals).agg(F.max("gap")).first()[0] > 1
    assert measures.cell_defects(r.marginals).first()["fractional"] == 40


def test_suppression_rounding_adjustment():
    rng = np.random.default_rng(11)
    x = rng.integers(0, 30, (5, 6)).astype(float)
    hidden = baselines.suppress(x, 4)
    assert hidden[(x > 0) & (x < 4)].all()
    for lines in (hidden, hidden.T):
        assert not (lines.sum(1) == 1).any()
    y = baselines.controlled_round(x, 5)
    assert (np.abs(x - y) < 5).all() and (y % 5 == 0).all()
    with pytest.raises(ValueError):
        baselines.controlled_round(np.zeros((2, 2, 2)), 5)
    for norm in ("l1", "l2"):
        z = baselines.tabular_adjust(x, 4, norm)
        small = (x > 0) & (x < 4)
        assert np.isin(np.round(z[small], 6), [0, 4]).all() and np.allclose(z.sum(0), x.sum(0), atol=1e-5) and np.allclose(z.sum(1), x.sum(1), atol=1e-5)
    assert baselines.amplification(0.5, [2]) == pytest.approx(3)
    assert baselines.breach_free(3, 0.1, 0.5) and not baselines.breach_free(20, 0.1, 0.5)
    assert baselines.breach(0.1, 0.6, 0.1, 0.5)


def test_reconstruction_bound():
    rng = np.random.default_rng(2)
    n, error = 9, 1.0
    bits = rng.integers(0, 2, n)
    answers = {s: float(np.dot(s, bits)) + rng.uniform(-error, error) for s in itertools.product((0, 1), repeat=n)}
    found = attacks.exhaustive_candidate(n, answers, error)
    assert (found != bits).sum() <= 4 * error


def test_randomised_response_is_unbiased(spark):
    f = fx.F1
    df = f.rows(spark, "/root/testdata/sf0.01")
    seen = baselines.randomised_response(df, f.domain, 0.6, S, "o_orderkey").groupBy("cell").agg(F.count("*").alias("cnt"))
    back = baselines.reconstruct(hist.marginals(seen, [3, 28, 31]), f.domain, 0.6)
    true = rel.release_exact(df, f.domain, [3, 28, 31]).marginals
    for r in measures.l1_error(true, back).collect():
        assert r["l1"] < 40 * math.sqrt(15000) and r["l1"] > 1


def test_synthetic_and_units(spark):
    rows = synthetic.synthesize(spark, {0: 25_001, 5: 3}, fx.F2.domain)
    assert rows.count() == 25_004 and rows.columns == ["cell", "flag", "linestatus"]
    capped = units.cap_rows(fx.F1.rows(spark, SF), "o_custkey", "o_orderkey", 3, "s")
    assert units.largest_unit(capped, "o_custkey").first()[0] == 3


def test_wide_agrees_with_one_word(spark):
    from privmargins.operators.domain import Domain

    emb = spark.read.parquet(f"{SF}/embeddings.parquet")
    sets = [(0, 1), (5, 40, 61)]
    bits = wide.BitColumns.of_predicates([f"element_at(embedding, {i + 1}) > 0" for i in range(64)])
    got = {(r["attrs"], r["cell"]): round(r["cnt"]) for r in wide.wide_marginals(wide.wide_coefficients(emb, bits, wide.set_closure(sets)), sets).collect()}
    assert sum(v for (a, _), v in got.items() if a == "0,1") == emb.count()
    d = Domain(fx.sign_domain(62).attributes)
    m = sum(1 << p for p in sets[1])
    for r in hist.marginals(hist.histogram(emb, d), [m]).collect():
        local = sum((r["cell"] >> p & 1) << j for j, p in enumerate(sets[1]))
        assert got[("5,40,61", local)] == r["cnt"]
