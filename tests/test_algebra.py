import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from privmargins.functions import bits
from privmargins.functions.noise import NoiseSource
from privmargins.operators import hist, walsh
from privmargins.operators.domain import Attribute, Domain
from privmargins.plans import fixtures as fx

GOLDEN = {
    # chi of masks 0, 1, 2, ... at sf0.01
    "lineitem": [60000, 20148, 19908, -19944, -128, 28, -72, 84],
    "orders": [15000, 5042, 4824, -5134, 2954, 860, 1070, -1024, 2954, 916, 990, -1048, 2988, 998, 1036, -954],
    "flags": [60000, 19908, -128, -72, 208, -4, -108, -124, 6286, 2122, -102, -398, -106, 274, -322, 54],
    "events": [10000, 1938, 2004, 2010, 6036, -2026, -1960, -1954, 198, 12, -102, 36, 222, 36, -78, 60],
    "quality": [399, -229, 217, -203, -283, 169, -141, 143, 297, -167, 151, -145, -217, 135, -87, 89],
    "turns": [536, 488, -22, -70, 40, -8, -270, -318, 98, 50, -4, -52, -10, -58, -48, -96],
}


def basis(k):
    a = np.arange(1 << k)
    return (1 - 2 * (np.bitwise_count(a[:, None] & a[None, :]) & 1).astype(int)) / 2 ** (k / 2)


@pytest.mark.parametrize("k", [1, 3, 5])
def test_basis_is_orthonormal_and_its_own_inverse(k):
    f = basis(k)
    assert np.allclose(f @ f.T, np.eye(1 << k))
    x = np.random.default_rng(k).integers(0, 90, 1 << k)
    assert np.allclose(walsh.fwht(x) / 2 ** (k / 2), f @ x)
    assert (walsh.fwht(walsh.fwht(x)) >> k == x).all()


def test_marginals_of_basis_vectors():
    k, f = 4, basis(4)
    for beta in range(16):
        for alpha in range(16):
            m = np.zeros(16)
            np.add.at(m, np.arange(16) & beta, f[alpha])
            cells = np.array(bits.submasks(beta))
            if bits.is_sub(alpha, beta):
                signs = 1 - 2 * (np.bitwise_count(alpha & cells) & 1).astype(int)
                assert np.allclose(m[cells], signs * 2.0 ** (k / 2 - bits.order(beta)))
                assert np.isclose(np.abs(m).sum(), 2 ** (k / 2))
            else:
                assert np.allclose(m, 0)


@given(st.lists(st.integers(0, 255), min_size=1, max_size=5))
@settings(deadline=None)
def test_closure(masks):
    c = bits.closure(masks)
    assert c == sorted(set(c)) and set(masks) <= set(c) and 0 in c
    assert all(s in c for m in c for s in bits.submasks(m))
    assert bits.closure(bits.maximal(masks)) == c


def test_mask_counts():
    from math import comb

    for k, i in ((5, 1), (5, 2), (8, 3)):
        assert len(bits.i_way(k, i)) == comb(k, i)
        assert len(bits.closure(bits.i_way(k, i))) == sum(comb(k, j) for j in range(i + 1))
    assert bits.closure([0b011, 0b110]) == [0, 1, 2, 3, 4, 6]
    with pytest.raises(ValueError):
        bits.check_masks([32], 5)
    with pytest.raises(ValueError):
        bits.check_masks([], 5)


@pytest.mark.parametrize("name", sorted(GOLDEN))
def test_golden_coefficients(spark, name):
    f = fx.ALL[name]
    rows = f.rows(spark, "/root/testdata/sf0.01")
    got = {r["mask"]: r["chi"] for r in walsh.coefficients(hist.histogram(rows, f.domain), list(range(len(GOLDEN[name])))).collect()}
    assert [got[m] for m in range(len(GOLDEN[name]))] == GOLDEN[name]


def test_golden_noise(spark):
    want = [21212.738205, 7126.799466, 7024.425417, -7041.631317, -57.963665, 2.674537, -25.209241, 31.23144]
    source = NoiseSource("s42")
    frame = bits.masks_df(spark, list(range(8))).select("mask", source.draw(16.0, F.col("mask")).alias("y"))
    got = {r["mask"]: r["y"] for r in frame.collect()}
    assert np.allclose([(GOLDEN["lineitem"][m] + got[m]) / 2**1.5 for m in range(8)], want, atol=1e-6)
    assert np.isclose(got[3], source.number(16.0, 3))


def test_noise_laws(spark):
    frame = spark.range(20000).select(*[NoiseSource("x", kind).draw(3.0, F.col("id")).alias(kind) for kind in ("laplace", "geometric", "none")])
    pdf = frame.toPandas()
    y = np.sort(pdf["laplace"].to_numpy())
    law = np.where(y < 0, np.exp(y / 3) / 2, 1 - np.exp(-y / 3) / 2)
    assert np.abs(law - (np.arange(20000) + 0.5) / 20000).max() < 0.015
    assert abs(y.mean()) < 0.15 and abs(y.var() - 18) < 1.5
    g = pdf["geometric"].to_numpy()
    a = np.exp(-1 / 3)
    assert (g == np.round(g)).all() and abs((g == 0).mean() - (1 - a) / (1 + a)) < 0.01 and abs(g.mean()) < 0.15
    assert (np.abs(g) >= 5).mean() == pytest.approx(2 * a**5 / (1 + a), abs=0.01)
    assert (pdf["none"] == 0).all()
    assert NoiseSource().salt != NoiseSource().salt
    with pytest.raises(ValueError):
        NoiseSource("x", "gauss")


def test_hand_sized_tables(spark):
    h = spark.createDataFrame([(0, 5), (2, 2), (3, 1)], "cell bigint, cnt bigint")
    got = {(r["mask"], r["cell"]): r["cnt"] for r in hist.marginals(h, [1, 2]).collect()}
    assert got == {(1, 0): 7, (1, 1): 1, (2, 0): 5, (2, 2): 3}
    one = spark.createDataFrame([(0, 1)], "cell bigint, cnt bigint")
    assert {r["chi"] for r in walsh.coefficients(one, [0, 1, 2, 3]).collect()} == {1}
    none = spark.createDataFrame([], "cell bigint, cnt bigint")
    assert [r["chi"] for r in walsh.coefficients(none, [0, 1]).collect()] == [0, 0]
    assert {r["cnt"] for r in hist.marginals(none, [3]).collect()} == {0}


def test_partitioning_changes_nothing(spark):
    f = fx.F1
    rows = f.rows(spark, "/root/testdata/sf0.001")
    a, b = (sorted(map(tuple, hist.histogram(x, f.domain).collect())) for x in (rows.repartition(1), rows.repartition(7)))
    assert a == b
    source = NoiseSource("s42")
    noisy = [sorted(map(tuple, hist.marginals(hist.histogram(x, f.domain), [3]).select("cell", source.draw(2.0, F.col("cell"))).collect())) for x in (rows.repartition(1), rows.repartition(7))]
    assert noisy[0] == noisy[1]


def test_plans_agree(spark):
    f = fx.F4
    rows = f.rows(spark, "/root/testdata/sf0.001")
    masks = f.domain.attr_i_way(2, up_to=True)
    one = {(r["mask"], r["cell"]): r["cnt"] for r in hist.marginals(hist.histogram(rows, f.domain), masks, dense=False).collect()}
    for other in (hist.marginals_by_sets, hist.marginals_by_kernel):
        assert {(r["mask"], r["cell"]): r["cnt"] for r in other(rows, f.domain, masks).collect()} == one
    back = walsh.marginals_from_coefficients(walsh.requested_coefficients(hist.histogram(rows, f.domain), masks), masks).where("abs(cnt) > 1e-9")
    assert {(r["mask"], r["cell"]): round(r["cnt"]) for r in back.collect()} == one


def test_domains(spark):
    d = Domain([Attribute.listed("x", "x", ["a", "b", "c"]), Attribute.bucket("y", "y", [1, 10]), Attribute.flag("z", "y > 5")])
    assert d.k == 5 and d.mask("y") == 12 and len(d.allowed()) == 18 and d.allowed() == sorted(d.allowed())
    rows = spark.createDataFrame([("a", 0.5), ("c", 1.0), ("q", 3.0), (None, 50.0)], "x string, y double")
    assert [r["cell"] for r in d.encode(rows, "drop").collect()] == [0, 2 + 4]
    assert [r["cell"] for r in d.encode(rows, "other").collect()] == [0, 6, -1, -1]
    assert d.check(rows).first().asDict() == {"x": 2, "y": 0, "z": 0}
    with pytest.raises(Exception, match="outside the public domain"):
        d.encode(rows).collect()
    names = d.decode(d.encode(rows, "drop")).select("y", "unused").collect()
    assert len(names) == 2 and not any(r["unused"] for r in names)
    with pytest.raises(ValueError):
        Domain([Attribute.flag(f"a{i}", "true") for i in range(63)])


def test_sql_functions(spark):
    from privmargins.functions.sql import register

    register(spark)
    assert sorted(r[0] for r in spark.sql("SELECT * FROM submasks(6)").collect()) == [0, 2, 4, 6]
    assert spark.sql("SELECT count(*) FROM i_way_masks(8, 3)").first()[0] == 56
    assert spark.sql("SELECT sum(walsh_sign(3L, m.cell)) FROM (SELECT 3L AS k) a, LATERAL expand_marginal(a.k) m").first()[0] == 0


def test_counting_plans(spark):
    f, masks = fx.F4, [3, 9, 127]
    rows = f.rows(spark, "/root/testdata/sf0.001")
    got = [sorted((r["mask"], r["cell"], r["cnt"]) for r in hist.counted(rows, f.domain, masks, plan).collect()) for plan in ("cells", "kernel", "sets")]
    assert got[0] == got[1] == got[2] and len(got[0]) == 4 + 4 + 128
    assert (hist.counting_plan(10, masks), hist.counting_plan(62, masks), hist.counting_plan(62, [(1 << 30) - 1])) == ("cells", "kernel", "sets")
    wide = Domain(fx.sign_domain(62).attributes)
    emb = spark.read.parquet("/root/testdata/sf0.001/embeddings.parquet")
    asked = [3 << 60, 7]
    one = {r["mask"]: r["chi"] for r in walsh.counted_coefficients(emb, wide, asked).collect()}
    assert one == {r["mask"]: r["chi"] for r in walsh.coefficients(hist.histogram(emb, wide), bits.closure(asked)).collect()}
