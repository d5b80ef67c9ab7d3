"""The settings that the theorems speak of, on the given tables: registered queries and their SQL.

Registered queries use a public salt, so that a SQL engine can draw the same noise; a real release never does.
"""

from __future__ import annotations

import math
import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.bits import closure, cells_df, closure_df, i_way, masks_df, maximal, order, submasks
from .functions.noise import NoiseSource, laplace_sql, rounded
from .operators import attacks, baselines, hist, lp, measures, mechanism, synthetic, units, walsh, wide
from .operators.accountant import Budget, group_epsilon
from .operators.cube import Cube, release_cube
from .operators.domain import Attribute, Domain
from .plans import fixtures as fx
from .plans import release as rel
from .plans.fixtures import Fixture
from .sources.scratch import cut_in_order, ship
from .sources.tables import load
from .streaming import windows

EPS, DELTA, T, SALT, DIGITS = 1.0, 0.05, 3.0, "s42", 4
SOURCE = NoiseSource(SALT, release="public")
NONE = NoiseSource(SALT, "none")

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def wrap(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return wrap


# --- SQL of the pieces ---------------------------------------------------------------------------------------


def values_sql(rows: list[tuple], names: str) -> str:
    return "(SELECT * FROM (VALUES " + ", ".join("(" + ", ".join(f"{v}::BIGINT" for v in r) + ")" for r in rows) + f") v({names}))"


def mask_cells(masks: list[int]) -> list[tuple[int, int]]:
    return [(m, c) for m in masks for c in submasks(m)]


def hist_sql(f: Fixture) -> str:
    return f"(SELECT cell, count(*) AS cnt FROM ({f.sql(f.domain.cell_sql(duck=True) + ' AS cell')}) GROUP BY cell)"


def counts_sql(f: Fixture, masks: list[int], source: str | None = None) -> str:
    """Marginals with their empty cells."""
    return f"""(SELECT d.mask, d.cell, CAST(coalesce(n, 0) AS BIGINT) AS cnt FROM {values_sql(mask_cells(masks), "mask, cell")} d
        LEFT JOIN (SELECT mask, cell & mask AS cell, sum(cnt) AS n FROM {source or hist_sql(f)} h, {values_sql([(m,) for m in masks], "mask")} m GROUP BY 1, 2) c USING (mask, cell))"""


def marginal_sql(f: Fixture, masks: list[int]) -> str:
    return f"SELECT mask, CAST(bit_count(mask) AS BIGINT) AS mask_order, cell, cnt FROM {counts_sql(f, masks)}"


def chi_sql(f: Fixture, masks: list[int], source: str | None = None) -> str:
    return f"""(SELECT mask, CAST(coalesce(sum(cnt * (1 - 2 * (bit_count(cell & mask) % 2))), 0) AS BIGINT) AS chi
        FROM {values_sql([(m,) for m in masks], "mask")} m LEFT JOIN {source or hist_sql(f)} h ON true GROUP BY mask)"""


def keyed(kind: str, f: Fixture, masks: list[int], eps: object = EPS, source: NoiseSource = SOURCE) -> str:
    """What a measurement's draws are salted with."""
    return f"{SALT}|{mechanism.release_key(kind, f.domain, sorted(set(masks)), eps, source)}"


def noisy_chi_sql(f: Fixture, masks: list[int], eps: float = EPS, shift: float = 0.0, source: str | None = None) -> str:
    """Noisy coefficients of the closure of the requested masks."""
    needed = closure(masks)
    noise = laplace_sql(keyed("chi", f, masks, eps), 2.0 * len(needed) / eps, "mask")
    return f"(SELECT mask, chi + {noise} + CASE WHEN mask = 0 THEN {shift} ELSE 0 END AS value FROM {chi_sql(f, needed, source)})"


def fast_sql(f: Fixture, masks: list[int], eps: float = EPS, t: float = T, source: str | None = None) -> str:
    needed = closure(masks)
    subs = values_sql([(m, s) for m in masks for s in submasks(m)], "mask, sub")
    shift = 4.0 * t * len(needed) ** 2 / eps
    return f"""SELECT c.mask, CAST(bit_count(c.mask) AS BIGINT) AS mask_order, c.cell, round(sum(value * (1 - 2 * (bit_count(sub & c.cell) % 2))) / pow(2, bit_count(c.mask)), {DIGITS}) + 0.0 AS cnt
        FROM {values_sql(mask_cells(masks), "mask, cell")} c JOIN {subs} s ON c.mask = s.mask JOIN {noisy_chi_sql(f, masks, eps, shift, source)} n ON s.sub = n.mask GROUP BY 1, 2, 3"""


def noisy_cells_sql(f: Fixture, masks: list[int], eps: float = EPS) -> str:
    return f"SELECT mask, CAST(bit_count(mask) AS BIGINT) AS mask_order, cell, round(cnt + {laplace_sql(keyed('cells', f, masks, eps), 2.0 * len(masks) / eps, 'mask', 'cell')}, {DIGITS}) + 0.0 AS cnt FROM {counts_sql(f, masks)}"


NO_VIOLATIONS = "SELECT CAST(0 AS BIGINT) AS violations"


# --- helpers --------------------------------------------------------------------------------------------------


def shown(margs: DataFrame) -> DataFrame:
    return margs.select("mask", F.col("mask_order").cast("bigint").alias("mask_order"), "cell", rounded(F.col("cnt"), DIGITS).alias("cnt"))


def whole(margs: DataFrame) -> DataFrame:
    return margs.select("mask", F.col("mask_order").cast("bigint").alias("mask_order"), "cell", F.col("cnt").cast("bigint").alias("cnt"))


def violations(spark: SparkSession, checks: list[bool]) -> DataFrame:
    return spark.createDataFrame([(sum(not c for c in checks),)], "violations bigint")


def lp_checks(true: DataFrame, r: rel.Release) -> list[bool]:
    """What a fitted release must satisfy whatever its noise."""
    rows = {(x["mask"], x["cell"]): x["cnt"] for x in r.marginals.collect()}
    cells = sum(1 << order(m) for m in r.measurements.requested)
    limit = cells if r.method == "marginal_lp" else len(r.measurements.needed)
    errors = {x["mask"]: x["l1"] for x in measures.l1_error(true, r.marginals).collect()}
    gaps = [x["gap"] for x in measures.consistency_gap(r.marginals).collect()]
    return [
        all(v >= 0 and v == int(v) for v in rows.values()),
        len(rows) == cells,
        len(r.fit.table) <= limit,
        lp.rounding_change(r.fit.table) <= limit,
        r.fit.status == "optimal" and r.fit.gap <= 1e-5 * max(1.0, r.fit.value),
        all(g == 0 for g in gaps),
        all(e <= r.bound(m, DELTA) for m, e in errors.items()),
        no_farther(true, r),
    ]


def no_farther(true: DataFrame, r: rel.Release) -> bool:
    """In its own norm, the fit is no farther from the measurements than the truth is, and at most twice that from the truth."""
    meas = r.measurements
    term = lp.term_for(meas, r.objective)
    counts = {(x["mask"], x["cell"]): x["cnt"] for x in true.collect()}
    if meas.kind == "chi":
        over = {m: min((t for t in meas.requested if m & ~t == 0), key=order) for m in meas.needed}
        exact = {m: sum(n * (1 - 2 * ((m & c).bit_count() % 2)) for (t, c), n in counts.items() if t == over[m]) for m in meas.needed}
        truth = np.array([exact[m] for m, _ in term.functionals], float)
    else:
        truth = np.array([counts[f] for f in term.functionals], float)
    cells = np.array(sorted(r.fit.table), np.int64)
    fitted = term.rows(cells) @ np.array([r.fit.table[c] for c in sorted(r.fit.table)]) if len(cells) else np.zeros(len(truth))
    d = measures.fit_guarantee(truth.tolist(), term.target.tolist(), fitted.tolist(), "max")
    return d["fit_to_noisy"] <= d["noise"] + 1e-4 and d["fit_to_truth"] <= d["twice_noise"] + 1e-4


# --- W1, W2: all pairs, one marginal -----------------------------------------------------------------------------

PAIRS = i_way(5, 2)
ONE = [fx.F2.domain.mask("flag", "linestatus")]

for tag, fixture, masks in (("w1_orders_all_2way", fx.F1, PAIRS), ("w2_lineitem_single_marginal", fx.F2, ONE), ("suppliers_pair", fx.F12, [15]), ("turns_pair", fx.F8, [31])):

    @register(f"{tag}_exact", marginal_sql(fixture, masks))
    def _exact(spark, d, f=fixture, m=masks):
        return whole(rel.release_exact(f.rows(spark, d), f.domain, m).marginals)

    @register(f"{tag}_fast", fast_sql(fixture, masks))
    def _fast(spark, d, f=fixture, m=masks):
        return shown(rel.release_marginals_fast(f.rows(spark, d), f.domain, m, EPS, T, SOURCE).marginals)

    @register(f"{tag}_direct_noise", noisy_cells_sql(fixture, masks))
    def _direct(spark, d, f=fixture, m=masks):
        return shown(rel.release_independent(f.rows(spark, d), f.domain, m, EPS, SOURCE).marginals)


@register("w1_orders_all_2way_noisy_coef", f"SELECT mask, round(value / {2.0**2.5!r}, {DIGITS}) + 0.0 AS phi FROM {noisy_chi_sql(fx.F1, PAIRS)}")
def _noisy_coef(spark, d):
    meas = mechanism.measure_coefficients(fx.F1.rows(spark, d), fx.F1.domain, PAIRS, EPS, SOURCE)
    return meas.table.select("mask", rounded(walsh.phi(F.col("value"), 5), DIGITS).alias("phi"))


for tag, fixture, masks, method in (("w1_orders_all_2way_lp", fx.F1, PAIRS, "coefficient"), ("w2_lineitem_single_marginal_lp", fx.F2, ONE, "coefficient"), ("w2_lineitem_single_marginal_direct_lp", fx.F2, ONE, "direct"), ("w3_flags_lp", fx.F3, i_way(8, 2), "coefficient"), ("w4_overlap_lp", fx.F4, fx.F4.domain.attr_i_way(2), "coefficient"), ("w8_small_and_empty_cells_lp", fx.F7, fx.F7.domain.attr_i_way(2), "coefficient"), ("w1_orders_direct_lp_pairs", fx.F1, PAIRS, "direct")):

    @register(f"{tag}_invariants", NO_VIOLATIONS)
    def _lp(spark, d, f=fixture, m=masks, how=method):
        df = f.rows(spark, d)
        h = hist.histogram(df, f.domain)
        make = rel.release_marginals if how == "coefficient" else rel.release_marginals_direct
        return violations(spark, lp_checks(hist.marginals(h, m), make(df, f.domain, m, EPS, source=SOURCE, hist=h)))


@register("release_coefficient_lp")
def _lp_rows(spark, d):
    return whole(rel.release_marginals(fx.F1.rows(spark, d), fx.F1.domain, PAIRS, EPS, source=SOURCE).marginals)


@register("release_marginal_lp")
def _direct_rows(spark, d):
    return whole(rel.release_marginals_direct(fx.F1.rows(spark, d), fx.F1.domain, PAIRS, EPS, source=SOURCE).marginals)


# --- W3: binary tables, coefficients and back ---------------------------------------------------------------------

for order_ in (1, 2, 3):

    @register(f"w3_bool_i_way_{order_}", marginal_sql(fx.F3, i_way(8, order_)))
    def _i_way(spark, d, i=order_):
        chi = walsh.coefficients(hist.histogram(fx.F3.rows(spark, d), fx.F3.domain), closure(i_way(8, i)))
        out = walsh.marginals_from_coefficients(chi, i_way(8, i))
        return out.select("mask", "mask_order", "cell", F.round("cnt").cast("bigint").alias("cnt"))


@register("w3_bool_full_transform", f"SELECT * FROM {chi_sql(fx.F3, list(range(256)))}")
def _full(spark, d):
    return walsh.all_coefficients(hist.histogram(fx.F3.rows(spark, d), fx.F3.domain), 8)


@register("w3_bool_inverse_transform", f"SELECT c.cell, CAST(coalesce(cnt, 0) AS BIGINT) AS cnt FROM {values_sql([(c,) for c in range(256)], 'cell')} c LEFT JOIN {hist_sql(fx.F3)} h USING (cell)")
def _inverse(spark, d):
    chi = walsh.all_coefficients(hist.histogram(fx.F3.rows(spark, d), fx.F3.domain), 8)
    return walsh.table_from_coefficients(chi, 8).select("cell", F.round("w").cast("bigint").alias("cnt"))


# --- A3-A13 in their several plans --------------------------------------------------------------------------------

for fixture in (fx.F1, fx.F2, fx.F4, fx.F5, fx.F7, fx.F8, fx.F10, fx.F11, fx.F12):

    @register(f"histogram_{fixture.name}", f"SELECT cell, CAST(cnt AS BIGINT) AS cnt FROM {hist_sql(fixture)}")
    def _hist(spark, d, f=fixture):
        return hist.histogram(f.rows(spark, d), f.domain)


CUBE4 = fx.F4.domain.attr_i_way(2, up_to=True)


@register("w4_overlap_sets", f"SELECT * FROM {chi_sql(fx.F4, closure(fx.F4.domain.attr_i_way(2)))}")
def _overlap(spark, d):
    return walsh.requested_coefficients(hist.histogram(fx.F4.rows(spark, d), fx.F4.domain), fx.F4.domain.attr_i_way(2))


@register("coefficients_by_marginals", f"SELECT * FROM {chi_sql(fx.F4, closure(fx.F4.domain.attr_i_way(2)))}")
def _by_marginals(spark, d):
    return walsh.requested_coefficients(hist.histogram(fx.F4.rows(spark, d), fx.F4.domain), fx.F4.domain.attr_i_way(2), by_marginals=True)


@register("coefficients_by_signed_sums", f"SELECT * FROM {chi_sql(fx.F3, closure(i_way(8, 2)))}")
def _signed_sums(spark, d):
    return walsh.coefficients_wide(fx.F3.rows(spark, d), fx.F3.domain, closure(i_way(8, 2)))


OCCURRING = f"SELECT mask, CAST(bit_count(mask) AS BIGINT) AS mask_order, cell, cnt FROM {counts_sql(fx.F4, CUBE4)} WHERE cnt > 0"


@register("marginals_by_grouping_sets", OCCURRING)
def _by_sets(spark, d):
    return whole(hist.marginals_by_sets(fx.F4.rows(spark, d), fx.F4.domain, CUBE4))


@register("marginals_by_kernel", OCCURRING)
def _by_kernel(spark, d):
    return whole(hist.marginals_by_kernel(fx.F4.rows(spark, d), fx.F4.domain, CUBE4))


@register("marginals_rolled_up", marginal_sql(fx.F4, CUBE4))
def _rolled(spark, d):
    tops = maximal(CUBE4)
    return whole(hist.rolled_up(hist.marginals(hist.histogram(fx.F4.rows(spark, d), fx.F4.domain), tops), CUBE4, tops))


def flag_sets(spark: SparkSession, d: str) -> DataFrame:
    """The sets of flags that line items have, as masks."""
    return hist.histogram(fx.F3.rows(spark, d), fx.F3.domain).select(F.col("cell").alias("mask"))


FLAG_SETS = f"(SELECT DISTINCT {fx.F3.domain.cell_sql(duck=True)} AS mask FROM lineitem)"
ALL_FLAGS = f"(SELECT range AS sub FROM range({1 << fx.F3.domain.k}))"


@register("closure_of_masks", f"SELECT DISTINCT sub AS mask FROM {FLAG_SETS}, {ALL_FLAGS} WHERE sub & mask = sub")
def _closure(spark, d):
    return closure_df(flag_sets(spark, d))


@register("cells_of_masks", f"SELECT mask, sub AS cell FROM {FLAG_SETS}, {ALL_FLAGS} WHERE sub & mask = sub")
def _cells(spark, d):
    return cells_df(flag_sets(spark, d))


@register("histograms_merged", f"SELECT cell, CAST(cnt AS BIGINT) AS cnt FROM {hist_sql(fx.F2)}")
def _merged(spark, d):
    rows = fx.F2.rows(spark, d)
    parts = [hist.histogram(rows.where(f"l_orderkey % 3 = {k}"), fx.F2.domain) for k in range(3)]
    return hist.merge_hist(*parts)


@register("domain_decoded", f"SELECT {fx.F1.domain.cell_sql(duck=True)} AS cell, o_orderstatus AS status, substr(o_orderpriority, 1, 1) AS priority, CAST(count(*) AS BIGINT) AS cnt FROM orders GROUP BY 1, 2, 3")
def _decoded(spark, d):
    return fx.F1.domain.decode(hist.histogram(fx.F1.rows(spark, d), fx.F1.domain)).select("cell", "status", "priority", "cnt")


@register("as_percent", f"SELECT mask, CAST(bit_count(mask) AS BIGINT) AS mask_order, cell, round(100.0 * cnt / sum(cnt) OVER (PARTITION BY mask), {DIGITS}) + 0.0 AS percent FROM {counts_sql(fx.F1, PAIRS)}")
def _percent(spark, d):
    out = rel.release_exact(fx.F1.rows(spark, d), fx.F1.domain, PAIRS)
    return hist.as_percent(out.marginals).select("mask", F.col("mask_order").cast("bigint").alias("mask_order"), "cell", rounded(F.col("percent"), DIGITS).alias("percent"))


@register("crosstab", "SELECT o_orderstatus AS status, " + ", ".join(f"count(*) FILTER (WHERE o_orderpriority LIKE '{i}%') AS \"{i}\"" for i in range(1, 6)) + " FROM orders GROUP BY 1")
def _crosstab(spark, d):
    f = fx.F1
    return hist.to_crosstab(rel.release_exact(f.rows(spark, d), f.domain, [31]).marginals, f.domain, "status", "priority")


@register("sub_population", marginal_sql(Fixture("open", "orders", fx.F1.domain, "o_totalprice > 100000"), PAIRS))
def _sub(spark, d):
    return whole(rel.release_exact(fx.F1.rows(spark, d).where("o_totalprice > 100000"), fx.F1.domain, PAIRS).marginals)


# --- W5, W6: hierarchies and cubes ---------------------------------------------------------------------------------

GEO = [fx.F4.domain.mask("region"), fx.F4.domain.mask("region", "nation_in_region")]


@register("w5_hierarchy_exact", f"SELECT n_regionkey AS region, CAST(floor(n_nationkey / 5.0) AS INT) AS nation, CAST(count(*) AS BIGINT) AS cnt FROM {fx.F4.source} WHERE n_regionkey = 2 GROUP BY 1, 2")
def _drill(spark, d):
    f = fx.F4
    cube = Cube(rel.release_marginals(f.rows(spark, d), f.domain, GEO, 1e9, source=NONE), f.domain)
    down = cube.drill_down("2", "region", "nation_in_region").where("not unused")
    return down.select(F.col("region").cast("int").alias("region"), F.col("nation_in_region").cast("int").alias("nation"), F.col("cnt").cast("bigint").alias("cnt"))


@register("w5_hierarchy_fast", fast_sql(fx.F4, GEO))
def _geo(spark, d):
    return shown(rel.release_marginals_fast(fx.F4.rows(spark, d), fx.F4.domain, GEO, EPS, T, SOURCE).marginals)


@register("w5_events_by_hour_fast", fast_sql(fx.F5, [fx.F5.domain.mask("type"), fx.F5.domain.mask("hour")]))
def _hours(spark, d):
    f = fx.F5
    return shown(rel.release_marginals_fast(f.rows(spark, d), f.domain, [f.domain.mask("type"), f.domain.mask("hour")], EPS, T, SOURCE).marginals)


CALENDAR = Fixture("calendar", "orders", Domain([Attribute.number("year", "year(o_orderdate) - 1992", 8, first=1992), Attribute.number("month", "month(o_orderdate) - 1", 12, first=1)]))
MONTHS = [CALENDAR.domain.mask("year"), CALENDAR.domain.mask("year", "month")]


@register("w5_year_month_exact", marginal_sql(CALENDAR, MONTHS))
def _months(spark, d):
    return whole(rel.release_exact(CALENDAR.rows(spark, d), CALENDAR.domain, MONTHS).marginals)


@register("w5_year_month_fast", fast_sql(CALENDAR, MONTHS))
def _months_fast(spark, d):
    return shown(rel.release_marginals_fast(CALENDAR.rows(spark, d), CALENDAR.domain, MONTHS, EPS, T, SOURCE).marginals)


STAR_LEVELS = [["region"], ["segment"], ["status"], ["flag", "linestatus"], ["type"], ["brand"], ["region", "segment"]]
STAR_MASKS = sorted(fx.F6.domain.mask(*names) for names in STAR_LEVELS)


@register("w6_cube_large_k", fast_sql(fx.F6, STAR_MASKS))
def _cube(spark, d):
    t = {n: load(spark, d, n) for n in ("lineitem", "orders", "customer", "nation", "region", "part")}
    dims = [(t["orders"], F.expr("l_orderkey = o_orderkey")), (t["customer"], F.expr("o_custkey = c_custkey")), (t["nation"], F.expr("c_nationkey = n_nationkey")), (t["region"], F.expr("n_regionkey = r_regionkey")), (t["part"], F.expr("l_partkey = p_partkey"))]
    return shown(release_cube(t["lineitem"], dims, fx.F6.domain, STAR_LEVELS, EPS, "fast", SOURCE).release.marginals)


@register("w6_cube_exact", marginal_sql(fx.F6, STAR_MASKS))
def _cube_exact(spark, d):
    return whole(rel.release_exact(fx.F6.rows(spark, d), fx.F6.domain, STAR_MASKS).marginals)


@register("w6_cube_lp_invariants", NO_VIOLATIONS)
def _cube_lp(spark, d):
    """A linear program over all 2^22 cells of the cube: the single bits of every attribute."""
    f, masks = fx.F6, i_way(22, 1)
    h = rel.cut(hist.histogram(f.rows(spark, d), f.domain), "hist")
    r = rel.from_fit(mechanism.measure_coefficients(None, f.domain, masks, EPS, SOURCE, hist=h), "max_coef", "coefficient_lp")
    return violations(spark, lp_checks(hist.marginals(h, masks), r))


@register("fit_costs")
def _fit_costs(spark, d):
    """Columns, pivots and seconds of fits of all pairs, by the number of cells, to noisy coefficients of the signs of embeddings."""
    rows = []
    signs = rel.cut(hist.histogram(SIGNS.rows(spark, d), SIGNS.domain), "hist")
    for k in (4, 6, 8, 10, 12, 16):
        masks = closure(i_way(k, 2))
        first = signs.groupBy(F.col("cell").bitwiseAND(F.lit((1 << k) - 1)).alias("cell")).agg(F.sum("cnt").alias("cnt"))
        meas = mechanism.measure_coefficients(None, fx.sign_domain(k), masks, EPS, SOURCE, hist=first)
        values = {r["mask"]: r["value"] for r in meas.table.collect()}
        noisy = np.array([values[m] for m in masks])
        began = time.perf_counter()
        out = lp.solve([lp.Term([(m, None) for m in masks], noisy, "max")], lp.Cells(k), max_iter=1_000_000)
        if out.status != "optimal":
            raise RuntimeError(f"the fit of {k} bits ended early: {out.status}")
        rows.append((k, 1 << k, len(masks), len(out.table), out.iterations, time.perf_counter() - began))
    return spark.createDataFrame(rows, "k int, cells bigint, needed int, support int, pivots int, seconds double")


FLAGS = list(range(8))
TINY = 1e-5  # so that noise is as large as the counts


@register(
    "lp_closed_form",
    " UNION ALL ".join(f"SELECT CAST({1 << b} AS BIGINT) AS mask, round(greatest(0, -n0, (abs(n1) - n0) / 2), 3) + 0.0 AS optimum FROM (SELECT max(value) FILTER (WHERE mask = 0) AS n0, max(value) FILTER (WHERE mask > 0) AS n1 FROM {noisy_chi_sql(fx.F3, [1 << b], TINY)})" for b in FLAGS),
)
def _closed_form(spark, d):
    """The smallest largest error of one bit's two coefficients is known in closed form."""
    h = rel.cut(hist.histogram(fx.F3.rows(spark, d), fx.F3.domain), "hist")
    rows = [(1 << b, round(lp.fit(mechanism.measure_coefficients(None, fx.F3.domain, [1 << b], TINY, SOURCE, hist=h)).value, 3)) for b in FLAGS]
    return spark.createDataFrame(rows, "mask bigint, optimum double")


# --- W7: very many bits ---------------------------------------------------------------------------------------------

SIGNS = Fixture("signs", "embeddings", fx.sign_domain(16))
SIGNS62 = Fixture("signs62", "embeddings", fx.sign_domain(62))


@register("w7_sign_bits_16", fast_sql(SIGNS, i_way(16, 2)))
def _signs(spark, d):
    return shown(rel.release_marginals_fast(SIGNS.rows(spark, d), SIGNS.domain, i_way(16, 2), EPS, T, SOURCE).marginals)


@register("w7_sign_bits_62", fast_sql(SIGNS62, [3, 3 << 60, 1 << 61, 7 << 30]))
def _signs62(spark, d):
    return shown(rel.release_marginals_fast(SIGNS62.rows(spark, d), SIGNS62.domain, [3, 3 << 60, 1 << 61, 7 << 30], EPS, T, SOURCE).marginals)


@register("w7_sign_bits_62_pairs", fast_sql(SIGNS62, i_way(62, 2)))
def _pairs62(spark, d):
    """All 1,891 pairs of 62 bits: 1,954 coefficients, and no table of 2^62 cells."""
    return shown(rel.release_marginals_fast(SIGNS62.rows(spark, d), SIGNS62.domain, i_way(62, 2), EPS, T, SOURCE).marginals)


WIDE = [(0, 63), (61, 62), (5, 40, 63)]
_wide_cells = " UNION ALL ".join(
    f"SELECT '{wide.set_name(s)}' AS attrs, CAST({' + '.join(f'(CASE WHEN embedding[{p + 1}] > 0 THEN {1 << j} ELSE 0 END)' for j, p in enumerate(s))} AS BIGINT) AS cell FROM embeddings" for s in WIDE
)


@register("w7_sign_bits_64_exact", f"SELECT attrs, cell, CAST(count(*) AS BIGINT) AS cnt FROM ({_wide_cells}) GROUP BY 1, 2")
def _signs64(spark, d):
    bits = wide.BitColumns.of_predicates([f"element_at(embedding, {i + 1}) > 0" for i in range(64)])
    chi = wide.wide_coefficients(load(spark, d, "embeddings"), bits, wide.set_closure(WIDE))
    return wide.wide_marginals(chi, WIDE).select("attrs", "cell", F.round("cnt").cast("bigint").alias("cnt")).where("cnt > 0")


BITS64 = wide.BitColumns.of_predicates([f"element_at(embedding, {i + 1}) > 0" for i in range(64)])


def wide_fast_sql() -> str:
    needed = wide.set_closure(WIDE)
    key = f"{SALT}|{mechanism.release_key('wide', list(BITS64.words), [list(s) for s in WIDE], EPS, SOURCE)}"
    parity = lambda s: " * ".join(f"(CASE WHEN embedding[{p + 1}] > 0 THEN -1 ELSE 1 END)" for p in s) or "1"
    chi = " UNION ALL ".join(f"SELECT '{wide.set_name(s)}' AS attrs, CAST(sum({parity(s)}) AS DOUBLE) AS chi FROM embeddings" for s in needed)
    noisy = f"SELECT attrs, chi + {laplace_sql(key, 2.0 * len(needed) / EPS, 'attrs')} + CASE WHEN attrs = '' THEN {4.0 * T * len(needed) ** 2 / EPS} ELSE 0 END AS value FROM ({chi})"
    plan = ", ".join(f"('{wide.set_name(r)}', {cell}, '{wide.set_name(tuple(p for j, p in enumerate(r) if local >> j & 1))}', {1 - 2 * ((local & cell).bit_count() % 2)}, {1 << len(r)})" for r in WIDE for cell in range(1 << len(r)) for local in range(1 << len(r)))
    return f"SELECT target AS attrs, CAST(cell AS BIGINT) AS cell, round(sum(value * sgn) / max(n), {DIGITS}) + 0.0 AS cnt FROM (VALUES {plan}) p(target, cell, attrs, sgn, n) JOIN ({noisy}) USING (attrs) GROUP BY 1, 2"


@register("w7_sign_bits_64_fast", wide_fast_sql())
def _signs64_fast(spark, d):
    bits = BITS64
    return wide.release_wide(load(spark, d, "embeddings"), bits, WIDE, EPS, T, SOURCE).select("attrs", "cell", rounded(F.col("cnt"), DIGITS).alias("cnt"))


# --- W8: disclosure ---------------------------------------------------------------------------------------------------

TOXIC = fx.F7.domain.attr_i_way(2) + [fx.F7.domain.mask("lang", "quality", "toxic")]


@register("w8_small_and_empty_cells", f"SELECT mask, count(*) AS cells, count(*) FILTER (WHERE cnt = 0) AS empty, count(*) FILTER (WHERE cnt = 1) AS \"unique\", count(*) FILTER (WHERE cnt > 0 AND cnt < 5) AS small FROM {counts_sql(fx.F7, TOXIC)} GROUP BY mask")
def _disclosure(spark, d):
    return measures.disclosure_report(rel.release_exact(fx.F7.rows(spark, d), fx.F7.domain, TOXIC).marginals, 5)


def two_way_of(spark, d, f: Fixture, rows: str, cols: str) -> np.ndarray:
    return baselines.two_way(rel.release_exact(f.rows(spark, d), f.domain, [f.domain.mask(rows, cols)]).marginals, f.domain, rows, cols)


def small_table(spark, table: np.ndarray, **columns: np.ndarray) -> DataFrame:
    rows = [(int(i), int(j), float(table[i, j]), *[float(c[i, j]) for c in columns.values()]) for i in range(table.shape[0]) for j in range(table.shape[1])]
    return spark.createDataFrame(rows, "r int, c int, cnt double" + "".join(f", {n} double" for n in columns))


@register("baseline_suppression")
def _suppress(spark, d):
    """Languages by quality and toxicity: the small cells hidden, and what line totals still say of each hidden cell."""
    f = fx.F7
    x = lang_by_marks(rel.release_exact(f.rows(spark, d), f.domain, [f.domain.mask("lang", "quality", "toxic")]).marginals, f.domain)
    hidden = baselines.suppress(x, 5)
    ranges = baselines.hidden_ranges(x, hidden)
    return small_table(spark, x, hidden=hidden.astype(float), low=ranges[:, :, 0], high=np.minimum(ranges[:, :, 1], x.sum()))


def lang_by_marks(margs: DataFrame, domain: Domain) -> np.ndarray:
    """Languages x the four pairs of marks."""
    out = np.zeros((4, 4))
    for r in margs.select(domain.code_of("lang").alias("r"), (domain.code_of("quality") * 2 + domain.code_of("toxic")).alias("c"), "cnt").collect():
        out[r["r"], r["c"]] = r["cnt"]
    return out


@register("baseline_suppression_invariants", NO_VIOLATIONS)
def _suppress_checks(spark, d):
    rows = _suppress(spark, d).collect()
    x = [(r["cnt"], r["hidden"], r["low"], r["high"]) for r in rows]
    lines = {}
    for r in rows:
        lines.setdefault(("r", r["r"]), []).append(r["hidden"])
        lines.setdefault(("c", r["c"]), []).append(r["hidden"])
    checks = [h == 1 for c, h, _, _ in x if 0 < c < 5] + [low <= c <= high for c, _, low, high in x] + [sum(v) != 1 for v in lines.values()]
    return violations(spark, checks + [low < high for c, h, low, high in x if h and 0 < c < 5])


@register("baseline_rounding_report")
def _rounding_report(spark, d):
    """How far a table in multiples of 5, 10 and 25 is from the true cells and totals."""
    x = two_way_of(spark, d, fx.F4, "segment", "region")
    rows = [(b, *[v for v in baselines.rounding_report(x, baselines.controlled_round(x, b)).values()]) for b in (5, 10, 25)]
    return spark.createDataFrame(rows, "base int, cell double, `row` double, `column` double, total double")


@register("baseline_controlled_rounding_invariants", NO_VIOLATIONS)
def _round(spark, d):
    x = two_way_of(spark, d, fx.F4, "segment", "region")
    y = baselines.controlled_round(x, 5)
    return violations(spark, [bool((np.abs(x - y) < 5).all()), bool((y % 5 == 0).all()), bool((np.abs(x.sum(1) - y.sum(1)) <= 2.5).all())])


@register("baseline_tabular_adjustment_invariants", NO_VIOLATIONS)
def _adjust(spark, d):
    x = two_way_of(spark, d, fx.F4, "segment", "region")
    limit = int(np.quantile(x, 0.2)) + 1
    out = [baselines.tabular_adjust(x, limit, n) for n in ("l1", "l2")]
    same = lambda y: np.allclose(y.sum(0), x.sum(0), atol=1e-4) and np.allclose(y.sum(1), x.sum(1), atol=1e-4)
    small = (x > 0) & (x < limit)
    return violations(spark, [c for y in out for c in (bool(np.isin(np.round(y[small], 6), [0, limit]).all()), bool((y > -1e-6).all()))] + [same(y) for y in out if not small.all()])


@register("baseline_k_anonymity", "SELECT count(*) AS groups, count(*) FILTER (WHERE n < 5) AS small_groups, count(*) FILTER (WHERE n < 5) = 0 AS holds FROM (SELECT count(*) AS n FROM customer GROUP BY c_nationkey, c_mktsegment)")
def _k_anonymous(spark, d):
    return baselines.is_k_anonymous(load(spark, d, "customer"), ["c_nationkey", "c_mktsegment"], 5)


@register("baseline_l_diversity", "SELECT count(*) AS groups, count(*) FILTER (WHERE n < 3) AS poor_groups, count(*) FILTER (WHERE n < 3) = 0 AS holds FROM (SELECT count(DISTINCT c_mktsegment) AS n FROM customer GROUP BY c_nationkey)")
def _l_diverse(spark, d):
    return baselines.is_l_diverse(load(spark, d, "customer"), ["c_nationkey"], "c_mktsegment", 3)


# --- W9, W10: size, methods ---------------------------------------------------------------------------------------------


@dataclass
class Perturbed:
    marginals: DataFrame


def randomised(df: DataFrame, f: Fixture, masks: list[int], row_id: str) -> Perturbed:
    """Marginals of randomised rows, mixing undone. Rows keep each code with the probability that makes eps hold over all attributes."""
    each = EPS / len(f.domain.attributes)
    sizes = [len(a.labels) for a in f.domain.attributes]
    p = min((math.exp(each) - 1) / (math.exp(each) - 1 + m) for m in sizes)
    seen = baselines.randomised_response(df.withColumn("row_name", F.expr(row_id)), f.domain, p, SOURCE, "row_name").groupBy("cell").agg(F.count("*").alias("cnt"))
    seen = rel.cut(seen, "randomised")  # every measure of the marginals would randomise all rows anew
    whole = baselines.reconstruct(hist.marginals(seen, [(1 << f.domain.k) - 1]), f.domain, p)  # before any attribute is cut
    return Perturbed(hist.marginals(whole.select("cell", "cnt"), masks))


def method_rows(spark, d, f: Fixture, masks: list[int], row_id: str) -> list[tuple]:
    """(method, mean L1 error, largest, consistency gap, negative cells, fractional cells) of every route."""
    df = f.rows(spark, d)
    h = rel.cut(hist.histogram(df, f.domain), "hist")
    true = hist.marginals(h, masks)
    routes = {
        "cells": lambda: rel.release_cells(df, f.domain, masks, EPS, SOURCE, hist=h),
        "randomised_response": lambda: randomised(df, f, masks, row_id),
        "independent": lambda: rel.release_independent(df, f.domain, masks, EPS, SOURCE, hist=h),
        "fast": lambda: rel.release_marginals_fast(df, f.domain, masks, EPS, T, SOURCE, hist=h),
        "marginal_lp": lambda: rel.release_marginals_direct(df, f.domain, masks, EPS, source=SOURCE, hist=h),
    }
    for objective in lp.OBJECTIVES:
        routes[f"coefficient_lp:{objective}"] = lambda o=objective: rel.release_marginals(df, f.domain, masks, EPS, o, SOURCE, hist=h)
    routes["coefficient_lp:hybrid"] = lambda: rel.release_marginals(df, f.domain, masks, EPS, {"max_coef": 1.0, "sum_cell": 0.01}, SOURCE, hist=h)
    out = []
    for name, make in routes.items():
        m = make().marginals
        errors = [x["l1"] for x in measures.l1_error(true, m).collect()]
        gap = measures.consistency_gap(m).agg(F.max("gap")).first()[0] or 0.0
        bad = measures.cell_defects(m, 1e-6).first()
        out.append((name, sum(errors) / len(errors), max(errors), float(gap), int(bad["negative"]), int(bad["fractional"])))
    return out


METHODS_ON = ((fx.F1, PAIRS, "o_orderkey"), (fx.F3, i_way(8, 1), "concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber)"), (fx.F7, fx.F7.domain.attr_i_way(2), "documents.doc_id"))


@register("w10_method_comparison")
def _methods(spark, d):
    rows = [(f.name, *r) for f, masks, row_id in METHODS_ON for r in method_rows(spark, d, f, masks, row_id)]
    return spark.createDataFrame(rows, "fixture string, method string, mean_l1 double, max_l1 double, consistency_gap double, negative bigint, fractional bigint")


@register("w10_method_invariants", NO_VIOLATIONS)
def _method_checks(spark, d):
    rows = {r[0]: r[1:] for r in method_rows(spark, d, fx.F1, PAIRS, "o_orderkey")}
    fitted = [n for n in rows if "lp" in n]
    checks = [rows[n][2] == 0 and rows[n][3] == 0 and rows[n][4] == 0 for n in fitted]
    checks += [rows["independent"][2] > 0, rows["independent"][4] > 0, rows["cells"][2] < 1e-6, rows["fast"][2] < 1e-6, rows["fast"][3] == 0]
    n = load(spark, d, "orders").count()
    checks += [rows["randomised_response"][0] > math.sqrt(n) / 2, rows["randomised_response"][0] > rows["coefficient_lp:max_coef"][0]]
    return violations(spark, checks)


@register("w9_size_independence")
def _size(spark, d):
    out = []
    for f, masks in ((fx.F1, PAIRS), (fx.F3, i_way(8, 1))):
        df = f.rows(spark, d)
        h = rel.cut(hist.histogram(df, f.domain), "hist")
        r = rel.release_marginals(df, f.domain, masks, EPS, source=SOURCE, hist=h)
        e = measures.l1_error(hist.marginals(h, masks), r.marginals).agg(F.avg("l1"), F.max("l1")).first()
        n = h.agg(F.sum("cnt")).first()[0]
        out.append((f.name, int(n), float(e[0]), float(e[1]), r.bound(masks[0], DELTA), math.sqrt(n)))
    return spark.createDataFrame(out, "fixture string, n bigint, mean_l1 double, max_l1 double, bound double, sqrt_n double")


@register("w9_size_independence_invariants", NO_VIOLATIONS)
def _size_checks(spark, d):
    """The same error on a table and on one with ten times the rows, each cell counted tenfold, under the bound of both."""
    f, masks = fx.F1, PAIRS
    h = rel.cut(hist.histogram(f.rows(spark, d), f.domain), "hist")
    checks, means = [], []
    for times in (1, 10):
        big = h.select("cell", (F.col("cnt") * times).alias("cnt"))
        errors = []
        for seed in range(4):
            r = rel.from_fit(mechanism.measure_coefficients(None, f.domain, masks, EPS, NoiseSource(f"{SALT}-{seed}", release="size"), hist=big), "max_coef", "coefficient_lp")
            errors += [(x["l1"], r.bound(x["mask"], DELTA)) for x in measures.l1_error(hist.marginals(big, masks), r.marginals).collect()]
        checks.append(all(e <= b for e, b in errors))
        means.append(sum(e for e, _ in errors) / len(errors))
    return violations(spark, [*checks, means[1] < 2 * means[0] + 10])


@register("error_by_order_invariants", NO_VIOLATIONS)
def _by_order_checks(spark, d):
    """Errors of orders 1 to 4, released together: each under its bound, and growing with the order."""
    f, masks = fx.F3, i_way(8, 4, up_to=True)
    h = rel.cut(hist.histogram(f.rows(spark, d), f.domain), "hist")
    r = rel.release_marginals_fast(None, f.domain, masks, EPS, T, SOURCE, hist=h)
    noise = r.marginals.withColumn("cnt", F.col("cnt") - F.lit(r.shift) / F.pow(F.lit(2.0), "mask_order"))
    by = {x["mask_order"]: x["mean_l1"] for x in measures.error_by_order(hist.marginals(h, masks), noise).collect()}
    errors = measures.l1_error(hist.marginals(h, masks), r.marginals).collect()
    return violations(spark, [by[1] < by[2] < by[3] < by[4], all(x["l1"] <= r.bound(x["mask"], DELTA) for x in errors)])


@register("release_by_order_invariants", NO_VIOLATIONS)
def _budget_by_order_checks(spark, d):
    f, masks = fx.F3, i_way(8, 2, up_to=True)
    df = f.rows(spark, d)
    r = rel.release_by_order(df, f.domain, masks, {1: 0.7, 2: 0.3}, source=SOURCE)
    true = rel.release_exact(df, f.domain, masks).marginals
    scales = r.measurements.by_order
    checks = [abs(scales[1] - 2 * 9 / 0.7) < 1e-9, abs(scales[2] - 2 * 28 / 0.3) < 1e-9, abs(r.measurements.eps - 1.0) < 1e-9]
    return violations(spark, checks + [x["l1"] <= r.bound(x["mask"], DELTA) for x in measures.l1_error(true, r.marginals).collect()])


@register("error_by_order")
def _by_order(spark, d):
    f, masks = fx.F3, i_way(8, 2, up_to=True)
    df = f.rows(spark, d)
    h = rel.cut(hist.histogram(df, f.domain), "hist")
    return measures.error_by_order(hist.marginals(h, masks), rel.release_marginals(df, f.domain, masks, EPS, source=SOURCE, hist=h).marginals)


@register("release_by_order")
def _budget_by_order(spark, d):
    return whole(rel.release_by_order(fx.F3.rows(spark, d), fx.F3.domain, i_way(8, 2), {1: 0.7, 2: 0.3}, source=SOURCE).marginals)


# --- W11, W12: consistency, synthetic rows ---------------------------------------------------------------------------------

_down = values_sql([(m, s) for m in PAIRS for s in submasks(m)], "mask, sub")


@register(
    "w11_consistency_independent",
    f"SELECT sub AS mask, round(max(gap), {DIGITS}) + 0.0 AS gap FROM (SELECT sub, low, max(s) - min(s) AS gap, count(*) AS n FROM (SELECT c.mask, sub, cell & sub AS low, sum(v) AS s FROM "
    f"(SELECT mask, cell, cnt + {laplace_sql(keyed('cells', fx.F1, PAIRS), 2.0 * len(PAIRS) / EPS, 'mask', 'cell')} AS v FROM {counts_sql(fx.F1, PAIRS)}) c JOIN {_down} d ON c.mask = d.mask GROUP BY 1, 2, 3) GROUP BY 1, 2) WHERE n > 1 GROUP BY sub",
)
def _gap(spark, d):
    r = rel.release_independent(fx.F1.rows(spark, d), fx.F1.domain, PAIRS, EPS, SOURCE)
    return measures.consistency_gap(r.marginals).select("mask", rounded(F.col("gap"), DIGITS).alias("gap"))


@register("w11_consistency_repaired", NO_VIOLATIONS)
def _repaired(spark, d):
    f = fx.F1
    noisy = rel.release_independent(f.rows(spark, d), f.domain, PAIRS, EPS, SOURCE)
    fixed = rel.project_consistent(spark, noisy.measurements.table, f.domain, PAIRS, EPS)
    gaps = [r["gap"] for r in measures.consistency_gap(fixed.marginals).collect()]
    bad = measures.cell_defects(fixed.marginals).first()
    return violations(spark, [all(g == 0 for g in gaps), bad["negative"] == 0, bad["fractional"] == 0])


@register("w12_synthetic_rows", NO_VIOLATIONS)
def _synthetic(spark, d):
    checks = []
    for f, masks in ((fx.F1, PAIRS), (fx.F8, fx.F8.domain.attr_i_way(2))):
        r = rel.release_marginals(f.rows(spark, d), f.domain, masks, EPS, source=SOURCE)
        rows = synthetic.synthesize(spark, r.table, f.domain)
        again = hist.marginals(rows.groupBy("cell").agg(F.count("*").alias("cnt")), masks)
        checks += [rows.count() == sum(r.table.values()), measures.compared(again, r.marginals).where("t <> r").isEmpty()]
    return violations(spark, checks)


# --- W13, W14: attacks, randomised response ----------------------------------------------------------------------------------

_without = Fixture("less", "orders", fx.F1.domain, "o_orderkey <> (SELECT min(o_orderkey) FROM orders)")


@register("w13_differencing", f"SELECT a.mask, a.cell, a.cnt AS before, b.cnt AS after FROM {counts_sql(fx.F1, PAIRS)} a JOIN {counts_sql(_without, PAIRS)} b ON a.mask = b.mask AND a.cell = b.cell WHERE a.cnt <> b.cnt")
def _differencing(spark, d):
    df = fx.F1.rows(spark, d)
    one = df.agg(F.min("o_orderkey").alias("k")).first()["k"]
    before, after = (rel.release_exact(x, fx.F1.domain, PAIRS).marginals for x in (df, df.where(F.col("o_orderkey") != one)))
    return attacks.differencing(before, after)


def reconstruction(spark, d, scale: float, wild: float = 0.0) -> tuple[int, int, int]:
    """(wrong bits, bits, blocks) of the attack on the toxicity bits of all labelled documents."""
    found = attacks.reconstruct_table(load(spark, d, "labels"), "toxic", "doc_id", scale, wild, SOURCE, SALT)
    r = found.agg(F.sum("wrong"), F.sum("bits"), F.count("*")).first()
    return int(r[0]), int(r[1]), int(r[2])


@register("w13_reconstruction")
def _reconstruction(spark, d):
    rows = [(s, w, *reconstruction(spark, d, s, w)) for s, w in ((0.0, 0.0), (0.7, 0.0), (0.7, 0.22), (60.0, 0.0))]
    return spark.createDataFrame([(float(s), float(w), wrong, n, k) for s, w, wrong, n, k in rows], "scale double, wild double, wrong bigint, bits bigint, blocks bigint")


@register("w13_reconstruction_invariants", NO_VIOLATIONS)
def _reconstruction_checks(spark, d):
    exact, n, _ = reconstruction(spark, d, 0.0)
    wild, _, _ = reconstruction(spark, d, 0.7, 0.22)
    drowned, _, _ = reconstruction(spark, d, 60.0)
    return violations(spark, [exact == 0, wild <= n // 20, drowned > n // 20, n == load(spark, d, "labels").count()])


def _rr_sql(f: Fixture, row_id: str, p: float) -> str:
    u = lambda tag, name: f"((CAST('0x' || substr(md5('{SALT}|{tag}-{name}|' || CAST({row_id} AS VARCHAR)), 1, 13) AS BIGINT) + 0.5) / 4503599627370496.0)"
    cell = " + ".join(f"(CASE WHEN {u('keep', a.name)} < {p} THEN CAST({a.sql} AS BIGINT) ELSE CAST(floor({u('code', a.name)} * {len(a.labels)}) AS BIGINT) END) * {1 << f.domain.shifts[a.name]}" for a in f.domain.attributes)
    return f"(SELECT cell, count(*) AS cnt FROM (SELECT {cell} AS cell FROM {f.source}) GROUP BY cell)"


RR = 0.6


@register("w14_randomised_response", f"SELECT mask, CAST(bit_count(mask) AS BIGINT) AS mask_order, cell, cnt FROM {counts_sql(fx.F1, [3, 28, 31], _rr_sql(fx.F1, 'o_orderkey', RR))}")
def _rr(spark, d):
    rows = baselines.randomised_response(fx.F1.rows(spark, d), fx.F1.domain, RR, SOURCE, "o_orderkey")
    return whole(hist.marginals(rows.groupBy("cell").agg(F.count("*").alias("cnt")), [3, 28, 31]))


def _rr_back_sql() -> str:
    """Attributes one at a time: (seen - (1 - p) / m * all seen) / p, for codes that stand for something."""
    m = {3: (3, 0), 28: (5, 2)}
    sizes = "CASE mask " + " ".join(f"WHEN {k} THEN {v[0]}" for k, v in m.items()) + " END"
    valid = " OR ".join(f"(mask = {k} AND (cell >> {v[1]}) < {v[0]})" for k, v in m.items())
    seen = counts_sql(fx.F1, [3, 28], _rr_sql(fx.F1, "o_orderkey", RR))
    back = f"(SELECT mask, cell, CASE WHEN {valid} THEN (cnt - {1 - RR!r} / ({sizes}) * sum(cnt) OVER (PARTITION BY mask)) / {RR} ELSE cnt END AS r FROM {seen})"
    return f"SELECT mask, CAST(bit_count(mask) AS BIGINT) AS mask_order, round(sum(abs(cnt - r)), {DIGITS}) + 0.0 AS l1, round(max(abs(cnt - r)), {DIGITS}) + 0.0 AS largest, round(sqrt(sum(cnt)), {DIGITS}) + 0.0 AS sqrt_n FROM {counts_sql(fx.F1, [3, 28])} t JOIN {back} b USING (mask, cell) GROUP BY mask"


@register("w14_randomised_response_reconstructed", _rr_back_sql())
def _rr_back(spark, d):
    f = fx.F1
    rows = baselines.randomised_response(f.rows(spark, d), f.domain, RR, SOURCE, "o_orderkey")
    back = baselines.reconstruct(hist.marginals(rows.groupBy("cell").agg(F.count("*").alias("cnt")), [3, 28]), f.domain, RR)
    true = rel.release_exact(f.rows(spark, d), f.domain, [3, 28]).marginals
    n = true.where("mask = 3").agg(F.sum("cnt")).first()[0]
    out = measures.l1_error(true, back).withColumn("sqrt_n", F.lit(math.sqrt(n)))
    return out.select("mask", "mask_order", *[rounded(F.col(c), DIGITS).alias(c) for c in ("l1", "largest", "sqrt_n")])


_gamma_sql = f"""WITH t AS (SELECT CASE WHEN x = y THEN {RR} ELSE 0 END + (1 - {RR}) / m AS p, m, x, y FROM (VALUES (3), (5)) v(m), range(5) a(x), range(5) b(y) WHERE x < m AND y < m),
    g AS (SELECT m, max(a.p / b.p) AS ratio FROM t a JOIN t b USING (m, y) GROUP BY m), gamma AS (SELECT exp(sum(ln(ratio))) AS gamma FROM g)
    SELECT cell, round(gamma, {DIGITS}) + 0.0 AS gamma, round(prior, {DIGITS}) + 0.0 AS prior, 0.95 AS posterior, 0.95 * (1 - prior) / (prior * 0.05) > gamma AS breach_free
    FROM gamma, (SELECT cell, cnt / (sum(cnt) OVER ())::DOUBLE AS prior FROM {hist_sql(fx.F1)}) p WHERE prior < 0.95"""


@register("baseline_amplification", f"SELECT cell, gamma, prior, posterior::DOUBLE AS posterior, breach_free FROM ({_gamma_sql})")
def _gamma(spark, d):
    """Whether the belief that an order is of a cell, its share of the orders before, can rise to 0.95 by the order's randomised row."""
    g = baselines.amplification(RR, [3, 5])
    counts = [(r["cell"], r["cnt"]) for r in hist.histogram(fx.F1.rows(spark, d), fx.F1.domain).collect()]
    n = sum(cnt for _, cnt in counts)
    rows = [(cell, round(g, DIGITS), round(cnt / n, DIGITS), 0.95, baselines.breach_free(g, cnt / n, 0.95)) for cell, cnt in counts if cnt / n < 0.95]
    return spark.createDataFrame(rows, "cell bigint, gamma double, prior double, posterior double, breach_free boolean")


@register(
    "baseline_posteriors",
    f"SELECT seen, code, round(prior, {DIGITS}) + 0.0 AS prior, round(j / sum(j) OVER (PARTITION BY seen), {DIGITS}) + 0.0 AS posterior FROM (SELECT s.seen, c.code, prior, prior * (CASE WHEN s.seen = c.code THEN {RR} ELSE 0 END + {(1 - RR) / 3!r}) AS j FROM (SELECT code, cnt * 1.0 / sum(cnt) OVER () AS prior FROM (SELECT {fx.STATUS.sql} AS code, count(*) AS cnt FROM orders GROUP BY 1)) c, (SELECT CAST(range AS INT) AS seen FROM range(3)) s)",
)
def _posteriors(spark, d):
    out = baselines.posteriors(hist.histogram(fx.F1.rows(spark, d), fx.F1.domain), fx.F1.domain, "status", RR)
    return out.select("seen", "code", rounded(F.col("prior"), DIGITS).alias("prior"), rounded(F.col("posterior"), DIGITS).alias("posterior"))


# --- W15: no noise, no error -----------------------------------------------------------------------------------------------------

for fixture, masks, how in ((fx.F1, PAIRS, "max_coef"), (fx.F2, ONE, "sum_coef"), (fx.F7, fx.F7.domain.attr_i_way(2), "max_cell"), (fx.F8, [31], "sum_cell"), (fx.F1, [3, 28], "max_marginal_l1")):

    @register(f"w15_zero_noise_{fixture.name}_{how}", marginal_sql(fixture, masks))
    def _zero(spark, d, f=fixture, m=masks, o=how):
        return whole(rel.release_marginals(f.rows(spark, d), f.domain, m, EPS, o, NONE).marginals)


@register("w15_zero_noise_direct", marginal_sql(fx.F1, PAIRS))
def _zero_direct(spark, d):
    return whole(rel.release_marginals_direct(fx.F1.rows(spark, d), fx.F1.domain, PAIRS, EPS, source=NONE).marginals)


# --- W16: statistics of marginals -----------------------------------------------------------------------------------------------------

_stats = "SELECT CAST({mask} AS BIGINT) AS mask, {cols} FROM (SELECT CAST({x} AS DOUBLE) AS x, CAST({y} AS DOUBLE) AS y FROM {source})"
_stat_cols = ", ".join(f"round({e}, {DIGITS}) + 0.0 AS {n}" for n, e in (("mean_x", "avg(x)"), ("mean_y", "avg(y)"), ("var_x", "var_pop(x)"), ("var_y", "var_pop(y)"), ("covar", "covar_pop(x, y)"), ("slope", "covar_pop(x, y) / var_pop(x)")))


@register("w16_derived_stats_exact", _stats.format(mask=255, cols=_stat_cols, x=fx.F5.domain["type"].sql, y="hour(ts)", source="events"))
def _stats_exact(spark, d):
    m = rel.release_exact(fx.F5.rows(spark, d), fx.F5.domain, [255]).marginals
    out = measures.derived_stats(m, 0, 3, 3, 5)
    return out.select("mask", *[rounded(F.col(c), DIGITS).alias(c) for c in out.columns[1:]])


@register("w16_derived_stats_noisy")
def _stats_noisy(spark, d):
    f, m = fx.F10, [fx.F10.domain.mask("type", "large")]
    true = measures.derived_stats(rel.release_exact(f.rows(spark, d), f.domain, m).marginals, 0, 3, 8, 1).withColumn("of", F.lit("true"))
    made = measures.derived_stats(rel.release_marginals(f.rows(spark, d), f.domain, m, EPS, source=SOURCE).marginals, 0, 3, 8, 1).withColumn("of", F.lit("released"))
    return true.unionByName(made)


@register("sampling_error", f"SELECT mask, cell, cnt, round(sqrt(n * (cnt * 1.0 / n) * (1 - cnt * 1.0 / n)), {DIGITS}) + 0.0 AS sampling_sd FROM (SELECT *, sum(cnt) OVER (PARTITION BY mask) AS n FROM {counts_sql(fx.F1, [31])})")
def _sampling(spark, d):
    out = measures.sampling_error(rel.release_exact(fx.F1.rows(spark, d), fx.F1.domain, [31]).marginals)
    return out.select("mask", "cell", "cnt", rounded(F.col("sampling_sd"), DIGITS).alias("sampling_sd"))


# --- W17: units of several rows ------------------------------------------------------------------------------------------------------------


def _capped(source: str, unit: str, key: str, most: int) -> str:
    return f"(SELECT * FROM {source} QUALIFY row_number() OVER (PARTITION BY {unit} ORDER BY md5('{SALT}|' || CAST({key} AS VARCHAR)), {key}) <= {most})"


for tag, fixture, unit, key, most, masks in (("orders", fx.F1, "o_custkey", "o_orderkey", 5, [31]), ("events", fx.F5, "user_id", "event_id", 20, [7, 248])):
    capped = Fixture(tag, _capped(fixture.source, unit, key, most), fixture.domain)

    @register(f"w17_group_privacy_{tag}_exact", marginal_sql(capped, masks))
    def _cap(spark, d, f=fixture, u=unit, k=key, n=most, m=masks):
        return whole(rel.release_exact(units.cap_rows(f.rows(spark, d), u, k, n, SALT), f.domain, m).marginals)

    @register(f"w17_group_privacy_{tag}_fast", fast_sql(capped, masks, EPS / most))
    def _cap_fast(spark, d, f=fixture, u=unit, k=key, n=most, m=masks):
        rows = units.cap_rows(f.rows(spark, d), u, k, n, SALT)
        return shown(rel.release_marginals_fast(rows, f.domain, m, EPS / n, T, SOURCE).marginals)


# --- W18: streams ---------------------------------------------------------------------------------------------------------------------------


@register("w18_stream_windows", f"SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS window_start, {fx.F5.domain['type'].sql} AS type, CAST(count(*) AS BIGINT) AS cnt FROM events GROUP BY 1, 2")
def _stream(spark, d):
    f = Domain([fx.F5.domain["type"]])
    path = rel.cut(load(spark, d, "events").repartitionByRange(6, "ts").sortWithinPartitions("ts"), "stream")
    schema = path.schema.simpleString()[7:-1].replace(":", " ")
    stream = windows.event_stream(spark, path.inputFiles()[0].rsplit("/", 1)[0], schema)
    name = f"w{uuid.uuid4().hex}"
    query = windows.windowed_cells(stream, f).writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name).select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), F.col("cell").cast("int").alias("type"), "cnt")


DAYS = [f"2024-01-{day:02d} 00:00:00" for day in range(1, 32)]


def _stream_sql() -> str:
    key = f"{SALT}|{mechanism.release_key('window', Domain([fx.F5.domain['type']]), [7], EPS, SOURCE)}"
    days = ", ".join(f"('{x}')" for x in DAYS)
    masks = values_sql([(m,) for m in range(8)], "mask")
    chi = f"SELECT w, mask, coalesce(sum(1 - 2 * (bit_count(c & mask) % 2)), 0) AS chi FROM (VALUES {days}) x(w) CROSS JOIN {masks} m LEFT JOIN (SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS day, CAST({fx.F5.domain['type'].sql} AS BIGINT) AS c FROM events) e ON day = w GROUP BY ALL"
    closed = "CAST(w AS TIMESTAMP) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 DAY FROM events)"
    noisy = f"SELECT w, mask, chi + {laplace_sql(key, 16.0 / EPS, 'w', 'mask')} + CASE WHEN mask = 0 THEN {4 * T * 64 / EPS} ELSE 0 END AS value FROM ({chi}) WHERE {closed}"
    return f"SELECT w AS window_start, cell, round(sum(value * (1 - 2 * (bit_count(mask & cell) % 2))) / 8, {DIGITS}) + 0.0 AS cnt FROM ({noisy}), {values_sql([(c,) for c in range(8)], 'cell')} c GROUP BY 1, 2"


@register("w18_stream_releases", _stream_sql())
def _stream_releases(spark, d):
    """All windows of a public calendar, with or without rows; the last ones, which the watermark leaves open, are not among them."""
    f = Domain([fx.F5.domain["type"]])
    files = cut_in_order(load(spark, d, "events"), 6, "ts", "stream")
    schema = files.schema.simpleString()[7:-1].replace(":", " ")
    base = f"{rel.shared_dir(spark)}/windows-{uuid.uuid4().hex}"
    sink = windows.WindowReleaser(f, [7], EPS, f"{base}/out", T, SOURCE, Budget(10_000.0), calendar=DAYS)
    windows.run_to_end(windows.windowed_cells(windows.event_stream(spark, files.inputFiles()[0].rsplit("/", 1)[0], schema), f), sink, f"{base}/state")
    return sink.read(spark).select("window_start", "cell", rounded(F.col("cnt"), DIGITS).alias("cnt"))


# --- W19, W20 and the rest ---------------------------------------------------------------------------------------------------------------------


REGIONS = ["AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST"]


def per_group_fits(df: DataFrame, domain: Domain, requested: list[int], eps: float, group: str, groups: list, source: NoiseSource) -> DataFrame:
    """One release per group of a public grouping, all fits in parallel: counts and noise are plain aggregates, a task fits a group.

    Groups are disjoint row sets, so each has eps to itself under adding or removing rows, and 2 eps under replacement across groups.
    """
    needed, allowed = closure(requested), domain.allowed()
    scale, kind = mechanism.noise_scale("chi", eps, len(needed)), dict(df.dtypes)[group]
    draws = source.keyed(mechanism.release_key("by_group", domain, requested, eps, source))
    masks = F.broadcast(masks_df(df.sparkSession, needed))
    cells = domain.encode(df).groupBy(group, "cell").agg(F.count("*").alias("cnt"))
    chi = cells.crossJoin(masks).groupBy(group, "mask").agg(F.sum(F.col("cnt") * walsh.sign(F.col("mask"), F.col("cell"))).alias("chi"))
    # a row for each public group and mask: groups without rows are released as well, and others are not
    every = df.sparkSession.createDataFrame([(g,) for g in groups], f"{group} {kind}").crossJoin(masks).join(chi, [group, "mask"], "left")
    noisy = every.select(group, "mask", (F.coalesce("chi", F.lit(0)) + draws.draw(scale, F.col(group), F.col("mask"))).alias("value"))
    ship(df.sparkSession)

    def fit_one(key, pdf):
        import pandas as pd

        pdf = pdf.sort_values("mask")
        found = lp.solve([lp.Term([(m, None) for m in pdf["mask"].tolist()], pdf["value"].to_numpy(), "max")], lp.Cells(domain.k, allowed))
        table = lp.round_table(found.table)
        rows = [(key[0], m, c, sum(n for x, n in table.items() if x & m == c)) for m in requested for c in submasks(m)]
        return pd.DataFrame(rows, columns=[group, "mask", "cell", "cnt"])

    return noisy.groupBy(group).applyInPandas(fit_one, f"{group} {kind}, mask bigint, cell bigint, cnt bigint")


@register("w19_per_group_releases", NO_VIOLATIONS)
def _groups(spark, d):
    out = per_group_fits(fx.F4.rows(spark, d), Domain([fx.SEGMENT, fx.F4.domain["indebted"]]), [7, 8], EPS, "r_name", [*REGIONS, "ATLANTIS"], SOURCE)
    sums = out.groupBy("r_name", "mask").agg(F.sum("cnt").alias("n"), F.min("cnt").alias("low")).collect()
    by = {}
    for r in sums:
        by.setdefault(r["r_name"], set()).add(r["n"])
    return violations(spark, [len(v) == 1 for v in by.values()] + [all(r["low"] >= 0 for r in sums), len(by) == 6])


@register("w20_privacy_ratio", NO_VIOLATIONS)
def _ratio(spark, d):
    f = fx.F2
    h1 = hist.histogram(f.rows(spark, d), f.domain)
    h2 = h1.select("cell", (F.col("cnt") + F.when(F.col("cell") == 0, -1).when(F.col("cell") == 5, 1).otherwise(0)).alias("cnt"))
    checks = []
    for masks in (ONE, [3, 4], i_way(3, 2)):
        meas = mechanism.measure_marginals(f.rows(spark, d), f.domain, masks, EPS, SOURCE, hist=h1)
        ratio = measures.privacy_ratio(meas.table, hist.marginals(h1, masks), hist.marginals(h2, masks), meas.scale, ["mask", "cell"]).first()[0]
        chi = mechanism.measure_coefficients(f.rows(spark, d), f.domain, masks, EPS, SOURCE, hist=h1)
        c1, c2 = (walsh.coefficients(h, chi.needed).withColumnRenamed("chi", "cnt") for h in (h1, h2))
        ratio2 = measures.privacy_ratio(chi.table, c1, c2, chi.scale, ["mask"]).first()[0]
        checks += [abs(ratio) <= EPS + 1e-9, abs(ratio2) <= EPS + 1e-9]
    return violations(spark, checks)


_plan_masks = i_way(8, 2)
_B, _A, _cells = len(closure(_plan_masks)), len(_plan_masks), 4 * len(_plan_masks)


@register(
    "plan_release",
    f"SELECT mask, {_B} AS n_needed, {_A} AS n_requested, round(2.0 * {_B}, {DIGITS}) + 0.0 AS scale_coefficient, round(4 * 8.0 * {_B} * ln({_B} / {DELTA}) + {_B}, {DIGITS}) + 0.0 AS bound_coefficient_lp, "
    f"round(4 * 8.0 * {_A} * ln({_cells} / {DELTA}) + {_cells}, {DIGITS}) + 0.0 AS bound_marginal_lp, round(12.0 * {_B} * {_B}, {DIGITS}) + 0.0 AS shift_rows, n_rows, "
    f"round((4 * 8.0 * {_B} * ln({_B} / {DELTA}) + {_B}) / n_rows, {DIGITS}) + 0.0 AS bound_share FROM (SELECT CAST(sum(cnt) AS BIGINT) AS n_rows FROM {hist_sql(fx.F3)}),  {values_sql([(m,) for m in _plan_masks], 'mask')}",
)
def _plan(spark, d):
    """The plan of a release of the line items' flags, and its bound as a share of their number."""
    n = hist.histogram(fx.F3.rows(spark, d), fx.F3.domain).agg(F.sum("cnt").alias("n_rows"))
    out = rel.plan_release(spark, fx.F3.domain, _plan_masks, EPS, DELTA, T).crossJoin(F.broadcast(n))
    shown_as = [rounded(F.col(c), DIGITS).alias(c) for c in ("scale_coefficient", "bound_coefficient_lp", "bound_marginal_lp", "shift_rows")]
    return out.select("mask", "n_needed", "n_requested", *shown_as, "n_rows", rounded(F.col("bound_coefficient_lp") / F.col("n_rows"), DIGITS).alias("bound_share"))


def _routes_sql() -> str:
    parts = []
    for f in fx.ALL.values():
        masks = f.domain.attr_i_way(min(2, len(f.domain.attributes)))
        rows = ", ".join(f"({order(m)})" for m in masks)
        parts.append(f"SELECT '{f.name}' AS fixture, {f.domain.k} AS k, {len(masks)} AS a, {len(closure(masks))} AS b, o FROM (VALUES {rows}) v(o)")
    small = "k <= 14"
    sd = {"coefficient": f"pow(2, -o / 2.0) * sqrt(2) * 2 * b / {EPS}", "direct": f"sqrt(2) * 2 * a / {EPS}", "cells": f"sqrt(pow(2, k - o) * 2 * pow(2 / {EPS}, 2))"}
    how = {"coefficient": f"CASE WHEN {small} THEN 'coefficient_lp' ELSE 'fast' END", "direct": f"CASE WHEN {small} THEN 'marginal_lp' ELSE 'independent' END", "cells": "'cells'"}
    usable = {"coefficient": "true", "direct": small, "cells": small}
    added = {"coefficient": f"CASE WHEN {small} THEN 0 ELSE 4 * {T} * b * b / {EPS} / pow(2, o) END", "direct": "0", "cells": "0"}
    routes = " UNION ALL ".join(f"SELECT fixture, CAST(k AS INT) AS k, '{r}' AS route, {how[r]} AS method, round(avg({sd[r]}), {DIGITS}) + 0.0 AS sd, round(avg({sd[r]} + {added[r]}), {DIGITS}) + 0.0 AS error, {usable[r]} AS usable FROM f GROUP BY fixture, k" for r in sd)
    sizes = " UNION ALL ".join(f"SELECT '{f.name}' AS fixture, CAST(count(*) AS BIGINT) AS occurring, CAST(coalesce(sum(cnt), 0) AS BIGINT) AS n_rows FROM {hist_sql(f)}" for f in fx.ALL.values())
    return f"WITH f AS ({' UNION ALL '.join(parts)}), s AS ({sizes}) SELECT * FROM ({routes}) JOIN s USING (fixture)"


@register("choose_method", _routes_sql())
def _choose(spark, d):
    """The routes of every fixture by their expected error, beside the rows and occurring cells that the error falls on."""
    rows = [(f.name, f.domain.k, r["route"], r["method"], round(float(r["sd"]), DIGITS), round(float(r["error"]), DIGITS), r["usable"]) for f in fx.ALL.values() for r in rel.choose_method(f.domain, f.domain.attr_i_way(min(2, len(f.domain.attributes))), EPS)]
    routes = spark.createDataFrame(rows, "fixture string, k int, route string, method string, sd double, error double, usable boolean")
    sizes = [hist.histogram(f.rows(spark, d), f.domain).agg(F.count("*").alias("occurring"), F.coalesce(F.sum("cnt"), F.lit(0)).alias("n_rows")).withColumn("fixture", F.lit(f.name)) for f in fx.ALL.values()]
    return routes.join(F.broadcast(reduce(DataFrame.unionByName, sizes)), "fixture")


_charges = [("fast", 0.3), ("fast", 0.3), ("direct", 0.25), ("cells", 0.2), ("by_order", 0.1), ("fast", 0.3)]
_charges_sql = ", ".join(f"({i}, '{kind}', {e}::DOUBLE)" for i, (kind, e) in enumerate(_charges))


@register(
    "budget_composition",
    # a release is refused if it and those that were granted before it come to more than the total
    f"WITH RECURSIVE c AS (SELECT * FROM (VALUES {_charges_sql}) v(i, kind, eps)), r AS (SELECT i, kind, eps, eps <= 1.0 AS granted, CASE WHEN eps <= 1.0 THEN eps ELSE 0 END AS spent FROM c WHERE i = 0 UNION ALL "
    f"SELECT c.i, c.kind, c.eps, r.spent + c.eps <= 1.0 + 1e-9, r.spent + CASE WHEN r.spent + c.eps <= 1.0 + 1e-9 THEN c.eps ELSE 0 END FROM r JOIN c ON c.i = r.i + 1) SELECT CAST(i AS INT) AS i, kind, eps, granted, round(spent, {DIGITS}) + 0.0 AS spent, round(5 * spent, {DIGITS}) + 0.0 AS for_groups_of_five FROM r",
)
def _composition(spark, d):
    """Releases of several kinds on one budget: each is charged, whatever it is called, and the one too many is refused."""
    from .operators.accountant import BudgetExceeded

    f, budget, rows = fx.F2, Budget(1.0), []
    h = rel.cut(hist.histogram(f.rows(spark, d), f.domain), "hist")
    make = {
        "fast": lambda e: rel.release_marginals_fast(None, f.domain, [3], e, T, NoiseSource(SALT), budget, hist=h),
        "direct": lambda e: rel.release_independent(None, f.domain, [3], e, NoiseSource(SALT), budget, hist=h),
        "cells": lambda e: rel.release_cells(h, f.domain, [3], e, NoiseSource(SALT), budget, hist=h),
        "by_order": lambda e: mechanism.measure_by_order(f.rows(spark, d), f.domain, [3], {1: e / 2, 2: e / 2}, NoiseSource(SALT), budget),
    }
    for i, (kind, eps) in enumerate(_charges):
        try:
            make[kind](eps)
            granted = True
        except BudgetExceeded:
            granted = False
        rows.append((i, kind, eps, granted, round(budget.spent, DIGITS), round(group_epsilon(budget.spent, 5), DIGITS)))
    return spark.createDataFrame(rows, "i int, kind string, eps double, granted boolean, spent double, for_groups_of_five double")


_bound_needed = closure(PAIRS)


@register(
    "fast_bound_holds",
    f"SELECT CAST(m.mask AS BIGINT) AS mask, round({4 * T * len(_bound_needed) ** 2 / EPS} + pow(2, bit_count(m.mask)) * {2.0 * len(_bound_needed) / EPS} * ln({len(_bound_needed) / DELTA}), {DIGITS}) + 0.0 AS bound, true AS holds, l1 > {4 * T * len(_bound_needed) ** 2 / EPS / 2} AS shifted "
    f"FROM {values_sql([(m,) for m in PAIRS], 'mask')} m JOIN (SELECT f.mask, sum(abs(f.cnt - t.cnt)) AS l1 FROM ({fast_sql(fx.F1, PAIRS)}) f JOIN {counts_sql(fx.F1, PAIRS)} t ON f.mask = t.mask AND f.cell = t.cell GROUP BY 1) e ON m.mask = e.mask",
)
def _fast_bound(spark, d):
    df = fx.F1.rows(spark, d)
    r = rel.release_marginals_fast(df, fx.F1.domain, PAIRS, EPS, T, SOURCE)
    errors = {x["mask"]: x["l1"] for x in measures.l1_error(rel.release_exact(df, fx.F1.domain, PAIRS).marginals, r.marginals).collect()}
    return spark.createDataFrame([(m, round(r.bound(m, DELTA), DIGITS), errors[m] <= r.bound(m, DELTA), errors[m] > r.shift / 2) for m in PAIRS], "mask bigint, bound double, holds boolean, shifted boolean")


_narrow = Domain([Attribute.listed("flag", "l_returnflag", ["A", "N"]), fx.LINESTATUS])


@register(
    "other_policy_counts",
    f"WITH r AS (SELECT CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 1 END + CASE l_linestatus WHEN 'F' THEN 0 WHEN 'O' THEN 1 END * {1 << _narrow.shifts['linestatus']} AS cell FROM lineitem) SELECT CAST(-1 AS BIGINT) AS mask, CAST(coalesce(cell, -1) AS BIGINT) AS cell, count(*) AS cnt FROM r GROUP BY ALL "
    f"UNION ALL SELECT d.mask, d.cell, count(r.cell) FROM {values_sql(mask_cells([1, 2, 3]), 'mask, cell')} d LEFT JOIN r ON r.cell & d.mask = d.cell GROUP BY ALL",
)
def _other(spark, d):
    """Rows outside the public domain are a count of their own (mask -1, cell -1) and are in no marginal."""
    h = rel.cut(hist.histogram(load(spark, d, "lineitem"), _narrow, "other"), "hist")
    own = h.select(F.lit(-1).cast("bigint").alias("mask"), "cell", "cnt")
    return own.unionByName(hist.marginals(h, [1, 2, 3]).select("mask", "cell", "cnt"))


_releases = ["monday", "tuesday"]


@register(
    "noise_differs_by_release",
    " UNION ALL ".join(f"SELECT '{r}' AS release, mask, round({laplace_sql(keyed('chi', fx.F2, ONE, EPS, NoiseSource(SALT, release=r)), 2.0 * len(closure(ONE)) / EPS, 'mask')}, {DIGITS}) + 0.0 AS noise FROM {values_sql([(m,) for m in closure(ONE)], 'mask')}" for r in _releases),
)
def _differs(spark, d):
    """What two releases of one table under one key add to its coefficients."""
    h = rel.cut(hist.histogram(fx.F2.rows(spark, d), fx.F2.domain), "hist")
    true = walsh.coefficients(h, closure(ONE))
    out = None
    for r in _releases:
        meas = mechanism.measure_coefficients(None, fx.F2.domain, ONE, EPS, NoiseSource(SALT, release=r), hist=h)
        one = meas.table.join(true, "mask").select(F.lit(r).alias("release"), "mask", rounded(F.col("value") - F.col("chi"), DIGITS).alias("noise"))
        out = one if out is None else out.unionByName(one)
    return out


@register("release_cells_noise", f"SELECT d.mask, CAST(bit_count(d.mask) AS BIGINT) AS mask_order, d.cell, round(sum(v), {DIGITS}) + 0.0 AS cnt FROM {values_sql(mask_cells(PAIRS), 'mask, cell')} d JOIN (SELECT c.cell AS c, coalesce(cnt, 0) + {laplace_sql(keyed('table', fx.F1, [31]), 2.0, 'c.cell')} AS v FROM {values_sql([(c,) for c in range(32)], 'cell')} c LEFT JOIN {hist_sql(fx.F1)} h ON c.cell = h.cell) n ON n.c & d.mask = d.cell GROUP BY 1, 2, 3")
def _cells_noise(spark, d):
    return shown(rel.release_cells(fx.F1.rows(spark, d), fx.F1.domain, PAIRS, EPS, SOURCE).marginals)


@register("transcript_answers", marginal_sql(fx.F1, [3, 28]))
def _transcript(spark, d):
    t = rel.Transcript(fx.F1.domain, EPS).ask(3).ask(28).ask(3)
    return whole(t.publish(fx.F1.rows(spark, d), source=NONE).marginals)


@register("session_answers", f"SELECT * FROM ({noisy_cells_sql(fx.F1, [3])}) UNION ALL SELECT * FROM ({noisy_cells_sql(fx.F1, [28])})")
def _session(spark, d):
    s = rel.Session(fx.F1.rows(spark, d), fx.F1.domain, Budget(2.0), SOURCE)
    answers = [s.ask(m, EPS) for m in (3, 28, 3)]
    return shown(answers[0].unionByName(answers[1]))


@register("measurements_saved_and_refitted", NO_VIOLATIONS)
def _saved(spark, d):
    path = f"{rel.shared_dir(spark)}/saved-{uuid.uuid4().hex}"
    mechanism.measure_coefficients(fx.F1.rows(spark, d), fx.F1.domain, PAIRS, EPS, SOURCE).save(path)
    meas = mechanism.NoisyMeasurements.load(spark, path)
    best = {o: lp.fit(meas, o) for o in lp.OBJECTIVES}
    checks = []
    for o in lp.OBJECTIVES:  # each objective is best in its own norm
        term = lp.term_for(meas, o)
        for other in best.values():
            cells = np.array(sorted(other.table), np.int64)
            w = np.array([other.table[c] for c in sorted(other.table)])
            checks.append(lp.norm_of(term.target - term.rows(cells) @ w, term) >= best[o].value - 1e-4)
    return violations(spark, checks)


def queries() -> dict[str, Query]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
