"""Best fit of a non-negative table to noisy measurements: a revised simplex in numpy, with columns priced by need.

The table has a column per allowed cell; rows are linear functionals of it (coefficients: +1/-1; marginal cells: 0/1). Each row's
residual is split into two non-negative parts, so all objectives share one form and a feasible start: the empty
table. The solver returns a vertex, whose table has no more cells than rows; pivots are deterministic.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bits import submasks
from ..functions.blas import one_thread
from .mechanism import NoisyMeasurements
from ..sources.scratch import ship
from .walsh import LOCAL_BITS, fwht

#: Above so many bits all cells are priced on the cluster; above the second number, not at all.
DISTRIBUTED_BITS = 34
NORMS = ("max", "sum", "max_group")
OBJECTIVES = ("max_coef", "sum_coef", "max_cell", "sum_cell", "max_marginal_l1")


@dataclass
class Term:
    """Functionals of a table to fit, their targets, and the norm of the residuals that counts, times a weight.

    A functional is a parity coefficient (mask, None) or a marginal's cell (mask, cell), over `scale`.
    """

    functionals: list[tuple[int, int | None]]
    target: np.ndarray
    norm: str
    weight: float = 1.0
    groups: np.ndarray | None = None
    scale: np.ndarray | None = None
    dense: np.ndarray | None = None  # functionals x cells, instead of `functionals`: any functionals of a short list of cells

    def rows(self, cells: np.ndarray) -> np.ndarray:
        """Functionals x cells: what one row of the table in each cell counts."""
        if self.dense is not None:
            return self.dense[:, cells].astype(float)
        masks = np.array([f[0] for f in self.functionals], np.int64)[:, None]
        if not self.functionals or self.functionals[0][1] is None:
            out = 1.0 - 2.0 * (np.bitwise_count(masks & cells[None, :]) & 1)
        else:
            out = ((cells[None, :] & masks) == np.array([f[1] for f in self.functionals], np.int64)[:, None]).astype(float)
        return out if self.scale is None else out / self.scale[:, None]

    def add_duals(self, y: np.ndarray, into: dict[int, float]) -> None:
        """The same price of every cell in terms of coefficients: a cell's indicator is a signed mean of its submasks' parities."""
        if self.scale is not None:
            y = y / self.scale
        for (mask, cell), v in zip(self.functionals, y.tolist(), strict=True):
            if v == 0.0:
                continue
            if cell is None:
                into[mask] = into.get(mask, 0.0) + v
                continue
            for s in submasks(mask):
                into[s] = into.get(s, 0.0) + v * (1 - 2 * ((s & cell).bit_count() % 2)) / (1 << mask.bit_count())


class Cells:
    """The cells that a table may use, and the search for those of highest price.

    A list of cells is priced row by row; all 2^k cells by one fast transform up to LOCAL_BITS bits, and on the
    cluster, each task its share, beyond.
    """

    def __init__(self, k: int, allowed: list[int] | None = None, spark: SparkSession | None = None):
        if allowed is None and k > LOCAL_BITS and spark is None:
            raise ValueError("a session is needed to price so many cells")
        if allowed is None and k > DISTRIBUTED_BITS:
            raise ValueError("too many cells for a linear program; use the release without one")
        self.k, self.spark = k, spark
        self.allowed = None if allowed is None else np.array(sorted(allowed), np.int64)

    def start(self) -> np.ndarray:
        """The empty cell and those of one bit, or what is allowed of them; never the cells that occur."""
        few = np.array([0, *[1 << b for b in range(self.k)]], np.int64)
        if self.allowed is None:
            return few
        few = np.intersect1d(few, self.allowed)
        return few if len(few) else self.allowed[:1]

    def best(self, terms: list[Term], y: list[np.ndarray], top: int) -> tuple[np.ndarray, np.ndarray]:
        """(cells, prices) of the `top` cells of highest price, highest first, ties by cell."""
        if self.allowed is not None:
            price = np.zeros(len(self.allowed))
            for a in range(0, len(price), 1 << 14):
                part = self.allowed[a : a + (1 << 14)]
                price[a : a + len(part)] = sum(own @ t.rows(part) for t, own in zip(terms, y, strict=True))
            cells = self.allowed
        else:
            duals: dict[int, float] = {}
            for t, own in zip(terms, y, strict=True):
                t.add_duals(own, duals)
            if self.k > LOCAL_BITS:
                got = price_distributed(self.spark, duals, self.k, top).collect()
                return np.array([r["cell"] for r in got], np.int64), np.array([r["price"] for r in got])
            price, cells = price_all(duals, self.k), None
        order = np.argpartition(-price, top)[:top] if top < len(price) else np.arange(len(price))
        order = order[np.lexsort((order, -price[order]))]
        return (order.astype(np.int64) if cells is None else cells[order]), price[order]


@dataclass
class FitResult:
    table: dict[int, float]  # cell to weight, weights above 0
    value: float
    gap: float  # objective less a lower bound on every table's, from the duals
    iterations: int
    status: str
    residuals: list[np.ndarray] = field(default_factory=list)

    def df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(int(c), float(w)) for c, w in sorted(self.table.items())], "cell bigint, w double")


def norm_of(residual: np.ndarray, term: Term) -> float:
    r = np.abs(residual)
    if not len(r):
        return 0.0
    if term.norm == "max":
        return float(r.max())
    if term.norm == "sum":
        return float(r.sum())
    return float(np.bincount(term.groups, weights=r).max())


class Simplex:
    """min cost x, A x = b, x >= 0 from a feasible basis, with an explicit inverse renewed now and then."""

    def __init__(self, a: np.ndarray, b: np.ndarray, cost: np.ndarray, basis: list[int], tol: float = 1e-9):
        one_thread()
        self.a, self.b, self.cost, self.basis, self.tol = a, b, cost, np.array(basis), tol
        self.renew()

    def renew(self) -> None:
        self.inverse = np.linalg.inv(self.a[:, self.basis])
        self.x = self.inverse @ self.b
        self.x[np.abs(self.x) < 1e-11] = 0.0

    def run(self, max_iter: int) -> tuple[str, int]:
        stalled = 0
        for n in range(max_iter):
            y = self.cost[self.basis] @ self.inverse
            reduced = self.cost - y @ self.a
            reduced[self.basis] = 0.0
            worst = reduced.min()
            if worst >= -self.tol:
                return "optimal", n
            # the steepest column; the first one when pivots do not move, which cannot cycle
            enter = int(np.flatnonzero(reduced < -self.tol)[0]) if stalled > 60 else int(reduced.argmin())
            d = self.inverse @ self.a[:, enter]
            up = np.flatnonzero(d > 1e-9)
            if not len(up):
                return "unbounded", n
            ratio = self.x[up] / d[up]
            step = ratio.min()
            tied = up[ratio <= step + 1e-12]
            out = int(tied[self.basis[tied].argmin()]) if stalled > 60 else int(tied[d[tied].argmax()])
            stalled = stalled + 1 if step < 1e-10 else 0
            self.x -= step * d
            self.x[out] = step
            self.x[np.abs(self.x) < 1e-12] = 0.0
            row = self.inverse[out] / d[out]
            self.inverse -= np.outer(d, row)
            self.inverse[out] = row
            self.basis[out] = enter
            if n % 64 == 63:
                self.renew()
        return "iteration_limit", max_iter


def solve(terms: list[Term], cells: Cells, tol: float = 1e-7, max_iter: int = 20_000, batch: int = 64, held: list[tuple[Term, float]] | None = None) -> FitResult:
    """Minimises the weighted sum of the terms' norms over non-negative tables on `cells`; norms in `held` stay within their limits.

    Columns come in by need: the master problem starts with a few cells that do not depend on data, and takes the `batch`
    cells that its duals price highest until none helps. `held` limits must be reachable: they are approached from an
    empty table by a first run that minimises what exceeds them.
    """
    held = held or []
    every = [*terms, *[t for t, _ in held]]
    if not terms or any(t.norm not in NORMS for t in every):
        raise ValueError(f"terms need norms out of {NORMS}")
    target = np.concatenate([t.target for t in every]).astype(float)
    size = max(1.0, float(np.abs(target).max(initial=0.0)))
    target = target / size
    n_rows, at = len(target), 0
    spans: list[np.ndarray] = []
    limits: list[tuple[np.ndarray, int]] = []  # rows whose residuals together stay under a bound
    bounds: list[float] = []
    unit_cost = np.zeros(n_rows)
    for t in every:
        own = np.arange(at, at + len(t.target))
        spans.append(own)
        at += len(t.target)
        if t.norm == "sum" and not any(t is h for h, _ in held):
            unit_cost[own] = t.weight
            continue
        groups = [own] if t.norm == "sum" else [own[i : i + 1] for i in range(len(own))] if t.norm == "max" else [own[t.groups == g] for g in np.unique(t.groups)]
        limits += [(g, len(bounds)) for g in groups]
        bounds.append(t.weight)
    # what a held norm exceeds its limit by costs far more than anything that could be gained by it
    caps = [None] * (len(bounds) - len(held)) + [limit / size for _, limit in held]
    dear = 1e4 * max(1.0, sum(t.weight for t in terms) * max(1, n_rows))
    m = n_rows + len(limits)
    # columns: residual parts u, v; slacks s; bounds, which of a held norm is what exceeds its limit
    fixed = np.zeros((m, 2 * n_rows + len(limits) + len(bounds)))
    fixed[np.arange(n_rows), np.arange(n_rows)] = 1
    fixed[np.arange(n_rows), n_rows + np.arange(n_rows)] = -1
    right = np.zeros(len(limits))
    for i, (group, bound) in enumerate(limits):
        fixed[n_rows + i, group] = fixed[n_rows + i, n_rows + group] = 1
        fixed[n_rows + i, 2 * n_rows + i] = 1
        fixed[n_rows + i, 2 * n_rows + len(limits) + bound] = -1
        right[i] = caps[bound] or 0.0
    fixed_cost = np.concatenate([unit_cost, unit_cost, np.zeros(len(limits)), [w if c is None else dear for w, c in zip(bounds, caps, strict=True)]])
    b = np.concatenate([target, right])
    basis = [i if target[i] >= 0 else n_rows + i for i in range(n_rows)]
    loads = np.array([np.abs(target[g]).sum() - right[i] for i, (g, _) in enumerate(limits)])
    for bound in range(len(bounds)):
        own = [i for i, (_, k) in enumerate(limits) if k == bound]
        top = max(own, key=lambda i: (loads[i], -i))
        over = loads[top] > 0 or caps[bound] is None
        basis += [2 * n_rows + len(limits) + bound if i == top and over else 2 * n_rows + i for i in own]
    n_fixed = fixed.shape[1]
    chosen = cells.start()
    rows = np.concatenate([t.rows(chosen) for t in every])
    iterations, status, worst = 0, "iteration_limit", 0.0
    keep: list[int] = basis
    while True:
        a = np.concatenate([fixed, np.concatenate([rows, np.zeros((len(limits), len(chosen)))])], axis=1)
        cost = np.concatenate([fixed_cost, np.zeros(len(chosen))])
        simplex = Simplex(a, b, cost, keep)
        status, n = simplex.run(max_iter - iterations)
        iterations += n
        keep = simplex.basis.tolist()
        y = simplex.cost[simplex.basis] @ simplex.inverse
        if status != "optimal":
            break
        found, price = cells.best(every, [y[own] for own in spans], batch)  # a cell helps if its price is above 0
        worst = max(0.0, float(price[0])) if len(price) else 0.0
        new = found[(price > 1e-9) & ~np.isin(found, chosen)]
        if not len(new):
            break
        rows = np.concatenate([rows, np.concatenate([t.rows(new) for t in every])], axis=1)
        chosen = np.concatenate([chosen, new])
    simplex.renew()
    weights = np.zeros(len(chosen))
    for col, x in zip(simplex.basis.tolist(), simplex.x.tolist(), strict=True):
        if col >= n_fixed and x > 0:
            weights[col - n_fixed] = x
    table = {int(c): float(w * size) for c, w in zip(chosen, weights, strict=True) if w > 1e-10}
    fitted = rows @ weights
    value, residuals = 0.0, []
    for t, own in zip(every, spans, strict=True):
        r = (target[own] - fitted[own]) * size
        residuals.append(r)
        if not any(t is h for h, _ in held):
            value += t.weight * norm_of(r, t)
    bound = 0.0
    if status == "optimal":
        # each dual constraint is missed by `miss` at most, so any table within the objective's reach costs that much a unit less at most
        miss = max(worst, float(np.maximum(0.0, y @ fixed - fixed_cost).max(initial=0.0)))
        reach = float(np.abs(target).sum()) + n_rows * (value / size + 1.0) * 4
        bound = (float(y @ b) - miss * reach) * size
    return FitResult(table, value, value - bound, iterations, status, residuals)


def rebuilt_cells(values: dict[int, float], masks: list[int]) -> tuple[list[tuple[int, int]], np.ndarray]:
    """Cells of marginals as the noisy coefficients give them."""
    pairs, out = [], []
    for m in masks:
        subs = submasks(m)
        for c in subs:
            pairs.append((m, c))
            out.append(sum(values[s] * (1 - 2 * ((s & c).bit_count() % 2)) for s in subs) / len(subs))
    return pairs, np.array(out)


def term_for(meas: NoisyMeasurements, objective: str, weight: float = 1.0) -> Term:
    """The functionals, targets and norm of an objective over what was measured; the largest coefficient error counts in units of
    the coefficients' scales where those differ."""
    if objective not in OBJECTIVES:
        raise ValueError(f"objective must be one of {OBJECTIVES}")
    values = meas.values()
    if objective in ("max_coef", "sum_coef"):
        if meas.kind != "chi":
            raise ValueError("coefficients were not measured")
        masks = sorted(values)
        target, scale = np.array([values[m] for m in masks]), None
        if objective == "max_coef" and meas.by_order is not None:
            scale = np.array([meas.scale_of(m) for m in masks])
            target = target / scale
        return Term([(m, None) for m in masks], target, objective[:3], weight, scale=scale)
    if meas.kind == "chi":
        pairs, target = rebuilt_cells(values, meas.requested)
    else:
        pairs = sorted(values)
        target = np.array([values[p] for p in pairs])
    groups = np.unique(np.array([p[0] for p in pairs]), return_inverse=True)[1]
    return Term(pairs, target, {"max_cell": "max", "sum_cell": "sum", "max_marginal_l1": "max_group"}[objective], weight, groups)


def candidate_cells(meas: NoisyMeasurements) -> Cells:
    """All cells that the public domain allows; never the cells that occur."""
    return Cells(meas.k, meas.allowed, meas.table.sparkSession)


def fit(meas: NoisyMeasurements, objective: str | dict[str, float] = "max_coef", lexicographic: list[str] | None = None, tol: float = 1e-7, max_iter: int = 20_000) -> FitResult:
    """Non-negative table nearest to the measurements; needs nothing but them, and costs no privacy.

    `objective` is a name or weights by name. `lexicographic` names objectives by importance: each is minimised in turn over
    the tables that keep every earlier one at its optimum (to within 1e-6 of itself).
    """
    cells = candidate_cells(meas)
    if not lexicographic:
        weights = {objective: 1.0} if isinstance(objective, str) else objective
        return solve([term_for(meas, o, w) for o, w in weights.items()], cells, tol, max_iter)
    held: list[tuple[Term, float]] = []
    for name in lexicographic:
        term = term_for(meas, name)
        out = solve([term], cells, tol, max_iter, held=held)
        held.append((term, out.value * (1 + 1e-6) + 1e-6))
    return out


def round_table(table: dict[int, float]) -> dict[int, int]:
    """Nearest whole numbers, halves up; zeros left out."""
    out = {c: int(np.floor(w + 0.5)) for c, w in table.items()}
    return {c: n for c, n in out.items() if n > 0}


def rounding_change(table: dict[int, float]) -> float:
    """L1 distance between a table and its rounding."""
    near = round_table(table)
    return sum(abs(w - near.get(c, 0)) for c, w in table.items())


def price_all(duals: dict[int, float], k: int) -> np.ndarray:
    """Price of every cell of a small domain by one fast transform of the duals of coefficient rows."""
    y = np.zeros(1 << k)
    for m, v in duals.items():
        y[m] = v
    return fwht(y)


def price_distributed(spark: SparkSession, duals: dict[int, float], k: int, top: int = 64) -> DataFrame:
    """The `top` cells of highest price of a large domain, each task pricing its share of all 2^k cells."""
    ship(spark)
    masks, y = np.array(sorted(duals), np.int64), np.array([duals[m] for m in sorted(duals)])

    def work(batches):
        import pyarrow as pa

        for batch in batches:
            cell = batch.column(0).to_numpy()
            price = np.zeros(len(cell))
            for m, v in zip(masks.tolist(), y.tolist(), strict=True):
                price += v * (1 - 2.0 * (np.bitwise_count(cell & m) & 1))
            keep = np.argpartition(-price, top)[:top] if top < len(price) else slice(None)
            yield pa.RecordBatch.from_arrays([pa.array(cell[keep]), pa.array(price[keep])], names=["cell", "price"])

    return spark.range(1 << k).mapInArrow(work, "cell bigint, price double").orderBy(F.desc("price"), "cell").limit(top)
