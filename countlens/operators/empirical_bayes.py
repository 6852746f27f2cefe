"""The concentration fitted from the counters themselves.

The counters of one row follow a Dirichlet-multinomial distribution; rows multiply.  It depends on the
histogram of counter values only, so that is what leaves the cluster: at most one number for each
distinct value and row.  The likelihood of ln alpha has one maximum but flattens out beyond it, so
Newton's steps are kept within a bracket.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from countlens.functions.gamma import digamma, lgamma, trigamma
from countlens.hashing import HashFamily

from .sketch import counter_histogram

LOW, HIGH = 1e-6, 1e12
#: More distinct counter values than this are refused at the driver.
MAX_HISTOGRAM = 5_000_000


def log_marginal(hist: DataFrame, alpha: DataFrame, family: HashFamily) -> DataFrame:
    """(alpha, ll) of each alpha in a frame of one column, all in DataFrame operations."""
    h = hist.groupBy("cnt").agg(F.sum("cells").alias("cells"))
    m = F.sum(F.col("cnt") * F.col("cells")) / family.rows
    a = F.col("alpha") / family.buckets
    terms = F.sum(F.col("cells") * (lgamma(F.col("cnt") + a) - lgamma(F.col("cnt") + 1.0) - lgamma(a)))
    joined = h.crossJoin(F.broadcast(alpha.select(F.col("alpha").cast("double"))))
    agg = joined.groupBy("alpha").agg(terms.alias("t"), m.alias("m"))
    return agg.select("alpha", (F.col("t") + family.rows * (lgamma(F.col("m") + 1) + lgamma(F.col("alpha")) - lgamma(F.col("m") + F.col("alpha")))).alias("ll"))


alpha_profile = log_marginal


def log_marginal_derivs(hist: DataFrame, alpha: DataFrame, family: HashFamily) -> DataFrame:
    """(alpha, score, curvature) in ln alpha."""
    h = hist.groupBy("cnt").agg(F.sum("cells").alias("cells"))
    j, n = family.buckets, family.rows
    al, a = F.col("alpha"), F.col("alpha") / j
    joined = h.crossJoin(F.broadcast(alpha.select(F.col("alpha").cast("double"))))
    agg = joined.groupBy("alpha").agg(
        F.sum(F.col("cells") * (digamma(F.col("cnt") + a) - digamma(a))).alias("d1"),
        F.sum(F.col("cells") * (trigamma(F.col("cnt") + a) - trigamma(a))).alias("d2"),
        (F.sum(F.col("cnt") * F.col("cells")) / n).alias("m"),
    )
    first = F.col("d1") / j + n * (digamma(al) - digamma(F.col("m") + al))
    second = F.col("d2") / (j * j) + n * (trigamma(al) - trigamma(F.col("m") + al))
    return agg.select("alpha", (al * first).alias("score"), (al * first + al * al * second).alias("curvature"))


@dataclass(frozen=True)
class Fit:
    alpha: float
    loglik: float
    iterations: int
    at_bound: bool


class Likelihood:
    """ln likelihood and its derivatives in ln alpha, over a collected histogram {count: cells}."""

    def __init__(self, hist: dict[int, int], rows: int, buckets: int):
        self.rows, self.j = rows, buckets
        some = {c: n for c, n in hist.items() if c > 0}
        self.c = np.array(sorted(some), float)
        self.n = np.array([some[int(c)] for c in self.c], float)
        self.m = float(self.c @ self.n) / rows

    def _rising(self, a: float) -> tuple[float, float, float]:
        lg = np.array([math.lgamma(c + a) for c in self.c]) - math.lgamma(a)
        d1 = _digamma(self.c + a) - _digamma(np.array([a]))
        d2 = _trigamma(self.c + a) - _trigamma(np.array([a]))
        return float(self.n @ lg), float(self.n @ d1), float(self.n @ d2)

    def __call__(self, t: float) -> tuple[float, float, float]:
        al = math.exp(t)
        a = al / self.j
        v, d1, d2 = self._rising(a)
        one = np.array([al])
        whole = np.array([self.m + al])
        v += self.rows * (math.lgamma(al) - math.lgamma(self.m + al))
        first = d1 / self.j + self.rows * float(_digamma(one)[0] - _digamma(whole)[0])
        second = d2 / self.j**2 + self.rows * float(_trigamma(one)[0] - _trigamma(whole)[0])
        return v, al * first, al * first + al * al * second


def _digamma(x: np.ndarray) -> np.ndarray:
    z = x + 8
    w = 1 / (z * z)
    return np.log(z) - 0.5 / z - w * (1 / 12 - w * (1 / 120 - w * (1 / 252 - w / 240))) - sum(1 / (x + k) for k in range(8))


def _trigamma(x: np.ndarray) -> np.ndarray:
    z = x + 8
    w = 1 / (z * z)
    return 1 / z + w / 2 + w / z * (1 / 6 - w * (1 / 30 - w * (1 / 42 - w / 30))) + sum(1 / (x + k) ** 2 for k in range(8))


def maximise(like: Likelihood, method: str = "newton") -> Fit:
    lo, hi = math.log(LOW), math.log(HIGH)
    if like.m == 0:
        return Fit(LOW, 0.0, 0, True)
    steps = 0
    if method == "grid":
        grid = np.linspace(lo, hi, 400)
        t = float(max(grid, key=lambda g: like(g)[0]))
        steps = 400
    elif method == "golden":
        ratio = (math.sqrt(5) - 1) / 2
        x1, x2 = hi - ratio * (hi - lo), lo + ratio * (hi - lo)
        f1, f2 = like(x1)[0], like(x2)[0]
        while hi - lo > 1e-8 and steps < 200:
            steps += 1
            if f1 < f2:
                lo, x1, f1 = x1, x2, f2
                x2 = lo + ratio * (hi - lo)
                f2 = like(x2)[0]
            else:
                hi, x2, f2 = x2, x1, f1
                x1 = hi - ratio * (hi - lo)
                f1 = like(x1)[0]
        t = (lo + hi) / 2
    elif method == "newton":
        t = min(hi, max(lo, math.log(max(like.m / 10, 1.0))))
        while steps < 200:
            steps += 1
            _, score, curve = like(t)
            lo, hi = (t, hi) if score > 0 else (lo, t)
            new = t - score / curve if curve < 0 else (lo + hi) / 2
            if not lo < new < hi:
                new = (lo + hi) / 2
            if abs(new - t) < 1e-10 or hi - lo < 1e-10:
                t = new
                break
            t = new
    else:
        raise ValueError(f"no method {method!r}")
    bound = t > math.log(HIGH) - 0.1 or t < math.log(LOW) + 0.1
    return Fit(math.exp(t), like(t)[0], steps, bound)


def fit_alpha(cells: DataFrame, family: HashFamily, method: str = "newton") -> Fit:
    hist = counter_histogram(cells, family).groupBy("cnt").agg(F.sum("cells").alias("cells"))
    rows = hist.limit(MAX_HISTOGRAM + 1).collect()
    if len(rows) > MAX_HISTOGRAM:
        raise ValueError("too many distinct counters for the driver")
    return maximise(Likelihood({r["cnt"]: r["cells"] for r in rows}, family.rows, family.buckets), method)


def fit_alpha_per_row(cells: DataFrame, family: HashFamily) -> dict[int, Fit]:
    """The fit of each row alone: they should agree."""
    by: dict[int, dict[int, int]] = {n: {} for n in range(family.rows)}
    rows = counter_histogram(cells, family).limit(MAX_HISTOGRAM + 1).collect()
    if len(rows) > MAX_HISTOGRAM:
        raise ValueError("too many distinct counters for the driver")
    for r in rows:
        by[r["row"]][r["cnt"]] = r["cells"]
    return {n: maximise(Likelihood(h, 1, family.buckets)) for n, h in by.items()}
