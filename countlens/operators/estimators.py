"""Point estimates, intervals and expectations of a posterior held as an array pmf over k = 0, 1, ..."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _walk(pmf: Column, step) -> Column:
    start = F.struct(F.lit(0).cast("long").alias("k"), F.lit(0.0).alias("s"), F.lit(0).cast("long").alias("hit"))
    return F.aggregate(pmf, start, step)


def mean(pmf: Column) -> Column:
    return expect(pmf, lambda k: k)


def expect(pmf: Column, f) -> Column:
    """Expected f(count): integrates the unknown count out."""
    return F.aggregate(F.transform(pmf, lambda p, k: p * f(k)), F.lit(0.0), lambda s, x: s + x)


def quantile(pmf: Column, q: float) -> Column:
    """Least k whose cumulative chance reaches q (within 1e-9)."""

    def step(acc: Column, p: Column) -> Column:
        s = acc["s"] + p
        return F.struct((acc["k"] + 1).alias("k"), s.alias("s"), (acc["hit"] + (s < q - 1e-9).cast("long")).alias("hit"))

    return F.least(_walk(pmf, step)["hit"], F.size(pmf) - 1).cast("long")


def median(pmf: Column) -> Column:
    return quantile(pmf, 0.5)


def mode(pmf: Column) -> Column:
    """Most likely k; of equals the largest."""
    top = F.array_max(pmf)
    return (F.size(pmf) - F.array_position(F.reverse(pmf), top)).cast("long")


def mode_by_regime(smallest: Column, a: float) -> Column:
    """The mode without the distribution: the smallest counter if a <= 1, none if a > 1."""
    return (smallest if a <= 1 else F.lit(0)).cast("long")


def regime(alpha: float, buckets: int) -> str:
    return "increasing" if alpha < buckets else "uniform" if alpha == buckets else "decreasing"


def variance(pmf: Column) -> Column:
    m = mean(pmf)
    return expect(pmf, lambda k: k * k) - m * m


def entropy(pmf: Column) -> Column:
    return F.aggregate(pmf, F.lit(0.0), lambda s, p: s - F.when(p > 0, p * F.log(p)).otherwise(0.0))


def prob_at_least(pmf: Column, t: Column | int) -> Column:
    t = t if isinstance(t, Column) else F.lit(t)
    return expect(pmf, lambda k: (k >= t).cast("double"))


def credible_interval(pmf: Column, level: float = 0.9, kind: str = "equal") -> Column:
    """struct(lo, hi).  equal: both tails alike; highest: the shortest run at the top, which holds the most
    likely counts where the distribution rises."""
    if kind == "highest":
        return F.struct(quantile(pmf, 1 - level).alias("lo"), (F.size(pmf) - 1).cast("long").alias("hi"))
    tail = (1 - level) / 2
    return F.struct(quantile(pmf, tail).alias("lo"), quantile(pmf, 1 - tail).alias("hi"))


NAMED = {"mean": mean, "median": median, "map": mode, "variance": variance, "entropy": entropy}


def estimate(pmf: Column, name: str) -> Column:
    return NAMED[name](pmf)
