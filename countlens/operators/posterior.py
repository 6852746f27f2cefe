"""Posterior distributions of a token's true count, given the counters that it falls in.

With bucket concentration a = alpha / buckets and g = c - k the collisions that a count of k implies,
every posterior here is, up to a constant, a sum of one kernel over rows:
ln p(k) = sum_n u(c_n - k), u(g) = ln Gamma(g + a) - ln Gamma(g + 1), for k from 0 to the smallest
counter.  u needs no gamma function: u(g+1) - u(g) = ln((g + a) / (g + 1)).  A posterior depends on
the multiset of counters alone, so queries with equal counters share one.

combine="product" multiplies the posteriors of single rows; combine="prior_once" divides the prior's
surplus factors out, the prior being the single-row form with one bucket and the whole stream.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from countlens.functions.binding import normalised
from countlens.functions.gamma import lgamma

from . import sums

#: Longest kernel that is broadcast (8 bytes an entry); beyond it posteriors are summed in blocks.
MAX_KERNEL = 4_000_000
#: Gaps that blocks sum one by one.
EXACT_GAPS = 4096


def bucket_alpha(alpha: float, buckets: int) -> float:
    """A token process restricted to one bucket has its concentration divided by the buckets."""
    return alpha / buckets


def crp_predictive(eta: Column, m: Column | int, alpha: float) -> Column:
    """Chance that arrival m is a token seen eta times before; for eta = 0, that it is a new token."""
    m = m if isinstance(m, Column) else F.lit(m)
    return F.when(eta > 0, eta.cast("double")).otherwise(F.lit(float(alpha))) / (F.lit(float(alpha)) + m - 1)


# Partitions of a bucket's arrivals into tokens -------------------------------------------------------
def join_size_given_partition(partition: DataFrame, c: int, alpha: float) -> DataFrame:
    """(k, p) for a known partition (size, multiplicity): how often the next arrival's token occurred."""
    spark = partition.sparkSession
    seen = partition.groupBy("size").agg(F.sum("multiplicity").alias("n")).select(
        F.col("size").cast("long").alias("k"), (F.col("n") * F.col("size") / F.lit(alpha + c)).alias("p")
    )
    return seen.unionByName(spark.range(1).select(F.lit(0).cast("long").alias("k"), F.lit(alpha / (alpha + c)).alias("p")))


def partition_logprob(partitions: DataFrame, alpha: float, by: str = "pid") -> DataFrame:
    """(by, logp) of partitions (by, size, multiplicity): the sampling formula of the process."""
    c, m = F.sum(F.col("size") * F.col("multiplicity")), F.sum("multiplicity")
    own = F.sum(F.col("multiplicity") * F.log("size") + lgamma(F.col("multiplicity") + 1))
    return partitions.groupBy(by).agg(
        (lgamma(c + 1) + m * math.log(alpha) + math.lgamma(alpha) - lgamma(c + F.lit(float(alpha))) - own).alias("logp")
    )


def enumerate_partitions(c: int) -> Iterator[dict[int, int]]:
    """All integer partitions of c as {size: multiplicity}; for small c."""

    def go(left: int, most: int):
        if left == 0:
            yield {}
            return
        for size in range(min(left, most), 0, -1):
            for times in range(left // size, 0, -1):
                for rest in go(left - size * times, size - 1):
                    yield {size: times, **rest}

    yield from go(c, c)


def partitions_frame(spark: SparkSession, c: int) -> DataFrame:
    rows = [(n, s, m) for n, p in enumerate(enumerate_partitions(c)) for s, m in p.items()]
    return spark.createDataFrame(rows or [], "pid int, size int, multiplicity int")


def marginal_by_enumeration(spark: SparkSession, c: int, alpha: float) -> DataFrame:
    """(k, p) summed over all partitions of c: what the closed form must equal."""
    parts = partitions_frame(spark, c)
    logp = partition_logprob(parts, alpha)
    mean = parts.join(logp, "pid").groupBy("size").agg(F.sum(F.col("multiplicity") * F.exp("logp")).alias("n"))
    return mean.select(F.col("size").cast("long").alias("k"), (F.col("n") * F.col("size") / (alpha + c)).alias("p")).unionByName(
        spark.range(1).select(F.lit(0).cast("long").alias("k"), F.lit(alpha / (alpha + c)).alias("p"))
    )


def expected_subsets(k: Column, c: Column, alpha: float) -> Column:
    """Expected number of tokens seen k times among c arrivals."""
    a = F.lit(float(alpha))
    return F.exp(F.log(a / k) + lgamma(c - k + a) + lgamma(c + 1) - lgamma(c + a) - lgamma(c - k + 1))


# One row of the table -------------------------------------------------------------------------------
def single_mean(c: Column, a: float) -> Column:
    return c / F.lit(1.0 + a)


def single_cdf(gap: Column, c: Column, a: float) -> Column:
    """Chance of at most that many collisions."""
    a = F.lit(float(a))
    return F.when(gap >= c, 1.0).otherwise(F.exp(lgamma(gap + 1 + a) + lgamma(c + 1) - lgamma(gap + 1) - lgamma(c + 1 + a)))


def single_quantile(c: int, a: float, q: float) -> int:
    """Least k whose CDF reaches q, by bisection on the closed form."""
    tail = lambda gap: math.exp(math.lgamma(gap + 1 + a) + math.lgamma(c + 1) - math.lgamma(gap + 1) - math.lgamma(c + 1 + a))
    lo, hi = 0, c  # P(eta <= k) = 1 - P(gap <= c - k - 1)
    while lo < hi:
        mid = (lo + hi) // 2
        below = 1.0 if mid == c else 1 - tail(c - mid - 1)
        if below >= q - 1e-9:
            hi = mid
        else:
            lo = mid + 1
    return lo


def posterior_single(c: Column, a: float) -> Column:
    """array<double>: p(0..c) of one counter."""
    a_ = F.lit(float(a))
    head = F.log(a_) + lgamma(c + 1) - lgamma(c + a_) - F.log(a_ + c)
    return F.transform(F.sequence(F.lit(0), c.cast("int")), lambda k: F.exp(head + lgamma(c - k + a_) - lgamma(c - k + 1)))


# All rows -------------------------------------------------------------------------------------------
def kernel_values(a: float, g_max: int) -> np.ndarray:
    """u(0..g_max) by a prefix sum of logarithms."""
    g = np.arange(g_max, dtype=float)
    return math.lgamma(a) + np.r_[0.0, np.cumsum(np.log1p((a - 1) / (g + 1)))]


def gap_kernel(spark: SparkSession, a: float, g_max: int) -> DataFrame:
    """(g, u) as a frame."""
    u = kernel_values(a, g_max)
    return spark.createDataFrame([(i, float(x)) for i, x in enumerate(u)], "g long, u double")


def kernel_column(g: Column, a: float) -> Column:
    """u(g) without a table; far out by the ratio's expansion, never as a difference of large numbers."""
    a_ = F.lit(float(a))
    return F.when(g < 2000, lgamma(g + a_) - lgamma(g + 1)).otherwise((a_ - 1) * F.log(g + a_ / 2))


def _prior(m: int, alpha: float, k_max: int) -> np.ndarray:
    """ln Gamma(m-k+alpha) - ln Gamma(m-k+1) for k = 0..k_max, less its value at k = 0."""
    k = np.arange(min(k_max, m), dtype=float)
    return np.r_[0.0, np.cumsum(np.log((m - k) / (m - k - 1 + alpha)))]


def posterior(counts: DataFrame, a: float, col: str = "counts", combine: str = "product", m: int | None = None, alpha: float | None = None) -> DataFrame:
    """counts with pmf array<double> over k = 0..smallest counter, all in built-in functions.

    Equal multisets of counters are worked out once and joined back.  The kernel up to the largest counter is broadcast as one row; its length is found by one small
    aggregate and refused beyond MAX_KERNEL, where posterior_blocks applies.
    """
    spark = counts.sparkSession
    keyed = counts.withColumn("__v", F.array_sort(col))
    vectors = keyed.select("__v").where(F.col("__v").isNotNull()).distinct()
    top, low = vectors.agg(F.max(F.array_max("__v")), F.max(F.array_min("__v"))).first()
    if (top or 0) > MAX_KERNEL:
        raise ValueError("counters are too large for whole distributions; use posterior_blocks")
    extra, rows = [0.0], F.size("__v") - 1
    if combine == "prior_once":
        if m is None or alpha is None:
            raise ValueError("prior_once needs m and alpha")
        extra = _prior(m, alpha, int(low or 0)).tolist()
    elif combine != "product":
        raise ValueError(f"no way to combine named {combine!r}")
    kernel = spark.createDataFrame([(kernel_values(a, int(top or 0)).tolist(), extra)], "__u array<double>, __e array<double>")
    df = vectors.crossJoin(F.broadcast(kernel))

    def weight(k: Column) -> Column:
        s = F.aggregate("__v", F.lit(0.0), lambda acc, c: acc + F.get("__u", (c - k).cast("int")))
        return s - rows * F.get("__e", k) if combine == "prior_once" else s

    log_w = F.transform(F.sequence(F.lit(0), F.array_min("__v").cast("int")), weight)
    done = df.select("__v", normalised(log_w).alias("pmf"))
    return keyed.join(done, "__v", "left").drop("__v")


def posterior_long(with_pmf: DataFrame, *keys: str) -> DataFrame:
    """(keys, k, p) rows."""
    return with_pmf.select(*keys, F.posexplode("pmf").alias("k", "p")).withColumn("k", F.col("k").cast("long"))


def posterior_blocks(counts: DataFrame, a: float, col: str = "counts", growth: float = 0.02, key: str = "qid") -> DataFrame:
    """(key, mean_lo, mean, mean_hi, p_top): for counters of any size, in O(log c) blocks.

    Gaps from the smallest counter are summed one by one up to EXACT_GAPS and then in blocks whose width
    grows with the gap.  The weight is monotone over a block, so its two ends bound the block's mass.
    """
    cmin = F.array_min(col)
    edges = [*range(EXACT_GAPS)]
    e = float(EXACT_GAPS)
    while e < 2**62:
        edges.append(int(e))
        e *= 1 + growth
    blocks = counts.sparkSession.createDataFrame(
        [(lo, hi - 1) for lo, hi in zip(edges, edges[1:], strict=False)], "lo long, hi long"
    )
    df = counts.select(key, F.col(col).alias("counts"), cmin.alias("c")).join(F.broadcast(blocks), F.col("lo") <= F.col("c"))
    hi = F.least("hi", "c")

    def log_weight(gap: Column) -> Column:
        return F.aggregate("counts", F.lit(0.0), lambda acc, x: acc + kernel_column(x - F.col("c") + gap, a))

    base = F.aggregate("counts", F.lit(0.0), lambda acc, x: acc + kernel_column(x - F.col("c"), a))
    last = F.aggregate("counts", F.lit(0.0), lambda acc, x: acc + kernel_column(x, a))
    scale = F.greatest(base, last)
    n = (hi - F.col("lo") + 1).cast("double")
    df = df.select(
        key, "c", "lo", hi.alias("hi"), n.alias("n"), F.exp(log_weight(F.col("lo")) - scale).alias("w0"), F.exp(log_weight(hi) - scale).alias("w1")
    )
    low, high, mid = F.least("w0", "w1") * F.col("n"), F.greatest("w0", "w1") * F.col("n"), (F.col("w0") + F.col("w1")) / 2 * F.col("n")
    gap_mid = (F.col("lo") + F.col("hi")) / 2.0
    out = df.groupBy(key, "c").agg(
        F.sum(mid).alias("z"), F.sum(mid * gap_mid).alias("s"), F.sum(low).alias("zl"), F.sum(high).alias("zh"),
        F.sum(low * F.col("lo")).alias("sl"), F.sum(high * F.col("hi")).alias("sh"), F.max(F.when(F.col("lo") == 0, F.col("w0"))).alias("w_top"),
    )
    c = F.col("c")
    return out.select(
        key, (c - F.least(F.col("sh") / F.col("zl"), c)).alias("mean_lo"), (c - F.col("s") / F.col("z")).alias("mean"),
        (c - F.col("sl") / F.col("zh")).alias("mean_hi"), (F.col("w_top") / F.col("z")).alias("p_top"),
    )


# The fast path: summaries by an Arrow function ------------------------------------------------------
SUMMARY = "mean double, median long, map long, lo long, hi long, variance double, p0 double, entropy double"


class Kernel:
    """u, grown as larger counters come."""

    def __init__(self, a: float):
        self.a, self.u = a, kernel_values(a, 1024)

    def upto(self, g: int) -> np.ndarray:
        if g > MAX_KERNEL:
            raise ValueError("counters are too large for whole distributions; use posterior_blocks")
        if g >= len(self.u):
            self.u = kernel_values(self.a, min(2 * g, MAX_KERNEL))
        return self.u


def pmf_of(counts: list[int], kernel: Kernel, combine: str = "product", m: int | None = None, alpha: float | None = None) -> np.ndarray:
    low, u = min(counts), kernel.upto(max(counts))
    lw = np.zeros(low + 1)
    for c in counts:
        lw += u[c - low : c + 1][::-1]
    if combine == "prior_once":
        lw -= (len(counts) - 1) * _prior(m, alpha, low)
    w = np.exp(lw - lw.max())
    return w / w.sum()


def summary_of(p: np.ndarray, level: float, a: float, combine: str) -> tuple:
    k = np.arange(len(p))
    cdf = np.cumsum(p)
    mean = float(p @ k)
    least = lambda q: int(np.searchsorted(cdf, q - 1e-9))
    top = len(p) - 1
    mode = top - int(np.argmax(p[::-1]))
    tail = (1 - level) / 2
    pos = p[p > 0]
    return mean, least(0.5), mode, least(tail), min(top, least(1 - tail)), float(p @ (k - mean) ** 2), float(p[0]), float(-(pos @ np.log(pos)))


def summaries(counts: DataFrame, a: float, col: str = "counts", level: float = 0.9, combine: str = "product", m: int | None = None, alpha: float | None = None, only: tuple[str, ...] = ()) -> DataFrame:
    """counts with the columns of SUMMARY, or only some of them.  Equal multisets of counters are worked out
    once, by an Arrow function, and joined back.  Counters may be of any size: sums run over O(log c)
    blocks, not over whole distributions, and are as good as double precision."""
    if combine not in ("product", "prior_once"):
        raise ValueError(f"no way to combine named {combine!r}")
    if combine == "prior_once" and (m is None or alpha is None):
        raise ValueError("prior_once needs m and alpha")
    model = sums.Product(a, m, alpha) if combine == "prior_once" else sums.Product(a)
    tail = (1 - level) / 2
    known = sums.MEASURES | {"lo": sums.quantile(tail), "hi": sums.quantile(1 - tail)}
    names = [x.split()[0] for x in SUMMARY.split(", ")]
    return sums.measured(counts, model, {n: known[n] for n in names if not only or n in only}, col)
