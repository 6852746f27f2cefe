"""Sums over the whole distribution of a count, for counters of any size, without holding it.

Log weights here are sums of u(x) = ln Gamma(x + a) - ln Gamma(x + 1) at x = c - k (or k), which is
smooth but near x = 0.  Counts within HEAD of either end of 0..top are summed one by one.  Between them
lie blocks that grow fourfold with the distance from the nearer end, and one block in the middle; each
is summed by the Gauss rule of equally weighted integers, which is exact for polynomials and here as good
as double precision.  So a sum over c + 1 counts takes O(log c) evaluations.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Counts at each end that are summed one by one.
HEAD = 64
#: Nodes of the growing blocks, of the middle block, of parts of a block.
BLOCK, MIDDLE, PART = 16, 24, 16
#: Vectors worked on at a time; bounds memory.
CHUNK = 512


# Gauss rules of the integers 0..n-1 -----------------------------------------------------------------
@lru_cache(maxsize=4096)
def _unit_rule(points: int, eps: float) -> tuple[np.ndarray, np.ndarray]:
    """Nodes within -1..1 and weights that sum to 1, for 1 / sqrt(eps) integers."""
    k = np.arange(1, points, dtype=float)
    off = np.sqrt(k * k / (4 * k * k - 1) * (1 - k * k * eps))
    y, v = np.linalg.eigh(np.diag(off, 1) + np.diag(off, -1))
    w = v[0] ** 2
    return (y - y[::-1]) / 2, (w + w[::-1]) / 2


@lru_cache(maxsize=64)
def _rule_table(points: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rules at Chebyshev points of 1 / n^2 between 0 and its largest, 1 / (2 points)^2."""
    t = (1 - np.cos(np.pi * (np.arange(12) + 0.5) / 12)) / 2
    eps = t / (2.0 * points) ** 2
    both = [_unit_rule(points, float(e)) for e in eps]
    return t, np.array([b[0] for b in both]), np.array([b[1] for b in both])


def rules(points: int, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(positions, weights), one row for each n >= 2 points: the rule is smooth in 1 / n^2 and interpolated."""
    t, ys, ws = _rule_table(points)
    x = (2.0 * points / n) ** 2
    sign = (-1.0) ** np.arange(12) * np.sin(np.pi * (np.arange(12) + 0.5) / 12)
    gap = x[:, None] - t
    hit = gap == 0
    b = sign / np.where(hit, 1.0, gap)
    b = np.where(hit.any(1, keepdims=True), hit, b)
    b /= b.sum(1, keepdims=True)
    return (n[:, None] - 1) / 2 + (b @ ys) * n[:, None] / 2, (b @ ws) * n[:, None]


# Log weights ----------------------------------------------------------------------------------------
class Ratio:
    """u(x) = ln Gamma(x + a) - ln Gamma(x + 1) of arrays; whole numbers below HEAD come from a table."""

    def __init__(self, a: float):
        self.a, d = float(a), float(a) - 1
        self.table = np.array([math.lgamma(x + a) - math.lgamma(x + 1.0) for x in range(HEAD)])
        y = d / 2
        self.d = d
        self.e2 = -(y**3 - y / 4) / 3
        self.e4 = -(y**5 - 5 * y**3 / 6 + 7 * y / 48) / 10
        self.e6 = -(y**7 - 7 * y**5 / 4 + 49 * y**3 / 48 - 31 * y / 192) / 21

    def far(self, x: np.ndarray) -> np.ndarray:
        """For x >= HEAD, never as a difference of large numbers."""
        if self.a <= 8:
            s = x + self.a / 2
            r = 1 / (s * s)
            return self.d * np.log(s) + r * (self.e2 + r * (self.e4 + r * self.e6))
        z, v = x + 1, x + self.a
        tail = lambda s: (1 - (1 / 30 - 1 / (105 * s * s)) / (s * s)) / (12 * s)
        return self.d * np.log(z) + (v - 0.5) * np.log1p(self.d / z) - self.d + tail(v) - tail(z)

    def product(self, xs: list[np.ndarray]) -> np.ndarray:
        """The sum of far over several arrays, with one logarithm."""
        if self.a > 8 or len(xs) > 16:
            return sum(self.far(x) for x in xs)
        p, e = 1.0, 0.0
        for x in xs:
            s = x + self.a / 2
            p = p * s
            r = 1 / (s * s)
            e = e + r * (self.e2 + r * (self.e4 + r * self.e6))
        return self.d * np.log(p) + e

    def __call__(self, x: np.ndarray) -> np.ndarray:
        out = self.far(np.maximum(x, HEAD))
        near = x < HEAD
        if near.any():
            out[near] = self.table[x[near].astype(np.int64)]
        return out


class Product:
    """The posteriors of single rows multiplied; with m and alpha the prior counts once."""

    def __init__(self, a: float, m: int | None = None, alpha: float | None = None):
        self.u, self.m, self.prior = Ratio(a), m, None if m is None else Ratio(alpha)
        #: Without the prior's surplus the weights rise (or fall) all along.
        self.mode = None if m is not None else "top" if a <= 1 else "zero"

    def log_weight(self, c: np.ndarray, k: np.ndarray, near: bool) -> np.ndarray:
        xs = [c[:, n : n + 1] - k for n in range(c.shape[1])]
        out = sum(self.u(x) for x in xs) if near else self.u.product(xs)
        if self.prior is not None:
            out = out - (c.shape[1] - 1) * self.prior(np.maximum(self.m - k, 0))
        return out


class Documents:
    """The document model: k = 0 stands apart, as the chance of a new token."""

    mode = None

    def __init__(self, conc: float, mass: float, disc: float, novel_mass: str = "unit"):
        if novel_mass not in ("unit", "poisson"):
            raise ValueError(f"novel_mass {novel_mass!r}")
        self.gap, self.own = Ratio(conc + disc), Ratio(1 - disc)
        both = math.lgamma(1 + conc) - math.lgamma(conc + disc)
        self.new = both + (math.log(mass) if novel_mass == "poisson" else 0.0)
        self.seen = both + math.log(mass) - math.lgamma(1 - disc)

    def log_weight(self, c: np.ndarray, k: np.ndarray, near: bool) -> np.ndarray:
        xs = [c[:, n : n + 1] - k for n in range(c.shape[1])]
        out = sum(self.gap(x) for x in xs) if near else self.gap.product(xs)
        own = np.where(k == 0, self.new, self.seen + self.own(k)) if near else self.seen + self.own.far(k)
        return out + c.shape[1] * own


# Sums -----------------------------------------------------------------------------------------------
def rounds(top: np.ndarray) -> np.ndarray:
    """Growing blocks at each end; -1 where all counts are summed one by one."""
    j = np.floor(np.log2(np.maximum((top + 1 - 2 * MIDDLE) / (2 * HEAD), 0.25)) / 2).astype(np.int64)
    return np.where(top + 1 < 2 * HEAD + 2 * MIDDLE, -1, np.maximum(j, 0))


class Sums:
    """Distributions of vectors of counters (one row each, the smallest first) with equal rounds."""

    def __init__(self, model, c: np.ndarray, j: int):
        self.model, self.c, self.top = model, c, c[:, 0].copy()
        if j < 0:
            k = np.broadcast_to(np.arange(int(self.top.max()) + 1, dtype=float), (len(c), int(self.top.max()) + 1))
            some = k <= self.top[:, None]
            self.k, self.r = k, some.astype(float)
            lw = np.where(some, model.log_weight(c, np.minimum(k, self.top[:, None]), True), -np.inf)
            self.start, self.length = k, np.ones(k.shape[1], np.int64)[None, :] * some
            self.ends = np.arange(k.shape[1])
        else:
            head = np.arange(HEAD, dtype=float)
            at, r, begin, size, ends = [head], [np.ones(HEAD)], [head], [np.ones(HEAD)], [np.arange(HEAD)]
            for i in range(j):
                n = 3 * HEAD * 4**i
                y, w = _unit_rule(BLOCK, 1.0 / (n * n))
                at.append(HEAD * 4**i + (n - 1) / 2 + y * n / 2)
                r.append(w * n)
                begin.append(np.array([float(HEAD * 4**i)]))
                size.append(np.array([float(n)]))
                ends.append(np.array([ends[-1][-1] + BLOCK]))
            low, lr, lb, ls, le = (np.concatenate(x) for x in (at, r, begin, size, ends))
            edge = HEAD * 4**j
            mid = self.top + 1 - 2 * edge
            my, mw = rules(MIDDLE, mid.astype(float))
            v, whole = len(c), self.top[:, None].astype(float)
            wide = lambda x: np.broadcast_to(x, (v, len(x)))
            high = whole - low[::-1]
            self.k = np.concatenate([wide(low), edge + my, high], 1)
            self.r = np.concatenate([wide(lr), mw, wide(lr[::-1])], 1)
            self.start = np.concatenate([wide(lb), np.full((v, 1), float(edge)), whole - (lb + ls - 1)[::-1]], 1)
            self.length = np.concatenate([wide(ls), mid[:, None].astype(float), wide(ls[::-1])], 1)
            turned = np.cumsum(np.r_[np.ones(HEAD, int), np.full(j, BLOCK)][::-1])
            self.ends = np.concatenate([le, [len(low) + MIDDLE - 1], len(low) + MIDDLE - 1 + turned])
            inner = slice(HEAD, self.k.shape[1] - HEAD)
            lw = np.concatenate([
                model.log_weight(c, self.k[:, :HEAD], True), model.log_weight(c, self.k[:, inner], False),
                model.log_weight(c, self.k[:, -HEAD:], True),
            ], 1)
        self.scale = lw.max(1, keepdims=True)
        self.lw = lw - self.scale
        self.w = np.exp(self.lw) * self.r
        self.z = self.w.sum(1)

    def expect(self, f) -> np.ndarray:
        return (self.w * f(self.k)).sum(1) / self.z

    def mean(self) -> np.ndarray:
        return self.expect(lambda k: k)

    def variance(self) -> np.ndarray:
        m = self.mean()[:, None]
        return self.expect(lambda k: (k - m) ** 2)

    def entropy(self) -> np.ndarray:
        return np.log(self.z) - (self.w * np.where(self.w > 0, self.lw, 0.0)).sum(1) / self.z

    def none(self) -> np.ndarray:
        return self.w[:, 0] / self.z

    def _weights(self, rows: np.ndarray, k: np.ndarray, near: bool = False) -> np.ndarray:
        return np.exp(self.model.log_weight(self.c[rows], k, near) - self.scale[rows])

    def _part(self, rows: np.ndarray, start: np.ndarray, n: np.ndarray, points: int) -> np.ndarray:
        """Sums of n counts from start within a block."""
        out = np.zeros(len(rows))
        few = n < 2 * points
        for some, exact in ((few, True), (~few, False)):
            if not some.any():
                continue
            s, m = start[some][:, None], n[some].astype(float)
            if exact:
                i = np.arange(2 * points, dtype=float)
                w = self._weights(rows[some], s + np.minimum(i, np.maximum(m[:, None] - 1, 0))) * (i < m[:, None])
            else:
                at, r = rules(points, m)
                w = self._weights(rows[some], s + at) * r
            out[some] = w.sum(1)
        return out

    def _cumulative(self) -> np.ndarray:
        if not hasattr(self, "cum"):
            self.cum = np.cumsum(self.w, 1)[:, self.ends]
        return self.cum

    def quantile(self, q: float) -> np.ndarray:
        """Least k whose cumulative chance reaches q (within 1e-9)."""
        cum, goal = self._cumulative(), (q - 1e-9) * self.z
        b = np.minimum((cum < goal[:, None]).sum(1), cum.shape[1] - 1)
        all_ = np.arange(len(self.c))
        k, n = self.start[all_, b].astype(np.int64), self.length[all_, b].astype(np.int64)
        rows = np.flatnonzero(n > 1)
        if len(rows):
            left = goal[rows] - np.where(b[rows] > 0, cum[rows, b[rows] - 1], 0.0)
            lo, size = k[rows].astype(float), n[rows]
            while (size > 4 * PART).any():
                some = np.flatnonzero(size > 4 * PART)
                half = size[some] // 2
                s = self._part(rows[some], lo[some], half, PART)
                up = s < left[some]
                left[some] -= np.where(up, s, 0.0)
                lo[some] += np.where(up, half, 0)
                size[some] = np.where(up, size[some] - half, half)
            i = np.arange(4 * PART, dtype=float)
            inside = i < size[:, None]
            w = self._weights(rows, lo[:, None] + np.where(inside, i, 0.0)) * inside
            step = np.minimum((np.cumsum(w, 1) < left[:, None]).sum(1), size - 1)
            k[rows] = lo.astype(np.int64) + step
        return np.minimum(k, self.top)

    def before(self, rows: np.ndarray, k: np.ndarray) -> np.ndarray:
        """Chance of less than k, for rows of this object by number."""
        cum, k = self._cumulative(), np.minimum(k, self.top[rows] + 1)
        b = (self.start[rows] + np.maximum(self.length[rows], 1) <= k[:, None]).sum(1)
        done = np.where(b > 0, cum[rows, np.maximum(b - 1, 0)], 0.0)
        at = np.minimum(b, cum.shape[1] - 1)
        first = self.start[rows, at]
        n = np.where(b < cum.shape[1], np.maximum(k - first, 0), 0).astype(np.int64)
        some = np.flatnonzero(n > 0)
        if len(some):
            done[some] += self._part(rows[some], first[some], n[some], MIDDLE)
        return done / self.z[rows]

    def at(self, rows: np.ndarray, k: np.ndarray) -> np.ndarray:
        """Chance of k; none beyond the smallest counter."""
        p = self._weights(rows, np.minimum(k, self.top[rows])[:, None].astype(float), True)[:, 0] / self.z[rows]
        return np.where(k <= self.top[rows], p, 0.0)

    def at_least(self, t: int) -> np.ndarray:
        return 1 - self.before(np.arange(len(self.c)), np.full(len(self.c), t, np.int64))

    def mode(self) -> np.ndarray:
        """Most likely k; of equals the largest."""
        if self.model.mode == "top":
            return self.top
        if self.model.mode == "zero":
            return np.zeros_like(self.top)
        last = self.lw.shape[1] - 1
        best = last - np.argmax(self.lw[:, ::-1], 1)
        out = np.empty(len(self.c), np.int64)
        for i, b in enumerate(best):  # between the neighbours of the best node, closing in
            lo, hi = math.floor(self.k[i, max(b - 1, 0)]), min(math.ceil(self.k[i, min(b + 1, last)]), int(self.top[i]))
            while True:
                k = np.unique(np.linspace(lo, hi, 257).round())
                lw = self.model.log_weight(self.c[i : i + 1], k[None, :], True)[0]
                j = len(k) - 1 - int(np.argmax(lw[::-1]))
                if len(k) == hi - lo + 1:
                    break
                lo, hi = int(k[max(j - 1, 0)]), int(k[min(j + 1, len(k) - 1)])
            out[i] = int(k[j])
        return out


def each(model, vectors: list, work) -> None:
    """work(sums, numbers) over all vectors, alike ones together; numbers says which vectors these are."""
    width = np.array([len(v) for v in vectors])
    for n in np.unique(width):
        if n == 0:
            raise ValueError("a vector without counters has no distribution")
        of = np.flatnonzero(width == n)
        c = np.sort(np.array([vectors[i] for i in of], np.int64), 1)
        j = rounds(c[:, 0])
        order = np.lexsort((c[:, 0], j))
        cuts = np.flatnonzero(np.diff(j[order])) + 1
        for run in np.split(order, cuts):
            for s in range(0, len(run), CHUNK):
                some = run[s : s + CHUNK]
                work(Sums(model, c[some], int(j[some[0]])), of[some])


#: Named measures: type and function of Sums.
MEASURES = {
    "mean": ("double", Sums.mean), "median": ("long", lambda s: s.quantile(0.5)), "map": ("long", Sums.mode),
    "variance": ("double", Sums.variance), "p0": ("double", Sums.none), "entropy": ("double", Sums.entropy),
}


def quantile(q: float) -> tuple:
    return "long", lambda s: s.quantile(q)


def at_least(t: int) -> tuple:
    return "double", lambda s: s.at_least(t)


def expected(f) -> tuple:
    """The expected f(count), f taking arrays and being smooth beyond the first counts."""
    return "double", lambda s: s.expect(f)


def spread(vectors: DataFrame) -> DataFrame:
    """Distinct rows over all cores: a vector is small but takes work, so they aren't put together by bytes."""
    return vectors.repartition(2 * vectors.sparkSession.sparkContext.defaultParallelism, *vectors.columns).distinct()


def kept(df: DataFrame) -> DataFrame:
    """df persisted in as many parts as keep the cores busy.  Kept as they are, its parts are as many as the shuffle's,
    and each writes a file for each part of every later shuffle: at 200 by 200 these files take longer than the work.
    They lie on disk: what has left a small heap is put back whole when it is read, by all cores at once."""
    return df.coalesce(2 * df.sparkSession.sparkContext.defaultParallelism).persist(StorageLevel.DISK_ONLY)


def measured(counts: DataFrame, model, measures: dict[str, tuple], col: str = "counts") -> DataFrame:
    """counts with a column for each measure (name: (type, function of Sums)).  Equal multisets of counters
    are worked out once and joined back; counts are kept meanwhile, as their sources are read only once."""
    sorted_ = kept(counts.withColumn("__v", F.array_sort(col)))
    vectors = spread(sorted_.select("__v").where(F.col("__v").isNotNull()))
    names = list(measures)
    kinds = [np.float64 if t == "double" else np.int64 for t, _ in measures.values()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [np.zeros(b.num_rows, t) for t in kinds]

            def work(s: Sums, numbers: np.ndarray, out=out) -> None:
                for o, (_, f) in zip(out, measures.values(), strict=True):
                    o[numbers] = f(s)

            each(model, b.column(0).to_pylist(), work)
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(o) for o in out)], ["__v", *names])

    schema = ", ".join(["__v array<bigint>", *(f"`{n}` {t}" for n, (t, _) in measures.items())])
    return sorted_.join(vectors.mapInArrow(run, schema), "__v", "left").drop("__v")


def middles(counts: DataFrame, model, value: str, col: str = "counts", level: float = 0.9) -> DataFrame:
    """(mid, n, k, p, lo, hi): for each vector and value k, of n rows, the chance of less and half the chance of
    k, the chance of k, and the vector's interval."""
    pairs = counts.where(F.col(col).isNotNull()).select(F.array_sort(col).alias("v"), F.col(value).cast("long").alias("k"))
    parts = 2 * counts.sparkSession.sparkContext.defaultParallelism
    grouped = pairs.repartition(parts, "v", "k").groupBy("v", "k").agg(F.count("*").alias("n"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            k, mid, p = b.column(1).to_numpy(zero_copy_only=False), np.zeros(b.num_rows), np.zeros(b.num_rows)
            ends = np.zeros((2, b.num_rows), np.int64)

            def work(s: Sums, numbers: np.ndarray, k=k, mid=mid, p=p, ends=ends) -> None:
                rows = np.arange(len(numbers))
                p[numbers] = s.at(rows, k[numbers])
                mid[numbers] = s.before(rows, k[numbers]) + p[numbers] / 2
                ends[0, numbers], ends[1, numbers] = s.quantile((1 - level) / 2), s.quantile((1 + level) / 2)

            each(model, b.column(0).to_pylist(), work)
            yield pa.RecordBatch.from_arrays([pa.array(mid), b.column(2), b.column(1), pa.array(p), *map(pa.array, ends)], ["mid", "n", "k", "p", "lo", "hi"])

    return grouped.mapInArrow(run, "mid double, n long, k long, p double, lo long, hi long")
