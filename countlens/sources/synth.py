"""Streams drawn from the priors themselves."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession


def stick_weights(alpha: float, seed: int, left: float = 1e-6, most: int = 2_000_000) -> np.ndarray:
    """Weights of a random measure by stick-breaking, until less than left of the stick remains."""
    rng = np.random.default_rng(seed)
    need = min(most, int(np.ceil(alpha * np.log(1 / left))) + 50)
    b = rng.beta(1.0, alpha, need)
    w = b * np.r_[1.0, np.cumprod(1 - b)[:-1]]
    return w / w.sum()


def dp_stream(spark: SparkSession, m: int, alpha: float, seed: int = 42, partitions: int = 8) -> DataFrame:
    """(seq, token): m arrivals from one random measure; the same rows for any number of partitions."""
    edges = spark.sparkContext.broadcast(np.cumsum(stick_weights(alpha, seed)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            seq = b.column(0).to_numpy(zero_copy_only=False).astype(np.uint64)
            with np.errstate(over="ignore"):  # a mixing of (seq, seed) into a uniform, independent of the layout
                z = seq + np.uint64(seed) * np.uint64(0x9E3779B97F4A7C15)
                for _ in range(2):
                    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
                    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
                    z = z ^ (z >> np.uint64(31))
            u = (z >> np.uint64(11)).astype(float) / 2**53
            token = np.searchsorted(edges.value, u, side="right")
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.minimum(token, len(edges.value) - 1).astype(np.int64))], ["seq", "token"])

    return spark.range(0, m, 1, partitions).withColumnRenamed("id", "seq").mapInArrow(run, "seq long, token long")


def crp_stream(m: int, alpha: float, seed: int = 42) -> list[int]:
    """m arrivals by the sequential predictive rule; for small m."""
    rng = np.random.default_rng(seed)
    out: list[int] = []
    kinds = 0
    for i in range(m):
        if rng.random() * (alpha + i) < alpha:
            out.append(kinds)
            kinds += 1
        else:
            out.append(out[rng.integers(0, i)])
    return out


def beta_documents(spark: SparkSession, docs: int, conc: float, mass: float, disc: float, seed: int = 42) -> DataFrame:
    """(doc, tokens) by the three-parameter buffet's predictive rule; for up to about 1e4 documents."""
    from math import exp, lgamma

    rng = np.random.default_rng(seed)
    counts = np.zeros(0)
    rows = []
    for m in range(docs):
        seen = np.flatnonzero(rng.random(len(counts)) < (counts - disc) / (m + conc)) if m else np.zeros(0, int)
        rate = mass * exp(lgamma(1 + conc) + lgamma(m + conc + disc) - lgamma(m + 1 + conc) - lgamma(conc + disc))
        new = int(rng.poisson(rate))
        counts[seen] += 1
        tokens = [*seen.tolist(), *range(len(counts), len(counts) + new)]
        counts = np.r_[counts, np.ones(new)]
        rows.append((m, tokens))
    return spark.createDataFrame(rows, "doc long, tokens array<long>")
