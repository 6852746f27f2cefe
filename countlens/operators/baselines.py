"""Other ways to count: exact, conservative, counting Bloom filter, frequent items, count-sketch, de-biased."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from countlens.hashing import HashFamily

from .sketch import build_sketch, observed_counts


def exact_counts(df: DataFrame, tok: str) -> DataFrame:
    return df.where(F.col(tok).isNotNull()).groupBy(F.col(tok).alias("token")).agg(F.count("*").alias("eta"))


def counting_bloom(df: DataFrame, tok: str, cells: int, hashes: int, seed: int = 42, weight: str | None = None) -> tuple[DataFrame, HashFamily]:
    """One shared array: every hash of a token raises a cell of the same array (twice, where two agree)."""
    family = HashFamily(hashes, cells, seed)
    all_rows = build_sketch(df, tok, family, weight=weight)
    return all_rows.groupBy("bucket").agg(F.sum("cnt").alias("cnt")), family


def counting_bloom_query(array: DataFrame, queries: DataFrame, tok: str, family: HashFamily) -> DataFrame:
    """queries with cbf: the smallest of the token's cells."""
    placed = queries.select(tok).distinct().select(F.col(tok), F.explode(family.buckets_of(tok)).alias("bucket"))
    low = placed.join(array, "bucket", "left").groupBy(tok).agg(F.min(F.coalesce("cnt", F.lit(0))).alias("cbf"))
    return queries.join(low, tok)


def signs(family: HashFamily, tok: str):
    """array<int> of +1 and -1, from a second family."""
    other = HashFamily(family.rows, 2, family.seed + 1_000_003, family.fingerprint)
    return F.transform(other.buckets_of(tok), lambda b: 2 * b - 1)


def count_sketch(df: DataFrame, tok: str, family: HashFamily, weight: str | None = None) -> DataFrame:
    """(row, bucket, cnt) with signed increments."""
    rows = df.where(F.col(tok).isNotNull()).groupBy(tok).agg((F.sum(weight) if weight else F.count("*")).alias("w"))
    placed = rows.select("w", F.posexplode(F.arrays_zip(family.buckets_of(tok).alias("b"), signs(family, tok).alias("s"))).alias("row", "z"))
    return placed.groupBy("row", F.col("z.b").alias("bucket")).agg(F.sum(F.col("w") * F.col("z.s")).alias("cnt"))


def count_sketch_query(cells: DataFrame, queries: DataFrame, tok: str, family: HashFamily) -> DataFrame:
    """queries with cs: the median over rows of the signed counters."""
    seen = observed_counts(cells, queries, tok, family)
    signed = F.array_sort(F.zip_with("counts", signs(family, tok), lambda c, s: (c * s).cast("double")))
    n = family.rows
    mid = F.element_at(signed, n // 2 + 1) if n % 2 else (F.element_at(signed, n // 2) + F.element_at(signed, n // 2 + 1)) / 2
    return seen.withColumn("cs", mid).drop("counts")


def count_mean_min(cells: DataFrame, queries: DataFrame, tok: str, family: HashFamily, m: int) -> DataFrame:
    """queries with cmm: the median over rows of the counter less what others are expected to add to it,
    between 0 and the smallest counter."""
    seen = observed_counts(cells, queries, tok, family)
    less = F.array_sort(F.transform("counts", lambda c: c - (F.lit(m) - c) / (family.buckets - 1.0)))
    n = family.rows
    mid = F.element_at(less, n // 2 + 1) if n % 2 else (F.element_at(less, n // 2) + F.element_at(less, n // 2 + 1)) / 2
    return seen.withColumn("cmm", F.least(F.greatest(mid, F.lit(0.0)), F.array_min("counts").cast("double"))).drop("counts")


def misra_gries(df: DataFrame, tok: str, k: int) -> DataFrame:
    """(token, low): at most k tokens, among them all with more than M/(k+1) arrivals; low is at most
    M/(k+1) under the truth.  Summaries of tasks are merged two levels deep, never more than k entries
    from each."""

    def shrink(counts: dict) -> dict:
        if len(counts) <= k:
            return counts
        cut = sorted(counts.values(), reverse=True)[k]
        return {t: c - cut for t, c in counts.items() if c > cut}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict = {}
        for b in batches:
            for t, c in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                held[t] = held.get(t, 0) + c
                if len(held) > 16 * k + 64:
                    held = shrink(held)
        held = shrink(held)
        yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.string()), pa.array(list(held.values()), pa.int64())], ["token", "low"])

    rows = df.where(F.col(tok).isNotNull()).select(F.col(tok).cast("string").alias("token"), F.lit(1).cast("long").alias("low"))
    local = rows.mapInArrow(run, "token string, low long")
    groups = local.withColumn("g", F.spark_partition_id() % 32).repartition(32, "g").select("token", "low").mapInArrow(run, "token string, low long")
    return groups.coalesce(1).mapInArrow(run, "token string, low long")
