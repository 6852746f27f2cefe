"""Counts of documents that hold a token, under a stable beta-Bernoulli prior.

Arrivals are sets of tokens; the table is a count-min table of the flattened sets.  Parameters: conc
(concentration), mass, disc (discount, 0 <= disc < 1, disc > -conc).  The posterior of one row follows
the expected number of tokens with k documents among c; it is normalised here, since as printed it is
so for unit mass only.  novel_mass="unit" leaves mass out of the chance of a new token,
"poisson" keeps it in.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from countlens.functions.binding import normalised
from countlens.functions.gamma import lgamma
from countlens.hashing import HashFamily

from .sketch import build_sketch


def build_document_sketch(docs: DataFrame, tokens: str, family: HashFamily, mode: str = "cells") -> DataFrame:
    """Cells of documents' token sets; a token counts once in a document."""
    flat = docs.select(F.explode(F.array_distinct(tokens)).alias("token"))
    return build_sketch(flat, "token", family, mode=mode)


def document_frequency(docs: DataFrame, tokens: str) -> DataFrame:
    """(token, df): the truth."""
    return docs.select(F.explode(F.array_distinct(tokens)).alias("token")).where("token is not null").groupBy("token").agg(F.count("*").alias("df"))


def ibp_existing(eta: Column, m: Column | int, conc: float, disc: float) -> Column:
    m = m if isinstance(m, Column) else F.lit(m)
    return (eta - F.lit(float(disc))) / (m + F.lit(float(conc)))


def ibp_novel_rate(m: Column, conc: float, mass: float, disc: float) -> Column:
    """Expected number of new tokens in the document after m documents."""
    g = math.lgamma(1 + conc) - math.lgamma(conc + disc)
    return F.lit(float(mass)) * F.exp(F.lit(g) + lgamma(m + F.lit(conc + disc)) - lgamma(m + F.lit(1.0 + conc)))


def doc_join_size(partition: DataFrame, c: int, conc: float, disc: float) -> DataFrame:
    """(k, p) given how many tokens of the bucket (multiplicity) have each count (size); not normalised."""
    new = math.exp(math.lgamma(1 + conc) + math.lgamma(c + conc + disc) - math.lgamma(c + 1 + conc) - math.lgamma(conc + disc))
    seen = partition.groupBy("size").agg(F.sum("multiplicity").alias("n")).select(
        F.col("size").cast("long").alias("k"), (F.col("n") * (F.col("size") - disc) / (c + conc)).alias("p")
    )
    return seen.unionByName(partition.sparkSession.range(1).select(F.lit(0).cast("long").alias("k"), F.lit(new).alias("p")))


def doc_expected_tokens(k: Column, c: Column, conc: float, mass: float, disc: float) -> Column:
    """Expected number of tokens with k documents, of a bucket with c in all (few collisions within one)."""
    head = math.log(mass) + math.lgamma(1 + conc) - math.lgamma(1 - disc) - math.lgamma(conc + disc)
    lg = lambda x: lgamma(x.cast("double"))
    return F.exp(
        F.lit(head) + lg(c + 1) + lg(k - F.lit(disc)) + lg(c - k + F.lit(conc + disc)) - lg(c - k + 1) - lg(k + 1) - lg(c + F.lit(float(conc)))
    )


def _weights(c: Column, k: Column, conc: float, mass: float, disc: float, novel_mass: str) -> Column:
    new = F.lit(math.lgamma(1 + conc) - math.lgamma(conc + disc) + (math.log(mass) if novel_mass == "poisson" else 0.0)) + lgamma(c + F.lit(conc + disc)) - lgamma(c + F.lit(1.0 + conc))
    seen = F.log(doc_expected_tokens(F.greatest(k, F.lit(1)), c, conc, mass, disc) * (F.greatest(k, F.lit(1)) - disc) / (c + F.lit(float(conc))))
    return F.when(k == 0, new).otherwise(seen)


def doc_posterior(counts: DataFrame, conc: float, mass: float, disc: float, family: HashFamily | None = None, col: str = "counts", novel_mass: str = "unit", bucket_mass: bool = True) -> DataFrame:
    """counts with pmf: the normalised product over rows.  mass is divided by the buckets if a family is
    given and bucket_mass is set."""
    if novel_mass not in ("unit", "poisson"):
        raise ValueError(f"novel_mass {novel_mass!r}")
    mass = mass / family.buckets if family is not None and bucket_mass else mass
    ks = F.sequence(F.lit(0), F.array_min(col).cast("int"))
    log_w = F.transform(ks, lambda k: F.aggregate(col, F.lit(0.0), lambda acc, c: acc + _weights(c, k, conc, mass, disc, novel_mass)))
    return counts.withColumn("pmf", normalised(log_w))


def doc_posterior_single(counts: DataFrame, c: str, conc: float, mass: float, disc: float, **how) -> DataFrame:
    return doc_posterior(counts.withColumn("__c", F.array(F.col(c).cast("long"))), conc, mass, disc, col="__c", **how).drop("__c")


def expected_vocabulary(m: Column, conc: float, mass: float, disc: float) -> Column:
    """Distinct tokens after m documents, to first order; logarithmic without discount."""
    if disc == 0:
        return F.lit(mass * conc) * F.log(m.cast("double"))
    return F.lit(mass / disc * math.exp(math.lgamma(1 + conc) - math.lgamma(conc + disc))) * F.pow(m.cast("double"), F.lit(float(disc)))


@dataclass(frozen=True)
class BetaFit:
    conc: float
    mass: float
    disc: float
    loglik: float
    documents: int


def _log_rise(x: float, d: float) -> float:
    """ln Gamma(x + d) - ln Gamma(x); far out by its expansion, never as a difference of large numbers."""
    return math.lgamma(x + d) - math.lgamma(x) if x < 1e5 else d * math.log(x + (d - 1) / 2)


def total_novel_rate(m: int, conc: float, disc: float) -> float:
    """Sum over the first m documents of the expected new tokens in each, for unit mass: the terms are
    differences of Gamma(n + conc + disc) / Gamma(n + conc).  No discount is the limit of a small one."""
    d = max(disc, 1e-6)
    return conc * math.expm1(_log_rise(m + conc, d) - _log_rise(conc, d)) / d


def fit_beta_process(docs: DataFrame, tokens: str, sample_docs: int | None = None, seed: int = 42, doc: str = "doc") -> BetaFit:
    """Maximum likelihood of the three-parameter buffet on all documents, or on sample_docs of them drawn
    by a hash of the id.  The document-frequency histogram is all that is collected; given (conc, disc)
    the mass is the distinct tokens over the summed rates of new ones."""
    some = docs if sample_docs is None else docs.orderBy(F.xxhash64(F.col(doc), F.lit(seed))).limit(sample_docs).select(doc, tokens)
    m = some.count()
    hist = document_frequency(some, tokens).groupBy("df").agg(F.count("*").alias("n")).collect()
    k = np.array([r["df"] for r in hist], float)
    n = np.array([r["n"] for r in hist], float)
    if not len(k):
        return BetaFit(1.0, 0.0, 0.0, 0.0, m)
    lg = np.vectorize(math.lgamma)

    def at(conc: float, disc: float) -> tuple[float, float]:
        rate = total_novel_rate(m, conc, disc)
        mass = n.sum() / rate
        per = math.lgamma(1 + conc) - math.lgamma(1 - disc) - math.lgamma(conc + disc) - math.lgamma(m + conc)
        ll = n.sum() * math.log(mass) - mass * rate + float(n @ (per + lg(k - disc) + lg(m - k + conc + disc)))
        return ll, mass

    best, lo, hi = None, (math.log(1e-2), 0.0), (math.log(1e4), 0.98)
    for _ in range(6):  # a grid that closes in
        cs, ds = np.linspace(lo[0], hi[0], 13), np.linspace(lo[1], hi[1], 13)
        ll, c, d = max((at(math.exp(c), d)[0], c, d) for c in cs for d in ds)
        best = (ll, c, d)
        wc, wd = (hi[0] - lo[0]) / 6, (hi[1] - lo[1]) / 6
        lo, hi = (max(c - wc, math.log(1e-2)), max(d - wd, 0.0)), (min(c + wc, math.log(1e4)), min(d + wd, 0.98))
    ll, c, d = best
    return BetaFit(math.exp(c), float(at(math.exp(c), d)[1]), float(d), float(ll), m)


def doc_collision_check(docs: DataFrame, tokens: str, family: HashFamily, doc: str = "doc") -> DataFrame:
    """One row (documents, mean_tokens, tokens_per_bucket, collided_share): whether within-document
    collisions are rare, as the expected counts assume."""
    sets = docs.select(doc, F.array_distinct(tokens).alias("t")).withColumn("n", F.size("t"))
    first = sets.select("n", F.size(F.array_distinct(F.transform("t", lambda x: family.buckets_of(x)[0]))).alias("used"))
    return first.agg(
        F.count("*").alias("documents"), F.avg("n").alias("mean_tokens"), (F.avg("n") / family.buckets).alias("tokens_per_bucket"),
        (F.sum(F.col("n") - F.col("used")) / F.sum("n")).alias("collided_share"),
    )
