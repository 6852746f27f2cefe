"""Seeded 2-universal hash families as column expressions, with the same values in SQL and in Python.

A token is reduced to two limbs of 31 bits (hi, lo): slices of its md5 for strings, the high and low
bits for non-negative integers.  Member n maps them to
``((a1*hi mod p + a2*lo mod p + b) mod p) mod buckets`` with p = 2**31 - 1; every product stays below
2**62, so 64-bit integers suffice everywhere.
"""

from __future__ import annotations

import hashlib
import random
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

P = 2**31 - 1


@dataclass(frozen=True)
class HashFamily:
    """rows members over buckets; fingerprint says how a token becomes limbs: md5, xxhash64 or int."""

    rows: int
    buckets: int
    seed: int = 42
    fingerprint: str = "md5"
    coefficients: tuple = field(init=False)

    def __post_init__(self):
        if self.rows < 1 or self.buckets < 1:
            raise ValueError("rows and buckets must be positive")
        if self.fingerprint not in ("md5", "xxhash64", "int"):
            raise ValueError(f"no fingerprint {self.fingerprint!r}")
        rng = random.Random(self.seed)
        draw = lambda lo: rng.randrange(lo, P)
        object.__setattr__(self, "coefficients", tuple((draw(1), draw(0), draw(0)) for _ in range(self.rows)))

    # columns -----------------------------------------------------------------------------------------
    def limbs(self, tok: Column) -> tuple[Column, Column]:
        mask = F.lit(P).cast("long")
        if self.fingerprint == "int":
            x = tok.cast("long")
            return F.shiftright(x, 31).bitwiseAND(mask), x.bitwiseAND(mask)
        if self.fingerprint == "xxhash64":
            x = F.xxhash64(tok)
            return F.shiftrightunsigned(x, 33).bitwiseAND(mask), x.bitwiseAND(mask)
        digest = F.md5(tok.cast("string").cast("binary"))
        part = lambda at: F.conv(F.substring(digest, at, 8), 16, 10).cast("long").bitwiseAND(mask)
        return part(1), part(9)

    def bucket(self, n: int, hi: Column, lo: Column) -> Column:
        a1, a2, b = (F.lit(c).cast("long") for c in self.coefficients[n])
        return (((a1 * hi) % P + (a2 * lo) % P + b) % P % self.buckets).cast("int")

    def buckets_of(self, tok: Column | str) -> Column:
        """array<int>: the bucket of each member."""
        tok = F.col(tok) if isinstance(tok, str) else tok
        hi, lo = self.limbs(tok)
        return F.array(*(self.bucket(n, hi, lo) for n in range(self.rows)))

    def placed(self, df: DataFrame, tok: str, *keep: str) -> DataFrame:
        """(keep, row, bucket): each row of df once for each member.  The limbs are columns of a projection
        of their own, so that the digest is worked out once a token and not once a member."""
        hi, lo = self.limbs(F.col(tok))
        limbs = df.select(*keep, hi.alias("__hi"), lo.alias("__lo"))
        at = F.array(*(self.bucket(n, F.col("__hi"), F.col("__lo")) for n in range(self.rows)))
        return limbs.select(*keep, F.posexplode(at).alias("row", "bucket"))

    # SQL and Python twins ------------------------------------------------------------------------------
    def limbs_sql(self, tok: str) -> tuple[str, str]:
        if self.fingerprint == "int":
            return f"(({tok}) >> 31)", f"(({tok}) & {P})"
        if self.fingerprint == "md5":
            part = lambda at: f"((('0x' || substr(md5({tok}), {at}, 8))::BIGINT) & {P})"
            return part(1), part(9)
        raise ValueError("only md5 and int have a SQL form")

    def bucket_sql(self, n: int, hi: str, lo: str) -> str:
        a1, a2, b = self.coefficients[n]
        return f"CAST((({a1} * {hi}) % {P} + ({a2} * {lo}) % {P} + {b}) % {P} % {self.buckets} AS INTEGER)"

    def values(self, token) -> list[int]:
        if self.fingerprint == "int":
            hi, lo = token >> 31 & P, token & P
        elif self.fingerprint == "md5":
            digest = hashlib.md5(str(token).encode()).hexdigest()
            hi, lo = int(digest[:8], 16) & P, int(digest[8:16], 16) & P
        else:
            raise ValueError("xxhash64 has no Python form here")
        return [(a1 * hi % P + a2 * lo % P + b) % P % self.buckets for a1, a2, b in self.coefficients]


@dataclass(frozen=True)
class RandomTableHash:
    """A fully random family: each distinct token draws its buckets, kept in a table.  For ablations: the
    table grows with the vocabulary."""

    rows: int
    buckets: int
    seed: int = 42

    def table(self, vocabulary: DataFrame, tok: str) -> DataFrame:
        """(tok, buckets), drawn from a keyed hash of the token and the row, so that reruns agree."""
        draw = lambda n: F.pmod(F.xxhash64(F.md5(F.concat(F.col(tok).cast("string"), F.lit(f"|{self.seed}|{n}")).cast("binary"))), F.lit(self.buckets)).cast("int")
        return vocabulary.select(tok).distinct().withColumn("buckets", F.array(*(draw(n) for n in range(self.rows))))


def hash_diagnostics(types: DataFrame, tok: str, family: HashFamily) -> DataFrame:
    """Per member over distinct tokens: (row, types, chi2, pair_collision_rate).  chi2 is against equal
    buckets; the rate of colliding pairs should be near 1/buckets."""
    placed = types.select(tok).distinct().select(F.posexplode(family.buckets_of(tok)).alias("row", "bucket"))
    load = placed.groupBy("row", "bucket").agg(F.count("*").alias("n"))
    n, s2 = F.sum("n"), F.sum(F.col("n") * F.col("n"))
    return load.groupBy("row").agg(
        n.alias("types"),
        (s2 * family.buckets / n - n).alias("chi2"),
        ((s2 - n) / (n * (n - 1))).alias("pair_collision_rate"),
    )


def row_dependence(types: DataFrame, tok: str, family: HashFamily) -> DataFrame:
    """(row_a, row_b, pairs): token pairs that collide in both of two members; near types^2/2 / buckets^2."""
    b = types.select(tok).distinct().select(family.buckets_of(tok).alias("b"))
    out = []
    for i in range(family.rows):
        for j in range(i + 1, family.rows):
            cell = b.groupBy(F.col("b")[i].alias("x"), F.col("b")[j].alias("y")).agg(F.count("*").alias("n"))
            out.append(cell.agg(F.lit(i).alias("row_a"), F.lit(j).alias("row_b"), F.coalesce(F.sum(F.col("n") * (F.col("n") - 1) / 2), F.lit(0.0)).alias("pairs")))
    return reduce(DataFrame.unionByName, out)


__all__ = ["P", "HashFamily", "RandomTableHash", "hash_diagnostics", "row_dependence"]
