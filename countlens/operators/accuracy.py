"""How estimates compare with the truth."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ESTIMATORS = ("cm", "mean", "median", "map")


def band(eta: Column) -> Column:
    return (
        F.when(eta == 0, "unseen").when(eta == 1, "1").when(eta < 10, "2-9").when(eta < 100, "10-99").when(eta < 1000, "100-999").otherwise("1000+")
    )


def relative_error(estimate: Column, eta: Column) -> Column:
    return F.abs(estimate - eta) / eta


def stacked(df: DataFrame, estimators: tuple[str, ...] = ESTIMATORS) -> DataFrame:
    """(token columns, estimator, value): one row for each estimator."""
    pairs = F.array(*(F.struct(F.lit(e).alias("estimator"), F.col(e).cast("double").alias("value")) for e in estimators))
    keep = [c for c in df.columns if c not in estimators]
    return df.select(*keep, F.explode(pairs).alias("__e")).select(*keep, "__e.*")


def mre_by_count(df: DataFrame, estimators: tuple[str, ...] = ESTIMATORS) -> DataFrame:
    """(estimator, eta, n, mre): mean relative error over the tokens of each true count."""
    s = stacked(df.where("eta > 0"), estimators)
    return s.groupBy("estimator", "eta").agg(F.count("*").alias("n"), F.avg(relative_error(F.col("value"), F.col("eta"))).alias("mre"))


def mre_by_band(df: DataFrame, estimators: tuple[str, ...] = ESTIMATORS, *by: str) -> DataFrame:
    s = stacked(df.where("eta > 0"), estimators).withColumn("band", band(F.col("eta")))
    return s.groupBy(*by, "estimator", "band").agg(F.count("*").alias("n"), F.avg(relative_error(F.col("value"), F.col("eta"))).alias("mre"))


def unseen_error(df: DataFrame, estimators: tuple[str, ...] = ESTIMATORS) -> DataFrame:
    """(estimator, n, mae): tokens that never occurred have no relative error."""
    return stacked(df.where("eta = 0"), estimators).groupBy("estimator").agg(F.count("*").alias("n"), F.avg(F.abs("value")).alias("mae"))


def bound_audit(df: DataFrame, eps: float, m: int) -> DataFrame:
    """One row (queries, under, over, over_share): overcounts only, and few above eps * m."""
    over = (F.col("cm") > F.col("eta") + F.lit(eps * m)).cast("long")
    return df.agg(
        F.count("*").alias("queries"), F.sum((F.col("cm") < F.col("eta")).cast("long")).alias("under"), F.sum(over).alias("over"),
        (F.sum(over) / F.count("*")).alias("over_share"),
    )


def overcount_violations(df: DataFrame) -> DataFrame:
    return df.where("cm < eta")


def calibration(df: DataFrame, level: float = 0.9) -> DataFrame:
    """One row (n, coverage, mean_width, log_score) of rows with eta, pmf, lo, hi."""
    p = F.get("pmf", F.col("eta").cast("int"))
    return df.agg(
        F.count("*").alias("n"), F.avg(F.col("eta").between(F.col("lo"), F.col("hi")).cast("double")).alias("coverage"),
        F.avg(F.col("hi") - F.col("lo")).alias("mean_width"), F.avg(F.log(F.greatest(p, F.lit(1e-300)))).alias("log_score"), F.lit(level).alias("level"),
    )


def pit(df: DataFrame, bins: int = 10) -> DataFrame:
    """(bin, n): where the truth lies in its posterior, at the middle of its step; flat if calibrated."""
    upto = F.aggregate(F.slice("pmf", 1, F.col("eta").cast("int")), F.lit(0.0), lambda s, x: s + x)
    mid = upto + F.coalesce(F.get("pmf", F.col("eta").cast("int")), F.lit(0.0)) / 2
    return binned(df.select(mid.alias("mid"), F.lit(1).alias("n")), bins)


def binned(df: DataFrame, bins: int = 10) -> DataFrame:
    """(bin, n) of rows (mid, n) with mid between 0 and 1."""
    return df.select(F.least(F.floor(F.col("mid") * bins), F.lit(bins - 1)).cast("int").alias("bin"), "n").groupBy("bin").agg(F.sum("n").alias("n"))


def posterior_invariants(df: DataFrame) -> DataFrame:
    """One row of violations among rows with pmf, mean, median, map, cm: sums, order of the estimates,
    monotone distributions."""
    total = F.aggregate("pmf", F.lit(0.0), lambda s, x: s + x)
    pairs = F.zip_with(F.slice("pmf", 1, F.size("pmf") - 1), F.slice("pmf", 2, F.size("pmf")), lambda a, b: b < a)
    bad = lambda c: F.sum(c.cast("long"))
    return df.agg(
        F.count("*").alias("n"), bad(F.abs(total - 1) > 1e-9).alias("sums"), bad(F.col("mean") > F.col("median") + 0.5).alias("mean_over_median"),
        bad(F.col("median") > F.col("map")).alias("median_over_map"), bad(F.col("map") != F.col("cm")).alias("map_not_cm"),
        bad((F.size("pmf") > 1) & F.exists(pairs, lambda x: x)).alias("falling"),
    )
