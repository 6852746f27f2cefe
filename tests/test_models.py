import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from countlens.functions.gamma import digamma, lgamma, trigamma
from countlens.hashing import HashFamily
from countlens.operators import accuracy as acc
from countlens.operators import beta_process as bp
from countlens.operators import empirical_bayes as eb
from countlens.operators import estimators as est
from countlens.operators import parallel as par
from countlens.operators import posterior as post
from countlens.operators import sketch as sk
from countlens.sources import synth


def pmf(spark, counts, a, **how):
    return post.posterior(spark.createDataFrame([(counts,)], "counts array<bigint>"), a, **how).first()["pmf"]


def test_gamma_columns(spark):
    xs = [1e-3, 0.5, 1.0, 2.5, 17.0, 1e3, 1e8]
    r = spark.createDataFrame([(x,) for x in xs], "x double").select("x", lgamma(F.col("x")).alias("l"), digamma(F.col("x")).alias("d"), trigamma(F.col("x")).alias("t")).collect()
    for row in r:
        x = row["x"]
        assert row["l"] == pytest.approx(math.lgamma(x), rel=1e-11, abs=1e-11)
        h = x * 1e-4
        assert row["d"] == pytest.approx((math.lgamma(x + h) - math.lgamma(x - h)) / (2 * h), rel=1e-5, abs=1e-5)
        assert row["t"] == pytest.approx(eb._trigamma(np.array([x]))[0], rel=1e-10)


def test_three_counters(spark):
    p = pmf(spark, [10, 12, 15], 0.5)
    assert sum(p) == pytest.approx(1)
    assert (p[10], p[9], p[0]) == pytest.approx((0.43433, 0.16589, 0.01931), abs=1e-5)
    r = post.summaries(spark.createDataFrame([([15, 10, 12],)], "counts array<bigint>"), 0.5).first()
    assert r["mean"] == pytest.approx(7.980432134, abs=1e-8)
    assert (r["median"], r["map"]) == (9, 10)


def test_single_row_forms(spark):
    assert pmf(spark, [4], 1.0) == pytest.approx([0.2] * 5)
    assert pmf(spark, [4], 2.0) == pytest.approx([5 / 15, 4 / 15, 3 / 15, 2 / 15, 1 / 15])
    p = pmf(spark, [10], 0.5)
    assert sum(k * x for k, x in enumerate(p)) == pytest.approx(10 / 1.5)
    assert sum(p[7:]) == pytest.approx(0.591194, abs=1e-6)
    own = spark.range(1).select(post.posterior_single(F.lit(10), 0.5).alias("p"), post.single_cdf(F.lit(3), F.lit(10), 0.5).alias("c")).first()
    assert own["p"] == pytest.approx(p) and own["c"] == pytest.approx(0.591194, abs=1e-6)
    cdf = np.cumsum(p)
    for q in (0.05, 0.3, 0.5, 0.9):
        assert post.single_quantile(10, 0.5, q) == int(np.searchsorted(cdf, q - 1e-9))
    assert pmf(spark, [0, 3], 0.7) == [1.0]


@pytest.mark.parametrize("c,alpha", [(6, 1.7), (8, 0.1), (9, 50.0)])
def test_partitions(spark, c, alpha):
    logp = post.partition_logprob(post.partitions_frame(spark, c), alpha)
    assert logp.agg(F.sum(F.exp("logp"))).first()[0] == pytest.approx(1)
    got = {r["k"]: r["p"] for r in post.marginal_by_enumeration(spark, c, alpha).collect()}
    assert [got[k] for k in range(c + 1)] == pytest.approx(pmf(spark, [c], alpha), rel=1e-9)
    if (c, alpha) == (6, 1.7):
        e = spark.range(1, 7).select(post.expected_subsets(F.col("id"), F.lit(6), 1.7).alias("e")).collect()
        assert [r["e"] for r in e] == pytest.approx([1.522388, 0.667714, 0.378845, 0.230379, 0.136521, 0.066922], abs=1e-6)


def test_regimes_and_order_of_estimates(spark):
    rows = [([5, 9, 7],), ([30, 31],), ([2],), ([0, 4],), ([100, 180, 130, 101],)]
    for a in (0.3, 0.9):
        df = post.posterior(spark.createDataFrame(rows, "counts array<bigint>"), a)
        p = F.col("pmf")
        df = df.select("pmf", est.mean(p).alias("mean"), est.median(p).alias("median"), est.mode(p).alias("map"), F.array_min("counts").alias("cm"))
        r = acc.posterior_invariants(df).first()
        assert r["n"] == 5 and not any(r[k] for k in ("sums", "mean_over_median", "median_over_map", "map_not_cm", "falling"))
    assert post.posterior(spark.createDataFrame(rows, "counts array<bigint>"), 1.5).select(est.mode(F.col("pmf"))).distinct().first()[0] == 0
    assert est.regime(5, 8) == "increasing" and est.regime(9, 8) == "decreasing"
    r = post.posterior(spark.createDataFrame([([2],)], "counts array<bigint>"), 0.9).select(est.mean(F.col("pmf")).alias("m"), est.median(F.col("pmf")).alias("d")).first()
    assert r["m"] == pytest.approx(1.0526, abs=1e-4) and r["d"] == 1


def test_native_and_fast_summaries_agree(spark):
    rows = [([int(x) for x in np.random.default_rng(i).integers(0, 60, 3)],) for i in range(20)] + [(None,)]
    df = spark.createDataFrame(rows, "counts array<bigint>").where("counts is not null")
    for how in ({}, {"combine": "prior_once", "m": 5000, "alpha": 40.0}):
        p = F.col("pmf")
        ci = est.credible_interval(p)
        a = {tuple(r["counts"]): r for r in post.posterior(df, 0.8, **how).select("counts", est.mean(p).alias("mean"), est.median(p).alias("median"), est.mode(p).alias("map"), ci.alias("ci"), est.variance(p).alias("variance"), est.entropy(p).alias("entropy")).collect()}
        for r in post.summaries(df, 0.8, **how).collect():
            n = a[tuple(r["counts"])]
            for k in ("mean", "median", "map", "variance", "entropy"):
                assert r[k] == pytest.approx(n[k], abs=1e-7), k
            assert (r["lo"], r["hi"]) == (n["ci"]["lo"], n["ci"]["hi"])


def test_blocks_bracket_the_mean(spark):
    rows = [(1, [10, 12, 15]), (2, [5000, 5200, 6000]), (3, [10**9, 10**9 + 5])]
    for r in post.posterior_blocks(spark.createDataFrame(rows, "qid long, counts array<bigint>"), 0.75).collect():
        assert r["mean_lo"] <= r["mean"] <= r["mean_hi"]
        if r["qid"] < 3:
            p = post.pmf_of(rows[r["qid"] - 1][1], post.Kernel(0.75))
            assert r["mean"] == pytest.approx(p @ np.arange(len(p)), rel=1e-3)


def test_crp_predictive(spark):
    r = spark.range(1).select(post.crp_predictive(F.lit(3), 11, 2.0).alias("seen"), post.crp_predictive(F.lit(0), 11, 2.0).alias("new")).first()
    assert (r["seen"], r["new"]) == pytest.approx((0.25, 2 / 12))


def test_empirical_bayes(spark):
    fam = HashFamily(3, 400)  # small consecutive integers have too little entropy for the plain integer family
    s = synth.dp_stream(spark, 20000, 200.0, seed=1)
    cells = sk.build_sketch(s, "token", fam).persist()
    fits = {m: eb.fit_alpha(cells, fam, m) for m in ("newton", "golden", "grid")}
    a = fits["newton"].alpha
    assert abs(math.log(a / 200)) < 0.7
    assert a == pytest.approx(fits["golden"].alpha, rel=1e-4) and a == pytest.approx(fits["grid"].alpha, rel=0.06)
    assert not fits["newton"].at_bound and fits["newton"].iterations <= 30
    grid = spark.createDataFrame([(a / 2,), (a,), (2 * a,)], "alpha double")
    hist = sk.counter_histogram(cells, fam)
    ll = {r["alpha"]: r["ll"] for r in eb.log_marginal(hist, grid, fam).collect()}
    assert ll[a] > max(ll[a / 2], ll[2 * a])
    d = {r["alpha"]: r for r in eb.log_marginal_derivs(hist, grid, fam).collect()}
    assert abs(d[a]["score"]) < 1e-2 and d[a]["curvature"] < 0 < d[a / 2]["score"]
    rows = eb.fit_alpha_per_row(cells, fam)
    assert len(rows) == 3 and all(abs(math.log(f.alpha / a)) < 0.6 for f in rows.values())
    even = spark.range(4000).withColumnRenamed("id", "token").crossJoin(spark.range(3)).select("token")
    assert eb.fit_alpha(sk.build_sketch(even, "token", HashFamily(2, 20)), HashFamily(2, 20)).alpha > 1000


def test_document_model(spark):
    one = spark.createDataFrame([(10,)], "c long")
    p = bp.doc_posterior_single(one, "c", 1.0, 1.0, 0.5).first()["pmf"]
    assert p[0] == pytest.approx(0.33638, abs=1e-5) and sum(k * x for k, x in enumerate(p)) == pytest.approx(2.5, abs=1e-6)
    flat = bp.doc_posterior_single(one, "c", 0.5, 1.0, 0.0).first()["pmf"]
    assert flat == pytest.approx(pmf(spark, [10], 0.5), rel=1e-8)
    poisson = bp.doc_posterior_single(one, "c", 1.0, 0.1, 0.5, novel_mass="poisson").first()["pmf"]
    assert poisson[0] == pytest.approx(p[0], abs=1e-8)
    docs = spark.createDataFrame([(1, ["a", "b", "a"]), (2, ["a"]), (3, [])], "doc long, tokens array<string>")
    fam = HashFamily(2, 100)
    assert sk.total(bp.build_document_sketch(docs, "tokens", fam)) == 3
    assert {r["token"]: r["df"] for r in bp.document_frequency(docs, "tokens").collect()} == {"a": 2, "b": 1}
    assert bp.doc_collision_check(docs, "tokens", fam).first()["documents"] == 3


def test_document_fit_and_growth(spark):
    docs = synth.beta_documents(spark, 300, 1.0, 15.0, 0.4, seed=2)
    f = bp.fit_beta_process(docs, "tokens", 300)
    assert 0.2 < f.disc < 0.6
    vocab = docs.select(F.explode("tokens")).distinct().count()
    expected = spark.range(1).select(bp.expected_vocabulary(F.lit(300), 1.0, 15.0, 0.4)).first()[0]
    assert abs(vocab / expected - 1) < 0.3


def test_convolution(spark):
    a, b = [0.2, 0.8], [0.5, 0.3, 0.2]
    df = spark.createDataFrame([("t", a), ("t", b), ("t", [0.1, 0.9]), ("u", b)], "token string, pmf array<double>")
    got = {r["token"]: r["pmf"] for r in par.convolve_posteriors(df, "token").collect()}
    assert got["t"] == pytest.approx(np.convolve(np.convolve(a, b), [0.1, 0.9]).tolist()) and got["u"] == b
    long = np.random.default_rng(1).random((2, 300))
    assert par.convolve(*long) / par.convolve(*long).sum() == pytest.approx(np.convolve(*long) / np.convolve(*long).sum(), abs=1e-12)
    x = post.posterior_long(df.where("token = 'u'"), "token")
    two = {r["k"]: r["p"] for r in par.convolve_two(x, x, "token").collect()}
    assert [two[k] for k in range(5)] == pytest.approx(np.convolve(b, b).tolist())


def test_calibration_of_one_row(spark):
    from pyspark.sql import Window

    cover, n = 0.0, 0
    for seed in range(3):
        fam = HashFamily(1, 400, seed)
        s = synth.dp_stream(spark, 4000, 200.0, seed=seed)
        seen = sk.prequential_counts(s, "token", ["seq"], fam).withColumn("eta", F.count("*").over(Window.partitionBy("token").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)))
        r = acc.calibration(post.summaries(seen.where("seq > 3000"), 0.5).withColumn("pmf", F.array(F.lit(1.0)))).first()
        cover, n = cover + r["coverage"], n + 1
    assert 0.75 < cover / n <= 1.0


def test_sql_functions_and_source(spark):
    from countlens.functions.sql import register
    from countlens.sources.dp_source import register as source

    register(spark)
    spark.createDataFrame([([10, 12, 15],), ([4],)], "counts array<bigint>").createOrReplaceTempView("q")
    r = spark.sql("select cl_mean(counts, 0.5D) m, cl_median(counts, 0.5D) d, cl_map(counts, 0.5D) x from q order by x desc").first()
    assert r["m"] == pytest.approx(7.980432134, abs=1e-8) and (r["d"], r["x"]) == (9, 10)
    rows = spark.sql("select k, p from q, lateral cl_posterior(counts, 1.0D) where size(counts) = 1").collect()
    assert sorted((x["k"], round(x["p"], 9)) for x in rows) == [(k, 0.2) for k in range(5)]
    source(spark)
    assert spark.read.format("dp_stream").option("rows", 50).load().count() == 50
