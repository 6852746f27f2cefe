"""Queries answer where counters are too large for whole distributions."""

import numpy as np
import pyarrow.parquet as pq
import pytest
from pyspark.sql import functions as F

from countlens import catalog
from countlens.hashing import HashFamily
from countlens.operators import parallel as par
from countlens.operators import posterior as post
from countlens.operators import sketch as sk
from countlens.operators import sums
from countlens.sources import tokens as tk


@pytest.fixture(scope="module")
def huge(spark, tmp_path_factory):
    """A word with more arrivals than the longest kernel, beside rare ones."""
    d = str(tmp_path_factory.mktemp("huge"))
    docs = spark.range(0, 50, 1, 8).select(F.col("id").alias("doc_id"), F.concat(F.expr("repeat('often ', 110000)"), F.lit("rare "), F.when(F.col("id") == 5, "never").otherwise("seen")).alias("text"))
    docs.write.parquet(f"{d}/documents.parquet")
    docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("quality")).write.parquet(f"{d}/labels.parquet")
    return d


def asked(spark, huge, name):
    return catalog.queries()[name](spark, huge).collect()


MOST = 40 * 110_000


def test_block_sums_equal_whole_distributions():
    vectors = [[0, 3], [5, 5], [174, 180], [175, 9000], [560, 561], [5000, 5000], [99_999, 4_000_000]]
    for model in (sums.Product(0.75), sums.Product(10.6), sums.Product(0.75, 5_000_000, 6000.0), sums.Documents(2.0, 0.05, 0.3), sums.Documents(1.0, 0.0005, 0.0)):

        def check(s, numbers, model=model):
            for i, n in enumerate(numbers):
                c = np.array([vectors[n]])
                k = np.arange(c.min() + 1)
                lw = model.log_weight(c, k[None, :].astype(float), True)[0]
                p = np.exp(lw - lw.max()) / np.exp(lw - lw.max()).sum()
                cdf = np.cumsum(p)
                assert s.mean()[i] == pytest.approx(p @ k, rel=1e-9)
                assert s.expect(lambda x: np.log(x + 0.5))[i] == pytest.approx(p @ np.log(k + 0.5), rel=1e-9)
                assert s.entropy()[i] == pytest.approx(-(p[p > 0] @ np.log(p[p > 0])), rel=1e-9, abs=1e-9)
                assert s.at_least(30)[i] == pytest.approx(p[30:].sum(), abs=1e-9)
                assert s.mode()[i] == len(p) - 1 - np.argmax(p[::-1])
                for q in (0.05, 0.5, 0.95):
                    assert s.quantile(q)[i] == min(np.searchsorted(cdf, q - 1e-9), len(p) - 1)
                for at in (0, 3, len(p) // 3, len(p) - 1):
                    assert s.before(np.array([i]), np.array([at]))[0] == pytest.approx(p[:at].sum(), abs=1e-9)

        sums.each(model, vectors, check)


def test_post_words_mean(spark, huge):
    by = {r["token"]: r for r in asked(spark, huge, "post_words_mean")}
    assert set(by) == {"often", "rare", "never", "seen"}
    p = post.pmf_of([MOST // 10] * 4, post.Kernel(0.75))
    assert by["often"]["eta"] == by["often"]["cm"] == MOST
    # the weights fall as 1 / (gap + 1): the mean's share of the counter nears 1 - 1 / ln(counter)
    assert 0.9 < by["often"]["mean"] / MOST < 1 and by["often"]["mean"] / MOST > p @ np.arange(len(p)) / (MOST // 10)


def test_class_log_counts(spark, huge, monkeypatch):
    monkeypatch.setattr(post, "MAX_KERNEL", 1_000_000)
    by = {(r["quality"], r["token"]): r["log_count"] for r in asked(spark, huge, "class_log_counts")}
    assert len(by) == 8 and all(np.log(25 * 110_000 / 4) < by[c, "often"] < np.log(25 * 110_000 + 0.5) for c in (0, 1))


def test_extensions_mre_by_band(spark, huge):
    by = {(r["estimator"], r["band"]): r for r in asked(spark, huge, "extensions_mre_by_band")}
    assert len({e for e, b in by if b == "1000+"}) == 7 and by["cu", "1000+"]["mre"] == 0


def test_heavy_screen_events(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(post, "MAX_KERNEL", 100)
    spark.range(40_000).select(F.col("id").alias("event_id"), (F.col("id") % 400).alias("user_id")).write.parquet(f"{tmp_path}/events.parquet")
    rows = catalog.queries()["heavy_screen_events"](spark, str(tmp_path)).collect()
    assert len(rows) == 400 and all(r["p30"] > 0.2 for r in rows)


def test_mre_grid_estimators(spark, huge):
    rows = [r for r in asked(spark, huge, "mre_grid_estimators") if r["band"] == "1000+"]
    assert len(rows) == 36 and all(r["mre"] == 0 for r in rows if r["estimator"] in ("cm", "map"))


def test_doc_post_baskets(spark, huge, tmp_path):
    lines = spark.range(3000).select(F.col("id").alias("l_orderkey"), F.explode(F.array(F.lit(1).cast("long"), F.col("id") % 50 + 2)).alias("l_partkey"))
    lines.write.parquet(f"{tmp_path}/lineitem.parquet")
    df = catalog.queries()["doc_post_baskets"](spark, str(tmp_path))
    assert "sequence(" not in df._jdf.queryExecution().optimizedPlan().toString()  # no array of all counts
    by = {r[0]: r for r in df.collect()}
    assert len(by) == 51 and by[1]["df"] == 3000 and 0 <= by[1]["mean"] <= 3000


def test_mre_curves_grid(spark, huge):
    rows = [r for r in asked(spark, huge, "mre_curves_grid") if r["eta"] == MOST]
    assert len(rows) == 36 and all(r["n"] == 1 for r in rows)


def test_doc_post_no_discount(spark, huge, tmp_path):
    lines = spark.range(3000).select(F.col("id").alias("l_orderkey"), F.explode(F.array(F.lit(1).cast("long"), F.col("id") % 50 + 2)).alias("l_partkey"))
    lines.write.parquet(f"{tmp_path}/lineitem.parquet")
    df = catalog.queries()["doc_post_no_discount"](spark, str(tmp_path))
    assert "sequence(" not in df._jdf.queryExecution().optimizedPlan().toString()  # no array of all counts
    by = {r[0]: r for r in df.collect()}
    assert len(by) == 51 and by[1]["df"] == 3000 and 0 <= by[1]["mean"] <= 3000


def test_doc_post_words(spark, huge, tmp_path):
    lines = spark.range(3000).select(F.col("id").alias("l_orderkey"), F.explode(F.array(F.lit(1).cast("long"), F.col("id") % 50 + 2)).alias("l_partkey"))
    lines.write.parquet(f"{tmp_path}/lineitem.parquet")
    df = catalog.queries()["doc_post_words"](spark, huge)
    assert "sequence(" not in df._jdf.queryExecution().optimizedPlan().toString()  # no array of all counts
    by = {r[0]: r for r in df.collect()}
    assert len(by) == 4 and by["often"]["df"] == 50 and by["often"]["mean"] <= 50


def test_pit_words(spark, huge):
    assert sum(r["n"] for r in asked(spark, huge, "pit_words")) == 4


def test_post_words_tail_prob(spark, huge):
    by = {r["token"]: r for r in asked(spark, huge, "post_words_tail_prob")}
    assert len(by) == 4 and by["often"]["p10"] == pytest.approx(1, abs=1e-5) and by["often"]["entropy"] > 1


def test_post_words_native(spark, huge):
    by = {r["token"]: r for r in asked(spark, huge, "post_words_native")}
    assert len(by) == 4 and by["often"]["map"] == by["often"]["hi"] == MOST and by["rare"]["map"] == 40


def test_shard_vs_merge(spark, huge):
    r = asked(spark, huge, "shard_vs_merge")[0]
    assert r["n"] == 4 and 0 < r["largest"] < MOST / 4


def test_shard_convolve_two(spark, huge, monkeypatch):
    monkeypatch.setattr(post, "MAX_KERNEL", 1_000_000)
    df = catalog.queries()["shard_convolve_two"](spark, huge)
    assert "pmf" not in df._jdf.queryExecution().optimizedPlan().toString()  # no distribution goes through an exchange
    by = {r["token"]: r for r in df.groupBy("token").agg(F.count("*").alias("n"), F.max("k").alias("top"), F.sum("p").alias("p")).collect()}
    assert len(by) == 4 and by["often"]["top"] == MOST and all(r["n"] == r["top"] + 1 for r in by.values())
    assert by["rare"]["top"] == 40 and by["rare"]["p"] == pytest.approx(1, abs=1e-5)


def test_convolved_long_equals_convolution(spark, monkeypatch):
    monkeypatch.setattr(par, "PIECE", 7)
    given = {"a": ([3, 5], [0, 9]), "b": ([500, 400], [90, 90]), "c": ([0, 0], [0, 2]), "d": ([40, 60], [3000, 2500])}
    df = spark.createDataFrame([(t, x, y) for t, (x, y) in given.items()], "token string, x array<bigint>, y array<bigint>")
    got = {(r["token"], r["k"]): r["p"] for r in par.convolved_long(df, 0.7, "token", ["x", "y"], 7).collect()}
    want = {t: np.convolve(*(post.pmf_of(v, post.Kernel(0.7)) for v in both)) for t, both in given.items()}
    assert len(got) == sum(map(len, want.values()))
    assert all(got[t, k] == pytest.approx(p, abs=6e-8) for t, d in want.items() for k, p in enumerate(d))


def test_convolved_long_takes_turns(spark, monkeypatch):
    monkeypatch.setattr(par, "PIECE", 5)
    monkeypatch.setattr(par, "BATCH", 40)  # rows take turns in several goes, and batches end within a go
    given = {f"t{i}": ([3 * i, 2 * i + 4], [i * i % 17, 30]) for i in range(30)} | {"long": ([900, 700], [300, 900]), None: ([2, 3], [4, 4])}
    df = spark.createDataFrame([(t, x, y) for t, (x, y) in given.items()], "token string, x array<bigint>, y array<bigint>")
    rows = par.convolved_long(df, 0.7, "token", ["x", "y"], 7).collect()
    got = {(r["token"], r["k"]): r["p"] for r in rows}
    want = {(t, k): p for t, both in given.items() for k, p in enumerate(np.convolve(*(post.pmf_of(v, post.Kernel(0.7)) for v in both)))}
    assert len(rows) == len(got) and got.keys() == want.keys() and all(got[x] == pytest.approx(p, abs=6e-8) for x, p in want.items())


def test_convolved_long_is_small_on_disk(spark, tmp_path):
    """Counts k of rows one after the other take more than 3 bytes each in a file; with rows that take turns, less than one."""
    n = spark.sparkContext.defaultParallelism * 4 * 20
    few = F.xxhash64("id") % 4000
    df = spark.range(n).select(F.concat(F.lit("word"), "id").alias("token"), F.array(few + 9000, few + 9500).alias("x"), F.array(few + 8000, few + 9000).alias("y"))
    par.convolved_long(df, 0.7, "token", ["x", "y"], 7).write.parquet(f"{tmp_path}/out")
    files = [pq.ParquetFile(f).metadata for f in tmp_path.glob("out/*.parquet")]
    size = sum(m.row_group(g).column(1).total_compressed_size for m in files for g in range(m.num_row_groups))
    assert sum(m.num_rows for m in files) == df.select(F.sum(F.array_min("x") + F.array_min("y") + 1)).first()[0]
    assert files[0].schema.names[1] == "k" and size < sum(m.num_rows for m in files)


def test_coverage_words(spark, huge):
    by = {r["band"]: r for r in asked(spark, huge, "coverage_words")}
    assert by["1000+"]["n"] == 1 and by["1000+"]["coverage"] == 1 and by["1000+"]["mean_width"] > 1000


def test_extensions_linear_mre_by_band(spark, huge):
    by = {(r["estimator"], r["band"]): r for r in asked(spark, huge, "extensions_linear_mre_by_band")}
    assert {e for e, b in by if b == "1000+"} == {"cm", "mean", "median", "cmm", "cs", "cbf"} and by["cm", "1000+"]["mre"] == 0


@pytest.mark.parametrize("name", ["extensions_linear_mre_by_band", "extensions_mre_by_band"])
def test_extensions_take_streams_apart_once(spark, huge, monkeypatch, name):
    made, whole = [], tk.word_stream
    monkeypatch.setattr(tk, "word_stream", lambda docs, *a: made.append(docs) or whole(docs, *a))
    catalog.queries()[name](spark, huge)
    assert len(made) == 2  # training and test split, once each for all linear ways


@pytest.mark.parametrize("kind", ["md5", "int"])
def test_conservative_shards_equal_sequential_update(spark, kind):
    fam, shards = HashFamily(3, 11, fingerprint=kind), 5
    df = spark.range(600).select("id", (F.col("id") * F.col("id") % 37 + (2**40 if kind == "int" else 0)).alias("t")).repartition(7, "t")
    df = df if kind == "int" else df.withColumn("t", F.col("t").cast("string"))
    want = np.zeros((3, 11), int)
    rows = df.withColumn("s", F.pmod(F.xxhash64("id"), F.lit(shards))).orderBy("id").collect()
    for s in range(shards):
        table = np.zeros((3, 11), int)
        for r in rows:
            if r["s"] == s:
                at = fam.values(r["t"])
                new = min(table[n][b] for n, b in enumerate(at)) + 1
                for n, b in enumerate(at):
                    table[n][b] = max(table[n][b], new)
        want += table
    built = sk.build_conservative(df, "t", ["id"], fam, shards)
    plan = built._jdf.queryExecution().optimizedPlan().toString()
    assert "ArrayType" not in plan and "Sort [shard" not in plan  # sorted by the order alone, a shard in each partition
    got = np.zeros((3, 11), int)
    for r in built.collect():
        got[r["row"], r["bucket"]] = r["cnt"]
    assert (got == want).all()


def test_mre_by_band(spark, huge):
    by = {(r["estimator"], r["band"]): r for r in asked(spark, huge, "mre_by_band")}
    assert by["cm", "1000+"]["n"] == 1 and by["map", "1000+"]["mre"] == 0 and by["mean", "1000+"]["mre"] < 0.1


def test_mre_by_count(spark, huge):
    rows = asked(spark, huge, "mre_by_count")
    assert {r["eta"] for r in rows} == {40, MOST}
    assert {r["estimator"]: r["mre"] for r in rows if r["eta"] == MOST}["map"] == 0


def test_post_examples_highest(spark, huge):
    rows = [r for r in asked(spark, huge, "post_examples_highest") if r["kind"] == "highest"]
    assert {r["token"] for r in rows} == {"often", "rare", "never", "seen"} and max(r["map"] for r in rows) == MOST


def test_post_words_interval(spark, huge):
    by = {r["token"]: r for r in asked(spark, huge, "post_words_interval")}
    assert len(by) == 4 and by["often"]["lo"] < 0.9 * MOST and by["often"]["hi"] == MOST


def test_post_words_prior_once(spark, huge):
    by = {r["token"]: r for r in asked(spark, huge, "post_words_prior_once")}
    assert len(by) == 4 and by["often"]["mean"] <= MOST and by["often"]["median"] <= MOST


def test_post_words_median(spark, huge):
    by = {r["token"]: r["median"] for r in asked(spark, huge, "post_words_median")}
    assert len(by) == 4 and 0.99 * MOST < by["often"] <= MOST and by["rare"] <= 40


def test_post_words_summary(spark, huge):
    by = {r["token"]: r for r in asked(spark, huge, "post_words_summary")}
    r = by["often"]
    assert len(by) == 4 and r["map"] == r["cm"] == MOST and r["lo"] <= r["median"] <= r["hi"] <= MOST


def test_unseen_error(spark, huge):
    rows = {r["estimator"]: r for r in asked(spark, huge, "unseen_error")}
    assert set(rows) == {"cm", "mean", "median", "map"} and all(r["n"] == 1 for r in rows.values())
