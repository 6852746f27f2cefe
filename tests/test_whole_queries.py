"""Queries answer for every token, also those whose counters are large."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from countlens import catalog
from countlens.operators import beta_process as bp
from countlens.operators import posterior as post
from countlens.operators import sketch as sk
from countlens.plans import models


@pytest.fixture(scope="module")
def frequent(spark, tmp_path_factory):
    """Documents with a word in each, orders over few buckets, baskets with one part in each."""
    d = str(tmp_path_factory.mktemp("frequent"))
    docs = [(i, " ".join(["often"] * 3 + [f"word{'abcdefghij'[i % 10]}{'klmnopqrst'[i % 7]}"])) for i in range(400)]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{d}/documents.parquet")
    spark.range(400).select(F.col("id").alias("doc_id"), (F.col("id") % 2).cast("int").alias("quality")).write.parquet(f"{d}/labels.parquet")
    spark.range(90_000).select((F.col("id") % 300).alias("o_custkey")).write.parquet(f"{d}/orders.parquet")
    lines = spark.range(600).select(F.col("id").alias("l_orderkey"), F.explode(F.array(F.lit(1).cast("long"), F.col("id") % 50 + 2)).alias("l_partkey"))
    lines.write.parquet(f"{d}/lineitem.parquet")
    return d


def test_no_counter_is_too_large(spark, frequent):
    q = catalog.queries()
    rows = q["near_uniform_customers"](spark, frequent).collect()
    assert len(rows) == 300 and all(0 < r["mean"] and r["eta"] == 300 for r in rows)
    for name in ("post_words_native", "post_words_tail_prob", "post_words_prior_once"):
        by = {r["token"]: r for r in q[name](spark, frequent).collect()}
        assert "often" in by, name
        if name == "post_words_native":
            p = post.pmf_of([960] * 4, post.Kernel(0.75))
            assert by["often"]["mean"] == pytest.approx(p @ np.arange(len(p)), rel=0.02)
    baskets = {r["token"]: r["df"] for r in q["doc_post_baskets"](spark, frequent).collect()}
    assert len(baskets) == 51 and baskets[1] == 600


def test_no_digest_picks_tokens(spark, frequent):
    q = catalog.queries()
    words = spark.read.parquet(f"{frequent}/documents.parquet").select("doc_id", F.explode(F.split("text", " ")).alias("token"))
    test = {r["token"] for r in words.where("doc_id % 5 = 0").select("token").distinct().collect()}
    everything = {r["token"] for r in words.select("token").distinct().collect()}
    sums = {r["token"]: r for r in q["shard_convolve_two"](spark, frequent).groupBy("token").agg(F.sum("p").alias("p"), F.sum(F.col("k") * F.col("p")).alias("mean"), F.max("k").alias("top")).collect()}
    assert set(sums) == test and all(r["p"] == pytest.approx(1, abs=1e-4) for r in sums.values())
    side = post.pmf_of([480] * 2, post.Kernel(0.7))
    assert sums["often"]["top"] >= 960 and sums["often"]["mean"] == pytest.approx(2 * (side @ np.arange(len(side))), rel=0.02)
    r = q["shard_vs_merge"](spark, frequent).first()
    assert r["n"] == len(test)
    logs = q["class_log_counts"](spark, frequent).collect()
    assert {x["token"] for x in logs if x["quality"] == 1} == everything and len(logs) == 2 * len(everything)
    assert {x["token"] for x in q["doc_post_words"](spark, frequent).collect()} == everything


def test_document_fit_reads_all_documents(spark, tmp_path):
    for m, conc, disc in ((1, 0.5, 0.3), (700, 2.0, 0.6), (3000, 40.0, 0.0), (200_000, 0.01, 0.2)):
        one_by_one = sum(math.exp(math.lgamma(1 + conc) - math.lgamma(conc + disc) + math.lgamma(x + conc + disc) - math.lgamma(x + 1 + conc)) for x in range(m))
        assert bp.total_novel_rate(m, conc, disc) == pytest.approx(one_by_one, rel=1e-4)
    docs = spark.range(900).select(F.col("id").alias("doc_id"), F.concat(F.lit("all "), F.translate(F.col("id").cast("string"), "0123456789", "abcdefghij")).alias("text"))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    assert catalog.queries()["doc_fit"](spark, str(tmp_path)).first()["documents"] == 900


def test_dyadic_sketch_holds_all_keys(spark, tmp_path, monkeypatch):
    spark.range(20_000).select(F.col("id").alias("l_partkey")).write.parquet(f"{tmp_path}/lineitem.parquet")
    monkeypatch.setattr(models, "RANGES", [(0, 19_999), (4000, 6000)])
    got = {(r["lo"], r["hi"]): r["estimate"] for r in catalog.queries()["cm_range_partkey"](spark, str(tmp_path)).collect()}
    assert got[0, 19_999] >= 20_000 and got[4000, 6000] >= 2001
    with pytest.raises(ValueError):
        sk.dyadic_cover(0, 16, 4)
    with pytest.raises(Exception, match="outside the 4 bits"):
        sk.build_dyadic(spark.range(17), "id", 4, models.DYADIC).collect()
