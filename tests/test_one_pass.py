"""Queries of words and of documents as sets take their table apart once, and keep counts in few parts."""

import pytest

from countlens import catalog
from countlens.plans import models, words


@pytest.fixture
def reads(monkeypatch):
    """The tables that a query loads, in order."""
    made = []
    for plans in (words, models):
        monkeypatch.setattr(plans, "load", lambda spark, d, name, whole=plans.load: made.append(name) or whole(spark, d, name))
    return made


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    """Null texts and ids, words of one split only, lines without order or part, repeats."""
    d = str(tmp_path_factory.mktemp("odd"))
    docs = [(0, "asked Both both"), (1, "both trained trained"), (2, None), (None, "nowhere"), (-3, "both"), (-5, "asked"), (5, "1 2 3"), (6, "")]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{d}/documents.parquet")
    lines = [(1, 7), (1, 7), (1, 8), (2, 7), (None, 7), (None, 7), (3, None)]
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long").write.parquet(f"{d}/lineitem.parquet")
    return d


def answer(spark, d, name):
    """The rows, while every frame that is kept has few parts, however many those of a shuffle are."""
    spark.catalog.clearCache()
    spark.conf.set("spark.sql.shuffle.partitions", "50")
    try:
        rows = catalog.queries()[name](spark, d).collect()
        kept = [i.numPartitions() for i in spark.sparkContext._jsc.sc().getRDDStorageInfo()]
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert kept and max(kept) <= 2 * spark.sparkContext.defaultParallelism
    return rows


def test_doc_post_words(spark, odd, reads):
    rows = answer(spark, odd, "doc_post_words")
    assert reads == ["documents"]
    assert {r["token"]: r["df"] for r in rows} == {"asked": 2, "both": 3, "trained": 1, "nowhere": 1}


def test_doc_post_no_discount(spark, odd, reads):
    rows = answer(spark, odd, "doc_post_no_discount")
    assert reads == ["lineitem"]
    assert {r["token"]: r["df"] for r in rows} == {7: 3, 8: 1}
    assert "collect_set" not in catalog.queries()["doc_post_no_discount"](spark, odd)._jdf.queryExecution().toString()


WORDS = [
    "post_words_median",
    "post_words_summary",
    "post_words_prior_once",
    "mre_by_band",
    "post_words_interval",
    "unseen_error",
    "coverage_words",
    "mre_by_count",
    "mre_curves_grid",
    "post_examples_highest",
    "mre_grid_estimators",
]


@pytest.mark.parametrize("name", WORDS)
def test_words(spark, odd, reads, name):
    rows = answer(spark, odd, name)
    assert reads == ["documents"]
    assert rows and (not name.startswith("post_words") or {r["token"] for r in rows} == {"asked", "both"})
