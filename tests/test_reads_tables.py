"""Queries that once made up their data read it from a table."""

import math
from datetime import date, datetime, timedelta

import pytest
from pyspark.sql import functions as F

from countlens import catalog


@pytest.fixture(scope="module")
def small(spark, tmp_path_factory):
    """Orders of 2, 3 and 7 lines, parts of the same numbers of lines, two suppliers; 100 events in 10 days."""
    d = str(tmp_path_factory.mktemp("small"))
    lines = [(o, n, o, 1 if o == 3 else 2) for o, most in ((1, 2), (2, 3), (3, 7)) for n in range(most)]
    spark.createDataFrame(lines, "l_orderkey long, l_linenumber int, l_partkey long, l_suppkey long").write.parquet(f"{d}/lineitem.parquet")
    spark.createDataFrame([(date(1995, 1, 2),), (date(1995, 1, 9),), (date(1995, 3, 1),)], "o_orderdate date").write.parquet(f"{d}/orders.parquet")
    events = [(i, datetime(2024, 1, 1) + timedelta(hours=2.4 * i), i % 7) for i in range(100)]
    spark.createDataFrame(events, "event_id long, ts timestamp, user_id long").write.parquet(f"{d}/events.parquet")
    return d


def asked(spark, small, name):
    df = catalog.queries()[name](spark, small)
    return df.collect()


def test_post_single_shapes(spark, small):
    rows = asked(spark, small, "post_single_shapes")
    assert len({(r["c"], r["a"]) for r in rows}) == 3 * 6


def test_post_single_mean_closed(spark, small):
    rows = asked(spark, small, "post_single_mean_closed")
    assert sorted(r["c"] for r in rows if r["a"] == 1.0) == [2, 3, 7]


def test_gap_kernel(spark, small):
    rows = asked(spark, small, "gap_kernel")
    assert sorted(r["g"] for r in rows) == list(range(8))


def test_gamma_columns(spark, small):
    rows = asked(spark, small, "gamma_columns")
    assert sorted(r["i"] for r in rows) == [1, 2, 3]


def test_partition_probability(spark, small):
    rows = asked(spark, small, "partition_probability")
    assert sorted(r["pid"] for r in rows) == [1, 2, 3]


def test_partition_join_size(spark, small):
    rows = asked(spark, small, "partition_join_size")
    assert sorted(r["k"] for r in rows) == [0, 2, 3, 7] and sum(r["p"] for r in rows) == pytest.approx(1)


def test_expected_subsets(spark, small):
    rows = asked(spark, small, "expected_subsets")
    assert len(rows) == 2 + 3 + 7


def test_marginal_enumerated(spark, small):
    rows = asked(spark, small, "marginal_enumerated")
    assert {r["c"] for r in rows} == {2, 3, 7} and sum(r["p"] for r in rows) == pytest.approx(3)


def test_doc_vocab_growth(spark, small):
    rows = asked(spark, small, "doc_vocab_growth")
    assert sorted(r["m"] for r in rows) == [2, 3]


def test_doc_single_unit_mass(spark, small):
    rows = asked(spark, small, "doc_single_unit_mass")
    assert {r["c"] for r in rows} == {2, 3, 7} and sum(r["p"] for r in rows) == pytest.approx(3)


def test_cm_sizes(spark, small):
    rows = asked(spark, small, "cm_sizes")
    assert {(r["l_suppkey"], r["buckets"]) for r in rows} == {(1, math.ceil(math.e * 12 / 7)), (2, math.ceil(math.e * 12 / 5))} and len(rows) == 6


def test_calibration_pit(spark, small):
    rows = asked(spark, small, "calibration_pit")
    assert len(rows) == 4 and all(r["n"] == 30 and 0 <= r["coverage"] <= 1 and r["log_score"] < 0 for r in rows)
