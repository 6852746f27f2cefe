import importlib
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest
from pyspark.sql import functions as F

from countlens.hashing import HashFamily
from countlens.operators import sketch as sk
from countlens.sources.tables import load, stream_events
from countlens.streaming import sketches

FAM = HashFamily(2, 32, fingerprint="int")


def cells(df):
    return {(r["row"], r["bucket"]): r["cnt"] for r in df.collect()}


def run(query, name):
    q = query.writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()


def test_stream_equals_batch(spark, sf, tmp_path):
    e = load(spark, sf, "events")
    for n in range(3):
        e.where(F.col("event_id") % 3 == n).coalesce(1).write.mode("append").parquet(str(tmp_path / "events"))
    s = stream_events(spark, str(tmp_path / "events"), files_per_trigger=1)
    run(sketches.stream_sketch(s, "user_id", FAM), "whole")
    assert cells(spark.table("whole")) == cells(sk.build_sketch(e, "user_id", FAM))
    run(sketches.session_sketch(s, "user_id", "event_type", "ts", "2 hours", FAM, "4000 days"), "sessions")
    assert spark.table("sessions").where("row = 0").agg(F.sum("cnt")).first()[0] == e.count()
    got = []
    q = sketches.stream_posteriors(s, "user_id", FAM, e.select("user_id").distinct(), lambda df, i: got.append(df.count()), str(tmp_path / "cp"))
    q.awaitTermination()
    assert got and set(got) == {e.select("user_id").distinct().count()}


def test_stateful_conservative_update(spark, sf, tmp_path):
    e = load(spark, sf, "events").orderBy("event_id").limit(200)
    e.coalesce(1).write.parquet(str(tmp_path / "events"))
    s = sketches.stream_conservative(stream_events(spark, str(tmp_path / "events")), "user_id", "event_id", 1, FAM)
    q = s.writeStream.outputMode("update").format("memory").queryName("cu").trigger(availableNow=True).start()
    q.awaitTermination()
    want = cells(sk.build_conservative(e, "user_id", ["event_id"], FAM))
    last = {}
    for r in spark.table("cu").collect():
        last[r["row"], r["bucket"]] = max(last.get((r["row"], r["bucket"]), 0), r["cnt"])
    assert last == want


SAMPLE = ["cm_point_words", "mre_by_band", "post_three_counters", "prequential_users", "doc_post_baskets", "base_count_sketch", "cm_range_partkey", "stream_cells_users"]


@pytest.mark.parametrize("name", SAMPLE)
def test_queries_equal_their_sql(spark, sf, name):
    from countlens import catalog

    df = catalog.queries()[name](spark, sf)
    cols = sorted(df.columns)
    con = duckdb.connect()
    for t in ("documents", "events", "lineitem", "part", "orders"):
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    r = con.execute(catalog.oracle_sql()[name])
    at = [d[0] for d in r.description]
    assert sorted(at) == cols
    flat = lambda rows: sorted(tuple(f"{v:.12g}" if isinstance(v, float) else str(v) for v in row) for row in rows)
    assert flat(tuple(x) for x in df.select(*cols).collect()) == flat(tuple(row[at.index(c)] for c in cols) for row in r.fetchall())


def test_paper_shape_of_errors(spark):
    """Rare tokens: mean before median before the smallest counter; very frequent ones: the reverse."""
    from countlens.plans import words

    rows = words.mre_by_band(spark, "/root/testdata/sf0.01").collect()
    mre = {(r["estimator"], r["band"]): r["mre"] for r in rows}
    for band in ("1", "2-9"):
        assert mre["mean", band] < mre["median", band] < mre["cm", band]
    assert mre["median", "10-99"] < mre["cm", "10-99"]
    assert mre["cm", "1000+"] < min(mre["mean", "1000+"], mre["median", "1000+"])
    assert mre["map", "1"] == mre["cm", "1"]


def test_entry_and_catalog(spark):
    entry = importlib.import_module("__spark_entry__")
    df = entry.entry(spark)
    assert df.columns[:2] == ["token", "eta"] and df.limit(1).count() == 1
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_the_rest_stands_without_the_training_part(tmp_path):
    import shutil

    root = Path(__file__).resolve().parents[1]
    shutil.copytree(root / "countlens", tmp_path / "countlens", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; n = e.queries(); assert len(n) > 50 and not any(k.startswith('op') for k in n), n"
    assert subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env={"PATH": "/usr/bin", "PYTHONPATH": str(tmp_path)}).returncode == 0
