"""Queries of words get by on a small heap: few long texts are held at a time, and what is kept lies on disk."""

import os
import subprocess
import sys
from pathlib import Path

import pytest

from countlens import catalog
from countlens.sources.tables import READER_ROWS

REPO = str(Path(__file__).resolve().parents[1])

NAMES = [
    "mre_grid_estimators",
    "coverage_words",
    "mre_by_band",
    "mre_by_count",
    "post_words_interval",
    "unseen_error",
]


@pytest.mark.parametrize("name", NAMES)
def test_few_texts_at_a_time(spark, sf, name):
    spark.catalog.clearCache()
    before = spark.conf.get(READER_ROWS)
    frame = catalog.queries()[name](spark, sf)
    leaves = frame._jdf.queryExecution().logical().collectLeaves()
    files = [leaf.relation() for leaf in map(leaves.apply, range(leaves.size())) if leaf.nodeName() == "LogicalRelation"]
    assert files and all(int(f.sparkSession().conf().get(READER_ROWS)) <= 256 for f in files)
    assert spark.conf.get(READER_ROWS) == before and frame.sparkSession is spark and frame._jdf.sparkSession().equals(spark._jsparkSession)
    assert frame.count()
    stored = spark.sparkContext._jsc.sc().getRDDStorageInfo()
    assert stored and all(i.memSize() == 0 and i.diskSize() > 0 for i in stored if i.numCachedPartitions())


HEAP = """
import sys
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from countlens import catalog
d, name = sys.argv[1:]
spark = SparkSession.builder.master("local[4]").config("spark.driver.memory", "640m").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "4").getOrCreate()
text = F.expr("concat(repeat('common word ', 5000), 'rare', char(97 + id % 26))")
spark.range(0, 8192, 1, 4).select(F.col("id").alias("doc_id"), text.alias("text")).write.parquet(f"{d}/documents.parquet")
print("rows", len(catalog.queries()[name](spark, d).collect()))
"""


def test_long_texts_on_a_small_heap(tmp_path):
    """2048 texts of 60 kB in each of four tasks: held at once they are 480 MB."""
    run = subprocess.run([sys.executable, "-c", HEAP, str(tmp_path), "mre_by_band"], env=os.environ | {"PYTHONPATH": REPO}, capture_output=True, text=True, timeout=300, check=False)
    assert "rows " in run.stdout, run.stderr[-2000:]
