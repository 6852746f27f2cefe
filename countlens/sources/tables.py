"""The fourteen tables, batch and streaming."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NAMES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Rows of long texts that a Parquet reader holds at a time, and Spark's setting for it.
TEXT_ROWS, READER_ROWS = 256, "spark.sql.parquet.columnarReaderBatchSize"
EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in NAMES:
        raise ValueError(f"no table {name!r}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def of_texts(spark: SparkSession, read: Callable[[SparkSession], DataFrame]) -> DataFrame:
    """read(session) as a frame of spark whose files are read TEXT_ROWS rows at a time.  By default a task holds 4096
    rows, which are tens of MB of long texts and too much for a small heap with many cores.  A reader follows the
    session that it was made in: that is a copy of spark, whose own settings stay as they are."""
    own = SparkSession(spark.sparkContext, spark._jsparkSession.cloneSession())
    own.conf.set(READER_ROWS, min(TEXT_ROWS, int(spark.conf.get(READER_ROWS))))
    plan = read(own)._jdf.queryExecution().analyzed()
    return DataFrame(spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark._jsparkSession, plan), spark)


def stream_events(spark: SparkSession, path: str, files_per_trigger: int | None = None) -> DataFrame:
    """events as a stream of the files in a folder, or of one file; ts becomes a TIMESTAMP, as watermarks
    need."""
    reader = spark.readStream.schema(EVENTS)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    status = place.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(place)
    if not status.isDirectory():  # a stream's path is a folder
        reader = reader.option("pathGlobFilter", place.getName())
        path = str(place.getParent())
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))
