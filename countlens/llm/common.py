"""Helpers shared by the training-data operators: table access, shared scratch tables, labelled samples."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or the checkpoint folder set on the
    context.  Where neither is set, a temporary folder on a local master, and on a cluster a folder in
    the warehouse, which is shared as well."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if at:
        return at
    context = spark.sparkContext
    if not context.getCheckpointDir():
        if context.master.startswith("local"):
            own = tempfile.mkdtemp(prefix="countlens-")
        else:
            own = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/countlens-scratch"
        context.setCheckpointDir(own)
    return context.getCheckpointDir()


def _filesystem(spark: SparkSession, path: str):
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at, at.getFileSystem(spark._jsc.hadoopConfiguration())


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path under the shared folder, one for each call.  The application's scratch folder is deleted
    when its driver ends."""
    root = f"{shared_dir(spark)}/countlens/{spark.sparkContext.applicationId}"
    at, files = _filesystem(spark, root)
    if not files.exists(at):
        files.mkdirs(at)
        files.deleteOnExit(at)
    return f"{root}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """The rows of df, written once to the shared folder and read back: lineage ends here, and a
    lost executor costs no recomputation.  Every reader of the result sees the same rows."""
    path = scratch(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    back = df.sparkSession.read.schema(df.schema).parquet(path)
    back.scratch_path = path
    return back


def discard(*tables: DataFrame) -> None:
    """Deletes tables made by written that nothing reads any more."""
    for t in tables:
        at, files = _filesystem(t.sparkSession, t.scratch_path)
        files.delete(at, True)


def unused(df: DataFrame, name: str) -> str:
    """A column name that df has not, in whatever case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def text_or_empty(col: str = "text"):
    return F.coalesce(F.col(col).cast("string"), F.lit(""))


def without_rows(docs: DataFrame, gone: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """docs without the rows whose id and hash of the text are in gone (doc_id, th).  Columns keep their
    names and order, whatever they are."""
    i, t = unused(docs, "_id"), unused(docs, "_th")
    keyed = docs.withColumns({i: F.col(f"`{id_col}`").cast("long"), t: F.xxhash64(text_or_empty(f"`{text_col}`"))})
    return keyed.join(gone.select(F.col("doc_id").alias(i), F.col("th").alias(t)), [i, t], "left_anti").select(*(F.col(f"`{c}`") for c in docs.columns))


def bounded_sample(
    docs: DataFrame, labels: DataFrame, label: str, keep, max_rows_per_class: int, max_bytes: int, seed: int
) -> tuple[list[tuple[int, str, int]], dict[int, int]]:
    """(doc_id, text, label) of at most max_rows_per_class rows of each class, in an order given by a
    hash of the id, and how many labelled ids each class has in all.

    keep is a predicate on doc_id: rows outside it are never looked at.  The list of ids is bounded by
    2 * max_rows_per_class before it is broadcast.  An id with several rows counts once, with the least
    of its texts; copies collapse on the cluster.  The texts that reach the driver hold max_bytes at
    most: whole texts are left out once the sum is reached, none is cut, and a text longer than that
    alone is not used.  Rows with a null label or a null id are not used; an id labelled twice counts
    once, with its largest label.
    """
    ids = (
        labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).cast("int").alias("y"))
        .where(F.col("doc_id").isNotNull() & F.col("y").isin(0, 1))
        .where(keep)
        .groupBy("doc_id")
        .agg(F.max("y").alias("y"))
        .withColumn("o", F.xxhash64(F.col("doc_id"), F.lit(seed)))
    )
    totals = {r["y"]: r["n"] for r in ids.groupBy("y").agg(F.count("*").alias("n")).collect()}
    picked = [ids.where(F.col("y") == y).orderBy("o", "doc_id").limit(max_rows_per_class) for y in (0, 1)]
    chosen = picked[0].unionByName(picked[1])
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    found = rows.where(keep).join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "y", "o").agg(F.min("text").alias("text"))
    found = written(found, "labelled-sample")
    used, want = 0, []
    for r in found.select("o", "doc_id", F.octet_length("text").alias("n")).orderBy("o", "doc_id").collect():
        if used + r["n"] <= max_bytes:
            used += r["n"]
            want.append(r["doc_id"])
    if not want:
        return [], totals
    wanted = docs.sparkSession.createDataFrame([(i,) for i in want], "doc_id long")
    got = found.join(F.broadcast(wanted), "doc_id", "left_semi").select("doc_id", "text", "y").collect()
    discard(found)
    return sorted((r["doc_id"], r["text"], r["y"]) for r in got), totals


def remainder(divisor: int):
    """crc32 of the id written in decimal, modulo divisor: which rows are held out."""
    return F.crc32(F.col("doc_id").cast("string").cast("binary")) % divisor


def sliced(batches, rows: int = 512):
    """The same rows in batches of so many at most, so that few texts are Python objects at a time."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def passing(docs: DataFrame, scores, keep, text_col: str = "text") -> DataFrame:
    """The rows of docs, whole, whose score keep accepts.  scores makes a function of a list of texts
    within each task.  Narrow: rows stay where they are and no id is needed to find them again."""
    at, schema = docs.columns.index(text_col), docs.schema

    def run(batches):
        import numpy as np
        import pyarrow as pa

        score = scores()
        for b in sliced(batches):
            ok = keep(np.asarray(score([t or "" for t in b.column(at).to_pylist()]), float))
            yield b.filter(pa.array(ok, pa.bool_()))

    return docs.mapInArrow(run, schema)
