"""Sketches over Structured Streaming."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming import StreamingQuery

from countlens.hashing import HashFamily
from countlens.operators import posterior as post
from countlens.operators.empirical_bayes import fit_alpha
from countlens.operators.sketch import observed_counts


def stream_sketch(sdf: DataFrame, tok: str, family: HashFamily, ts: str | None = None, window: str | None = None, slide: str | None = None, watermark: str | None = None) -> DataFrame:
    """Cells as a running aggregate: state is rows x buckets counters for each open window.  With a
    watermark, closed windows leave the state and later rows are dropped."""
    rows = sdf.where(F.col(tok).isNotNull())
    if watermark:
        rows = rows.withWatermark(ts, watermark)
    keep = [ts] if window else []
    placed = family.placed(rows, tok, *keep)
    keys = [F.window(ts, window, slide).alias("window")] if window else []
    return placed.groupBy(*keys, "row", "bucket").agg(F.count("*").alias("cnt"))


def session_sketch(sdf: DataFrame, tok: str, by: str, ts: str, gap: str, family: HashFamily, watermark: str) -> DataFrame:
    """Cells of each key's sessions, which end after a gap."""
    rows = sdf.where(F.col(tok).isNotNull()).withWatermark(ts, watermark).select(ts, by, F.posexplode(family.buckets_of(tok)).alias("row", "bucket"))
    return rows.groupBy(F.session_window(ts, gap).alias("window"), by, "row", "bucket").agg(F.count("*").alias("cnt"))


def stream_posteriors(sdf: DataFrame, tok: str, family: HashFamily, queries: DataFrame, sink: Callable[[DataFrame, int], None], checkpoint: str, refit: int = 1, alpha: float | None = None) -> StreamingQuery:
    """Posterior summaries of fixed queries after every micro-batch; alpha is refitted every refit batches."""
    state = {"alpha": alpha}

    def each(cells: DataFrame, batch: int) -> None:
        cells = cells.persist()
        try:
            if state["alpha"] is None or (alpha is None and batch % refit == 0):
                state["alpha"] = fit_alpha(cells, family).alpha
            seen = observed_counts(cells, queries, tok, family)
            sink(post.summaries(seen, post.bucket_alpha(state["alpha"], family.buckets)), batch)
        finally:
            cells.unpersist()

    return (
        stream_sketch(sdf, tok, family).writeStream.outputMode("complete").foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    )


def stream_conservative(sdf: DataFrame, tok: str, order: str, shards: int, family: HashFamily) -> DataFrame:
    """Conservative update with state: each shard keeps a dense table and works arrivals off in order
    within a batch.  Emits the cells that a batch changed."""
    import numpy as np
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    out = T.StructType([T.StructField(n, t) for n, t in (("shard", T.IntegerType()), ("row", T.IntegerType()), ("bucket", T.IntegerType()), ("cnt", T.LongType()))])
    held = T.StructType([T.StructField("table", T.BinaryType())])

    def run(key, frames, state: GroupState):
        table = np.zeros((family.rows, family.buckets), np.int64)
        if state.exists:
            table = np.frombuffer(state.get[0], np.int64).reshape(table.shape).copy()
        before = table.copy()
        pdf = pd.concat(list(frames)).sort_values("__o", kind="stable")
        rows = np.arange(family.rows)
        for b in pdf["b"]:
            at = table[rows, b]
            table[rows, b] = np.maximum(at, at.min() + 1)
        state.update((table.tobytes(),))
        row, bucket = np.nonzero(table != before)
        yield pd.DataFrame({"shard": np.full(len(row), key[0], "int32"), "row": row.astype("int32"), "bucket": bucket.astype("int32"), "cnt": table[row, bucket]})

    rows = sdf.where(F.col(tok).isNotNull()).select(F.pmod(F.xxhash64(order), F.lit(shards)).cast("int").alias("shard"), F.col(order).alias("__o"), family.buckets_of(tok).alias("b"))
    return rows.groupBy("shard").applyInPandasWithState(run, out, held, "update", GroupStateTimeout.NoTimeout)
