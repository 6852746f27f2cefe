"""Count-min tables as DataFrames of cells: build, merge, query, save.

Cells are (row, bucket, cnt), non-zero only.  Building is one pass and one exchange of at most
rows x buckets groups from each task.  A query sees the dense table as one broadcast row while that is
small by arithmetic (8 bytes a counter), and joins cells by (row, bucket) beyond.
"""

from __future__ import annotations

import json
import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from countlens.hashing import P, HashFamily

#: A dense table of up to this many bytes is broadcast; it passes one task as structs, several times as large.
BROADCAST_BYTES = 32 << 20


def size_for(eps: float, delta: float) -> tuple[int, int]:
    """(rows, buckets) that keep the overcount below eps times the stream, but for a share delta."""
    if not (0 < eps < 1 and 0 < delta < 1):
        raise ValueError("eps and delta lie between 0 and 1")
    return math.ceil(math.log(1 / delta)), math.ceil(math.e / eps)


def guarantee_for(rows: int, buckets: int, total: int) -> dict:
    eps = math.e / buckets
    return {"eps": eps, "delta": math.exp(-rows), "bound": eps * total}


def sketch_bytes(family: HashFamily, counter_bytes: int = 8) -> int:
    return family.rows * family.buckets * counter_bytes


def _limbs_numpy(tokens: pa.Array, family: HashFamily) -> tuple[np.ndarray, np.ndarray]:
    import hashlib

    if family.fingerprint == "int":
        x = tokens.to_numpy(zero_copy_only=False).astype(np.int64)
        return x >> 31 & P, x & P
    kinds = tokens.dictionary_encode()
    raw = b"".join(hashlib.md5(t.encode()).digest()[:8] for t in kinds.dictionary.to_pylist())
    limbs = (np.frombuffer(raw, ">u4").reshape(-1, 2) & P).astype(np.int64)[kinds.indices.to_numpy()]
    return limbs[:, 0], limbs[:, 1]


def _dense_build(family: HashFamily):
    """One dense table in each task; its non-zero cells leave it once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros((family.rows, family.buckets), np.int64)
        for b in batches:
            keep = b.column(0).is_valid()
            tokens, weight = b.column(0).filter(keep), b.column(1).filter(keep).to_numpy(zero_copy_only=False)
            if not len(tokens):
                continue
            hi, lo = _limbs_numpy(tokens, family)
            for n, (a1, a2, c) in enumerate(family.coefficients):
                at = (a1 * hi % P + a2 * lo % P + c) % P % family.buckets
                table[n] += np.bincount(at, weight, family.buckets).astype(np.int64)
        row, bucket = np.nonzero(table)
        yield pa.RecordBatch.from_arrays(
            [pa.array(row.astype(np.int32)), pa.array(bucket.astype(np.int32)), pa.array(table[row, bucket])], ["row", "bucket", "cnt"]
        )

    return run


def build_sketch(df: DataFrame, tok: str, family: HashFamily, weight: str | None = None, mode: str = "cells") -> DataFrame:
    """Cells of a stream of tokens; null tokens don't count.

    mode: "cells" hashes every arrival and sums cells on the map side; "types" sums equal tokens
    first, so that each task hashes a token once (good for skewed streams of modest vocabulary);
    "arrow" keeps one dense table in each task (no N-fold explode; fewest rows at the exchange).
    """
    w = F.col(weight).cast("long") if weight else F.lit(1).cast("long")
    rows = df.where(F.col(tok).isNotNull()).select(F.col(tok).alias("__t"), w.alias("__w"))
    if mode == "arrow":
        if family.fingerprint == "xxhash64":
            raise ValueError("the dense build takes md5 or int fingerprints")
        rows = rows if family.fingerprint == "int" else rows.withColumn("__t", F.col("__t").cast("string"))
        cells = rows.mapInArrow(_dense_build(family), "row int, bucket int, cnt long")
        return cells.groupBy("row", "bucket").agg(F.sum("cnt").alias("cnt"))
    if mode == "types":
        rows = rows.groupBy("__t").agg(F.sum("__w").alias("__w"))
    elif mode != "cells":
        raise ValueError(f"no mode {mode!r}")
    return family.placed(rows, "__t", "__w").groupBy("row", "bucket").agg(F.sum("__w").alias("cnt"))


def merge(*cells: DataFrame) -> DataFrame:
    """The sketch of all streams together: tables of one family add up."""
    return reduce(DataFrame.unionByName, cells).groupBy("row", "bucket").agg(F.sum("cnt").alias("cnt"))


def subtract(cells: DataFrame, gone: DataFrame) -> DataFrame:
    """Takes a part of the stream out again, for windows; counters that reach 0 disappear."""
    return merge(cells, gone.withColumn("cnt", -F.col("cnt"))).where(F.col("cnt") != 0)


def total(cells: DataFrame) -> int:
    """Length of the stream: the sum of any row."""
    return cells.where(F.col("row") == 0).agg(F.coalesce(F.sum("cnt"), F.lit(0))).first()[0]


def dense(cells: DataFrame, family: HashFamily) -> DataFrame:
    """One row (table array<array<bigint>>): row n, bucket j at [n][j]."""
    spark = cells.sparkSession
    grid = spark.range(family.rows * family.buckets).select(
        (F.col("id") / family.buckets).cast("int").alias("row"), (F.col("id") % family.buckets).cast("int").alias("bucket")
    )
    full = grid.join(cells, ["row", "bucket"], "left").select("row", "bucket", F.coalesce("cnt", F.lit(0)).alias("cnt"))
    by_row = full.groupBy("row").agg(F.transform(F.sort_array(F.collect_list(F.struct("bucket", "cnt"))), lambda c: c["cnt"]).alias("c"))
    return by_row.agg(F.transform(F.sort_array(F.collect_list(F.struct("row", "c"))), lambda r: r["c"]).alias("table"))


def observed_counts(cells: DataFrame, queries: DataFrame, tok: str, family: HashFamily, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """queries with counts array<bigint>: the counter of each row that the token falls in."""
    if sketch_bytes(family) <= broadcast_bytes:
        placed = queries.withColumn("__b", family.buckets_of(tok)).crossJoin(F.broadcast(dense(cells, family)))
        counts = F.array(*(F.element_at(F.element_at("table", n + 1), F.col("__b")[n] + 1) for n in range(family.rows)))
        return placed.withColumn("counts", counts).drop("__b", "table")
    tokens = queries.select(tok).distinct()
    placed = tokens.select(F.col(tok).alias("__t"), F.posexplode(family.buckets_of(tok)).alias("row", "bucket"))
    found = placed.join(cells, ["row", "bucket"], "left").groupBy("__t").agg(
        F.transform(F.sort_array(F.collect_list(F.struct("row", F.coalesce("cnt", F.lit(0)).alias("c")))), lambda x: x["c"]).alias("counts")
    )
    return queries.join(found, queries[tok].eqNullSafe(found["__t"])).drop("__t")


def point_query(cells: DataFrame, queries: DataFrame, tok: str, family: HashFamily) -> DataFrame:
    """queries with cm: the smallest counter."""
    return observed_counts(cells, queries, tok, family).withColumn("cm", F.array_min("counts")).drop("counts")


def counter_histogram(cells: DataFrame, family: HashFamily) -> DataFrame:
    """(row, cnt, cells): how many buckets of each row hold each count, empty ones included."""
    some = cells.groupBy("row", "cnt").agg(F.count("*").alias("cells"))
    used = some.groupBy("row").agg(F.sum("cells").alias("used"))
    rows = cells.sparkSession.range(family.rows).select(F.col("id").cast("int").alias("row"))
    none = rows.join(used, "row", "left").select(
        "row", F.lit(0).cast("long").alias("cnt"), (F.lit(family.buckets) - F.coalesce("used", F.lit(0))).cast("long").alias("cells")
    )
    return some.select("row", "cnt", "cells").unionByName(none.where("cells > 0"))


def inner_product(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row (estimate): an upper bound of the sum over tokens of the product of their counts."""
    joined = a.alias("a").join(b.select("row", "bucket", F.col("cnt").alias("other")), ["row", "bucket"])
    per_row = joined.groupBy("row").agg(F.sum(F.col("cnt") * F.col("other")).alias("s"))
    return per_row.agg(F.coalesce(F.min("s"), F.lit(0)).alias("estimate"))


def build_dyadic(df: DataFrame, tok: str, bits: int, family: HashFamily) -> DataFrame:
    """(level, row, bucket, cnt): a sketch of the dyadic interval numbers at each level.  A key outside
    0..2^bits-1 is an error; null keys don't count."""
    if family.fingerprint != "int":
        raise ValueError("dyadic sketches take integer tokens")
    x = F.col(tok).cast("long")
    x = F.when(x.between(0, (1 << bits) - 1), x).otherwise(F.raise_error(F.lit(f"a key lies outside the {bits} bits of the sketch")).cast("long"))
    levels = df.where(F.col(tok).isNotNull()).select(
        F.explode(F.transform(F.sequence(F.lit(0), F.lit(bits)), lambda v: F.struct(v.alias("level"), F.call_function("shiftright", x, v).alias("node")))).alias("s")
    )
    placed = levels.select("s.level", F.posexplode(family.buckets_of(F.col("s.node"))).alias("row", "bucket"))
    return placed.groupBy("level", "row", "bucket").agg(F.count("*").alias("cnt"))


def dyadic_cover(lo: int, hi: int, bits: int) -> list[tuple[int, int]]:
    """(level, node) intervals that make up lo..hi: two at most on each level."""
    if lo < 0 or hi >= 1 << bits:
        raise ValueError(f"the range {lo}..{hi} lies outside {bits} bits")
    out, level = [], 0
    while lo <= hi:
        if lo & 1:
            out.append((level, lo))
            lo += 1
        if not hi & 1:
            out.append((level, hi))
            hi -= 1
        lo, hi, level = lo >> 1, hi >> 1, level + 1
    return out


def range_query(cells: DataFrame, ranges: list[tuple[int, int]], bits: int, family: HashFamily) -> DataFrame:
    """(lo, hi, estimate): the sum of the point queries of each range's cover."""
    parts = [(lo, hi, level, node, n, b) for lo, hi in ranges for level, node in dyadic_cover(lo, hi, bits) for n, b in enumerate(family.values(node))]
    if not parts:
        return cells.sparkSession.createDataFrame([], "lo long, hi long, estimate long")
    asked = cells.sparkSession.createDataFrame(parts, "lo long, hi long, level int, node long, row int, bucket int")
    found = asked.join(cells, ["level", "row", "bucket"], "left").groupBy("lo", "hi", "level", "node").agg(F.min(F.coalesce("cnt", F.lit(0))).alias("c"))
    return found.groupBy("lo", "hi").agg(F.sum("c").alias("estimate"))


def build_conservative(df: DataFrame, tok: str, order: list[str], family: HashFamily, shards: int = 1) -> DataFrame:
    """Conservative update: an arrival raises only the smallest of its counters.

    The result depends on the order, so each shard (by a hash of the order columns) streams through one
    task in that order, which holds a dense table and one batch of arrivals; the tables add up, and the
    sum stays an upper bound.  One shard is the sequential sketch itself.  Null tokens don't count.
    """
    names = [f"__o{n}" for n in range(len(order))]
    hi, lo = family.limbs(F.col(tok))
    rows = df.where(F.col(tok).isNotNull()).select(
        F.pmod(F.xxhash64(*order), F.lit(shards)).cast("int").alias("shard"), *[F.col(c).alias(n) for c, n in zip(order, names, strict=True)],
        F.shiftleft(hi, 31).bitwiseOR(lo).alias("x"),  # both limbs: a row at the exchange stays small
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = [0] * (family.rows * family.buckets)
        for batch in batches:
            x = batch.column(0).to_numpy(zero_copy_only=False)
            high, low = x >> 31, x & P
            places = [((a1 * high % P + a2 * low % P + c) % P % family.buckets + n * family.buckets).tolist() for n, (a1, a2, c) in enumerate(family.coefficients)]
            for at in zip(*places, strict=True):
                new = min([table[j] for j in at]) + 1
                for j in at:
                    if table[j] < new:
                        table[j] = new
        counts = np.array(table, np.int64).reshape(family.rows, family.buckets)
        row, bucket = np.nonzero(counts)
        yield pa.RecordBatch.from_arrays(
            [pa.array(row.astype(np.int32)), pa.array(bucket.astype(np.int32)), pa.array(counts[row, bucket])], ["row", "bucket", "cnt"]
        )

    sorted_ = rows.repartitionById(shards, F.col("shard")).sortWithinPartitions(*names).select("x")  # a partition is a shard
    return sorted_.mapInArrow(run, "row int, bucket int, cnt long").groupBy("row", "bucket").agg(F.sum("cnt").alias("cnt"))


def prequential_counts(df: DataFrame, tok: str, order: list[str], family: HashFamily, block: Column | None = None) -> DataFrame:
    """Each arrival with counts: what its counters held before it, in the given order.

    Two levels: order is cut into blocks; a cell's count is the sum of its earlier blocks, a window
    over few rows for each cell, plus its running count within the block.  A very frequent token
    fills the windows of one block only, never one window with all its arrivals.  block, a column that
    rises with the order, defaults to one block.
    """
    keys = [F.col(c) for c in order]
    base = df.where(F.col(tok).isNotNull()).withColumn("__block", block if block is not None else F.lit(0)).withColumn("__b", family.buckets_of(tok))
    placed = base.select("*", F.posexplode("__b").alias("row", "bucket"))
    within = F.count("*").over(Window.partitionBy("__block", "row", "bucket").orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1))
    per_block = placed.groupBy("__block", "row", "bucket").agg(F.count("*").alias("n"))
    earlier = per_block.select(
        "__block", "row", "bucket",
        F.coalesce(F.sum("n").over(Window.partitionBy("row", "bucket").orderBy("__block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"),
    )
    counted = placed.withColumn("within", within).join(earlier, ["__block", "row", "bucket"]).withColumn("c", F.col("within") + F.col("before"))
    kept = [c for c in df.columns]
    return counted.groupBy(*kept).agg(F.transform(F.sort_array(F.collect_list(F.struct("row", "c"))), lambda x: x["c"]).alias("counts"))


# Storage ---------------------------------------------------------------------------------------------
def metadata(family: HashFamily, m: int) -> dict:
    return {"rows": family.rows, "buckets": family.buckets, "seed": family.seed, "fingerprint": family.fingerprint, "total": int(m)}


def to_bytes(cells: DataFrame, family: HashFamily) -> bytes:
    """A table of bounded size as bytes: a header line of JSON, then counters as 64-bit integers."""
    if sketch_bytes(family) > BROADCAST_BYTES:
        raise ValueError("the table is too large for the driver; use save")
    table = np.zeros((family.rows, family.buckets), "<i8")
    for r in cells.collect():
        table[r["row"], r["bucket"]] = r["cnt"]
    return json.dumps(metadata(family, table[0].sum())).encode() + b"\n" + table.tobytes()


def from_bytes(spark: SparkSession, raw: bytes) -> tuple[DataFrame, HashFamily]:
    head, _, body = raw.partition(b"\n")
    meta = json.loads(head)
    family = HashFamily(meta["rows"], meta["buckets"], meta["seed"], meta["fingerprint"])
    table = np.frombuffer(body, "<i8").reshape(family.rows, family.buckets)
    row, bucket = np.nonzero(table)
    cells = list(zip(row.tolist(), bucket.tolist(), table[row, bucket].tolist(), strict=True))
    return spark.createDataFrame(cells, "row int, bucket int, cnt long"), family


def save(cells: DataFrame, family: HashFamily, path: str) -> None:
    """Cells with the family's parameters in columns, as Parquet."""
    out = cells
    for k, v in metadata(family, total(cells)).items():
        out = out.withColumn(k if k != "rows" else "n_rows", F.lit(v))
    out.write.mode("overwrite").parquet(path)


def load(spark: SparkSession, path: str, family: HashFamily | None = None) -> tuple[DataFrame, HashFamily]:
    """Cells and their family; refuses a table of another family than the one given."""
    df = spark.read.parquet(path)
    r = df.select("n_rows", "buckets", "seed", "fingerprint").first()
    found = HashFamily(r[0], r[1], r[2], r[3])
    if family is not None and family != found:
        raise ValueError("the stored sketch is of another hash family")
    return df.select("row", "bucket", "cnt"), found
