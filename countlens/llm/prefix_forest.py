"""Nearest neighbours by a forest of hash-prefix trees.

A tree gives each vector a string of symbols.  A symbol is the corner of a randomly turned cross-polytope
nearest to the vector: the number and sign of its largest turned coordinate.  A tree is kept as the
sorted array of those strings, so that the vectors under a prefix are a range of it.  A query descends
each tree to the longest prefix of its own string that anything matches.  Then all trees are ascended
together: the prefixes beside the query's own path come in the order of how much further their corners
lie from the query, whichever tree they belong to, then shorter prefixes in the same order, until the
ranges hold as many entries as asked for.  Candidates are scored exactly.

The number of entries asked for grows slower than the number of vectors.  Inner products become angles
by one more coordinate, which brings all vectors to the same length and is zero in queries.

Vectors are dealt into shards of bounded size and queries into blocks; each pair of a block and a
shard is one task's work, and the best of all shards are merged.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import table, written

NEAREST = 20
TREES = 96
#: Symbols of a string: the ascent starts at strings of all symbols and prefixes of one symbol less.
SYMBOLS = 3
#: Corners beside the nearest that the ascent tries for each of the first two symbols.
CORNERS = 6
#: Coordinates of a cross-polytope, at most.
TURNED = 64
#: Candidates gathered for a query from all trees and shards: FACTOR * vectors ** GROWTH.
FACTOR, GROWTH = 3.0, 0.66
SHARD_ROWS = 50_000
BLOCK_QUERIES = 100_000
#: Queries that a task looks up at once.
AT_ONCE = 256
SCHEMA = "query_id long, vec_id long, score double"


class Forest:
    """Trees over the rows of x, whose lengths reach top at most (the longest of x if not given)."""

    def __init__(self, x: np.ndarray, trees: int = TREES, symbols: int = SYMBOLS, seed: int = 5, top: float | None = None):
        self.x, self.symbols = x, symbols
        long = np.einsum("ij,ij->i", x, x)
        top2 = max(float(long.max()), (top or 0.0) ** 2)
        scale = 1 / np.sqrt(top2)
        lifted = np.c_[x, np.sqrt(np.maximum(top2 - long, 0))].astype(np.float32) * np.float32(scale)
        rng = np.random.default_rng(seed)
        dim = lifted.shape[1]
        self.width = min(dim, TURNED)
        draw = lambda: np.linalg.qr(rng.standard_normal((dim, self.width)))[0].astype(np.float32)
        self.turns = [[draw() for _ in range(symbols)] for _ in range(trees)]
        self.order, self.keys = [], []
        for turns in self.turns:
            key = np.zeros(len(x), np.int64)
            for turn in turns:
                key = key * (2 * self.width) + self._corners(lifted @ turn, 1)[0][:, 0]
            order = np.argsort(key, kind="stable")
            self.order.append(order.astype(np.int32))
            self.keys.append(key[order])

    def _corners(self, turned: np.ndarray, many: int) -> tuple[np.ndarray, np.ndarray]:
        """Numbers of the nearest corners, nearest first, and how much further than the first each lies."""
        if many == 1:
            best = np.argmax(np.abs(turned), 1)
            return (2 * best + (turned[np.arange(len(turned)), best] > 0))[:, None], np.zeros((len(turned), 1), np.float32)
        both = np.stack([-turned, turned], 2).reshape(len(turned), -1)
        near = np.argsort(-both, 1, kind="stable")[:, :many]
        reach = np.take_along_axis(both, near, 1)
        return near, reach[:, :1] - reach

    def _range(self, tree: int, prefix: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
        rest = (2 * self.width) ** (self.symbols - length)
        return np.searchsorted(self.keys[tree], prefix * rest), np.searchsorted(self.keys[tree], (prefix + 1) * rest)

    def candidates(self, q: np.ndarray, wanted: int) -> Iterator[np.ndarray]:
        """For each query, the numbers of the vectors that its ascent has met."""
        for at in range(0, len(q), AT_ONCE):
            yield from self._some(q[at : at + AT_ONCE], wanted)

    def _some(self, q: np.ndarray, wanted: int) -> Iterator[np.ndarray]:
        length = np.linalg.norm(q, axis=1, keepdims=True)
        lifted = np.c_[q / np.where(length > 0, length, 1), np.zeros(len(q))].astype(np.float32)
        many, base = min(CORNERS, 2 * self.width), 2 * self.width
        trees: list[np.ndarray] = []
        far: list[np.ndarray] = []
        lows: list[np.ndarray] = []
        highs: list[np.ndarray] = []
        for t, turns in enumerate(self.turns):
            corners, gaps = zip(*(self._corners(lifted @ turn, many if s < 2 else 1) for s, turn in enumerate(turns)), strict=True)
            own = corners[0][:, :1]
            steps = []  # (prefix, its length, how far): the own path, longest first, then what lies beside it
            for s in range(1, self.symbols):
                own = own * base + corners[s][:, :1]
                steps.append((own, s + 1, np.full(own.shape, -1.0 - s, np.float32)))
            if self.symbols > 1:
                pair = (corners[0][:, :, None] * base + corners[1][:, None, :]).reshape(len(q), -1)
                steps.append((pair, 2, (gaps[0][:, :, None] + gaps[1][:, None, :]).reshape(len(q), -1)))
            steps.append((corners[0], 1, 10.0 + gaps[0]))
            for prefix, n, gap in steps:
                lo, hi = self._range(t, prefix, n)
                lows.append(lo), highs.append(hi), far.append(gap), trees.append(np.full(prefix.shape[1], t))
        lo, hi, gap, tree = np.concatenate(lows, 1), np.concatenate(highs, 1), np.concatenate(far, 1), np.concatenate(trees)
        for k in range(len(q)):
            some = np.flatnonzero(hi[k] > lo[k])
            some = some[np.argsort(gap[k, some], kind="stable")]
            held = np.r_[0, np.cumsum(hi[k, some] - lo[k, some])]
            seen, have, done = np.zeros(len(self.x), bool), 0, 0
            while have < wanted and done < len(some):
                upto = min(len(some), int(np.searchsorted(held, held[done] + wanted - have)))
                for n in some[done:upto]:
                    seen[self.order[tree[n]][lo[k, n] : hi[k, n]]] = True
                have, done = int(seen.sum()), upto
            yield np.flatnonzero(seen) if have >= wanted else np.arange(len(self.x))  # the roots


def _search(nearest: int, wanted: int, top: float):
    def run(index: pa.Table, queries: pa.Table) -> pa.Table:
        out: list[list] = [[], [], []]
        if index.num_rows and queries.num_rows:

            def matrix(t):
                flat = t.column("v").combine_chunks()
                return flat.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(t.num_rows, -1)

            ids = index.column("vec_id").to_numpy()
            order = np.argsort(ids, kind="stable")
            ids, x = ids[order], matrix(index)[order]
            qids, q = queries.column("vec_id").to_numpy(), matrix(queries)
            # Equal vectors are one entry of the trees; their smallest ids are all that an answer can hold.
            _, first, group = np.unique(x, axis=0, return_index=True, return_inverse=True)
            group = group.reshape(-1)
            by = np.argsort(group, kind="stable")
            starts = np.searchsorted(group[by], np.arange(len(first)))
            ends = np.r_[starts[1:], len(by)]
            forest = Forest(x[first], top=top)
            for k, cand in enumerate(forest.candidates(q, wanted)):
                s = forest.x[cand] @ q[k]
                if len(s) > nearest + 1:
                    kth = np.partition(s, len(s) - nearest - 1)[len(s) - nearest - 1]
                    keep = s >= kth - 1e-9
                    cand, s = cand[keep], s[keep]
                hits = [
                    (-v, i)
                    for c, v in zip(cand.tolist(), s.tolist(), strict=True)
                    for i in ids[by[starts[c] : min(ends[c], starts[c] + nearest + 1)]].tolist()
                    if i != qids[k]
                ]
                for v, i in sorted(hits)[:nearest]:
                    out[0].append(int(qids[k]))
                    out[1].append(i)
                    out[2].append(-v)
        return pa.table({"query_id": pa.array(out[0], pa.int64()), "vec_id": pa.array(out[1], pa.int64()), "score": pa.array(out[2], pa.float64())})

    return run


def nearest(
    vectors: DataFrame, is_query, id_col: str = "vec_id", vec_col: str = "embedding", k: int = NEAREST,
    factor: float = FACTOR, growth: float = GROWTH, shard_rows: int = SHARD_ROWS, block_queries: int = BLOCK_QUERIES,
) -> DataFrame:
    """(query_id, rank, vec_id, score): the k candidates of largest inner product found for each query.

    is_query is a predicate on the id.  factor * (number of vectors) ** growth candidates are gathered
    for a query, in equal parts from all shards.  Null ids, and vectors that are null, empty,
    zero or hold null or non-finite components take no part; vectors of different lengths are not
    compared.  Ties go to the smaller id.  Rows that repeat an id and its vector count once; an id with
    different vectors is searched and found by each of them, and its best score counts.  Other columns
    are not looked at.  An empty table gives an empty result.  Memory of a task is bounded by a shard and
    a block, whatever the number of rows.
    """
    v = F.col("v")
    fine = F.forall(v, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < float("inf"))) & F.exists(v, lambda e: e != 0)
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("v"))
    rows = rows.where(F.col("vec_id").isNotNull() & v.isNotNull()).where(F.size("v") > 0).where(fine)
    rows = written(rows.groupBy("vec_id", "v").agg(F.size(F.first("v")).alias("dim")), "vectors")
    length = F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, e: s + e * e))
    count, asked, top = rows.agg(
        F.count("*"), F.coalesce(F.sum(is_query(F.col("vec_id")).cast("int")), F.lit(0)), F.coalesce(F.max(length), F.lit(0.0))
    ).first()
    shards, blocks = max(1, -(-count // shard_rows)), max(1, -(-asked // block_queries))
    wanted = max(k + 1, int(factor * count**growth / shards))
    deal = F.xxhash64("vec_id")
    each = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    index = rows.withColumn("shard", F.pmod(deal, F.lit(shards)).cast("int")).withColumn("block", each(blocks))
    queries = rows.where(is_query(F.col("vec_id"))).withColumn("block", F.pmod(deal, F.lit(blocks)).cast("int")).withColumn("shard", each(shards))
    keys = ["dim", "shard", "block"]
    found = index.groupBy(*keys).cogroup(queries.groupBy(*keys)).applyInArrow(_search(k, wanted, top), SCHEMA)
    found = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op3_nearest_vectors(spark, sf_dir: str) -> DataFrame:
    return nearest(table(spark, sf_dir, "embeddings"), lambda i: i % 20 == 0)
