"""SimHash fingerprints and an exact self-join within a few differing bits by binary tries.

Distinct fingerprints are placed by blocks of their bits: with b blocks and an error budget of e, two
linked fingerprints agree on b - e blocks at least, so each choice of b - e blocks is a forest of
tries whose root is the value on the chosen blocks.  A trie is kept as its sorted leaves; a node is a
range of them.  The self-join starts from each root paired with itself and goes down level by level,
a pair of nodes giving the pairs of their children; the differing bits of the two paths are summed,
and a pair whose sum passes the budget is dropped with all below it.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table, text_or_empty, without_rows, written
from .components import components

BITS = 64
SHINGLE = 3
BUDGET = 2
BLOCKS = 6
#: Pairs of nodes that a task holds at once; beyond it the front is worked off in parts.
FRONT = 1 << 19

_LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))


def words_of(text: str) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(_LOWER).split()


def fingerprint(words: list[bytes], size: int = SHINGLE) -> int:
    """64 bits, each set where over half of the shingles' XXH64 values (seed 42) have it set."""
    import xxhash

    if not words:
        return 0
    if len(words) < size:
        shingles = [b" ".join(words)]
    else:
        shingles = list(map(b" ".join, zip(*(words[i:] for i in range(size)), strict=False)))
    counts = np.zeros(BITS, np.int64)
    h = xxhash.xxh64_intdigest
    for at in range(0, len(shingles), 1 << 16):
        part = shingles[at : at + (1 << 16)]
        values = np.fromiter((h(s, 42) for s in part), np.uint64, len(part))
        counts += np.unpackbits(values.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > len(shingles)).tobytes(), "big")


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", sizes: tuple[int, ...] = (SHINGLE,)) -> DataFrame:
    """(doc_id, th, fp, ...): a hash of the text, and the 64 bits as a signed long for each size of shingles
    (fp, then fp2, ...).  Null and empty texts have 0."""
    names = [f"fp{n or ''}" for n in (0, *range(2, len(sizes) + 1))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            split = [words_of(t) for t in b.column(1).to_pylist()]
            fps = [pa.array([_signed(fingerprint(w, size)) for w in split], pa.int64()) for size in sizes]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), *fps], ["doc_id", "th", *names])

    text = text_or_empty(text_col)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("th"))
    return rows.mapInArrow(run, "doc_id long, th long" + "".join(f", {n} long" for n in names))


def block_edges(blocks: int) -> list[tuple[int, int]]:
    """(lowest bit, width) of each block."""
    cuts = [BITS * n // blocks for n in range(blocks + 1)]
    return [(lo, hi - lo) for lo, hi in zip(cuts, cuts[1:], strict=False)]


def _layouts(blocks: int, budget: int) -> list[tuple[list[tuple[int, int]], list[tuple[int, int]]]]:
    """For each choice of shared blocks: those blocks, and the rest."""
    edges = block_edges(blocks)
    out = []
    for chosen in itertools.combinations(range(blocks), blocks - budget):
        out.append(([edges[c] for c in chosen], [edges[c] for c in range(blocks) if c not in chosen]))
    return out


def _gather(fp: np.ndarray, parts: list[tuple[int, int]]) -> np.ndarray:
    """Numbers made of the given bit blocks of fp, first block highest."""
    out = np.zeros(len(fp), np.uint64)
    for lo, width in parts:
        out = out << np.uint64(width) | (fp >> np.uint64(lo) & np.uint64((1 << width) - 1))
    return out


def _place(layouts, key_bits: int, columns: list[str]):
    """Each fingerprint under its bucket in every layout: (bucket, rest, rep, ...)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fp = b.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            for n, (shared, rest) in enumerate(layouts):
                bucket = (_gather(fp, shared) | np.uint64(n << key_bits)).view(np.int64)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(bucket), pa.array(_gather(fp, rest).view(np.int64)), *b.columns[1:]], columns
                )

    return run


def trie_pairs(bucket: np.ndarray, rest: np.ndarray, bits: int, budget: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Positions of all pairs in the same bucket whose rests differ in budget bits at most.

    bucket is ascending, and rest is ascending within it.  Yields arrays of pairs, a part at a time.
    """
    key = bucket.astype(np.int64) << bits | rest.astype(np.int64)
    starts = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]]) if len(bucket) else np.zeros(0, np.int64)
    ends = np.r_[starts[1:], len(bucket)] if len(starts) else starts
    many = ends - starts > 1
    s, e = starts[many], ends[many]
    stack = [(bits, s, e, s, e, np.zeros(len(s), np.int8)) for s, e in ((s, e),) if len(s)]
    while stack:
        level, alo, ahi, blo, bhi, diff = stack.pop()
        if len(alo) > FRONT:
            half = len(alo) // 2
            stack.append((level, *(x[half:] for x in (alo, ahi, blo, bhi, diff))))
            stack.append((level, *(x[:half] for x in (alo, ahi, blo, bhi, diff))))
            continue
        if level == 0:
            yield from _leaves(alo, ahi, blo, bhi)
            continue
        bit = level - 1

        def middle(lo):
            return np.searchsorted(key, (key[lo] >> level << level) | np.int64(1 << bit))

        am, bm = np.minimum(middle(alo), ahi), np.minimum(middle(blo), bhi)
        same = (alo == blo) & (ahi == bhi)
        out = []
        for x0, x1, y0, y1, more, mirrored in (
            (alo, am, blo, bm, 0, False),
            (am, ahi, bm, bhi, 0, False),
            (alo, am, bm, bhi, 1, False),
            (am, ahi, blo, bm, 1, True),  # of a node with itself this is the same pair again
        ):
            left = diff + np.int8(more)
            keep = (x1 > x0) & (y1 > y0) & (left <= budget)
            keep &= ~((x0 == y0) & (x1 == y1) & (x1 - x0 == 1))
            if mirrored:
                keep &= ~same
            if keep.any():
                out.append((x0[keep], x1[keep], y0[keep], y1[keep], left[keep]))
        if out:
            stack.append((bit, *(np.concatenate(c) for c in zip(*out, strict=True))))


def _leaves(alo, ahi, blo, bhi):
    """Leaves hold equal keys; with distinct fingerprints each has one."""
    single = (ahi - alo == 1) & (bhi - blo == 1)
    if single.any():
        yield alo[single], blo[single]
    for a0, a1, b0, b1 in zip(*(x[~single].tolist() for x in (alo, ahi, blo, bhi)), strict=True):
        for n in range(a0, a1):
            others = np.arange(max(b0, n + 1) if (a0, a1) == (b0, b1) else b0, b1)
            if len(others):
                yield np.full(len(others), n), others


class _Forest:
    """Joins positions and tells which joins were new: a spanning forest of all links met."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def top(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def new(self, a: np.ndarray, b: np.ndarray) -> list[tuple[int, int]]:
        out = []
        for x, y in zip(a.tolist(), b.tolist(), strict=True):
            p, q = self.top(x), self.top(y)
            if p != q:
                self.up[max(p, q)] = min(p, q)
                out.append((x, y))
        return out


def _join(bits: int, budget: int, guard: int | None):
    """Rows sorted by (bucket, rest) -> links that span each bucket's linked groups.  Batches are cut
    only between buckets; a bucket's size is bounded by the bits that are left to it."""

    def work(bucket, rest, rep, *second):
        dense = np.cumsum(np.r_[False, bucket[1:] != bucket[:-1]])
        forest, a, b = _Forest(len(rep)), [], []
        for x, y in trie_pairs(dense, rest, bits, budget):
            if second:
                close = np.bitwise_count(second[0][x] ^ second[0][y]) <= guard
                x, y = x[close], y[close]
            for p, q in forest.new(x, y):
                a.append(rep[p])
                b.append(rep[q])
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(tuple(c.to_numpy(zero_copy_only=False) for c in batch.columns))
            if sum(len(h[0]) for h in held) < 1 << 16:
                continue
            cols = tuple(np.concatenate(c) for c in zip(*held, strict=True))
            last = np.flatnonzero(cols[0][1:] != cols[0][:-1])
            if len(last):
                end = int(last[-1]) + 1
                yield work(*(c[:end] for c in cols))
                held = [tuple(c[end:] for c in cols)]
            else:
                held = [cols]
        if held:
            yield work(*(np.concatenate(c) for c in zip(*held, strict=True)))

    return run


def trie_links(distinct: DataFrame, budget: int = BUDGET, blocks: int = BLOCKS, guard: int | None = None) -> DataFrame:
    """Links (a, b) between rep ids of distinct fingerprints (fp, rep) that differ in budget bits at
    most; with a guard, their second fingerprints fp2 must differ in guard bits at most too.  Within a
    bucket only links that join two groups not joined before are kept, so the result is linear in the
    input; its components are those of all links."""
    layouts = _layouts(blocks, budget)
    key_bits = max(sum(w for _, w in k) for k, _ in layouts)
    rest_bits = max(sum(w for _, w in r) for _, r in layouts)
    if key_bits + len(layouts).bit_length() > 63 or rest_bits > 44:
        raise ValueError("blocks and budget leave no room for keys")
    second = ["fp2"] if guard is not None else []
    columns = ["bucket", "rest", "rep", *second]
    rows = distinct.select("fp", "rep", *second).mapInArrow(
        _place(layouts, key_bits, columns), ", ".join(f"{c} long" for c in columns)
    )
    return (
        rows.repartition("bucket")
        .sortWithinPartitions("bucket", "rest")
        .mapInArrow(_join(rest_bits, budget, guard), "a long, b long")
    )


def _grouped(docs: DataFrame, id_col: str, text_col: str, budget: int, blocks: int, size: int, guard: tuple[int, int] | None) -> DataFrame:
    """(doc_id, th, fp, component_id) of every row."""
    sizes, keys = ((size, guard[0]), ["fp", "fp2"]) if guard else ((size,), ["fp"])
    prints = written(fingerprints(docs, id_col, text_col, sizes), "fingerprints")
    distinct = written(prints.groupBy(*keys).agg(F.min("doc_id").alias("rep")), "distinct-fingerprints")
    links = trie_links(distinct.where("rep is not null"), budget, blocks, guard[1] if guard else None)
    found = components(links)
    of_print = distinct.join(found.withColumnRenamed("node", "rep"), "rep", "left").select(
        *keys, F.coalesce("component", "rep").alias("component_id")
    )
    return prints.join(of_print, keys).select("doc_id", "th", "fp", "component_id")


def near_groups(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", budget: int = BUDGET, blocks: int = BLOCKS,
    size: int = SHINGLE, guard: tuple[int, int] | None = None,
) -> DataFrame:
    """(doc_id, fingerprint, component_id) of every row.

    component_id is the smallest id reachable over links.  guard, if given, is a second size of
    shingles and the bits that the fingerprints of that size may differ in: with a large budget it
    keeps chance links out, whose number grows with the square of the corpus.  Equal fingerprints
    collapse before the join, by a minimum with map-side combination, so copies cost one row from each
    task.  Null and empty texts share fingerprint 0; rows with a null id get a fingerprint and the
    component of their group (null where a group has no id at all); repeated rows stay; an id with
    several texts links their groups; an empty table gives an empty result; other columns are ignored.
    """
    return _grouped(docs, id_col, text_col, budget, blocks, size, guard).select(
        F.col("doc_id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id"
    )


def one_of_each(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", budget: int = BUDGET, blocks: int = BLOCKS,
    size: int = SHINGLE, guard: tuple[int, int] | None = None,
) -> DataFrame:
    """docs without the documents whose group has a smaller one, in the order (id, hash of the text): one
    document of each group stays, with all its columns.  Rows that repeat an id and its text stay or go
    together, rows with the same id and different texts are told apart; rows with a null id stay."""
    groups = _grouped(docs, id_col, text_col, budget, blocks, size, guard).where("doc_id is not null")
    place = F.struct("doc_id", "th")
    stays = groups.groupBy("component_id").agg(F.min(place).alias("stays"))
    gone = groups.join(stays, "component_id").where(place != F.col("stays")).select("doc_id", "th").distinct()
    return without_rows(docs, gone, id_col, text_col)


def op6_simhash_near_dups(spark, sf_dir: str) -> DataFrame:
    return near_groups(table(spark, sf_dir, "documents"))
