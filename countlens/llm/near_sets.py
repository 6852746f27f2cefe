"""Groups of documents linked by a Jaccard similarity of their word shingles, exactly.

Two documents are linked if the sets of their shingles (64-bit hashes) have a similarity of SHARE at
least; groups are the components of all links.  Under any one order of shingles, the first
n - ceil(SHARE n) + 1 of a set of n meet those of every set that it is linked with, so documents that
share such a shingle are all the candidates there are.  Rare shingles come first, by the counters of
one row of hashed buckets: the order needs no exact frequencies.

Pairs within a large group are not all compared.  First each document is compared with one document of
each bucket and with its links by fingerprints; then only pairs of a bucket that are in different
groups so far.  Each set has a bitmap of the parities of its hashed shingles: two bitmaps differ in no
more bits than the sets have different shingles, so pairs whose bitmaps differ in more than SHARE
allows are passed over.  No pair is left out that could still join two groups.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sliced, text_or_empty, without_rows, written
from .components import components
from .simhash import _signed, fingerprint, trie_links, words_of

SIZE = 5
#: The least similarity of a link, as a fraction.
SHARE = (4, 5)
BUCKETS = 1 << 20
#: Up to this many candidates are broadcast to fetch their texts.
FEW = 200_000
#: Pairs in a batch of output.
PAIRS = 1 << 16
#: Bits of a set's bitmap of parities.
PARITIES = 1 << 10

_POWERS = np.array([pow(0x9E3779B97F4A7C15, n + 1, 1 << 64) for n in range(64)], np.uint64)


def shingles(words: list[bytes], size: int = SIZE) -> np.ndarray:
    """Distinct hashes of the runs of size words, ascending; a shorter text is one run of its own."""
    import xxhash

    h = np.fromiter(map(xxhash.xxh64_intdigest, words), np.uint64, len(words))
    size = min(size, len(h)) or 1
    n = max(len(h) - size + 1, 0)
    out = np.full(n, size, np.uint64)
    for k in range(size if n else 0):
        out += h[k : k + n] * _POWERS[k]
    for shift, times in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        out = (out ^ out >> np.uint64(shift)) * np.uint64(times)
    return np.unique(out ^ out >> np.uint64(31))


def parities(s: np.ndarray) -> bytes:
    odd = np.bincount((s >> np.uint64(40) & np.uint64(PARITIES - 1)).astype(np.int64), minlength=PARITIES) & 1
    return np.packbits(odd.astype(bool)).tobytes()


def similar(common: int, a: int, b: int) -> bool:
    return SHARE[1] * common >= SHARE[0] * (a + b - common)


def _key(words: list[bytes]) -> int:
    import xxhash

    return _signed(xxhash.xxh3_64_intdigest(b" ".join(words)))


def _bucket(s: np.ndarray) -> np.ndarray:
    return (s & np.uint64(BUCKETS - 1)).astype(np.int64)


def _prints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in sliced(batches):
        split = [words_of(t) for t in b.column(1).to_pylist()]
        keys, fps = pa.array(map(_key, split), pa.int64()), pa.array((_signed(fingerprint(w, SIZE)) for w in split), pa.int64())
        bits = pa.array((parities(shingles(w)) for w in split), pa.binary())
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), keys, fps, bits], ["doc_id", "th", "k", "fp", "bits"])


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    table = np.zeros(BUCKETS, np.int64)
    for b in sliced(batches):
        found = [_bucket(shingles(words_of(t))) for t in b.column(1).to_pylist()]
        if found:
            table += np.bincount(np.concatenate(found), minlength=BUCKETS)
    at = np.flatnonzero(table)
    for n in range(0, len(at), PAIRS):
        part = at[n : n + PAIRS]
        yield pa.RecordBatch.from_arrays([pa.array(part), pa.array(table[part])], ["bucket", "n"])


def _prefixes(table):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, met = table.value, set()  # a task gives each text once, however many copies it reads
        for b in sliced(batches):
            token, key, size, pos = [], [], [], []
            for t in b.column(1).to_pylist():
                k = _key(w := words_of(t))
                s = shingles(w) if k not in met else ()
                met.add(k)
                n = len(s)
                if not n:
                    continue
                s = s[np.lexsort((s, counts[_bucket(s)]))][: n + (-SHARE[0] * n // SHARE[1]) + 1]
                token.append(s.view(np.int64))
                key.append(np.full(len(s), k))
                size.append(np.full(len(s), n))
                pos.append(np.arange(len(s)))
            if token:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in (token, key, size, pos)], ["token", "k", "n", "pos"])

    return run


def _whole_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[list[np.ndarray]]:
    """Columns of sorted rows, cut only between values of the first."""
    held: list[list[np.ndarray]] = []
    for b in batches:
        if not b.num_rows:
            continue
        held.append([c.to_numpy(zero_copy_only=False) for c in b.columns])
        if held[-1][0][-1] == held[0][0][0]:
            continue
        cols = [np.concatenate(c) for c in zip(*held, strict=True)]
        end = int(np.flatnonzero(cols[0][1:] != cols[0][:-1])[-1]) + 1
        yield [c[:end] for c in cols]
        held = [[c[end:] for c in cols]]
    if held:
        yield [np.concatenate(c) for c in zip(*held, strict=True)]


def _shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (token, k) -> distinct rows of buckets with two texts or more, with the bucket's
    first text and whether the two are to be compared."""
    for token, k, n, pos in _whole_buckets(batches):
        new = np.r_[True, (token[1:] != token[:-1]) | (k[1:] != k[:-1])]
        token, k, n, pos = (c[new] for c in (token, k, n, pos))
        starts = np.flatnonzero(np.r_[True, token[1:] != token[:-1]])
        many = np.diff(np.r_[starts, len(token)])
        first, keep = np.repeat(starts, many), np.repeat(many > 1, many)
        ask = (k != k[first]) & _possible(n, pos, n[first], pos[first])
        yield pa.RecordBatch.from_arrays([pa.array(c[keep]) for c in (token, k, n, pos, k[first], ask)], ["token", "k", "n", "pos", "hub", "ask"])


def _possible(n, pos, n2, pos2):
    """Whether sets of n and n2 that share the shingles at these places can be similar: what they share
    is at most what stands from there on, and what stands before in the smaller prefix."""
    least = SHARE[0] * (n + n2)  # common >= SHARE / (1 + SHARE) of the sizes' sum
    return np.minimum(n - np.maximum(pos - pos2, 0), n2 - np.maximum(pos2 - pos, 0)) * (SHARE[0] + SHARE[1]) >= least


def _between(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by token -> pairs of a bucket's texts that are in different groups, not yet compared, and
    not too far apart by their bitmaps.  Rows of the bucket's largest group are not compared with each other."""
    out, held = [], 0
    pack = lambda: pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], ["a", "b"])
    for token, k, n, pos, hub, group, bits in _whole_buckets(batches):
        bits = np.frombuffer(b"".join(bits), np.uint64).reshape(len(k), -1)
        starts = np.flatnonzero(np.r_[True, token[1:] != token[:-1]])
        for lo, hi in zip(starts.tolist(), [*starts[1:].tolist(), len(token)], strict=True):
            kinds, kind, many = np.unique(group[lo:hi], return_inverse=True, return_counts=True)
            if len(kinds) == 1:
                continue
            rows = lo + np.argsort(kind == np.argmax(many), kind="stable")  # the largest group last
            for at, i in enumerate(rows[: hi - lo - many.max()]):
                if k[i] == hub[i]:
                    continue
                j = rows[at + 1 :]
                j = j[(group[j] != group[i]) & (k[j] != hub[i])]
                j = j[_possible(n[i], pos[i], n[j], pos[j])]
                apart = np.bitwise_count(bits[j] ^ bits[i]).sum(1, dtype=np.int64)
                other = k[j[apart * (SHARE[0] + SHARE[1]) <= (SHARE[1] - SHARE[0]) * (n[i] + n[j])]]
                if len(other):
                    out.append((np.minimum(other, k[i]), np.maximum(other, k[i])))
                    held += len(other)
                    if held > PAIRS:
                        yield pack()
                        out, held = [], 0
    if out:
        yield pack()


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in sliced(batches):
        yield pa.RecordBatch.from_arrays([b.column(0), pa.array([shingles(words_of(t)).tobytes() for t in b.column(1).to_pylist()], pa.binary())], ["k", "s"])


def _keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in sliced(batches):
        yield pa.RecordBatch.from_arrays([pa.array((_key(words_of(t)) for t in b.column(1).to_pylist()), pa.int64()), b.column(1)], ["k", "text"])


def _confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        x, y = ([np.frombuffer(s, np.uint64) for s in b.column(c).to_pylist()] for c in (2, 3))
        ok = [similar(len(np.intersect1d(p, q, assume_unique=True)), len(p), len(q)) for p, q in zip(x, y, strict=True)]
        yield b.select(["a", "b"]).filter(pa.array(ok, pa.bool_()))


def confirmed(pairs: DataFrame, rows: DataFrame) -> DataFrame:
    """The pairs (a, b) of text keys whose sets are similar enough.  rows: (doc_id, text)."""
    pairs = written(pairs.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "candidates")
    keys = written(pairs.select(F.explode(F.array("a", "b")).alias("k")).distinct(), "candidate-keys")
    texts = rows.mapInArrow(_keyed, "k long, text string")
    found = texts.join(F.broadcast(keys) if keys.count() <= FEW else keys, "k", "left_semi").groupBy("k").agg(F.min("text").alias("text"))
    sets = written(found.mapInArrow(_sets, "k long, s binary"), "candidate-sets")
    with_a = pairs.join(sets.select(F.col("k").alias("a"), F.col("s").alias("x")), "a")
    both = with_a.join(sets.select(F.col("k").alias("b"), F.col("s").alias("y")), "b").select("a", "b", "x", "y")
    return written(both.mapInArrow(_confirm, "a long, b long"), "links")


def group_keys(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(doc_id, th, k, fp) of every row, th being a hash of its text and k standing for its sequence of words,
    and (node, component) of the keys that have links.  Texts with equal words share a key; null and
    empty texts are equal."""
    spark = docs.sparkSession
    text = text_or_empty(text_col)
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text.alias("text"))
    prints = written(rows.withColumn("th", F.xxhash64("text")).mapInArrow(_prints, "doc_id long, th long, k long, fp long, bits binary"), "prints")
    held = rows.mapInArrow(_counts, "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()
    counts = np.zeros(BUCKETS, np.int64)
    counts[held["bucket"].to_numpy()] = held["n"].to_numpy()
    table = spark.sparkContext.broadcast(counts)
    prefixes = rows.mapInArrow(_prefixes(table), "token long, k long, n long, pos long")
    shared = written(
        prefixes.repartition("token").sortWithinPartitions("token", "k").mapInArrow(
            _shared, "token long, k long, n long, pos long, hub long, ask boolean"
        ),
        "shared-shingles",
    )
    texts = prints.groupBy("k").agg(F.first("fp").alias("fp"))
    of_print = written(texts.groupBy("fp").agg(F.min("k").alias("rep")), "distinct-fingerprints")
    same = texts.join(of_print, "fp").select(F.col("k").alias("a"), F.col("rep").alias("b"))
    hubs = shared.where("ask").select(F.col("k").alias("a"), F.col("hub").alias("b"))
    first = confirmed(hubs.unionByName(trie_links(of_print)).unionByName(same), rows)
    groups = components(first).withColumnRenamed("node", "k")
    bits = prints.groupBy("k").agg(F.min("bits").alias("bits"))
    apart = (
        shared.join(groups, "k", "left").join(bits, "k").select("token", "k", "n", "pos", "hub", F.coalesce("component", "k").alias("grp"), "bits")
        .repartition("token").sortWithinPartitions("token").mapInArrow(_between, "a long, b long")
    )
    return prints, components(first.unionByName(confirmed(apart, rows)))


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without the documents whose group has a smaller one, in the order (id, hash of the text).

    A document is an id with a text: rows that repeat both stay or go together, rows with the same id and
    different texts are told apart.  Rows with a null id stay.  Null and empty texts are one group.  All
    columns stay, whatever their names; an empty table gives an empty result.
    """
    prints, groups = group_keys(docs, id_col, text_col)
    place = F.struct("doc_id", "th")
    own = prints.where("doc_id is not null").groupBy("k").agg(F.min(place).alias("least"))
    own = own.join(groups.withColumnRenamed("node", "k"), "k", "left").withColumn("component", F.coalesce("component", "k"))
    kept = own.join(own.groupBy("component").agg(F.min("least").alias("stays")), "component").select("k", "stays")
    gone = prints.join(kept, "k").where(place != F.col("stays")).select("doc_id", "th").distinct()
    return without_rows(docs, gone, id_col, text_col)
