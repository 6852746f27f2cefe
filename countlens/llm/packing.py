"""Harmonic packing of token sequences into rows of fixed length.

Piece lengths fall into classes by the reciprocal of the capacity: class k holds lengths in
(C/(k+1), C/k], and a bin of class k takes exactly k pieces, whatever they are, so that no search for
room is needed and every worker packs alone.  Since documents may be cut, a piece that would leave
more than a small share of its slot empty is cut at the next class's full slot, C/(k+1); what is left
over is short, and short pieces waste little.  Bins of a class that are not full when a worker's rows
end are taken apart and their pieces packed once more by first fit, longest first.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import chunks
from .common import table, text_or_empty

CAPACITY = 2048
#: The largest share of a slot that a piece may leave empty without being cut.
SLACK = 1 / 24
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def cut(tokens: int, capacity: int, slack: float = SLACK) -> list[int]:
    """Lengths of the pieces of a document: full rows first, then reciprocal slots."""
    out = [capacity] * (tokens // capacity)
    rest = tokens % capacity
    while rest:
        k = capacity // rest
        slot = capacity // k
        lower = capacity // (k + 1)
        if slot - rest <= slack * slot or lower == 0 or rest - lower == 0:
            out.append(rest)
            break
        out.append(lower)
        rest -= lower
    return out


class Packer:
    """One worker's bins.  add gives finished rows as lists of pieces; a piece is (length, what)."""

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.open: dict[int, list] = {}

    def add(self, length: int, what) -> list | None:
        k = self.capacity // length
        bin_ = self.open.setdefault(k, [])
        bin_.append((length, what))
        if len(bin_) == k:
            del self.open[k]
            return bin_
        return None

    def finish(self) -> list[list]:
        """The pieces of the unfilled bins, by first fit over descending lengths.  They are few: less
        than one bin of each class."""
        left = sorted((p for b in self.open.values() for p in b), key=lambda p: -p[0])
        self.open = {}
        bins: list[list] = []
        room: list[int] = []
        for p in left:
            for n, r in enumerate(room):
                if p[0] <= r:
                    bins[n].append(p)
                    room[n] -= p[0]
                    break
            else:
                bins.append([p])
                room.append(self.capacity - p[0])
        return bins


def id_bytes(path: str) -> chunks.Chunked:
    """Token ids of pieces as little-endian unsigned 32-bit integers."""

    def make():
        from array import array

        e = chunks.engine(path)
        return chunks.Chunked(lambda xs: [array("I", i).tobytes() for i in e.ids(xs)], leading_space=not e.words)

    return chunks.once(f"ids:{path}", make)


def _pack(path: str, end_id: int, capacity: int, slack: float) -> Callable:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker = TaskContext.get().partitionId() if TaskContext.get() else 0
        tok, packer, end = id_bytes(path), Packer(capacity), int(end_id).to_bytes(4, "little")
        made = 0

        def rows(bins: list) -> pa.RecordBatch:
            nonlocal made
            out: list[list] = [[] for _ in range(7)]
            for b in bins:
                offset = 0
                for length, (doc, start, crc, tokens) in b:
                    for col, v in zip(out, (doc, start, length, crc, tokens, (worker << 36) + made, offset), strict=True):
                        col.append(v)
                    offset += length
                made += 1
            return pa.RecordBatch.from_arrays(
                [pa.array(c, pa.int64()) for c in out],
                ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"],
            )

        for b in batches:
            docs, texts = b.column(0).to_pylist(), b.column(1).to_pylist()
            for at in range(0, len(texts), 400):
                part, full = texts[at : at + 400], []
                for doc, values in zip(docs[at : at + 400], tok.all_values(part), strict=True):
                    ids = b"".join(values) + end
                    tokens, start = len(ids) // 4, 0
                    for length in cut(tokens, capacity, slack):
                        crc = zlib.crc32(memoryview(ids)[4 * start : 4 * (start + length)])
                        if done := packer.add(length, (doc, start, crc, tokens)):
                            full.append(done)
                        start += length
                if full:
                    yield rows(full)
        if left := packer.finish():
            yield rows(left)

    return run


def pack(
    docs: DataFrame, tokenizer_path: str, capacity: int = CAPACITY, end_id: int = 1, slack: float = SLACK,
    id_col: str = "doc_id", text_col: str = "text",
) -> DataFrame:
    """Packs every whole text, each followed by end_id: a row for each piece (SCHEMA).

    Narrow: no shuffle, one pass, each task packs its own rows and numbers its sequences under its own
    partition.  Null and empty texts are the end id alone; ids may be null or repeat (each row is a
    document of its own, its pieces carry its id); other columns are ignored; an empty table packs to
    an empty result.  A text of any length streams through as full rows and one remainder.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    return rows.mapInArrow(_pack(tokenizer_path, end_id, capacity, slack), SCHEMA)


def op1_harmonic_packing(spark, sf_dir: str) -> DataFrame:
    from countlens import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
