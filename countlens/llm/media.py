"""Media columns: what bytes really are, whatever type they are declared as.

An Aho-Corasick automaton finds the magic bytes of all known formats in one pass; a validator for each
format then walks its structure from there and gives the length, or rejects the place; what one walk
has learnt about a blob serves the others (see Blob).  A blob's type
is that of valid media at its start; valid media elsewhere are embedded and can be carved out.
"""

from __future__ import annotations

import bisect
import hashlib
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import chunks
from .common import table, text_or_empty

UNIT = 192
RATE = 8000


class Blob:
    """Bytes with what has been found out about them: places of marks, and where runs of blocks end.  A
    validator that comes by the same place from another start takes the answer from here, so that many
    starts in one blob don't each walk to its end."""

    def __init__(self, raw: bytes):
        self.raw = raw
        self._places: dict[bytes, list[int]] = {}
        self.ends: dict[tuple[str, int], int] = {}

    def next(self, pattern: bytes, at: int) -> int:
        """Where the pattern (a regular expression) first matches from at on, -1 if nowhere."""
        found = self._places.get(pattern)
        if found is None:
            found = self._places[pattern] = [m.start() for m in re.finditer(pattern, self.raw, re.DOTALL)]
        n = bisect.bisect_left(found, at)
        return found[n] if n < len(found) else -1

    def walk(self, kind: str, at: int, step) -> int:
        """Where a chain of blocks from at ends.  step(place) gives (next place, None) or (None, end); an end
        of 0 means that the chain is broken.  All places of the chain share its end."""
        met = []
        while (kind, at) not in self.ends:
            met.append(at)
            after, end = step(at)
            if after is None:
                self.ends[kind, at] = end
                break
            at = after
        end = self.ends[kind, at]
        for p in met:
            self.ends[kind, p] = end
        return end


def _number(b: bytes, at: int, size: int, order: str = "little") -> int:
    return int.from_bytes(b[at : at + size], order)


def _riff(blob: Blob, at: int) -> int:
    """Length of a RIFF file whose chunks fill it exactly, 0 if they don't."""
    b = blob.raw
    if b[at + 8 : at + 12] not in (b"WAVE", b"AVI ", b"WEBP"):
        return 0
    end = at + 8 + _number(b, at + 4, 4)
    if not at + 20 <= end <= len(b):
        return 0

    def step(p: int):
        if p + 8 > end:
            return None, p
        n = _number(b, p + 4, 4)
        return p + 8 + n + n % 2, None

    return end - at if blob.walk(f"riff {end}", at + 12, step) in (end, end + 1) else 0


def _png(blob: Blob, at: int) -> int:
    b = blob.raw
    if b[at + 8 : at + 16] != b"\0\0\0\rIHDR":
        return 0

    def step(p: int):
        n, kind = _number(b, p, 4, "big"), b[p + 4 : p + 8]
        if p + 12 + n > len(b) or zlib.crc32(memoryview(b)[p + 4 : p + 8 + n]) != _number(b, p + 8 + n, 4, "big"):
            return None, 0
        return (None, p + 12 + n) if kind == b"IEND" else (p + 12 + n, None)

    end = blob.walk("png", at + 8, step)
    return end - at if end else 0


def _gif(blob: Blob, at: int) -> int:
    b = blob.raw
    if len(b) < at + 13:
        return 0
    flags = b[at + 10]

    def parts(p: int):
        """The data parts that a block ends with."""
        if p >= len(b):
            return None, 0
        return (p + b[p] + 1, None) if b[p] else (None, p + 1)

    def step(p: int):
        if p >= len(b):
            return None, 0
        if b[p] == 0x3B:
            return None, p + 1
        if b[p] == 0x21:
            after = p + 2
        elif b[p] == 0x2C and p + 10 <= len(b):
            after = p + 11 + (3 << ((b[p + 9] & 7) + 1) if b[p + 9] & 128 else 0)
        else:
            return None, 0
        after = blob.walk("gif parts", after, parts)
        return (after, None) if after else (None, 0)

    end = blob.walk("gif", at + 13 + (3 << ((flags & 7) + 1) if flags & 128 else 0), step)
    return end - at if end else 0


def _jpeg(blob: Blob, at: int) -> int:
    b = blob.raw

    def step(p: int):
        if b[p : p + 2] == b"\xff\xd9":
            return None, p + 2
        if p + 4 > len(b) or b[p] != 0xFF:
            return None, 0
        n = _number(b, p + 2, 2, "big")
        if n < 2:
            return None, 0
        after = p + 2 + n
        if b[p + 1] == 0xDA:  # coded data up to the next mark that is neither a stuffed byte nor a restart
            after = blob.next(rb"\xff[^\x00\xd0-\xd7]", after)
        return (after, None) if after >= 0 else (None, 0)

    end = blob.walk("jpeg", at + 2, step)
    return end - at if end else 0


def _bmp(blob: Blob, at: int) -> int:
    b = blob.raw
    if len(b) < at + 30:
        return 0
    n, data, head = (_number(b, at + k, 4) for k in (2, 10, 14))
    planes, depth = (_number(b, at + k, 2) for k in (26, 28))
    ok = head in (40, 52, 56, 108, 124) and planes == 1 and depth in (1, 4, 8, 16, 24, 32) and 14 + head <= data <= n
    return n if ok and at + n <= len(b) else 0


def _pdf(blob: Blob, at: int) -> int:
    b = blob.raw
    if not (b[at + 5 : at + 6].isdigit() and b[at + 6 : at + 7] == b"."):
        return 0
    end, table_at = blob.next(b"%%EOF", at), blob.next(b"startxref", at)
    return end + 5 - at if end >= 0 and 0 <= table_at <= end - 9 else 0


def _zip(blob: Blob, at: int) -> int:
    b, end = blob.raw, blob.next(b"PK\x05\x06", at)
    if end < 0 or end + 22 > len(b):
        return 0
    size, start = struct.unpack_from("<II", b, end + 12)
    return end + 22 + _number(b, end + 20, 2) - at if at + start + size == end else 0


def _gzip(blob: Blob, at: int) -> int:
    """The header is read first; equal places of the data share one answer, and the data are fed in parts
    that begin small, so that a false start costs little."""
    b, flags = blob.raw, blob.raw[at + 3 : at + 4]
    if not flags or flags[0] & 0xE0:
        return 0
    p = at + 10 + (2 + _number(b, at + 10, 2) if flags[0] & 4 else 0)
    for bit in (8, 16):  # a name and a remark end with a zero
        if flags[0] & bit:
            p = blob.next(b"\0", p) + 1
            if not p:
                return 0
    p += 2 if flags[0] & 2 else 0
    if p >= len(b):
        return 0

    def step(p: int):
        d, size, crc, made, view = zlib.decompressobj(-15), 256, 0, 0, memoryview(b)
        try:
            while p < len(b) and not d.eof:
                part = view[p : p + size]
                out = d.decompress(part, 1 << 20)
                while True:
                    crc, made = zlib.crc32(out, crc), made + len(out)
                    if d.eof or not d.unconsumed_tail:
                        break
                    out = d.decompress(d.unconsumed_tail, 1 << 20)
                p, size = p + len(part), min(4 * size, 1 << 16)
        except zlib.error:
            return None, 0
        end = p - len(d.unused_data)
        whole = d.eof and end + 8 <= len(b) and _number(b, end, 4) == crc and _number(b, end + 4, 4) == made % (1 << 32)
        return None, end + 8 if whole else 0

    end = blob.walk("gzip", p, step)
    return end - at if end else 0


def _flac(blob: Blob, at: int) -> int:
    b = blob.raw
    if b[at + 4 : at + 5] not in (b"\0", b"\x80") or _number(b, at + 5, 3, "big") != 34:
        return 0

    def step(p: int):
        if p + 4 > len(b) or b[p] & 127 > 6:
            return None, 0
        after = p + 4 + _number(b, p + 1, 3, "big")
        return (None, len(b) if after <= len(b) else 0) if b[p] >> 7 else (after, None)

    end = blob.walk("flac", at + 4, step)
    return end - at if end else 0


def _ogg(blob: Blob, at: int) -> int:
    b = blob.raw

    def step(p: int):
        if b[p : p + 5] != b"OggS\0" or p + 27 > len(b):
            return None, p
        n = b[p + 26]
        after = p + 27 + n + sum(b[p + 27 : p + 27 + n])
        return (None, 0) if after > len(b) else (after, None)

    end = blob.walk("ogg", at, step)
    return end - at if end else 0


# Magic bytes of each format, the media type they stand for, and its validator.
FORMATS = [
    (b"RIFF", "audio/wav", _riff),
    (b"\x89PNG\r\n\x1a\n", "image/png", _png),
    (b"GIF87a", "image/gif", _gif),
    (b"GIF89a", "image/gif", _gif),
    (b"\xff\xd8\xff", "image/jpeg", _jpeg),
    (b"BM", "image/bmp", _bmp),
    (b"%PDF-", "application/pdf", _pdf),
    (b"PK\x03\x04", "application/zip", _zip),
    (b"\x1f\x8b\x08", "application/gzip", _gzip),
    (b"fLaC", "audio/flac", _flac),
    (b"OggS\0", "audio/ogg", _ogg),
]
_RIFF_KINDS = {b"WAVE": "audio/wav", b"AVI ": "video/avi", b"WEBP": "image/webp"}


def automaton():
    def make():
        import ahocorasick

        a = ahocorasick.Automaton()
        for n, (magic, _, _) in enumerate(FORMATS):
            a.add_word(magic.decode("latin-1"), (len(magic), n))
        a.make_automaton()
        return a

    return chunks.once("magic", make)


def spans(blob: bytes) -> list[tuple[int, int, str]]:
    """(offset, length, type) of all valid media, ascending; media within media are listed too."""
    out, known = [], Blob(blob)
    for end, (length, n) in automaton().iter(blob.decode("latin-1")):
        at = end - length + 1
        if size := FORMATS[n][2](known, at):
            kind = _RIFF_KINDS[blob[at + 8 : at + 12]] if FORMATS[n][0] == b"RIFF" else FORMATS[n][1]
            out.append((at, size, kind))
    return sorted(out)


def sniff(blob: bytes, declared: str | None) -> tuple[str, bool, list[tuple[int, int, str]]]:
    """(type, corrected, spans).  Without valid media at the start a blob is text where it is UTF-8
    without control characters, and plain bytes otherwise; the declared type counts only if it names
    no known format and fits that."""
    found = spans(blob)
    at_start = [s for s in found if s[0] == 0]
    if at_start:
        kind = max(at_start, key=lambda s: s[1])[2]
    else:
        try:
            plain = not any(c < " " and c not in "\t\n\r\f" for c in blob.decode("utf-8"))
        except UnicodeDecodeError:
            plain = False
        kind = "text/plain" if plain else "application/octet-stream"
        known = {f[1] for f in FORMATS} | set(_RIFF_KINDS.values()) | {"text/plain", "application/octet-stream"}
        if declared and declared not in known and (plain or not declared.startswith("text/")):
            kind = declared
    return kind, kind != declared, found


def to_wav(samples: bytes, rate: int = RATE) -> bytes:
    """Samples of 8 bits as a mono RIFF WAVE file."""
    pad = b"\0" * (len(samples) % 2)
    fmt = struct.pack("<4sIHHIIHH", b"fmt ", 16, 1, 1, rate, rate, 1, 8)
    body = b"WAVE" + fmt + struct.pack("<4sI", b"data", len(samples)) + samples + pad
    return struct.pack("<4sI", b"RIFF", len(body)) + body


def wav_samples(blob: bytes, at: int, length: int) -> bytes:
    p = at + 12
    while p + 8 <= at + length:
        n = int.from_bytes(blob[p + 4 : p + 8], "little")
        if blob[p : p + 4] == b"data":
            return blob[p + 8 : p + 8 + n]
        p += 8 + n + n % 2
    return b""


def features(samples: bytes, kind: str, embedded: int) -> str:
    """Type, number of samples, mean, deviation, crossings of the middle, entropy, embedded media."""
    x = np.frombuffer(samples, np.uint8)
    counts = np.bincount(x, minlength=256)
    p = counts[counts > 0] / max(1, len(x))
    level = np.arange(256)
    mean = float((counts * level).sum() / max(1, len(x)))
    dev = float(np.sqrt(max(0.0, (counts * (level - mean) ** 2).sum() / max(1, len(x)))))
    crossings = int(np.count_nonzero((x[1:] >= 96) != (x[:-1] >= 96)))
    return f"{kind};n={len(x)};mean={mean:.4f};dev={dev:.4f};cross={crossings};bits={float(-(p * np.log2(p)).sum()):.4f};embedded={embedded}"


def _sniff_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    span = pa.list_(pa.struct([("offset", pa.int64()), ("length", pa.int64()), ("type", pa.string())]))
    for b in batches:
        got = [sniff(blob or b"", d) for blob, d in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True)]
        found = [[{"offset": o, "length": n, "type": k} for o, n, k in s] for _, _, s in got]
        yield pa.RecordBatch.from_arrays(
            [b.column(0), pa.array([g[0] for g in got]), pa.array([g[1] for g in got], pa.bool_()), pa.array(found, span)],
            ["id", "type", "corrected", "media"],
        )


def sniff_media(blobs: DataFrame, id_col: str, blob_col: str, declared_col: str) -> DataFrame:
    """(id, type, corrected, media) of a binary column.  Null and empty blobs are empty text; null declared
    types count as wrong unless nothing else is known; ids may be null or repeat; other columns are
    ignored; an empty table gives an empty result."""
    return blobs.select(F.col(id_col).cast("long").alias("id"), F.col(blob_col).cast("binary"), F.col(declared_col).cast("string")).mapInArrow(
        _sniff_rows, "id long, type string, corrected boolean, media array<struct<offset: bigint, length: bigint, type: string>>"
    )


def carve_media(blobs: DataFrame, id_col: str, blob_col: str) -> DataFrame:
    """(id, offset, type, content): every valid medium that does not start its blob, cut out."""

    def run(batches):
        for b in batches:
            out: list[list] = [[], [], [], []]
            for i, blob in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                for at, n, kind in spans(blob or b""):
                    if at:
                        for col, v in zip(out, (i, at, kind, blob[at : at + n]), strict=True):
                            col.append(v)
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], ["id", "offset", "type", "content"])

    return blobs.select(F.col(id_col).cast("long").alias("id"), F.col(blob_col).cast("binary")).mapInArrow(
        run, "id long, offset long, type string, content binary"
    )


REPORT = (
    "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, "
    "media_sha256 string, feature string"
)


def _report(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        rows = []
        for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            raw = text.encode("utf-8", "surrogatepass")
            stored = to_wav(raw + b" " * (max(UNIT, -(-len(raw) // UNIT) * UNIT) - len(raw)))
            kind, _, found = sniff(stored, "application/octet-stream")
            outer = max(s for s in found if s[0] == 0 and s[2] == "audio/wav")
            back = wav_samples(stored, *outer[:2])
            rows.append((
                doc, len(raw), len(back), hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(stored),
                hashlib.sha256(stored).hexdigest(), features(back, kind, sum(s[0] > 0 for s in found)),
            ))
        cols = list(zip(*rows, strict=True)) if rows else [[]] * 8
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], [x.split()[0] for x in REPORT.split(", ")])


def stored_texts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Each whole text as 8-bit samples of a WAVE file, sniffed, read back and described (REPORT).  Null
    texts are empty and give one unit of spaces; ids may be null or repeat; other columns are not looked
    at; an empty table gives an empty result."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    return rows.mapInArrow(_report, REPORT)


def op5_media_sniffing(spark, sf_dir: str) -> DataFrame:
    return stored_texts(table(spark, sf_dir, "documents"))
