"""Document quality from random-indexing word vectors and a small network, with calibrated output.

Texts are cut at white space into pieces; a piece gives all its words, a run of letters that is very long
or of a script without spaces gives its overlapping groups of letters, and all of its shape (runs of
capitals, small letters, digits and marks), six signs at a time.  Each word and each shape has a sparse
random index vector; its meaning vector is the sum of the index vectors seen around it in the labelled
sample.  A document is pooled into the means of its words' and shapes' vectors and a few pooled
statistics of the sequence.  A two-layer network in numpy scores it, and a temperature fitted on part
of the sample that the network did not see turns scores into probabilities.
"""

from __future__ import annotations

import itertools
import re
from array import array
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import chunks
from .common import bounded_sample, passing, remainder, sliced, table, text_or_empty

#: The documented bounds of the training sample.
MAX_ROWS_PER_CLASS = 3000
MAX_BYTES = 14 << 20
MAX_WORDS = 40_000
WORD_DIM, SHAPE_DIM, HIDDEN = 48, 24, 24
THRESHOLD = 0.3
SCHEMA = "doc_id long, score double"
_RUNS = re.compile(r"([A-ZÀ-Þ]+)|([a-zß-ɏ]+)|([0-9]+)|(.)\4*")
_CORE = re.compile(r"[^\W\d_]+")


#: A longer run of letters is no word of any use; it gives groups of three letters.
LONGEST_WORD = 32
# Blocks of scripts that put no spaces between words (south-east Asian, kana, Han).
_SPACELESS = re.compile("[\u0e00-\u0eff\u1000-\u109f\u1780-\u17ff\u3040-\u30ff\u3400-\u9fff\uf900-\ufaff\U00020000-\U0003ffff]")


def shape(piece: str) -> str:
    """Xx. for Word., X!! for WORD!!: runs of letters and digits as one sign, runs of a mark as one or two."""
    return "".join("Xx9"[m.lastindex - 1] if m.lastindex < 4 else m[0][:2] for m in _RUNS.finditer(piece))


def words_in(piece: str) -> list[str]:
    """The words of a piece, in small letters."""
    out = []
    for w in _CORE.findall(piece.lower()):
        size = 2 if _SPACELESS.search(w) else 3 if len(w) > LONGEST_WORD else len(w)
        out += [w[n : n + size] for n in range(max(1, len(w) - size + 1))]
    return out


def units(piece: str) -> list[tuple[str, str]]:
    """(word, shape) pairs that together hold all words and the whole shape of a piece, empty where one of
    the two has run out.  A plain word is one unit."""
    form = shape(piece)
    forms = [form[n : n + 6] for n in range(0, len(form), 6)]
    return list(itertools.zip_longest(words_in(piece), forms, fillvalue=""))


@dataclass
class Model:
    words: dict[str, int]
    shapes: dict[str, int]
    vectors: np.ndarray
    shape_vectors: np.ndarray
    mean: np.ndarray
    scale: np.ndarray
    net: list[np.ndarray]
    temperature: float
    shift: float
    memo: dict = field(default_factory=dict)
    shared: dict = field(default_factory=dict)

    def codes(self, piece: str) -> tuple[int, ...]:
        return tuple(self.words.get(w, 0) * 1024 + self.shapes.get(f, 0) for w, f in units(piece))

    def pooled(self, codes: np.ndarray, chars: int) -> np.ndarray:
        return pooled(codes, chars, self.vectors, self.shape_vectors)

    def logits(self, x: np.ndarray) -> np.ndarray:
        w1, b1, w2, b2 = self.net
        return np.maximum((x - self.mean) / self.scale @ w1 + b1, 0) @ w2 + b2

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature + self.shift, -30, 30)))


def pooled(codes: np.ndarray, chars: int, vectors: np.ndarray, shape_vectors: np.ndarray) -> np.ndarray:
    """The means of the word and shape vectors, and of the sequence: repeats side by side, variety of
    words and of shapes, unknown words, length of words, length of the text."""
    n = len(codes)
    if not n:
        return np.zeros(vectors.shape[1] + shape_vectors.shape[1] + 10, np.float32)
    kinds, counts = np.unique(codes, return_counts=True)
    share = (counts / n).astype(np.float32)
    w, s = kinds >> 10, kinds & 1023
    same = codes[1:] == codes[:-1]
    word = codes >> 10
    breaks = np.flatnonzero(~same)
    longest = int(np.diff(np.r_[-1, breaks, n - 1]).max())
    again = float(same.mean()) if n > 1 else 0.0
    extra = [
        again,
        np.sqrt(again),
        float(((word[1:] == word[:-1]) & (word[1:] > 0)).mean()) if n > 1 else 0.0,
        np.log1p(longest),
        len(kinds) / n,
        float((counts == 1).sum() / n),
        float(share[w == 0].sum()),
        float(counts.max() / n),
        chars / n,
        np.log1p(n),
    ]
    return np.concatenate([share @ vectors[w], share @ shape_vectors[s], np.array(extra, np.float32)]).astype(np.float32)


def _index_vectors(n: int, dim: int, seed: int) -> np.ndarray:
    rng = np.random.default_rng(seed)
    out = np.zeros((n, dim), np.float32)
    ones = max(2, dim // 8)
    for r in range(n):
        at = rng.choice(dim, ones, replace=False)
        out[r, at] = rng.choice((-1.0, 1.0), ones)
    return out


def _context(ids: list[np.ndarray], n: int, dim: int, seed: int, reach: int = 2) -> np.ndarray:
    """Random indexing: each word's sum of its neighbours' index vectors, at unit length."""
    index = _index_vectors(n, dim, seed)
    flat = np.concatenate([np.r_[x, np.full(reach, -1)] for x in ids]) if ids else np.zeros(0, np.int64)
    out = np.zeros((n, dim), np.float64)
    for step in range(1, reach + 1):
        a, b = flat[:-step], flat[step:]
        ok = (a >= 0) & (b >= 0)
        a, b = a[ok], b[ok]
        pair, times = np.unique(a * n + b, return_counts=True)
        a, b = pair // n, pair % n
        for d in range(dim):
            out[:, d] += np.bincount(a, times * index[b, d], n) + np.bincount(b, times * index[a, d], n)
    out += index  # a word without company still has its own place
    norm = np.linalg.norm(out, axis=1, keepdims=True)
    return (out / np.where(norm > 0, norm, 1)).astype(np.float32)


def _train(x: np.ndarray, y: np.ndarray, weight: np.ndarray, seed: int, steps: int = 900, batch: int = 256):
    rng = np.random.default_rng(seed)
    w1 = rng.normal(0, np.sqrt(2 / x.shape[1]), (x.shape[1], HIDDEN))
    net = [w1, np.zeros(HIDDEN), rng.normal(0, np.sqrt(1 / HIDDEN), HIDDEN), np.zeros(())]
    m, v = [np.zeros_like(p) for p in net], [np.zeros_like(p) for p in net]
    for t in range(1, steps + 1):
        at = rng.integers(0, len(x), min(batch, 4 * len(x)))
        xb, yb, wb = x[at], y[at], weight[at]
        h = np.maximum(xb @ net[0] + net[1], 0)
        p = 1 / (1 + np.exp(-np.clip(h @ net[2] + net[3], -30, 30)))
        g = (p - yb) * wb / len(at)
        gh = np.outer(g, net[2]) * (h > 0)
        grads = [xb.T @ gh + 1e-4 * net[0], gh.sum(0), h.T @ g + 1e-4 * net[2], g.sum()]
        rate = 0.01 * (1 - t / (steps + 1))
        for k, gr in enumerate(grads):
            m[k] = 0.9 * m[k] + 0.1 * gr
            v[k] = 0.999 * v[k] + 0.001 * gr * gr
            net[k] = net[k] - rate * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
    return net


def _ranges(lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """lo[0]..hi[0]-1, lo[1]..hi[1]-1, ... in one array."""
    n = hi - lo
    return np.repeat(lo - np.cumsum(n) + n, n) + np.arange(n.sum()) if len(n) else np.zeros(0, np.int64)


def fit_model(rows: list[tuple[int, str, int]], totals: dict[int, int], seed: int = 7) -> Model | None:
    """None where only one class or none is labelled: there is nothing to learn."""
    y = np.array([r[2] for r in rows], float)
    if len(set(y.tolist())) < 2:
        return None
    number: dict[str, int] = {}
    seqs = [np.array([number.setdefault(c, len(number)) for c in t.split()], np.int32) for _, t, _ in rows]
    times = np.bincount(np.concatenate(seqs), minlength=len(number)) if number else np.zeros(0, int)
    words, shapes = Counter(), Counter()
    for c, n in zip(number, times.tolist(), strict=True):
        for w, f in units(c):
            words[w] += n
            shapes[f] += n
    by = lambda c, least, most: {w: n for n, (w, _) in enumerate(sorted(((w, k) for w, k in c.items() if k >= least and w), key=lambda x: (-x[1], x[0]))[:most], 1)}
    word_ids, shape_ids = by(words, 4, MAX_WORDS), by(shapes, 2, 1000)
    model = Model(word_ids, shape_ids, None, None, None, None, [], 1.0, 0.0)
    code, sizes = array("i"), array("i", [0])  # pieces are taken apart twice rather than kept
    for c in number:
        before = len(code)
        code.extend(word_ids.get(w, 0) * 1024 + shape_ids.get(f, 0) for w, f in units(c))
        sizes.append(len(code) - before)
    del number, words, shapes
    flat, starts = np.frombuffer(code, np.int32), np.cumsum(np.frombuffer(sizes, np.int32))
    codes = [flat[_ranges(starts[q], starts[q + 1])].astype(np.int64) for q in seqs]
    model.vectors = _context([c >> 10 for c in codes], len(word_ids) + 1, WORD_DIM, seed)
    model.shape_vectors = _context([c & 1023 for c in codes], len(shape_ids) + 1, SHAPE_DIM, seed + 1)
    x = np.array([model.pooled(c, len(t)) for c, (_, t, _) in zip(codes, rows, strict=True)])
    model.mean, model.scale = x.mean(0), x.std(0) + 1e-3
    part = np.array([(r[0] * 2654435761 >> 7) % 5 == 0 for r in rows])  # for the temperature
    if len(set(y[part].tolist())) < 2 or len(set(y[~part].tolist())) < 2:
        part = np.zeros(len(rows), bool)
    fit = ~part
    have = np.array([max(1, (y[fit] == k).sum()) for k in (0, 1)])
    model.net = _train((x[fit] - model.mean) / model.scale, y[fit], 0.5 * fit.sum() / have[y[fit].astype(int)], seed)
    # The network saw both classes as equally likely; the shift puts their true shares back.
    prior = np.log(max(1, totals.get(1, 1)) / max(1, totals.get(0, 1)))
    on = part if part.any() else fit
    z, t = model.logits(x[on]), y[on]
    n = np.array([max(1, (t == k).sum()) for k in (0, 1)])
    true = np.array([totals.get(0, 1), totals.get(1, 1)], float)
    w = (true / true.sum())[t.astype(int)] / n[t.astype(int)]
    grid = np.exp(np.linspace(np.log(0.25), np.log(8), 61))
    loss = [float((w * np.logaddexp(0, -(2 * t - 1) * np.clip(z / g + prior, -30, 30))).sum()) for g in grid]
    model.temperature, model.shift = float(grid[int(np.argmin(loss))]), float(prior)
    return model


def scorer(broadcast):
    """A function from texts to scores.  The memo of pieces belongs to the worker's copy of the model, so
    that tasks after the first find it filled."""

    def make():
        model: Model = broadcast.value
        memo, shared = chunks.sole(model.memo), model.shared

        def codes_of(text: str) -> np.ndarray:
            parts = text.split()
            try:
                found = [memo[c] for c in parts]
            except KeyError:
                if len(memo) > chunks.CODED_ENTRIES:
                    memo.clear()
                found = []
                for c in parts:
                    k = memo.get(c)
                    if k is None:
                        k = model.codes(c)
                        if len(c) <= chunks.LONGEST_MEMO:
                            memo[c] = k = shared.setdefault(k, k)
                    found.append(k)
            return np.fromiter(itertools.chain.from_iterable(found), np.int64)

        def score(texts: list[str]) -> np.ndarray:
            if not texts:
                return np.zeros(0)
            return model.score(np.array([model.pooled(codes_of(t), len(t)) for t in texts]))

        return score

    return make


def _score(broadcast):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        score = scorer(broadcast)()
        for b in sliced(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(score(b.column(1).to_pylist()), pa.float64())], ["doc_id", "score"])

    return run


def train(docs: DataFrame, labels: DataFrame, keep, label: str = "quality", max_rows_per_class: int = MAX_ROWS_PER_CLASS, max_bytes: int = MAX_BYTES, seed: int = 7) -> Model | None:
    rows, totals = bounded_sample(docs, labels, label, keep, max_rows_per_class, max_bytes, seed)
    return fit_model(rows, totals, seed)


def score(docs: DataFrame, model: Model | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) of every whole text: narrow, one pass, the model broadcast (its size is bounded by
    MAX_WORDS and the dimensions).  Null texts count as empty and get the score of an empty text; ids
    may be null or repeat; other columns are ignored; without a model every score is 0.5."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    if model is None:
        return rows.select("doc_id", F.lit(0.5).alias("score"))
    return rows.mapInArrow(_score(docs.sparkSession.sparkContext.broadcast(model)), SCHEMA)


def good(docs: DataFrame, model: Model | None, threshold: float = THRESHOLD, text_col: str = "text") -> DataFrame:
    """The rows of docs that score the threshold or more, whole; all rows without a model."""
    if model is None:
        return docs
    return passing(docs, scorer(docs.sparkSession.sparkContext.broadcast(model)), lambda s: s >= threshold, text_col)


def op4_quality(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = train(docs, table(spark, sf_dir, "labels"), remainder(5) != 0)
    return score(docs, model).select(
        "doc_id", (remainder(5) == 0).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted")
    )
