"""Toxicity by the votes of the nearest labelled examples under exact TF-IDF cosine.

Terms are words, the beginnings of words, and both once more where they are repeated; all those that go
with the label in the labelled sample beyond chance make the vocabulary, over which texts are vectors.
(Over all terms the nearest examples share rare words of no meaning: see the README for figures.)  The examples lie in an inverted index whose postings are cut into blocks by example
number, each with the largest weight in it.  A query takes the blocks in descending order of the
largest cosine that they can hold and stops where that falls below the k-th best found, so the k
nearest are exact.  Votes are weighted by cosine; a logistic curve fitted to leave-one-out votes of
the examples turns them into probabilities.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import chunks
from .common import bounded_sample, passing, remainder, sliced, table, text_or_empty

#: The documented bounds of the examples.
MAX_ROWS_PER_CLASS = 2500
MAX_BYTES = 12 << 20
NEAREST = 15
#: Votes weigh the cosine to this power.
POWER = 4
BLOCK = 512
THRESHOLD = 0.3
SCHEMA = "doc_id long, score double, evidence array<struct<doc_id: bigint, label: int, cosine: double>>"
_WORD = re.compile(r"[^\W\d_]+")


def terms(chunk: str) -> list[str]:
    """The words of a piece without white space, and their beginnings of three to eight letters."""
    out = []
    for w in _WORD.findall(chunk.lower()):
        out.append(w)
        out += [w[:n] + "-" for n in range(3, min(9, len(w)))]
    return out


def with_repeats(counts: dict) -> dict:
    """A term that occurs twice or more, three times or more, is a term of its own as well: one word of
    a family may stand anywhere by chance, several seldom do."""
    out = dict(counts)
    for t, n in counts.items():
        for times in (2, 3):
            if n >= times:
                out[(t, times)] = 1
    return out


class BlockMaxIndex:
    """Unit vectors over few terms; exact k nearest by cosine."""

    def __init__(self, vectors: list[dict[int, float]], n_terms: int, block: int = BLOCK):
        self.n, self.block = len(vectors), block
        self.blocks = -(-max(1, self.n) // block)
        held: list[list[tuple[int, float]]] = [[] for _ in range(n_terms)]
        for d, v in enumerate(vectors):
            for t, w in v.items():
                held[t].append((d, w))
        self.ids = [np.array([d for d, _ in p], np.int32) for p in held]
        self.weights = [np.array([w for _, w in p]) for p in held]
        self.top = np.zeros((n_terms, self.blocks), np.float32)
        self.cuts = []
        edges = np.arange(self.blocks + 1) * block
        for t in range(n_terms):
            np.maximum.at(self.top[t], self.ids[t] // block, np.nextafter(self.weights[t].astype(np.float32), np.float32(2)))
            self.cuts.append(np.searchsorted(self.ids[t], edges))

    def nearest(self, query: dict[int, float], k: int, skip: int = -1) -> list[tuple[int, float]]:
        """(example, cosine), largest first, ties to the smaller number."""
        if not query:
            return []
        ts = list(query)
        bound = np.array([query[t] for t in ts]) @ self.top[ts].astype(float) * (1 + 1e-9) + 1e-12
        order = np.argsort(-bound, kind="stable")
        best: list[tuple[float, int]] = []
        for b in order.tolist():
            if bound[b] <= 2e-12 or len(best) == k and bound[b] < best[-1][0]:
                break
            acc = np.zeros(self.block)
            for t in ts:
                lo, hi = self.cuts[t][b], self.cuts[t][b + 1]
                if hi > lo:
                    acc[self.ids[t][lo:hi] - b * self.block] += query[t] * self.weights[t][lo:hi]
            least = best[-1][0] if len(best) == k else 0.0
            for d in np.flatnonzero(acc >= max(least, 1e-12)).tolist():
                if d + b * self.block != skip:
                    best.append((float(acc[d]), d + b * self.block))
            best = sorted(best, key=lambda x: (-x[0], x[1]))[:k]
        return [(d, s) for s, d in best]


@dataclass
class Model:
    vocabulary: dict
    stems: frozenset
    idf: np.ndarray
    index: BlockMaxIndex
    examples: list[int]
    labels: np.ndarray
    curve: np.ndarray = field(default_factory=lambda: np.zeros(3))
    k: int = NEAREST
    heads: frozenset = frozenset()
    memo: dict = field(default_factory=dict)
    shared: dict = field(default_factory=dict)

    def codes(self, chunk: str) -> tuple[str, ...]:
        """The terms of a piece that the vocabulary has, alone or repeated."""
        if not any(w[:3] in self.heads for w in _WORD.findall(chunk.lower())):
            return ()
        return tuple(t for t in terms(chunk) if t in self.stems)

    def coded(self, counts: dict[str, int]) -> dict[int, int]:
        v = self.vocabulary
        return {v[t]: n for t, n in with_repeats(counts).items() if t in v}

    def vector(self, counts: dict[str, int]) -> dict[int, float]:
        raw = {t: (1 + np.log(c)) * self.idf[t] for t, c in self.coded(counts).items()}
        norm = np.sqrt(sum(w * w for w in raw.values()))
        return {t: float(w / norm) for t, w in raw.items()} if norm > 0 else {}

    def votes(self, near: list[tuple[int, float]]) -> np.ndarray:
        """1, the share of the weighted votes for the label (even where nothing is near), how near."""
        total = sum(s**POWER for _, s in near)
        for_it = sum(s**POWER for d, s in near if self.labels[d])
        return np.array([1.0, (for_it + 0.05) / (total + 0.1) if near else 0.0, min(1.0, total)])

    def probability(self, x: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(x @ self.curve, -30, 30))))


def counted(text: str) -> Counter:
    out: Counter = Counter()
    for p, times in Counter(text.split()).items():
        for t in terms(p):
            out[t] += times
    return out


def fit_model(rows: list[tuple[int, str, int]], totals: dict[int, int], k: int = NEAREST) -> Model | None:
    """None where only one class or none is labelled."""
    rows = sorted(rows, key=lambda r: (r[2], r[0]))  # alike examples share blocks, whose bounds then differ
    y = np.array([r[2] for r in rows], int)
    n1, n0 = int(y.sum()), int((1 - y).sum())
    if not n1 or not n0:
        return None
    df: tuple[Counter, Counter] = (Counter(), Counter())
    for _, text, label in rows:
        df[label].update(with_repeats(counted(text)).keys())
    seen = [t for t in df[1].keys() | df[0].keys() if df[0][t] + df[1][t] >= 3]
    kinds = len(df[1].keys() | df[0].keys())
    least = 2 * np.log(max(2, kinds))  # a term that goes with the label by chance stays below
    gain = []
    for t in seen:
        a, b = df[1][t], df[0][t]
        g, total = 0.0, n1 + n0
        for x, row, col in ((a, a + b, n1), (b, a + b, n0), (n1 - a, total - a - b, n1), (n0 - b, total - a - b, n0)):
            if x:
                g += 2 * x * np.log(x * total / (row * col))
        if g >= least:
            gain.append((-g, t))
    kept = [t for _, t in sorted(gain, key=lambda x: (x[0], str(x[1])))]
    if not kept:
        return None
    vocabulary = {t: n for n, t in enumerate(kept)}
    idf = np.array([np.log((1 + len(rows)) / (1 + df[0][t] + df[1][t])) + 1 for t in kept])
    model = Model(vocabulary, frozenset(t if isinstance(t, str) else t[0] for t in kept), idf, None, [r[0] for r in rows], y, k=k)
    del df, seen
    model.heads = frozenset(t.rstrip("-")[:3] for t in model.stems)
    vectors = [model.vector({t: n for t, n in counted(text).items() if t in model.stems}) for _, text, _ in rows]
    model.index = BlockMaxIndex(vectors, len(kept))
    x = np.array([model.votes(model.index.nearest(v, k, skip=d)) for d, v in enumerate(vectors)])
    true = np.array([totals.get(0, n0), totals.get(1, n1)], float)
    w = np.where(y == 1, true[1] / n1, true[0] / n0) * len(y) / true.sum()
    beta = np.zeros(3)
    for _ in range(50):  # logistic regression by Newton's steps, with a weak pull to zero
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        g = x.T @ (w * (p - y)) + 1e-2 * beta
        h = (x * (w * p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(3)
        step = np.linalg.solve(h, g)
        beta = beta - step
        if np.abs(step).max() < 1e-9:
            break
    model.curve = beta
    return model


def scorer(broadcast):
    """A function from texts to (score, nearest examples).  The memo of pieces belongs to the worker's copy
    of the model, so that tasks after the first find it filled."""

    def make():
        model: Model = broadcast.value
        memo, shared = chunks.sole(model.memo), model.shared
        clean = model.probability(model.votes([]))

        def found_in(text: str) -> list[tuple[str, ...]]:
            parts = text.split()
            try:
                return [v for v in [memo[c] for c in parts] if v]
            except KeyError:
                pass
            if len(memo) > chunks.CODED_ENTRIES:
                memo.clear()
            found = []
            for c in parts:
                v = memo.get(c)
                if v is None:
                    v = model.codes(c)
                    if len(c) <= chunks.LONGEST_MEMO:
                        memo[c] = shared.setdefault(v, v)
                if v:
                    found.append(v)
            return found

        def score(texts: list[str]) -> list[tuple[float, list[tuple[int, float]]]]:
            out = []
            for text in texts:
                counts: Counter = Counter()
                for v in found_in(text):
                    counts.update(v)
                near = model.index.nearest(model.vector(counts), model.k) if counts else []
                out.append((model.probability(model.votes(near)) if near else clean, near))
            return out

        return score

    return make


def _score(broadcast):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model, score = broadcast.value, scorer(broadcast)()
        kind = pa.list_(pa.struct([("doc_id", pa.int64()), ("label", pa.int32()), ("cosine", pa.float64())]))
        for b in sliced(batches):
            got = score(b.column(1).to_pylist())
            evidence = [[{"doc_id": model.examples[d], "label": int(model.labels[d]), "cosine": s} for d, s in near] for _, near in got]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([s for s, _ in got], pa.float64()), pa.array(evidence, kind)], ["doc_id", "score", "evidence"]
            )

    return run


def train(docs: DataFrame, labels: DataFrame, keep, label: str = "toxic", max_rows_per_class: int = MAX_ROWS_PER_CLASS, max_bytes: int = MAX_BYTES, seed: int = 11) -> Model | None:
    rows, totals = bounded_sample(docs, labels, label, keep, max_rows_per_class, max_bytes, seed)
    return fit_model(rows, totals)


def score(docs: DataFrame, model: Model | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score, evidence) of every whole text: narrow, one pass, the index broadcast (bounded by the
    bounds of the examples).  Null texts count as empty; a text without any term of the vocabulary has
    no neighbours and gets the score that such examples have earned; ids may be null or repeat; other
    columns are ignored; without a model every score is 0."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    if model is None:
        none = F.expr("cast(array() as array<struct<doc_id: bigint, label: int, cosine: double>>)")
        return rows.select("doc_id", F.lit(0.0).alias("score"), none.alias("evidence"))
    return rows.mapInArrow(_score(docs.sparkSession.sparkContext.broadcast(model)), SCHEMA)


def clean(docs: DataFrame, model: Model | None, threshold: float = THRESHOLD, text_col: str = "text") -> DataFrame:
    """The rows of docs that score below the threshold, whole; all rows without a model."""
    if model is None:
        return docs
    make = scorer(docs.sparkSession.sparkContext.broadcast(model))

    def scores():
        score = make()
        return lambda texts: [s for s, _ in score(texts)]

    return passing(docs, scores, lambda s: s < threshold, text_col)


def op7_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = train(docs, table(spark, sf_dir, "labels"), remainder(4) != 2)
    return score(docs, model).select(
        "doc_id", (remainder(4) == 2).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "evidence"
    )
