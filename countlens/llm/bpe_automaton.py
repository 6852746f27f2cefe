"""Byte-pair encoding by a deterministic automaton over tokens.

The automaton accepts exactly the token sequences that the merges can end in.  It is grown merge by
merge from one state that every byte leads back to.  The gadget for a merge of u and v into w works on
the state that u leads to: where v was allowed there, u is led to a copy of that state which lacks v,
and w becomes allowed wherever u is, leading where v led.  So each merge adds one state and one
label, and a state is known by its parent and the one arc it lacks; arcs are looked up through that
chain once and kept in the transition table.

A word has one accepted path, and so does each of its prefixes, so that a place within the word has
one state.  Encoding follows arcs of the table; decoding emits the labels of the arcs.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator
from itertools import chain

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import chunks
from .common import table, text_or_empty

SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
_TABLE_ENTRIES = 3_000_000


class TokenAutomaton:
    """labels: the bytes of each token; merges: (left, right, made) in order of priority."""

    def __init__(self, labels: dict[int, bytes], merges: list[tuple[int, int, int]]):
        self.labels = labels
        made = {w for _, _, w in merges}
        if len(made) < len(merges):
            raise ValueError("a token that two merges make has no single gadget")
        top = max(labels) + 1
        self.born = [0] * top  # the merge that made a token; 0 for bytes
        self.left = [-1] * top
        self.leads = [0] * top  # the state that a token leads to
        self.parent, self.lacks = [-1], [-1]  # of state n, made by merge n
        self.base = {t for t in labels if t not in made and len(labels[t]) == 1}
        self.table: dict[int, bool] = {}
        for n, (u, v, w) in enumerate(merges, 1):
            self.born[w], self.left[w] = n, u
            at = self.leads[u]
            after = self.leads[v]
            possible = self.allowed(at, v)
            self.parent.append(at)
            self.lacks.append(v)
            if possible:
                self.leads[w] = after
                self.leads[u] = n
            else:
                self.left[w] = -1  # its parts never meet
        self.table.clear()
        self.ids = {labels[t]: t for t in labels if t in self.base or self.left[t] >= 0}
        self.starts = {b[:n] for b in self.ids for n in range(1, len(b))}

    def allowed(self, state: int, token: int) -> bool:
        """Whether the arc exists: found through parents and left parts, then kept."""
        key = state << 20 | token
        known = self.table.get(key)
        if known is not None:
            return known
        parent, lacks, born, left = self.parent, self.lacks, self.born, self.left
        s, t = state, token
        while True:
            if t < 0:
                ok = False
                break
            if s > born[t]:  # the state is younger: it has what its parent has, but for one arc
                if lacks[s] == t:
                    ok = False
                    break
                s = parent[s]
            elif born[t] == 0:
                ok = t in self.base
                break
            else:  # the token is younger: it is allowed where its left part is
                t = left[t]
        if len(self.table) > _TABLE_ENTRIES:
            self.table.clear()
        self.table[key] = ok
        return ok

    def encode(self, word: bytes) -> list[int]:
        """The accepted path of a word.  Arcs are tried from the longest label down; a place that no arc
        leads on from is left and not entered again.  There is one accepted path, so whichever order
        arcs are tried in finds it, and each place has one state."""
        ids, starts, leads, table, allowed = self.ids, self.starts, self.leads, self.table, self.allowed
        t = ids.get(word)
        if t is not None:
            return [t]
        n, i, state = len(word), 0, 0
        path: list[tuple[int, int, int, list]] = []
        dead: set[int] = set()
        while True:
            found, j = [], i + 1
            while True:
                piece = word[i:j]
                t = ids.get(piece)
                if t is not None:
                    found.append((j, t))
                if j >= n or piece not in starts:
                    break
                j += 1
            while True:
                while found:
                    j, t = found.pop()
                    if j in dead:
                        continue
                    ok = table.get(state << 20 | t)
                    if allowed(state, t) if ok is None else ok:
                        break
                else:
                    if not path:
                        raise ValueError("a byte that the vocabulary lacks")
                    dead.add(i)
                    i, state, _, found = path.pop()
                    continue
                break
            path.append((i, state, t, found))
            if j == n:
                return [p[2] for p in path]
            i, state = j, leads[t]

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.labels.__getitem__, ids))


class Codec:
    """A byte-level tokenizer file as pre-splitting, special strings and an automaton."""

    def __init__(self, path: str):
        spec = json.load(open(path))
        vocab, to_byte = spec["model"]["vocab"], chunks.byte_symbols()
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        labels = {i: bytes(to_byte[c] for c in s) for s, i in vocab.items() if s not in self.special}
        merges = [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]
        self.automaton = TokenAutomaton(labels, [(vocab[a], vocab[b], vocab[a + b]) for a, b in merges])
        self.emit = self.automaton.labels | {i: s.encode() for s, i in self.special.items()}
        self.split = regex.compile(chunks.BYTE_LEVEL).findall
        self.outer = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")")
        self.text = list(map(str, range(max(self.emit) + 1)))
        self.pieces = chunks.Chunked(lambda xs: [self.whole(x) for x in xs], leading_space=True)

    def whole(self, text: str) -> tuple[int, ...]:
        """Ids of a text that no memo helps with."""
        out: list[int] = []
        for n, part in enumerate(self.outer.split(text)):
            if n % 2:
                out.append(self.special[part])
            else:
                for w in self.split(part):
                    known = self.pieces.memo.get(w[1:]) if w[0] == " " else None
                    out += self.automaton.encode(w.encode()) if known is None else known
        return tuple(out)

    def encode(self, text: str) -> list[int]:
        return list(chain.from_iterable(self.pieces.values(text)))

    def decode(self, ids: list[int]) -> str:
        return b"".join(map(self.emit.__getitem__, ids)).decode("utf-8", "replace")


def codec(path: str) -> Codec:
    return chunks.once(f"codec:{path}", lambda: Codec(path))


def _encode(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        number = c.text.__getitem__
        for b in batches:
            texts = b.column(1).to_pylist()
            n, ids_hash, text_hash = [], [], []
            for at in range(0, len(texts), 400):
                part = texts[at : at + 400]
                c.pieces.learn(part)
                for text in part:
                    ids = c.encode(text)
                    n.append(len(ids))
                    ids_hash.append(hashlib.sha256(",".join(map(number, ids)).encode()).hexdigest())
                    text_hash.append(hashlib.sha256(c.decode(ids).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array(n, pa.int64()), pa.array(ids_hash, pa.string()), pa.array(text_hash, pa.string())],
                ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    return run


def _ids(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(path)
        for b in batches:
            texts = b.column(1).to_pylist()
            c.pieces.learn(texts)
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([c.encode(t) for t in texts], pa.list_(pa.int32()))], ["doc_id", "ids"]
            )

    return run


def encode_documents(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, ids) of every whole text.  Null texts count as empty and give no ids; ids of rows may be
    null or repeat; an empty table gives an empty result; other columns are ignored."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    return rows.mapInArrow(_ids(tokenizer_path), "doc_id long, ids array<int>")


def decode_documents(encoded: DataFrame, tokenizer_path: str) -> DataFrame:
    """(doc_id, text) of (doc_id, ids); null ids decode to the empty text."""

    def run(batches):
        c = codec(tokenizer_path)
        for b in batches:
            texts = [c.decode(ids or []) for ids in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def encoding_digests(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encodes each whole text, decodes its ids again, and gives digests of both (SCHEMA).  Narrow, one
    pass.  Edge cases as in encode_documents."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    return rows.mapInArrow(_encode(tokenizer_path), SCHEMA)


def op9_bpe_automaton(spark, sf_dir: str) -> DataFrame:
    from countlens import _tokenizer_assets

    return encoding_digests(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))
