"""Exact tokenization through chunks of text that a tokenizer treats independently.

A text is cut at single spaces; a memo of bounded size maps each piece to what the tokenizer gives
for it, so that only pieces not met before reach the tokenizer library.  The cuts are places where
the tokenizer's own pre-splitting always cuts:

* byte-level files (a leading space belongs to the next word): before a space that has neither white
  space nor an end of text on either side;
* word files (white space is dropped): at every space.

Pieces beside other white space, and long pieces, go to the library as a whole, joined to their
neighbours where the rule above forbids a cut.
"""

from __future__ import annotations

import json
import re
from collections.abc import Callable
from typing import Any

import regex

#: A tokenizer's memo holds so many pieces of so many characters at most: 200 MB with short ones.
LONGEST_MEMO = 48
MEMO_ENTRIES = 900_000
#: What a classifier's memo holds at most; its values are shared.
CODED_ENTRIES = 250_000

# The published splitting patterns of byte-level and of lower-cased word vocabularies.
BYTE_LEVEL = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"

_LIBRARY: dict[str, Any] = {}


def once(key: str, make: Callable[[], Any]) -> Any:
    """What make gives, made once in a process."""
    if key not in _LIBRARY:
        _LIBRARY[key] = make()
    return _LIBRARY[key]


_HELD: list[dict] = [{}]


def sole(memo: dict) -> dict:
    """The same memo, after emptying the one that was named here before: a process holds one at a time,
    however many operators it has worked for."""
    if _HELD[0] is not memo:
        _HELD[0].clear()
        _HELD[0] = memo
    return memo


def library(path: str):
    """The tokenizer of a .json file."""

    def load():
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        tok = Tokenizer.from_file(path)
        tok.no_truncation()
        tok.no_padding()
        return tok

    return once(path, load)


def byte_symbols() -> dict[str, int]:
    """The printable character that stands for each byte in byte-level vocabularies, inverted."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + n): b for n, b in enumerate(rest)}


class Engine:
    """Token ids of short pieces.

    Merges run in a byte-pair engine whose ranks are read from the tokenizer's own file, several
    times as fast as the library; the two agree wherever every token of the file is its own
    encoding, since a pair can then meet only as the merge that makes the token.  The engine takes
    pieces of printable ASCII and Latin letters; everything else goes to the library, and so do
    pieces that hold special strings.
    """

    SAFE = re.compile("[\x21-\x7e\u00a1-\u017f\\n]+")

    def __init__(self, path: str):
        spec = json.load(open(path))
        self.tok, self.words = library(path), bool(spec["model"].get("end_of_word_suffix"))
        self.special = [t["content"] for t in spec["added_tokens"]]
        to_byte, suffix = byte_symbols(), spec["model"].get("end_of_word_suffix") or ""
        vocab, merges = spec["model"]["vocab"], [m if isinstance(m, list) else m.split(" ") for m in spec["model"]["merges"]]

        def raw(token: str) -> bytes:
            ends = bool(suffix) and token.endswith(suffix)
            return bytes(to_byte[c] for c in (token[: -len(suffix)] if ends else token)) + b"\xff" * ends

        ranks = {}
        if self.words:  # 0xff, which UTF-8 never holds, marks the end of a word and joins its last byte first
            single = {b: s for s, b in to_byte.items()}
            names = [(bytes([b]) + b"\xff", vocab[single[b] + suffix]) for b in range(255)] + [(bytes([b]), vocab[single[b]]) for b in range(255)] + [(b"\xff", 0)]
        else:
            names = [(bytes([to_byte[s]]), i) for s, i in vocab.items() if len(s) == 1]
        names += [(raw(a + b), vocab[a + b]) for a, b in merges]
        for name, _ in names:
            ranks.setdefault(name, len(ranks))
        import tiktoken

        self.fast = tiktoken.Encoding("pieces", pat_str=BYTE_LEVEL, mergeable_ranks=ranks, special_tokens={})
        self.ids_of = [0] * len(ranks)
        for name, i in names:
            self.ids_of[ranks[name]] = i
        self.split = regex.compile(WORDS)
        self.safe = self.SAFE.fullmatch

    def ids(self, pieces: list[str]) -> list[list[int]]:
        out: list[Any] = [None] * len(pieces)
        slow, ids_of, safe = [], self.ids_of, self.safe
        if self.words:
            one, split = self.fast._core_bpe.encode_single_piece, self.split.findall
            for n, p in enumerate(pieces):
                if safe(p) and "<|" not in p and len(p) <= 2 * LONGEST_MEMO:
                    out[n] = [ids_of[r] for w in split(p.lower()) for r in one(w.encode() + b"\xff")]
                else:
                    slow.append(n)
        else:
            run = self.fast._core_bpe.encode_ordinary
            for n, p in enumerate(pieces):
                if safe(p[1:]) and "<|" not in p and len(p) <= 2 * LONGEST_MEMO:
                    out[n] = [ids_of[r] for r in run(p)]
                else:
                    slow.append(n)
        if slow:
            for n, e in zip(slow, self.tok.encode_batch_fast([pieces[n] for n in slow], add_special_tokens=False), strict=True):
                out[n] = e.ids
        return out


def engine(path: str) -> Engine:
    return once(f"engine:{path}", lambda: Engine(path))


class Chunked:
    """encode: texts -> values.  values(text) gives the values of the pieces of a text, in order."""

    def __init__(self, encode: Callable[[list[str]], list[Any]], leading_space: bool):
        self.encode, self.leading_space = encode, leading_space
        self.memo: dict[str, Any] = {}

    def _room(self, n: int) -> None:
        if len(self.memo) + n > MEMO_ENTRIES:
            self.memo.clear()

    def learn(self, texts: list[str]) -> None:
        """Encodes, in one call, the short pieces of these texts that the memo lacks."""
        self._learn([text.split(" ")[1 if self.leading_space else 0 :] for text in texts])

    def _learn(self, split: list[list[str]]) -> None:
        memo = sole(self.memo)
        new = set().union(*split).difference(memo)
        pieces = [p for p in new if len(p) <= LONGEST_MEMO and self._plain(p)]
        self._room(len(pieces))
        for at in range(0, len(pieces), 20_000):
            part = pieces[at : at + 20_000]
            self.memo.update(zip(part, self.encode([" " + p for p in part] if self.leading_space else part), strict=True))

    def all_values(self, texts: list[str]) -> list[list[Any]]:
        """What values gives for each of the texts, after learning from them all."""
        if self.leading_space:
            self.learn(texts)
            return [self.values(t) for t in texts]
        split = [t.split(" ") for t in texts]
        self._learn(split)
        return [self._of_parts(parts) for parts in split]

    def _of_parts(self, parts: list[str]) -> list[Any]:
        memo = self.memo
        try:
            return [memo[p] for p in parts]
        except KeyError:
            out = []
            for p in parts:
                v = memo.get(p)
                out.append(self.encode([p])[0] if v is None else v)
            return out

    def _plain(self, piece: str) -> bool:
        return not self.leading_space or bool(piece) and not piece[0].isspace() and not piece[-1].isspace()

    def values(self, text: str) -> list[Any]:
        parts = text.split(" ")
        memo = self.memo
        if not self.leading_space:
            return self._of_parts(parts)
        first = parts[0]
        if self._plain(first):
            try:
                rest = [memo[p] for p in parts[1:]]
                return [self.encode([first])[0], *rest]
            except KeyError:
                pass
        out, held, before = [], first, self._plain(first)
        for p in parts[1:]:
            plain = self._plain(p)
            if before and plain:
                out.append(self._one(held))
                held = " " + p
            elif held and not held[-1].isspace() and p and not p[0].isspace():
                out.append(self._one(held))
                held = " " + p
            else:
                held += " " + p
            before = plain
        out.append(self._one(held))
        return out

    def _one(self, chunk: str) -> Any:
        if chunk[:1] == " ":
            v = self.memo.get(chunk[1:])
            if v is not None:
                return v
        return self.encode([chunk])[0]
