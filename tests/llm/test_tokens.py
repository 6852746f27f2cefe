import random
import zlib

import numpy as np
from countlens import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from countlens.llm import bpe_automaton, chunks, packing, token_counts

BYTE, WORD = (_tokenizer_assets.path(n) for n in ("byte_bpe_50k.json", "word_bpe_49k.json"))
ALPHABET = ["a", "B", " ", "  ", "\n", " \n", "\n ", "é", "'s", "'", "<|endoftext|>", "1", "23", "!", "\t", " ", "\x1c", "\x85", "ß", "😀", "́", "漢", "don't", " '", "|", "<|startoftext|>", "Σ", "σ", "aaa", "the", "ing", "----"]


def odd_texts(n):
    r = random.Random(3)
    return ["".join(r.choice(ALPHABET) for _ in range(r.randint(0, 30))) for _ in range(n)] + ["a" * 3000, " " * 99, ""]


@pytest.mark.parametrize("path", [BYTE, WORD])
def test_counts_and_pieces_equal_the_library(path):
    texts = odd_texts(3000)
    want = [e.ids for e in chunks.library(path).encode_batch_fast(texts, add_special_tokens=False)]
    assert token_counts.count_texts(path, texts) == [len(w) for w in want]
    tok = packing.id_bytes(path)
    tok.learn(texts)
    assert [np.frombuffer(b"".join(tok.values(t)), "<u4").tolist() for t in texts] == want


def test_sentencepiece_counts():
    import sentencepiece

    path = _tokenizer_assets.path("piece_bpe_32k.model")
    texts = ["hello world", "", "ünï"]
    m = sentencepiece.SentencePieceProcessor(model_file=path)
    assert token_counts.count_texts(path, texts) == [len(x) for x in m.encode(texts)]


def test_automaton_equals_the_library_and_round_trips():
    c, tok, texts = bpe_automaton.codec(BYTE), chunks.library(BYTE), odd_texts(3000)
    ids = [c.encode(t) for t in texts]
    want = [e.ids for e in tok.encode_batch(texts, add_special_tokens=False)]
    assert ids == want
    assert [c.decode(i) for i in ids] == [tok.decode(i, skip_special_tokens=False) for i in want] == texts
    cut = ids[0][:1] + [ids[5][0]] if ids[0] and ids[5] else [0]
    assert c.decode(cut) == tok.decode(cut, skip_special_tokens=False)


def test_automaton_of_a_small_vocabulary_by_brute_force():
    """Every word over two letters is encoded as merging by priority does."""
    import itertools

    labels = {0: b"a", 1: b"b", 2: b"ab", 3: b"aa", 4: b"aab", 5: b"abab"}
    merges = [(0, 1, 2), (0, 0, 3), (3, 1, 4), (2, 2, 5)]
    auto = bpe_automaton.TokenAutomaton(labels, merges)

    def merge(word):
        ids = [labels_inv[bytes([x])] for x in word]
        for u, v, w in merges:
            out, i = [], 0
            while i < len(ids):
                if ids[i : i + 2] == [u, v]:
                    out.append(w)
                    i += 2
                else:
                    out.append(ids[i])
                    i += 1
            ids = out
        return ids

    labels_inv = {v: k for k, v in labels.items()}
    for n in range(1, 9):
        for word in itertools.product(b"ab", repeat=n):
            assert auto.encode(bytes(word)) == merge(word)


def test_token_cache_encodes_only_what_it_lacks(spark, tmp_path, odd_docs):
    cache = str(tmp_path / "cache")
    got = token_counts.count_tokens(odd_docs, BYTE, cache).collect()
    assert len(got) == 8
    stored = spark.read.parquet(cache)
    assert stored.count() == stored.select("content").distinct().count() == 6  # null and empty, and the repeated row, are one each
    again = token_counts.count_tokens(odd_docs, BYTE, cache).collect()
    assert sorted(map(str, again)) == sorted(map(str, got)) and spark.read.parquet(cache).count() == 6
    lib = chunks.library(BYTE)
    texts = {(r["doc_id"]): r["text"] or "" for r in odd_docs.collect()}
    for r in got:
        n = len(lib.encode(texts[r["doc_id"]], add_special_tokens=False).ids)
        assert (r["n_bytes"], r["n_tokens"], r["over_limit"]) == (len(texts[r["doc_id"]].encode()), n, n > 1024)
    assert token_counts.count_tokens(odd_docs.where("false"), BYTE, cache).count() == 0


def test_packing(spark, odd_docs, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").unionByName(odd_docs.where("doc_id is not null").dropDuplicates(["doc_id"]).select((F.col("doc_id") + 10_000).alias("doc_id"), "text"))
    rows = packing.pack(docs.repartition(3), WORD).toPandas()
    lib = chunks.library(WORD)
    ids = {r["doc_id"]: np.array([*lib.encode(r["text"] or "", add_special_tokens=False).ids, 1], "<u4") for r in docs.collect()}
    for r in rows.itertuples():
        piece = ids[r.doc_id][r.start : r.start + r.length]
        assert len(piece) == r.length and zlib.crc32(piece.tobytes()) == r.ids_crc32 and r.doc_tokens == len(ids[r.doc_id])
    for key, at in (("doc_id", "start"), ("sequence_id", "offset")):
        s = rows.sort_values([key, at])
        assert (s.groupby(key)["length"].cumsum() - s["length"] == s[at]).all()
    assert rows["length"].sum() == sum(map(len, ids.values()))
    full = rows.groupby("sequence_id")["length"].sum()
    assert full.max() <= 2048
    padding = sum(0 if n & (n - 1) == 0 else 2048 - n for n in full)
    assert padding / full.sum() < 0.04
    assert packing.pack(odd_docs.where("false"), WORD).count() == 0


def test_cut_and_bins():
    for n in range(0, 5000, 7):
        assert sum(packing.cut(n, 2048)) == n
    p, done = packing.Packer(100), []
    r = random.Random(1)
    lengths = [r.randint(1, 100) for _ in range(500)]
    for i, n in enumerate(lengths):
        if b := p.add(n, i):
            assert len(b) == 100 // b[0][0] and sum(x for x, _ in b) <= 100
            done.append(b)
    done += p.finish()
    assert sorted(i for b in done for _, i in b) == list(range(500)) and all(sum(x for x, _ in b) <= 100 for b in done)
