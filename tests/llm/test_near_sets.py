import random

import corpus_pipeline as cp
import numpy as np
from test_dedup import brute_groups

from countlens.llm import near_sets
from countlens.llm.simhash import words_of


def sets(text):
    w = words_of(text)
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)}


def linked(a, b):
    return 5 * len(a & b) >= 4 * len(a | b)


def test_stage_equals_brute_force(spark):
    """Copies with changed words about the limit, a chain, a large group, a common passage, short texts."""
    r = random.Random(8)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(4))
    passage = [word() for _ in range(30)]
    texts = ["", "one two", "One  TWO", "one two three", " "]
    for n in range(60):
        base = [word() for _ in range(r.randint(6, 150))] + (passage if n % 3 == 0 else [])
        texts.append(" ".join(base))
        for _ in range(40 if n == 0 else 4):
            w = list(base)
            for _ in range(r.randint(0, max(1, len(w) // 40))):
                w[r.randrange(len(w))] = word()
            texts.append(" ".join(w))
            if r.random() < 0.3:
                base = w
    r.shuffle(texts)
    shingled = [sets(t) for t in texts]
    want = brute_groups(len(texts), lambda i, j: linked(shingled[i], shingled[j]))
    assert 60 < len(set(want)) < len(texts) - 60
    docs = spark.createDataFrame([(i, t, "x", "y", len(t)) for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string, n_chars long")
    got = {x["doc_id"] for x in cp.one_of_each_group(spark, docs, "").collect()}
    assert got == set(want)


def test_odd_rows(spark, odd_docs):
    kept = near_sets.one_of_each(odd_docs)
    assert kept.columns == odd_docs.columns and sorted(x["doc_id"] or 0 for x in kept.collect()) == [0, 1, 1, 2, 5, 7, 8]
    assert near_sets.one_of_each(odd_docs.where("false")).count() == 0
    assert len(near_sets.shingles([])) == 0 and len(np.unique(near_sets.shingles([b"a"] * 9))) == 1
