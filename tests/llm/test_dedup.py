import random

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from countlens.llm import components, line_dedup, simhash


def brute_groups(n, linked):
    up = list(range(n))

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for i in range(n):
        for j in range(i + 1, n):
            if linked(i, j):
                a, b = top(i), top(j)
                up[max(a, b)] = min(a, b)
    return [top(i) for i in range(n)]


def test_fingerprint_by_definition():
    text = "The quick  Brown fox\tjumps Ünder the fox"
    words = "the quick brown fox jumps Ünder the fox".encode().split()
    hs = [xxhash.xxh64_intdigest(b" ".join(words[i : i + 3]), 42) for i in range(len(words) - 2)]
    want = sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))
    assert simhash.fingerprint(simhash.words_of(text)) == want
    assert simhash.fingerprint(simhash.words_of("one Two")) == xxhash.xxh64_intdigest(b"one two", 42)
    assert simhash.fingerprint([]) == 0


def test_hash_is_the_one_spark_has(spark):
    got = spark.range(1).select(F.xxhash64(F.lit("one two three"))).first()[0] & (1 << 64) - 1
    assert got == xxhash.xxh64_intdigest(b"one two three", 42)


@pytest.mark.parametrize("budget,blocks", [(2, 6), (3, 6)])
def test_trie_links_lose_nothing(spark, budget, blocks):
    r = random.Random(budget)
    fps = {r.getrandbits(64) for _ in range(30)}
    for f in list(fps):
        for _ in range(6):
            g = f
            for _ in range(r.randint(0, 3)):
                g ^= 1 << r.randrange(64)
            fps.add(g)
    fps = sorted(fps)
    df = spark.createDataFrame([(simhash._signed(f), i) for i, f in enumerate(fps)], "fp long, rep long")
    found = {x["node"]: x["component"] for x in components.components(simhash.trie_links(df, budget, blocks)).collect()}
    want = brute_groups(len(fps), lambda i, j: (fps[i] ^ fps[j]).bit_count() <= budget)
    assert [found.get(i, i) for i in range(len(fps))] == want


def test_trie_pairs_are_all_pairs():
    r = np.random.default_rng(1)
    bucket = np.sort(r.integers(0, 4, 200))
    rest = r.integers(0, 1 << 10, 200)
    order = np.lexsort((rest, bucket))
    bucket, rest = bucket[order], rest[order]
    got = sorted((min(a, b), max(a, b)) for x, y in simhash.trie_pairs(bucket, rest, 10, 2) for a, b in zip(x.tolist(), y.tolist(), strict=True))
    want = [(i, j) for i in range(200) for j in range(i + 1, 200) if bucket[i] == bucket[j] and int(rest[i] ^ rest[j]).bit_count() <= 2]
    assert got == want


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 30)] + [(7, 7), (200, 201)]
    df = spark.createDataFrame(edges, "a long, b long")
    got = {r["node"]: r["component"] for r in components.components(df).collect()}
    assert all(got[i] == 0 for i in range(41)) and all(got[i] == 100 for i in range(100, 130)) and got[201] == 200
    assert components.components(df.where("false")).count() == 0


def test_near_groups_of_odd_rows(spark, odd_docs):
    rows = simhash.near_groups(odd_docs).collect()
    assert len(rows) == 8
    by = {r["doc_id"]: r for r in rows}
    assert by[2]["fingerprint"] == by[3]["fingerprint"] == "0" * 16 and by[3]["component_id"] == 2
    assert simhash.near_groups(odd_docs.where("false")).count() == 0
    kept = simhash.one_of_each(odd_docs)
    assert kept.columns == odd_docs.columns and 3 not in [r["doc_id"] for r in kept.collect()]
    guarded = simhash.near_groups(odd_docs, budget=6, blocks=9, guard=(5, 20)).count()
    assert guarded == 8


def test_one_of_each_tells_texts_apart(spark):
    rows = [(1, "one two three four"), (5, "one two three four"), (5, "something else entirely here"), (5, "something else entirely here"), (None, "one two three four")]
    df = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, __gone string")
    got = sorted(((r["doc_id"] or 0, r["text"]) for r in simhash.one_of_each(df).collect()))
    assert got == [(0, rows[0][1]), (1, rows[0][1]), (5, rows[2][1]), (5, rows[2][1])]


def edit(a, b):
    p = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        q = [i]
        for j, y in enumerate(b, 1):
            q.append(min(p[j] + 1, q[-1] + 1, p[j - 1] + (x != y)))
        p = q
    return p[-1]


def mutated(r, s, k):
    s = list(s)
    for _ in range(k):
        o, i = r.random(), r.randrange(len(s) + 1)
        if o < 0.33:
            s.insert(i, r.choice("abc😀é"))
        elif o < 0.66 and s:
            s.pop(min(i, len(s) - 1))
        elif s:
            s[min(i, len(s) - 1)] = r.choice("abcz")
    return "".join(s)


def test_lines_by_brute_force(spark):
    r = random.Random(3)
    base = ["".join(r.choice("abcd é") for _ in range(r.randint(18, 45))).strip() or "x" for _ in range(20)]
    lines = [mutated(r, r.choice(base), r.choice([0, 0, 1, 2, 3, 4])) for _ in range(180)]
    docs = [(i // 6, "\n".join(lines[i : i + 6])) for i in range(0, 180, 6)]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    pairs = spark.createDataFrame([(a, b) for a in lines[:40] for b in lines[:40]], "a string, b string")
    for x in pairs.select("a", "b", line_dedup.within_edits(F.col("a"), F.col("b"), 2).alias("w")).collect():
        assert x["w"] == (edit(x["a"], x["b"]) <= 2)
    flat = [(d, n, s) for d, t in docs for n, s in enumerate(t.split("\n"))]
    first, want = {}, {}
    for d, n, s in flat:
        first.setdefault(s, (d, n))
    for d, n, s in flat:
        if s.strip():
            near = len(s) >= 24 and any(first[o] < first[s] and o != s and len(o) >= 24 and edit(o, s) <= 2 for o in first)
            if near or first[s] != (d, n):
                want[d, n] = near
    assert {(x["doc"], x["no"]): x["near"] for x in line_dedup.dropped_lines(df).collect()} == want and any(want.values())
    clean = {x["doc_id"]: x["text"] for x in line_dedup.without_repeated_lines(df).collect()}
    for d, t in docs:
        assert clean[d] == "\n".join(s for n, s in enumerate(t.split("\n")) if (d, n) not in want)


def test_a_large_group_of_lines(spark):
    """Lines that share most of their segments and differ in a word or two: near ones are found, whatever the
    others are, and no text is lost by an id that stands twice."""
    r = random.Random(9)
    base = [("".join(r.choice("abcdefghijklmnop") for _ in range(r.randint(3, 8)))) for _ in range(30)]
    lines = []
    for _ in range(250):
        w = list(base)
        for _ in range(r.randint(1, 2)):
            w[r.randrange(30)] = "".join(r.choice("abcdefghijklmnop") for _ in range(r.randint(2, 9)))
        lines.append(" ".join(w))
        if r.random() < 0.2:
            lines.append(mutated(r, lines[-1], r.choice([1, 2, 3])))
    df = spark.createDataFrame([(n // 2, t, "x") for n, t in enumerate(lines)], "doc_id long, text string, _gone string")
    order = {(r_["doc_id"], r_["text"]): (r_["doc_id"], r_["th"]) for r_ in df.withColumn("th", F.xxhash64("text")).collect()}
    places = sorted((order[n // 2, t], t) for n, t in enumerate(lines))
    near = {p for i, (p, t) in enumerate(places) if any(u != t and edit(u, t) <= 2 for _, u in places[:i])}
    got = {(x["doc"], x["th"]) for x in line_dedup.dropped_lines(df).where("near").collect()}
    assert got == near and len(near) > 20
    kept = line_dedup.without_repeated_lines(df)
    assert kept.columns == df.columns and kept.where("text <> ''").count() == len({t for _, t in places if True} - {t for p, t in places if p in near})


def test_lines_of_odd_rows(spark, odd_docs):
    r = line_dedup.dedup_report(odd_docs).collect()
    assert len(r) == 8 and all(x["n_dropped"] == len(x["dropped"]) for x in r)
    out = line_dedup.without_repeated_lines(odd_docs)
    assert out.columns == odd_docs.columns and out.count() == 8
    assert line_dedup.dedup_report(odd_docs.where("false")).count() == 0
