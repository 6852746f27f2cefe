import random
import struct
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from countlens.llm import license_rules, media, prefix_forest, quality, toxicity
from countlens.llm.common import remainder, table


def test_forest_recall_and_ties(spark):
    r = np.random.default_rng(1)
    x = r.standard_normal((1500, 32))
    x[700:720] = x[700]
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    bad = [(2000, None), (2001, []), (2002, [0.0] * 32), (2003, [float("nan")] + [1.0] * 31), (2020, [None] + [1.0] * 31), (None, [1.0] * 32), (5, x[5].tolist())]
    df = spark.createDataFrame([(i, v, "x", 1.0) for i, v in rows + bad], "vec_id long, embedding array<double>, query_id string, score double")
    got = prefix_forest.nearest(df, lambda i: i % 20 == 0, shard_rows=600, block_queries=40).toPandas()
    s = x[::20] @ x.T
    s[np.arange(75), np.arange(0, 1500, 20)] = -np.inf
    want = {(20 * q, int(c)) for q in range(75) for c in np.lexsort((np.arange(1500), -s[q]))[:20]}
    assert set(got.query_id) == set(range(0, 1500, 20)) and got.groupby("query_id").size().eq(20).all()
    assert len(want & set(zip(got.query_id, got.vec_id, strict=True))) / len(want) >= 0.9
    for a in got[got.query_id == 700].itertuples():
        if a.rank <= 19:
            assert a.vec_id == 700 + a.rank
        assert a.score == pytest.approx(float(x[a.query_id] @ x[a.vec_id]), abs=1e-9)
    assert prefix_forest.nearest(df.where("false"), lambda i: i % 20 == 0).count() == 0


def test_forest_recall_at_a_falling_share():
    """Against brute force: the given vectors, and, as the hardest case, random ones without any structure whose
    lengths differ, which take more candidates (0.85 are found with the default factor)."""
    import pyarrow.parquet as pq

    given = np.array(pq.read_table("/root/testdata/sf0.1/embeddings.parquet").column("embedding").to_pylist(), float)
    r = np.random.default_rng(2)
    shares = []
    for x, factor in ((given, prefix_forest.FACTOR), (r.standard_normal((12_000, 48)) * r.uniform(0.5, 1.5, (12_000, 1)), 5.0)):
        f, at = prefix_forest.Forest(x), np.arange(0, len(x), 40)
        wanted = int(factor * len(x) ** prefix_forest.GROWTH)
        s = x[at] @ x.T
        s[np.arange(len(at)), at] = -np.inf
        best = np.argsort(-s, 1)[:, :20]
        got = list(f.candidates(x[at], wanted))
        assert np.mean([np.isin(b, c).mean() for b, c in zip(best, got, strict=True)]) >= 0.9
        shares.append(np.mean([len(c) for c in got]) / len(x))
    assert shares[0] < 0.3 and shares[1] < 0.25


def test_an_id_with_two_vectors(spark):
    v = np.eye(4)
    rows = [(0, v[0] + v[1]), (1, v[0]), (2, v[1]), (2, 3 * v[0]), (20, v[2]), (20, v[0]), (3, v[2])]
    df = spark.createDataFrame([(i, x.tolist()) for i, x in rows], "vec_id long, embedding array<double>")
    got = {(r["query_id"], r["vec_id"]): r["score"] for r in prefix_forest.nearest(df, lambda i: i % 20 == 0).collect()}
    assert got[0, 2] == 3 and got[20, 3] == 1 and got[20, 1] == 1 and (20, 20) not in got


def test_quality_reads_whole_pieces():
    r = random.Random(4)
    texts = ["".join(r.choice("abcdefgh漢字かな.A1!") for _ in range(482)) for _ in range(3)]
    rows = [(i, " ".join(r.choice(["good", "fine", "Text."]) for _ in range(30)) + texts[i % 3][:200], 1) for i in range(40)]
    rows += [(100 + i, "BAD!!! junk### " * 12 + texts[i % 3][200:], 0) for i in range(40)]
    model = quality.fit_model(rows, {0: 40, 1: 40})
    score = quality.scorer(type("B", (), {"value": model}))()
    logit = lambda t: float(model.logits(model.pooled(np.array(model.codes(t)), len(t))[None])[0])  # noqa: E731  not cut off like scores
    assert len({logit(t) for t in texts}) == 3 and logit(texts[0] + "x" * 300 + "good") != logit(texts[0] + "x" * 300 + ".junk")
    for piece in [*texts, "don't", "x" * 500, "Word.", "漢字かな", ""]:
        got = quality.units(piece)
        assert "".join(f for _, f in got) == quality.shape(piece)
        letters = {c for c in piece.lower() if c.isalpha()}
        assert {c for w, _ in got for c in w} == letters
    assert quality.units("Word.") == [("word", "Xx.")] and score([""]).shape == (1,)


def test_toxicity_by_brute_force():
    r = random.Random(6)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(4))
    rows = []
    for i in range(400):
        bad = i % 4 == 0
        rows.append((i, " ".join([word() for _ in range(r.randint(5, 40))] + [r.choice(["vile", "nasty", "foul"]) for _ in range(r.randint(1, 3) if bad else 0)]), int(bad)))
    model = toxicity.fit_model(rows, {0: 300, 1: 100})
    ordered = sorted(rows, key=lambda x: (x[2], x[0]))
    queries = [" ".join([word() for _ in range(9)] + more) for more in (["vile"], ["foul", "foul", "vile"], [], ["nastyish"], ["unheard"])] + [""]

    def vector(text):
        found = {t: n for t, n in toxicity.with_repeats(toxicity.counted(text)).items() if t in model.vocabulary}
        raw = {t: (1 + np.log(n)) * model.idf[model.vocabulary[t]] for t, n in found.items()}
        norm = np.sqrt(sum(x * x for x in raw.values()))
        return {t: x / norm for t, x in raw.items()}

    examples = [vector(t) for _, t, _ in ordered]
    got = toxicity.scorer(type("B", (), {"value": model}))()(queries)
    for text, (p, near) in zip(queries, got, strict=True):
        q = vector(text)
        cos = sorted(((round(sum(w * e.get(t, 0.0) for t, w in q.items()), 9), -d) for d, e in enumerate(examples)), reverse=True)[: model.k]
        cos = [(-d, c) for c, d in cos if c > 0]
        assert [round(c, 9) for _, c in near] == [c for _, c in cos]
        total, votes = sum(c**4 for _, c in cos), sum(c**4 for d, c in cos if ordered[d][2])
        x = np.array([1.0, (votes + 0.05) / (total + 0.1) if cos else 0.0, min(1.0, total)])
        assert p == pytest.approx(1 / (1 + np.exp(-x @ model.curve)), abs=1e-6)
    assert got[0][0] > 0.3 > got[2][0]


def test_sample_is_bounded_and_copies_collapse(spark):
    from countlens.llm.common import bounded_sample

    docs = spark.range(5000).select((F.col("id") % 40).alias("doc_id"), F.concat(F.lit("text "), F.col("id") % 80, F.repeat(F.lit("x"), 100)).alias("text"))
    docs = docs.unionByName(spark.createDataFrame([(50, "y" * 9000)], "doc_id long, text string"))
    labels = spark.range(60).select(F.col("id").alias("doc_id"), (F.col("id") % 2).cast("int").alias("quality"))
    rows, totals = bounded_sample(docs, labels, "quality", F.lit(True), 30, 3000, 1)
    assert totals == {0: 30, 1: 30} and sum(len(t) for _, t, _ in rows) <= 3000
    assert len({i for i, _, _ in rows}) == len(rows) and 50 not in {i for i, _, _ in rows}
    assert all(t.startswith(f"text {i}x") or t.startswith(f"text {i + 40}x") for i, t, _ in rows)


def test_block_max_is_exact():
    r = random.Random(2)
    unit = lambda v: {t: w / sum(x * x for x in v.values()) ** 0.5 for t, w in v.items()}
    vs = [unit({r.randrange(12): r.random() + 0.1 for _ in range(r.randint(1, 5))}) for _ in range(700)]
    index = toxicity.BlockMaxIndex(vs, 12, block=32)
    for q in vs[:60]:
        cos = sorted(((-sum(q[t] * v.get(t, 0.0) for t in q), d) for d, v in enumerate(vs)))[:10]
        got = index.nearest(q, 10)
        assert [round(s, 9) for _, s in got] == [round(-c, 9) for c, _ in cos if c < 0]
    assert index.nearest({}, 5) == [] and all(d != 3 for d, _ in index.nearest(vs[3], 5, skip=3))


def auc(score, y):
    p, n = score[y == 1], score[y == 0]
    return (p[:, None] > n[None]).mean() + 0.5 * (p[:, None] == n[None]).mean()


@pytest.mark.parametrize("module,label,divisor,rest", [(quality, "quality", 5, 0), (toxicity, "toxic", 4, 2)])
def test_classifiers_on_held_out_rows(spark, odd_docs, module, label, divisor, rest):
    d = "/root/testdata/sf0.1"
    docs, labels = table(spark, d, "documents").where("doc_id < 5000"), table(spark, d, "labels")
    model = module.train(docs, labels, remainder(divisor) != rest, max_rows_per_class=800)
    held = docs.join(labels, "doc_id").where(remainder(divisor) == rest)
    r = module.score(held, model).join(labels, "doc_id").toPandas()
    assert r.score.between(0, 1).all() and auc(r.score.values, r[label].values) > 0.9
    odd = module.score(odd_docs, model).collect()
    assert len(odd) == 8 and all(0 <= x["score"] <= 1 for x in odd)
    assert module.score(odd_docs, None).count() == 8 and module.score(odd_docs.where("false"), model).count() == 0
    keep = module.good(odd_docs, model) if module is quality else module.clean(odd_docs, model)
    assert keep.columns == odd_docs.columns
    none = labels.where(f"{label} = 5")
    assert module.train(docs, none, remainder(divisor) != rest) is None


def png():
    def chunk(kind, data):
        return struct.pack(">I", len(data)) + kind + data + struct.pack(">I", zlib.crc32(kind + data))

    return b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", struct.pack(">IIBBBBB", 1, 1, 8, 0, 0, 0, 0)) + chunk(b"IDAT", zlib.compress(b"\0\0")) + chunk(b"IEND", b"")


def test_sniffing_and_carving(spark):
    import gzip
    import io
    import zipfile

    z = io.BytesIO()
    with zipfile.ZipFile(z, "w") as f:
        f.writestr("a", "b")
    gif = b"GIF89a" + struct.pack("<HHBBB", 1, 1, 0, 0, 0) + b"\x2c" + struct.pack("<HHHHB", 0, 0, 1, 1, 0) + b"\x02\x02\x44\x01\x00\x3b"
    good = {"image/png": png(), "audio/wav": media.to_wav(b"abc"), "application/gzip": gzip.compress(b"x"), "application/zip": z.getvalue(), "image/gif": gif}
    for kind, blob in good.items():
        assert media.sniff(blob, "text/html")[:2] == (kind, True) and media.sniff(blob, kind)[1] is False
        assert media.sniff(blob[:-3], kind)[0] != kind or kind == "image/gif"
    mixed = b"noise BM RIFF %PDF-" + png() + b"more" + media.to_wav(b"12345")
    df = spark.createDataFrame([(1, mixed, "image/png"), (2, None, None), (3, b"", "text/plain"), (4, b"plain", "text/markdown"), (5, b"\xff\0", "x/y")], "id long, b binary, d string")
    got = {r["id"]: r for r in media.sniff_media(df, "id", "b", "d").collect()}
    assert got[1]["type"] == "application/octet-stream" and got[1]["corrected"] and [m["type"] for m in got[1]["media"]] == ["image/png", "audio/wav"]
    assert got[3]["type"] == "text/plain" and not got[3]["corrected"] and got[4]["type"] == "text/markdown" and got[5]["type"] == "x/y"
    carved = {r["type"]: bytes(r["content"]) for r in media.carve_media(df, "id", "b").collect()}
    assert carved == {"image/png": png(), "audio/wav": media.to_wav(b"12345")}


def test_stored_texts_round_trip(spark, odd_docs):
    import hashlib

    rows = media.stored_texts(odd_docs.where("doc_id is not null")).collect()
    texts = {r["doc_id"]: (r["text"] or "").encode() for r in odd_docs.collect()}
    for r in rows:
        raw = texts[r["doc_id"]]
        pad = raw + b" " * (-len(raw) % 192 if raw else 192)
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"]) == (len(raw), len(pad), hashlib.sha256(pad).hexdigest())
        assert r["tail_crc32"] == zlib.crc32(pad[-16:]) and r["media_sha256"] == hashlib.sha256(media.to_wav(pad)).hexdigest()


def test_licence_rules(spark, odd_docs):
    mit = "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the \"Software\"), to deal in the Software without restriction.\nThe above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.\nTHE SOFTWARE IS PROVIDED \"AS IS\", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED."
    rows = [(1, mit), (2, "Licensed under the Apache License, Version 2.0. Other words.\nReleased under the MIT License."), (3, "nothing"), (4, mit.split("\n")[0])]
    got = {r["doc_id"]: r for r in license_rules.licences(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert (got[1]["licences"], got[1]["unmatched"]) == ("MIT", 0)
    assert got[2]["licences"] == "Apache,MIT" and got[2]["versions"] == "2.0"
    assert got[3]["licences"] == "" and got[3]["known"] == "" and (got[4]["licences"], got[4]["unmatched"]) == ("", 1)
    assert license_rules.licences(odd_docs).count() == 8 and license_rules.licences(odd_docs.where("false")).count() == 0


def test_licences_equal_their_sql(spark, sf):
    import duckdb

    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{sf}/documents.parquet'")
    r = con.execute(license_rules.sql())
    cols = [d[0] for d in r.description]
    got = license_rules.op8_license_rules(spark, sf).select(*cols).collect()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, r.fetchall()))


def test_pipeline_stages_on_odd_rows(spark):
    """Repeated ids with different texts, clashing names, nulls, an empty table: no text is lost."""
    import corpus_pipeline as cp

    line = "the very same line stands here and there"
    rows = [(1, line), (5, line), (5, "a unique line of another row with that id"), (None, line), (6, None), (7, ""), (7, "\t \n" + line), (8, line)]
    names = "doc_id long, text string, lang string, source string, n_chars long, __gone string, _before int, _th int, _id int"
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or ""), "g", 1, 2, 3) for i, t in rows], names)
    d = "/root/testdata/sf0.001"
    for name, stage in cp.STAGES:
        out, none = stage(spark, docs, d), stage(spark, docs.where("false"), d)
        assert none.count() == 0, name
        if name == "packing":
            assert out.count() == 8
            continue
        assert out.columns == docs.columns, name
        got = [(r["doc_id"], r["text"]) for r in out.collect()]
        if name == "line dedup":
            want = [(1, line), (5, ""), (5, "a unique line of another row with that id"), (None, line), (6, None), (7, ""), (7, "\t "), (8, "")]
            assert sorted(map(str, got)) == sorted(map(str, want))
        if name == "SimHash near-dedup":
            want = [(1, line), (5, "a unique line of another row with that id"), (None, line), (6, None)]
            assert sorted(map(str, got)) == sorted(map(str, want))


def test_pipeline_stages(spark, sf):
    import corpus_pipeline as cp

    docs = table(spark, sf, "documents")
    total, ids = docs.count(), {r[0] for r in docs.select("doc_id").collect()}
    from countlens.llm.common import written

    for name, stage in cp.STAGES:
        out = written(stage(spark, docs, sf), "test")
        if name != "packing":
            assert out.columns == ["doc_id", "text", "lang", "source", "n_chars"], name
            now = {r[0] for r in out.select("doc_id").collect()}
            assert now <= ids and out.count() <= total
            ids, total, docs = now, out.count(), out
    assert {r[0] for r in out.select("doc_id").distinct().collect()} == ids
    assert docs.where(F.col("n_chars") != F.length("text")).count() == 0
