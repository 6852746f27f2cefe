import math
import random
from collections import Counter

import duckdb
import pytest
from pyspark.sql import functions as F

from countlens.hashing import HashFamily, RandomTableHash, hash_diagnostics, row_dependence
from countlens.operators import baselines as base
from countlens.operators import sketch as sk

FAM = HashFamily(3, 50)
NASTY = ["", "über", "Über", "a" * 10_000, "0", "x y", "😀"]


def frame(spark, tokens, kind="string"):
    return spark.createDataFrame([(t,) for t in tokens], f"token {kind}")


def table(cells):
    return {(r["row"], r["bucket"]): r["cnt"] for r in cells.collect()}


def truth(tokens, fam=FAM):
    out = Counter()
    for t in tokens:
        for n, b in enumerate(fam.values(t)):
            out[n, b] += 1
    return dict(out)


def test_limbs_have_their_known_values():
    import hashlib

    d = hashlib.md5("über".encode()).hexdigest()
    assert (int(d[:8], 16) & (2**31 - 1), int(d[8:16], 16) & (2**31 - 1)) == (101197877, 757964323)


def test_spark_python_and_sql_agree(spark):
    rows = frame(spark, NASTY).select("token", FAM.buckets_of("token").alias("b")).collect()
    con = duckdb.connect()
    con.execute("create table t(token varchar)")
    con.executemany("insert into t values (?)", [[t] for t in NASTY])
    from countlens.plans import twin

    sql = {r[0]: list(r[1:]) for r in con.execute(twin.limbs("t", FAM)).fetchall()}
    for r in rows:
        assert list(r["b"]) == FAM.values(r["token"]) == sql[r["token"]]


def test_integer_family(spark):
    fam = HashFamily(2, 97, fingerprint="int")
    xs = [0, 1, 2**31, 2**62 - 1, 12345678901]
    got = {r["token"]: list(r["b"]) for r in frame(spark, xs, "long").select("token", fam.buckets_of("token").alias("b")).collect()}
    assert got == {x: fam.values(x) for x in xs}


def test_bad_families_are_refused():
    for bad in ({"rows": 0, "buckets": 5}, {"rows": 1, "buckets": 1, "fingerprint": "no"}):
        with pytest.raises(ValueError):
            HashFamily(**bad)


def test_hash_collides_as_often_as_it_should(spark):
    fam = HashFamily(4, 200)
    types = frame(spark, [f"w{i}" for i in range(4000)])
    for r in hash_diagnostics(types, "token", fam).collect():
        assert r["types"] == 4000
        assert abs(r["pair_collision_rate"] * 200 - 1) < 0.1
    for r in row_dependence(types, "token", HashFamily(2, 40)).collect():
        assert abs(r["pairs"] / (4000 * 3999 / 2 / 1600) - 1) < 0.3
    placed = RandomTableHash(2, 10).table(types, "token")
    assert placed.count() == 4000


@pytest.mark.parametrize("mode", ["cells", "types", "arrow"])
def test_build_modes_agree(spark, mode):
    random.seed(1)
    tokens = [random.choice(NASTY) for _ in range(300)]
    df = frame(spark, [*tokens, None])
    assert table(sk.build_sketch(df, "token", FAM, mode=mode)) == truth(tokens)
    assert table(sk.build_sketch(df.where("false"), "token", FAM, mode=mode)) == {}


def test_weights_equal_repeats_and_shards_add_up(spark):
    tokens = ["a"] * 3 + ["b"] * 5 + ["c"]
    df = frame(spark, tokens)
    weighted = df.groupBy("token").agg(F.count("*").alias("w"))
    whole = table(sk.build_sketch(df, "token", FAM))
    assert table(sk.build_sketch(weighted, "token", FAM, weight="w")) == whole
    parts = [sk.build_sketch(df.where(F.col("token") == t), "token", FAM) for t in "abc"]
    assert table(sk.merge(*parts)) == whole
    assert table(sk.subtract(sk.merge(*parts), parts[2])) == truth(["a"] * 3 + ["b"] * 5)


def test_point_queries_bound_the_truth_both_ways(spark):
    random.seed(2)
    tokens = [f"t{int(random.expovariate(0.05))}" for _ in range(2000)]
    df = frame(spark, tokens)
    fam = HashFamily(4, 30)
    cells = sk.build_sketch(df, "token", fam).persist()
    q = frame(spark, [*set(tokens), "never"])
    a = {r["token"]: r["cm"] for r in sk.point_query(cells, q, "token", fam).collect()}
    b = {r["token"]: min(r["counts"]) for r in sk.observed_counts(cells, q, "token", fam, broadcast_bytes=0).collect()}
    true = Counter(tokens)
    assert a == b and all(a[t] >= true[t] for t in a)
    cu = sk.build_conservative(df.withColumn("seq", F.monotonically_increasing_id()), "token", ["seq"], fam, shards=2)
    c = {r["token"]: r["cm"] for r in sk.point_query(cu, q, "token", fam).collect()}
    assert all(true[t] <= c[t] <= a[t] for t in a)


def test_share_beyond_the_bound_is_small(spark):
    tokens = [f"t{i % 700}" for i in range(5000)]
    df, over, n = frame(spark, tokens), 0, 0
    for seed in range(4):
        fam = HashFamily(2, 60, seed)
        cells = sk.build_sketch(df, "token", fam)
        bound = sk.guarantee_for(2, 60, 5000)
        for r in sk.point_query(cells, df.distinct(), "token", fam).collect():
            over += r["cm"] > Counter(tokens)[r["token"]] + bound["bound"]
            n += 1
    assert over / n <= bound["delta"] + 0.05
    assert sk.size_for(0.01, 0.01) == (5, 272)


def test_histogram_counts_empty_buckets(spark):
    h = sk.counter_histogram(sk.build_sketch(frame(spark, ["a", "a", "b"]), "token", FAM), FAM).collect()
    for n in range(FAM.rows):
        assert sum(r["cells"] for r in h if r["row"] == n) == FAM.buckets
        assert sum(r["cells"] * r["cnt"] for r in h if r["row"] == n) == 3


def test_inner_product_and_ranges_bound_the_truth(spark):
    fam = HashFamily(3, 200, fingerprint="int")
    xs, ys = [i % 17 for i in range(300)], [i % 23 for i in range(200)]
    e = sk.inner_product(*(sk.build_sketch(frame(spark, v, "long"), "token", fam) for v in (xs, ys))).first()["estimate"]
    true = sum(Counter(xs)[k] * Counter(ys)[k] for k in set(xs))
    assert true <= e <= true * 1.5
    cells = sk.build_dyadic(frame(spark, xs, "long"), "token", 5, fam)
    for r in sk.range_query(cells, [(3, 9), (0, 31), (5, 5)], 5, fam).collect():
        assert r["estimate"] >= sum(r["lo"] <= x <= r["hi"] for x in xs)
    for lo in range(0, 16):
        for hi in range(lo, 16):
            got = sorted(x for level, node in sk.dyadic_cover(lo, hi, 4) for x in range(node << level, (node + 1) << level))
            assert got == list(range(lo, hi + 1))


def test_prequential_counts(spark):
    random.seed(3)
    tokens = [random.randrange(12) for _ in range(200)]
    fam = HashFamily(2, 5, fingerprint="int")
    df = spark.createDataFrame(list(enumerate(tokens)), "seq long, token long")
    seen, want = Counter(), {}
    for i, t in enumerate(tokens):
        b = fam.values(t)
        want[i] = [seen[n, x] for n, x in enumerate(b)]
        for n, x in enumerate(b):
            seen[n, x] += 1
    for block in (None, F.floor(F.col("seq") / 30)):
        got = {r["seq"]: list(r["counts"]) for r in sk.prequential_counts(df, "token", ["seq"], fam, block).collect()}
        assert got == want


def test_codec(spark, tmp_path):
    cells = sk.build_sketch(frame(spark, ["a", "b", "a"]), "token", FAM)
    back, fam = sk.from_bytes(spark, sk.to_bytes(cells, FAM))
    assert fam == FAM and table(back) == table(cells)
    sk.save(cells, FAM, str(tmp_path / "s"))
    again, _ = sk.load(spark, str(tmp_path / "s"), FAM)
    assert table(again) == table(cells)
    with pytest.raises(ValueError):
        sk.load(spark, str(tmp_path / "s"), HashFamily(3, 51))


def test_baselines(spark):
    random.seed(4)
    tokens = [f"t{int(random.expovariate(0.2))}" for _ in range(3000)]
    df, true = frame(spark, tokens), Counter(tokens)
    q = df.distinct()
    array, fam = base.counting_bloom(df, "token", 300, 3)
    assert all(r["cbf"] >= true[r["token"]] for r in base.counting_bloom_query(array, q, "token", fam).collect())
    wide = HashFamily(5, 400)
    cs = base.count_sketch_query(base.count_sketch(df, "token", wide), q, "token", wide).collect()
    assert all(abs(r["cs"] - true[r["token"]]) < 150 for r in cs)
    cells = sk.build_sketch(df, "token", wide)
    for r in base.count_mean_min(cells, q, "token", wide, 3000).collect():
        assert 0 <= r["cmm"] <= true[r["token"]] + 300
    k = 8
    mg = {r["token"]: r["low"] for r in base.misra_gries(df.repartition(5), "token", k).collect()}
    assert len(mg) <= k
    for t, n in true.items():
        if n > 3000 / (k + 1):
            assert t in mg
        assert n - 3000 / (k + 1) <= mg.get(t, 0) <= n or (t not in mg and n <= 3000 / (k + 1))
    assert math.isclose(sk.guarantee_for(1, 1, 1)["eps"], math.e)
