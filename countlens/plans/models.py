"""Posterior shapes, partitions, the document model, keyed streams, simulated streams."""

from __future__ import annotations

import math

from pyspark.sql import functions as F

from countlens.hashing import HashFamily
from countlens.operators import accuracy as acc
from countlens.operators import baselines as base
from countlens.operators import beta_process as bp
from countlens.operators import empirical_bayes as eb
from countlens.operators import estimators as est
from countlens.operators import posterior as post
from countlens.operators import sketch as sk
from countlens.operators import sums
from countlens.sources import synth
from countlens.sources import tokens as tk
from countlens.sources.tables import load

from . import twin
from .registry import query
from .words import profile_sql

SHAPES = (0.1, 0.5, 0.9, 1.0, 2.0, 10.0)

#: Counters of the single-row forms: how many line numbers the orders have, how many lines the parts have.
OF_ORDERS = "SELECT DISTINCT CAST(count(DISTINCT l_linenumber) AS BIGINT) AS c FROM lineitem GROUP BY l_orderkey"
OF_PARTS = "SELECT DISTINCT count(*) AS c FROM lineitem GROUP BY l_partkey"


def of_orders(spark, d):
    return load(spark, d, "lineitem").groupBy("l_orderkey").agg(F.count_distinct("l_linenumber").alias("c")).select("c").distinct()


def of_parts(spark, d):
    return load(spark, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("c")).select("c").distinct()



@query("post_single_shapes", f"SELECT c, a, CAST(k AS BIGINT) AS k, round(exp(ln(a) + lgamma(c + 1) - lgamma(c + a) - ln(a + c) + lgamma(c - k + a) - lgamma(c + 1 - k)), 9) AS p FROM (SELECT *, unnest(range(0, c + 1)) AS k FROM ({OF_ORDERS}), (VALUES {', '.join(f'({a!r}::DOUBLE)' for a in SHAPES)}) v(a))")
def post_single_shapes(spark, d):
    """The counters of the orders under several concentrations."""
    out, cs = None, of_orders(spark, d)
    for a in SHAPES:
        one = cs.select("c", F.posexplode(post.posterior_single(F.col("c"), a)).alias("k", "p")).select("c", F.lit(a).alias("a"), F.col("k").cast("long").alias("k"), F.round("p", 9).alias("p"))
        out = one if out is None else out.unionByName(one)
    return out


THREE = [10, 12, 15]


@query("post_three_counters", f"WITH obs AS (SELECT [10, 12, 15] AS counts), {twin.posterior('obs', 0.5)}, {twin.summary()} SELECT CAST(p.k AS BIGINT) AS k, round(p.p, 9) AS p, round(s.mean, 8) AS mean, CAST(s.median AS BIGINT) AS median, CAST(s.map AS BIGINT) AS map FROM pm p, sm s")
def post_three_counters(spark, d):
    df = post.posterior(spark.createDataFrame([(THREE,)], "counts array<bigint>"), 0.5)
    p = F.col("pmf")
    df = df.select("pmf", F.round(est.mean(p), 8).alias("mean"), est.median(p).alias("median"), est.mode(p).alias("map"))
    return df.select(F.posexplode("pmf").alias("k", "p"), "mean", "median", "map").select(F.col("k").cast("long").alias("k"), F.round("p", 9).alias("p"), "mean", "median", "map")


@query("post_single_mean_closed", f"SELECT c, a, round(c / (1 + a), 8) AS mean, round(CASE WHEN 3 >= c THEN 1 ELSE exp(lgamma(4 + a) + lgamma(c + 1) - lgamma(4) - lgamma(c + 1 + a)) END, 8) AS within3 FROM ({OF_PARTS}), (VALUES (0.3::DOUBLE), (0.8), (1.0), (3.0)) v(a)")
def post_single_mean_closed(spark, d):
    c, out, cs = F.col("c"), None, of_parts(spark, d)
    for a in (0.3, 0.8, 1.0, 3.0):
        one = cs.select("c", F.lit(a).alias("a"), F.round(post.single_mean(c, a), 8).alias("mean"), F.round(post.single_cdf(F.lit(3), c, a), 8).alias("within3"))
        out = one if out is None else out.unionByName(one)
    return out


@query("gap_kernel", f"SELECT CAST(g AS BIGINT) AS g, round(lgamma(g + 0.75) - lgamma(g + 1), 8) AS u FROM (SELECT unnest(range(0, max(c) + 1)) AS g FROM ({OF_PARTS}))")
def gap_kernel(spark, d):
    """The kernel for all gaps of the parts' counters."""
    top = of_parts(spark, d).agg(F.max("c")).first()[0]
    return post.gap_kernel(spark, 0.75, int(top or 0)).withColumn("u", F.round("u", 8))


@query("gamma_columns", "SELECT i, round(lgamma(0.05 + i * i / 7.0), 4) AS lg FROM (SELECT DISTINCT l_partkey % 2000 AS i FROM lineitem)")
def gamma_columns(spark, d):
    from countlens.functions.gamma import lgamma

    i = F.col("i")
    keys = load(spark, d, "lineitem").select((F.col("l_partkey") % 2000).alias("i")).distinct()
    return keys.select("i", F.round(lgamma(F.lit(0.05) + i * i / 7.0), 4).alias("lg"))


#: Partitions of the lines of each fiftieth of the parts into parts.
PARTITIONS = "SELECT l_partkey % 50 AS pid, size, count(*) AS multiplicity FROM (SELECT l_partkey, count(*) AS size FROM lineitem GROUP BY l_partkey) GROUP BY ALL"


def partitions(spark, d):
    sizes = load(spark, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("size"))
    return sizes.groupBy((F.col("l_partkey") % 50).alias("pid"), "size").agg(F.count("*").alias("multiplicity"))


@query("partition_probability", f"SELECT pid, round(lgamma(sum(size * multiplicity) + 1) + sum(multiplicity) * ln(1.7) + lgamma(1.7) - lgamma(sum(size * multiplicity) + 1.7) - sum(multiplicity * ln(size) + lgamma(multiplicity + 1)), 4) AS logp FROM ({PARTITIONS}) GROUP BY pid")
def partition_probability(spark, d):
    return post.partition_logprob(partitions(spark, d), 1.7).withColumn("logp", F.round("logp", 4))


@query("partition_join_size", f"WITH p AS (SELECT size, sum(multiplicity) AS n FROM ({PARTITIONS}) GROUP BY size), c AS (SELECT count(*) AS c FROM lineitem WHERE l_partkey IS NOT NULL) SELECT CAST(size AS BIGINT) AS k, round(n * size / (1.7::DOUBLE + c), 9) AS p FROM p, c UNION ALL SELECT 0, round(1.7::DOUBLE / (1.7::DOUBLE + c), 9) FROM c")
def partition_join_size(spark, d):
    """The parts of all lines as one known partition."""
    p = partitions(spark, d)
    c = p.agg(F.coalesce(F.sum(F.col("size") * F.col("multiplicity")), F.lit(0))).first()[0]
    return post.join_size_given_partition(p, int(c), 1.7).withColumn("p", F.round("p", 9))


@query("expected_subsets", f"SELECT c, CAST(k AS BIGINT) AS k, round(exp(ln(1.7 / k) + lgamma(c - k + 1.7) + lgamma(c + 1) - lgamma(c + 1.7) - lgamma(c - k + 1)), 6) AS n FROM (SELECT c, unnest(range(1, c + 1)) AS k FROM ({OF_PARTS}))")
def expected_subsets(spark, d):
    ks = of_parts(spark, d).select("c", F.explode(F.sequence(F.lit(1).cast("long"), "c")).alias("k"))
    return ks.withColumn("n", F.round(post.expected_subsets(F.col("k"), F.col("c"), 1.7), 6))


@query("marginal_enumerated", f"SELECT c, CAST(k AS BIGINT) AS k, round(exp(ln(1.7) + lgamma(c + 1) - lgamma(c + 1.7) - ln(1.7 + c) + lgamma(c - k + 1.7) - lgamma(c + 1 - k)), 9) AS p FROM (SELECT c, unnest(range(0, c + 1)) AS k FROM ({OF_ORDERS}))")
def marginal_enumerated(spark, d):
    """Summing over all partitions of the orders' counters gives the closed form."""
    out = None
    for c in sorted(r["c"] for r in of_orders(spark, d).collect()):
        one = post.marginal_by_enumeration(spark, c, 1.7).select(F.lit(c).cast("long").alias("c"), "k", F.round("p", 9).alias("p"))
        out = one if out is None else out.unionByName(one)
    return spark.createDataFrame([], "c long, k long, p double") if out is None else out


@query("crp_predictive_users", "WITH e AS (SELECT user_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS eta, row_number() OVER (ORDER BY ts, event_id) AS m, event_id FROM events) SELECT event_id, eta, round((CASE WHEN eta > 0 THEN eta ELSE 70.0 END) / (70.0 + m - 1), 9) AS p FROM e")
def crp_predictive_users(spark, d):
    """Chance of each arrival given those before it.  The rank over the whole stream comes from two
    levels: a count for each day, and a rank within the day."""
    from pyspark.sql import Window

    e = load(spark, d, "events").select("event_id", "ts", "user_id", F.to_date("ts").alias("day"))
    per_day = e.groupBy("day").agg(F.count("*").alias("n"))
    before = per_day.withColumn("before", F.coalesce(F.sum("n").over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    own = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    e = e.join(F.broadcast(before.select("day", "before")), "day").withColumn("m", F.col("before") + F.row_number().over(Window.partitionBy("day").orderBy("ts", "event_id")))
    e = e.withColumn("eta", F.count("*").over(own))
    return e.select("event_id", "eta", F.round(post.crp_predictive(F.col("eta"), F.col("m"), 70.0), 9).alias("p"))


# Keyed streams
USERS = HashFamily(4, 64, fingerprint="int")
PARTS = HashFamily(4, 500, fingerprint="int")


def _int_stream(col: str, table: str) -> str:
    return f"SELECT {col} AS token FROM {table}"


@query("alpha_profile_users", f"WITH {twin.cells(_int_stream('user_id', 'events'), USERS)}, hist AS (SELECT cnt, count(*) AS cells FROM cells GROUP BY cnt UNION ALL SELECT 0, 256 - count(*) FROM cells) {profile_sql('hist', USERS, (1.0, 10.0, 70.0, 500.0))}")
def alpha_profile_users(spark, d):
    c = sk.build_sketch(load(spark, d, "events"), "user_id", USERS)
    grid = spark.createDataFrame([(x,) for x in (1.0, 10.0, 70.0, 500.0)], "alpha double")
    return eb.alpha_profile(sk.counter_histogram(c, USERS), grid, USERS).withColumn("ll", F.round("ll", 2))


@query("cm_weighted_lineitem", f"WITH t AS (SELECT l_partkey AS token, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS w FROM lineitem GROUP BY ALL), cells_h AS ({twin.limbs('t', PARTS, keep='w')}) SELECT row, bucket, CAST(sum(w) AS BIGINT) AS cnt FROM ({' UNION ALL '.join(f'SELECT w, CAST({n} AS INTEGER) AS row, b{n} AS bucket FROM cells_h' for n in range(4))}) GROUP BY ALL")
def cm_weighted_lineitem(spark, d):
    """Quantities as weights."""
    return sk.build_sketch(load(spark, d, "lineitem").select("l_partkey", F.col("l_quantity").cast("long").alias("q")), "l_partkey", PARTS, weight="q")


@query("cm_inner_product_partkey", f"WITH {twin.cells(_int_stream('l_partkey', 'lineitem'), PARTS, 'a')}, {twin.cells(_int_stream('p_partkey', 'part'), PARTS, 'b')} SELECT CAST(min(s) AS BIGINT) AS estimate, (SELECT count(*) FROM lineitem JOIN part ON l_partkey = p_partkey) AS truth FROM (SELECT a.row, sum(a.cnt * b.cnt) AS s FROM a JOIN b USING (row, bucket) GROUP BY a.row)")
def cm_inner_product_partkey(spark, d):
    """The size of a join from two sketches, with the true size."""
    li, pa_ = load(spark, d, "lineitem"), load(spark, d, "part")
    e = sk.inner_product(sk.build_sketch(li, "l_partkey", PARTS), sk.build_sketch(pa_, "p_partkey", PARTS))
    truth = li.join(pa_, li.l_partkey == pa_.p_partkey).agg(F.count("*").alias("truth"))
    return e.crossJoin(truth)


BITS = 12
RANGES = [(1, 10), (5, 100), (50, 777), (0, 4095)]
DYADIC = HashFamily(4, 2000, fingerprint="int")


def _range_sql() -> str:
    levels = f"SELECT level, l_partkey >> level AS token FROM lineitem, range(0, {BITS + 1}) r(level) WHERE l_partkey BETWEEN 0 AND {(1 << BITS) - 1}"
    parts = ", ".join(f"({lo}, {hi}, {level}, {node}, {n}, {b})" for lo, hi in RANGES for level, node in sk.dyadic_cover(lo, hi, BITS) for n, b in enumerate(DYADIC.values(node)))
    return f"WITH {twin.cells(levels, DYADIC, extra='level')}, w(lo, hi, level, node, row, bucket) AS (VALUES {parts}), m AS (SELECT lo, hi, w.level, node, min(coalesce(cnt, 0)) AS c FROM w LEFT JOIN cells USING (level, row, bucket) GROUP BY ALL) SELECT CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi, CAST(sum(c) AS BIGINT) AS estimate FROM m GROUP BY ALL"


@query("cm_range_partkey", _range_sql())
def cm_range_partkey(spark, d):
    """Levels enough for the largest key; the SQL stops at BITS."""
    li = load(spark, d, "lineitem")
    bits = max(BITS, int(li.agg(F.max("l_partkey")).first()[0] or 0).bit_length())
    return sk.range_query(sk.build_dyadic(li, "l_partkey", bits, DYADIC), RANGES, bits, DYADIC)


TYPES = HashFamily(4, 16)


@query("event_type_cm", f"WITH {twin.cells(_int_stream('event_type', 'events'), TYPES)}, q AS (SELECT event_type AS token, count(*) AS eta FROM events GROUP BY ALL), {twin.observed('q', TYPES, keep='token, eta')} SELECT token, eta, CAST(list_min(counts) AS BIGINT) AS cm FROM obs")
def event_type_cm(spark, d):
    e = load(spark, d, "events")
    return sk.point_query(sk.build_sketch(e, "event_type", TYPES), base.exact_counts(e, "event_type"), "token", TYPES)


@query("json_tokens_cm", f"WITH s AS (SELECT json_extract_string(props, '$.k') AS token FROM events), {twin.cells('SELECT token FROM s', USERS.__class__(4, 64))} SELECT * FROM cells")
def json_tokens_cm(spark, d):
    return sk.build_sketch(load(spark, d, "events").select(tk.json_key(F.col("props"), "k").alias("token")), "token", HashFamily(4, 64), mode="types")


def _near_uniform(col: str, table: str, fam: HashFamily, a: float) -> str:
    return f"WITH {twin.cells(_int_stream(col, table), fam)}, q AS (SELECT {col} AS token, count(*) AS eta FROM {table} GROUP BY ALL), {twin.observed('q', fam, keep='token, eta')}, {twin.posterior('obs', a)}, {twin.summary()} SELECT o.token, o.eta, round(s.mean, 3) AS mean, CAST(s.median AS BIGINT) AS median, CAST(s.map AS BIGINT) AS map FROM obs o JOIN sm s ON s.counts = list_sort(o.counts)"


CUSTOMERS = HashFamily(4, 128, fingerprint="int")


@query("near_uniform_customers", _near_uniform("o_custkey", "orders", CUSTOMERS, 10.6))
def near_uniform_customers(spark, d):
    """Concentration above the buckets: distributions fall and the mode is 0."""
    o = load(spark, d, "orders")
    seen = sk.observed_counts(sk.build_sketch(o, "o_custkey", CUSTOMERS), base.exact_counts(o, "o_custkey"), "token", CUSTOMERS)
    return post.summaries(seen, 10.6).select("token", "eta", F.round("mean", 3).alias("mean"), "median", "map")


def _prequential_sql(table: str, col: str, order: str, fam: HashFamily, keep: str) -> str:
    b = f"SELECT {keep}, b0, b1, b2, b3 FROM (SELECT *, {', '.join(f'{fam.bucket_sql(n, "hi", "lo")} AS b{n}' for n in range(4))} FROM (SELECT *, {fam.limbs_sql(col)[0]} AS hi, {fam.limbs_sql(col)[1]} AS lo FROM {table}))"
    counts = ", ".join(f"count(*) OVER (PARTITION BY b{n} ORDER BY {order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS c{n}" for n in range(4))
    return f"SELECT {keep}, {counts} FROM ({b})"


@query("prequential_users", _prequential_sql("events", "user_id", "ts, event_id", USERS, "event_id, user_id, ts").replace("SELECT event_id, user_id, ts, count", "SELECT event_id, user_id, count", 1))
def prequential_users(spark, d):
    """What each event's counters held when it came."""
    e = load(spark, d, "events").select("event_id", "ts", "user_id")
    out = sk.prequential_counts(e, "user_id", ["ts", "event_id"], USERS, block=F.to_date("ts"))
    return out.select("event_id", "user_id", *(F.col("counts")[n].alias(f"c{n}") for n in range(4)))


@query("prequential_parts", "WITH p AS (" + _prequential_sql("lineitem", "l_partkey", "l_orderkey, l_linenumber, l_partkey", PARTS, "l_orderkey, l_linenumber, l_partkey") + ") SELECT l_partkey % 50 AS part_group, count(*) AS n, CAST(sum(least(c0, c1, c2, c3)) AS BIGINT) AS cm, CAST(sum(c0) AS BIGINT) AS c0 FROM p GROUP BY ALL")
def prequential_parts(spark, d):
    """Lines are not unique by any key, so equal ones are told apart by a running number."""
    from pyspark.sql import Window

    li = load(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey")
    keys = ["l_orderkey", "l_linenumber", "l_partkey"]
    li = li.withColumn("n", F.row_number().over(Window.partitionBy(*keys).orderBy(*keys)))
    out = sk.prequential_counts(li, "l_partkey", [*keys, "n"], PARTS, block=F.floor(F.col("l_orderkey") / 1000))
    return out.groupBy((F.col("l_partkey") % 50).alias("part_group")).agg(F.count("*").alias("n"), F.sum(F.array_min("counts")).alias("cm"), F.sum(F.col("counts")[0]).alias("c0"))


@query("heavy_screen_events", f"WITH {twin.cells(_int_stream('user_id', 'events'), USERS)}, q AS (SELECT DISTINCT user_id AS token FROM events), {twin.observed('q', USERS, keep='token')}, {twin.posterior('obs', 70.0 / 64)}, t AS (SELECT counts, sum(CASE WHEN k >= 30 THEN p ELSE 0 END) AS p30 FROM pm GROUP BY counts) SELECT o.token, round(t.p30, 6) AS p30 FROM obs o JOIN t ON t.counts = list_sort(o.counts) WHERE t.p30 > 0.2")
def heavy_screen_events(spark, d):
    """Users that are likely to have thirty events or more."""
    e = load(spark, d, "events")
    seen = sk.observed_counts(sk.build_sketch(e, "user_id", USERS), e.select(F.col("user_id").alias("token")).distinct(), "token", USERS)
    e = sums.measured(seen, sums.Product(70.0 / 64), {"p30": sums.at_least(30)})
    return e.where("p30 > 0.2").select("token", F.round("p30", 6).alias("p30"))


# Documents as sets
DOCS = HashFamily(4, 8000)
BASKETS = HashFamily(4, 8000, fingerprint="int")
CONC, MASS, DISC = 2.0, 400.0, 0.3


def _doc_set_sql() -> str:
    return f"SELECT unnest(list_distinct(regexp_extract_all(lower(text), '{twin.WORD}'))) AS token FROM documents"


@query("doc_frequency_truth", f"SELECT token, count(*) AS df FROM ({_doc_set_sql()}) GROUP BY token")
def doc_frequency_truth(spark, d):
    return bp.document_frequency(tk.document_sets(load(spark, d, "documents")), "tokens")


@query("doc_cells_words", f"WITH {twin.cells(_doc_set_sql(), DOCS)} SELECT * FROM cells")
def doc_cells_words(spark, d):
    return bp.build_document_sketch(tk.document_sets(load(spark, d, "documents")), "tokens", DOCS)


def _doc_post_sql(stream: str, fam: HashFamily, conc: float, mass: float, disc: float) -> str:
    m = mass / fam.buckets
    new = f"{math.lgamma(1 + conc) - math.lgamma(conc + disc)!r} + lgamma(c + {conc + disc!r}) - lgamma(c + {1 + conc!r})"
    seen = f"{math.log(m) + math.lgamma(1 + conc) - math.lgamma(1 - disc) - math.lgamma(conc + disc)!r} + lgamma(c + 1) + lgamma(greatest(k, 1) - {disc!r}) + lgamma(c - k + {conc + disc!r}) - lgamma(c - k + 1) - lgamma(greatest(k, 1) + 1) - lgamma(c + {conc!r}) + ln((greatest(k, 1) - {disc!r}) / (c + {conc!r}))"
    return f"""WITH {twin.cells(stream, fam)}, q AS (SELECT token, count(*) AS df FROM ({stream}) GROUP BY token), {twin.observed('q', fam, keep='token, df')},
v AS (SELECT DISTINCT list_sort(counts) AS counts FROM obs), k AS (SELECT counts, unnest(range(0, list_min(counts) + 1)) AS k FROM v),
l AS (SELECT counts, k, list_sum(list_transform(counts, lambda c: CASE WHEN k = 0 THEN {new} ELSE {seen} END)) AS l FROM k),
w AS (SELECT counts, k, exp(l - max(l) OVER (PARTITION BY counts)) AS w FROM l), s AS (SELECT counts, sum(k * w) / sum(w) AS mean FROM w GROUP BY counts)
SELECT o.token, o.df, round(s.mean, 4) AS mean FROM obs o JOIN s ON s.counts = list_sort(o.counts)"""


def _words_of_sets(spark, d):
    return tk.document_sets(load(spark, d, "documents")).select(F.explode("tokens").alias("token"))


def _parts_of_baskets(spark, d):
    """Pairs told apart as pairs of numbers, never gathered into arrays."""
    return load(spark, d, "lineitem").select("l_orderkey", F.col("l_partkey").alias("token")).distinct().select("token")


def _doc_post(spark, d, flat, fam, conc, mass, disc):
    """flat: (token), once for each document that holds it.  Documents are taken apart and counted once, and the sketch
    of their sets is that of the counts; these are kept meanwhile."""
    q = sums.kept(flat(spark, d).where("token is not null").groupBy("token").agg(F.count("*").alias("df")))
    seen = sk.observed_counts(sk.build_sketch(q, "token", fam, weight="df"), q, "token", fam)
    model = sums.Documents(conc, mass / fam.buckets, disc)
    return sums.measured(seen, model, {"mean": sums.MEASURES["mean"]}).select("token", "df", F.round("mean", 4).alias("mean"))


@query("doc_post_words", _doc_post_sql(_doc_set_sql(), DOCS, CONC, MASS, DISC))
def doc_post_words(spark, d):
    """Document frequencies of all words."""
    return _doc_post(spark, d, _words_of_sets, DOCS, CONC, MASS, DISC)


@query("doc_post_baskets", _doc_post_sql("SELECT DISTINCT l_orderkey AS doc, l_partkey AS token FROM lineitem", BASKETS, 1.0, 4.0, 0.1))
def doc_post_baskets(spark, d):
    return _doc_post(spark, d, _parts_of_baskets, BASKETS, 1.0, 4.0, 0.1)


@query("doc_post_no_discount", _doc_post_sql("SELECT DISTINCT l_orderkey AS doc, l_partkey AS token FROM lineitem", BASKETS, 1.0, 4.0, 0.0))
def doc_post_no_discount(spark, d):
    """The two-parameter model, whose vocabulary grows with the logarithm."""
    return _doc_post(spark, d, _parts_of_baskets, BASKETS, 1.0, 4.0, 0.0)


CONVERSATIONS = HashFamily(4, 8000)


@query("doc_cells_conversations", f"WITH {twin.cells(f'SELECT DISTINCT conv_id, unnest(regexp_extract_all(lower(text), {chr(39)}{twin.WORD}{chr(39)})) AS token FROM conversations', CONVERSATIONS)} SELECT * FROM cells")
def doc_cells_conversations(spark, d):
    return bp.build_document_sketch(tk.conversation_sets(load(spark, d, "conversations")), "tokens", CONVERSATIONS)


@query("doc_vocab_growth", f"SELECT CAST(m AS BIGINT) AS m, round({MASS / DISC * math.exp(math.lgamma(1 + CONC) - math.lgamma(CONC + DISC))!r} * pow(m, {DISC}), 4) AS vocabulary, round({MASS!r} * exp({math.lgamma(1 + CONC) - math.lgamma(CONC + DISC)!r} + lgamma(m + {CONC + DISC!r}) - lgamma(m + {1 + CONC!r})), 6) AS novel FROM (SELECT sum(n) OVER (ORDER BY month) AS m FROM (SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n FROM orders GROUP BY ALL))")
def doc_vocab_growth(spark, d):
    """Orders as documents: the expected vocabulary after those of each month."""
    from pyspark.sql import Window

    months = load(spark, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count("*").alias("n"))
    m = months.select(F.sum("n").over(Window.orderBy("month")).alias("m"))
    return m.select("m", F.round(bp.expected_vocabulary(F.col("m"), CONC, MASS, DISC), 4).alias("vocabulary"), F.round(bp.ibp_novel_rate(F.col("m"), CONC, MASS, DISC), 6).alias("novel"))


@query("doc_single_unit_mass", f"WITH k AS (SELECT c, unnest(range(0, c + 1)) AS k FROM ({OF_ORDERS})), l AS (SELECT c, k, CASE WHEN k = 0 THEN lgamma(2) - lgamma(1.5) + lgamma(c + 1.5) - lgamma(c + 2) ELSE lgamma(2) - lgamma(0.5) - lgamma(1.5) + lgamma(c + 1) + lgamma(greatest(k, 1) - 0.5) + lgamma(c - k + 1.5) - lgamma(c + 1 - k) - lgamma(greatest(k, 1) + 1) - lgamma(c + 1) + ln((greatest(k, 1) - 0.5) / (c + 1)) END AS l FROM k) SELECT c, CAST(k AS BIGINT) AS k, round(exp(l), 10) AS p FROM l")
def doc_single_unit_mass(spark, d):
    """With unit mass the printed form sums to one by itself."""
    df = bp.doc_posterior_single(of_orders(spark, d), "c", 1.0, 1.0, 0.5)
    return df.select("c", F.posexplode("pmf").alias("k", "p")).select("c", F.col("k").cast("long").alias("k"), F.round("p", 10).alias("p"))


@query("doc_collisions", f"WITH t AS (SELECT doc_id, unnest(list_distinct(regexp_extract_all(lower(text), '{twin.WORD}'))) AS token FROM documents), h AS ({twin.limbs('t', DOCS, keep='doc_id')}), c AS (SELECT doc_id, count(*) AS n, count(DISTINCT b0) AS used FROM h GROUP BY doc_id) SELECT (SELECT count(*) FROM documents) AS documents, round(sum(n) / (SELECT count(*) FROM documents), 4) AS mean_tokens, round(sum(n) / (SELECT count(*) FROM documents) / 8000, 8) AS tokens_per_bucket, round(sum(n - used) / sum(n), 6) AS collided_share FROM c")
def doc_collisions(spark, d):
    out = bp.doc_collision_check(tk.document_sets(load(spark, d, "documents")), "tokens", DOCS)
    return out.select("documents", F.round("mean_tokens", 4).alias("mean_tokens"), F.round("tokens_per_bucket", 8).alias("tokens_per_bucket"), F.round("collided_share", 6).alias("collided_share"))


@query("doc_fit")
def doc_fit(spark, d):
    f = bp.fit_beta_process(tk.document_sets(load(spark, d, "documents")), "tokens")
    return spark.createDataFrame([(f.conc, f.mass, f.disc, f.loglik, f.documents)], "conc double, mass double, disc double, loglik double, documents long")


# Simulated streams
@query("synthetic_dp")
def synthetic_dp(spark, d):
    """Recovery of the concentration on streams drawn from the prior.  Tokens are small consecutive integers,
    which have too little entropy for the plain integer family, so they are hashed as strings."""
    rows = []
    for alpha in (10.0, 100.0, 1000.0):
        fam = HashFamily(4, int(alpha * 2))
        s = synth.dp_stream(spark, 20000, alpha, seed=7)
        f = eb.fit_alpha(sk.build_sketch(s, "token", fam), fam)
        rows.append((alpha, round(f.alpha, 3), round(abs(math.log(f.alpha / alpha)), 4), f.at_bound))
    return spark.createDataFrame(rows, "alpha double, fitted double, log_error double, at_bound boolean")


@query("calibration_pit")
def calibration_pit(spark, d):
    """The events from the day in which four fifths have come, as queries: coverage and log score of both ways to combine."""
    from pyspark.sql import Window

    alpha, out = 70.0, None
    e = load(spark, d, "events").where("user_id is not null").select("event_id", "ts", "user_id", F.to_date("ts").alias("day"))
    days = sorted((r["day"], r["n"]) for r in e.groupBy("day").agg(F.count("*").alias("n")).collect())
    m, gone, late = sum(n for _, n in days), 0, None
    for day, n in days:
        late = day if late is None or gone < 0.8 * m else late
        gone += n
    own = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    e = e.withColumn("eta", F.count("*").over(own))
    for rows in (1, 4):
        fam = HashFamily(rows, 200)
        seen = sk.prequential_counts(e, "user_id", ["ts", "event_id"], fam, block=F.col("day")).where(F.col("day") >= F.lit(late))
        for combine in ("product", "prior_once"):
            model = sums.Product(alpha / 200, m, alpha) if combine == "prior_once" else sums.Product(alpha / 200)
            p = sums.middles(seen, model, "eta", level=0.9)
            share = lambda x: F.sum(x * F.col("n")) / F.sum("n")
            one = p.agg(
                F.lit(rows).alias("n_rows"), F.lit(combine).alias("combine"), F.sum("n").alias("n"), share(F.col("k").between(F.col("lo"), F.col("hi")).cast("double")).alias("coverage"),
                share(F.col("hi") - F.col("lo")).alias("mean_width"), share(F.log(F.greatest("p", F.lit(1e-300)))).alias("log_score"),
            )
            out = one if out is None else out.unionByName(one)
    return out


@query("synthetic_beta")
def synthetic_beta(spark, d):
    """Vocabulary of simulated documents against its expected growth, and the fitted parameters."""
    docs = synth.beta_documents(spark, 400, 1.0, 20.0, 0.4, seed=5)
    f = bp.fit_beta_process(docs, "tokens", 400)
    vocab = docs.select(F.explode("tokens").alias("t")).distinct().count()
    expected = 20.0 / 0.4 * math.exp(math.lgamma(2.0) - math.lgamma(1.4)) * 400**0.4
    return spark.createDataFrame([(vocab, expected, f.conc, f.mass, f.disc)], "vocabulary long, expected double, conc double, mass double, disc double")


@query("posterior_blocks_large")
def posterior_blocks_large(spark, d):
    """Counters up to a billion in a few thousand blocks, with two-sided bounds."""
    rows = [(1, [10, 12, 15]), (2, [5000, 5200, 5100, 6000]), (3, [10**6, 10**6 + 50, 10**6 + 7, 2 * 10**6]), (4, [10**9, 10**9 + 1000])]
    return post.posterior_blocks(spark.createDataFrame(rows, "qid long, counts array<bigint>"), 0.75)
