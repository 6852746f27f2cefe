"""Removal of lines that repeat, exactly or within a few edits, by a segment-partition edit join.

All of it is DataFrame expressions.  Two strings within e edits of each other share at least one of the
e + 1 segments of the shorter one, at a place that the edits to its left and right allow.  So each
distinct line is indexed under the hashes of its segments, and probes, for each length that it may be
compared with, the hashes of its own substrings that such a segment could be.

A key that many lines share is split further, without loss: an edit changes the letters of two classes
at most, so of 2 e + 2 classes of letters two keep their whole subsequence, and both lines meet under
the segment and those two subsequences.  Each line is first compared with the earliest one under each
of its keys; only lines that this doesn't prove near are compared with the rest.  Candidates must have
nearly the same letters and agree on most of eight finer segments; those that do are verified by an
edit automaton whose states are bits of a word: one bit for each diagonal of the band, one group of
bits for each number of edits.
"""

from __future__ import annotations

import itertools

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from countlens.functions.binding import let

from .common import discard, table, text_or_empty, unused, written

EDITS = 2
#: Shorter lines are compared exactly only: two edits would make many of them alike.
LEAST_FUZZY = 24
#: Segments of the cheap test that comes before verification.
FINE = 8


def segment(n: Column, i: int, parts: int) -> tuple[Column, Column]:
    """(start from 1, length) of segment i of a string of length n; the later segments are the longer."""
    base, extra = F.call_function("div", n, F.lit(parts)).cast("int"), n % parts
    longer_before = F.greatest(F.lit(0), F.lit(i - parts) + extra)
    return base * i + longer_before + 1, base + F.when(F.lit(i) >= parts - extra, 1).otherwise(0)


def line_keys(line: Column, m: Column, edits: int, least: int) -> Column:
    """array<long>: first the index keys of a line of length m, its own edits + 1 segments; then its probe
    keys, the substrings that can be segment i of a line of length m - shorter: i edits at most lie
    before it, edits - i at most after it.  Null stands for a place outside the line."""
    def key(n: Column, i: int, start: Column, length: Column) -> Column:
        return F.xxhash64(n, F.lit(i), F.substring(line, start, length))

    out = [key(m, i, *segment(m, i, edits + 1)) for i in range(edits + 1)]
    for shorter in range(edits + 1):
        n = (m - shorter).cast("int")
        for i in range(edits + 1):
            start, length = segment(n, i, edits + 1)
            for move in range(max(-i, shorter - (edits - i)), min(i, shorter + (edits - i)) + 1):
                if shorter or move:
                    at = start + move
                    out.append(F.when((n >= least) & (at >= 1) & (at + length - 1 <= m), key(n, i, at, length)))
    return F.array(*out)


def mostly_equal(a: Column, b: Column, n: Column, edits: int) -> Column:
    """Each edit spoils one of a's fine segments at most; the others stand in b, moved by edits at most.
    True for all pairs within the number of edits, and for few others."""
    hits = None
    for i in range(FINE):
        start, length = segment(n, i, FINE)
        lo = F.greatest(F.lit(1), start - edits)
        hit = F.substring(b, lo, length + edits + (start - lo)).contains(F.substring(a, start, length)).cast("int")
        hits = hit if hits is None else hits + hit
    return hits >= FINE - edits


def within_edits(a: Column, b: Column, edits: int) -> Column:
    """Whether a becomes b by that many insertions, deletions and substitutions at most.

    Bit d + edits of group e says that j letters of b and j + d letters of a are matched with e edits.
    A letter of b moves all groups at once: equal letters keep a diagonal, a substitution keeps it at
    one edit more, an insertion moves one diagonal down, a deletion one up.
    """
    width = 2 * edits + 1
    full = (1 << width) - 1

    def match(x: Column, letter: Column, j: Column) -> Column:
        mask = None
        for d in range(-edits, edits + 1):
            bit = F.when(F.get(x, j + d) == letter, 1 << (d + edits)).otherwise(0)
            mask = bit if mask is None else mask.bitwiseOR(bit)
        return mask

    masks = let(F.split(a, ""), lambda x: F.transform(F.split(b, ""), lambda letter, j: match(x, letter, j)))

    def group(state: Column, e: int) -> Column:
        return F.shiftright(state, e * width).bitwiseAND(F.lit(full))

    def step(state: Column, mask: Column) -> Column:
        new = group(state, 0).bitwiseAND(mask)
        packed = new
        for e in range(1, edits + 1):
            old, less = group(state, e), group(state, e - 1)
            new = (
                old.bitwiseAND(mask).bitwiseOR(less).bitwiseOR(F.shiftright(less, 1)).bitwiseOR(F.shiftleft(new, 1))
            ).bitwiseAND(F.lit(full))
            packed = packed.bitwiseOR(F.shiftleft(new, e * width))
        return packed

    start = sum(sum(1 << (d + edits) for d in range(e + 1)) << (e * width) for e in range(edits + 1))
    end = F.aggregate(masks, F.lit(start), step)
    shift = F.length(a) - F.length(b) + edits + edits * width
    return F.when(F.abs(F.length(a) - F.length(b)) > edits, False).otherwise(
        F.call_function("shiftright", end, shift.cast("int")).bitwiseAND(F.lit(1)) == 1
    )


#: Letters whose counts are compared before two lines are.
LETTERS = "abcdefghijklmnopqrstuvwxyz"
#: White space that a blank line may consist of.
BLANK = " \t\r\x0b\x0c"
#: A line with more than this share of all repeats is broadcast; there are fewer of them than its inverse.
FREQUENT = 1 / 50_000
#: A key with more than this share of the rows of frequent keys is not dealt to one task.
HOT = 1 / 2_000
#: Up to so many ids of candidate lines (16 bytes each) are broadcast; more are joined by a shuffle.
BROADCAST_IDS = 2_000_000


def lines_of(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc, th, no, line, h1, h2): lines that hold more than white space, numbered from 0 within their text.
    doc and th, a hash of the text, stand for the document; h1 and h2 are 96 bits that stand for the line."""
    text = text_or_empty(text_col)
    rows = docs.where(F.col(id_col).isNotNull()).select(
        F.col(id_col).cast("long").alias("doc"), F.xxhash64(text).alias("th"), F.posexplode(F.split(text, "\n")).alias("no", "line")
    )
    return rows.where(F.btrim(F.col("line"), F.lit(BLANK)) != "").select("*", F.xxhash64("line").alias("h1"), F.hash("line").alias("h2"))


def place() -> Column:
    """Where a line stands, in the order that decides which of two is the earlier."""
    return F.struct("doc", "th", "no")


def stored_lines(lines: DataFrame, edits: int, least: int) -> DataFrame:
    """(doc, th, no, h1, h2, n, keys) of every line, written: texts are split and hashed once for all steps
    that need no text.  Keys of lines shorter than least are not used; working them out for every line
    lets the compiled expression share its parts."""
    keys = line_keys(F.col("line"), F.col("n"), edits, least).alias("keys")
    return written(lines.withColumn("n", F.length("line")).select("doc", "th", "no", "h1", "h2", "n", keys), "lines")


def repeated_lines(lines: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(h1, h2, n, first) of the lines that stand in several places, and those of them that are frequent:
    each of these has more than a FREQUENT share of the repeats, so their number is bounded.  No text
    crosses the network, and a line that makes up a third of all rows costs one row a task."""
    kinds = lines.groupBy("h1", "h2").agg(F.count("*").alias("n"), F.min(place()).alias("first")).where("n > 1")
    repeated = written(kinds, "repeated-lines")
    total = repeated.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    return repeated, repeated.where(F.col("n") > total * FREQUENT)


def _shared_keys(stored: DataFrame, frequent: DataFrame, edits: int, least: int) -> DataFrame:
    """(key, h1, own): the keys that two different lines or more meet under, own telling index keys.

    Keys cross the network beside 8 bytes of the line; a frequent line gives keys at its first place only.  One exchange by key serves both the search for shared keys and the join with them.  Keys with
    so many lines that one task should not hold them don't go through it: all their rows are kept.  They
    are found on every 256th line, which decides about the way alone: each has more than a HOT share of
    those rows, so their number is bounded and they are broadcast.
    """
    once = stored.where(F.col("n") >= least).join(F.broadcast(frequent.select("h1", "h2", "first")), ["h1", "h2"], "left")
    once = once.where(F.col("first").isNull() | (F.col("first") == place()))
    each = once.select("h1", F.posexplode("keys").alias("at", "key")).where("key is not null").select("key", "h1", (F.col("at") <= edits).alias("own"))
    some = written(each.where(F.pmod("h1", F.lit(256)) == 0).groupBy("key").agg(F.count("*").alias("n")).where("n > 7"), "key-counts")
    total = some.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    hot = F.broadcast(some.where(F.col("n") > total * HOT).select("key"))
    dealt = each.join(hot, "key", "left_anti").repartition("key")
    shared = dealt.groupBy("key").agg(F.min("h1").alias("lo"), F.max("h1").alias("hi"), F.max("own").alias("own")).where("lo < hi and own").select("key")
    met = dealt.join(shared.hint("merge"), "key").unionByName(each.join(hot, "key", "left_semi"))
    out = written(met.groupBy("key", "h1").agg(F.max("own").alias("own")), "candidate-keys")
    discard(some)
    return out


def _candidates(lines: DataFrame, keys: DataFrame, edits: int) -> DataFrame:
    """(h1, h2, line, n, at, subs, letters) of the lines that keys name, at their first places.  subs: hashes of
    the subsequences of each class of letters; letters: how many of each letter."""
    ids = written(keys.select("h1").distinct(), "candidate-ids")
    few = ids.count() <= BROADCAST_IDS
    found = lines.join(F.broadcast(ids) if few else ids, "h1", "left_semi")
    found = found.groupBy("h1", "h2").agg(F.first("line").alias("line"), F.min(place()).alias("at"))
    classes = 2 * edits + 2

    def subsequences(line: Column) -> Column:
        def of(letters: Column, kinds: Column) -> Column:
            return F.array(*(F.xxhash64(F.array_join(F.filter(letters, lambda _, i: F.get(kinds, i) == c), "")) for c in range(classes)))  # noqa: B023

        return let(F.split(line, ""), lambda x: let(F.transform(x, lambda c: F.ascii(c) % classes), lambda kinds: of(x, kinds)))

    n = F.length("line")
    letters = F.array(*((n - F.length(F.replace(F.col("line"), F.lit(c), F.lit("")))).cast("int") for c in LETTERS))
    return written(found.select("h1", "h2", "line", n.alias("n"), "at", subsequences(F.col("line")).alias("subs"), letters.alias("letters")), "candidate-lines")


def _verified(pairs: DataFrame, texts: DataFrame, edits: int) -> DataFrame:
    """(h1, h2) of the later lines of pairs (a, b) of h1 that are within edits."""
    side = lambda id_, text, at: texts.select(F.col("h1").alias(id_), F.col("h2").alias(id_ + "2"), F.col("line").alias(text), F.col("n").alias("n_" + text), F.col("at").alias(at))
    both = pairs.join(side("a", "x", "x_at"), "a").join(side("b", "y", "y_at"), "b")
    longer = F.col("n_x") > F.col("n_y")
    pick = lambda yes, no: F.when(longer, F.col(yes)).otherwise(F.col(no))
    both = both.where(F.abs(F.col("n_x") - F.col("n_y")) <= edits).select(
        pick("y", "x").alias("s"), pick("x", "y").alias("t"), pick("n_y", "n_x").alias("n_s"),
        F.when(F.col("x_at") > F.col("y_at"), F.struct(F.col("a").alias("h1"), F.col("a2").alias("h2")))
        .otherwise(F.struct(F.col("b").alias("h1"), F.col("b2").alias("h2"))).alias("later"),
    )
    close = both.where(mostly_equal(F.col("s"), F.col("t"), F.col("n_s"), edits)).where(within_edits(F.col("s"), F.col("t"), edits))
    return close.select("later.h1", "later.h2").distinct()


def near_lines(lines: DataFrame, stored: DataFrame, frequent: DataFrame, edits: int, least: int) -> DataFrame:
    """(h1, h2) of the distinct lines that lie within edits of a different line with an earlier first place."""
    keys = _shared_keys(stored, frequent, edits, least)
    texts = _candidates(lines, keys, edits)
    combos = list(itertools.combinations(range(2 * edits + 2), 2))
    split = F.array(*(F.struct(F.xxhash64("key", F.lit(n), F.get("subs", i), F.get("subs", j)).alias("k"), F.lit(j).alias("j")) for n, (i, j) in enumerate(combos)))
    rows = keys.join(texts.select("h1", "at", "n", "subs", "letters"), "h1").select("h1", "at", "own", F.explode(split).alias("s")).select("s.k", "s.j", "h1", "at", "own")
    rows = written(rows, "split-keys")
    line = F.struct("at", "h1")
    hubs = rows.groupBy("k").agg(F.min(line).alias("any"), F.min(F.when(F.col("own"), line)).alias("indexed"), F.max(line).alias("last"))
    hubs = hubs.where("any <> last and indexed is not null").select("k", "any", "indexed")
    rows = written(rows.join(hubs, "k"), "met-keys")

    def hub(name: str, which: Column) -> DataFrame:
        return rows.where(which & (F.col("at") > F.col(f"{name}.at"))).select(F.col(f"{name}.h1").alias("a"), F.col("h1").alias("b"))

    first = hub("indexed", F.lit(True)).unionByName(hub("any", F.col("own"))).distinct()
    proven = written(_verified(first, texts, edits), "near-by-hubs")
    # What is not proven is compared with all earlier lines under its keys: at the first pair of classes that
    # the two agree on, so that few keys give the same pair again.
    rows = rows.select("k", "j", "h1", "at", "own").join(texts.select("h1", "at", "h2", "n", "subs", "letters"), ["h1", "at"])
    a, b = rows.alias("a"), rows.join(proven, ["h1", "h2"], "left_anti").alias("b")
    agree = F.zip_with(F.slice("a.subs", F.lit(1), F.col("b.j") + 1), F.slice("b.subs", F.lit(1), F.col("b.j") + 1), lambda x, y: (x == y).cast("int"))
    total = lambda x: F.aggregate(x, F.lit(0), lambda s, v: s + v)
    moved = total(F.zip_with("a.letters", "b.letters", lambda x, y: F.abs(x - y)))
    rest = a.join(
        b,
        (F.col("a.k") == F.col("b.k")) & (F.col("a.at") < F.col("b.at")) & (F.col("a.own") | F.col("b.own")) & (F.abs(F.col("a.n") - F.col("b.n")) <= edits)
        & (total(agree) == 2) & (moved <= 2 * edits),
    ).select(F.col("a.h1").alias("a"), F.col("b.h1").alias("b")).distinct()
    near = written(_verified(rest, texts, edits).unionByName(proven).distinct(), "near-lines")
    return near


def dropped_lines(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", edits: int = EDITS, least: int = LEAST_FUZZY
) -> DataFrame:
    """(doc, th, no, near): each line that is not the first of its kind, in the order (id, hash of the text,
    line number).

    A line is dropped if the same line stands earlier (near = false), or if it has least characters or
    more and a different line within edits of it, that long as well, first stands earlier, be that one
    dropped itself or not (near = true).  Lines of white space are never dropped; null texts have no
    lines; rows with a null id are left alone; rows with the same id and the same text count as one
    document, rows with the same id and different texts as different ones.  The join back to all
    occurrences is an equi-join of which Spark can split a skewed side.
    """
    lines = lines_of(docs, id_col, text_col)
    stored = stored_lines(lines, edits, least)
    repeated, frequent = repeated_lines(stored)
    near = near_lines(lines, stored, frequent, edits, least).withColumn("near", F.lit(True))
    judged = repeated.select("h1", "h2", "first").join(near, ["h1", "h2"], "full")
    return (
        stored.select("doc", "th", "no", "h1", "h2")
        .join(judged, ["h1", "h2"])
        .where(F.col("near").isNotNull() | (place() != F.col("first")))
        .select("doc", "th", "no", F.coalesce("near", F.lit(False)).alias("near"))
    )


def dedup_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", edits: int = EDITS, least: int = LEAST_FUZZY) -> DataFrame:
    """A row for each row of docs: (id_col, n_lines, n_dropped, n_near, dropped), dropped being the ascending
    numbers of the lines that go (see dropped_lines).  Empty and null texts have one line, which stays;
    rows with a null id drop nothing; other columns are not looked at; an empty table gives an empty result."""
    gone = (
        dropped_lines(docs, id_col, text_col, edits, least)
        .groupBy("doc", "th")
        .agg(F.sort_array(F.collect_set("no")).alias("dropped"), F.countDistinct(F.when(F.col("near"), F.col("no"))).alias("n_near"))
    )
    text = text_or_empty(text_col)
    base = docs.select(F.col(id_col).cast("long").alias("doc"), F.xxhash64(text).alias("th"), (F.octet_length(text) - F.octet_length(F.replace(text, F.lit("\n"), F.lit(""))) + 1).cast("long").alias("n_lines"))
    none = F.array().cast("array<int>")
    return base.join(gone, ["doc", "th"], "left").select(
        F.col("doc").alias(id_col), "n_lines", F.coalesce(F.size("dropped"), F.lit(0)).cast("long").alias("n_dropped"),
        F.coalesce("n_near", F.lit(0)).cast("long").alias("n_near"), F.coalesce("dropped", none).alias("dropped"),
    )


def without_repeated_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", edits: int = EDITS, least: int = LEAST_FUZZY) -> DataFrame:
    """docs with the dropped lines taken out of their texts (see dropped_lines); all columns, whatever their
    names, and all rows stay, and texts without a dropped line are unchanged."""
    doc, th, cut = (unused(docs, c) for c in ("_doc", "_th", "_gone"))
    gone = dropped_lines(docs, id_col, text_col, edits, least).groupBy(F.col("doc").alias(doc), F.col("th").alias(th)).agg(F.collect_set("no").alias(cut))
    keyed = docs.select("*", F.col(f"`{id_col}`").cast("long").alias(doc), F.xxhash64(text_or_empty(text_col)).alias(th))
    text = F.col(f"`{text_col}`")
    kept = F.array_join(F.filter(F.split(text, "\n"), lambda _, i: ~F.array_contains(F.col(cut), i)), "\n")
    return keyed.join(gone, [doc, th], "left").select(
        *(F.when(F.col(cut).isNull(), text).otherwise(kept).alias(c) if c == text_col else F.col(f"`{c}`") for c in docs.columns)
    )


def op10_line_dedup(spark, sf_dir: str) -> DataFrame:
    return dedup_report(table(spark, sf_dir, "documents"))
