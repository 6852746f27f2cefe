"""A training corpus from documents, in five stages: toxicity, quality, line dedup, near-dedup, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last return the columns of
documents.  run writes each stage's rows as Parquet in the shared folder and reads them again, so that
every stage starts from stored rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from countlens.llm import line_dedup, near_sets, packing, quality, toxicity
from countlens.llm.common import remainder, table, unused, written


def without_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored as toxic go.  The examples are labelled documents outside the held-out part.

    Each row is judged by its own text; null texts count as empty; rows with null or repeated ids and
    columns of any name stay as they are; without labelled examples of both classes all rows stay.
    """
    model = toxicity.train(docs, table(spark, sf_dir, "labels"), remainder(4) != 2)
    return toxicity.clean(docs, model)


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored as poor go; rows are treated as in without_toxic."""
    model = quality.train(docs, table(spark, sf_dir, "labels"), remainder(5) != 0)
    return quality.good(docs, model)


def without_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that stand earlier, or within two edits of an earlier one, are taken out of the texts; n_chars
    follows where a text has changed.  A document is an id with a text: rows with the same id and
    different texts are told apart; rows with a null id or text stay as they are; no row goes."""
    before = unused(docs, "_before")
    out = line_dedup.without_repeated_lines(docs.withColumn(before, F.col("text")))
    changed = F.col("text").isNotNull() & (F.col("text") != F.col(before))
    return out.withColumn("n_chars", F.when(changed, F.length("text").cast("long")).otherwise(F.col("n_chars"))).select(*(F.col(f"`{c}`") for c in docs.columns))


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays, the first by id and hash of the text.  A link is a
    Jaccard similarity of 0.8 or more of five-word shingles, confirmed on the sets; fingerprints only
    find the closest copies first.  Null and empty texts are copies of each other; rows with a null id stay."""
    return near_sets.one_of_each(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every whole text as pieces of sequences of 2048 tokens.  Null and empty texts are an end mark alone;
    rows with null or repeated ids are documents of their own; other columns are not looked at."""
    from countlens import _tokenizer_assets

    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("toxicity", without_toxic),
    ("quality classifier", good_quality),
    ("line dedup", without_repeated_lines),
    ("SimHash near-dedup", one_of_each_group),
    ("packing", packed),
]

#: The classifiers and the tokenizer are not SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), "stage-" + name.replace(" ", "-"))
    return docs
