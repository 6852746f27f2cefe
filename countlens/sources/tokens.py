"""Columns and frames of tokens out of texts, addresses, JSON and baskets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def words(text: Column | str) -> Column:
    """Maximal runs of letters of the lower-cased text; null for null."""
    text = F.col(text) if isinstance(text, str) else text
    return F.regexp_extract_all(F.lower(text), F.lit(r"\p{L}+"), F.lit(0))


def ngrams(tokens: Column, n: int) -> Column:
    """Runs of n tokens, joined by a space."""
    at = F.sequence(F.lit(1), F.size(tokens) - (n - 1))
    runs = F.transform(at, lambda i: F.array_join(F.slice(tokens, i, n), " "))
    return F.when(F.size(tokens) >= n, runs).otherwise(F.array().cast("array<string>"))


def char_ngrams(text: Column, n: int) -> Column:
    at = F.sequence(F.lit(1), F.length(text) - (n - 1))
    return F.when(F.length(text) >= n, F.transform(at, lambda i: F.substring(text, i, n))).otherwise(F.array().cast("array<string>"))


def host(url: Column) -> Column:
    return F.regexp_extract(url, r"^[a-zA-Z]+://([^/:?#]+)", 1)


def json_key(props: Column, key: str) -> Column:
    return F.get_json_object(props, f"$.{key}")


def word_stream(docs: DataFrame, text: str = "text") -> DataFrame:
    """(token): every word of every document.  Only the text is read."""
    return docs.select(F.explode(words(text)).alias("token"))


def bigram_stream(docs: DataFrame, text: str = "text") -> DataFrame:
    return docs.select(words(text).alias("w")).select(F.explode(ngrams(F.col("w"), 2)).alias("token"))


def document_sets(docs: DataFrame, doc: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc, tokens): the distinct words of each document.  One document is one row: no shuffle."""
    return docs.select(F.col(doc).alias("doc"), F.array_distinct(words(text)).alias("tokens"))


def baskets(lines: DataFrame, basket: str = "l_orderkey", item: str = "l_partkey") -> DataFrame:
    return lines.groupBy(F.col(basket).alias("doc")).agg(F.collect_set(item).alias("tokens"))


def conversation_sets(turns: DataFrame) -> DataFrame:
    return turns.groupBy(F.col("conv_id").alias("doc")).agg(F.array_distinct(F.flatten(F.collect_list(words("text")))).alias("tokens"))
