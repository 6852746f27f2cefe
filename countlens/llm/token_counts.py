"""Token counts through a cache keyed by digests of the content and of the tokenizer's version.

The cache is a Parquet table (content digest, tokenizer digest, n_tokens), append-only.  A run
digests every text on the JVM, keeps one text for each digest that the cache lacks, encodes those
alone, appends the counts, and joins the counts back to all rows by digest.
"""

from __future__ import annotations

import hashlib
import time
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.utils import AnalysisException

from . import chunks
from .common import scratch, table, text_or_empty

CACHE = T.StructType(
    [
        T.StructField("content", T.BinaryType()),
        T.StructField("tokenizer", T.StringType()),
        T.StructField("n_tokens", T.LongType()),
    ]
)
LIMIT = 1024


def tokenizer_digest(path: str) -> str:
    """Names a version of a tokenizer: SHA-256 over the bytes of its file and the library's version."""
    import tokenizers

    h = hashlib.sha256(open(path, "rb").read())
    h.update(f"|{path.rpartition('.')[2]}|{tokenizers.__version__}".encode())
    return h.hexdigest()


def counter(path: str) -> chunks.Chunked:
    """Counts the tokens of pieces exactly as the library counts those of whole texts."""

    def make():
        e = chunks.engine(path)
        return chunks.Chunked(lambda xs: list(map(len, e.ids(xs))), leading_space=not e.words)

    return chunks.once(f"count:{path}", make)


def count_texts(path: str, texts: list[str]) -> list[int]:
    if path.endswith(".model"):
        import sentencepiece

        model = chunks.once(path, lambda: sentencepiece.SentencePieceProcessor(model_file=path))
        return [len(x) for x in model.encode(texts, num_threads=1)]
    c = counter(path)
    c.learn(texts)
    return [sum(c.values(t)) for t in texts]


def _encode_misses(path: str, version: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            digests, texts = b.column(0), b.column(1).to_pylist()
            counts = []
            for at in range(0, len(texts), 500):
                counts += count_texts(path, texts[at : at + 500])
            yield pa.RecordBatch.from_arrays(
                [digests.cast(pa.binary()), pa.array([version] * len(texts), pa.string()), pa.array(counts, pa.int64())],
                ["content", "tokenizer", "n_tokens"],
            )

    return run


def read_cache(spark, path: str) -> DataFrame:
    """The stored counts; an empty table where nothing was stored yet."""
    try:
        return spark.read.schema(CACHE).parquet(path)
    except AnalysisException:
        return spark.createDataFrame([], CACHE)


def count_tokens(
    docs: DataFrame, tokenizer_path: str, cache_path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT
) -> DataFrame:
    """Token count of every whole text: (id_col, n_bytes, n_tokens, over_limit).

    Null texts count as empty; repeated rows stay, each with its count; null ids are carried through;
    other columns, whatever their names, are not looked at.  An empty table gives an empty result.
    Copies are encoded once however many there are: the grouping by digest keeps one text on the map
    side already, so a text that makes up a third of all rows moves once from each task.
    Writers of the same cache may run side by side; a digest stored twice is read once.
    """
    spark = docs.sparkSession
    version = tokenizer_digest(tokenizer_path)
    base = docs.select(F.col(id_col).alias("__id"), text_or_empty(text_col).alias("__text"))
    keyed = base.withColumn("content", F.unhex(F.sha2(F.col("__text"), 256)))
    known = read_cache(spark, cache_path).where(F.col("tokenizer") == version)
    have = known.select("content").limit(1).collect()
    texts = keyed.groupBy("content").agg(F.first("__text").alias("__text"))
    misses = texts.join(known.select("content"), "content", "left_anti") if have else texts
    misses.select("content", "__text").mapInArrow(_encode_misses(tokenizer_path, version), CACHE).write.mode(
        "append"
    ).parquet(cache_path)
    stored = (
        read_cache(spark, cache_path)
        .where(F.col("tokenizer") == version)
        .groupBy("content")
        .agg(F.max("n_tokens").alias("n_tokens"))
    )
    rows = keyed.select("__id", "content", F.octet_length("__text").cast("long").alias("n_bytes"))
    return rows.join(stored, "content").select(
        F.col("__id").alias(id_col), "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit")
    )


def op2_token_counts(spark, sf_dir: str) -> DataFrame:
    from countlens import _tokenizer_assets

    return count_tokens(
        table(spark, sf_dir, "documents"),
        _tokenizer_assets.path("byte_bpe_50k.json"),
        scratch(spark, f"token-count-cache-{int(time.time())}"),
    )
