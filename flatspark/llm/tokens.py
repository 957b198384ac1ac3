"""Token counts behind a digest cache: each distinct content is encoded once."""

from __future__ import annotations

import hashlib
import uuid
from collections.abc import Callable, Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flatspark.llm.common import partitions, shared_dir

CACHE_SCHEMA = "digest binary, version string, n_tokens long"


@lru_cache(maxsize=4)
def encoder(name: str) -> tuple[Callable[[list[str]], list[int]], str]:
    """(texts -> counts, version) of a vocabulary file of the public tokenizers: tokenizers for
    .json, sentencepiece for .model. The version is a digest of the file and the library's name."""
    from flatspark import _tokenizer_assets

    path = _tokenizer_assets.path(name)
    with open(path, "rb") as f:
        digest = hashlib.sha256(f.read()).hexdigest()[:16]
    if name.endswith(".json"):
        import tokenizers

        tok = tokenizers.Tokenizer.from_file(path)
        tok.no_truncation()
        tok.no_padding()
        return lambda texts: [len(e) for e in tok.encode_batch_fast(texts, add_special_tokens=False)], f"tokenizers-{tokenizers.__version__}-{digest}"
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    return lambda texts: [len(e) for e in sp.encode(texts, num_threads=1)], f"sentencepiece-{sentencepiece.__version__}-{digest}"


def _distinct(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Keeps each digest's first row of this task, so that a content with very many copies sends
    one row per task."""
    seen: set[bytes] = set()
    for batch in batches:
        keep = []
        for i, d in enumerate(batch.column(0).to_pylist()):
            if d not in seen:
                seen.add(d)
                keep.append(i)
        yield batch.take(pa.array(keep, pa.int64()))


def _encode(name: str, step: int = 64) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        count, version = encoder(name)
        seen: set[bytes] = set()
        for batch in batches:
            digests, texts = [], []
            for d, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                if d not in seen:
                    seen.add(d)
                    digests.append(d)
                    texts.append(t)
            counts = []
            for i in range(0, len(texts), step):
                counts += count([t.as_py() for t in texts[i : i + step]])
            yield pa.RecordBatch.from_arrays([pa.array(digests, pa.binary()), pa.array([version] * len(digests), pa.string()), pa.array(counts, pa.int64())], ["digest", "version", "n_tokens"])

    return run


def read_cache(spark: SparkSession, path: str) -> DataFrame | None:
    """The stored counts, or None where there are none yet."""
    hadoop = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    if not hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(hadoop):
        return None
    return spark.read.schema(CACHE_SCHEMA).parquet(path)


def normalised(text):
    """What two texts must share to share a count. The tokenizers treat case and special strings
    in their own ways, so that only null (as empty) is folded."""
    return F.coalesce(text, F.lit(""))


def count_tokens(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", cache_path: str | None = None, limit: int = 2048, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """One row per row of docs: the id, n_bytes (UTF-8), n_tokens, over_limit (n_tokens > limit).

    Contents are joined by SHA-256 digest and tokenizer version to the counts in cache_path (a new
    folder in the shared one by default); distinct misses are encoded once and appended. Copies meet
    after each task has dropped its own, so that a third of all rows may be one text. Null text
    counts as empty; repeated and null ids keep a row each; an empty table gives none.
    """
    spark = docs.sparkSession
    cache_path = cache_path or f"{shared_dir(spark)}/token-counts-{uuid.uuid4().hex}"
    _, version = encoder(vocabulary)
    body = normalised(F.col(text_col))
    digest = F.unhex(F.sha2(F.encode(body, "utf-8"), 256))

    fresh = docs.select(digest.alias("digest"), body.alias("body")).mapInArrow(_distinct, "digest binary, body string")
    stored = read_cache(spark, cache_path)
    if stored is not None:
        fresh = fresh.join(stored.where(F.col("version") == version).select("digest"), "digest", "left_anti")
    fresh = fresh.repartition(partitions(spark), "digest").mapInArrow(_encode(vocabulary), CACHE_SCHEMA)
    fresh.write.mode("append").option("compression", "zstd").parquet(cache_path)

    known = spark.read.schema(CACHE_SCHEMA).parquet(cache_path).where(F.col("version") == version).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))
    keyed = docs.select(F.col(id_col), digest.alias("digest"), F.octet_length(body).cast("long").alias("n_bytes"))
    return keyed.join(known, "digest", "left").select(id_col, "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))
