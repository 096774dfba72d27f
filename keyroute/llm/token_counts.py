"""Token counts with a digest cache.

The cache is a table of (version, digest, n_tokens): the digest of a tokenizer's file, the digest of a
content, and its count. Contents are looked up there, each distinct miss is encoded once, and its count
is appended. A byte-level tokenizer tells all byte sequences apart, so the normal form of a content is
its own bytes, with null as the empty text.

Defined results: null and empty texts have no bytes and no tokens; repeated rows each get a row; a null
id stays null; further columns are not read; an empty table gives an empty table.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from py4j.protocol import Py4JJavaError
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe_chunks import encoder
from .store import fresh_path, small_batches
from .textkernel import SLICE_BYTES

CACHE_SCHEMA = "version string, digest binary, n_tokens long"


def tokenizer_version(path: str) -> str:
    with open(path, "rb") as f:
        return hashlib.sha256(f.read()).hexdigest()[:16]


def text_slices(column: pa.Array):
    """The texts of a column in lists of about SLICE_BYTES."""
    at, size = [], 0
    for t in column:
        t = t.as_py() or ""
        at.append(t)
        size += len(t)
        if size > SLICE_BYTES:
            yield at
            at, size = [], 0
    if at:
        yield at


def _count(path: str):
    def run(batches):
        for b in batches:
            sizes = [encoder(path).count(texts) for texts in text_slices(b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(np.concatenate([np.zeros(0, np.int64), *sizes]))], names=["digest", "n_tokens"])

    return run


def read_cache(spark: SparkSession, cache: str, version: str) -> DataFrame:
    """Counts known for a tokenizer. Two writers at once may have stored one digest twice."""
    try:
        known = spark.read.schema(CACHE_SCHEMA).parquet(cache)
    except (AnalysisException, Py4JJavaError) as e:
        if "PATH_NOT_FOUND" not in str(e):
            raise
        known = spark.createDataFrame([], CACHE_SCHEMA)
    return known.where(F.col("version") == version).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))


def _keyed(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select(F.col("doc_id"), text.alias("text"), F.unhex(F.sha2(text, 256)).alias("digest"))


def learn(docs: DataFrame, tokenizer: str, cache: str) -> None:
    """Append the counts of the contents of docs that the cache lacks."""
    version = tokenizer_version(tokenizer)
    known = read_cache(docs.sparkSession, cache, version)
    distinct = _keyed(docs).groupBy("digest").agg(F.first("text").alias("text"))  # combined before the shuffle: copies do not pile up
    misses = distinct.join(known, "digest", "left_anti").mapInArrow(_count(tokenizer), "digest binary, n_tokens long")
    with small_batches(docs.sparkSession):
        misses.select(F.lit(version).alias("version"), "digest", "n_tokens").write.mode("append").parquet(cache)


def count_tokens(docs: DataFrame, tokenizer: str, cache: str, batches: int = 1, limit: int = 512) -> DataFrame:
    """doc_id, n_bytes, n_tokens and whether that is over limit, for each row of docs; cache grows by the misses.

    batches: parts of docs, by id, that are looked up one after another, as they would come in: a part finds in the
    cache what earlier ones left there.
    """
    spark = docs.sparkSession
    part = F.pmod(F.xxhash64("doc_id"), F.lit(batches))
    for k in range(batches):
        learn(docs.where(part == k), tokenizer, cache)
    sizes = _keyed(docs).select("doc_id", F.octet_length("text").cast("long").alias("n_bytes"), "digest")
    # dealt anew behind its aggregate: the join's own exchanges are then ones that Spark may split where copies pile up
    stored = read_cache(spark, cache, tokenizer_version(tokenizer)).repartition(int(spark.conf.get("spark.sql.shuffle.partitions")))
    return sizes.join(stored, "digest").select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))


def fresh_cache(spark: SparkSession) -> str:
    return fresh_path(spark, "token-cache")
