"""Token counts through a digest cache.

The digest of a document's normalised content (line ends as \\n, trailing blanks of lines removed)
together with the digest of the tokenizer's version (vocabulary file, pattern, normaliser) is the key
of a table of stored counts. Documents are joined with that table; only the distinct contents that it
lacks are encoded, whole, and appended; then every document gets its count by a join on the key.

The vocabulary is read by the driver and shipped. The cache is a Parquet folder by tokenizer version. Runs that append the same content twice are
harmless: keys are made unique when it is read. Two joins move only (doc_id, digest) rows; texts move
once, those of missing contents, so that each is encoded once.

Defined results: null text has a null count; empty text has 0 tokens; equal contents share one count;
repeated rows each get their row; an empty table gives an empty result; texts are read whole, in time that
grows with their length; other columns, also of clashing names, are not looked at.
"""

from __future__ import annotations

import base64
import hashlib
import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, pick_docs, shared_dir

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
PATTERN = r"'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
NORMALISER = "lf-rstrip-1"
COUNTS = pa.schema([("digest", pa.binary()), ("n_tokens", pa.int64())])


def normalised(text: Column) -> Column:
    """Line ends as \\n, no blanks before them. A run of blanks is tried at its first one only, so long runs take linear time."""
    return F.regexp_replace(F.regexp_replace(text, "\r\n?", "\n"), "(?<![ \t])[ \t]++(?=\n|$)", "")


def read_vocabulary(path: str = VOCABULARY) -> bytes:
    with open(path, "rb") as f:
        return f.read()


def version_digest(vocabulary: bytes, pattern: str = PATTERN) -> str:
    return hashlib.sha256(vocabulary + pattern.encode() + NORMALISER.encode()).hexdigest()


_ENCODERS: dict[str, object] = {}


def encoder(vocabulary: bytes, pattern: str = PATTERN, version: str | None = None):
    """The tokenizer of a vocabulary file's content; a worker keeps the last one."""
    version = version or version_digest(vocabulary, pattern)
    if version not in _ENCODERS:
        import tiktoken

        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in vocabulary.splitlines() if line.strip())}
        _ENCODERS.clear()
        _ENCODERS[version] = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    return _ENCODERS[version]


def _cached(spark, folder: str) -> DataFrame:
    """Stored counts of one tokenizer version, each key once."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    there = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(path)
    if not there:
        return spark.createDataFrame([], "digest binary, n_tokens bigint")
    return spark.read.schema("digest binary, n_tokens bigint").parquet(folder).groupBy("digest").agg(F.max("n_tokens").alias("n_tokens"))


def token_counts(docs: DataFrame, cache: str | None = None, vocabulary: str = VOCABULARY, pattern: str = PATTERN) -> DataFrame:
    """(doc_id, n_tokens) of every document. `cache` is a folder to keep counts in; a new one in the shared folder by default."""
    spark = docs.sparkSession
    content = read_vocabulary(vocabulary)
    version, shipped = version_digest(content, pattern), spark.sparkContext.broadcast(content)  # of fixed size
    folder = f"{cache or shared_dir(spark) + '/token-counts-' + uuid.uuid4().hex}/{version}"
    keyed = pick_docs(docs).withColumn("norm", normalised(F.col("text"))).withColumn("digest", F.unhex(F.sha2("norm", 256)))

    def batch(cols):
        enc = encoder(shipped.value, pattern, version)
        return {"digest": cols["digest"], "n_tokens": [len(enc.encode_ordinary(t)) for t in cols["norm"]]}

    misses = keyed.where("norm is not null").select("digest", "norm").join(_cached(spark, folder), "digest", "left_anti").dropDuplicates(["digest"])
    misses.mapInArrow(arrow_rows(batch, COUNTS), "digest binary, n_tokens bigint").write.mode("append").parquet(folder)
    return keyed.select("doc_id", "digest").join(_cached(spark, folder), "digest", "left").select("doc_id", "n_tokens")
