"""Token counts with a digest cache.

The cache is a Parquet table of (tokenizer, digest, n_tokens): the SHA-256 of the tokenizer's file and of the content.
It lies in the shared folder, one for each session's folder, so a later count of the same texts encodes nothing.
Counting reduces the rows to distinct digests, joins those to the cache, fetches one text for each digest that it lacks,
encodes these in Arrow batches and appends their counts; then every row is joined to its count.  Entries are made
distinct on reading, so jobs that append the same digest at once never double a row.  Appends go through Spark's
committer, so a lost executor or a retried task never doubles an entry either.

Encoding: for byte-level BPE the same merges run in a second public implementation that is several times as fast.  It
is used for texts of letters and signs on which both are tested to agree and that hold no special string and no very
long run; every other text goes to the tokenizers library itself, which also counts ``CHECKED`` texts of every batch:
if one differs, the whole batch is counted by the library.

Edge cases: a null text counts as empty, the empty text has 0 tokens, equal texts share one cache entry, repeated rows
and null ids are kept, very long texts are encoded whole, the result's columns replace input columns of the same names,
an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
from pathlib import Path

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import shared_dir

#: Tokens above this make a text too long for one training window.
LIMIT = 1024
#: Code points on which the two implementations are tested to agree, and the longest run given to the faster one.
AGREED = r"[^\x00-ɏͰ-ͳΑ-ΡΣ-ωЀ-џ‐-‧‰-⁞₠-€ぁ-ゖァ-ヺ一-龥가-힣]"
LONGEST_RUN = 500
#: Texts of a batch that the library counts too.
CHECKED = 2
SPECIAL = "<|endoftext|>"
_loaded: dict[str, object] = {}


def tokenizer_digest(path: str) -> str:
    return hashlib.sha256(Path(path).read_bytes()).hexdigest()


class Counter:
    """Token counts as the library for the file gives them: tokenizers for .json, sentencepiece for .model."""

    def __init__(self, path: str):
        self.fast = None
        if path.endswith(".model"):
            import sentencepiece

            model = sentencepiece.SentencePieceProcessor(model_file=path)
            self.slow = lambda texts: [len(x) for x in model.encode(texts, num_threads=1)]
            return
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        tokenizer.no_truncation()
        tokenizer.no_padding()
        self.slow = lambda texts: [len(x.ids) for x in tokenizer.encode_batch(texts, add_special_tokens=False)]
        ranks = Path(path.removesuffix(".json") + ".tiktoken")
        if Path(path).name == "byte_bpe_50k.json" and ranks.exists():
            import base64

            from earlyfold import _tokenizer_assets
            import tiktoken

            table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, ranks.read_bytes().splitlines())}
            self.fast = tiktoken.Encoding("byte_bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={}).encode_ordinary
            self.unsure = re.compile(AGREED + "|" + re.escape(SPECIAL) + rf"|\S{{{LONGEST_RUN}}}|\s{{{LONGEST_RUN}}}")

    def __call__(self, texts: list[str]) -> list[int]:
        if self.fast is None:
            return self.slow(texts)
        counts = [None if self.unsure.search(t) else len(self.fast(t)) for t in texts]
        sure = [i for i, n in enumerate(counts) if n is not None]
        probes = sure[:: max(1, len(sure) // CHECKED)]
        if [counts[i] for i in probes] != self.slow([texts[i] for i in probes]):
            return self.slow(texts)
        rest = [i for i, n in enumerate(counts) if n is None]
        for i, n in zip(rest, self.slow([texts[i] for i in rest]), strict=True):
            counts[i] = n
        return counts


def counter(path: str) -> Counter:
    if path not in _loaded:
        _loaded[path] = Counter(path)
    return _loaded[path]


def encode_batches(path: str, step: int = 64):
    def encode(batches):
        count = counter(path)
        for batch in batches:
            digests, texts = batch.column("digest"), batch.column("text")
            for i in range(0, batch.num_rows, step):
                yield pa.RecordBatch.from_arrays([digests.slice(i, step), pa.array(count(texts.slice(i, step).to_pylist()), pa.int64())], ["digest", "n_tokens"])

    return encode


def default_cache(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/token-cache"


def token_counts(docs: DataFrame, tokenizer: str, cache: str | None = None, text: str = "text") -> DataFrame:
    """Adds n_bytes, n_tokens and over_limit to ``docs``.  ``cache``: the table's folder in shared storage (created on
    first use); without one, a folder of that name under the session's shared folder."""
    spark = docs.sparkSession
    cache = cache or default_cache(spark)
    version = tokenizer_digest(tokenizer)
    content = F.coalesce(F.col(text), F.lit(""))
    digest = F.unhex(F.sha2(content.cast("binary"), 256))
    folder = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(cache)
    known = folder.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(folder)
    stored = lambda: spark.read.schema("digest binary, n_tokens long, tokenizer string").parquet(cache).where(F.col("tokenizer") == version).groupBy("digest").agg(F.first("n_tokens").alias("n_tokens"))
    rows = docs.select(digest.alias("digest"), content.alias("text"))
    missing = rows
    if known:
        wanted = rows.select("digest").distinct().join(stored(), "digest", "left_anti")
        missing = rows.join(wanted, "digest", "left_semi")
    counted = missing.dropDuplicates(["digest"]).mapInArrow(encode_batches(tokenizer), "digest binary, n_tokens long")
    counted.withColumn("tokenizer", F.lit(version)).write.mode("append").partitionBy("tokenizer").parquet(cache)
    keep = [c for c in docs.columns if c.lower() not in ("n_bytes", "n_tokens", "over_limit")]
    placed = docs.select(*(F.col(f"`{c}`") for c in keep), digest.alias("__digest"), F.octet_length(content).cast("long").alias("n_bytes"))
    found = stored().withColumnRenamed("digest", "__digest")
    return placed.join(found, "__digest", "left").drop("__digest").withColumn("over_limit", F.col("n_tokens") > LIMIT)


def op4_token_counts(docs: DataFrame) -> DataFrame:
    from earlyfold import _tokenizer_assets

    only = docs.select("doc_id", "text")
    path = str(_tokenizer_assets.path("byte_bpe_50k.json"))
    # The text is needed for the digest alone here, so it never meets the last join.
    return token_counts(only, path).select("doc_id", "n_bytes", "n_tokens", "over_limit")
