"""Exact histogram of encoded lengths, and what its suffix sums answer.

Each document is encoded whole and only its length is kept; documents of one length merge
where they are, so the shuffle carries one row for each length and task. With the number of
documents and of tokens at or above each length, the total at any context limit is exact:
the tokens of shorter documents plus the limit times the number of longer ones.
"""

from __future__ import annotations

import base64
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Ranks of a public byte-level BPE, one "base64 rank" pair a line.
TOKENIZER = "/opt/tokenizers/byte_bpe_50k.tiktoken"
# Fixed value: the published split pattern of that vocabulary.
PATTERN = r"""'(?:[sdmt]|ll|ve|re)| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


def read_ranks(path: str) -> dict[bytes, int]:
    """The vocabulary file, read on the driver; its size is fixed by the tokenizer."""
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}


def length_histogram(docs: DataFrame, text: str = "text", tokenizer: str = TOKENIZER, pattern: str = PATTERN) -> DataFrame:
    """(n_tokens, documents): how many documents encode to each length. Null texts have length 0, as empty ones."""
    ranks = docs.sparkSession.sparkContext.broadcast(read_ranks(tokenizer))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import tiktoken

        encode = tiktoken.Encoding("lengths", pat_str=pattern, mergeable_ranks=ranks.value, special_tokens={}).encode_ordinary
        seen: Counter[int] = Counter()
        for b in batches:
            seen.update(len(encode(t.as_py() or "")) for t in b.column(0))
        lengths = sorted(seen)
        yield pa.RecordBatch.from_arrays([pa.array(lengths, pa.int64()), pa.array([seen[n] for n in lengths], pa.int64())], names=["n_tokens", "documents"])

    counted = docs.select(text).mapInArrow(run, "n_tokens bigint, documents bigint")
    return counted.groupBy("n_tokens").agg(F.sum("documents").alias("documents"))


def with_suffix_sums(histogram: DataFrame) -> DataFrame:
    """Adds, for each length: documents and tokens at or above it, the tokens left if all documents were cut there, and the share of documents up to it.

    The windows run over distinct lengths, of which there are no more than the longest
    document has tokens, not over documents.
    """
    up, down = Window.orderBy("n_tokens"), Window.orderBy(F.col("n_tokens").desc())
    tokens = F.col("n_tokens") * F.col("documents")
    sums = histogram.select(
        "*",
        F.sum("documents").over(down).alias("documents_at_least"),
        F.sum(tokens).over(down).alias("tokens_at_least"),
        F.sum("documents").over(up).alias("_documents_up_to"),
        F.sum(tokens).over(up).alias("_tokens_up_to"),
    )
    longer = F.col("documents_at_least") - F.col("documents")
    return sums.select(
        "n_tokens", "documents", "documents_at_least", "tokens_at_least",
        (F.col("_tokens_up_to") + F.col("n_tokens") * longer).alias("truncated_total"),
        (F.col("_documents_up_to") / (F.col("_documents_up_to") + longer)).alias("share_up_to"),
    )


def at_limits(histogram: DataFrame, limits: list[int]) -> DataFrame:
    """(context_limit, documents_over, total_tokens, truncated_total) for any limits, those between lengths too."""
    spark: SparkSession = histogram.sparkSession
    asked = spark.createDataFrame([(int(n),) for n in limits], "context_limit long")
    cut = F.least("n_tokens", "context_limit") * F.col("documents")
    return histogram.join(F.broadcast(asked)).groupBy("context_limit").agg(
        F.sum(F.when(F.col("n_tokens") > F.col("context_limit"), F.col("documents")).otherwise(0)).alias("documents_over"),
        F.sum(F.col("n_tokens") * F.col("documents")).alias("total_tokens"), F.sum(cut).alias("truncated_total"),
    )


def quantiles(histogram: DataFrame, shares: list[float]) -> DataFrame:
    """(share, n_tokens): the least length up to which at least that share of documents goes."""
    asked = histogram.sparkSession.createDataFrame([(float(s),) for s in shares], "share double")
    return with_suffix_sums(histogram).join(F.broadcast(asked), F.col("share_up_to") >= F.col("share")).groupBy("share").agg(F.min("n_tokens").alias("n_tokens"))


def length_report(docs: DataFrame) -> DataFrame:
    """One row for each encoded length that occurs, with its suffix sums."""
    return with_suffix_sums(length_histogram(docs))
