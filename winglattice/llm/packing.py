"""Packing: length buckets that minimise padding, and batches of a token budget inside each bucket.

Texts longer than ``max_len`` tokens are cut into sequences of that length and a rest, so the histogram of lengths has
``max_len`` rows at most however large the corpus is. Dynamic programming over that whole histogram picks the upper
lengths of the buckets with the least padding in total. Inside a bucket sequences are ranked in hashed order: each (bucket,
shard) ranks its own rows and adds the count of the shards before it, which gives dense batches (at most one a bucket is
not full) without ranking a bucket in one task.

Defined results: a text without tokens (null, empty, white space) gives one row with n_tokens 0 and no bucket; rows that
repeat an id are packed each on their own; ids that are null are packed like others.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, table, text_or_empty

MAX_LEN, BUDGET, BUCKETS = 2048, 65_536, 16
SHARD_ROWS = 100_000  #: sequences that one (bucket, shard) ranks, about


def word_count(text: Column) -> Column:
    return F.regexp_count(text, F.lit(r"[^ \t-\r]+"))


def token_lengths(docs: DataFrame, tokenizer_file: str, text_col: str = "text", out: str = "n_tokens") -> DataFrame:
    """``docs`` with token counts of a public tokenizer file (tokenizers JSON), for ``pack(..., length=F.col(out))``."""
    at = docs.columns.index(text_col)

    def run(batches):
        import pyarrow as pa
        from tokenizers import Tokenizer

        tok = Tokenizer.from_file(tokenizer_file)
        for b in batches:
            n = [len(tok.encode(t.as_py() or "", add_special_tokens=False).ids) for t in b.column(at)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(n, pa.int64())], [*b.schema.names, out])

    from pyspark.sql.types import LongType, StructField, StructType

    keep = docs.select(*[c for c in docs.columns if c != out])
    at = keep.columns.index(text_col)
    return keep.mapInArrow(run, StructType([*keep.schema.fields, StructField(out, LongType())]))


def optimal_bounds(lengths, counts, buckets: int) -> list[int]:
    """Upper lengths of at most ``buckets`` buckets that minimise the padding of ``counts`` sequences of ``lengths``."""
    order = np.argsort(lengths)
    x = np.asarray(lengths, np.int64)[order]
    c = np.asarray(counts, np.int64)[order]
    n = len(x)
    if n == 0:
        return []
    k = min(buckets, n)
    seqs = np.concatenate(([0], np.cumsum(c)))  # padding of i..j in one bucket: x[j] * (sequences) - (tokens), tokens are constant
    best = x.astype(object if int(seqs[-1]) * int(x[-1]) > 2**62 else np.int64) * seqs[1:]
    back = [np.zeros(n, np.int64)]
    for _ in range(1, k):
        nxt, arg = best.copy(), np.zeros(n, np.int64)
        for j in range(1, n):
            split = best[:j] + x[j] * (seqs[j + 1] - seqs[1 : j + 1])
            i = int(np.argmin(split))
            if split[i] < nxt[j]:
                nxt[j], arg[j] = split[i], i + 1
        best, back = nxt, [*back, arg]
    out, j, level = [], n - 1, k - 1
    while j >= 0:
        while level > 0 and back[level][j] == 0:
            level -= 1
        out.append(int(x[j]))
        j = int(back[level][j]) - 1 if level > 0 else -1
        level -= 1
    return out[::-1]


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: Column | None = None, max_len: int = MAX_LEN, budget: int = BUDGET, buckets: int = BUCKETS) -> DataFrame:
    """One row per sequence: doc_id, chunk, start, n_tokens, bucket, bucket_len, batch, slot, padding.

    A batch is named by (bucket, batch); it holds at most budget // bucket_len sequences (one if a sequence exceeds the budget).
    """
    n = word_count(text_or_empty(text_col)) if length is None else F.coalesce(length, F.lit(0))
    base = materialise(docs.select(F.col(id_col).alias("doc_id"), n.cast("long").alias("_n")), "lengths")  # texts are read once
    pieces = F.greatest(F.ceil(F.col("_n") / max_len), F.lit(1))
    seqs = base.select("doc_id", "_n", F.explode(F.sequence(F.lit(0).cast("long"), pieces - 1)).alias("chunk")).select(
        "doc_id", "chunk", (F.col("chunk") * max_len).alias("start"), F.least(F.lit(max_len), F.col("_n") - F.col("chunk") * max_len).alias("n_tokens")
    )
    hist = seqs.where("n_tokens > 0").groupBy("n_tokens").agg(F.count(F.lit(1)).alias("c")).collect()  # max_len rows at most
    bounds = optimal_bounds([r["n_tokens"] for r in hist], [r["c"] for r in hist], buckets)
    if not bounds:
        bounds = [max_len]
    shards = max(1, math.ceil(sum(r["c"] for r in hist) / SHARD_ROWS))
    bucket, width = F.lit(None).cast("int"), F.lit(None).cast("long")
    for i in range(len(bounds) - 1, -1, -1):
        bucket = F.when(F.col("n_tokens") <= bounds[i], i).otherwise(bucket)
        width = F.when(F.col("n_tokens") <= bounds[i], F.lit(bounds[i]).cast("long")).otherwise(width)
    order = F.xxhash64("doc_id", "chunk")
    placed = seqs.select(
        "*",
        F.when(F.col("n_tokens") > 0, bucket).alias("bucket"),
        F.when(F.col("n_tokens") > 0, width).alias("bucket_len"),
        order.alias("_o"),
        F.pmod(F.shiftright(order, 20), F.lit(shards)).alias("_shard"),
    )
    counts = placed.where("bucket is not null").groupBy("bucket", "_shard").agg(F.count(F.lit(1)).alias("_c"))
    before = F.sum("_c").over(Window.partitionBy("bucket").orderBy("_shard").rowsBetween(Window.unboundedPreceding, -1))
    offsets = counts.select("bucket", "_shard", F.coalesce(before, F.lit(0)).alias("_before"))
    local = F.row_number().over(Window.partitionBy("bucket", "_shard").orderBy("_o", "doc_id", "chunk")) - 1
    ranked = placed.where("bucket is not null").withColumn("_r", local).join(offsets, ["bucket", "_shard"])
    size = F.greatest(F.floor(F.lit(budget) / F.col("bucket_len")), F.lit(1))
    rank = F.col("_r") + F.col("_before")
    full = ranked.select(
        "doc_id", "chunk", "start", "n_tokens", "bucket", "bucket_len",
        F.floor(rank / size).cast("long").alias("batch"),
        F.pmod(rank, size).cast("long").alias("slot"),
        (F.col("bucket_len") - F.col("n_tokens")).alias("padding"),
    )
    none = F.lit(None).cast("long")
    return full.unionByName(
        placed.where("bucket is null").select("doc_id", "chunk", "start", "n_tokens", "bucket", "bucket_len", none.alias("batch"), none.alias("slot"), none.alias("padding"))
    )


def op1_length_packing(spark, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
