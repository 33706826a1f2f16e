"""Exact dedup: rows whose texts agree after deleting ASCII white space form a group; one row of it stays.

Native DataFrame operations only. A 128-bit content hash leads every grouping key and the normalised text itself
is the rest of it, so the bytes are compared inside each hash group and a collision cannot join two texts. The grouping
aggregates on the map side, so a group that holds a third of the corpus reaches the shuffle as one row per task.
Going back from groups to rows uses narrow rows of digests, and those of hot groups are dealt to many tasks.

Defined results: a null text counts as empty; an empty text is equal to other empty texts; a null id sorts after
every other id; rows that repeat an id and a text count in ``group_size``, and one of them stays.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, salted_join, table, text_or_empty, without_spaces


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, keep_id, group_size, kept, text_sha256."""
    base = docs.select(F.col(id_col).alias("doc_id"), text_or_empty(text_col).alias("_raw")).select(
        "doc_id", F.char_length("_raw").alias("_len"), without_spaces(F.col("_raw")).alias("_norm")
    )
    base = base.select("doc_id", "_len", "_norm", F.md5("_norm").alias("_h128"))
    # the preferred row of a group is the smallest (-length, id), ids that are null last
    rank = F.struct((-F.col("_len")).alias("l"), F.col("doc_id").isNull().alias("n"), F.col("doc_id").alias("d"))
    groups = materialise(
        base.groupBy("_h128", "_norm")
        .agg(F.count(F.lit(1)).alias("group_size"), F.min(rank).alias("_best"))
        .select("_h128", F.sha2("_norm", 256).alias("text_sha256"), "group_size", F.col("_best.d").alias("keep_id")),
        "exact-groups",
    )
    again = Window.partitionBy("doc_id", "_h128", "text_sha256").orderBy(F.col("_len").desc())
    rows = base.select("doc_id", "_h128", F.sha2("_norm", 256).alias("text_sha256"), "_len").select(
        "doc_id", "_h128", "text_sha256", F.row_number().over(again).alias("_copy")
    )
    return salted_join(rows, groups, ["_h128", "text_sha256"], "group_size").select(
        "doc_id",
        "keep_id",
        "group_size",
        (F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("_copy") == 1)).alias("kept"),
        "text_sha256",
    )


def drop_exact_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns. Rows without an id all stay."""
    out = exact_groups(docs, id_col, text_col)
    digest = F.sha2(without_spaces(text_or_empty(text_col)), 256)
    # where the longest row has no id, it stays as all such rows do, and its copies go
    gone = out.where(F.col("doc_id").isNotNull() & ~F.col("doc_id").eqNullSafe(F.col("keep_id")))
    gone = gone.select(F.col("doc_id").alias("_wl_id"), F.col("text_sha256").alias("_wl_gone")).distinct()
    same = F.col(id_col) == F.col("_wl_id")
    repeats = docs.groupBy(id_col).count().where((F.col("count") > 1) & F.col(id_col).isNotNull())
    if not repeats.limit(1).count():
        kept = docs.join(gone, same, "left_anti")
    else:  # rows that repeat an id: each goes by its own text, and of those that repeat the text too one stays
        kept = docs.join(gone, same & (digest == F.col("_wl_gone")), "left_anti")
        plain = kept.join(repeats, id_col, "left_anti").select(*docs.columns)
        order = Window.partitionBy(id_col, "_wl_digest").orderBy(F.char_length(text_or_empty(text_col)).desc())
        twice = (
            kept.join(repeats.select(id_col), id_col, "left_semi")
            .withColumn("_wl_digest", digest)
            .withColumn("_wl_copy", F.row_number().over(order))
            .where("_wl_copy = 1")
            .select(*docs.columns)
        )
        kept = plain.unionByName(twice)
    return kept


def op10_exact_dedup(spark, sf_dir: str) -> DataFrame:
    return exact_groups(table(spark, sf_dir, "documents"))


OP10_SQL = """
WITH n AS (
  SELECT doc_id, length(coalesce(text, '')) AS len,
         regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]', '', 'g') AS norm
  FROM documents),
r AS (
  SELECT doc_id, norm,
         first_value(doc_id) OVER (PARTITION BY norm ORDER BY len DESC, doc_id NULLS LAST) AS keep_id,
         count(*) OVER (PARTITION BY norm) AS group_size,
         row_number() OVER (PARTITION BY norm, doc_id ORDER BY len DESC) AS copy
  FROM n)
SELECT doc_id, keep_id, group_size,
       (doc_id IS NOT DISTINCT FROM keep_id) AND copy = 1 AS kept,
       sha256(norm) AS text_sha256
FROM r
"""
