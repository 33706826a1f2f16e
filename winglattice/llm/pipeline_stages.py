"""Stages of the corpus pipeline; each takes (spark, docs, sf_dir) and calls one operator."""

from __future__ import annotations

from . import decontaminate, exact_dedup, near_dedup, packing, quality_qda
from .common import small_batches, table


def quality(spark, docs, sf_dir):
    small_batches(spark)
    return quality_qda.keep_good(docs, table(spark, sf_dir, "labels"))


def exact(spark, docs, sf_dir):
    return exact_dedup.drop_exact_copies(docs)


def near(spark, docs, sf_dir):
    small_batches(spark)
    return near_dedup.drop_similar(docs)


def benchmark(spark, docs, sf_dir):
    small_batches(spark)
    return decontaminate.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def pack(spark, docs, sf_dir):
    return packing.pack(docs)
