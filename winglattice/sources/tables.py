"""Reading the given tables, edge lists in other formats, and writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"unknown table {name!r}; known: {', '.join(TABLES)}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str) -> None:
    """Temporary views of all tables, and g1..g8 of the graphs built on them."""
    from .graphs import GRAPHS, graph

    for t in TABLES:
        load_table(spark, sf_dir, t).createOrReplaceTempView(t)
    for g in GRAPHS:
        graph(spark, sf_dir, g).createOrReplaceTempView(g)


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = "l bigint, r bigint, w bigint, p_bp int", **options) -> DataFrame:
    """An edge list in parquet, orc, csv, tsv, json or text (blank-separated); rows that don't parse raise.

    Other sources (jdbc, kafka) pass through with their own options.
    """
    from ..model import make_edges

    if fmt == "text":
        parts = F.split(F.trim("value"), r"\s+")
        raw = spark.read.text(path).where(F.length(F.trim("value")) > 0)
        df = raw.select(*[parts[i].cast("long").alias(n) for i, n in enumerate(("l", "r", "w", "p_bp"))])
    elif fmt in ("csv", "tsv"):
        df = spark.read.schema(schema).options(mode="FAILFAST", header=True, sep="\t" if fmt == "tsv" else ",", **options).csv(path)
    elif fmt == "json":
        df = spark.read.schema(schema).options(mode="FAILFAST", **options).json(path)
    else:
        df = spark.read.format(fmt).options(**options).load(path)
    return make_edges(df)


def write_banded(edges: DataFrame, path: str, bands: int = 16) -> None:
    """Edges by falling weight, one range of weights a band: a filter on w then skips files and row groups."""
    limits = edges.agg(F.percentile_approx("w", [i / bands for i in range(1, bands)], 10_000).alias("q")).first()["q"] or []
    band = F.lit(0)
    for q in sorted(set(limits)):
        band = band + (F.col("w") >= q).cast("int")
    edges.withColumn("band", band).repartitionByRange(F.desc("w")).sortWithinPartitions(F.desc("w")).write.mode("overwrite").partitionBy("band").parquet(path)


def save_bucketed(edges: DataFrame, name: str, pivot: str = "r", buckets: int = 16) -> None:
    """A table bucketed and sorted by the pivot side: wedge joins on it need no shuffle."""
    edges.write.mode("overwrite").bucketBy(buckets, pivot).sortBy(pivot).saveAsTable(name)


def write_result(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "error") -> None:
    df.write.format(fmt).mode(mode).save(path)
