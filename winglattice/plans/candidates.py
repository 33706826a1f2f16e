"""Candidate butterflies of the preparing phase, their rivals and what a rival needs beyond the candidate's own edges."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .heaviest_first import heaviest_first_winners
from .kernels import kernel_winners
from .lineage import cut
from .structure import KEY, with_edges

SCALE = 16  #: existence probabilities are integers in units of 10**-16
MAX_RIVALS = 20_000  #: candidates whose pairs are listed; the shared estimator needs no pairs


def candidate_id():
    return F.concat_ws("-", *KEY)


def describe(b: DataFrame, edges: DataFrame) -> DataFrame:
    """Distinct butterflies with cid, edges, p_exist_num and n_heavier (strictly heavier candidates)."""
    c = with_edges(b.select(*KEY, "w").distinct(), edges)
    by_weight = c.groupBy("w").agg(F.count(F.lit(1)).alias("_c"))  # ranks come from weights, of which there are few
    heavier = by_weight.withColumn("n_heavier", F.coalesce(F.sum("_c").over(Window.partitionBy(F.lit(0)).orderBy(F.desc("w")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    return c.join(heavier.select("w", "n_heavier"), "w").select(candidate_id().alias("cid"), *KEY, "w", "edges", "p_exist_num", "n_heavier")


def collect_candidates(edges: DataFrame, n_prepare: int = 100, seed: str = "42", coin: str = "portable", **options) -> DataFrame:
    """The union of the winners of ``n_prepare`` heaviest-first trials on the preparing stream; without options by the kernel."""
    winners = heaviest_first_winners(edges, n_prepare, f"{seed}p", coin, **options) if options else kernel_winners(edges, n_prepare, f"{seed}p", coin)
    return describe(cut(winners.select(*KEY, "w").distinct(), "prepared"), edges)


def candidate_edges(cands: DataFrame, edges: DataFrame) -> DataFrame:
    """(cid, edge_id, l, r, p_bp, p_thr): four rows a candidate."""
    return cands.select("cid", F.explode("edges").alias("edge_id")).join(edges.select("edge_id", "l", "r", "p_bp", "p_thr"), "edge_id")


def residuals(cands: DataFrame, edges: DataFrame) -> DataFrame:
    """(cid, wj, *_j, need, num, lo, hi): for each candidate its strictly heavier rivals in order, the edges they need
    beyond its own, that need's probability in units of 10**-16 and the running sums before and after it."""
    n = cands.count()
    if n > MAX_RIVALS:
        raise ValueError(f"{n} candidates make {n * (n - 1) // 2} pairs; the limit is {MAX_RIVALS} candidates, beyond it use the shared estimator")
    info = candidate_edges(cands, edges).groupBy("cid").agg(F.collect_list(F.struct("edge_id", "l", "r", "p_bp", "p_thr")).alias("info"))
    c = cands.select("cid", *KEY, "w", "edges")
    j = cands.join(info, "cid").select(F.col("w").alias("wj"), *[F.col(k).alias(f"{k}_j") for k in KEY], "info")
    pairs = c.join(j, F.expr("wj > w"))
    need = F.filter("info", lambda e: ~F.array_contains("edges", e["edge_id"]))
    num = F.aggregate("need", F.lit(1).cast("long"), lambda acc, e: acc * e["p_bp"]) * F.element_at(F.array(*[F.lit(10 ** (4 * (4 - n))) for n in range(5)]), F.size("need") + 1)
    order = Window.partitionBy("cid").orderBy(F.desc("wj"), *[f"{k}_j" for k in KEY])
    rows = pairs.withColumn("need", need).withColumn("num", num.cast("decimal(38,0)")).drop("info", "edges")
    return rows.withColumn("hi", F.sum("num").over(order.rowsBetween(Window.unboundedPreceding, 0)).cast("decimal(38,0)")).withColumn("rank", F.row_number().over(order)).withColumn("lo", (F.col("hi") - F.col("num")).cast("decimal(38,0)"))


def union_mass(cands: DataFrame, res: DataFrame) -> DataFrame:
    """Candidates with s_num, the sum of their rivals' probabilities (zero without rivals)."""
    s = res.groupBy("cid").agg(F.sum("num").cast("decimal(38,0)").alias("s_num"))
    return cands.join(s, "cid", "left").withColumn("s_num", F.coalesce("s_num", F.lit(0).cast("decimal(38,0)")))
