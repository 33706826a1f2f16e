"""Relational building blocks on edge tables: samples, restrictions, pruning and joins that Spark has no single call for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def project(df: DataFrame, **exprs) -> DataFrame:
    """Named SQL expressions as columns."""
    return df.select(*[F.expr(e).alias(n) for n, e in exprs.items()])


def heavy(edges: DataFrame, min_w: int) -> DataFrame:
    return edges.where(F.col("w") >= min_w)


def certain(edges: DataFrame) -> DataFrame:
    return edges.where("p_bp = 10000")


def possible(edges: DataFrame, least_bp: int = 1) -> DataFrame:
    return edges.where(F.col("p_bp") >= least_bp)


def parity_split(pairs: DataFrame, a: str, b: str) -> DataFrame:
    """Rows between an odd and an even id, the odd one as l: a bipartite part of any graph."""
    odd, even = F.when(F.col(a) % 2 == 1, F.col(a)).otherwise(F.col(b)), F.when(F.col(a) % 2 == 0, F.col(a)).otherwise(F.col(b))
    return pairs.where((F.col(a) + F.col(b)) % 2 == 1).withColumn("l", odd).withColumn("r", even)


def vertex_kept(side: str, pct: int, seed: str) -> Column:
    """Is a vertex in the sample? A hash of its name decides, so samples of growing size are nested."""
    h = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(seed), F.lit(side), F.col(side).cast("string"))), 1, 8), 16, 10).cast("long")
    return h % 100 < pct


def sample_vertices(edges: DataFrame, pct: int, seed: str = "v") -> DataFrame:
    """The subgraph induced by a vertex sample. Both tests are functions of the edge's own ids: no join is needed."""
    return edges.where(vertex_kept("l", pct, seed) & vertex_kept("r", pct, seed))


def prune_low_degree(edges: DataFrame, rounds: int = 2) -> DataFrame:
    """Drop vertices with one edge, ``rounds`` times: they are in no butterfly."""
    for _ in range(rounds):
        for side in ("l", "r"):
            keep = edges.groupBy(side).agg(F.count(F.lit(1)).alias("_d")).where("_d >= 2").select(side)
            edges = edges.join(keep, side, "left_semi")
    return edges


def butterflies_at(edges: DataFrame, side: str, vertex: int) -> DataFrame:
    """Butterflies that hold one vertex: only its neighbourhood is joined."""
    other = "r" if side == "l" else "l"
    own = edges.where(F.col(side) == vertex).select(F.col(other).alias("m"), F.col("w").alias("wo"))
    mates = edges.where(F.col(side) != vertex).join(own.select(F.col("m").alias(other), "wo"), other).select(F.col(side).alias("mate"), F.col(other).alias("m"), (F.col("w") + F.col("wo")).alias("w"))
    b = mates.select("mate", F.col("m").alias("m2"), F.col("w").alias("w2"))
    pair = mates.join(b, "mate").where("m < m2").select("mate", "m", "m2", (F.col("w") + F.col("w2")).alias("w"))
    lo, hi = F.least(F.lit(vertex), F.col("mate")).cast("long"), F.greatest(F.lit(vertex), F.col("mate")).cast("long")
    names = ("l1", "l2", "r1", "r2") if side == "l" else ("r1", "r2", "l1", "l2")
    return pair.select(lo.alias(names[0]), hi.alias(names[1]), F.col("m").alias(names[2]), F.col("m2").alias(names[3]), "w").select("l1", "l2", "r1", "r2", "w")


def restrict(edges: DataFrame, side: str, ids: DataFrame) -> DataFrame:
    """Edges whose end on ``side`` is in the one-column table ``ids``."""
    return edges.join(ids.select(F.col(ids.columns[0]).alias(side)), side, "left_semi")


def range_join(points: DataFrame, x: str, ranges: DataFrame, lo: str, hi: str, width: int) -> DataFrame:
    """points with lo <= x < hi, by an equi-join on buckets of ``width``: each range goes to the buckets it meets."""
    p = points.withColumn("_b", F.floor(F.col(x) / width))
    r = ranges.withColumn("_b", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor((F.col(hi) - 1) / width)))).where(F.col(lo) < F.col(hi))
    return p.join(r, "_b").where((F.col(x) >= F.col(lo)) & (F.col(x) < F.col(hi))).drop("_b")


def asof_join(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, value: str) -> DataFrame:
    """left with the right value that was last at or before left_ts: one shuffle by key, no pair of rows is formed."""
    a = left.withColumn("_t", F.col(left_ts)).withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_side", F.lit(1))
    b = right.select(F.col(by), F.col(right_ts).alias("_t"), F.col(value).alias("_v"), F.lit(0).alias("_side"))
    order = Window.partitionBy(by).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    both = a.unionByName(b, allowMissingColumns=True)
    last = F.last("_v", ignorenulls=True).over(order)
    return both.withColumn(f"asof_{value}", last).where("_side = 1").drop("_t", "_v", "_side")


def salted_join(big: DataFrame, small: DataFrame, on: str, salt: int = 16) -> DataFrame:
    """An inner join whose hot keys spread over ``salt`` tasks: the small side is repeated, the big side dealt."""
    s = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
    b = big.withColumn("_salt", F.pmod(F.xxhash64(*big.columns), F.lit(salt)).cast("int"))
    return b.join(s, [on, "_salt"]).drop("_salt")


def blocked_pairs(queries: DataFrame, rows: DataFrame, query_id: str, row_id: str, per_block: int = 1000) -> DataFrame:
    """Every query with every row. Queries form blocks of about ``per_block`` and rows as many blocks as make tasks; a pair of
    blocks is one key of an equi-join, so nothing is broadcast and no task holds more than two blocks."""
    n = max(1, -(-queries.count() // per_block))
    m = max(1, -(-rows.count() // (10 * per_block)))
    block = lambda c, k: F.pmod(F.xxhash64(c), F.lit(k)).cast("int")
    all_of = lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    q = queries.withColumn("_qb", block(query_id, n)).withColumn("_rb", all_of(m))
    r = rows.withColumn("_rb", block(row_id, m)).withColumn("_qb", all_of(n))
    return q.join(r, ["_qb", "_rb"]).drop("_qb", "_rb")


def _products(a, b):
    """(dot, gap) of all rows of two integer matrices, exactly: by doubles as long as every sum is an integer that they hold."""
    import numpy as np

    most = max(int(np.abs(a).max(initial=0)), int(np.abs(b).max(initial=0)))
    dots = (a.astype(float) @ b.astype(float).T).astype(np.int64) if a.shape[1] * most * most < 1 << 53 else a @ b.T
    return dots, (a * a).sum(1)[:, None] + (b * b).sum(1)[None, :] - 2 * dots


def _vector_block(queries, rows):
    """All pairs of two Arrow tables (x, qa) and (y, qb). Vectors of unequal length, null ones and ones with a null give nulls."""
    import numpy as np
    import pyarrow as pa

    def by_length(t, name):
        """{length: (places, matrix)}"""
        held = {}
        for at, q in enumerate(t.column(name).to_pylist()):
            if q is not None and None not in q:
                held.setdefault(len(q), []).append((at, q))
        return {n: (np.array([i for i, _ in v]), np.array([q for _, q in v], np.int64).reshape(len(v), n)) for n, v in held.items()}

    a, b = by_length(queries, "qa"), by_length(rows, "qb")
    shape = (queries.num_rows, rows.num_rows)
    dots, gaps, known = np.zeros(shape, np.int64), np.zeros(shape, np.int64), np.zeros(shape, bool)
    for n in a.keys() & b.keys():
        at = np.ix_(a[n][0], b[n][0])
        dots[at], gaps[at] = _products(a[n][1], b[n][1])
        known[at] = True
    x, y = queries.column("x").to_numpy(), rows.column("y").to_numpy()
    none = ~known.ravel()
    return pa.table({"x": np.repeat(x, len(y)), "y": np.tile(y, len(x)), "dot": pa.array(dots.ravel(), mask=none), "gap": pa.array(gaps.ravel(), mask=none)})


def vector_pairs(queries: DataFrame, rows: DataFrame, per_query: int = 1000, per_row: int = 2000) -> DataFrame:
    """(x, y, dot, gap) of every query (x, qa) with every row (y, qb), integer arrays; a task holds one block of either."""
    n, m = max(1, -(-queries.count() // per_query)), max(1, -(-rows.count() // per_row))
    block = lambda c, k: F.pmod(F.xxhash64(c), F.lit(k)).cast("int")
    all_of = lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    q = queries.withColumn("_qb", block("x", n)).withColumn("_rb", all_of(m)).groupBy("_qb", "_rb")
    r = rows.withColumn("_rb", block("y", m)).withColumn("_qb", all_of(n)).groupBy("_qb", "_rb")
    return q.cogroup(r).applyInArrow(_vector_block, "x bigint, y bigint, dot bigint, gap bigint")


def dot(a: str, b: str) -> Column:
    """Inner product of two integer arrays."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0).cast("long"), lambda s, z: s + z)


def gap(a: str, b: str) -> Column:
    """Squared distance of two integer arrays."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0).cast("long"), lambda s, z: s + z)
