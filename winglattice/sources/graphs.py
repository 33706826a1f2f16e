"""Uncertain bipartite graphs on the given tables, in exact integer arithmetic, and the same in DuckDB SQL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import literal_edges, make_edges
from ..plans.lineage import cut
from .tables import load_table

#: Literal graphs: (l, r, weight, probability).
F1 = [(1, 1, 2, 0.5), (1, 2, 2, 0.6), (1, 3, 1, 0.8), (2, 1, 3, 0.3), (2, 2, 2, 0.4), (2, 3, 2, 0.7)]
F4 = [(1, 1, 3, 0.5), (2, 1, 2, 0.6), (3, 1, 3, 0.8), (1, 2, 2, 0.9), (3, 2, 2, 0.7), (1, 4, 1, 0.4), (3, 4, 1, 0.5), (2, 3, 2, 0.5), (3, 3, 3, 0.6)]
F5 = [(1, 1, 9, 0.5), (1, 2, 7, 0.6), (1, 3, 5, 0.7), (2, 1, 8, 0.4), (2, 2, 6, 0.5), (2, 3, 4, 0.8), (3, 1, 3, 0.9), (3, 2, 2, 0.6)]
TOYS = {"f1": F1, "f4": F4, "f5": F5}


def toy(spark: SparkSession, name: str) -> DataFrame:
    return literal_edges(spark, TOYS[name])


def _deviation(pairs: DataFrame, span: int) -> DataFrame:
    """p_bp of (l, r, w): the nearer a weight is to the average of its right vertex, the more reliable it is."""
    span = F.lit(span)
    items = pairs.groupBy("r").agg(F.sum("w").alias("s"), F.count(F.lit(1)).alias("n"))
    off = F.abs(F.col("w") * F.col("n") - F.col("s"))
    return pairs.join(items, "r").withColumn("_span", span.cast("long")).withColumn("_off", off).withColumn(
        "p_bp", F.expr("least(9500, greatest(500, 10000 - (10000 * _off) div (n * _span)))")
    )


def _spread(pairs: DataFrame) -> DataFrame:
    """p_bp of (l, r, w) by each right vertex's own spread: from 9500 at its average down to 1500 at the weight farthest from it.
    For dense averages, which draw together as tables grow: no range has to be known."""
    items = pairs.groupBy("r").agg(F.sum("w").alias("s"), F.count(F.lit(1)).alias("n"))
    off = pairs.join(items, "r").withColumn("_off", F.abs(F.col("w") * F.col("n") - F.col("s")))
    widest = off.groupBy("r").agg(F.max("_off").alias("_most"))
    return off.join(widest, "r").withColumn("p_bp", F.expr("if(_most = 0, 9500, 9500 - (8000 * _off) div _most)"))


def _by_right(rows: DataFrame, l: str, r: str) -> DataFrame:
    """``rows`` as (l, r, l_quantity), one shuffle by r: pairs, their items and the join of both then need no other. For right sides
    of many vertices."""
    return rows.select(F.col(l).cast("long").alias("l"), F.col(r).cast("long").alias("r"), "l_quantity").repartition("r")


def _mean_quantity(rows: DataFrame, l: str, r: str) -> DataFrame:
    return rows.groupBy(F.col(l).cast("long").alias("l"), F.col(r).cast("long").alias("r")).agg(
        F.expr("cast(sum(cast(l_quantity as bigint)) * 100 div count(*) as bigint)").alias("w")
    )


def _sales(spark, sf):
    o = load_table(spark, sf, "orders").select("o_orderkey", "o_custkey")
    li = load_table(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity")
    return li.join(o, li.l_orderkey == o.o_orderkey)


REGIONS = 116  #: regions that vectors belong to, by id; 58 on either side


def _vectors(spark, sf, where: str | None = None) -> DataFrame:
    """(region, q): the sum of all vectors of each region, in integers. Sums are formed before the shuffle; 116 rows come out."""
    v = load_table(spark, sf, "embeddings").where(F.col("vec_id").isNotNull())
    v = v.where(where) if where else v
    q = F.transform("embedding", lambda x: F.floor(x.cast("double") * 10_000 + 0.5).cast("long"))
    parts = v.select(F.pmod(F.col("vec_id"), F.lit(REGIONS)).cast("long").alias("region"), F.posexplode(q).alias("at", "x"))
    sums = parts.groupBy("region", "at").agg(F.sum("x").alias("x"))
    return sums.groupBy("region").agg(F.transform(F.array_sort(F.collect_list(F.struct("at", "x"))), lambda y: y["x"]).alias("q"))


def _dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0).cast("long"), lambda s, x: s + x)


def _region_graph(spark, sf, where=None):
    """Distances as weights and correlations as probabilities, odd against even regions: 58 rows on either side."""
    v = _vectors(spark, sf, where)
    a = v.where("region % 2 = 1").select(F.col("region").alias("l"), F.col("q").alias("qa"))
    b = v.where("region % 2 = 0").select(F.col("region").alias("r"), F.col("q").alias("qb"))
    gap = F.aggregate(F.zip_with("qa", "qb", lambda x, y: (x - y) * (x - y)), F.lit(0).cast("long"), lambda s, x: s + x)
    cos = _dot(F.col("qa"), F.col("qb")) / F.sqrt(_dot(F.col("qa"), F.col("qa")).cast("double") * _dot(F.col("qb"), F.col("qb")).cast("double"))
    return a.crossJoin(F.broadcast(b)).select(
        "l", "r", F.floor(F.sqrt(gap.cast("double")) / 10).cast("long").alias("w"),
        F.least(F.lit(9500), F.greatest(F.lit(500), F.floor(F.lit(5000) * (F.lit(1.0) + cos)))).cast("int").alias("p_bp"),
    )


def _cents():
    return F.floor(F.col("value") * 100 + 0.5).cast("long")


def g1(spark, sf):
    return _region_graph(spark, sf)


def g1a(spark, sf):
    return _region_graph(spark, sf, "label < 5")


def g1b(spark, sf):
    return _region_graph(spark, sf, "label >= 5")


def g2(spark, sf):
    """Customers and parts, sparse ratings."""
    return _deviation(_mean_quantity(_by_right(_sales(spark, sf), "o_custkey", "l_partkey"), "l", "r"), 4900)


def g3(spark, sf):
    """Users and a hundred items, dense ratings with many ties."""
    e = load_table(spark, sf, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("k"), _cents().alias("cents"))
    pairs = e.where("user_id is not null and k is not null").groupBy(F.col("user_id").alias("l"), F.col("k").alias("r")).agg(F.expr("sum(cents) div (1000 * count(*))").alias("w"))
    return _deviation(pairs, 20)


def hash_normal_sum(text: Column) -> Column:
    """Sum of twelve digest bytes: mean 1530, standard deviation 256, the same in every engine."""
    d = F.md5(text)
    total = F.lit(0).cast("long")
    for i in range(12):
        total = total + F.conv(F.substring(d, 2 * i + 1, 2), 16, 10).cast("long")
    return total


def g4(spark, sf):
    """Parts bought together, split into a bipartite graph by odd and even ids; probabilities near-normal."""
    li = load_table(spark, sf, "lineitem").select("l_orderkey", F.col("l_partkey").alias("p"), F.col("l_quantity").cast("long").alias("q"))
    a = li.where("p % 2 = 1").select("l_orderkey", F.col("p").alias("l"), F.col("q").alias("qa"))
    b = li.where("p % 2 = 0").select("l_orderkey", F.col("p").alias("r"), F.col("q").alias("qb"))
    pairs = a.join(b, "l_orderkey").groupBy("l", "r").agg(F.sum(F.least("qa", "qb")).alias("w"))
    s = hash_normal_sum(F.concat_ws("|", F.lit("normal"), "l", "r"))
    return pairs.withColumn("_s", s).withColumn("p_bp", F.expr("least(9900, greatest(100, (1280000 + 2000 * (_s - 1530)) div 256))"))


def g5(spark, sf):
    """g2 with a reward on cold items: by ``n``, the right vertex's degree that g2's probabilities are of."""
    return g2(spark, sf).select("l", "r", F.expr("100000 div (1 + n)").alias("w"), "p_bp")


#: Event types of the micro graph by number.
TYPES = {"click": 1, "error": 2, "purchase": 3, "signup": 4}


def _typed(spark, sf) -> DataFrame:
    e = load_table(spark, sf, "events").where(F.col("event_type").isin(*TYPES) & F.col("user_id").isNotNull())
    kind = F.lit(None).cast("long")
    for name, n in TYPES.items():
        kind = F.when(F.col("event_type") == name, F.lit(n).cast("long")).otherwise(kind)
    return e.select("user_id", kind.alias("r"), _cents().alias("c"))


def g6(spark, sf):
    """Four classes of all users and four event types: small enough to enumerate every world."""
    pairs = _typed(spark, sf).groupBy(F.pmod("user_id", F.lit(4)).cast("long").alias("l"), "r").agg(F.expr("sum(c) div count(*)").alias("w"))
    return _spread(pairs)


def four_users(spark, sf):
    """The events of the four smallest user ids; a fixture of tests, with known exact probabilities."""
    users = load_table(spark, sf, "events").select("user_id").where("user_id is not null").distinct().orderBy("user_id").limit(4)
    pairs = _typed(spark, sf).join(F.broadcast(users), "user_id").groupBy(F.col("user_id").alias("l"), "r").agg(F.expr("sum(c) div count(*)").alias("w"))
    return _deviation(pairs, 10_000)


def g10(spark, sf):
    """Three classes of suppliers and of parts: nine edges, for exact probabilities."""
    li = load_table(spark, sf, "lineitem").where("l_suppkey is not null and l_partkey is not null")
    rows = li.select(F.pmod("l_suppkey", F.lit(3)).alias("s"), F.pmod("l_partkey", F.lit(3)).alias("p"), "l_quantity")
    return _spread(_mean_quantity(rows, "s", "p"))


def g11(spark, sf):
    """Two classes of all users and four event types: eight edges."""
    pairs = _typed(spark, sf).groupBy(F.pmod("user_id", F.lit(2)).cast("long").alias("l"), "r").agg(F.expr("sum(c) div count(*)").alias("w"))
    return _spread(pairs)


def g7(spark, sf):
    """Customer nations and part brands through a five-table star."""
    p = load_table(spark, sf, "part").select("p_partkey", F.regexp_extract("p_brand", r"([0-9]+)$", 1).cast("long").alias("brand"))
    c = load_table(spark, sf, "customer").select("c_custkey", F.col("c_nationkey").cast("long").alias("nation"))
    n = load_table(spark, sf, "nation").join(F.broadcast(load_table(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey")
    rows = _sales(spark, sf).join(p, F.col("l_partkey") == F.col("p_partkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(n), F.col("nation") == F.col("n_nationkey"))
    return _spread(_mean_quantity(rows, "nation", "brand"))


def g8(spark, sf):
    """Suppliers and customers: few hubs on one side."""
    return _deviation(_mean_quantity(_sales(spark, sf), "l_suppkey", "o_custkey"), 4900)


def g9(spark, sf):
    """Document sources and languages, weight = labelled documents."""
    d = load_table(spark, sf, "documents").select("doc_id", "source", "lang").join(load_table(spark, sf, "labels").select("doc_id", "quality"), "doc_id")
    code = F.when(F.col("lang") == "de", 1).when(F.col("lang") == "en", 2).when(F.col("lang") == "es", 3).when(F.col("lang") == "fr", 4)
    return (
        d.select(F.regexp_extract("source", r"([0-9]+)$", 1).cast("long").alias("l"), code.cast("long").alias("r"), "quality")
        .where("l is not null and r is not null").groupBy("l", "r")
        .agg(F.count(F.lit(1)).alias("w"), F.expr("least(9500, greatest(500, 10000 * sum(quality) div count(*)))").alias("p_bp"))
    )


GRAPHS = {"g1": g1, "g1a": g1a, "g1b": g1b, "g2": g2, "g3": g3, "g4": g4, "g5": g5, "g6": g6, "g7": g7, "g8": g8, "g9": g9}
SMALL = {"g10": g10, "g11": g11}  #: for exact probabilities alone


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return toy(spark, name) if name in TOYS else make_edges((GRAPHS | SMALL)[name](spark, sf_dir))


def hold(edges: DataFrame) -> DataFrame:
    """``edges`` from a table of their own, written once: what reads them often does not build the graph each time."""
    table = cut(edges.select("l", "r", "w", "p_bp"), "edges")
    out = make_edges(table)
    out._cut_at = table._cut_at
    return out


# ------------------------------------------------------------------------------------------------ DuckDB


def _dev_sql(pairs: str, span: str) -> str:
    return f"""
  SELECT l, r, w, CAST(least(9500, greatest(500, 10000 - (10000 * abs(w * n - s)) // (n * ({span})))) AS INTEGER) AS p_bp
  FROM (SELECT l, r, w, CAST(sum(w) OVER (PARTITION BY r) AS BIGINT) AS s, count(*) OVER (PARTITION BY r) AS n FROM ({pairs}))"""


def _spread_sql(pairs: str) -> str:
    return f"""
  SELECT l, r, w, CAST(CASE WHEN most = 0 THEN 9500 ELSE 9500 - (8000 * off) // most END AS INTEGER) AS p_bp
  FROM (SELECT l, r, w, off, max(off) OVER (PARTITION BY r) AS most FROM (
    SELECT l, r, w, abs(w * count(*) OVER (PARTITION BY r) - CAST(sum(w) OVER (PARTITION BY r) AS BIGINT)) AS off FROM ({pairs})))"""


_SALES_SQL = "lineitem JOIN orders ON l_orderkey = o_orderkey"


def _mean_sql(l: str, r: str, source: str = _SALES_SQL) -> str:
    return f"SELECT CAST({l} AS BIGINT) AS l, CAST({r} AS BIGINT) AS r, CAST(100 * sum(CAST(l_quantity AS BIGINT)) // count(*) AS BIGINT) AS w FROM {source} GROUP BY 1, 2"


def _region_sql(where: str = "true") -> str:
    return f"""
  SELECT l, r, CAST(floor(sqrt(CAST(list_sum([(x - qb[i]) * (x - qb[i]) for x, i in qa]) AS DOUBLE)) / 10) AS BIGINT) AS w,
         CAST(least(9500, greatest(500, floor(5000 * (1.0 + CAST(list_sum([x * qb[i] for x, i in qa]) AS DOUBLE) /
              sqrt(CAST(list_sum([x * x for x in qa]) AS DOUBLE) * CAST(list_sum([x * x for x in qb]) AS DOUBLE)))))) AS INTEGER) AS p_bp
  FROM (SELECT CAST(a.region AS BIGINT) AS l, CAST(b.region AS BIGINT) AS r, a.q AS qa, b.q AS qb FROM v{{n}} a JOIN v{{n}} b ON a.region % 2 = 1 AND b.region % 2 = 0)""".replace("v{n}", f"(SELECT region, list(x ORDER BY place) AS q FROM (SELECT region, place, CAST(sum(x) AS BIGINT) AS x FROM (SELECT vec_id % 116 AS region, unnest(range(len(embedding))) AS place, CAST(floor(CAST(unnest(embedding) AS DOUBLE) * 10000 + 0.5) AS BIGINT) AS x FROM embeddings WHERE {where}) GROUP BY 1, 2) GROUP BY 1)")


_G2_SQL = _dev_sql(_mean_sql("o_custkey", "l_partkey"), "4900")
_CENTS_SQL = "CAST(floor(value * 100 + 0.5) AS BIGINT)"
_NORMAL_SQL = " + ".join(f"CAST(('0x' || substr(d, {2 * i + 1}, 2)) AS BIGINT)" for i in range(12))
SQL = {
    "g1": _region_sql(),
    "g1a": _region_sql("label < 5"),
    "g1b": _region_sql("label >= 5"),
    "g2": _G2_SQL,
    "g3": _dev_sql(f"SELECT user_id AS l, CAST(json_extract_string(props, '$.k') AS BIGINT) AS r, CAST(sum({_CENTS_SQL}) // (1000 * count(*)) AS BIGINT) AS w FROM events GROUP BY 1, 2", "20"),
    "g4": f"""
  SELECT l, r, w, CAST(least(9900, greatest(100, (1280000 + 2000 * (({_NORMAL_SQL}) - 1530)) // 256)) AS INTEGER) AS p_bp
  FROM (SELECT l, r, w, md5('normal|' || l || '|' || r) AS d FROM (
    SELECT a.l_partkey AS l, b.l_partkey AS r, CAST(sum(least(CAST(a.l_quantity AS BIGINT), CAST(b.l_quantity AS BIGINT))) AS BIGINT) AS w
    FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey % 2 = 1 AND b.l_partkey % 2 = 0 GROUP BY 1, 2))""",
    "g5": f"SELECT l, r, CAST(100000 // (1 + count(*) OVER (PARTITION BY r)) AS BIGINT) AS w, p_bp FROM ({_G2_SQL})",
    "g6": _spread_sql(
        f"SELECT CAST(user_id % 4 AS BIGINT) AS l, CAST(CASE event_type WHEN 'click' THEN 1 WHEN 'error' THEN 2 WHEN 'purchase' THEN 3 ELSE 4 END AS BIGINT) AS r, CAST(sum({_CENTS_SQL}) // count(*) AS BIGINT) AS w "
        "FROM events WHERE event_type IN ('click', 'error', 'purchase', 'signup') GROUP BY 1, 2",
    ),
    "g11": _spread_sql(
        f"SELECT CAST(user_id % 2 AS BIGINT) AS l, CAST(CASE event_type WHEN 'click' THEN 1 WHEN 'error' THEN 2 WHEN 'purchase' THEN 3 ELSE 4 END AS BIGINT) AS r, CAST(sum({_CENTS_SQL}) // count(*) AS BIGINT) AS w "
        "FROM events WHERE user_id IS NOT NULL AND event_type IN ('click', 'error', 'purchase', 'signup') GROUP BY 1, 2",
    ),
    "g10": _spread_sql(_mean_sql("l_suppkey % 3", "l_partkey % 3", "lineitem WHERE l_suppkey IS NOT NULL AND l_partkey IS NOT NULL")),
    "g7": _spread_sql(
        _mean_sql("c_nationkey", "CAST(regexp_extract(p_brand, '([0-9]+)$', 1) AS BIGINT)", f"{_SALES_SQL} JOIN part ON p_partkey = l_partkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey"),
    ),
    "g8": _dev_sql(_mean_sql("l_suppkey", "o_custkey"), "4900"),
    "g9": """
  SELECT CAST(regexp_extract(source, '([0-9]+)$', 1) AS BIGINT) AS l, CAST(CASE lang WHEN 'de' THEN 1 WHEN 'en' THEN 2 WHEN 'es' THEN 3 WHEN 'fr' THEN 4 END AS BIGINT) AS r,
         count(*) AS w, CAST(least(9500, greatest(500, CAST(10000 * sum(quality) AS BIGINT) // count(*))) AS INTEGER) AS p_bp
  FROM documents JOIN labels USING (doc_id) WHERE lang IN ('de', 'en', 'es', 'fr') GROUP BY 1, 2""",
}
for _name, _rows in TOYS.items():
    SQL[_name] = "SELECT CAST(l AS BIGINT) AS l, CAST(r AS BIGINT) AS r, CAST(w AS BIGINT) AS w, CAST(p AS INTEGER) AS p_bp FROM (VALUES " + ", ".join(f"({l}, {r}, {w}, {round(p * 10_000)})" for l, r, w, p in _rows) + ") t(l, r, w, p)"


def edges_sql(name: str) -> str:
    """DuckDB SQL of a graph's canonical edges."""
    return f"SELECT l * 4294967296 + r AS edge_id, l, r, w, p_bp, CAST(CAST(p_bp AS HUGEINT) * 281474976710656 // 10000 AS BIGINT) AS p_thr FROM ({SQL[name]})"
