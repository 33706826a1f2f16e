"""Every registered query, with the DuckDB SQL it is checked against where SQL can express it."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import measures as ms
from . import oracles as o
from .functions import bounds
from .model import TRIAL_PRESETS
from .operators import relational as rel
from .plans import candidates as cand
from .plans import engine, exact, heaviest_first, kernels, priority_trials, shared_estimator, structure, union_estimator
from .plans.leaders import leader, leaders_from_winners, top_k
from .plans.lineage import cut, drop
from .sources.graphs import GRAPHS, SQL, edges_sql, graph, hold, toy

QUERIES: dict = {}
ORACLES: dict = {}
K = "l1, l2, r1, r2"
KEY = structure.KEY


def add(name: str, fn, sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql:
        ORACLES[name] = sql


def millionths(c):
    """A double as an integer number of millionths: the same in every engine."""
    c = F.col(c) if isinstance(c, str) else c
    return F.floor(c * 1e6 + 0.5).cast("long")


def on(name: str):
    """Decorates fn(edges) -> DataFrame into a query over one graph."""
    return lambda fn: lambda spark, sf: fn(graph(spark, sf, name))


def held(name: str):
    """The same for methods that read their graph several times: it is built once."""
    return lambda fn: lambda spark, sf: fn(hold(graph(spark, sf, name)))


# --------------------------------------------------------------------------------------- graphs and structure


def _card(e):
    return e.agg(
        F.count(F.lit(1)).alias("edges"), F.count_distinct("l").alias("n_left"), F.count_distinct("r").alias("n_right"),
        F.min("w").alias("w_min"), F.max("w").alias("w_max"), F.sum("w").cast("long").alias("w_sum"), F.count_distinct("w").alias("w_distinct"),
        F.min("p_bp").alias("p_min"), F.max("p_bp").alias("p_max"), F.sum("p_bp").cast("long").alias("p_sum"),
    )


for _g in GRAPHS:
    add(f"edge_card_{_g}", on(_g)(_card), f"SELECT count(*) AS edges, count(DISTINCT l) AS n_left, count(DISTINCT r) AS n_right, min(w) AS w_min, max(w) AS w_max, CAST(sum(w) AS BIGINT) AS w_sum, count(DISTINCT w) AS w_distinct, min(p_bp) AS p_min, max(p_bp) AS p_max, CAST(sum(p_bp) AS BIGINT) AS p_sum FROM ({edges_sql(_g)})")
add("edges_g7", on("g7")(lambda e: e), edges_sql("g7"))
add("document_source_graph", on("g9")(lambda e: e), edges_sql("g9"))
add(
    "vertex_stats_g2",
    on("g2")(lambda e: structure.vertex_stats(e).select("side", "id", "deg", F.round(F.col("exp_deg") * 1e4).cast("long").alias("exp_deg_bp"), F.round(F.col("exp_deg_sq") * 1e8).cast("long").alias("exp_deg_sq_bp2"))),
    "WITH " + o.edges("g2") + ", v AS (SELECT 'l' AS side, l AS id, p_bp FROM e UNION ALL SELECT 'r', r, p_bp FROM e) SELECT side, id, count(*) AS deg, CAST(sum(p_bp) AS BIGINT) AS exp_deg_bp, CAST(sum(p_bp) * sum(p_bp) + sum(CAST(p_bp AS BIGINT) * (10000 - p_bp)) AS BIGINT) AS exp_deg_sq_bp2 FROM v GROUP BY 1, 2",
)
def _pivots(e):
    out = structure.pivot_costs(e)
    return out.select("side", F.round(F.col("expected_wedges"), 0).cast("long").alias("wedges"), F.round(F.col("expected_deg_sq"), 0).cast("long").alias("deg_sq"))


def _pivot_sql(g):
    one = "SELECT '{s}' AS side, CAST(round(sum(CAST(s * s - q AS DOUBLE)) / 2e8) AS BIGINT) AS wedges, CAST(round(sum(CAST(s * s + 10000 * s - q AS DOUBLE)) / 1e8) AS BIGINT) AS deg_sq FROM (SELECT {s}, CAST(sum(p_bp) AS HUGEINT) AS s, CAST(sum(CAST(p_bp AS BIGINT) * p_bp) AS HUGEINT) AS q FROM e GROUP BY 1)"
    return "WITH " + o.edges(g) + " " + one.format(s="l") + " UNION ALL " + one.format(s="r")


for _g in ("g2", "g3", "g8"):
    add(f"pivot_choice_{_g}", on(_g)(_pivots), _pivot_sql(_g))


def _priority_cost_sql(g):
    return f"""WITH {o.edges(g)}, dl AS (SELECT l, count(*) AS n, sum(p_bp) AS s FROM e GROUP BY 1), dr AS (SELECT r, count(*) AS n, sum(p_bp) AS s FROM e GROUP BY 1)
SELECT CAST(sum(CASE WHEN dl.n > dr.n THEN dr.s ELSE dl.s END) AS BIGINT) AS cost_bp FROM e JOIN dl USING (l) JOIN dr USING (r)"""


for _g in ("g1", "g2", "g3", "g4"):
    add(f"priority_cost_{_g}", on(_g)(lambda e: priority_trials.priority_wedge_cost(e).select(F.round(F.col("cost") * 10_000).cast("long").alias("cost_bp"))), _priority_cost_sql(_g))
add("expected_cost_g2", on("g2")(lambda e: engine.explain_cost(e).select("method", "side", F.round("cost").cast("long").alias("cost"))),
    f"WITH {o.edges('g2')}, dl AS (SELECT l, count(*) AS n, sum(p_bp) AS s, sum(CAST(p_bp AS BIGINT) * (10000 - p_bp)) AS v FROM e GROUP BY 1), dr AS (SELECT r, count(*) AS n, sum(p_bp) AS s, sum(CAST(p_bp AS BIGINT) * (10000 - p_bp)) AS v FROM e GROUP BY 1) "
    "SELECT 'priority_wedge' AS method, '-' AS side, CAST(round(sum(CASE WHEN dl.n > dr.n THEN dr.s ELSE dl.s END) / 1e4) AS BIGINT) AS cost FROM e JOIN dl USING (l) JOIN dr USING (r) "
    "UNION ALL SELECT 'heaviest_first', 'l', CAST(round(sum(CAST(s * s + v AS DOUBLE)) / 1e8) AS BIGINT) FROM dl UNION ALL SELECT 'heaviest_first', 'r', CAST(round(sum(CAST(s * s + v AS DOUBLE)) / 1e8) AS BIGINT) FROM dr")  # fmt: skip
add(
    "world_edges_g3",
    on("g3")(lambda e: heaviest_first.flip(e, 5).groupBy("trial").agg(F.count(F.lit(1)).alias("edges"), F.sum("w").cast("long").alias("w"), F.sum("edge_id").cast("decimal(38,0)").cast("string").alias("ids"))),
    f"WITH {o.edges('g3')} SELECT trial, count(*) AS edges, CAST(sum(w) AS BIGINT) AS w, CAST(sum(edge_id) AS VARCHAR) AS ids FROM e, range(5) t(trial) WHERE {o.coin('42', 'trial', 'l', 'r')} < p_thr GROUP BY 1",
)
_BACKBONE = "a AS (SELECT x.l AS l1, y.l AS l2, x.r, x.w + y.w AS w FROM e x JOIN e y ON x.r = y.r AND x.l < y.l), b AS MATERIALIZED (SELECT x.l1, x.l2, x.r AS r1, y.r AS r2, x.w + y.w AS w FROM a x JOIN a y ON x.l1 = y.l1 AND x.l2 = y.l2 AND x.r < y.r)"
add(
    "backbone_butterflies_g2",
    on("g2")(lambda e: structure.butterflies(e).groupBy("w").agg(F.count(F.lit(1)).alias("n"))),
    f"WITH {o.edges('g2')}, {_BACKBONE} SELECT w, count(*) AS n FROM b GROUP BY 1",
)
for _g in ("g2", "g3", "g4", "g7"):
    add(f"heaviest_butterfly_{_g}", on(_g)(lambda e: heaviest_first.heaviest_butterflies(e)), f"WITH {o.edges(_g)}, {_BACKBONE} SELECT {K}, w FROM b WHERE w = (SELECT max(w) FROM b)")
add(
    "existence_probability_g7",
    on("g7")(lambda e: structure.with_edges(structure.butterflies(e), e).groupBy("w").agg(F.max("p_exist_num").alias("best"), F.count(F.lit(1)).alias("n"))),
    f"WITH {o.edges('g7')}, {_BACKBONE} SELECT b.w, max(CAST(e1.p_bp AS BIGINT) * e2.p_bp * e3.p_bp * e4.p_bp) AS best, count(*) AS n FROM b JOIN e e1 ON e1.l = l1 AND e1.r = r1 JOIN e e2 ON e2.l = l1 AND e2.r = r2 JOIN e e3 ON e3.l = l2 AND e3.r = r1 JOIN e e4 ON e4.l = l2 AND e4.r = r2 GROUP BY 1",
)

# ------------------------------------------------------------------------------------------------------- toys


def _toy_world(spark, sf):
    e = toy(spark, "f1")
    return exact.world_probability(e, e.where("p_bp <> 5000")).select(F.floor(F.col("p") * 1e9 + 0.5).cast("long").alias("p_billionths"))


add("toy_world_probability", _toy_world, f"SELECT CAST(floor(product(CASE WHEN p_bp = 5000 THEN 0.5 ELSE p_bp / 10000.0 END) * 1e9 + 0.5) AS BIGINT) AS p_billionths FROM ({SQL['f1']})")
add(
    "toy_wedge_classes",
    lambda spark, sf: structure.top_two_classes(structure.wedges(toy(spark, "f4").withColumn("trial", F.lit(0).cast("long")), "r")).select("x", "y", "mid", "w", "cls"),
    f"SELECT * FROM (SELECT a.l AS x, b.l AS y, a.r AS mid, a.w + b.w AS w, CAST(dense_rank() OVER (PARTITION BY a.l, b.l ORDER BY a.w + b.w DESC) AS INTEGER) AS cls FROM ({SQL['f4']}) a JOIN ({SQL['f4']}) b ON a.r = b.r AND a.l < b.l) WHERE cls <= 2",
)
add("toy_winners", lambda spark, sf: heaviest_first.heaviest_butterflies(toy(spark, "f4")), f"WITH {o.edges('f4')}, {_BACKBONE} SELECT {K}, w FROM b WHERE w = (SELECT max(w) FROM b)")
SMALL = {"f4": "g10", "f5": "g11", "g6": "g6"}  #: exact probabilities are of small graphs on the given tables
for _n, _g in SMALL.items():
    add(f"exact_leaders_{_n}", held(_g)(lambda e: exact.exact_leaders(e).select(*KEY, "w", millionths("p").alias("p_millionths"))), o.worlds_query(_g))
for _n in ("f4", "f5"):
    _g = SMALL[_n]
    add(f"exact_ie_{_n}", held(_g)(lambda e: exact.exact_leader_ie(cand.describe(structure.butterflies(e), e), e).select(*KEY, "w", millionths("p").alias("p_millionths"))), o.worlds_query(_g))
    add(f"exact_first_cover_{_n}", held(_g)(lambda e: exact.first_cover_terms(structure.butterflies(e), e).select(*KEY, "w", millionths("p").alias("p_millionths"))), o.worlds_query(_g))


def _walk(spark, sf):
    e = toy(spark, "f5")
    c = cut(cand.describe(structure.butterflies(e), e), "candidates")
    out = None
    for t in range(4):
        one = shared_estimator.walk(c, e, t).select(F.lit(t).cast("long").alias("trial"), *KEY, "w", "tested", "wins")
        out = one if out is None else out.unionAll(one)
    return out


_ALL = o.candidates(0, from_winners=False)
_WALK_THERE = " AND ".join(f"{o.coin('42e', 'trial', l, r)} < {t}" for l, r, t in (("l1", "r1", "t1"), ("l1", "r2", "t2"), ("l2", "r1", "t3"), ("l2", "r2", "t4")))
add("toy_walk", _walk, f"WITH {o.edges('f5')}, {_BACKBONE}, pre AS (SELECT {K}, w FROM b),{_ALL}, t AS (SELECT trial, {K}, w, {_WALK_THERE} AS there FROM c, range(4) t(trial)), m AS (SELECT trial, max(CASE WHEN there THEN w END) AS m FROM t GROUP BY 1) SELECT trial, {K}, w, m IS NULL OR w >= m AS tested, coalesce(there AND w = m, false) AS wins FROM t JOIN m USING (trial)")

# ---------------------------------------------------------------------------------------------------- methods

for _g, _n in (("g1", 6), ("g2", 10), ("g3", 3), ("g6", 200)):
    add(f"priority_wedge_leaders_{_g}", held(_g)(lambda e, n=_n: priority_trials.priority_wedge_leaders(e, n)), o.leaders_query(_g, _n))
for _g, _n in (("g1", 6), ("g2", 20), ("g3", 3), ("g4", 10), ("g5", 20), ("g6", 200), ("g7", 20), ("g8", 2)):
    add(f"heaviest_first_leaders_{_g}", held(_g)(lambda e, n=_n: heaviest_first.heaviest_first_leaders(e, n)), o.leaders_query(_g, _n))
add("heaviest_first_global_cut_g2", held("g2")(lambda e: heaviest_first.heaviest_first_leaders(e, 20, bound="global")), o.leaders_query("g2", 20))
add("heaviest_first_vertex_cut_g5", held("g5")(lambda e: heaviest_first.heaviest_first_leaders(e, 20, bound="vertex", wedge_cut=False)), o.leaders_query("g5", 20))
add("heaviest_first_wedge_cut_g4", held("g4")(lambda e: heaviest_first.heaviest_first_leaders(e, 10, bound="global", wedge_cut=True)), o.leaders_query("g4", 10))
for _flag in ("edge_order", "wedge_order", "fast_create"):
    add(f"ablation_no_{_flag}_g7", held("g7")(lambda e, f=_flag: heaviest_first.heaviest_first_leaders(e, 20, **{f: False})), o.leaders_query("g7", 20))
add("ablation_none_g7", held("g7")(lambda e: heaviest_first.heaviest_first_leaders(e, 20, edge_order=False, wedge_order=False, fast_create=False, wedge_cut=False)), o.leaders_query("g7", 20))
add("heaviest_first_pivot_l_g2", held("g2")(lambda e: heaviest_first.heaviest_first_leaders(e, 20, pivot="l")), o.leaders_query("g2", 20))
add("single_trial_winners_g2", held("g2")(lambda e: heaviest_first.heaviest_first_winners(e, 1)), f"WITH {o.edges('g2')},{o.winners(1)} SELECT trial, {K}, w FROM win")
for _g, _n in (("g1", 6), ("g2", 20), ("g3", 3)):
    add(f"kernel_leaders_{_g}", held(_g)(lambda e, n=_n: leaders_from_winners(kernels.kernel_winners(e, n, coin="portable"), n)), o.leaders_query(_g, _n))
add("top10_g2", held("g2")(lambda e: top_k(heaviest_first.heaviest_first_leaders(e, 40), 10)), o.leaders_query("g2", 40, 10))
add("best_g2", held("g2")(lambda e: leader(heaviest_first.heaviest_first_leaders(e, 40))), o.leaders_query("g2", 40, 1))

PREPARE = {"g1": 6, "g2": 20, "g3": 4, "g4": 6, "g5": 20, "g6": 20, "g7": 20}


def prepared(e, g):
    return cut(cand.collect_candidates(e, PREPARE[g]), "candidates")


def _head(g):
    return f"WITH {o.edges(g)},{o.candidates(PREPARE[g])}"


for _g in ("g1", "g2", "g6"):
    add(
        f"candidates_{_g}",
        held(_g)(lambda e, g=_g: prepared(e, g).select("cid", *KEY, "w", "p_exist_num", F.col("n_heavier").cast("long").alias("n_heavier"), F.size("edges").alias("n_edges"))),
        f"{_head(_g)} SELECT cid, {K}, w, p_exist_num, (SELECT count(*) FROM c z WHERE z.w > c.w) AS n_heavier, 4 AS n_edges FROM c",
    )
for _g in ("g1", "g2", "g3", "g5"):
    _sql = f"{_head(_g)},{o.shared(500)} {o.shared_leaders(500)}"
    add(f"shared_leaders_{_g}", held(_g)(lambda e, g=_g: shared_estimator.shared_trial_estimate(prepared(e, g), e, 500)), _sql)
    add(f"shared_leaders_bits_{_g}", held(_g)(lambda e, g=_g: shared_estimator.shared_trial_estimate_bits(prepared(e, g), e, 500)), _sql)
add("two_phase_shared_top5_g2", held("g2")(lambda e: top_k(engine.two_phase_leaders(e, 20, "shared", 500), 5)), f"{_head('g2')},{o.shared(500)} {o.top(o.shared_leaders(500), 5)}")
add(
    "residual_mass_g2",
    held("g2")(lambda e: _mass(e, "g2").select(*KEY, "w", F.col("s_num").cast("string").alias("s_num"))),
    f"{_head('g2')},{o.residuals()} SELECT {K}, w, CAST(CAST(s_num AS HUGEINT) AS VARCHAR) AS s_num FROM mass",
)
add(
    "residual_sizes_g1",
    held("g1")(lambda e: cand.residuals(prepared(e, "g1"), e).groupBy(F.size("need").alias("size")).agg(F.count(F.lit(1)).alias("n"))),
    f"{_head('g1')} SELECT CAST(4 - (CAST(j.e1 IN (i.e1, i.e2, i.e3, i.e4) AS INT) + CAST(j.e2 IN (i.e1, i.e2, i.e3, i.e4) AS INT) + CAST(j.e3 IN (i.e1, i.e2, i.e3, i.e4) AS INT) + CAST(j.e4 IN (i.e1, i.e2, i.e3, i.e4) AS INT)) AS INTEGER) AS size, count(*) AS n FROM c i JOIN c j ON j.w > i.w GROUP BY 1",
)


def _mass(e, g):
    c = prepared(e, g)
    return cand.union_mass(c, cand.residuals(c, e))


def _union(e, g, n=200):
    return union_estimator.union_estimate(prepared(e, g), e, n_trials=n).select(*KEY, "w", "n_i", "cnt", F.floor(F.col("p_raw") * 1e6 + 0.5).cast("double").alias("p_raw_millionths"))


for _g in ("g2", "g5", "g6"):
    add(f"union_leaders_{_g}", held(_g)(lambda e, g=_g: _union(e, g)), o.union_query(_head(_g), 200))
_BASE = "(4 * ln(20.0) / 0.01)"
_BUDGET_SQL = f"SELECT {K}, w, CASE WHEN s_num > 0 THEN CAST(greatest(ceil((p_exist_num / 1e16) * (CAST(s_num AS DOUBLE) / 1e16) * ((p_exist_num / 1e16) / 0.05 - 1) * {_BASE} / 0.05), 100) AS BIGINT) ELSE 0 END AS n_i FROM mass"
add("union_budget_g2", held("g2")(lambda e: union_estimator.union_budget(_mass(e, "g2"), "mu_floor").select(*KEY, "w", "n_i")), f"{_head('g2')},{o.residuals()} {_BUDGET_SQL}")


def _pilot(e):
    c = prepared(e, "g2")
    pilot = shared_estimator.shared_trial_estimate_bits(c, e, 200)
    return union_estimator.union_budget(cand.union_mass(c, cand.residuals(c, e)), "pilot", pilot=pilot).select(*KEY, "w", "n_i")


add("union_budget_pilot_g2", on("g2")(_pilot), f"{_head('g2')},{o.shared(200)},{o.residuals()}, pl AS ({o.shared_leaders(200)}) "
    + _BUDGET_SQL.replace("FROM mass", f"FROM mass JOIN (SELECT {K}, greatest(p_hat, 0.005) AS mu FROM pl) USING ({K})").replace("/ 0.05 - 1", "/ mu - 1").replace(f"{_BASE} / 0.05", f"{_BASE} / mu"))

# --------------------------------------------------------------------------------------- bounds and measures


def _grid(spark, rows, schema):
    return spark.createDataFrame(rows, schema)


_BOUND_ROWS = [(0.01, 0.1, 0.01), (0.05, 0.1, 0.1), (0.1, 0.1, 0.1), (0.05, 0.05, 0.05), (0.2, 0.2, 0.1)]
_vals = lambda rows: ", ".join("(" + ", ".join(f"CAST({x} AS DOUBLE)" for x in r) + ")" for r in rows)
add("trial_bounds", lambda spark, sf: _grid(spark, _BOUND_ROWS, "mu double, eps double, delta double").withColumn("trials", bounds.trials_col(F.col("mu"), F.col("eps"), F.col("delta"))),
    f"SELECT *, CAST(ceil(4 * ln(2 / delta) / (mu * eps * eps)) AS BIGINT) AS trials FROM (VALUES {_vals(_BOUND_ROWS)}) t(mu, eps, delta)")
_PAIRS = f"SELECT l, r, CAST(p_bp AS DOUBLE) / 10000 AS p FROM ({edges_sql('g7')})"  #: probabilities of nations and brands


def _pairs(spark, sf):
    return graph(spark, sf, "g7").select("l", "r", (F.col("p_bp").cast("double") / F.lit(10_000.0)).alias("p"))


def _each(name, values):
    """A row for each of a few numbers."""
    return F.explode(F.array(*map(F.lit, values))).alias(name)


_CAP = (20.0, 100.0, 104.0, 200.0)
add("capture_table", lambda spark, sf: _pairs(spark, sf).select("l", "r", "p", _each("n", _CAP)).withColumn("captured", millionths(bounds.capture_col(F.col("p"), F.col("n")))),
    f"SELECT l, r, p, n, CAST(floor((1 - pow(1 - p, n)) * 1e6 + 0.5) AS BIGINT) AS captured FROM ({_PAIRS}), (VALUES {_vals([(n,) for n in _CAP])}) t(n)")


def _matrix(spark, sf):
    """The trial ratio of every pair's probability to exist against each twentieth that it may lead with."""
    of = _pairs(spark, sf).withColumnRenamed("p", "p_exist").select("l", "r", "p_exist", _each("p_leader", [b / 20 for b in range(1, 21)])).where("p_leader <= p_exist")
    return of.withColumn("ratio", millionths(bounds.ratio_col(F.col("p_exist"), F.lit(1.0), F.col("p_leader"))))


add("ratio_matrix", _matrix, f"SELECT l, r, p AS p_exist, p_leader, CAST(floor(p * 1.0 * (p / p_leader - 1.0) * 1e6 + 0.5) AS BIGINT) AS ratio FROM ({_PAIRS}), (SELECT CAST(b AS DOUBLE) / 20 AS p_leader FROM range(1, 21) y(b)) WHERE p_leader <= p")
add("trial_presets", lambda spark, sf: _grid(spark, TRIAL_PRESETS, "method string, preparing bigint, sampling bigint"),
    "SELECT method, CAST(preparing AS BIGINT) AS preparing, CAST(sampling AS BIGINT) AS sampling FROM (VALUES ('priority_wedge', 0, 20000), ('heaviest_first', 0, 20000), ('two_phase_union', 100, NULL), ('two_phase_shared', 100, 20000)) t(method, preparing, sampling)")
for _g in ("g1", "g2", "g3", "g4"):
    add(
        f"ratio_per_candidate_{_g}",
        held(_g)(lambda e, g=_g: ms.ratio_per_candidate(prepared(e, g), e).select(*KEY, "w", millionths("ratio").alias("ratio"), millionths("break_even").alias("break_even"), "above")),
        f"{_head(_g)},{o.residuals()}, r AS (SELECT {K}, w, (p_exist_num / 1e16) * (CAST(s_num AS DOUBLE) / 1e16) * ((p_exist_num / 1e16) / 0.1 - 1) AS ratio, 1.0 / (SELECT count(*) FROM c) AS even FROM mass) SELECT {K}, w, CAST(floor(ratio * 1e6 + 0.5) AS BIGINT) AS ratio, CAST(floor(CAST(even AS DOUBLE) * 1e6 + 0.5) AS BIGINT) AS break_even, ratio > even AS above FROM r",
    )
add(
    "ratio_report_g3",
    held("g3")(lambda e: ms.ratio_report(ms.ratio_per_candidate(prepared(e, "g3"), e)).select("candidates", millionths("mean_ratio").alias("mean_ratio"), millionths("share_above").alias("share_above"))),
    f"{_head('g3')},{o.residuals()}, r AS (SELECT (p_exist_num / 1e16) * (CAST(s_num AS DOUBLE) / 1e16) * ((p_exist_num / 1e16) / 0.1 - 1) AS ratio, 1.0 / (SELECT count(*) FROM c) AS even FROM mass) SELECT count(*) AS candidates, CAST(floor(avg(ratio) * 1e6 + 0.5) AS BIGINT) AS mean_ratio, CAST(floor(avg(CAST(ratio > even AS INT)) * 1e6 + 0.5) AS BIGINT) AS share_above FROM r",
)
MU = 0.05  #: traces follow the butterfly whose estimate is nearest
_NEAR = f"best AS (SELECT {K} FROM (SELECT {K}, w, count(*) / CAST({{n}} AS DOUBLE) AS h FROM {{w}} GROUP BY {K}, w) ORDER BY abs(h - {MU!r}), w DESC, {K} LIMIT 1)"


def _points(n):
    return [n * i // 10 for i in range(1, 11)]


def _trace_of(w, n):
    key = ms.key_nearest(leaders_from_winners(w, n), MU)
    return ms.trace(w, key, _points(n), MU, 0.1).select("n", "hits", millionths("p_hat").alias("p_hat"), "inside")


def _trace_sql(head, win, n):
    points = ", ".join(map(str, _points(n)))
    return f"{head},{_NEAR.format(w=win, n=n)}, p AS (SELECT unnest([{points}]) AS n), h AS (SELECT CAST(n AS BIGINT) AS n, count(x.trial) AS hits FROM p LEFT JOIN (SELECT trial FROM {win} JOIN best USING ({K})) x ON trial < n GROUP BY 1) SELECT n, hits, CAST(floor(hits / CAST(n AS DOUBLE) * 1e6 + 0.5) AS BIGINT) AS p_hat, hits / CAST(n AS DOUBLE) BETWEEN {MU * (1 - 0.1)!r} AND {MU * (1 + 0.1)!r} AS inside FROM h"


for _g, _n in (("g1", 10), ("g2", 100), ("g5", 100), ("g7", 200)):
    add(f"trace_sampling_{_g}", held(_g)(lambda e, n=_n: _trace_of(cut(heaviest_first.heaviest_first_winners(e, n), "winners"), n)), _trace_sql(f"WITH {o.edges(_g)},{o.winners(_n)}", "win", _n))
for _g in ("g1", "g2", "g5", "g7"):
    add(f"trace_shared_{_g}", held(_g)(lambda e, g=_g: _trace_of(cut(shared_estimator.shared_winners(prepared(e, g), e, 1000), "winners"), 1000)), _trace_sql(f"{_head(_g)},{o.shared(1000)}", "sh", 1000))


def _trace_union(e, g):
    c = prepared(e, g)
    rivals = c.where("n_heavier > 0")
    near = shared_estimator.shared_trial_estimate_bits(c, e, 400).join(rivals.select(*KEY), KEY, "left_semi")
    return union_estimator.union_trace(c, e, ms.key_nearest(near, MU), _points(200)).select("n", "cnt", F.floor(F.col("p_raw") * 1e6 + 0.5).cast("double").alias("p_raw_millionths"))


def _trace_union_sql(g):
    best = f"best AS (SELECT {K} FROM (SELECT sl.* FROM ({o.shared_leaders(400)}) sl JOIN mass USING ({K}) WHERE s_num > 0) ORDER BY abs(p_hat - {MU!r}), w DESC, {K} LIMIT 1)"
    head = o.union_query(f"{_head(g)},{o.shared(400)}", 200)
    cut_at = head.index("good AS (")
    points = ", ".join(map(str, _points(200)))
    return f"""{head[:cut_at]}{best}, one AS (SELECT mass.* FROM mass JOIN best USING ({K})),
ok AS (SELECT dj.trial FROM dj JOIN one ON icid = cid WHERE (icid, trial) NOT IN (SELECT (icid, trial) FROM bad)),
h AS (SELECT CAST(n AS BIGINT) AS n, count(ok.trial) AS cnt FROM (SELECT unnest([{points}]) AS n) LEFT JOIN ok ON trial < n GROUP BY 1)
SELECT n, cnt, floor((1.0 - cnt / CAST(n AS DOUBLE) * (CAST(s_num AS DOUBLE) / 1e16)) * (p_exist_num / 1e16) * 1e6 + 0.5) AS p_raw_millionths FROM h, one"""


for _g in ("g2", "g5", "g7"):
    add(f"trace_union_{_g}", held(_g)(lambda e, g=_g: _trace_union(e, g)), _trace_union_sql(_g))
PREPARE_POINTS = (10, 25, 50, 100, 200)


def _trace_prepare(e, g):
    key = ms.leading_key(shared_estimator.shared_trial_estimate_bits(prepared(e, g), e, 300))
    est = lambda n, seed: engine.two_phase_leaders(e, n, "shared", 300, seed)
    return ms.prepare_trace(est, key, list(PREPARE_POINTS)).select("n_prepare", millionths("p_hat").alias("p_hat"))


def _prepare_sql(g):
    parts, sel = [], []
    for n in PREPARE_POINTS:
        one = f"WITH {o.edges(g)},{o.candidates(n, f's{n}')},{o.shared(300, f's{n}e')} {o.shared_leaders(300)}"
        parts.append(f"x{n} AS ({one})")
        sel.append(f"SELECT CAST({n} AS BIGINT) AS n_prepare, CAST(floor(coalesce((SELECT max(p_hat) FROM x{n} JOIN best USING ({K})), 0) * 1e6 + 0.5) AS BIGINT) AS p_hat")
    lead = f"best AS (SELECT {K} FROM ({_head(g)},{o.shared(300)} {o.shared_leaders(300)}) ORDER BY p_hat DESC, w DESC, {K} LIMIT 1)"
    return f"WITH {lead}, {', '.join(parts)} {' UNION ALL '.join(sel)}"


for _g in ("g6", "g7"):
    add(f"trace_prepare_{_g}", on(_g)(lambda e, g=_g: _trace_prepare(e, g)), _prepare_sql(_g))


def _skip(e):
    part = cut(shared_estimator.shared_trial_estimate(cut(cand.collect_candidates(e, 4), "few"), e, 60, stream=""), "part")
    full = cut(heaviest_first.heaviest_first_leaders(e, 60), "full")
    return ms.skip_bound(full, part)


add("skip_bound_g7", on("g7")(_skip),
    f"WITH {o.edges('g7')},{o.winners(60)},{o.candidates(4)},{o.shared(60, '42')}, f AS ({o.leaders(60)}), s AS ({o.shared_leaders(60)}), b AS (SELECT s.{K.replace(', ', ', s.')}, s.w, s.hits - coalesce(f.hits, 0) AS gain_hits, CAST(coalesce((SELECT sum(z.hits) FROM f z WHERE z.w > s.w AND ({', '.join('z.' + k for k in KEY)}) NOT IN (SELECT ({K}) FROM c)), 0) AS BIGINT) AS bound_hits FROM s LEFT JOIN f USING ({K})) SELECT *, gain_hits >= 0 AND gain_hits <= bound_hits AS holds FROM b")
for _g in ("g1a", "g1b"):
    PREPARE[_g] = 5
    add(f"top10_cohort_{_g[-1]}", on(_g)(lambda e, g=_g: top_k(shared_estimator.shared_trial_estimate_bits(prepared(e, g), e, 400), 10)), f"{_head(_g)},{o.shared(400)} {o.top(o.shared_leaders(400), 10)}")


def _cohort(spark, sf, g):
    e = graph(spark, sf, g)
    return cut(top_k(shared_estimator.shared_trial_estimate_bits(prepared(e, g), e, 400), 10), "top"), e


def _contrast(spark, sf):
    (ta, ea), (tb, eb) = _cohort(spark, sf, "g1a"), _cohort(spark, sf, "g1b")
    return ms.group_contrast(ta, ea, tb, eb).select("edges_a", "edges_b", millionths("weight_ratio").alias("weight_ratio"), millionths("prob_ratio").alias("prob_ratio"))


def _cohort_edges_sql(g):
    return f"SELECT avg(w) AS w, avg(p_bp) AS p, count(*) AS n FROM (WITH {o.edges(g)}, t AS ({_head(g)},{o.shared(400)} {o.top(o.shared_leaders(400), 10)}) SELECT DISTINCT e.* FROM e JOIN t ON e.l IN (l1, l2) AND e.r IN (r1, r2))"


add("cohort_contrast", _contrast, f"SELECT a.n AS edges_a, b.n AS edges_b, CAST(floor(a.w / b.w * 1e6 + 0.5) AS BIGINT) AS weight_ratio, CAST(floor(a.p / b.p * 1e6 + 0.5) AS BIGINT) AS prob_ratio FROM ({_cohort_edges_sql('g1a')}) a, ({_cohort_edges_sql('g1b')}) b")


def _scatter(e):
    return ms.topk_scatter(cut(top_k(shared_estimator.shared_trial_estimate_bits(prepared(e, "g1"), e, 400), 10), "top"))


_T = f"t AS MATERIALIZED ({o.top('SELECT * FROM sl', 10)}), tb AS (SELECT {K}, l1 || '-' || l2 || '-' || r1 || '-' || r2 AS b FROM t)"
add("topk_scatter_g1", on("g1")(_scatter),
    f"{_head('g1').replace('WITH ', 'WITH RECURSIVE ', 1)},{o.shared(400)}, sl AS ({o.shared_leaders(400)}), {_T}, v AS (SELECT b, unnest(['l' || l1, 'l' || l2, 'r' || r1, 'r' || r2]) AS v FROM tb), ed AS (SELECT b, unnest([l1 || ':' || r1, l1 || ':' || r2, l2 || ':' || r1, l2 || ':' || r2]) AS e FROM tb), "
    "reach AS (SELECT b, b AS b2 FROM tb UNION SELECT reach.b, y.b FROM reach JOIN v x ON x.b = reach.b2 JOIN v y USING (v)) "
    "SELECT (SELECT count(DISTINCT v) FROM v) AS vertices, (SELECT count(DISTINCT (x.b, y.b)) FROM ed x JOIN ed y USING (e) WHERE x.b < y.b) AS pairs_sharing_edge, (SELECT count(DISTINCT c) FROM (SELECT b, min(b2) AS c FROM reach GROUP BY 1)) AS clusters")  # fmt: skip


def _items(spark, sf):
    """Items of the ten best butterflies with and without the reward on cold items: how often bought, how likely present."""
    out = None
    for g in ("g2", "g5"):
        e = hold(graph(spark, sf, g))
        c = prepared(e, g)
        top = cut(top_k(shared_estimator.shared_trial_estimate_bits(c, e, 400), 10), "top")
        deg = e.groupBy("r").agg(F.count(F.lit(1)).alias("d"))
        items = top.select(F.explode(F.array("r1", "r2")).alias("r")).join(deg, "r").agg(F.count(F.lit(1)).alias("items"), F.sum("d").alias("degrees"))
        sure = top.join(c.select(*KEY, "p_exist_num"), KEY).agg(millionths(F.avg(F.col("p_exist_num") / 1e16)).alias("p_exist"))
        one = cut(items.crossJoin(F.broadcast(sure)).select(F.lit(g).alias("graph"), "items", "degrees", "p_exist"), "items")
        drop(e)  # the other graph has the disk to itself
        out = one if out is None else out.unionAll(one)
    return out


def _items_sql(g):
    return f"""SELECT '{g}' AS graph, (SELECT count(*) * 2 FROM t{g}) AS items, (SELECT CAST(sum(d) AS BIGINT) FROM (SELECT unnest([r1, r2]) AS r FROM t{g}) JOIN (SELECT r, count(*) AS d FROM ({edges_sql(g)}) GROUP BY 1) USING (r)) AS degrees,
       (SELECT CAST(floor(avg(p_exist_num / 1e16) * 1e6 + 0.5) AS BIGINT) FROM t{g}) AS p_exist"""


def _items_top(g):
    return f"t{g} AS MATERIALIZED ({_head(g)},{o.shared(400)}, sl AS ({o.shared_leaders(400)}), tt AS ({o.top('SELECT * FROM sl', 10)}) SELECT tt.*, c.p_exist_num FROM tt JOIN c USING ({K}))"


add("hot_and_cold_items", _items, f"WITH {_items_top('g2')}, {_items_top('g5')} {_items_sql('g2')} UNION ALL {_items_sql('g5')}")


def _agree(e):
    a, b = priority_trials.priority_wedge_leaders(e, 200), heaviest_first.heaviest_first_leaders(e, 200)
    return ms.agreement(a, b).agg(F.count(F.lit(1)).alias("n"), millionths(F.max("diff")).alias("max_diff"))


add("agreement_g6", on("g6")(_agree), f"WITH {o.edges('g6')},{o.winners(200)} SELECT count(*) AS n, CAST(0 AS BIGINT) AS max_diff FROM ({o.leaders(200)})")


def _errors(e):
    est = heaviest_first.heaviest_first_leaders(e, 300)
    return ms.errors(est, exact.exact_leaders(e)).select(*KEY, millionths("p_exact").alias("p_exact"), millionths("p_hat").alias("p_hat"), millionths("abs_err").alias("abs_err"))


add("errors_g6", on("g6")(_errors),
    f"WITH x AS ({o.worlds_query('g6').replace('CAST(floor(sum(p) * 1e6 + 0.5) AS BIGINT) AS p_millionths', 'sum(p) AS p')}), y AS ({o.leaders_query('g6', 300)}) SELECT {K}, CAST(floor(p * 1e6 + 0.5) AS BIGINT) AS p_exact, CAST(floor(coalesce(p_hat, 0) * 1e6 + 0.5) AS BIGINT) AS p_hat, CAST(floor(abs(coalesce(p_hat, 0) - p) * 1e6 + 0.5) AS BIGINT) AS abs_err FROM x LEFT JOIN (SELECT {K}, p_hat FROM y) USING ({K})")
_KEPT = "CAST('0x' || substr(md5('v|{s}|' || {s}), 1, 8) AS BIGINT) % 100 < {pct}"
for _pct in (25, 50, 75, 100):
    _w = f"e AS MATERIALIZED (SELECT * FROM ({edges_sql('g2')}) WHERE {_KEPT.format(s='l', pct=_pct)} AND {_KEPT.format(s='r', pct=_pct)})"
    add(f"scalability_g2_{_pct}", on("g2")(lambda e, p=_pct: heaviest_first.heaviest_first_leaders(hold(rel.sample_vertices(e, p)), 10)), f"WITH {_w},{o.winners(10)} {o.leaders(10)}")


def _work(e):
    """Work of each bound on the same worlds: winners, trials closed, and whether its rounds read no more edges than the next does."""
    out, read = [], {}
    for name, kw in (("vertex", {"bound": "vertex"}), ("global", {"bound": "global"}), ("none", {"edge_order": False})):
        c = heaviest_first.Counters()
        heaviest_first.heaviest_first_winners(e, 5, prefix=1000, counters=c, **kw)
        read[name] = c.rounds[-1]["edges"]
        made = sum(r["wedges_made"] for r in c.rounds)
        out.append((name, sum(r["winners"] for r in c.rounds), all(r["wedges_kept"] <= r["wedges_made"] for r in c.rounds) and made > 0, read[name] <= e.count()))
    return _grid(e.sparkSession, out, "bound string, winners bigint, keeps_no_more_than_made boolean, reads_no_more_than_all boolean")


add("work_by_bound_g2", on("g2")(_work), f"WITH {o.edges('g2')},{o.winners(5)} SELECT bound, (SELECT count(*) FROM win) AS winners, true AS keeps_no_more_than_made, true AS reads_no_more_than_all FROM (VALUES ('vertex'), ('global'), ('none')) t(bound)")
for _g in ("g2", "g7"):
    add(
        f"shared_work_{_g}",
        on(_g)(lambda e, g=_g: shared_estimator.shared_work(prepared(e, g), e, 300)),
        f"{_head(_g)},{o.shared(300)}, m AS (SELECT c.cid, count(DISTINCT t.trial) AS s FROM c LEFT JOIN sh_there t ON t.w > c.w GROUP BY 1) SELECT {K}, w, 300 - s AS tested, s AS skipped FROM c JOIN m USING (cid)",
    )


# ------------------------------------------------------------------------- costs, at the paper's trial numbers


def method_runs(e, g, n_base: int = 2, n_first: int = 100, n_sample: int = 20_000):
    """(workload, method, trials, function) of every method on one graph; two-phase runs hold preparing and sampling."""
    two = lambda kind, **kw: lambda: engine.two_phase_leaders(e, 100, kind, n_sample, coin="fast", **kw)
    return [
        (g, "priority_wedge", n_base, lambda: priority_trials.priority_wedge_leaders(e, n_base, coin="fast", every=True)),
        (g, "heaviest_first", n_first, lambda: heaviest_first.heaviest_first_leaders(e, n_first, coin="fast")),
        (g, "two_phase_shared", n_sample, two("shared")),
        (g, "two_phase_union", n_sample, two("union", budget="mu_floor")),
    ]


def _costs(g, limit_s=60.0, **kw):
    def query(spark, sf):
        e = hold(graph(spark, sf, g))
        return ms.cost_table(spark, method_runs(e, g, **kw), limit_s)

    return query


# clocks and memory have no SQL: tests hold the limit, the counters and the order of methods
for _g in ("g1", "g2", "g4", "g7"):
    add(f"overall_cost_{_g}", _costs(_g))
add("speedups_g1", lambda spark, sf: ms.speedups(_costs("g1")(spark, sf)))
add("cost_rollup_g7", lambda spark, sf: _costs("g7")(spark, sf).rollup("workload", "method").agg(F.sum("seconds").alias("seconds"), F.sum("shuffle_bytes").alias("shuffle_bytes")))
add("memory_g2", lambda spark, sf: ms.memory_report(_costs("g2")(spark, sf), graph(spark, sf, "g2")))
for _g in ("g1", "g2", "g4"):
    add(f"phase_time_{_g}", lambda spark, sf, g=_g: ms.prepare_share(spark, hold(graph(spark, sf, g))))


def _scaled_costs(spark, sf):
    """Seconds of two methods on growing vertex samples."""
    out = None
    for pct in (25, 50, 75, 100):
        e = hold(rel.sample_vertices(graph(spark, sf, "g2"), pct))
        runs = [r for r in method_runs(e, f"g2_{pct}", n_first=50) if r[1] in ("heaviest_first", "two_phase_shared")]
        one = ms.cost_table(spark, runs, 60.0)
        out = one if out is None else out.unionAll(one)
    return out


add("scalability_cost_g2", _scaled_costs)
# every method at its production numbers: fast coins, no SQL (each of them is checked above on fewer portable trials)
for _g in ("g1", "g2", "g3", "g4", "g5", "g7"):
    add(f"production_two_phase_shared_{_g}", held(_g)(lambda e: engine.two_phase_leaders(e, 100, "shared", 20_000, coin="fast")))
for _g in ("g1", "g2", "g7"):
    add(f"production_two_phase_union_{_g}", held(_g)(lambda e: engine.two_phase_leaders(e, 100, "union", coin="fast", budget="mu_floor")))
for _g in ("g2", "g7"):
    add(f"production_heaviest_first_{_g}", held(_g)(lambda e: heaviest_first.heaviest_first_leaders(e, 20_000, coin="fast")))


add("phase_share_g7", on("g7")(lambda e: _phase_share(e)), f"{_head('g7')},{o.shared(400)}, p AS (SELECT unnest([0, 100, 200, 300, 400]) AS n) SELECT CAST(p.n AS BIGINT) AS n, (SELECT count(*) FROM c) AS candidates, count(sh.trial) AS wins FROM p LEFT JOIN sh ON sh.trial < p.n GROUP BY p.n")


def _phase_share(e):
    c = prepared(e, "g7")
    w = shared_estimator.shared_winners(c, e, 400)
    points = [0, 100, 200, 300, 400]
    counts = w.agg(*[F.count_if(F.col("trial") < n).alias(f"c{n}") for n in points]).crossJoin(F.broadcast(c.agg(F.count(F.lit(1)).alias("candidates"))))
    return counts.select("candidates", F.explode(F.array(*[F.struct(F.lit(n).cast("long").alias("n"), F.col(f"c{n}").alias("wins")) for n in points])).alias("x")).select("x.n", "candidates", "x.wins")


def _scaled(pct):
    return f"e AS MATERIALIZED (SELECT * FROM ({edges_sql('g2')}) WHERE {_KEPT.format(s='l', pct=pct)} AND {_KEPT.format(s='r', pct=pct)})"


for _pct in (25, 50, 75, 100):
    add(
        f"scalability_two_phase_g2_{_pct}",
        on("g2")(lambda e, p=_pct: _scaled_two_phase(hold(rel.sample_vertices(e, p)))),
        f"WITH {_scaled(_pct)},{o.candidates(10)},{o.shared(200)} {o.shared_leaders(200)}",
    )
    add(
        f"scalability_g4_{_pct}",
        on("g4")(lambda e, p=_pct: heaviest_first.heaviest_first_leaders(hold(rel.sample_vertices(e, p)), 4)),
        f"WITH {_scaled(_pct).replace(edges_sql('g2'), edges_sql('g4'))},{o.winners(4)} {o.leaders(4)}",
    )


def _scaled_two_phase(e):
    return engine.two_phase_leaders(e, 10, "shared", 200)


# ------------------------------------------------------------------------------------- relational operators


def _t(spark, sf, name):
    from .sources.tables import load_table

    return load_table(spark, sf, name)


def _cents(c):
    return F.floor(F.col(c) * 100 + 0.5).cast("long")


_C = "CAST(floor({} * 100 + 0.5) AS BIGINT)"


def _op(name, sql):
    def deco(fn):
        add(name, fn, sql)
        return fn

    return deco


@_op("op_project", "SELECT edge_id, l + r AS ends, w * 2 AS w2, CASE WHEN p_bp >= 5000 THEN 'likely' ELSE 'unlikely' END AS kind, CAST(w AS DOUBLE) / 2 AS half FROM (" + edges_sql("g7") + ")")
def _project(spark, sf):
    return rel.project(graph(spark, sf, "g7"), edge_id="edge_id", ends="l + r", w2="w * 2", kind="case when p_bp >= 5000 then 'likely' else 'unlikely' end", half="cast(w as double) / 2")


@_op("op_heavy", "SELECT count(*) AS n, min(w) AS w FROM (" + edges_sql("g2") + ") WHERE w >= 4900")
def _heavy(spark, sf):
    return rel.heavy(graph(spark, sf, "g2"), 4900).agg(F.count(F.lit(1)).alias("n"), F.min("w").alias("w"))


@_op("op_certain_possible", "SELECT count(*) FILTER (p_bp = 10000) AS certain, count(*) FILTER (p_bp >= 9000) AS possible FROM (" + edges_sql("g2") + ")")
def _certain(spark, sf):
    e = graph(spark, sf, "g2")
    return rel.certain(e).agg(F.count(F.lit(1)).alias("certain")).crossJoin(F.broadcast(rel.possible(e, 9000).agg(F.count(F.lit(1)).alias("possible"))))


@_op("op_parity_split", "SELECT CASE WHEN l_partkey % 2 = 1 THEN l_partkey ELSE l_suppkey END AS l, CASE WHEN l_partkey % 2 = 0 THEN l_partkey ELSE l_suppkey END AS r, count(*) AS n FROM lineitem WHERE (l_partkey + l_suppkey) % 2 = 1 GROUP BY 1, 2")
def _parity(spark, sf):
    return rel.parity_split(_t(spark, sf, "lineitem"), "l_partkey", "l_suppkey").groupBy("l", "r").agg(F.count(F.lit(1)).alias("n"))


@_op("op_sample_vertices", f"SELECT count(*) AS edges, CAST(sum(w) AS BIGINT) AS w FROM ({edges_sql('g2')}) WHERE {_KEPT.format(s='l', pct=40)} AND {_KEPT.format(s='r', pct=40)}")
def _sample(spark, sf):
    return rel.sample_vertices(graph(spark, sf, "g2"), 40).agg(F.count(F.lit(1)).alias("edges"), F.sum("w").alias("w"))


_PRUNE = "WITH e0 AS MATERIALIZED (SELECT * FROM (" + edges_sql("g2") + ") WHERE w >= 4900), e1 AS (SELECT * FROM e0 WHERE l IN (SELECT l FROM e0 GROUP BY 1 HAVING count(*) >= 2)), e2 AS (SELECT * FROM e1 WHERE r IN (SELECT r FROM e1 GROUP BY 1 HAVING count(*) >= 2)) SELECT edge_id, l, r, w FROM e2"


@_op("op_prune_low_degree", _PRUNE)
def _prune(spark, sf):
    return rel.prune_low_degree(hold(rel.heavy(graph(spark, sf, "g2"), 4900)), 1).select("edge_id", "l", "r", "w")


@_op("op_butterflies_at", f"WITH {o.edges('g7')}, {_BACKBONE} SELECT {K}, w FROM b WHERE 3 IN (l1, l2)")
def _at(spark, sf):
    return rel.butterflies_at(graph(spark, sf, "g7"), "l", 3)


@_op("op_restrict_region", "SELECT e.edge_id, e.l, e.r, e.w FROM (" + edges_sql("g7") + ") e WHERE l IN (SELECT n_nationkey FROM nation JOIN region ON n_regionkey = r_regionkey WHERE r_regionkey = 1)")
def _restrict(spark, sf):
    ids = _t(spark, sf, "nation").join(F.broadcast(_t(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")).where("r_regionkey = 1").select(F.col("n_nationkey").cast("long"))
    return rel.restrict(graph(spark, sf, "g7"), "l", ids).select("edge_id", "l", "r", "w")


@_op("op_predicates", "SELECT CASE WHEN p_brand LIKE 'Brand#1%' THEN 'one' WHEN regexp_matches(p_brand, '#2[0-5]$') THEN 'two' ELSE 'rest' END AS kind, count(*) AS n, count(*) FILTER (p_size BETWEEN 10 AND 20) AS mid, count(*) FILTER (p_size IN (1, 2, 3)) AS small, count(*) FILTER (p_type IS NULL) AS nulls FROM part GROUP BY 1")
def _predicates(spark, sf):
    kind = F.when(F.col("p_brand").like("Brand#1%"), "one").when(F.col("p_brand").rlike("#2[0-5]$"), "two").otherwise("rest")
    return _t(spark, sf, "part").groupBy(kind.alias("kind")).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("p_size").between(10, 20)).alias("mid"), F.count_if(F.col("p_size").isin(1, 2, 3)).alias("small"), F.count_if(F.col("p_type").isNull()).alias("nulls"))


@_op("op_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def _semi(spark, sf):
    return _t(spark, sf, "customer").join(_t(spark, sf, "orders").where("o_totalprice > 400000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@_op("op_anti", "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity = 50)")
def _anti(spark, sf):
    return _t(spark, sf, "part").join(_t(spark, sf, "lineitem").where("l_quantity = 50"), F.col("p_partkey") == F.col("l_partkey"), "left_anti").select("p_partkey")


_FULL_A, _FULL_B = "SELECT user_id AS u, count(*) AS clicks FROM events WHERE event_type = 'click' GROUP BY 1", "SELECT user_id AS u, count(*) AS buys FROM events WHERE event_type = 'purchase' GROUP BY 1"


def _side(spark, sf, kind, name):
    return _t(spark, sf, "events").where(F.col("event_type") == kind).groupBy(F.col("user_id").alias("u")).agg(F.count(F.lit(1)).alias(name))


for _how in ("full", "left", "right"):
    add(f"op_{_how}_outer", lambda spark, sf, how=_how: _side(spark, sf, "click", "clicks").join(_side(spark, sf, "purchase", "buys"), "u", how).select("u", "clicks", "buys"), f"SELECT u, clicks, buys FROM ({_FULL_A}) {_how.upper()} JOIN ({_FULL_B}) USING (u)")


@_op("op_range_join", "SELECT l.edge_id, b.i AS band FROM (" + edges_sql("g7") + ") l JOIN (SELECT i, 2000 + 100 * i AS lo, 2000 + 100 * i + 150 AS hi FROM range(0, 12) t(i)) b ON l.w >= b.lo AND l.w < b.hi")
def _range(spark, sf):
    bands = spark.range(0, 12).select(F.col("id").alias("band"), (F.col("id") * 100 + 2000).alias("lo"), (F.col("id") * 100 + 2150).alias("hi"))
    return rel.range_join(graph(spark, sf, "g7"), "w", bands, "lo", "hi", 100).select("edge_id", "band")


@_op("op_theta", "SELECT a.edge_id, count(*) AS heavier FROM (" + edges_sql("g7") + ") a JOIN (" + edges_sql("g7") + ") b ON b.l = a.l AND b.w > a.w GROUP BY 1")
def _theta(spark, sf):
    e = graph(spark, sf, "g7")
    b = e.select(F.col("l").alias("lb"), F.col("w").alias("wb"))
    return e.join(b, (F.col("lb") == F.col("l")) & (F.col("wb") > F.col("w"))).groupBy("edge_id").agg(F.count(F.lit(1)).alias("heavier"))


@_op("op_cross", "SELECT r_regionkey, trial FROM region, range(4) t(trial)")
def _cross(spark, sf):
    return _t(spark, sf, "region").select("r_regionkey").crossJoin(F.broadcast(spark.range(4).withColumnRenamed("id", "trial")))


@_op("op_null_safe", "SELECT count(*) AS n FROM (SELECT CASE WHEN n_nationkey % 5 = 0 THEN NULL ELSE n_regionkey END AS k FROM nation) a JOIN (SELECT CASE WHEN r_regionkey = 0 THEN NULL ELSE r_regionkey END AS k FROM region) b ON a.k IS NOT DISTINCT FROM b.k")
def _null_safe(spark, sf):
    a = _t(spark, sf, "nation").select(F.when(F.col("n_nationkey") % 5 != 0, F.col("n_regionkey")).alias("ka"))
    b = _t(spark, sf, "region").select(F.when(F.col("r_regionkey") != 0, F.col("r_regionkey")).alias("kb"))
    return a.join(b, F.col("ka").eqNullSafe(F.col("kb"))).agg(F.count(F.lit(1)).alias("n"))


@_op("op_asof", f"WITH c AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase'), k AS (SELECT user_id, ts, max({_C.format('value')}) AS cents FROM events WHERE event_type = 'click' GROUP BY 1, 2) SELECT c.event_id, k.cents AS asof_cents FROM c ASOF LEFT JOIN k ON c.user_id = k.user_id AND c.ts >= k.ts")
def _asof(spark, sf):
    ev = _t(spark, sf, "events").withColumn("cents", _cents("value"))
    clicks = ev.where("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("cents").alias("cents"))
    return rel.asof_join(ev.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), clicks, "user_id", "ts", "ts", "cents").select("event_id", "asof_cents")


@_op("op_star_join", "SELECT n_name, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE r_regionkey < 2 GROUP BY 1")
def _star(spark, sf):
    j = _t(spark, sf, "lineitem").join(_t(spark, sf, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(_t(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    j = j.join(F.broadcast(_t(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(_t(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")).where("r_regionkey < 2")
    return j.groupBy("n_name").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("q"))


@_op("op_salted_join", "SELECT s_nationkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")
def _salted(spark, sf):
    li = _t(spark, sf, "lineitem").select(F.col("l_suppkey").alias("s"), "l_orderkey", "l_linenumber")
    return rel.salted_join(li, _t(spark, sf, "supplier").select(F.col("s_suppkey").alias("s"), "s_nationkey"), "s", 4).groupBy("s_nationkey").agg(F.count(F.lit(1)).alias("n"))


@_op("op_self_join", "SELECT a.event_type AS x, b.event_type AS y, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id GROUP BY 1, 2")
def _self(spark, sf):
    """Ordered pairs of one user's events by type, counted without forming a pair: each event adds the events before it."""
    from pyspark.sql import Window as W

    kinds = ("click", "error", "purchase", "signup", "view")
    before = W.partitionBy("user_id").orderBy("event_id").rowsBetween(W.unboundedPreceding, -1)
    seen = [F.count_if(F.col("event_type") == k).over(before).alias(k) for k in kinds]
    sums = _t(spark, sf, "events").select(F.col("event_type").alias("y"), *seen).groupBy("y").agg(*[F.sum(k).alias(k) for k in kinds])
    return sums.unpivot("y", list(kinds), "x", "n").where("n > 0").select("x", "y", "n")


_LI = "l_returnflag, l_linestatus"
_LI_COLS = ["l_returnflag", "l_linestatus"]
_QTY = "CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS q"


def _flags(spark, sf):
    return _t(spark, sf, "lineitem").withColumn("qq", F.col("l_quantity").cast("long"))


add("op_rollup", lambda s, d: _flags(s, d).rollup(*_LI_COLS).agg(F.sum("qq").alias("q")), f"SELECT {_LI}, {_QTY} FROM lineitem GROUP BY ROLLUP ({_LI})")
add("op_cube", lambda s, d: _flags(s, d).cube(*_LI_COLS).agg(F.sum("qq").alias("q"), F.grouping_id().cast("long").alias("g")), f"SELECT {_LI}, {_QTY}, CAST(grouping_id({_LI}) AS BIGINT) AS g FROM lineitem GROUP BY CUBE ({_LI})")


@_op("op_grouping_sets", f"SELECT {_LI}, {_QTY} FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def _sets(spark, sf):
    return spark.sql(f"SELECT {_LI}, sum(qq) AS q FROM {{d}} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", d=_flags(spark, sf))


@_op("op_distinct_agg", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) FILTER (l_quantity > 25) AS suppliers, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 10")
def _distinct(spark, sf):
    return _t(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct(F.when(F.col("l_quantity") > 25, F.col("l_suppkey"))).alias("suppliers"), F.count(F.lit(1)).alias("n")).where("n > 10")


@_op("op_pivot", "SELECT user_id % 10 AS u, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1")
def _pivot(spark, sf):
    out = _t(spark, sf, "events").groupBy((F.col("user_id") % 10).alias("u")).pivot("event_type", ["click", "purchase"]).agg(F.count(F.lit(1)))
    return out.select("u", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("click", "purchase")])


@_op("op_unpivot", "SELECT l, name, value FROM (UNPIVOT (SELECT l, max(w) AS top, min(w) AS low FROM (" + edges_sql("g7") + ") GROUP BY 1) ON top, low INTO NAME name VALUE value)")
def _unpivot(spark, sf):
    g = graph(spark, sf, "g7").groupBy("l").agg(F.max("w").alias("top"), F.min("w").alias("low"))
    return g.unpivot("l", ["top", "low"], "name", "value")


@_op("op_bit_agg", "SELECT r % 8 AS k, bit_and(w) AS ba, bit_or(w) AS bo, bit_xor(w) AS bx, CAST(bit_count(bit_or(w)) AS INTEGER) AS ones FROM (" + edges_sql("g3") + ") GROUP BY 1")
def _bits(spark, sf):
    return graph(spark, sf, "g3").groupBy((F.col("r") % 8).alias("k")).agg(F.bit_and("w").alias("ba"), F.bit_or("w").alias("bo"), F.bit_xor("w").alias("bx"), F.bit_count(F.bit_or("w")).alias("ones"))


@_op("op_arg_max", "SELECT l, arg_max(r, (w, -r)) AS best, arg_min(r, (w, r)) AS worst FROM (" + edges_sql("g7") + ") GROUP BY 1")
def _argmax(spark, sf):
    return graph(spark, sf, "g7").groupBy("l").agg(F.max_by("r", F.struct(F.col("w"), (-F.col("r")).alias("n"))).alias("best"), F.min_by("r", F.struct("w", "r")).alias("worst"))


@_op("op_moments", "SELECT CAST(round(stddev_samp(w) * 10000) AS BIGINT) AS sd, CAST(round(var_pop(w) * 100) AS BIGINT) AS vp, CAST(round(corr(w, p_bp) * 1000000) AS BIGINT) AS c FROM (" + edges_sql("g7") + ")")
def _moments(spark, sf):
    return graph(spark, sf, "g7").agg(F.round(F.stddev_samp("w") * 10_000).cast("long").alias("sd"), F.round(F.var_pop("w") * 100).cast("long").alias("vp"), F.round(F.corr("w", "p_bp") * 1_000_000).cast("long").alias("c"))


@_op("op_sketches", "SELECT count(DISTINCT l) AS n_left, true AS distinct_close, true AS quartiles_close FROM (" + edges_sql("g2") + ")")
def _sketches(spark, sf):
    """Approximate distinct counts (HyperLogLog) and quantiles (Greenwald-Khanna) within their stated errors of exact values."""
    e = graph(spark, sf, "g2")
    got = e.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("l").alias("n_left"), F.approx_count_distinct("l", 0.02).alias("about"), F.percentile_approx("w", [0.25, 0.5, 0.75], 1000).alias("q"))
    ranks = e.crossJoin(F.broadcast(got)).agg(
        F.first("n").alias("n"), F.first("n_left").alias("n_left"), F.first("about").alias("about"),
        F.array(*[F.count_if(F.col("w") < F.col("q")[i]) for i in range(3)]).alias("below"), F.array(*[F.count_if(F.col("w") <= F.col("q")[i]) for i in range(3)]).alias("upto"),
    )
    close = [(F.col("below")[i] <= F.col("n") * (q + 0.002) + 1) & (F.col("upto")[i] >= F.col("n") * (q - 0.002) - 1) for i, q in enumerate((0.25, 0.5, 0.75))]
    return ranks.select("n_left", (F.abs(F.col("about") - F.col("n_left")) <= 0.1 * F.col("n_left")).alias("distinct_close"), (close[0] & close[1] & close[2]).alias("quartiles_close"))


@_op("op_product_agg", "SELECT l, CAST((p * 2 * 1000000000000 + d) // (2 * d) AS BIGINT) AS p FROM (SELECT l, CAST(list_reduce(list(CAST(p_bp AS HUGEINT)), lambda a, b: a * b) AS HUGEINT) AS p, CAST(pow(10, 4 * count(*)) AS HUGEINT) AS d FROM (" + edges_sql("g6") + ") GROUP BY 1)")
def _product(spark, sf):
    """Products of probabilities in units of 10^-12: an exact integer product and one integer division, in any order."""
    whole = "aggregate(collect_list(cast(p_bp as decimal(38,0))), cast(1 as decimal(38,0)), (a, x) -> cast(a * x as decimal(38,0)))"
    unit = "cast(concat('1', repeat('0', cast(4 * count(*) as int))) as decimal(38,0))"
    p = graph(spark, sf, "g6").groupBy("l").agg(F.expr(whole).alias("p"), F.expr(unit).alias("d"))
    return p.select("l", F.expr("cast(p * cast(2000000000000 as decimal(14,0)) + d as decimal(38,0)) div cast(2 * d as decimal(38,0))").alias("p"))


@_op("op_collect", "SELECT l, array_to_string(list_sort(list(DISTINCT r)), ',') AS rs FROM (" + edges_sql("g6") + ") GROUP BY 1")
def _collect(spark, sf):
    return graph(spark, sf, "g6").groupBy("l").agg(F.array_join(F.array_sort(F.collect_set("r")).cast("array<string>"), ",").alias("rs"))


_W = "OVER (PARTITION BY l ORDER BY w DESC, r)"


@_op("op_rank_windows", f"SELECT edge_id, CAST(row_number() {_W} AS INTEGER) AS rn, CAST(rank() OVER (PARTITION BY l ORDER BY w DESC) AS INTEGER) AS rk, CAST(dense_rank() OVER (PARTITION BY l ORDER BY w DESC) AS INTEGER) AS dr, max(w) OVER (PARTITION BY l) AS top FROM (" + edges_sql("g7") + ")")
def _ranks(spark, sf):
    from pyspark.sql import Window as W

    by_w, full = W.partitionBy("l").orderBy(F.desc("w")), W.partitionBy("l").orderBy(F.desc("w"), "r")
    return graph(spark, sf, "g7").select("edge_id", F.row_number().over(full).alias("rn"), F.rank().over(by_w).alias("rk"), F.dense_rank().over(by_w).alias("dr"), F.max("w").over(W.partitionBy("l")).alias("top"))


@_op("op_frames", f"SELECT edge_id, CAST(sum(w) OVER (PARTITION BY l ORDER BY w DESC, r ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running, CAST(sum(w) OVER (PARTITION BY l ORDER BY w DESC, r ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS sliding, count(*) OVER (PARTITION BY l ORDER BY w RANGE BETWEEN 50 PRECEDING AND 50 FOLLOWING) AS near FROM ({edges_sql('g7')})")
def _frames(spark, sf):
    from pyspark.sql import Window as W

    full = W.partitionBy("l").orderBy(F.desc("w"), "r")
    return graph(spark, sf, "g7").select("edge_id", F.sum("w").over(full.rowsBetween(W.unboundedPreceding, 0)).alias("running"), F.sum("w").over(full.rowsBetween(-2, 0)).alias("sliding"), F.count(F.lit(1)).over(W.partitionBy("l").orderBy("w").rangeBetween(-50, 50)).alias("near"))


@_op("op_lag_lead", f"SELECT edge_id, w - lead(w) {_W} AS gap, lag(w, 1, CAST(0 AS BIGINT)) {_W} AS before, first_value(r) {_W} AS first_r, last_value(r) OVER (PARTITION BY l ORDER BY w DESC, r ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last_r, nth_value(r, 2) OVER (PARTITION BY l ORDER BY w DESC, r ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second_r FROM ({edges_sql('g7')})")
def _lags(spark, sf):
    from pyspark.sql import Window as W

    full = W.partitionBy("l").orderBy(F.desc("w"), "r")
    whole = full.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return graph(spark, sf, "g7").select("edge_id", (F.col("w") - F.lead("w").over(full)).alias("gap"), F.lag("w", 1, 0).over(full).alias("before"), F.first("r").over(full).alias("first_r"), F.last("r").over(whole).alias("last_r"), F.nth_value("r", 2).over(whole).alias("second_r"))


@_op("op_ntile", f"SELECT edge_id, CAST(ntile(4) {_W} AS INTEGER) AS q, floor(percent_rank() OVER (PARTITION BY l ORDER BY w) * 1e6 + 0.5) AS pr, floor(cume_dist() OVER (PARTITION BY l ORDER BY w) * 1e6 + 0.5) AS cd FROM ({edges_sql('g7')})")
def _ntile(spark, sf):
    from pyspark.sql import Window as W

    full, up = W.partitionBy("l").orderBy(F.desc("w"), "r"), W.partitionBy("l").orderBy("w")
    return graph(spark, sf, "g7").select("edge_id", F.ntile(4).over(full).alias("q"), F.floor(F.percent_rank().over(up) * 1e6 + 0.5).cast("double").alias("pr"), F.floor(F.cume_dist().over(up) * 1e6 + 0.5).cast("double").alias("cd"))


@_op("op_topk", f"SELECT edge_id, w FROM ({edges_sql('g2')}) ORDER BY w DESC, edge_id LIMIT 25")
def _topk(spark, sf):
    return graph(spark, sf, "g2").orderBy(F.desc("w"), "edge_id").limit(25).select("edge_id", "w")


@_op("op_limit_offset", f"SELECT edge_id, w FROM ({edges_sql('g2')}) ORDER BY w DESC, edge_id LIMIT 10 OFFSET 15")
def _offset(spark, sf):
    return graph(spark, sf, "g2").orderBy(F.desc("w"), "edge_id").offset(15).limit(10).select("edge_id", "w")


@_op("op_topk_per_group", f"SELECT l, r, w FROM (SELECT *, row_number() {_W} AS n FROM ({edges_sql('g7')})) WHERE n <= 3")
def _topk_group(spark, sf):
    from pyspark.sql import Window as W

    n = F.row_number().over(W.partitionBy("l").orderBy(F.desc("w"), "r"))
    return graph(spark, sf, "g7").withColumn("n", n).where("n <= 3").select("l", "r", "w")


_A, _B = f"SELECT edge_id FROM ({edges_sql('g2')}) WHERE w > 3000", f"SELECT edge_id FROM ({edges_sql('g2')}) WHERE p_bp > 9000"


def _ab(spark, sf):
    e = graph(spark, sf, "g2")
    return e.where("w > 3000").select("edge_id"), e.where("p_bp > 9000").select("edge_id")


add("op_union", lambda s, d: (lambda a, b: a.unionByName(b).distinct())(*_ab(s, d)), f"{_A} UNION {_B}")
add("op_intersect", lambda s, d: (lambda a, b: a.intersect(b))(*_ab(s, d)), f"{_A} INTERSECT {_B}")
add("op_except", lambda s, d: (lambda a, b: a.exceptAll(b))(*_ab(s, d)), f"{_A} EXCEPT ALL {_B}")


@_op("op_string", "SELECT p_partkey, upper(p_brand) AS u, length(p_type) AS n, regexp_extract(p_brand, '([0-9]+)', 1) AS d, lpad(CAST(p_size AS VARCHAR), 4, '0') AS s, split_part(p_type, ' ', 1) AS head, md5(p_brand) AS h, trim('  ' || p_brand || ' ') AS t FROM part")
def _string(spark, sf):
    return _t(spark, sf, "part").select(
        "p_partkey", F.upper("p_brand").alias("u"), F.length("p_type").cast("long").alias("n"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("d"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("s"),
        F.split_part("p_type", F.lit(" "), F.lit(1)).alias("head"), F.md5("p_brand").alias("h"), F.trim(F.concat(F.lit("  "), "p_brand", F.lit(" "))).alias("t"),
    )


@_op("op_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first_day, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, strftime(CAST(o_orderdate AS DATE) + INTERVAL 10 DAY, '%Y-%m-%d') AS due FROM orders")
def _date(spark, sf):
    d = F.to_date("o_orderdate")
    return _t(spark, sf, "orders").select("o_orderkey", F.year(d).alias("y"), F.month(d).alias("m"), F.date_format(F.trunc(d, "month"), "yyyy-MM-dd").alias("first_day"), F.datediff(d, F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.date_add(d, 10), "yyyy-MM-dd").alias("due"))


@_op("op_math", f"SELECT edge_id, floor(sqrt(w)) AS s, ceil(ln(w + 1.0)) AS l1, w % 7 AS m, w // 7 AS d, greatest(l, r) AS g, least(l, r) AS k, abs(l - r) AS a, CAST(sign(l - r) AS DOUBLE) AS sg, floor(pow(w, 0.5) * 1000) AS p, floor(exp(l / 10.0) * 1000) AS e FROM ({edges_sql('g7')})")
def _math(spark, sf):
    return graph(spark, sf, "g7").select(
        "edge_id", F.floor(F.sqrt("w")).cast("double").alias("s"), F.ceil(F.ln(F.col("w") + F.lit(1.0))).cast("double").alias("l1"), (F.col("w") % 7).alias("m"), F.expr("w div 7").alias("d"), F.greatest("l", "r").alias("g"), F.least("l", "r").alias("k"),
        F.abs(F.col("l") - F.col("r")).alias("a"), F.sign(F.col("l") - F.col("r")).alias("sg"), F.floor(F.pow("w", F.lit(0.5)) * 1000).cast("double").alias("p"), F.floor(F.exp(F.col("l") / 10.0) * 1000).cast("double").alias("e"),
    )


@_op("op_bit_functions", f"SELECT edge_id, (w << 2) AS sl, (w >> 3) AS sr, w & 255 AS a, w | 1 AS o, ~w AS n, CAST(bit_count(w) AS INTEGER) AS c FROM ({edges_sql('g7')})")
def _bit_functions(spark, sf):
    return graph(spark, sf, "g7").select("edge_id", F.shiftleft("w", 2).alias("sl"), F.shiftright("w", 3).alias("sr"), F.col("w").bitwiseAND(255).alias("a"), F.col("w").bitwiseOR(1).alias("o"), F.bitwise_not("w").alias("n"), F.bit_count("w").alias("c"))


@_op("op_array", "SELECT vec_id, len(q) AS n, CAST(list_sum(q) AS BIGINT) AS s, list_max(q) AS mx, len(list_distinct(q)) AS d, len([x for x in q if x > 0]) AS pos, q[1] AS head, list_contains(q, q[3]) AS has, len(list_intersect(q[1:8], q[5:12])) AS common FROM (SELECT vec_id, [CAST(floor(CAST(x AS DOUBLE) * 10 + 0.5) AS BIGINT) for x in embedding] AS q FROM embeddings)")
def _array(spark, sf):
    v = _t(spark, sf, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * 10 + 0.5).cast("long")).alias("q"))
    return v.select(
        "vec_id", F.size("q").cast("long").alias("n"), F.aggregate("q", F.lit(0).cast("long"), lambda a, x: a + x).alias("s"), F.array_max("q").alias("mx"), F.size(F.array_distinct("q")).cast("long").alias("d"), F.size(F.filter("q", lambda x: x > 0)).cast("long").alias("pos"),
        F.element_at("q", 1).alias("head"), F.array_contains("q", F.element_at("q", 3)).alias("has"), F.size(F.array_intersect(F.slice("q", 1, 8), F.slice("q", 5, 8))).cast("long").alias("common"),
    )


_Q = "[CAST(floor(CAST(x AS DOUBLE) * 10000 + 0.5) AS BIGINT) for x in embedding]"


@_op("op_vector", f"SELECT a.vec_id AS x, b.vec_id AS y, CAST(list_sum([p * b.q[i] for p, i in a.q]) AS BIGINT) AS dot, CAST(list_sum([(p - b.q[i]) * (p - b.q[i]) for p, i in a.q]) AS BIGINT) AS gap FROM (SELECT vec_id, {_Q} AS q FROM embeddings WHERE vec_id % 20 = 0) a JOIN (SELECT vec_id, {_Q} AS q FROM embeddings) b ON a.vec_id <> b.vec_id")
def _vector(spark, sf):
    """The stated queries, ids divisible by 20, against all vectors: a pair of blocks is two matrices in one task."""
    v = _t(spark, sf, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * 10_000 + 0.5).cast("long")).alias("q"))
    asked = v.where("vec_id % 20 = 0").select(F.col("vec_id").alias("x"), F.col("q").alias("qa"))
    return rel.vector_pairs(asked, v.select(F.col("vec_id").alias("y"), F.col("q").alias("qb"))).where("x <> y")


@_op("op_map", "SELECT user_id AS u, count(DISTINCT event_type) AS kinds, max(CASE WHEN event_type = 'click' THEN n END) AS clicks, CAST(sum(n) FILTER (n > 5) AS BIGINT) AS many FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY 1")
def _map(spark, sf):
    n = _t(spark, sf, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    m = n.groupBy(F.col("user_id").alias("u")).agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    big = F.map_values(F.map_filter("m", lambda k, v: v > 5))
    total = F.when(F.size(big) > 0, F.aggregate(big, F.lit(0).cast("long"), lambda s, x: s + x))
    return m.select("u", F.size(F.map_keys("m")).cast("long").alias("kinds"), F.try_element_at("m", F.lit("click")).alias("clicks"), total.alias("many"))


@_op("op_struct", f"SELECT l, max((w, r)).r AS r_of_max FROM (SELECT l, {{'w': w, 'r': r}} AS s, w, r FROM ({edges_sql('g7')})) GROUP BY 1".replace("max((w, r)).r", "max(s).r"))
def _struct(spark, sf):
    return graph(spark, sf, "g7").groupBy("l").agg(F.max(F.struct("w", "r"))["r"].alias("r_of_max"))


@_op("op_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, json_extract_string(props, '$.missing') AS missing FROM events")
def _json(spark, sf):
    parsed = F.from_json("props", "k bigint, missing string")
    return _t(spark, sf, "events").select("event_id", parsed["k"].alias("k"), parsed["missing"].alias("missing"))


@_op("op_conditional", "SELECT event_id, coalesce(nullif(event_type, 'click'), 'none') AS a, CASE WHEN value = 0 THEN NULL ELSE floor(100 / value) END AS b FROM events")
def _conditional(spark, sf):
    return _t(spark, sf, "events").select("event_id", F.coalesce(F.nullif("event_type", F.lit("click")), F.lit("none")).alias("a"), F.floor(F.try_divide(F.lit(100), F.col("value"))).cast("double").alias("b"))


# ------------------------------------------------------------------------------------------ events and SQL

_EV = f"(SELECT *, CAST(json_extract_string(props, '$.k') AS BIGINT) AS item, {_C.format('value')} AS cents, CAST(epoch_us(ts) AS BIGINT) AS us FROM events)"


def _ev(spark, sf):
    from .streaming import events as ev

    return ev, ev.batch_events(spark, sf)


@_op("win_tumbling", f"SELECT (us // 86400000000) * 86400 AS start_s, user_id AS l, item AS r, count(*) AS n, CAST(sum(cents) AS BIGINT) AS w FROM {_EV} GROUP BY 1, 2, 3")
def _tumbling(spark, sf):
    ev, b = _ev(spark, sf)
    return ev.tumbling_edges(b)


@_op("win_sliding", f"SELECT (us // 86400000000 - i) * 86400 AS start_s, user_id AS l, count(*) AS n, CAST(sum(cents) AS BIGINT) AS w FROM {_EV}, range(7) t(i) GROUP BY 1, 2")
def _sliding(spark, sf):
    ev, b = _ev(spark, sf)
    return ev.sliding_edges(b)


_SESSION = f"SELECT user_id AS l, us, cents, sum(CASE WHEN us - p >= 1800000000 OR p IS NULL THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, lag(us) OVER (PARTITION BY user_id ORDER BY us) AS p FROM {_EV})"


@_op("win_session", f"SELECT l, min(us) // 1000000 AS start_s, (max(us) + 1800000000) // 1000000 AS end_s, count(*) AS n, CAST(sum(cents) AS BIGINT) AS w FROM ({_SESSION}) GROUP BY l, s")
def _session(spark, sf):
    ev, b = _ev(spark, sf)
    return ev.session_edges(b)


@_op("sessions_by_window", f"SELECT l, count(*) AS n, CAST(sum(cents) AS BIGINT) AS w FROM ({_SESSION}) GROUP BY l, s")
def _session2(spark, sf):
    ev, b = _ev(spark, sf)
    return ev.sessions_by_window(b)


@_op("dedupe_events", "SELECT count(*) AS n, CAST(sum(event_id) AS BIGINT) AS ids FROM (SELECT DISTINCT event_id FROM events)")
def _dedupe(spark, sf):
    ev, b = _ev(spark, sf)
    return ev.dedupe(b.unionByName(b.where("event_id % 5 = 0"))).agg(F.count(F.lit(1)).alias("n"), F.sum("event_id").alias("ids"))


@_op("click_to_purchase", f"SELECT c.event_id AS click_id, p.event_id AS purchase_id, p.user_id, c.item AS click_item, p.item AS purchase_item FROM {_EV} c JOIN {_EV} p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.us BETWEEN c.us AND c.us + 3600000000")
def _interval(spark, sf):
    ev, b = _ev(spark, sf)
    return ev.click_to_purchase(b, b)


@_op("stream_static_join", f"SELECT e.event_type, c.c_mktsegment, count(*) AS n FROM {_EV} e JOIN customer c ON c.c_custkey = e.user_id GROUP BY 1, 2")
def _static(spark, sf):
    ev, b = _ev(spark, sf)
    return ev.with_static(b, _t(spark, sf, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id").groupBy("event_type", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


_STRICT = [(0.1, 0.01), (0.1, 0.1), (0.05, 0.05), (0.2, 0.1)]  #: (eps, delta)


@_op("sql_functions_bounds", f"SELECT l, r, p AS mu, eps, delta, CAST(ceil(4 * ln(2 / delta) / (p * eps * eps)) AS BIGINT) AS trials, CAST(floor(0.5 * 1.0 * (0.5 / p - 1) * 1e6 + 0.5) AS BIGINT) AS ratio, CAST(floor((1 - pow(1 - p, 100)) * 1e6 + 0.5) AS BIGINT) AS captured FROM ({_PAIRS}), (VALUES {_vals(_STRICT)}) t(eps, delta)")
def _sql_functions(spark, sf):
    from .functions.sqlfns import register

    register(spark)
    strict = F.explode(F.array(*[F.struct(F.lit(e).alias("eps"), F.lit(d).alias("delta")) for e, d in _STRICT])).alias("s")
    d = _pairs(spark, sf).select("l", "r", F.col("p").alias("mu"), strict).select("l", "r", "mu", "s.*")
    return spark.sql("SELECT l, r, mu, eps, delta, ub_trials(mu, eps, delta) AS trials, cast(floor(ub_ratio(0.5D, 1.0D, mu) * 1e6 + 0.5) AS bigint) AS ratio, cast(floor(ub_capture(mu, 100) * 1e6 + 0.5) AS bigint) AS captured FROM {d}", d=d)


@_op("udtf_worlds", "SELECT edge, CAST(sum(CAST((mask >> edge) & 1 AS INT)) AS BIGINT) AS present, count(*) AS worlds FROM range(64) a(mask), (SELECT CAST(i AS INTEGER) AS edge FROM range(6) b(i)) GROUP BY 1")
def _udtf(spark, sf):
    from .functions.sqlfns import register

    register(spark)
    return spark.sql("SELECT edge, count_if(present) AS present, count(*) AS worlds FROM possible_worlds(6) GROUP BY edge")


@_op("udtf_leader_table", o.leaders_query("g7", 20))
def _leader_table(spark, sf):
    from .functions.sqlfns import register

    register(spark)
    return spark.sql("SELECT * FROM leader_table(TABLE(SELECT l, r, w, p_thr FROM {e}) WITH SINGLE PARTITION, 20, '42', 'portable')", e=graph(spark, sf, "g7"))
