"""DuckDB SQL that lists everything by definition: all edges of all worlds, all wedges, all butterflies, no cuts, no bits."""

from __future__ import annotations

from .sources.graphs import edges_sql

K = "l1, l2, r1, r2"


def coin(seed: str, trial: str, l: str, r: str) -> str:
    return f"CAST('0x' || substr(md5('{seed}|' || {trial} || '|' || {l} || '|' || {r}), 1, 12) AS BIGINT)"


def edges(graph: str) -> str:
    return f"e AS MATERIALIZED ({edges_sql(graph)})"


def winners(n: int, seed: str = "42", name: str = "win", source: str = "e") -> str:
    """CTEs that end in ``name``: (trial, l1, l2, r1, r2, w) of all heaviest butterflies of n worlds."""
    return f"""
{name}_world AS MATERIALIZED (SELECT trial, l, r, w FROM {source}, range({n}) t(trial) WHERE {coin(seed, 'trial', 'l', 'r')} < p_thr),
{name}_wedge AS MATERIALIZED (SELECT x.trial, x.l AS l1, y.l AS l2, x.r, x.w + y.w AS w FROM {name}_world x JOIN {name}_world y ON x.trial = y.trial AND x.r = y.r AND x.l < y.l),
{name}_all AS MATERIALIZED (SELECT x.trial, x.l1, x.l2, x.r AS r1, y.r AS r2, x.w + y.w AS w FROM {name}_wedge x JOIN {name}_wedge y ON x.trial = y.trial AND x.l1 = y.l1 AND x.l2 = y.l2 AND x.r < y.r),
{name} AS MATERIALIZED (SELECT trial, {K}, w FROM {name}_all WHERE w = (SELECT max(z.w) FROM (SELECT trial AS t, max(w) AS w FROM {name}_all GROUP BY 1) z WHERE z.t = trial))"""


def leaders(n: int, win: str = "win") -> str:
    return f"SELECT {K}, w, count(*) AS hits, CAST({n} AS BIGINT) AS n_trials, count(*) / CAST({n} AS DOUBLE) AS p_hat FROM {win} GROUP BY {K}, w"


def top(body: str, k: int) -> str:
    return f"SELECT * FROM ({body}) ORDER BY p_hat DESC, w DESC, {K} LIMIT {k}"


def leaders_query(graph: str, n: int, k: int | None = None, seed: str = "42") -> str:
    body = leaders(n)
    return f"WITH {edges(graph)},{winners(n, seed)}\n{top(body, k) if k else body}"


def candidates(n_prepare: int, seed: str = "42", from_winners: bool = True) -> str:
    """CTE c: distinct winners of the preparing stream with their four edges and existence probability."""
    base = f"{winners(n_prepare, seed + 'p', 'pre')},\n" if from_winners else "\n"
    return f"""{base}c AS MATERIALIZED (
  SELECT b.l1 || '-' || b.l2 || '-' || b.r1 || '-' || b.r2 AS cid, b.*, e1.p_bp AS p1, e2.p_bp AS p2, e3.p_bp AS p3, e4.p_bp AS p4,
         e1.p_thr AS t1, e2.p_thr AS t2, e3.p_thr AS t3, e4.p_thr AS t4, e1.edge_id AS e1, e2.edge_id AS e2, e3.edge_id AS e3, e4.edge_id AS e4,
         CAST(e1.p_bp AS BIGINT) * e2.p_bp * e3.p_bp * e4.p_bp AS p_exist_num
  FROM (SELECT DISTINCT {K}, w FROM pre) b
  JOIN e e1 ON e1.l = b.l1 AND e1.r = b.r1 JOIN e e2 ON e2.l = b.l1 AND e2.r = b.r2
  JOIN e e3 ON e3.l = b.l2 AND e3.r = b.r1 JOIN e e4 ON e4.l = b.l2 AND e4.r = b.r2)"""


def shared(n: int, seed: str = "42e", name: str = "sh") -> str:
    """CTEs that end in ``name``: winners among candidates c in n shared trials."""
    tests = " AND ".join(f"{coin(seed, 'trial', l, r)} < {t}" for l, r, t in (("l1", "r1", "t1"), ("l1", "r2", "t2"), ("l2", "r1", "t3"), ("l2", "r2", "t4")))
    return f"""{name}_there AS MATERIALIZED (SELECT trial, cid, {K}, w FROM c, range({n}) t(trial) WHERE {tests}),
{name} AS MATERIALIZED (SELECT * FROM {name}_there WHERE (trial, w) IN (SELECT (trial, max(w)) FROM {name}_there GROUP BY trial))"""


def shared_leaders(n: int, name: str = "sh") -> str:
    return f"SELECT {K}, c.w, count(s.cid) AS hits, CAST({n} AS BIGINT) AS n_trials, count(s.cid) / CAST({n} AS DOUBLE) AS p_hat FROM c LEFT JOIN (SELECT cid FROM {name}) s USING (cid) GROUP BY {K}, c.w"


def residuals() -> str:
    """CTE res: heavier rivals j of candidates i in order, the probability of what they need, and running sums."""
    part = " * ".join(f"CAST(CASE WHEN j.e{k} IN (i.e1, i.e2, i.e3, i.e4) THEN 10000 ELSE j.p{k} END AS HUGEINT)" for k in range(1, 5))
    return f"""res AS MATERIALIZED (SELECT *, hi - num AS lo FROM (
  SELECT *, sum(num) OVER (PARTITION BY icid ORDER BY rank) AS hi FROM (
    SELECT i.cid AS icid, j.*, i.e1 AS i1, i.e2 AS i2, i.e3 AS i3, i.e4 AS i4, {part} AS num,
           row_number() OVER (PARTITION BY i.cid ORDER BY j.w DESC, j.l1, j.l2, j.r1, j.r2) AS rank
    FROM c i JOIN c j ON j.w > i.w))),
mass AS MATERIALIZED (SELECT c.*, coalesce(s, 0) AS s_num FROM c LEFT JOIN (SELECT icid, sum(num) AS s FROM res GROUP BY 1) ON icid = cid)"""


def union_query(head: str, n: int, seed: str = "42") -> str:
    """The union estimator with the same draws: head holds edges and candidates."""
    own = lambda t, k: f"{t}.e{k} IN ({t}.i1, {t}.i2, {t}.i3, {t}.i4)"
    there = " AND ".join(
        f"({own('k', x)} OR k.e{x} IN (j.e1, j.e2, j.e3, j.e4) OR CAST('0x' || substr(md5('{seed}u|' || d.icid || '|' || d.trial || '|' || k.{l} || '|' || k.{r}), 1, 12) AS BIGINT) < k.t{x})"
        for x, l, r in ((1, "l1", "r1"), (2, "l1", "r2"), (3, "l2", "r1"), (4, "l2", "r2"))
    )
    return f"""{head},{residuals()},
d AS MATERIALIZED (SELECT m.cid AS icid, trial, CAST(CAST('0x' || substr(md5('{seed}u|' || m.cid || '|' || trial || '|draw'), 1, 12) AS BIGINT) AS HUGEINT) * CAST(m.s_num AS HUGEINT) AS u FROM mass m, range({n}) t(trial) WHERE m.s_num > 0),
dj AS MATERIALIZED (SELECT d.icid, d.trial, r.rank FROM d JOIN res r ON r.icid = d.icid AND d.u >= CAST(r.lo AS HUGEINT) * 281474976710656 AND d.u < CAST(r.hi AS HUGEINT) * 281474976710656),
bad AS (SELECT DISTINCT d.icid, d.trial FROM dj d JOIN res j ON j.icid = d.icid AND j.rank = d.rank JOIN res k ON k.icid = d.icid AND k.rank < d.rank WHERE {there}),
good AS (SELECT icid, count(*) AS cnt FROM dj WHERE (icid, trial) NOT IN (SELECT (icid, trial) FROM bad) GROUP BY 1)
SELECT {K}, w, CASE WHEN s_num > 0 THEN CAST({n} AS BIGINT) ELSE 0 END AS n_i, coalesce(cnt, 0) AS cnt,
       floor((1.0 - CASE WHEN s_num > 0 THEN coalesce(cnt, 0) / CAST({n} AS DOUBLE) ELSE 0.0 END * (CAST(s_num AS DOUBLE) / 1e16)) * (p_exist_num / 1e16) * 1e6 + 0.5) AS p_raw_millionths
FROM mass LEFT JOIN good ON icid = cid"""


def worlds_query(graph: str) -> str:
    """Exact leader probabilities by all worlds; bits are numbered by edge id."""
    return f"""WITH {edges(graph)},
n AS (SELECT *, CAST(row_number() OVER (ORDER BY edge_id) - 1 AS INTEGER) AS bit FROM e),
mw AS MATERIALIZED (SELECT mask, product(CASE WHEN (mask >> bit) & 1 = 1 THEN p_bp / 10000.0 ELSE 1 - p_bp / 10000.0 END) AS p
        FROM range(CAST(1 AS BIGINT) << (SELECT CAST(count(*) AS INTEGER) FROM e)) t(mask), n GROUP BY mask),
bf AS (SELECT a.l AS l1, d.l AS l2, a.r AS r1, d.r AS r2, a.w + b.w + x.w + d.w AS w,
              (CAST(1 AS BIGINT) << a.bit) | (CAST(1 AS BIGINT) << b.bit) | (CAST(1 AS BIGINT) << x.bit) | (CAST(1 AS BIGINT) << d.bit) AS need
       FROM n a JOIN n b ON a.l = b.l AND a.r < b.r JOIN n x ON x.r = a.r AND x.l > a.l JOIN n d ON d.l = x.l AND d.r = b.r),
th AS (SELECT mask, p, {K}, w, max(w) OVER (PARTITION BY mask) AS m FROM mw JOIN bf ON mask & need = need)
SELECT {K}, w, CAST(floor(sum(p) * 1e6 + 0.5) AS BIGINT) AS p_millionths FROM th WHERE w = m GROUP BY {K}, w"""
