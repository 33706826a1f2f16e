"""Golden values, exact oracles and coupled equality of the methods."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from winglattice import measures as ms
from winglattice.functions import bounds
from winglattice.functions.coins import coin, fast_coins, flip, trial_table
from winglattice.functions.sqlfns import PairTopTwo
from winglattice.model import Precision, literal_edges, make_edges, trials_required, validate_edges
from winglattice.plans import candidates, engine, exact, heaviest_first, kernels, priority_trials, shared_estimator, structure, union_estimator
from winglattice.plans.leaders import leader, leaders_from_winners, top_k
from winglattice.sources.graphs import four_users, graph, toy

KEY = structure.KEY


def winners(df):
    return sorted(map(tuple, df.select("trial", *KEY, "w").collect()))


def probs(df, col="p"):
    return {tuple(r[k] for k in KEY): r[col] for r in df.collect()}


def random_graph(spark, seed, size=5):
    rng = random.Random(seed)
    rows = [(l, r, rng.choice([-3, 1, 1, 2, 3, 5, 8, 40]), rng.choice([0.2, 0.5, 0.8, 1.0])) for l in range(size) for r in range(size) if rng.random() < 0.8]
    return literal_edges(spark, rows), rows


def brute(rows, alive):
    """Heaviest butterflies of one world, by plain loops."""
    w = {(l, r): x for (l, r, x, _), a in zip(rows, alive) if a}
    best, found = None, []
    ls, rs = sorted({l for l, _ in w}), sorted({r for _, r in w})
    for l1, l2 in itertools.combinations(ls, 2):
        for r1, r2 in itertools.combinations(rs, 2):
            e = [(l1, r1), (l1, r2), (l2, r1), (l2, r2)]
            if all(x in w for x in e):
                s = sum(w[x] for x in e)
                if best is None or s > best:
                    best, found = s, []
                if s == best:
                    found.append((l1, l2, r1, r2, s))
    return found


# ------------------------------------------------------------------------------------------ worked examples


def test_first_example(spark):
    e = toy(spark, "f1")
    assert exact.world_probability(e, e.where("p_bp <> 5000")).first()["p"] == pytest.approx(0.02016)
    b = probs(structure.butterflies(e), "w")
    assert 7 in b.values()


def test_fourth_example(spark):
    e = toy(spark, "f4")
    w = structure.wedges(e.withColumn("trial", F.lit(0).cast("long")), "r")
    assert w.count() == 6 and structure.top_two_classes(w).count() == 5
    assert winners(heaviest_first.heaviest_butterflies(e).withColumn("trial", F.lit(0))) == [(0, 1, 3, 1, 2, 10), (0, 2, 3, 1, 3, 10)]
    want = {(1, 3, 1, 2): 0.252, (2, 3, 1, 3): 0.144, (1, 3, 1, 4): 0.024272, (1, 3, 2, 4): 0.066528}
    c = candidates.describe(structure.butterflies(e), e).cache()
    for got in (exact.exact_leaders(e), exact.exact_leader_ie(c, e), exact.first_cover_terms(c, e)):
        assert probs(got) == pytest.approx(want)
    mass = candidates.union_mass(c, candidates.residuals(c, e))
    assert {tuple(r[k] for k in KEY): int(r["s_num"]) / 1e16 for r in mass.collect()} == pytest.approx({(1, 3, 1, 2): 0, (2, 3, 1, 3): 0, (1, 3, 1, 4): 0.81, (1, 3, 2, 4): 0.944})
    est = union_estimator.union_estimate(c, e, n_trials=4000)
    got = probs(est, "p_hat")
    assert got[(1, 3, 1, 2)] == pytest.approx(0.252) and got[(1, 3, 2, 4)] == pytest.approx(0.066528, rel=0.1)
    fast = probs(union_estimator.union_estimate(c, e, n_trials=50_000, kind="fast"), "p_hat")  # three blocks of draws
    assert fast[(1, 3, 1, 4)] == pytest.approx(0.024272, rel=0.08) and fast[(1, 3, 2, 4)] == pytest.approx(0.066528, rel=0.04)
    assert sum(want.values()) == pytest.approx(0.4868)


@pytest.mark.parametrize("new,first,second", [(7, [7], [6]), (6, [6, 6], [4]), (5, [6], [5]), (4, [6], [4, 4]), (3, [6], [4])])
def test_five_updates(new, first, second):
    s = PairTopTwo().add(6, "a").add(4, "b").add(new, "c")
    assert [s.first] * len(s.first_ids) == first and [s.second] * len(s.second_ids) == second


def test_state_merges_in_any_order():
    rng = random.Random(1)
    for _ in range(50):
        w = [(rng.randint(1, 4), i) for i in range(7)]
        whole = PairTopTwo()
        for x in w:
            whole.add(*x)
        cut = rng.randint(0, 7)
        a, b = PairTopTwo(), PairTopTwo()
        for x in rng.sample(w[:cut], cut):
            a.add(*x)
        for x in w[cut:]:
            b.add(*x)
        m = b.merge(a)
        assert (m.first, sorted(m.first_ids), m.second, sorted(m.second_ids)) == (whole.first, sorted(whole.first_ids), whole.second, sorted(whole.second_ids))
        top = sorted((x for x, _ in w), reverse=True)[:2]
        assert m.best() == sum(top)


def test_bounds():
    assert trials_required(0.01, 0.1, 0.01) == 211_933
    assert trials_required(0.05, 0.1, 0.1) == 23_966 and trials_required(0.1, 0.1, 0.1) == 11_983
    assert bounds.epsilon_at(20_000, 0.05, 0.1) == pytest.approx(0.10947, abs=1e-5)
    assert bounds.capture_probability(0.1, 20) == pytest.approx(0.87842, abs=1e-5)
    assert bounds.capture_probability(0.05, 100) == pytest.approx(0.99408, abs=1e-5)
    assert bounds.prepare_trials(0.05, 0.005) == 104
    assert bounds.trial_ratio(0.5, 1, 0.05) == pytest.approx(4.5)
    assert bounds.trial_ratio(0.2, 1, 0.1) == pytest.approx(0.2) and bounds.trial_ratio(1, 1, 0.01) == pytest.approx(99)
    assert bounds.union_trials(0.1, 1, 0.1, 0.1, 0.1, floor=5) == 5
    assert bounds.break_even(4) == 0.25 and bounds.union_error(0.1, 0.5, 1, 0.5, 0.25) == pytest.approx(0.1)
    assert Precision.paper_default().trials == 20_000 and Precision.strict().trials == 23_966
    with pytest.raises(ValueError):
        trials_required(0, 0.1, 0.1)


# -------------------------------------------------------------------------------------------------- coupled


def test_coins_agree_with_their_twins(spark):
    import hashlib

    e = random_graph(spark, 3)[0].crossJoin(trial_table(spark, 3))
    got = e.select("trial", "l", "r", coin("42", F.col("trial"), F.col("l"), F.col("r")).alias("a"), coin("42", F.col("trial"), F.col("l"), F.col("r"), "fast").alias("b")).collect()
    import numpy as np

    for r in got:
        assert r["a"] == int(hashlib.md5(f"42|{r['trial']}|{r['l']}|{r['r']}".encode()).hexdigest()[:12], 16)
        assert r["b"] == fast_coins("42", r["trial"], np.array([r["l"]]), np.array([r["r"]]))[0]


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_every_setting_finds_the_same_winners(spark, seed):
    e, rows = random_graph(spark, seed)
    e = e.cache()
    n = 12
    alive = {(r["trial"], r["l"], r["r"]) for r in flip(e, n).collect()}
    want = sorted((t, *b) for t in range(n) for b in brute(rows, [(t, l, r) in alive for l, r, _, _ in rows]))
    assert winners(priority_trials.priority_wedge_winners(e, n)) == want
    for options in ({}, {"bound": "global", "prefix": 4, "growth": 2}, {"prefix": 3, "growth": 2, "pivot": "l"}, {"wedge_cut": False, "prefix": 5}, {"edge_order": False}, {"wedge_order": False, "pivot": "r"}, {"fast_create": False}):
        assert winners(heaviest_first.heaviest_first_winners(e, n, **options)) == want, options
    assert winners(kernels.kernel_winners(e, n, coin="portable", prefix=4, growth=2)) == want
    fast = winners(heaviest_first.heaviest_first_winners(e, n, coin="fast"))
    assert winners(kernels.kernel_winners(e, n, coin="fast", pivot="l", prefix=6)) == fast


@pytest.mark.parametrize("seed", [4, 5])
def test_shared_trials_on_all_butterflies_equal_full_trials(spark, seed):
    e, _ = random_graph(spark, seed)
    e = e.cache()
    c = candidates.describe(structure.butterflies(e), e).cache()
    full = probs(leaders_from_winners(heaviest_first.heaviest_first_winners(e, 70), 70), "hits")
    rows = probs(shared_estimator.shared_trial_estimate(c, e, 70, stream=""), "hits")
    bits = probs(shared_estimator.shared_trial_estimate_bits(c, e, 70, stream=""), "hits")
    assert rows == bits and {k: v for k, v in rows.items() if v} == full
    few = candidates.describe(c.orderBy(*KEY).limit(5), e)
    skipped = ms.skip_bound(leaders_from_winners(heaviest_first.heaviest_first_winners(e, 70), 70), shared_estimator.shared_trial_estimate(few, e, 70, stream=""))
    assert skipped.count() == few.count() and skipped.where("not holds").count() == 0
    sizes = {r["n"] for r in candidates.residuals(c, e).select(F.size("need").alias("n")).distinct().collect()}
    assert sizes <= {2, 3, 4}


def test_exact_methods_agree_and_estimates_come_close(spark):
    e = make_edges(four_users(spark, "/root/testdata/sf0.001")).cache()
    p = probs(exact.exact_leaders(e))
    top = sorted(p.items(), key=lambda x: -x[1])[:3]
    assert [k for k, _ in top] == [(0, 2, 2, 4), (0, 1, 2, 4), (1, 2, 2, 4)]
    assert [v for _, v in top] == pytest.approx([0.75927978, 0.10662154, 0.09573288])
    assert sum(p.values()) >= 1 - 0.05
    exist = {tuple(r[k] for k in KEY): r["p_exist_num"] / 1e16 for r in structure.with_edges(structure.butterflies(e), e).collect()}
    assert all(v <= exist[k] + 1e-12 for k, v in p.items())
    est = engine.two_phase_leaders(e, 60, "shared", 4000, coin="fast")
    err = ms.errors(est, exact.exact_leaders(e)).where("p_exact > 0.05")
    assert err.where("rel_err > 0.12").count() == 0
    union = probs(engine.two_phase_leaders(e, 60, "union", 2000, budget="fixed"), "p_hat")
    assert union[(0, 2, 2, 4)] == pytest.approx(p[(0, 2, 2, 4)], rel=0.1)
    for method in engine.METHODS:
        got = engine.estimate_leaders(e, method, k=1, n_trials=300, **({"budget": "fixed"} if method == "two_phase_union" else {})).first()
        assert tuple(got[k] for k in KEY) == (0, 2, 2, 4), method


# --------------------------------------------------------------------------------------------- odd inputs


def test_edge_cases(spark):
    none = make_edges(spark.createDataFrame([], "l bigint, r bigint, w bigint, p_bp int"))
    apart = literal_edges(spark, [(1, 1, 5, 0.5), (2, 2, 5, 0.5)])
    one = literal_edges(spark, [(1, 1, 1, 1.0), (1, 2, 2, 1.0), (2, 1, 3, 1.0), (2, 2, 4, 1.0)])
    ties = literal_edges(spark, [(l, r, 2, 0.5) for l in range(3) for r in range(3)])
    minus = literal_edges(spark, [(l, r, -l - r, 1.0) for l in range(3) for r in range(3)])
    for e in (none, apart):
        assert heaviest_first.heaviest_first_winners(e, 3).count() == 0
        assert priority_trials.priority_wedge_winners(e, 3).count() == 0
        assert kernels.kernel_winners(e, 3).count() == 0
        assert engine.estimate_leaders(e, "two_phase_shared", n_trials=5).count() == 0
    assert winners(heaviest_first.heaviest_first_winners(one, 2)) == [(0, 1, 2, 1, 2, 10), (1, 1, 2, 1, 2, 10)]
    assert winners(heaviest_first.heaviest_first_winners(minus, 1)) == [(0, 0, 1, 0, 1, -4)]
    p = probs(exact.exact_leaders(ties))
    assert len(p) == 9 and all(v == pytest.approx(0.0625) for v in p.values())
    assert winners(kernels.kernel_winners(ties, 9, coin="portable")) == winners(priority_trials.priority_wedge_winners(ties, 9))
    with pytest.raises(ValueError):
        heaviest_first.heaviest_first_winners(one, 0)
    with pytest.raises(ValueError):
        engine.estimate_leaders(one, "guess")
    with pytest.raises(ValueError):
        top_k(one, 0)
    with pytest.raises(ValueError):
        exact.exact_leaders(literal_edges(spark, [(i, 0, 1, 0.5) for i in range(19)]))


@pytest.mark.parametrize("rows", [[(1, 1, 1, 5000), (1, 1, 2, 5000)], [(1, 1, 1, 0)], [(1, 1, 1, 10_001)], [(None, 1, 1, 5000)], [(-1, 1, 1, 5000)]])
def test_invalid_edges_raise(spark, rows):
    with pytest.raises(ValueError):
        validate_edges(make_edges(spark.createDataFrame(rows, "l bigint, r bigint, w bigint, p_bp int")))


def test_certain_edges_make_the_heaviest_win(spark):
    e = literal_edges(spark, [(l, r, (l + 1) * (r + 1), 1.0) for l in range(3) for r in range(3)])
    p = {k: v for k, v in probs(exact.exact_leaders(e)).items() if v}
    assert p == {(1, 2, 1, 2): pytest.approx(1.0)}


def test_order_of_a_list(spark):
    rows = [(1, 2, 1, 2, 5, 3, 10, 0.3), (1, 2, 1, 3, 7, 3, 10, 0.3), (1, 3, 1, 3, 9, 1, 10, 0.1), (0, 3, 1, 3, 7, 3, 10, 0.3)]
    df = spark.createDataFrame(rows, "l1 bigint, l2 bigint, r1 bigint, r2 bigint, w bigint, hits bigint, n_trials bigint, p_hat double")
    assert [tuple(r)[:5] for r in top_k(df, 3).collect()] == [(0, 3, 1, 3, 7), (1, 2, 1, 3, 7), (1, 2, 1, 2, 5)]
    assert tuple(leader(df).first())[:5] == (0, 3, 1, 3, 7)


def test_more_rivals_than_bigint_sums_hold(spark):
    """A thousand rivals of probability one: sums of 10**16 pass 2**63."""
    e = literal_edges(spark, [(l, r, 2 if r < 46 else 1, 1.0) for l in range(2) for r in range(48)])
    c = candidates.describe(structure.butterflies(e), e)
    mass = candidates.union_mass(c, candidates.residuals(c, e)).agg(F.max("s_num").alias("s")).first()["s"]
    assert int(mass) > 2**63


# ------------------------------------------------------------------------------------------------- plan shape


def plan(df):
    return df._jdf.queryExecution().toString()


def test_plan_shapes(spark, tmp_path):
    from winglattice.sources.tables import write_banded

    e = graph(spark, "/root/testdata/sf0.001", "g2")
    w = structure.top_two_classes(structure.wedges(flip(e, 3), "r"))
    assert "WindowGroupLimit" in plan(w)
    write_banded(e, str(tmp_path / "banded"), 4)
    back = spark.read.parquet(str(tmp_path / "banded"))
    assert "PushedFilters: [IsNotNull(w), GreaterThanOrEqual(w,4000)]" in plan(back.where("w >= 4000").select("l", "w")).replace("\n", "")
    assert back.count() == e.count()
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint,l_quantity:double>" in plan(e)


def test_rounds_do_less_work(spark):
    e = graph(spark, "/root/testdata/sf0.001", "g2").cache()
    a, b = heaviest_first.Counters(), heaviest_first.Counters()
    heaviest_first.heaviest_first_winners(e, 5, bound="vertex", prefix=500, counters=a)
    heaviest_first.heaviest_first_winners(e, 5, edge_order=False, counters=b)
    assert sum(r["wedges_kept"] for r in a.rounds) < sum(r["wedges_kept"] for r in b.rounds)


def test_capture_follows_its_formula(spark):
    """Blocks of ten preparing trials see a butterfly of probability .144 as often as the formula says."""
    w = kernels.kernel_winners(toy(spark, "f4"), 3000)
    seen = w.where("l1 = 2 and l2 = 3 and r1 = 1 and r2 = 3").select(F.floor(F.col("trial") / 10).alias("b")).distinct().count()
    assert seen / 300 == pytest.approx(bounds.capture_probability(0.144, 10), abs=0.07)


def test_sides_and_names_do_not_matter(spark):
    e, rows = random_graph(spark, 8, 4)
    p = probs(exact.exact_leaders(e))
    swapped = probs(exact.exact_leaders(literal_edges(spark, [(r, l, w, x) for l, r, w, x in rows])))
    assert swapped == pytest.approx({(k[2], k[3], k[0], k[1]): v for k, v in p.items()})
    moved = probs(exact.exact_leaders(literal_edges(spark, [(l + 7, r + 3, w, x) for l, r, w, x in reversed(rows)]).repartition(3)))
    assert moved == pytest.approx({(k[0] + 7, k[1] + 7, k[2] + 3, k[3] + 3): v for k, v in p.items()})


def test_a_lighter_edge_changes_nothing_above_it(spark):
    base = [(l, r, 10 + l + r, 0.5) for l in range(3) for r in range(3)]
    more = probs(exact.exact_leaders(literal_edges(spark, [*base, (3, 0, -99, 0.5), (3, 1, -99, 0.5)])))
    assert {k: v for k, v in more.items() if k[1] < 3} == pytest.approx(probs(exact.exact_leaders(literal_edges(spark, base))))


def test_statistical_error_is_within_the_bound(spark):
    """Trials by the bound keep the relative error of the toy's leaders within eps."""
    e = toy(spark, "f4")
    n = trials_required(0.066528, 0.15, 0.1)
    est = leaders_from_winners(kernels.kernel_winners(e, n), n)
    err = ms.errors(est, exact.exact_leaders(e)).where("p_exact > 0.06")
    assert err.count() == 3 and err.where("rel_err > 0.15").count() == 0


def test_convergence_trace_settles(spark):
    """From the bound's number of trials on, up to twice as many, the running estimate stays in the band."""
    n = trials_required(0.252, 0.1, 0.1)
    w = kernels.kernel_winners(toy(spark, "f4"), 2 * n).cache()
    points = [n // 4, n // 2, n, n + n // 2, 2 * n]
    t = {r["n"]: r for r in ms.trace(w, (1, 3, 1, 2), points, 0.252, 0.1).collect()}
    assert all(t[p]["inside"] for p in points[2:]) and [t[p]["hits"] for p in points] == sorted(t[p]["hits"] for p in points)


# ------------------------------------------------------------------------------ prefixes, work, costs


def dense(spark, n_left, n_right, seed, top=60):
    rng = random.Random(seed)
    return literal_edges(spark, [(l, r, rng.randint(1, top), rng.choice([0.3, 0.6, 0.9])) for l in range(n_left) for r in range(n_right) if rng.random() < 0.7])


@pytest.mark.parametrize("seed,most", [(1, 20), (2, 60), (3, 5), (4, 120)])
def test_prefix_of_a_larger_graph_gives_the_same_winners(spark, seed, most):
    """Trials that a broadcast prefix can't close are settled over all edges; winners equal those of plain rounds."""
    e = dense(spark, 14, 12, seed, top=8 if seed == 4 else 60).cache()
    want = winners(heaviest_first.heaviest_first_winners(e, 25, seeds=0, prefix=16))
    assert want and winners(kernels.kernel_winners(e, 25, coin="portable", max_edges=most, prefix=4, growth=2)) == want
    assert winners(heaviest_first.heaviest_first_winners(e, 25, seeds=most)) == want
    assert winners(priority_trials.priority_wedge_winners(e, 25)) == want


def test_candidates_of_either_path_agree(spark):
    e = dense(spark, 9, 9, 7).cache()
    a, b = candidates.collect_candidates(e, 30), candidates.collect_candidates(e, 30, seeds=0, prefix=10)
    assert sorted(map(tuple, a.select(*KEY, "w", "n_heavier").collect())) == sorted(map(tuple, b.select(*KEY, "w", "n_heavier").collect()))
    with pytest.raises(ValueError, match="candidates"):
        old, candidates.MAX_RIVALS = candidates.MAX_RIVALS, 3
        try:
            candidates.residuals(a, e)
        finally:
            candidates.MAX_RIVALS = old


def test_work_of_shared_trials(spark):
    e = toy(spark, "f5")
    c = candidates.describe(structure.butterflies(e), e).cache()
    work = {tuple(r[k] for k in KEY): (r["tested"], r["skipped"]) for r in shared_estimator.shared_work(c, e, 70).collect()}
    some = shared_estimator.walk(c, e, 3).union(shared_estimator.walk(c, e, 4)).groupBy(*KEY).agg(F.sum(F.col("tested").cast("int")).alias("n")).collect()
    two = {tuple(r[k] for k in KEY): r["tested"] for r in shared_estimator.shared_work(c, e, 5).join(shared_estimator.shared_work(c, e, 3).select(*KEY, F.col("tested").alias("before")), KEY).select(*KEY, (F.col("tested") - F.col("before")).alias("tested")).collect()}
    assert {tuple(r[k] for k in KEY): r["n"] for r in some} == two
    assert all(a + b == 70 for a, b in work.values()) and max(a for a, _ in work.values()) == 70


def test_cost_rows_and_the_limit(spark):
    slow = lambda: spark.range(0, 8, 1, 8).mapInPandas(lambda it: (__import__("time").sleep(60) or b for b in it), "id bigint")
    rows = ms.cost_table(spark, [("g", "fast", 10, lambda: spark.range(100).groupBy((F.col("id") % 7).alias("k")).count()), ("g", "slow", 10, slow)], limit_s=5).collect()
    assert [(r["method"], r["rows"], r["finished"]) for r in rows] == [("fast", 7, True), ("slow", None, False)]
    assert rows[1]["seconds"] == 5 and rows[0]["shuffle_bytes"] > 0 and rows[0]["peak_task_bytes"] > 0
    s = ms.speedups(spark.createDataFrame(rows, ms.COST)).collect()
    assert [(r["slow"], r["fast"], r["at_least"]) for r in s] == [("slow", "fast", True)] and s[0]["speedup"] > 1
    with pytest.raises(Exception, match="no_such"):
        ms.measure(spark, lambda: spark.table("no_such"))


def test_union_trace_ends_at_the_estimate(spark):
    e = toy(spark, "f5")
    c = candidates.describe(structure.butterflies(e), e).cache()
    est = union_estimator.union_estimate(c, e, n_trials=120).where("cnt > 0").first()
    got = union_estimator.union_trace(c, e, tuple(est[k] for k in KEY), [30, 60, 120]).collect()
    assert got[-1]["cnt"] == est["cnt"] and got[-1]["p_raw"] == pytest.approx(est["p_raw"]) and got[0]["cnt"] <= got[1]["cnt"]


def test_budget_tells_the_need(spark):
    e = toy(spark, "f5")
    c = candidates.describe(structure.butterflies(e), e)
    mass = candidates.union_mass(c, candidates.residuals(c, e))
    rows = union_estimator.union_budget(mass, "mu_floor", n_max=150).collect()
    assert any(r["n_need"] > 150 for r in rows) and all(r["n_i"] == min(r["n_need"], 150) for r in rows)
    assert all(r["n_i"] == r["n_need"] for r in union_estimator.union_budget(mass, "mu_floor").collect())
