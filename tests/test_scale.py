"""What large graphs need: shuffles that end with the write, tight bounds, and trials that only heavy butterflies serve."""

import os
import random
import time

from pyspark.sql import functions as F

from winglattice.model import literal_edges
from winglattice.operators import relational as rel
from winglattice.plans import heaviest_first, kernels, lineage, priority_trials, structure

KEY = structure.KEY


def some_edges(spark, seed=5, n=40, share=0.3, probabilities=(0.5, 0.8)):
    rng = random.Random(seed)
    return literal_edges(spark, [(l, r, rng.randint(1, 50), rng.choice(probabilities)) for l in range(n) for r in range(n) if rng.random() < share])


def shuffle_files(spark):
    dirs = spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager().localDirsString()
    return {f for d in dirs for _, _, names in os.walk(d) for f in names if f.startswith("shuffle_")}


def test_shuffles_end_with_the_write(spark):
    before = shuffle_files(spark)
    held = lineage.cut(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count(), "released")
    until = time.time() + 20
    while (left := {f for f in shuffle_files(spark) - before if f.endswith(".data")}) and time.time() < until:
        time.sleep(0.2)  # executors delete them a little later
    assert not left and held.count() == 7


def test_vertex_bounds_hold_and_know_no_far_edge(spark):
    """A heavy edge that no butterfly can hold lifts no bound; every butterfly stays below the bounds of its edges."""
    e = some_edges(spark, n=12, share=0.6).unionByName(literal_edges(spark, [(900, 901, 10_000, 0.5)]))
    ub = {(r["l"], r["r"]): r["ub"] for r in heaviest_first.edge_bounds(e).collect()}
    assert (900, 901) not in ub and max(ub.values()) <= 200
    for b in structure.butterflies(e).collect():
        assert all(ub[l, r] >= b["w"] for l in (b["l1"], b["l2"]) for r in (b["r1"], b["r2"]))


def test_heavy_butterflies_close_most_trials(spark, monkeypatch):
    """Of a graph beyond the broadcast limit only edges of heavy butterflies go out; what they leave open is settled."""
    e = some_edges(spark, n=60, share=0.5, probabilities=(0.9,)).cache()
    want = sorted(map(tuple, kernels.kernel_winners(e, 12, coin="portable").select("trial", *KEY, "w").collect()))
    left = []
    settle = kernels.settle_open
    monkeypatch.setattr(kernels, "settle_open", lambda bounded, still, *a: left.append(still.count()) or settle(bounded, still, *a))
    got = kernels.kernel_winners(e, 12, coin="portable", max_edges=100)
    assert sorted(map(tuple, got.select("trial", *KEY, "w").collect())) == want
    assert sum(left) <= 2


def test_sparse_graph_leaves_no_trial_to_the_rounds(spark, monkeypatch):
    """Where no heaviest edges meet in a butterfly the limit falls until every trial is closed; either pivot and either bound."""
    e = some_edges(spark, seed=8, n=150, share=0.05, probabilities=(0.5, 0.7)).cache()
    want = sorted(map(tuple, kernels.kernel_winners(e, 30, coin="portable").select("trial", *KEY, "w").collect()))
    monkeypatch.setattr(kernels, "settle_open", None)
    for options in ({"pivot": "l"}, {"pivot": "r"}, {"bound": "global"}):
        got = kernels.kernel_winners(e, 30, coin="portable", max_edges=600, **options)
        assert sorted(map(tuple, got.select("trial", *KEY, "w").collect())) == want


def test_limit_rises_where_too_many_edges_are_heavy(spark):
    """Not even the heaviest butterflies' edges may go out, or only those of some: the rounds settle the rest."""
    rng = random.Random(3)
    for weight in (lambda: 5, lambda: rng.choice((1, 1, 1, 9))):
        e = literal_edges(spark, [(l, r, weight(), 0.4) for l in range(14) for r in range(14)]).cache()
        want = sorted(map(tuple, kernels.kernel_winners(e, 5, coin="portable").select("trial", *KEY, "w").collect()))
        for most in (10, 60):
            got = kernels.kernel_winners(e, 5, coin="portable", max_edges=most)
            assert sorted(map(tuple, got.select("trial", *KEY, "w").collect())) == want


def test_tables_between_steps_are_dropped(spark):
    """Of the bounds only one table is there while they are used, and none after the last trial is closed."""
    e = some_edges(spark, n=40, share=0.5, probabilities=(0.9,)).cache()
    at = lineage.shared_dir(spark).removeprefix("file://")
    tables = lambda: {f for f in os.listdir(at) if f.startswith(("pairs-", "bounds-", "heavy"))}
    before = tables()
    held = heaviest_first.held_bounds(e.select("l", "r", "w", "p_thr"))
    assert {f.split("-")[0] for f in tables() - before} == {"bounds"} and held.count()
    lineage.drop(held)
    assert kernels.kernel_winners(e, 12, coin="portable", max_edges=100).count() >= 12
    assert tables() == before


def test_global_bounds_of_uneven_weights_leave_no_trial_to_the_rounds(spark, monkeypatch):
    """Few edges are far heavier than the rest, so every edge's global bound is beyond all butterflies."""
    rng = random.Random(4)
    e = literal_edges(spark, [(l, r, 500 if (l + r) % 40 == 0 else rng.randint(1, 60), 0.6) for l in range(40) for r in range(40) if rng.random() < 0.3 or (l + r) % 40 == 0]).cache()
    want = sorted(map(tuple, kernels.kernel_winners(e, 20, coin="portable").select("trial", *KEY, "w").collect()))
    monkeypatch.setattr(kernels, "settle_open", None)
    got = kernels.kernel_winners(e, 20, coin="portable", max_edges=400, bound="global")
    assert sorted(map(tuple, got.select("trial", *KEY, "w").collect())) == want


def test_open_trials_are_settled_in_batches(spark, monkeypatch):
    e = some_edges(spark, n=20, share=0.5, probabilities=(0.3,)).cache()
    want = sorted(map(tuple, kernels.kernel_winners(e, 9, coin="portable").select("trial", *KEY, "w").collect()))
    sizes, settle = [], kernels.settle_open
    monkeypatch.setattr(kernels, "settle_open", lambda bounded, still, *a: sizes.append(still.count()) or settle(bounded, still, *a))
    monkeypatch.setattr(kernels, "_heavy_edges", lambda *a: None)
    got = kernels.kernel_winners(e, 9, coin="portable", max_edges=10)
    assert sorted(map(tuple, got.select("trial", *KEY, "w").collect())) == want
    assert sum(sizes) == 9 and max(sizes) <= kernels.WEDGES


def test_cold_item_graph_joins_sales_once(spark):
    """Degrees are those that the ratings are counted by: no second build of the same pairs."""
    from winglattice.sources.graphs import graph

    plan = graph(spark, "/root/testdata/sf0.001", "g5")._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("orders.parquet") + plan.count("Relation [o_") <= 2


def test_baseline_needs_no_list_of_butterflies(spark, monkeypatch):
    e = some_edges(spark, n=14, share=0.6).cache()
    want = sorted(map(tuple, kernels.kernel_winners(e, 6, coin="portable").select("trial", *KEY, "w").collect()))
    assert want == sorted(map(tuple, priority_trials.priority_wedge_winners(e, 6, every=True).collect()))
    monkeypatch.setattr(priority_trials, "all_butterflies", None)
    assert want == sorted(map(tuple, priority_trials.priority_wedge_winners(e, 6).collect()))


def test_vector_pairs_are_exact(spark):
    """Blocks of matrices, odd vectors and products beyond a double's integers."""
    big = 3_000_000_001
    rows = [(i, [(i * 7 + j) % 11 - 5 for j in range(6)]) for i in range(30)] + [(30, None), (31, [1, 2]), (32, [1, None, 3, 4, 5, 6]), (33, [big, 1, 0, 0, 0, 0])]
    v = spark.createDataFrame(rows, "y bigint, qb array<bigint>")
    got = {(r["x"], r["y"]): (r["dot"], r["gap"]) for r in rel.vector_pairs(v.selectExpr("y x", "qb qa").where("x % 3 = 0"), v, 4, 5).collect()}
    assert len(got) == 12 * 34
    for (x, y), value in got.items():
        a, b = rows[x][1], rows[y][1]
        odd = a is None or b is None or len(a) != len(b) or None in a or None in b
        assert value == ((None, None) if odd else (sum(p * q for p, q in zip(a, b)), sum((p - q) ** 2 for p, q in zip(a, b))))
