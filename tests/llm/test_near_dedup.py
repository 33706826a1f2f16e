"""The pipeline's near-dedup against brute force over all pairs: five-word shingles, similarity 0.8."""

import random

import numpy as np
from llm_helpers import similar_groups
from pyspark.sql import functions as F

from winglattice.llm import near_dedup, pipeline_stages, simhash_dedup

DOCS = "doc_id bigint, text string"


def families(seed):
    """Texts and edited copies on both sides of the threshold, chains of copies, short and empty ones."""
    rng = random.Random(seed)
    word = lambda: f"w{rng.randint(0, 5000)}"
    rows = [(1, None), (2, ""), (3, "a b"), (4, "A\tb "), (5, "a b c d e"), (6, "a b c d")]
    for _ in range(25):
        text = [word() for _ in range(rng.randint(30, 300))]
        for _ in range(rng.randint(1, 7)):
            rows.append((len(rows) + 1, " ".join(text)))
            for _ in range(rng.randint(0, 1 + len(text) // 25)):
                text[rng.randrange(len(text))] = word().upper()
    return rows


def test_stage_links_what_brute_force_links(spark):
    rows = families(1)
    docs = spark.createDataFrame(rows, DOCS)
    want = similar_groups(rows)
    assert len(set(want.values())) < len(rows) - 20
    assert {r["doc_id"]: r["component_id"] for r in near_dedup.similar_components(docs).collect()} == want
    kept = {r["doc_id"] for r in pipeline_stages.near(spark, docs, None).collect()}
    assert kept == {i for i in want if want[i] == i}


def test_dense_group_has_few_tests(spark, monkeypatch):
    """Copies of one text with an edit each: one stays, and the number of tested pairs does not grow with the square."""
    base = [f"w{i}" for i in range(200)]
    rows = [(i, " ".join(base[:i] + ["x"] + base[i + 1 :])) for i in range(150)]
    tested, plain = [], near_dedup._similar
    monkeypatch.setattr(near_dedup, "_similar", lambda pairs, *a: tested.append(pairs.count()) or plain(pairs, *a))
    assert [r["doc_id"] for r in near_dedup.drop_similar(spark.createDataFrame(rows, DOCS)).collect()] == [0]
    assert sum(tested) < 150 * 40


def test_rows_of_one_id_are_told_apart(spark):
    text = " ".join(f"w{i}" for i in range(60))
    rows = [(1, text), (5, text + " more"), (5, "an unlike text that nobody else has"), (None, text + " End")]
    kept = near_dedup.drop_similar(spark.createDataFrame(rows, DOCS)).collect()
    assert sorted(map(tuple, kept), key=repr) == sorted([rows[0], rows[2], rows[3]], key=repr)


def test_pairs_at_the_threshold_share_a_key():
    rng = np.random.default_rng(3)
    missed = 0
    for _ in range(500):
        h = rng.integers(0, 1 << 63, 225, np.uint64)
        a, b = near_dedup.band_keys(h[:200]), near_dedup.band_keys(h[25:])  # 175 of 225 common: below 0.8
        missed += not (a == b).any()
    assert missed <= 1


def test_radius_holds_pairs_at_the_threshold():
    """Sets of similarity 0.8 pass the chain budgets and the Hamming test, those of unlike texts mostly don't."""
    rng = np.random.default_rng(4)
    bits, far, missed = near_dedup.radius(0.8), 0, 0
    budgets = simhash_dedup.chain_budgets(8, bits)
    for n in (4, 8, 20, 100, 400):
        common = int(np.ceil(0.8 * (2 * n + 1) / 1.8))
        for _ in range(300):
            h = rng.integers(0, 1 << 63, 3 * n + 3, np.uint64) * np.uint64(2) + rng.integers(0, 2, 3 * n + 3, np.uint64)
            a, b, c = (near_dedup.majority(x) for x in (h[:n], h[n - common : 2 * n + 1 - common], h[2 * n + 1 :]))
            count = lambda x, y: [((x ^ y) >> (8 * k) & 255).bit_count() for k in range(8)]
            found = lambda d: any(all(sum((d + d)[s : s + k + 1]) <= budgets[k] for k in range(8)) for s in range(8))
            missed += not found(count(a, b)) or sum(count(a, b)) > bits
            far += sum(count(a, c)) <= bits and found(count(a, c))
    assert missed <= 1 and far < 0.3 * 1500


def test_chains_by_masks_equal_plain_chains(spark):
    """Random differences of all sizes, with every bit of the top byte among them."""
    rng = np.random.default_rng(5)
    xs = [0, -1, -(1 << 63), (1 << 63) - 1] + [int(np.packbits(rng.random(64) < p, bitorder="little").view(np.int64)[0]) for p in rng.uniform(0, 1, 400)]
    for bits in (3, 12, 28, 63):
        budgets = simhash_dedup.chain_budgets(8, bits)
        got = spark.createDataFrame([(x,) for x in xs], "x bigint").select("x", simhash_dedup.chain_found(F.col("x"), 8, bits).alias("ok")).collect()
        for r in got:
            d = [((r["x"] & (1 << 64) - 1) >> (8 * k) & 255).bit_count() for k in range(8)] * 2
            assert r["ok"] == any(all(sum(d[s : s + k + 1]) <= budgets[k] for k in range(7)) for s in range(8))


def test_a_group_around_one_text(spark):
    """Copies with few edits link to it, those with many stay; pairs are not all tested."""
    rng = random.Random(6)
    base = [f"w{i}" for i in range(100)]
    rows = [(0, " ".join(base))]
    for i in range(1, 160):
        text = list(base)
        for k in rng.sample(range(0, 100, 5), rng.choice([1, 2, 3, 4, 6])):
            text[k] = f"x{i}_{k}"
        rows.append((i, " ".join(text)))
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.similar_components(spark.createDataFrame(rows, DOCS)).collect()}
    assert got == similar_groups(rows)


def test_sketch_bounds_what_sets_share():
    """Never below the truth at any size; close to it for sets of some hundred hashes. Empty sets share nothing."""
    rng = np.random.default_rng(7)
    bound = lambda x, y: int(np.bitwise_count((x[0] & y[0]).view(np.uint64)).sum()) + min(x[1], y[1])
    for n in (0, 1, 5, 40, 300, 3000):
        for share in (0, 0.5, 0.8, 1):
            common = int(n * share)
            h = rng.integers(0, 1 << 64, 2 * n - common, np.uint64)
            x, y = near_dedup.sketch(h[:n]), near_dedup.sketch(h[n - common :])
            assert bound(x, y) >= common
            if n <= 300 and share >= 0.5:
                assert bound(x, y) <= common + 0.25 * n
    crowded = rng.integers(0, 1 << 56, 50, np.uint64)  # all in one range
    assert bound(near_dedup.sketch(crowded), near_dedup.sketch(crowded)) == 50
