"""Words and bytes go by equal content alone: colliding hashes, ids of any type, ids that repeat over different texts."""

import random

import numpy as np
import pytest
from llm_helpers import bytes_removed, windows_removed

from winglattice.llm import common, exchange, substring_dedup, suffix_dedup

DOCS = "doc_id bigint, text string"


def thue_morse(n):
    return "".join("ab"[bin(i).count("1") % 2] for i in range(n))


def got(df, *cols):
    return sorted((tuple(r[c] for c in cols) for r in df.collect()), key=repr)


WORDS, BYTES = ("doc_id", "n_words", "n_removed", "kept_sha256"), ("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")


def test_words_that_collide_are_told_apart(spark):
    one = thue_morse(1024)
    two = one.translate(str.maketrans("ab", "ba"))
    a, b = (common.Words(np.frombuffer(t.encode(), np.uint8), np.array([0, 1024]), common.NON_SPACE).hash for t in (one, two))
    assert a == b  # polynomials modulo 2**64 can't tell them apart
    rest = " ".join(f"w{i}" for i in range(49))
    rows = [(1, f"{one} {rest}"), (2, f"{two} {rest}"), (3, f"{one} {rest}"), (4, f"x {two} {rest}")]
    out = got(substring_dedup.dedup_substrings(spark.createDataFrame(rows, DOCS)), *WORDS)
    assert out == sorted(windows_removed(rows), key=repr)
    assert [r[2] for r in out] == [0, 0, 50, 50]


def repeating(seed, n=40):
    rng = random.Random(seed)
    shared = [" ".join(f"w{rng.randint(0, 300)}" for _ in range(70)) for _ in range(4)]
    rows = []
    for i in range(n):
        parts = [rng.choice(shared) if rng.random() < 0.5 else " ".join(f"w{rng.randint(0, 300)}" for _ in range(30)) for _ in range(rng.randint(1, 4))]
        rows.append((i // 2, "  ".join(parts)))
    return rows


@pytest.mark.parametrize("seed", [1, 2])
def test_ids_that_repeat_over_different_texts(spark, seed):
    rows = repeating(seed)
    docs = spark.createDataFrame(rows, DOCS)
    assert got(substring_dedup.dedup_substrings(docs, with_text=False), *WORDS) == sorted(windows_removed(rows), key=repr)
    assert got(suffix_dedup.dedup_suffixes(docs, with_text=False), *BYTES) == sorted(bytes_removed(rows), key=repr)


def test_ids_of_any_type(spark):
    rows = [(f"id-{i:03d}" if i % 7 else None, t) for i, t in repeating(3)]
    docs = spark.createDataFrame(rows, "doc_id string, text string")
    assert got(substring_dedup.dedup_substrings(docs, with_text=False), *WORDS) == sorted(windows_removed(rows), key=repr)
    assert got(suffix_dedup.dedup_suffixes(docs, with_text=False), *BYTES) == sorted(bytes_removed(rows), key=repr)


def test_counts_of_windows(spark):
    rows = repeating(4)
    found, first = {}, {}
    for i, t in rows:
        w = t.split()
        for k in range(len(w) - 49):
            found.setdefault(tuple(w[k : k + 50]), set()).add(i)
    want = sorted((len(ids), min(ids)) for ids in found.values() if len(ids) > 1)
    out = substring_dedup.window_counts(spark.createDataFrame(rows, DOCS)).collect()
    assert sorted((r["documents"], r["first_id"]) for r in out) == want and len({r["digest"] for r in out}) == len(want)


def test_numbers_of_ids_keep_their_order(spark):
    docs = spark.createDataFrame([(f"{i:04d}",) for i in range(500)], "doc_id string").repartition(7)
    out, names = exchange.ordered_ids(docs, "doc_id")
    rows = sorted((r["_id"], r["doc_id"]) for r in out.collect())
    assert [r[1] for r in rows] == sorted(r[1] for r in rows) and len({r[0] for r in rows}) == 500
