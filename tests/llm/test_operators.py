import gzip
import random
import re

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from llm_helpers import base_spans, bytes_removed, hits, near_components, sha, simhash, windows_removed
from pyspark.sql import functions as F

from winglattice.llm import common, decontaminate, exact_dedup, packing, pii_spans, quality_qda, simhash_dedup, substring_dedup, suffix_dedup, suffix_merge, url_filter, warc_derivatives
from winglattice.llm.components import connected_components

SF = "/root/testdata/sf0.001"
DOC = "doc_id bigint, text string, score string, kept string, count bigint, n_words string"


def docs_of(spark, rows):
    """Rows (id, text) with further columns whose names operators use themselves."""
    return spark.createDataFrame([(i, t, "x", "y", 7, "z") for i, t in rows], DOC)


def rows_of(df, *cols):
    return sorted((tuple(r[c] for c in cols) for r in df.collect()), key=repr)


def prose(rng, n, words=400):
    return " ".join("".join(rng.choice("abcdeéñ") for _ in range(rng.randint(1, 7))) for _ in range(n))


def messy(seed, n=30):
    """Texts that share passages, with copies, nulls, empty and very long texts, ties and repeated rows."""
    rng = random.Random(seed)
    shared = [prose(rng, 80) for _ in range(4)]
    rows = []
    for i in range(n):
        parts = [prose(rng, rng.randint(0, 60))] + [rng.choice(shared) for _ in range(rng.randint(0, 2))] + [prose(rng, rng.randint(0, 60))]
        rows.append((i * 3, " ".join(parts)))
    rows += [(500, None), (501, ""), (502, " \n\t"), (503, rows[3][1]), (504, rows[3][1]), (503, rows[3][1]), (505, "ab " * 3000), (506, "ab " * 200), (507, "x" * 9000)]
    rows += [(None, rows[5][1]), (None, None)]
    rng.shuffle(rows)
    return rows


# -------------------------------------------------------------------------------------------------- kernels


@settings(max_examples=60, deadline=None)
@given(st.lists(st.binary(max_size=60), min_size=1, max_size=8))
def test_words_match_split(texts):
    buf = np.frombuffer(b"".join(texts), np.uint8)
    bounds = np.concatenate(([0], np.cumsum([len(t) for t in texts])))
    w = common.Words(buf, bounds, common.NON_SPACE)
    want = [(i, x) for i, t in enumerate(texts) for x in t.split()]
    assert [(int(d), buf[s:e].tobytes()) for d, s, e in zip(w.doc, w.start, w.end)] == want
    by_word = {}
    for (_, x), h in zip(want, w.hash.tolist()):
        assert by_word.setdefault(x, h) == h
    assert len(set(by_word.values())) == len(by_word)


@settings(max_examples=60, deadline=None)
@given(st.lists(st.lists(st.binary(min_size=1, max_size=6), min_size=0, max_size=12), min_size=1, max_size=9))
def test_loser_tree_merges_like_sort(groups):
    runs = []
    for g in groups:
        g = sorted(g)
        runs.append((g, [0] + [suffix_merge.common_prefix(a, b, 0) for a, b in zip(g, g[1:])]))
    if not any(len(r[0]) for r in runs):
        return
    runs = [r for r in runs if r[0]]
    order, lcp = suffix_merge.merge(runs)
    at = [0] * len(runs)
    out = []
    for r in order:
        out.append(runs[r][0][at[r]])
        at[r] += 1
    assert out == sorted(x for g in groups for x in g)
    assert lcp[1:] == [suffix_merge.common_prefix(a, b, 0) for a, b in zip(out, out[1:])]


def test_front_coding_round_trip():
    rng = np.random.default_rng(1)
    words = sorted(bytes(rng.integers(97, 100, rng.integers(1, 9)).astype(np.uint8)) for _ in range(200))
    matrix = np.zeros((200, 8), np.uint8)
    for i, w in enumerate(words):
        matrix[i, : len(w)] = list(w)
    lengths = np.array([len(w) for w in words])
    lcp, tails = suffix_merge.front_code(matrix, lengths)
    assert suffix_merge.decode(lcp.tolist(), lengths.tolist(), tails) == words
    assert len(tails) < lengths.sum()


def test_pack_round_trip():
    a, b = np.arange(1000, dtype=np.uint64) ** 3, np.arange(1000, dtype=np.int64)[::-1].copy()
    x, y = common.unpack(common.pack(a, b), np.uint64, np.int64)
    assert (x == a).all() and (y == b).all()
    assert [len(z) for z in common.unpack(common.pack(a[:0], b[:0]), np.uint64, np.int64)] == [0, 0]


# -------------------------------------------------------------------------------------------- 10 exact dedup


def test_exact_groups_on_odd_rows(spark):
    rows = [(5, "a b"), (3, "ab"), (9, "a  b"), (1, None), (2, ""), (4, "\n"), (9, "a  b"), (None, "c"), (None, "c"), (7, "c")]
    got = {(r["doc_id"], r["keep_id"], r["group_size"], r["kept"]) for r in exact_dedup.exact_groups(docs_of(spark, rows)).collect()}
    assert got == {(5, 9, 4, False), (3, 9, 4, False), (9, 9, 4, True), (9, 9, 4, False), (1, 4, 3, False), (2, 4, 3, False), (4, 4, 3, True), (None, 7, 3, False), (7, 7, 3, True)}
    kept = exact_dedup.drop_exact_copies(docs_of(spark, rows))
    assert kept.columns == docs_of(spark, rows).columns
    assert rows_of(kept, "doc_id") == sorted([(9,), (4,), (7,), (None,), (None,)], key=repr)
    assert exact_dedup.exact_groups(docs_of(spark, [])).count() == 0


# --------------------------------------------------------------------------------------------- 2 url filter


def brute_rule(url, rules):
    if url is None or "://" not in url:
        return "", "", None, "allow"
    rest = url.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest).group()
    path = re.match(r"[^?#]*", rest[len(host) :]).group()
    host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host)
    fit = [(len(h + p), len(h), v, h + p) for h, p, v in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fit, default=None)
    return host, path, best and best[3], best[2] if best else "allow"


def test_url_rules_against_brute_force(spark):
    rng = random.Random(4)
    hosts = ["example.com", "WWW.Example.com", "a.b.c.example.com", "x.net", "net", "com", "", "user@evil.com:80", "ünï.com", "notexample.com", "a..com"]
    paths = ["", "/", "/en/", "/en", "/es/x", "/fr/?q=1", "?x://y", "#/en/", "/en/" + "y" * 5000, "/EN/", "/en/\n"]
    urls = [None, "", "nothing", "://", "http://", "a://b://c"] + [rng.choice(["http://", "https://", "://"]) + rng.choice(hosts) + rng.choice(paths) for _ in range(200)]
    for rules in (url_filter.CONTRACT_RULES, [("com", "", "block"), ("example.com", "/en", "allow"), ("example.com", "/en", "block"), ("x.net", "/e", "block")], []):
        df = spark.createDataFrame([(i, u, "clash") for i, u in enumerate(urls)], "page_id int, url string, host string")
        out = url_filter.apply_rules(df, url_filter.make_rules(spark, rules))
        got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in out.collect()}
        assert len(got) == len(urls)
        for i, u in enumerate(urls):
            assert got[i] == brute_rule(u, rules), u


# ------------------------------------------------------------------------------------------------ 3 simhash


def test_fingerprints_and_components(spark):
    rows = [(i, t) for i, t in messy(3) if i is not None]
    rows = list({i: (i, t) for i, t in rows}.values())
    want = near_components(rows)
    for heavy in (512, 1):  # 1: every shared key goes through blocks
        out = simhash_dedup.near_components(docs_of(spark, rows), heavy=heavy)
        got = {r["doc_id"]: ("%016x" % (r["fp"] % 2**64), r["component_id"]) for r in out.collect()}
        assert got == want


def test_every_close_pair_shares_a_key():
    rng = random.Random(0)
    for m, t in ((8, 3), (7, 3), (10, 3), (6, 2), (5, 0), (9, 5)):
        plan, budgets = simhash_dedup.key_plan(m, t), simhash_dedup.chain_budgets(m, t)
        for _ in range(300):
            x = 0
            for b in rng.sample(range(64), rng.randint(0, t)):
                x |= 1 << b
            seg = [(x >> (i * 64 // m)) & ((1 << ((i + 1) * 64 // m - i * 64 // m)) - 1) for i in range(m)]
            ones = [s.bit_count() for s in seg]
            found = False
            for s, fixed in plan:
                chain = [sum(ones[(s + j) % m] for j in range(n + 1)) for n in range(m)]
                if all(seg[f] == 0 for f in fixed) and all(c <= b for c, b in zip(chain, budgets)):
                    found = True
            assert found


def test_dense_cluster_in_blocks(spark):
    """Thousands of fingerprints that differ in a few bits, in one key: blocks give the components of all pairs."""
    rng = random.Random(1)
    low = sorted({sum(1 << b for b in rng.sample(range(14), rng.randint(0, 5))) for _ in range(1500)})
    fps = spark.createDataFrame([(x,) for x in low], "fp bigint")
    edges = simhash_dedup.near_edges(fps, heavy=64)
    comp = {r["node"]: r["comp"] for r in connected_components(edges).collect()}
    parent = {x: x for x in low}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(low):
        for b in low[i + 1 :]:
            if (a ^ b).bit_count() <= 3:
                p, q = find(a), find(b)
                parent[max(p, q)] = min(p, q)
    assert {x: comp.get(x, x) for x in low} == {x: find(x) for x in low}


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 100 + k) for k in range(1, 30)] + [(7, 7)]
    got = {r["node"]: r["comp"] for r in connected_components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {**{i: 0 for i in range(41)}, **{100 + k: 100 for k in range(30)}}
    assert connected_components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_near_copies_edge_rows(spark):
    rows = [(4, "one two three four five"), (2, "One TWO three four five"), (9, None), (3, ""), (None, "one two three four five"), (4, "one two three four five")]
    out = simhash_dedup.near_components(docs_of(spark, rows))
    assert rows_of(out, "doc_id", "component_id") == sorted([(4, 2), (2, 2), (9, 3), (3, 3), (None, 2), (4, 2)], key=repr)
    kept = simhash_dedup.drop_near_copies(docs_of(spark, rows))
    assert rows_of(kept, "doc_id") == sorted([(2,), (3,), (None,)], key=repr)
    assert simhash_dedup.near_components(docs_of(spark, [])).count() == 0


# ----------------------------------------------------------------------------------------- 5 decontamination


BENCH = [(1, "the quick brown fox jumps over the lazy dog and runs far away from home today"), (2, "Short item"), (3, None), (4, "  ..."), (2, "Short item"), (5, "short ITEM!")]


def contamination_rows():
    long = BENCH[0][1]
    return [(1, "before " + long.upper() + " after"), (2, "a short-item here"), (3, None), (4, ""), (5, long[:60]), (6, ("x " * 3000) + long), (7, "nothing"), (7, "nothing"), (8, "xshort item"), (None, "short item")]


def test_hits_against_brute_force(spark):
    bench = spark.createDataFrame(BENCH, "item_id bigint, text string")
    want = sorted(hits(contamination_rows(), BENCH), key=repr)
    for part_bytes in (1 << 20, 20):  # 20: many parts
        out = decontaminate.scan(docs_of(spark, contamination_rows()), bench, part_bytes=part_bytes)
        out = out.select("doc_id", "_wl_n_words", decontaminate.hit_words().alias("h"), F.size("_wl_items").alias("n"), F.sha2(F.array_join("_wl_items", ","), 256).alias("s"), decontaminate.is_contaminated().alias("c"))
        assert rows_of(out, *out.columns) == want


def test_spans_and_documents_go(spark):
    bench = spark.createDataFrame(BENCH, "item_id bigint, text string")
    docs = docs_of(spark, contamination_rows())
    kept = decontaminate.decontaminate(docs, bench)
    assert kept.columns == docs.columns
    assert rows_of(kept, "doc_id") == sorted([(r[0],) for r in hits(contamination_rows(), BENCH) if not r[5]], key=repr)
    cut = {r["doc_id"]: r["text"] for r in decontaminate.decontaminate(docs, bench, remove="spans").collect()}
    assert cut[1] == "before  after" and cut[2] == "a  here" and cut[3] is None and cut[7] == "nothing"
    with pytest.raises(ValueError):
        decontaminate.decontaminate(docs, bench, remove="words")
    assert decontaminate.decontaminate(docs_of(spark, []), bench).count() == 0
    assert decontaminate.decontaminate(docs, bench.limit(0)).count() == len(contamination_rows())


# ------------------------------------------------------------------------------------ 6 and 9 repeated passages


@pytest.mark.parametrize("seed", [1, 2])
def test_windows_against_brute_force(spark, seed):
    rows = messy(seed)
    out = substring_dedup.dedup_substrings(docs_of(spark, rows))
    assert rows_of(out, "doc_id", "n_words", "n_removed", "kept_sha256") == sorted(windows_removed(rows), key=repr)
    for r in out.collect():
        assert sha(r["kept_text"]) == r["kept_sha256"]
        assert sum(x["e"] - x["s"] for x in r["removed"]) == r["n_removed"]
        assert all(a["e"] < b["s"] for a, b in zip(r["removed"], r["removed"][1:]))
    assert substring_dedup.dedup_substrings(docs_of(spark, [])).count() == 0


def test_windows_with_small_flushes(spark, monkeypatch):
    rows = messy(5)
    monkeypatch.setattr(substring_dedup, "FLUSH", 500)
    out = substring_dedup.dedup_substrings(docs_of(spark, rows), size=9, with_text=False)
    assert rows_of(out, "doc_id", "n_words", "n_removed", "kept_sha256") == sorted(windows_removed(rows, 9), key=repr)


@pytest.mark.parametrize("size,gram,seed", [(50, 16, 1), (50, 16, 2), (20, 5, 3), (64, 10, 4)])
def test_suffixes_against_brute_force(spark, size, gram, seed):
    rows = messy(seed)
    out = suffix_dedup.dedup_suffixes(docs_of(spark, rows), size=size, gram=gram)
    assert rows_of(out, "doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256") == sorted(bytes_removed(rows, size), key=repr)
    for r in out.collect():
        assert sha(bytes(r["kept"])) == r["kept_sha256"]
    assert suffix_dedup.dedup_suffixes(docs_of(spark, [])).count() == 0


def test_long_text_in_segments():
    """Anchors of segments are those of the whole text."""
    import pyarrow as pa

    rng = np.random.default_rng(2)
    text = rng.integers(97, 101, 5000).astype(np.uint8)
    bounds = np.array([0, len(text)])
    whole = suffix_dedup.anchors(text, bounds, 50, 16)
    batch = pa.RecordBatch.from_arrays([pa.array([0]), pa.array([text.tobytes()], pa.binary())], ["i", "t"])
    old, suffix_dedup.SEGMENT = suffix_dedup.SEGMENT, 700
    try:
        starts = {}
        for _, _, buf, _, shift in suffix_dedup.pieces(batch, 1, 50):
            _, a, first, last, _ = suffix_dedup.anchors(buf, np.array([0, len(buf)]), 50, 16)
            for x, f, l in zip(a, first, last):
                starts.update({int(s + shift): int(x + shift) for s in range(f, l + 1)})
    finally:
        suffix_dedup.SEGMENT = old
    assert starts == {int(s): int(x) for x, f, l in zip(*whole[1:4]) for s in range(f, l + 1)}
    assert len(starts) == len(text) - 49


def test_repeats_in_zero_bytes_and_ties(spark):
    rows = [(1, "\x00" * 120), (2, "\x00" * 70), (3, "ab\x00" * 40), (4, "ab\x00" * 30 + "q"), (5, "a" * 51), (6, "a" * 50 + "b" + "a" * 50)]
    out = suffix_dedup.dedup_suffixes(docs_of(spark, rows))
    assert rows_of(out, "doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256") == sorted(bytes_removed(rows), key=repr)


# ------------------------------------------------------------------------------------------------- 7 quality


def auc(score, y):
    order = np.argsort(score, kind="stable")
    rank = np.empty(len(score))
    rank[order] = np.arange(1, len(score) + 1)
    n1 = y.sum()
    return (rank[y == 1].sum() - n1 * (n1 + 1) / 2) / n1 / (len(y) - n1)


def test_held_out_accuracy(spark):
    import zlib

    sf = "/root/testdata/sf0.01"
    out = quality_qda.op7_quality_qda(spark, sf).toPandas()
    assert (out["held_out"] == [zlib.crc32(str(i).encode()) % 3 == 1 for i in out["doc_id"]]).all()
    got = out.merge(spark.read.parquet(f"{sf}/labels.parquet").toPandas(), on="doc_id")
    got = got[got["held_out"]]
    assert auc(got["score"].to_numpy(), got["quality"].to_numpy()) > 0.98
    assert (got["predicted"][got["quality"] == 1]).mean() > 0.97
    assert ((out["score"] >= 0.5).astype(int) == out["predicted"]).all() and out["score"].between(0, 1).all()


def test_scores_do_not_see_held_out_labels(spark):
    docs, labels = common.table(spark, SF, "documents"), common.table(spark, SF, "labels")
    a = quality_qda.score_documents(docs, labels)
    flipped = labels.withColumn("quality", F.when(quality_qda.held_out(), 1 - F.col("quality")).otherwise(F.col("quality")))
    b = quality_qda.score_documents(docs, flipped)
    assert rows_of(a, "doc_id", "score") == rows_of(b, "doc_id", "score")


def test_quality_edge_rows(spark):
    rows = [(1, None), (2, ""), (None, "some words here"), (4, "x" * 200_000), (5, "a b c"), (5, "a b c")]
    labels = spark.createDataFrame([(2, 1, 0), (5, 0, 0), (77, 1, 0), (None, 1, 1), (4, None, 0)], "doc_id bigint, quality int, toxic int")
    out = quality_qda.score_documents(docs_of(spark, rows), labels)
    assert out.count() == len(rows) and out.where("score is null or score < 0 or score > 1").count() == 0
    assert out.where("doc_id is null and not held_out").count() == 1
    none = quality_qda.score_documents(docs_of(spark, rows), labels.limit(0))
    assert {r["score"] for r in none.collect()} == {0.5}
    assert quality_qda.score_documents(docs_of(spark, []), labels).count() == 0
    assert quality_qda.keep_good(docs_of(spark, rows), labels.limit(0)).columns == docs_of(spark, rows).columns


def test_discriminant_is_the_log_density_difference():
    rng = np.random.default_rng(0)
    p = len(quality_qda.FEATURES)
    x = [rng.normal(c, 1 + c, (400, p)) for c in (0, 1)]
    m = quality_qda.fit([400, 400], np.array([a.sum(0) for a in x]), np.array([a.T @ a for a in x]), 0.0, 0.0)
    point = rng.normal(0.5, 1, (5, p))
    dens = []
    for a in x:
        cov = np.cov(a.T, bias=True)
        d = point - a.mean(0)
        dens.append(-0.5 * (np.einsum("ij,jk,ik->i", d, np.linalg.inv(cov), d) + np.linalg.slogdet(cov)[1]))
    assert np.allclose(m.scores(point), 1 / (1 + np.exp(np.clip(dens[0] - dens[1], -500, 500))), atol=1e-6)


# ----------------------------------------------------------------------------------------------------- 8 pii


PII_TEXTS = [
    "mail a.b@c.de now, x@y, q@-.-, a@b.c_d@e.f and é@x.fr.",
    "ip 1.2.3.4.5.6.7.8 or 256.1.1.1 or 0001.002.3.255 or 1.2.3",
    "card 4111 1111 1111 1111 and 4111-1111-1111-1112, 4111111111111111, 1 2 3 4",
    "call +1 (555) 010-2000 or +49 30 1234567. or +1, +123456789012345678",
    "éé ñ +33 1 23 45 67 89 \U0001f600 a@b.co 10.0.0.1",
    "call (212) 555-0100 today or 212-555-0101; write me: jo (at) mail.org, or jo [at] mail [dot] org",
    "9" * 3000 + "." * 50 + "a" * 5000 + "@" + "b." * 2000,
    "+" * 500 + "1" * 20,
    "",
    None,
]


def test_base_spans_against_the_contract(spark):
    rows = list(enumerate(PII_TEXTS)) + [(3, PII_TEXTS[3]), (None, PII_TEXTS[0])]
    out = pii_spans.find_spans(docs_of(spark, rows)).collect()
    want = sorted(((i, base_spans(t)) for i, t in rows), key=repr)
    got = sorted(((r["doc_id"], [(s["kind"], s["start"], s["end"]) for s in r["base"]]) for r in out), key=repr)
    assert got == want
    for r in out:
        text = dict(enumerate(PII_TEXTS)).get(r["doc_id"], PII_TEXTS[0]) or ""
        for s in r["base"] + r["added"]:
            assert text[s["start"] : s["end"]] == s["m"]
        for s in r["added"]:
            assert not any(b["kind"] == s["kind"] and b["start"] < s["end"] and s["start"] < b["end"] for b in r["base"])
    assert pii_spans.find_spans(docs_of(spark, [])).count() == 0


@settings(max_examples=25, deadline=None)
@given(st.lists(st.text(alphabet="0123456789.-+@ ()ab_é%\n", max_size=60), min_size=1, max_size=20))
def test_base_spans_of_random_texts(spark, texts):
    rows = list(enumerate(texts))
    model = pii_spans.Model(np.full(4, 0.5), None, np.zeros(1 + pii_spans.N_FEATURES))
    out = pii_spans.find_spans(docs_of(spark, rows), model=model).collect()
    assert {r["doc_id"]: [(s["kind"], s["start"], s["end"]) for s in r["base"]] for r in out} == {i: base_spans(t) for i, t in rows}


def test_em_finds_reliabilities():
    rng = np.random.default_rng(3)
    n, labelers = 20_000, len(pii_spans.LABELERS)
    truth = rng.random(n) < 0.3
    good = np.linspace(0.95, 0.7, labelers)
    v = np.where(rng.random((n, labelers)) < good, np.where(truth, 1, -1)[:, None], np.where(truth, -1, 1)[:, None])
    share, table, post = pii_spans.estimate(np.zeros(n, int), v, np.ones(n))
    assert abs(share[0] - 0.3) < 0.03
    assert np.allclose(table[0, 1, :, 2], good, atol=0.04)
    assert ((post > 0.5) == truth).mean() > 0.97
    w = pii_spans.train_classifier(v, post, np.ones(n))
    assert (((v @ w[1:] + w[0]) > 0) == truth).mean() > 0.95


def test_redaction(spark):
    out = pii_spans.redact(docs_of(spark, [(1, "mail a@b.co or 1.2.3.4 or 999.1.1.1"), (2, None)]))
    assert rows_of(out, "doc_id", "text") == [(1, "mail [EMAIL] or [IP] or 999.1.1.1"), (2, None)]


# ------------------------------------------------------------------------------------------------- 1 packing


def padding(lengths, counts, bounds):
    return sum(c * (min(b for b in bounds if b >= x) - x) for x, c in zip(lengths, counts))


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.integers(1, 40), st.integers(1, 50), min_size=1, max_size=8), st.integers(1, 5))
def test_bounds_are_optimal(hist, k):
    from itertools import combinations

    lengths, counts = list(hist), list(hist.values())
    got = packing.optimal_bounds(lengths, counts, k)
    best = min(padding(lengths, counts, [*c, max(lengths)]) for n in range(min(k, len(lengths))) for c in combinations(sorted(lengths)[:-1], n))
    assert len(got) <= k and got[-1] == max(lengths) and padding(lengths, counts, got) == best


def test_batches_keep_the_budget(spark, monkeypatch):
    monkeypatch.setattr(packing, "SHARD_ROWS", 20)
    rng = random.Random(5)
    rows = [(i, "w " * rng.randint(0, 70)) for i in range(300)] + [(1000, None), (1001, "w " * 1000), (3, "w w"), (None, "w")]
    out = packing.pack(docs_of(spark, rows), max_len=50, budget=200, buckets=4).toPandas()
    full = out[out["bucket"].notna()]
    assert (full["n_tokens"] + full["padding"] == full["bucket_len"]).all() and (full["padding"] >= 0).all()
    size = full.groupby(["bucket", "batch"]).agg(n=("slot", "count"), top=("slot", "max"), width=("bucket_len", "max"))
    assert (size["n"] * size["width"] <= 200).all() and (size["top"] + 1 == size["n"]).all()
    partial = size[size["n"] < (200 // size["width"]).clip(lower=1)].reset_index()
    assert (partial.groupby("bucket").size() <= 1).all()
    tokens = out.groupby("doc_id")["n_tokens"].sum()
    assert tokens[1001] == 1000 and tokens[1000] == 0
    assert out["n_tokens"].sum() == sum(len((t or "").split()) for _, t in rows)
    hist = full.groupby("n_tokens").size()
    assert full["padding"].sum() == padding(hist.index.tolist(), hist.tolist(), packing.optimal_bounds(hist.index.tolist(), hist.tolist(), 4))
    assert packing.pack(docs_of(spark, [])).count() == 0


def test_lengths_of_a_public_tokenizer(spark):
    path = "/opt/tokenizers/byte_bpe_50k.json"
    out = packing.token_lengths(docs_of(spark, [(1, "hello world"), (2, None)]), path)
    assert rows_of(out, "doc_id", "n_tokens") == [(1, 2), (2, 0)]
    assert packing.pack(out, length=F.col("n_tokens")).where("n_tokens = 2").count() == 1


# ---------------------------------------------------------------------------------------------------- 4 warc


def test_derivatives_link_to_their_response(spark):
    page = '<html lang="fr"><head><title>A &amp; B</title><script>var t="</p>";</script></head><body><!-- <a href=no> --><p>One<br>two &lt;3<a href="/x?a=1&amp;b">l</a></p><style>p{}</style>end <scrip'
    pages = spark.createDataFrame([(1, "http://h/x", page, "q"), (2, None, None, "q"), (3, "http://h/y", "", "q"), (1, "http://h/x", page, "q")], "page_id bigint, url string, html string, block string")
    source = warc_derivatives.responses_from_pages(pages)
    out = warc_derivatives.build_derivatives(source).collect()
    assert len(out) == 8
    responses = {r["record_id"]: r for r in source.collect()}
    for r in out:
        h = {x["name"]: x["value"] for x in r["headers"]}
        assert h["WARC-Refers-To"] in responses and h["WARC-Type"] == r["record_type"]
        assert h["WARC-Block-Digest"] == warc_derivatives.digest(bytes(r["block"])) and int(h["Content-Length"]) == len(r["block"])
    import json

    meta = json.loads(bytes([r for r in out if r["record_type"] == "metadata" and r["target_uri"] == "http://h/x"][0]["block"]))
    text = bytes([r for r in out if r["record_type"] == "conversion" and r["target_uri"] == "http://h/x"][0]["block"]).decode()
    assert text == "One\ntwo <3l\nend"
    assert meta["HTML"] == {"lang": "fr", "title": "A & B", "links": [{"element": "a", "url": "/x?a=1&b"}]}
    assert meta["Conversion"]["Block-Digest"] == warc_derivatives.digest(text.encode())
    assert ["WARC-Target-URI", "http://h/x"] in meta["Source"]["Headers"]


def test_warc_bytes_round_trip(spark, tmp_path):
    pages = common.table(spark, SF, "pages").limit(5)
    records = warc_derivatives.build_derivatives(warc_derivatives.responses_from_pages(pages))
    rows = [r.asDict(recursive=True) for r in records.collect()]
    plain = b"".join(warc_derivatives.to_bytes(r) for r in rows)
    assert [(r["record_id"], r["headers"], r["block"]) for r in warc_derivatives.parse(plain)] == [(r["record_id"], r["headers"], bytes(r["block"])) for r in rows]
    packed = b"".join(bytes(r["warc"]) for r in warc_derivatives.warc_bytes(records).collect())
    assert gzip.decompress(packed) and len(warc_derivatives.parse(packed)) == len(rows)
    (tmp_path / "a.warc.gz").write_bytes(packed)
    (tmp_path / "b.warc").write_bytes(plain)
    assert warc_derivatives.read_warcs(spark, str(tmp_path)).count() == 2 * len(rows)
    with pytest.raises(ValueError):
        warc_derivatives.parse(b"WARC/1.1\r\nWARC-Type: x")


def test_simhash_helper_agrees(spark):
    docs = common.table(spark, SF, "documents").limit(20)
    got = {r["doc_id"]: r["fp"] % 2**64 for r in simhash_dedup.fingerprints(docs).collect()}
    assert got == {r["doc_id"]: simhash(r["text"]) for r in docs.collect()}
