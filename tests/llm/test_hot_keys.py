"""Keys that hold most rows: the same results, and no task that reads them all."""

import random

import pytest
from llm_helpers import base_spans

from winglattice.llm import common, exact_dedup, pii_spans, simhash_dedup, url_filter

DOCS = "doc_id bigint, text string"


@pytest.mark.parametrize("how", ["inner", "left"])
def test_salted_join_equals_join(spark, how):
    rows = spark.range(3000).selectExpr("id", "if(id % 3 = 0, 7, id % 4000) as k", "cast(id as string) as other")
    groups = common.materialise(rows.where("k % 5 <> 1").groupBy("k").count(), "test-groups")
    got = common.salted_join(rows, groups, ["k"], "count", how).select("id", "k", "other", "count").collect()
    want = rows.join(groups, "k", how).select("id", "k", "other", "count").collect()
    assert sorted(map(tuple, got), key=repr) == sorted(map(tuple, want), key=repr)


def test_hot_rows_are_spread(spark):
    rows = spark.range(20_000).selectExpr("id", "7 as k")
    groups = common.materialise(rows.groupBy("k").count(), "test-groups")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        out = common.salted_join(rows, groups, ["k"], "count")
        assert "_salt" in out._jdf.queryExecution().executedPlan().toString()
        assert out.count() == 20_000
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_one_group_of_most_rows(spark):
    rows = [(i, "same text here" if i % 2 else f"text {i}") for i in range(400)]
    docs = spark.createDataFrame(rows, DOCS)
    out = exact_dedup.exact_groups(docs).collect()
    assert sum(r["kept"] for r in out) == 201 and {r["group_size"] for r in out} == {1, 200}
    out = simhash_dedup.near_components(docs).where("doc_id % 2 = 1").collect()
    assert len({r["component_id"] for r in out}) == 1 and len(out) == 200


def test_many_lengths_of_rules(spark):
    rules = [("example.com", "/" + "x" * n + "/", "block") for n in range(300)]
    urls = [(n, f"http://a.example.com/{'x' * n}/y") for n in range(0, 300, 7)] + [(-1, "http://example.com/y"), (-2, None)]
    out = url_filter.apply_rules(spark.createDataFrame(urls, "page_id bigint, url string"), url_filter.make_rules(spark, rules))
    for r in out.collect():
        want = None if r["page_id"] < 0 else "example.com/" + "x" * r["page_id"] + "/"
        assert r["rule"] == want


def planted(n=60):
    """Texts with personal data of each kind in the plain and in the disguised forms: (id, text, [(kind, value)])."""
    rng = random.Random(8)
    digits = lambda k: "".join(rng.choice("0123456789") for _ in range(k))

    def card(sep):
        body = "4" + digits(14)
        total = sum((int(c) * (2 - k % 2) - 9 * (int(c) * (2 - k % 2) > 9)) for k, c in enumerate(body))
        full = body + str(-total % 10)
        return sep.join(full[k : k + 4] for k in range(0, 16, 4))

    phone = lambda: f"{rng.randint(2, 9)}{digits(2)}", lambda: digits(3), lambda: digits(4)
    made = []
    for i in range(n):
        a, b, c = (f() for f in phone)
        made += [
            ("email", "please write to", f"user{i}@mail{i}.org"), ("email", "contact", f"user{i} (at) host{i} dot com".replace(" dot ", ".")),
            ("ip", "the server address", f"10.{i}.0.{i}"), ("ip", "from host", ":".join(f"{rng.randint(0, 65535):x}" for _ in range(8))),
            ("card", "visa card", card("-")), ("card", "payment card", card(".")),
            ("phone", "call", f"+1 ({a}) {b}-{c}"), ("phone", "tel", f"({a}) {b}-{c}"),
        ]
    return [(i, f"Some words before, {word} {value} and some after.", kind, value) for i, (kind, word, value) in enumerate(made)]


def test_recall_of_all_kinds(spark):
    rows = planted()
    clean = [(10_000 + i, f"Clean text {i} about version {i}.{i % 7}.{i % 5} and chapter {i}.") for i in range(300)]
    docs = spark.createDataFrame([(i, t) for i, t, _, _ in rows] + clean, DOCS)
    found = {r["doc_id"]: {(s["kind"], s["m"]) for s in r["base"] + r["added"]} for r in pii_spans.find_spans(docs).collect()}
    for kind in pii_spans.KINDS:
        own = [(i, k, v) for i, _, k, v in rows if k == kind]
        assert sum((k, v) in found[i] for i, k, v in own) >= 0.9 * len(own), kind
    assert sum(bool(found[i]) for i, _ in clean) <= 0.02 * len(clean)


def test_many_matches_in_one_text(spark):
    big = " ".join(f"é user{i}@mail{i}.com, 10.0.{i % 300}.1;" for i in range(5000))
    out = pii_spans.find_spans(spark.createDataFrame([(1, big)], DOCS)).collect()[0]
    assert sorted((s["kind"], s["start"], s["end"]) for s in out["base"]) == sorted(base_spans(big))
    assert all(big[s["start"] : s["end"]] == s["m"] for s in out["base"])


def test_redaction_goes_by_span(spark):
    docs = spark.createDataFrame([(1, "build 1.2.3.400 at 1.2.3.4, 1.2.3.4"), (2, "write bob (at) host.com now")], DOCS)
    got = {r["doc_id"]: r["text"] for r in pii_spans.redact(docs).collect()}
    assert got == {1: "build 1.2.3.400 at [IP], [IP]", 2: "write bob (at) host.com now"}
    rows = [(i, t) for i, t, _, _ in planted()]
    model = pii_spans.train(pii_spans.candidate_rows(spark.createDataFrame(rows, DOCS)))
    assert {r["doc_id"]: r["text"] for r in pii_spans.redact(docs, model=model).collect()}[2] == "write [EMAIL] now"
