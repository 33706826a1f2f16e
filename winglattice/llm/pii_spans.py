"""Personal data by weak supervision. Native DataFrame expressions only.

1. Base patterns give spans of four kinds; looser patterns give further candidates of the same kinds.
2. Labelers vote on every candidate: strict pattern, checksum or range, gazetteer, words before it that speak for it, words
   that speak against it, and its edges. Each votes for (+1), against (-1) or abstains (0).
3. Vote and feature patterns are counted over all documents; the number of patterns is bounded by their definition, not by
   the data. Expectation-maximisation over these counts estimates each labeler's reliability by kind and the share
   of true spans, without labels.
4. The posterior of each pattern trains a logistic span classifier over the span's features; it is evaluated as one
   expression. A candidate of a looser pattern is added if its probability is a half or more and it touches no base span of its
   kind; a base match that fails its test teaches the model and is never added. Base spans always stay.

Offsets are code points. A match list and the pieces between matches give them, by sums over blocks of about the square root
of their number, so a text of n matches costs about n^1.5 additions and no search from its start. Every pattern reads the
corpus once: candidates are written to the shared folder, and training and scoring read them there.
Defined results: a null text is empty and has no spans; every input row gives one row.
"""

from __future__ import annotations

import functools
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise, table, text_or_empty

KINDS = ("email", "ip", "card", "phone")

#: Base patterns. A look-behind or \G lets a match begin only where the contract's leftmost match would, which keeps
#: scans of long runs linear; possessive quantifiers keep them off the stack.
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9]){12,}+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Looser patterns of the same kinds.
LOOSE = {
    "email": r"(?<![A-Za-z0-9._%+@-])[A-Za-z0-9._%+-]{1,64}+ ?(?:\(at\)|\[at\]|\{at\}) ?[A-Za-z0-9-]{1,63}+(?: ?(?:\.|\(dot\)|\[dot\]|\{dot\}) ?[A-Za-z]{2,24}+){1,3}+",
    "ip": r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![0-9A-Fa-f:])",
    "card": r"(?<![0-9.-])[0-9]{4}(?:[._/][0-9]{4}){3}(?![0-9])",
    "phone": r"(?<![0-9+.)-])(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9])",
}
#: A cheap test that must hold before a pattern is tried.
HINT = {"email": ("@",), "phone": ("+",)}
LOOSE_HINT = {"email": ("at)", "at]", "at}"), "ip": (":",)}

STRICT = {
    "email": r"^[A-Za-z0-9][A-Za-z0-9._%+-]*@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,24}$",
    "ip": r"^(?:(?:0|[1-9][0-9]{0,2})(?:\.(?!$)|$)){4}$|^(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}$",
    "card": r"^(?:[0-9]{13,19}|[0-9]{4}([ -])[0-9]{4}\1[0-9]{4}\1[0-9]{4})$",
    "phone": r"^\+?[0-9]{0,3} ?(?:\([0-9]{2,4}\)|[0-9]{2,4})[ .-]?[0-9]{3,4}[ .-]?[0-9]{3,4}$",
}
#: Gazetteers, kind -> entries: top-level domains, issuer prefixes, first octets in public use, and calling or area codes.
#: Fixed values by public registries, most of them by range; pass other tables to ``train``.
GAZETTEER = {
    "email": frozenset(
        "com org net edu gov mil int info biz name pro io co me tv app dev ai cloud online site shop tech blog news "
        "ac ad ae al am ar at au az ba bd be bg bo br by ca ch cl cn cr cu cy cz de dk do dz ec ee eg es et eu fi fr ge gh gr gt "
        "hk hn hr hu id ie il in iq ir is it jo jp ke kr kw kz lb li lk lt lu lv ly ma md mk mn mt mx my ng ni nl no np nz om pa pe "
        "ph pk pl pr ps pt py qa ro rs ru sa se sg si sk sn sv th tn tr tw tz ua ug uk us uy uz ve vn za zm zw".split()
    ),
    "ip": frozenset(str(x) for x in range(1, 224) if x != 127),
    "card": frozenset(["4", "34", "37", "6011", "65", "36", "38", *map(str, range(51, 56)), *map(str, range(2221, 2721)), *map(str, range(644, 650)), *map(str, range(3528, 3590))]),
    "phone": frozenset(
        ["1", "7", "20", "27", "81", "82", "84", "86", "98", *map(str, [*range(30, 35), 36, *range(39, 42), *range(43, 50), *range(51, 59), *range(60, 67), *range(90, 96)])]
        + [str(x) for x in [*range(211, 300), *range(350, 360), *range(370, 390), *range(420, 424), *range(500, 510), *range(590, 600), *range(670, 693), *range(850, 857), 880, 886, *range(960, 978), *range(992, 999)]]
    ),
}
MAX_ENTRIES = 100_000  #: of one kind; they travel inside the plan


def lookup_keys(kind: str, m: Column) -> list[Column]:
    """What of a match is looked up in the gazetteer of its kind."""
    digits = _digits(m)
    if kind == "email":
        return [F.regexp_extract(F.lower(m), r"([a-z]+)$", 1)]
    if kind == "ip":
        return [F.regexp_extract(m, r"^0*([0-9]+)\.", 1)]
    if kind == "card":
        return [F.substring(digits, 1, n) for n in (1, 2, 3, 4)]
    return [F.when(m.startswith("+"), F.substring(digits, 1, n)) for n in (1, 2, 3)] + [F.when(~m.startswith("+") & m.rlike(r"^\(?[2-9][0-9]{2}"), F.lit("1"))]


UNLISTED = {"email": r"\.(?:png|jpg|gif|css|js|html?)$", "ip": r"^(?:0\.|127\.|255\.)", "card": r"^[0179]", "phone": r"^\+0|^\(?[01]"}
WORDS_FOR = {
    "email": r"(?i)\b(?:e-?mail|mail|contact|write|reach|correo|courriel|kontakt)\b",
    "ip": r"(?i)\b(?:ip|address|host|server|login|from)\b",
    "card": r"(?i)\b(?:card|visa|mastercard|amex|credit|payment|karte|tarjeta|carte)\b",
    "phone": r"(?i)\b(?:phone|call|tel|mobile|fax|cell|telefon|tel[eé]fono|t[eé]l)\b",
}
WORDS_AGAINST = r"(?i)\b(?:version|release|isbn|issn|order|invoice|part|model|section|chapter|figure|sku|ref|doi)\b\W*$"
LABELERS = ("strict", "check", "listed", "words_for", "words_against", "edges")
CONTEXT = 32  #: code points on either side that labelers see

_OCTETS = r"^0*(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[0-9]{1,2})(?:\.0*(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[0-9]{1,2})){3}$"


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _valid(kind: str, m: Column) -> Column:
    """The contract's test of a base match."""
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        return m.rlike(_OCTETS)
    d = _digits(m)
    n = F.char_length(d)
    if kind == "card":
        return n.between(13, 19) & F.call_function("luhn_check", d)
    return n.between(9, 15)


def let(value: Column, body) -> Column:
    """``body`` of a value that is computed once; a plain column would be written out, and computed, at each of its uses."""
    return F.element_at(F.transform(F.array(value), body), 1)


def match_ends(gaps: Column, sizes: Column) -> Column:
    """Where each match ends: the sum of all pieces and matches up to it, as sums of whole blocks and of a part of one."""
    both = F.zip_with(F.slice(gaps, 1, F.greatest(F.size(sizes), F.lit(1))), sizes, lambda g, m: g + F.coalesce(m, F.lit(0)))
    add = lambda arr: F.aggregate(arr, F.lit(0), lambda x, y: x + y)

    def with_block(steps, n):
        block = F.greatest(F.ceil(F.sqrt(F.size(steps).cast("double"))).cast("int"), F.lit(1))
        return let(block, lambda k: let(_block_sums(steps, n, k, add), lambda before: F.transform(sizes, lambda _, i: before[F.floor(i / k).cast("int")] + add(F.slice(steps, F.floor(i / k).cast("int") * k + 1, i % k + 1)))))

    return let(both, lambda steps: with_block(steps, F.size(sizes)))


def _block_sums(steps: Column, n: Column, k: Column, add) -> Column:
    """The sum of everything before each block of k."""
    blocks = F.sequence(F.lit(0), F.greatest(F.floor((n - 1) / k).cast("int"), F.lit(0)))
    return let(F.transform(blocks, lambda b: add(F.slice(steps, b * k + 1, k))), lambda sums: F.transform(sums, lambda _, b: add(F.slice(sums, 1, b))))


def _pieces(text: Column, pattern: str, body) -> Column:
    """``body(matches, gaps)`` of the pattern's matches and the pieces around them."""
    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), lambda matches: let(F.split(text, pattern, -1), lambda gaps: body(matches, gaps)))


def _context(matches: Column, gaps: Column, i: Column) -> tuple[Column, Column]:
    """At most CONTEXT code points on either side of the i-th match, from the pieces around it and its neighbours."""
    n = F.size(matches)
    at = lambda arr, j, yes: F.when(yes, arr[j]).otherwise(F.lit(""))
    before = F.concat(at(gaps, i - 1, i > 0), at(matches, i - 1, i > 0), gaps[i])
    after = F.concat(gaps[i + 1], at(matches, i + 1, i + 1 < n), at(gaps, i + 2, i + 1 < n))
    return F.substring(before, -CONTEXT, CONTEXT), F.substring(after, 1, CONTEXT)


def _tried(text: Column, pattern: str, kind: str, loose: bool) -> Column:
    hints = (LOOSE_HINT if loose else HINT).get(kind)
    hint = functools.reduce(lambda a, b: a | b, [text.contains(h) for h in hints]) if hints else F.lit(True)
    return hint & text.rlike(pattern)


def _spans(text: Column, pattern: str, kind: str, loose: bool) -> Column:
    """array<struct<kind, start, end, m, loose, ok, before, after>> of the pattern's matches."""

    def found(matches: Column, gaps: Column) -> Column:
        def one(m: Column, i: Column, ends: Column) -> Column:
            before, after = _context(matches, gaps, i)
            return F.struct(
                F.lit(kind).alias("kind"),
                (ends[i] - F.char_length(m)).alias("start"),
                ends[i].alias("end"),
                m.alias("m"),
                F.lit(loose).alias("loose"),
                (F.lit(False) if loose else _valid(kind, m)).alias("ok"),
                before.alias("before"),
                after.alias("after"),
            )

        sizes = lambda arr: F.transform(arr, lambda x: F.char_length(x))
        return let(sizes(gaps), lambda g: let(sizes(matches), lambda n: let(match_ends(g, n), lambda ends: F.transform(matches, lambda m, i: one(m, i, ends)))))

    empty = F.expr(f"cast(array() as {_SPAN})")
    return F.when(_tried(text, pattern, kind, loose), _pieces(text, pattern, found)).otherwise(empty)


_SPAN = "array<struct<kind:string,start:int,end:int,m:string,loose:boolean,ok:boolean,before:string,after:string>>"


def candidates(text: Column) -> Column:
    return F.concat(*[_spans(text, BASE[k], k, False) for k in KINDS], *[_spans(text, LOOSE[k], k, True) for k in KINDS])


def _by_kind(kind: Column, options: dict, make) -> Column:
    out = None
    for k in KINDS:
        out = F.when(kind == k, make(options[k])) if out is None else out.when(kind == k, make(options[k]))
    return out


def _vote(yes: Column, no: Column) -> Column:
    return F.when(yes, 1).when(no, -1).otherwise(0)


def votes(s: Column, gazetteer: dict | None = None) -> list[Column]:
    gazetteer = gazetteer or GAZETTEER
    most = max((len(v) for v in gazetteer.values()), default=0)
    if most > MAX_ENTRIES:
        raise ValueError(f"a gazetteer of {most} entries; {MAX_ENTRIES} is the limit")
    m, kind = s["m"], s["kind"]
    lower = F.lower(m)
    short = F.when(F.char_length(m) <= 254, m).otherwise("")  # a longer one could exhaust the pattern stack
    strict = _by_kind(kind, STRICT, lambda p: short.rlike(p))
    good = F.when(s["loose"], F.when(kind == "card", F.call_function("luhn_check", _digits(m))).when(kind == "phone", F.char_length(_digits(m)) == 10)).otherwise(s["ok"])
    known = lambda k: functools.reduce(lambda a, b: a | b, [F.coalesce(key.isin(*sorted(gazetteer.get(k, ()))), F.lit(False)) for key in lookup_keys(k, m)])
    listed = _by_kind(kind, {k: k for k in KINDS}, known)
    unlisted = _by_kind(kind, UNLISTED, lambda p: lower.rlike(p))
    spoken = _by_kind(kind, WORDS_FOR, lambda p: s["before"].rlike(p))
    against = s["before"].rlike(WORDS_AGAINST)
    glued = s["before"].rlike(r"[A-Za-z0-9_/=#-]$") | s["after"].rlike(r"^[A-Za-z0-9_/=-]")
    never = F.lit(False)
    return [
        _vote(strict, ~strict),
        _vote(good, ~good),
        _vote(listed & ~unlisted, unlisted),
        _vote(spoken, never),
        _vote(never, against),
        _vote(never, glued),
    ]


#: Binary features of the span classifier, by name.
def features(s: Column) -> list[Column]:
    m, n = s["m"], F.char_length(s["m"])
    digits = F.char_length(_digits(m))
    flags = [
        *[s["kind"] == k for k in KINDS],
        s["loose"],
        n > 12,
        n > 18,
        digits * 2 >= n,
        m.rlike(r"[ ().\[\]-]"),
        m.rlike("^[+]"),
        m.rlike(r"\.[A-Za-z]{2,4}$"),
        F.coalesce(s["ok"], F.lit(False)),
        s["before"].rlike(r"(?:^|[\s(<\[,;:])$"),
        s["after"].rlike(r"^(?:$|[\s)>\],;:.!?])"),
        s["before"].rlike(r"(?i)[a-z]{2,}:? ?$"),
        s["before"].rlike(WORDS_AGAINST),
    ]
    return [F.coalesce(f, F.lit(False)).cast("int") for f in flags]


N_FEATURES = len(KINDS) + 12


@dataclass
class Model:
    share: np.ndarray  #: kind -> share of true spans
    table: np.ndarray  #: kind, true?, labeler, vote + 1 -> probability
    weights: np.ndarray  #: bias and one weight a feature


_START = np.array([[0.45, 0.4, 0.15], [0.08, 0.42, 0.5]])  # votes -1, 0, +1 of a span that is not, and is, personal data


def estimate(kinds: np.ndarray, voted: np.ndarray, counts: np.ndarray, rounds: int = 60, anchor: float = 20.0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Expectation-maximisation over counted vote patterns: (share, table, posterior of each pattern).

    ``anchor`` pseudo-counts at the starting reliabilities keep the two classes from trading places.
    """
    n_kinds, n_labelers = len(KINDS), len(LABELERS)
    share = np.full(n_kinds, 0.5)
    probs = np.broadcast_to(_START[None, :, None, :], (n_kinds, 2, n_labelers, 3)).copy()
    post = np.full(len(counts), 0.5)
    labeler = np.arange(n_labelers)
    for _ in range(rounds):
        if not len(counts):
            break
        like = np.log(probs[kinds[:, None], 1, labeler, voted + 1]).sum(1) - np.log(probs[kinds[:, None], 0, labeler, voted + 1]).sum(1)
        odds = np.log(share[kinds] / (1 - share[kinds])) + like
        post = 1 / (1 + np.exp(-np.clip(odds, -60, 60)))
        for k in range(n_kinds):
            at = kinds == k
            share[k] = (1 + (counts[at] * post[at]).sum()) / (2 + counts[at].sum())
            for y, w in ((0, 1 - post), (1, post)):
                for v in (-1, 0, 1):
                    probs[k, y, :, v + 1] = ((counts * w)[at, None] * (voted[at] == v)).sum(0) + anchor * _START[y, v + 1]
            probs[k] /= probs[k].sum(-1, keepdims=True)
    return share, probs, post


def train_classifier(x: np.ndarray, post: np.ndarray, counts: np.ndarray, ridge: float = 1.0, rounds: int = 30) -> np.ndarray:
    """Logistic regression on soft labels, by Newton steps over counted feature patterns."""
    a = np.hstack([np.ones((len(x), 1)), x]).astype(float)
    w = np.zeros(a.shape[1])
    for _ in range(rounds if len(x) else 0):
        p = 1 / (1 + np.exp(-np.clip(a @ w, -30, 30)))
        grad = a.T @ (counts * (post - p)) - ridge * w
        hess = (a * (counts * p * (1 - p))[:, None]).T @ a + ridge * np.eye(len(w))
        step = np.linalg.solve(hess, grad)
        w += step
        if np.abs(step).max() < 1e-9:
            break
    return w


def candidate_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, _all) of every row, written once: all candidates of its text."""
    return materialise(docs.select(F.col(id_col).alias("doc_id"), candidates(text_or_empty(text_col)).alias("_all")), "pii")


def train(rows: DataFrame, gazetteer: dict | None = None) -> Model:
    """Fit on the candidates of all rows (see :func:`candidate_rows`); no labels."""
    found = rows.select(F.explode("_all").alias("s"))
    names = [f"v{i}" for i in range(len(LABELERS))]
    seen = (
        found.select(F.col("s.kind").alias("kind"), *[v.alias(n) for v, n in zip(votes(F.col("s"), gazetteer), names)], F.array(*features(F.col("s"))).alias("x"))
        .groupBy("kind", *names, "x")
        .agg(F.count(F.lit(1)).alias("c"))
        .orderBy("kind", *names, "x")
        .collect()  # one row for each pattern of bounded votes and flags
    )
    kinds = np.array([KINDS.index(r["kind"]) for r in seen], int)
    voted = np.array([[r[n] for n in names] for r in seen], int).reshape(-1, len(LABELERS))
    counts = np.array([r["c"] for r in seen], float)
    share, probs, post = estimate(kinds, voted, counts)
    x = np.array([r["x"] for r in seen], float).reshape(-1, N_FEATURES)
    return Model(share, probs, train_classifier(x, post, counts))


def _probability(model: Model, s: Column) -> Column:
    total = F.lit(float(model.weights[0]))
    for w, f in zip(model.weights[1:], features(s)):
        total = total + f * F.lit(float(w))
    return F.lit(1.0) / (F.lit(1.0) + F.exp(-total))


def find_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: Model | None = None, threshold: float = 0.5) -> DataFrame:
    """doc_id, base and added: arrays of spans (kind, start, end, m); one row per input row."""
    rows = candidate_rows(docs, id_col, text_col)
    model = model or train(rows)
    ordinal = _by_kind_order
    slim = lambda s: F.struct(ordinal(s["kind"]).alias("o"), s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind"), s["m"].alias("m"))
    base = F.transform(F.filter("_all", lambda s: s["ok"]), slim)
    rows = rows.select("doc_id", "_all", base.alias("base"))
    free = lambda s: ~F.exists("base", lambda b: (b["kind"] == s["kind"]) & (b["start"] < s["end"]) & (s["start"] < b["end"]))
    extra = F.transform(F.filter("_all", lambda s: s["loose"] & (_probability(model, s) >= threshold) & free(s)), slim)
    added = F.when(F.size("_all") > F.size("base"), extra).otherwise(F.slice("base", 1, 0))
    return rows.select("doc_id", F.array_sort("base").alias("base"), F.array_sort(added).alias("added"))


def _by_kind_order(kind: Column) -> Column:
    return F.array_position(F.array(*[F.lit(k) for k in KINDS]), kind).cast("int")


def redact(docs: DataFrame, text_col: str = "text", mark: str = "[{}]", model: Model | None = None, threshold: float = 0.5) -> DataFrame:
    """``docs`` with base spans replaced by the mark of their kind, and with a model the spans that it adds too.

    Kinds go in order, base spans first; a span that overlaps one of an earlier kind goes with it. Text that merely looks like
    a span elsewhere stays as it is.
    """
    out = text_or_empty(text_col)
    steps = [(k, BASE[k], False) for k in KINDS] + [(k, LOOSE[k], True) for k in KINDS if model is not None]
    for k, pattern, loose in steps:
        docs = docs.withColumn("_wl_text", _marked(out, k, pattern, loose, mark.format(k.upper()), model, threshold))
        out = F.col("_wl_text")
    return docs.withColumn(text_col, F.when(F.col(text_col).isNotNull(), out)).drop("_wl_text")


def _marked(text: Column, kind: str, pattern: str, loose: bool, mark: str, model: Model | None, threshold: float) -> Column:
    def written(matches: Column, gaps: Column) -> Column:
        def one(m: Column, i: Column) -> Column:
            if not loose:
                good = _valid(kind, m)
            else:
                before, after = _context(matches, gaps, i)
                good = _probability(model, {"kind": F.lit(kind), "m": m, "loose": F.lit(True), "ok": F.lit(False), "before": before, "after": after}) >= threshold
            return F.concat(gaps[i], F.when(good, F.lit(mark)).otherwise(m))

        return F.concat(F.array_join(F.transform(matches, one), ""), F.element_at(gaps, -1))

    return F.when(_tried(text, pattern, kind, loose), _pieces(text, pattern, written)).otherwise(text)


def op8_pii_spans(spark, sf_dir: str) -> DataFrame:
    out = find_spans(table(spark, sf_dir, "documents"))
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    listing = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    return out.select(
        "doc_id",
        *[count(k) for k in KINDS],
        F.sha2(listing(F.col("base")), 256).alias("base_sha256"),
        listing(F.array_sort(F.concat("base", "added"))).alias("spans"),
    )
