"""Benchmark decontamination: windows of benchmark words are looked up in every training text.

The benchmark's windows are hashed on the driver into sorted tables and broadcast; the size of the benchmark is checked
first, and beyond ``part_bytes`` it is scanned in several parts whose findings are carried along and merged, so the
broadcast stays bounded and no item is left out. Each text is scanned with rolling hashes of its words; a hash that occurs
in the table is verified word by word.

Defined results: a null text has no words and no hits; a benchmark row without words matches nothing; one without an
id is reported under the id ``null``; repeated benchmark rows count once by id; input rows are never merged.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WORD_CHARS, Words, blocks, materialise, table, windows

PART_BYTES = 16 << 20  #: benchmark text in one broadcast
_SIEVE_BITS = 22


def _plain(buf: np.ndarray, start, end) -> bytes:
    return b" ".join(buf[s:e].tobytes() for s, e in zip(start, end))


def window_table(items: list[tuple[str, str]], size: int) -> dict:
    """length -> (sorted hashes, sieve, windows): windows[i] lists (words, item ids) that have the i-th hash."""
    found: dict[int, dict[int, dict[bytes, set]]] = {}
    for item, text in items:
        raw = np.frombuffer((text or "").encode(), np.uint8)
        w = Words(raw, np.array([0, len(raw)]), WORD_CHARS, lower=True)
        n = len(w.hash)
        if not n:
            continue
        length = min(size, n)
        for i, h in enumerate(windows(w.hash, length).tolist()):
            words = _plain(w.buf, w.start[i : i + length], w.end[i : i + length])
            found.setdefault(length, {}).setdefault(h, {}).setdefault(words, set()).add(item)
    out = {}
    for length, by_hash in found.items():
        hashes = np.array(sorted(by_hash), np.uint64)
        sieve = np.zeros(1 << _SIEVE_BITS, bool)
        sieve[(hashes >> np.uint64(64 - _SIEVE_BITS)).astype(np.int64)] = True
        out[length] = (hashes, sieve, [[(k, tuple(v)) for k, v in by_hash[h].items()] for h in hashes.tolist()])
    return out


def find_hits(w: Words, n_docs: int, tables: dict) -> tuple[np.ndarray, dict[int, set]]:
    """(is each word hit, items by text index)."""
    cover = np.zeros(len(w.hash) + 1, np.int64)
    items: dict[int, set] = {}
    for length, (hashes, sieve, entries) in tables.items():
        h = windows(w.hash, length)
        if not len(h):
            continue
        at = np.flatnonzero(sieve[(h >> np.uint64(64 - _SIEVE_BITS)).astype(np.int64)] & (w.doc[: len(h)] == w.doc[length - 1 :]))
        slot = np.searchsorted(hashes, h[at])
        slot[slot == len(hashes)] = 0
        same = hashes[slot] == h[at]
        for i, s in zip(at[same].tolist(), slot[same].tolist()):
            words = _plain(w.buf, w.start[i : i + length], w.end[i : i + length])
            for k, ids in entries[s]:
                if k == words:
                    cover[i] += 1
                    cover[i + length] -= 1
                    items.setdefault(int(w.doc[i]), set()).update(ids)
    return np.cumsum(cover[:-1]) > 0, items


def _benchmark_parts(benchmark: DataFrame, id_col: str, text_col: str, part_bytes: int) -> list:
    rows = benchmark.select(F.coalesce(F.col(id_col).cast("string"), F.lit("null")).alias("i"), F.coalesce(F.col(text_col), F.lit("")).alias("t"))
    total = rows.agg(F.coalesce(F.sum(F.octet_length("t")), F.lit(0)).alias("b")).first()["b"]
    n = max(1, -(-total // part_bytes))
    rows = rows.distinct()
    if n == 1:
        return [rows]
    return [rows.where(F.pmod(F.xxhash64("i", "t"), F.lit(n)) == k) for k in range(n)]


def scan(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text: str = "text", size: int = 13, part_bytes: int = PART_BYTES) -> DataFrame:
    """``docs`` with _wl_n_words, _wl_spans (start and end word of each maximal hit run) and _wl_items (sorted ids as strings)."""
    sc = docs.sparkSession.sparkContext
    df = docs.select("*", F.lit(0).cast("long").alias("_wl_n_words"), F.expr("cast(array() as array<struct<s:bigint,e:bigint>>)").alias("_wl_spans"), F.expr("cast(array() as array<string>)").alias("_wl_items"))
    parts = _benchmark_parts(benchmark, item_col, item_text, part_bytes)
    for part in parts:
        tables = sc.broadcast(window_table([(r["i"], r["t"]) for r in part.collect()], size))  # at most part_bytes of text
        df = df.mapInArrow(_scanner(tables, df.columns.index(text_col)), df.schema)
        if len(parts) > 1:
            df = materialise(df, "decontaminate")
    return df


def _scanner(tables, text_at: int):
    def run(batches):
        import pyarrow as pa

        for b in batches:
            n_words, spans, items = [], [], []
            old_spans, old_items = b.column(b.num_columns - 2), b.column(b.num_columns - 1)
            for i, j, buf, bounds in blocks(b, text_at):
                w = Words(buf, bounds, WORD_CHARS, lower=True)
                hit, ids = find_hits(w, j - i, tables.value)
                n_words += np.diff(w.first).tolist()
                for d in range(i, j):
                    mask = hit[w.first[d - i] : w.first[d - i + 1]]
                    before = old_spans[d].as_py()
                    if before:
                        mask = mask.copy()
                        for x in before:
                            mask[x["s"] : x["e"]] = True
                    if (d - i) in ids or before:
                        edge = np.flatnonzero(np.diff(np.concatenate(([False], mask, [False])).astype(np.int8)))
                        spans.append([{"s": int(s), "e": int(e)} for s, e in zip(edge[::2], edge[1::2])])
                        items.append(sorted(ids.get(d - i, set()) | set(old_items[d].as_py())))
                    else:
                        spans.append([])
                        items.append([])
            cols = [b.column(k) for k in range(b.num_columns - 3)]
            kinds = b.schema
            cols += [pa.array(v, kinds.field(b.num_columns - 3 + k).type) for k, v in enumerate((n_words, spans, items))]
            yield pa.RecordBatch.from_arrays(cols, schema=kinds)

    return run


def hit_words():
    return F.aggregate("_wl_spans", F.lit(0).cast("long"), lambda acc, x: acc + x["e"] - x["s"])


def is_contaminated():
    """The contract's rule: some word is hit, and hit words are a twentieth of all words or more."""
    return (hit_words() > 0) & (hit_words() * 20 >= F.col("_wl_n_words"))


def _cut(text: str, spans) -> str:
    raw = text.encode()
    buf = np.frombuffer(raw, np.uint8)
    w = Words(buf, np.array([0, len(buf)]), WORD_CHARS)
    out, at = [], 0
    for x in spans:
        out.append(raw[at : w.start[x["s"]]])
        at = int(w.end[x["e"] - 1])
    return b"".join([*out, raw[at:]]).decode()


def decontaminate(docs: DataFrame, benchmark: DataFrame, remove: str = "documents", text_col: str = "text", **kind) -> DataFrame:
    """``docs`` without contaminated rows (remove='documents'), or with hit spans cut out of every text (remove='spans')."""
    if remove not in ("documents", "spans"):
        raise ValueError(f"remove must be 'documents' or 'spans', not {remove!r}")
    found = scan(docs, benchmark, text_col, **kind)
    if remove == "documents":
        return found.where(~is_contaminated()).select(*docs.columns)
    at, kinds = docs.columns.index(text_col), docs.schema

    def run(batches):
        import pyarrow as pa

        for b in batches:
            spans = b.column(b.num_columns - 1)
            texts = [_cut(t.as_py(), s.as_py()) if len(s.as_py()) else t.as_py() for t, s in zip(b.column(at), spans)]
            cols = [pa.array(texts, b.schema.field(k).type) if k == at else b.column(k) for k in range(b.num_columns - 1)]
            yield pa.RecordBatch.from_arrays(cols, names=b.schema.names[:-1])

    return found.select(*docs.columns, "_wl_spans").mapInArrow(run, kinds)


def op5_decontaminate(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return scan(docs, table(spark, sf_dir, "benchmark")).select(
        "doc_id",
        F.col("_wl_n_words").alias("n_words"),
        hit_words().alias("n_hit"),
        F.size("_wl_items").cast("long").alias("n_items"),
        F.sha2(F.array_join("_wl_items", ","), 256).alias("items_sha256"),
        is_contaminated().alias("contaminated"),
    )


_WORDS_SQL = "regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
OP5_SQL = f"""
WITH b AS (SELECT CAST(item_id AS VARCHAR) AS item, {_WORDS_SQL} AS ws FROM benchmark),
bw AS MATERIALIZED (SELECT DISTINCT item, least(13, len(ws)) AS n, array_to_string(ws[i:i + least(13, len(ws)) - 1], ' ') AS k
       FROM (SELECT *, unnest(range(1, len(ws) - least(13, len(ws)) + 2)) AS i FROM b WHERE len(ws) > 0)),
t AS MATERIALIZED (SELECT doc_id, {_WORDS_SQL} AS ws FROM documents),
dw AS (SELECT doc_id, i, n, array_to_string(ws[i:i + n - 1], ' ') AS k
       FROM (SELECT doc_id, ws, n, unnest(range(1, len(ws) - n + 2)) AS i FROM t, (SELECT DISTINCT n FROM bw) WHERE len(ws) >= n)),
h AS MATERIALIZED (SELECT doc_id, i, dw.n, item FROM dw JOIN bw USING (n, k)),
hit AS (SELECT doc_id, count(DISTINCT j) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS j FROM h) GROUP BY 1),
ids AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM h) GROUP BY 1)
SELECT t.doc_id, CAST(len(ws) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(ws) AS contaminated
FROM t LEFT JOIN hit USING (doc_id) LEFT JOIN ids USING (doc_id)
"""
