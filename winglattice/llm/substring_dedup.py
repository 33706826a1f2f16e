"""Substring dedup: every window of ``size`` consecutive words is hashed (Rabin-Karp) and counted across documents;
windows that also start in a document with a smaller id merge into maximal removal intervals.

1. Each task hashes all windows. Per hash the two smallest ids go to the hash's bucket, which tells every document which of
   its hashes another document has too. A window that a third of all documents share reaches its bucket twice per task.
2. Only windows with such a hash are named by a 128-bit cryptographic digest of their words. Per digest and task the smallest
   id goes on with the count of documents; the others are known to lose there. The digest's bucket finds the smallest id of
   all, and the places of the windows that lose return to their documents.
3. Each document cuts the words under its lost windows.

Rolling hashes only choose what is compared: polynomials modulo 2**64 collide on made-up texts, which costs time and removes
nothing. Words go by equal digests alone.

Defined results: a null text has no words; rows without an id neither remove nor lose words; rows that repeat an id never
remove each other's words; a text of fewer words than a window stays whole; ids may have any type that sorts.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import NON_SPACE, Words, blocks, by_bucket, pack, spread, table, text_megabytes, unpack, windows
from .exchange import RANK, SENT, id_spans, in_buckets, known_hashes, named_again, ordered_ids, pandas_rows, repeated_hashes, text_ranks, unpack_texts

WINDOW = 50
FLUSH = 2_000_000  #: windows that a task gathers before it sorts and sends them
BUCKET_MB = 16  #: megabytes of text whose windows one bucket holds
_CLAIM = (np.uint64, np.uint64, np.int64, np.int64, np.int64)  #: digest in two halves, id, place, documents with it


def _hashes_of(size: int):
    def of(batch):
        ids = batch.column(0).to_numpy(zero_copy_only=False)
        for i, j, buf, bounds in blocks(batch, 1):
            w = Words(buf, bounds, NON_SPACE)
            h = windows(w.hash, size)
            if len(h):
                own = w.doc[: len(h)]
                whole = own == w.doc[size - 1 :]
                yield h[whole] >> np.uint64(16), ids[i:j][own[whole]]

    return of


def window_digests(text: bytes, known: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(places, digests) of a text's windows whose hash is among the sorted ``known``; digests are pairs of 64-bit halves."""
    w = Words(np.frombuffer(text, np.uint8), np.array([0, len(text)]), NON_SPACE)
    h = windows(w.hash, size) >> np.uint64(16)
    slot = np.minimum(np.searchsorted(known, h), len(known) - 1)
    at = np.flatnonzero(known[slot] == h)
    plain = b" ".join(text.split())
    ends = np.cumsum(w.end - w.start + 1) - 1
    starts = ends - (w.end - w.start)
    name = lambda s, e: hashlib.blake2b(plain[s:e], digest_size=16).digest()
    raw = b"".join(map(name, starts[at].tolist(), ends[at + size - 1].tolist()))
    return at, np.frombuffer(raw, np.uint64).reshape(-1, 2)


def first_owner(d0, d1, ids, pos, docs):
    """Claims of the smallest id of each digest, with the documents of all, and (id, place) of every window that loses."""
    order = np.lexsort((pos, ids, d1, d0))
    d0, d1, ids, pos, docs = (x[order] for x in (d0, d1, ids, pos, docs))
    fresh = np.ones(len(ids), bool)
    fresh[1:] = (d0[1:] != d0[:-1]) | (d1[1:] != d1[:-1])
    starts = np.flatnonzero(fresh)
    runs = np.diff(np.append(starts, len(ids)))
    owner = np.repeat(ids[starts], runs)
    again = ~fresh
    again[1:] &= ids[1:] == ids[:-1]
    total = np.repeat(np.add.reduceat(np.where(again, 0, docs), starts), runs) if len(ids) else docs
    keep = ids == owner
    return tuple(x[keep] for x in (d0, d1, ids, pos, total)), ids[~keep], pos[~keep]


def _claim_rows(claims, parts: int):
    for b, at in by_bucket((claims[0] >> np.uint64(33)).astype(np.int64) * parts >> 31, parts):
        yield 0, b, pack(*(x[at] for x in claims))


def _lost_rows(ids, pos, parts: int):
    if len(ids):
        for b, at in by_bucket(spread(ids, parts), parts):
            at = at[np.lexsort((pos[at], ids[at]))]
            yield 1, b, pack(ids[at], pos[at])


def _claims(size: int, parts: int):
    """Group function of one bucket of documents: what they claim, and what is lost inside the bucket already."""

    def send(held):
        claims, ids, pos = first_owner(*(np.concatenate(x) for x in zip(*held)))
        return [*_claim_rows(claims, parts), *_lost_rows(ids, pos, parts)]

    def run(pdf):
        known, spans = known_hashes(pdf.loc[pdf["side"] == 1, "data"])
        texts = list(pdf.loc[pdf["side"] == 0, "data"]) if spans else []
        rank = text_ranks(texts)
        rows, held, count = [], [], 0
        for d in texts:
            ids, null, at, body = unpack_texts(d)
            for x in range(len(ids)):
                if not null[x] and int(ids[x]) in spans:
                    s, e = spans[int(ids[x])]
                    text = body[at[x] : at[x + 1]]
                    pos, digest = window_digests(text, known[s:e], size)
                    pos = pos + rank(int(ids[x]), text)
                    held.append((digest[:, 0], digest[:, 1], np.full(len(pos), ids[x]), pos, np.ones(len(pos), np.int64)))
                    count += len(pos)
            if count >= FLUSH:
                rows += send(held)
                held, count = [], 0
        return pandas_rows(rows + (send(held) if count else []), side=True)

    return run


def _settle(parts: int):
    def run(pdf):
        if pdf["side"].iloc[0] == 1:
            return pdf[["bucket", "data"]]
        _, ids, pos = first_owner(*(np.concatenate(x) for x in zip(*(unpack(d, *_CLAIM) for d in pdf["data"]))))
        return pandas_rows(list(_lost_rows(ids, pos, parts)))

    return run


def _finish(size: int, with_text: bool):
    def run(pdf):
        import pandas as pd

        spans = {}
        found = [unpack(d, np.int64, np.int64) for d in pdf.loc[pdf["side"] == 1, "data"]]
        if found:
            ids, pos = (np.concatenate(x) for x in zip(*found))
            order = np.argsort(ids, kind="stable")
            ids, pos = ids[order], pos[order]
            spans = id_spans(ids)
        out = []
        texts = list(pdf.loc[pdf["side"] == 0, "data"])
        rank = text_ranks(texts)
        for d in texts:
            own, null, at, body = unpack_texts(d)
            for x in range(len(own)):
                text = body[at[x] : at[x + 1]]
                words = text.split()
                name = None if null[x] else int(own[x])
                kept, gone, runs = words, 0, []
                if name in spans:
                    s, e = spans[name]
                    start = pos[s:e] - rank(name, text)
                    start = start[(start >= 0) & (start < 1 << RANK)]
                    cover = np.bincount(start, minlength=len(words) + 1) - np.bincount(start + size, minlength=len(words) + 1)
                    mask = np.cumsum(cover[:-1]) > 0
                    gone = int(mask.sum())
                    kept = [w for w, m in zip(words, mask.tolist()) if not m]
                    edge = np.flatnonzero(np.diff(np.concatenate(([False], mask, [False])).astype(np.int8)))
                    runs = [{"s": s, "e": e} for s, e in zip(edge[::2].tolist(), edge[1::2].tolist())]
                kept = b" ".join(kept)
                row = (name, len(words), gone, hashlib.sha256(kept).hexdigest())
                out.append((*row, kept.decode(), runs) if with_text else row)
        res = pd.DataFrame(out, columns=["doc_id", "n_words", "n_removed", "kept_sha256", *(["kept_text", "removed"] if with_text else [])])
        res["doc_id"] = res["doc_id"].astype("Int64")
        return res

    return run


def _claimed(named: DataFrame, size: int, parts: int) -> DataFrame:
    repeated = repeated_hashes(named, _hashes_of(size), parts, FLUSH)
    return in_buckets(named, parts, repeated).groupBy("bucket").applyInPandas(_claims(size, parts), SENT)


def _prepared(docs: DataFrame, id_col: str, text_col: str):
    numbered, names = ordered_ids(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("_text")), "doc_id")
    rows = numbered.select("_id", "_text")
    return rows, rows.where("_id is not null"), names, max(8, math.ceil(text_megabytes(docs, text_col) / BUCKET_MB))


def window_counts(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = WINDOW) -> DataFrame:
    """(digest, documents, first_id) of every window that two documents or more hold."""
    rows, named, names, parts = _prepared(docs, id_col, text_col)

    def run(pdf):
        import pandas as pd

        (d0, d1, ids, _, total), _, _ = first_owner(*(np.concatenate(x) for x in zip(*(unpack(d, *_CLAIM) for d in pdf["data"]))))
        fresh = np.ones(len(ids), bool)
        fresh[1:] = (d0[1:] != d0[:-1]) | (d1[1:] != d1[:-1])
        fresh &= total > 1
        raw = np.stack([d0[fresh], d1[fresh]], 1)
        return pd.DataFrame({"digest": [x.tobytes().hex() for x in raw], "documents": total[fresh], "first_id": ids[fresh]})

    claims = _claimed(named, size, parts).where("side = 0")
    return named_again(claims.groupBy("bucket").applyInPandas(run, "digest string, documents bigint, first_id bigint"), names, "first_id")


def dedup_substrings(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = WINDOW, with_text: bool = True) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256; with_text adds kept_text and the removed word intervals [s, e)."""
    rows, named, names, parts = _prepared(docs, id_col, text_col)
    lost = _claimed(named, size, parts).groupBy("side", "bucket").applyInPandas(_settle(parts), "bucket int, data binary")
    out = "doc_id bigint, n_words bigint, n_removed bigint, kept_sha256 string"
    if with_text:
        out += ", kept_text string, removed array<struct<s:bigint,e:bigint>>"
    return named_again(in_buckets(rows, parts, lost).groupBy("bucket").applyInPandas(_finish(size, with_text), out), names)


def op6_substring_dedup(spark, sf_dir: str) -> DataFrame:
    return dedup_substrings(table(spark, sf_dir, "documents"), with_text=False)


OP6_SQL = """
WITH t AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents),
p AS (SELECT doc_id, ws, unnest(range(1, len(ws) + 1)) AS i FROM t),
k AS MATERIALIZED (SELECT doc_id, i, CASE WHEN i + 49 <= len(ws) THEN md5(array_to_string(ws[i:i + 49], ' ')) END AS h, ws[i] AS w FROM p),
f AS (SELECT h, min(doc_id) AS first FROM k WHERE h IS NOT NULL GROUP BY 1),
m AS (SELECT k.doc_id, k.i, k.w, max(CAST(coalesce(f.first < k.doc_id, false) AS INT)) OVER (PARTITION BY k.doc_id ORDER BY k.i ROWS BETWEEN 49 PRECEDING AND CURRENT ROW) AS gone
      FROM k LEFT JOIN f USING (h)),
g AS (SELECT doc_id, count(*) AS n_words, CAST(sum(gone) AS BIGINT) AS n_removed, string_agg(w, ' ' ORDER BY i) FILTER (gone = 0) AS kept FROM m GROUP BY 1)
SELECT t.doc_id, coalesce(n_words, 0) AS n_words, coalesce(n_removed, 0) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM t LEFT JOIN g USING (doc_id)
"""
