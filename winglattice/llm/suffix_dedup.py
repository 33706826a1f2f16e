"""Suffix-array dedup: bytes covered by a ``size``-byte string that also starts in a document with a smaller id go.

The suffix array is sparse. Every window of ``size`` bytes has one anchor, the leftmost of its ``gram``-byte substrings
with the smallest hash, so equal windows have equal anchors at equal offsets, and suffixes need to be sorted at anchors only.

1. Anchor grams are counted by hash over all documents; a window whose anchor gram occurs in one document alone is
   unique and needs no sorting. (A test on hashes: it may let too much through, never too little.)
2. Each block of documents sorts the suffixes at its repeated anchors, cut at the length that its windows need, with the
   bytes left of the anchor as a second key. Entries with equal bytes collapse to their smallest id; the others are
   already known to be removed. Runs are front-coded and dealt by range of their leading bytes.
3. Each range merges its runs with a loser tree that keeps common prefixes, which gives the merged order and the common
   prefix of neighbours. For every offset of a window against its anchor, neighbours that share the rest of the window form
   ranges; within one, entries with the same bytes left of the anchor are equal windows, and all but the smallest id lose.
   These comparisons are of bytes, not of hashes.
4. Lost window starts return to their documents, whose covered bytes are cut.

Defined results: a null text is empty; a row without an id neither removes nor loses bytes; rows that repeat an id never
remove each other's bytes; a text shorter than ``size`` stays whole.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import blocks, by_bucket, group_starts, materialise, pack, prefix_sums, range_hashes, spread, table, text_megabytes, unpack
from .exchange import RANK, SENT, id_spans, in_buckets, known_hashes, named_again, ordered_ids, repeated_hashes, text_ranks, unpack_texts
from .suffix_merge import decode, front_code, merge

SIZE, GRAM = 50, 16
BUCKET_MB = 12  #: megabytes of text in one bucket of documents or suffixes
SEGMENT = 1 << 19  #: bytes of one text that are worked on at once
FLUSH = 1_000_000  #: anchors that a task gathers before it sends them
RUN = 150_000  #: entries of one sorted run
SAMPLE = 16  #: one bucket in so many is sampled for range limits, at least 4 buckets; limits steer balance, not results
_POSITION = np.uint64(21)


def anchors(buf: np.ndarray, bounds: np.ndarray, size: int, gram: int):
    """(text, anchor, first window, last window, gram hash) of every anchor; positions are those in ``buf``."""
    empty = np.empty(0, np.int64)
    n = len(buf) - gram + 1
    wide = size - gram + 1
    if n < wide:
        return empty, empty, empty, empty, np.empty(0, np.uint64)
    p = prefix_sums(buf.astype(np.uint64) + np.uint64(1))
    h = range_hashes(p, slice(0, n), slice(gram, gram + n), slice(0, n))
    low = ((h >> _POSITION) << _POSITION) | np.arange(n, dtype=np.uint64)  # ties go to the leftmost
    span = 1
    while span * 2 <= wide:
        low = np.minimum(low[:-span], low[span:])
        span *= 2
    if span < wide:
        low = np.minimum(low[: len(low) - (wide - span)], low[wide - span :])
    at = (low & np.uint64((1 << 21) - 1)).astype(np.int64)
    own = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))[: len(at)]
    start = np.flatnonzero(np.arange(len(at)) + size <= bounds[own + 1])
    if not len(start):
        return empty, empty, empty, empty, np.empty(0, np.uint64)
    a = at[start]
    firsts = group_starts(a)
    lasts = np.append(firsts[1:], len(a)) - 1
    return own[start[firsts]], a[firsts], start[firsts], start[lasts], h[a[firsts]] >> np.uint64(16)


def pieces(batch, text_at: int, size: int):
    """Like blocks(), but one long text is cut into segments that overlap by size - 1 bytes: yields also each piece's offset."""
    for i, j, buf, bounds in blocks(batch, text_at, SEGMENT):
        if len(buf) <= SEGMENT + size:
            yield i, j, buf, bounds, 0
        else:
            for s in range(0, len(buf) - size + 1, SEGMENT):
                part = buf[s : s + SEGMENT + size - 1]
                yield i, j, part, np.array([0, len(part)]), s


# ------------------------------------------------------------------------------- 1. which anchor grams repeat


def _grams_of(size: int, gram: int):
    def of(batch):
        ids = batch.column(0).to_numpy(zero_copy_only=False)
        for i, _, buf, bounds, _ in pieces(batch, 1, size):
            own, _, _, _, h = anchors(buf, bounds, size, gram)
            if len(h):
                yield h, ids[i + own]

    return of


# ------------------------------------------------------------------------------------------ 2. sorted runs


def _columns(matrix: np.ndarray) -> list[np.ndarray]:
    """Rows of bytes as big-endian 64-bit columns, the first most significant."""
    n, width = matrix.shape
    wide = np.zeros((n, -(-width // 8) * 8), np.uint8)
    wide[:, :width] = matrix
    return list(wide.view(">u8").astype(np.uint64).T)


def _gather(buf: np.ndarray, at: np.ndarray, steps: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    take = np.clip(at[:, None] + steps, 0, len(buf) - 1)
    out = buf[take]
    out[np.arange(len(steps)) >= lengths[:, None]] = 0
    return out


def _sorted_runs(entries, size: int, gram: int, limits: list[bytes], parts: int):
    """One sorted, front-coded run for each range; entries: (right bytes, left bytes, id, position, least and most offset)."""
    right, left, ids, pos, least, most = (np.concatenate(x) for x in zip(*entries))
    order = np.lexsort((pos, ids, most, least, *_columns(left)[::-1], size - least, *_columns(right)[::-1]))
    right, left, ids, pos, least, most = (x[order] for x in (right, left, ids, pos, least, most))
    same = np.zeros(len(ids), bool)
    same[1:] = (right[1:] == right[:-1]).all(1) & (left[1:] == left[:-1]).all(1) & (least[1:] == least[:-1]) & (most[1:] == most[:-1])
    firsts = np.flatnonzero(~same)
    owner = np.repeat(ids[firsts], np.diff(np.append(firsts, len(ids))))
    lost = ids > owner
    alone = np.zeros(int(lost.sum()), np.int64)
    rows = list(_lost_rows(ids[lost], pos[lost], _all_offsets(least[lost], most[lost]), alone, alone + 1, parts))
    keep = ~same | (ids == owner)
    again = same[keep]  # the same bytes under the same id: any smaller id elsewhere removes all its places
    heads, step, times = _progressions(pos[keep], again)
    right, left, ids, pos, least, most = (x[keep][heads] for x in (right, left, ids, pos, least, most))
    lead = [r.tobytes() for r in right[:, :gram]] if len(limits) else []
    cuts = np.searchsorted(np.array(lead, dtype=object), np.array(limits, dtype=object), "left") if len(limits) else []
    edges = [0, *map(int, cuts), len(ids)]
    for r, (s, e) in enumerate(zip(edges[:-1], edges[1:])):
        if e > s:
            lcp, tails = front_code(right[s:e], size - least[s:e])
            lefts = left[s:e][np.arange(left.shape[1]) < most[s:e, None]].tobytes()
            head = pack(lcp.astype(np.uint8), least[s:e].astype(np.uint8), most[s:e].astype(np.uint8), ids[s:e], pos[s:e], step[s:e], times[s:e])
            body = zstandard.ZstdCompressor(level=3).compress(tails + lefts)
            rows.append((0, r, len(head).to_bytes(4, "little") + head + body))
    return rows


def _progressions(pos: np.ndarray, again: np.ndarray):
    """Places of repeated entries as arithmetic progressions: (first entries, steps, lengths).

    A text that repeats a word or a letter repeats its suffixes at even distances; these become one entry.
    """
    step = np.zeros(len(pos), np.int64)
    step[1:] = np.where(again[1:], pos[1:] - pos[:-1], 0)
    fresh = ~again
    fresh[1:] |= again[1:] & again[:-1] & (step[1:] != step[:-1])
    heads = np.flatnonzero(fresh)
    times = np.diff(np.append(heads, len(pos)))
    second = np.minimum(heads + 1, len(pos) - 1)
    return heads, np.where(times > 1, step[second], 0), times


def _read_run(data: bytes, size: int, gram: int):
    n = int.from_bytes(data[:4], "little")
    lcp, least, most, ids, pos, step, times = unpack(data[4 : 4 + n], np.uint8, np.uint8, np.uint8, *[np.int64] * 4)
    body = zstandard.ZstdDecompressor().decompress(data[4 + n :])
    lcp, least, most = lcp.astype(np.int64), least.astype(np.int64), most.astype(np.int64)
    split = int((size - least - lcp).sum())
    left = np.zeros((len(ids), size - gram), np.uint8)
    left[np.arange(size - gram) < most[:, None]] = np.frombuffer(body, np.uint8)[split:]
    lcp_list = lcp.tolist()
    return decode(lcp_list, (size - least).tolist(), body[:split]), lcp_list, left, least, most, ids, pos, step, times


def _all_offsets(least, most):
    one = np.uint64(1)
    return ((one << (most - least + 1).astype(np.uint64)) - one) << least.astype(np.uint64)


def _lost_rows(ids, pos, masks, step, times, parts):
    """Lost windows as (side 1, bucket of the id, anchor places with the offsets whose window is lost)."""
    if len(ids):
        for b, at in by_bucket(spread(ids, parts), parts):
            at = at[np.lexsort((pos[at], ids[at]))]
            yield 1, b, pack(ids[at], pos[at], masks[at], step[at], times[at])


def _sort_suffixes(size: int, gram: int, parts: int, limits: list[bytes] | None):
    """Group function of one bucket of documents; without limits it returns a sample of leading bytes."""

    def entries(pdf):
        h, spans = known_hashes(pdf.loc[pdf["side"] == 1, "data"])
        if not spans:
            return
        import pyarrow as pa

        texts = list(pdf.loc[pdf["side"] == 0, "data"])
        rank = text_ranks(texts)
        for d in texts:
            own_ids, null, at, body = unpack_texts(d)
            use = [x for x in range(len(own_ids)) if not null[x] and int(own_ids[x]) in spans]
            if not use:
                continue
            above = np.array([rank(int(own_ids[x]), body[at[x] : at[x + 1]]) for x in use], np.int64)
            batch = pa.RecordBatch.from_arrays([pa.array([body[at[x] : at[x + 1]] for x in use], pa.binary())], ["t"])
            for i, _, buf, bounds, shift in pieces(batch, 0, size):
                own, a, first, last, g = anchors(buf, bounds, size, gram)
                if not len(a):
                    continue
                keep = np.zeros(len(a), bool)
                firsts = group_starts(own)
                for s, e in zip(firsts, np.append(firsts[1:], len(own))):
                    lo, hi = spans[int(own_ids[use[i + int(own[s])]])]
                    slot = np.minimum(np.searchsorted(h[lo:hi], g[s:e]), hi - lo - 1)
                    keep[s:e] = h[lo:hi][slot] == g[s:e]
                own, a, first, last = own[keep], a[keep], first[keep], last[keep]
                if not len(a):
                    continue
                least, most = a - last, a - first
                yield (
                    _gather(buf, a, np.arange(size), size - least),
                    _gather(buf, a, -1 - np.arange(size - gram), most),
                    own_ids[np.array(use)[i + own]],
                    a - bounds[own] + shift + above[i + own],
                    least,
                    most,
                )

    def run(pdf):
        import pandas as pd

        rows, held, count = [], [], 0
        for e in entries(pdf):
            if limits is None:
                rows += [(2, 0, x.tobytes()) for x in e[0][::256, :gram]]
                continue
            held.append(e)
            count += len(e[2])
            if count >= RUN:
                rows += _sorted_runs(held, size, gram, limits, parts)
                held, count = [], 0
        if held:
            rows += _sorted_runs(held, size, gram, limits, parts)
        return pd.DataFrame({"side": np.array([r[0] for r in rows], np.int32), "bucket": np.array([r[1] for r in rows], np.int32), "data": [r[2] for r in rows]})

    return run


# ------------------------------------------------------------------------------------------------ 3. merge


def lost_in_order(lcp, left, least, most, ids, size: int, gram: int) -> np.ndarray:
    """For suffixes in sorted order: a bit for every window offset at which the entry's window has a smaller id elsewhere."""
    n = len(ids)
    lost = np.zeros(n, np.uint64)
    by_left = np.lexsort(_columns(left)[::-1])
    sorted_left = left[by_left]
    differ = sorted_left[1:] != sorted_left[:-1]
    common = np.where(differ.any(1), differ.argmax(1), left.shape[1]) if n > 1 else np.empty(0, np.int64)
    rank = np.empty(n, np.int64)
    for off in range(size - gram + 1):
        rows = np.flatnonzero((least <= off) & (off <= most))
        if len(rows) < 2:
            continue
        group = np.cumsum(lcp < size - off)  # neighbours that share the window's bytes from the anchor on
        rank[by_left] = np.concatenate(([0], np.cumsum(common < off)))
        key = group[rows] * (n + 1) + rank[rows]
        order = np.argsort(key, kind="stable")
        starts = group_starts(key[order])
        own = ids[rows[order]]
        smallest = np.repeat(np.minimum.reduceat(own, starts), np.diff(np.append(starts, len(own))))
        lost[rows[order[own > smallest]]] |= np.uint64(1) << np.uint64(off)
    return lost


def _merge_runs(size: int, gram: int, parts: int):
    def run(pdf):
        import pandas as pd

        if pdf["side"].iloc[0] == 1:
            return pdf[["bucket", "data"]]
        runs = [_read_run(d, size, gram) for d in pdf["data"]]
        order, lcp = merge([(r[0], r[1]) for r in runs])
        order, lcp = np.array(order, np.int64), np.array(lcp, np.int64)
        place = np.empty(len(order), np.int64)  # the i-th occurrence of a run is its i-th entry
        by_run = np.argsort(order, kind="stable")
        place[by_run] = np.arange(len(order))
        left, least, most, ids, pos, step, times = (np.concatenate([r[k] for r in runs])[place] for k in range(2, 9))
        lost = lost_in_order(lcp, left, least, most, ids, size, gram)
        hit = lost > 0
        rows = list(_lost_rows(ids[hit], pos[hit], lost[hit], step[hit], times[hit], parts))
        return pd.DataFrame({"bucket": np.array([r[1] for r in rows], np.int32), "data": [r[2] for r in rows]})

    return run


# -------------------------------------------------------------------------------------------------- 4. cut


def _covered(n: int, pos, masks, step, times, size: int, gram: int, above: int = 0) -> np.ndarray:
    """Is each byte of a text of n covered by a lost window? Places of other texts of its id have another rank."""
    entry = np.repeat(np.arange(len(pos)), times)
    nth = np.arange(len(entry)) - np.repeat(np.cumsum(times) - times, times)
    pos, masks = pos[entry] + nth * step[entry] - above, masks[entry]
    own = (pos >= 0) & (pos < 1 << RANK)
    pos, masks = pos[own], masks[own]
    which, off = np.nonzero((masks[:, None] >> np.arange(size - gram + 1, dtype=np.uint64)) & np.uint64(1))
    start = pos[which] - off
    cover = np.bincount(start, minlength=n + 1) - np.bincount(start + size, minlength=n + 1)
    return np.cumsum(cover[:-1]) > 0


def _cut(size: int, gram: int, with_text: bool):
    def run(pdf):
        import pandas as pd

        spans = {}
        found = [unpack(d, np.int64, np.int64, np.uint64, np.int64, np.int64) for d in pdf.loc[pdf["side"] == 1, "data"]]
        if found:
            ids, pos, masks, step, times = (np.concatenate(x) for x in zip(*found))
            order = np.argsort(ids, kind="stable")
            ids, pos, masks, step, times = (x[order] for x in (ids, pos, masks, step, times))
            spans = id_spans(ids)
        out = []
        texts = list(pdf.loc[pdf["side"] == 0, "data"])
        rank = text_ranks(texts)
        for d in texts:
            own_ids, null, at, body = unpack_texts(d)
            for x in range(len(own_ids)):
                text = body[at[x] : at[x + 1]]
                name = None if null[x] else int(own_ids[x])
                kept, gone, runs = text, 0, []
                if name in spans:
                    s, e = spans[name]
                    mask = _covered(len(text), pos[s:e], masks[s:e], step[s:e], times[s:e], size, gram, rank(name, text))
                    gone = int(mask.sum())
                    edge = np.flatnonzero(np.diff(np.concatenate(([False], mask, [False])).astype(np.int8)))
                    runs = list(zip(edge[::2].tolist(), edge[1::2].tolist()))
                    kept = np.frombuffer(text, np.uint8)[~mask].tobytes()
                row = (name, len(text), gone, len(runs), hashlib.sha256(kept).hexdigest())
                out.append((*row, kept, [{"s": s, "e": e} for s, e in runs]) if with_text else row)
        names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", *(["kept", "removed"] if with_text else [])]
        res = pd.DataFrame(out, columns=names)
        res["doc_id"] = res["doc_id"].astype("Int64")
        return res

    return run


def dedup_suffixes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SIZE, gram: int = GRAM, with_text: bool = True) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256; with_text adds the kept bytes and the removed byte intervals [s, e)."""
    numbered, names = ordered_ids(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("binary").alias("_text")), "doc_id")
    rows = numbered.select("_id", "_text")
    named = rows.where(F.col("_id").isNotNull())
    parts = max(8, math.ceil(text_megabytes(docs, text_col) / BUCKET_MB))
    repeated = materialise(repeated_hashes(named, _grams_of(size, gram), parts, FLUSH), "suffix-grams")

    def documents(first=None):
        return in_buckets(named, parts, repeated, first)

    few = min(parts, max(4, parts // SAMPLE))
    sampled = documents(few).groupBy("bucket").applyInPandas(_sort_suffixes(size, gram, parts, None), SENT)
    limits = _range_limits(sampled, parts)
    runs = documents().groupBy("bucket").applyInPandas(_sort_suffixes(size, gram, parts, limits), SENT)
    lost = runs.groupBy("side", "bucket").applyInPandas(_merge_runs(size, gram, parts), "bucket int, data binary")
    out = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string"
    if with_text:
        out += ", kept binary, removed array<struct<s:bigint,e:bigint>>"
    cut = in_buckets(rows, parts, lost).groupBy("bucket").applyInPandas(_cut(size, gram, with_text), out)
    return named_again(cut, names)


def _range_limits(sampled: DataFrame, parts: int) -> list[bytes]:
    """parts - 1 leading byte strings that cut the sample evenly; equal ones merge. A few hundred rows reach the driver."""
    if parts < 2:
        return []
    key = F.conv(F.hex(F.substring("data", 1, 7)), 16, 10).cast("long")  # seven bytes keep a long's order
    q = [i / parts for i in range(1, parts)]
    got = sampled.select(key.alias("k")).agg(F.percentile_approx("k", q, 10_000).alias("q")).first()["q"]
    return [k.to_bytes(7, "big") for k in sorted(set(got or []))]


def op9_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    return dedup_suffixes(table(spark, sf_dir, "documents"), with_text=False)


OP9_SQL = """
WITH t AS (SELECT doc_id, hex(coalesce(text, '')) AS x FROM documents),
p AS (SELECT doc_id, x, unnest(range(0, CAST(length(x) // 2 AS BIGINT))) AS i FROM t),
k AS MATERIALIZED (SELECT doc_id, i, CASE WHEN 2 * i + 100 <= length(x) THEN md5_number(substr(x, CAST(2 * i + 1 AS BIGINT), 100)) END AS h FROM p),
f AS (SELECT h, min(doc_id) AS first FROM k WHERE h IS NOT NULL GROUP BY 1),
m AS MATERIALIZED (SELECT k.doc_id, k.i, max(CAST(coalesce(f.first < k.doc_id, false) AS INT)) OVER (PARTITION BY k.doc_id ORDER BY k.i ROWS BETWEEN 49 PRECEDING AND CURRENT ROW) AS gone
      FROM k LEFT JOIN f USING (h)),
s AS (SELECT *, coalesce(lag(gone) OVER (PARTITION BY doc_id ORDER BY i), 0) AS before FROM m),
g AS (SELECT doc_id, count(*) AS n_bytes, CAST(sum(gone) AS BIGINT) AS n_removed, count(*) FILTER (gone = 1 AND before = 0) AS n_spans, list(i ORDER BY i) FILTER (gone = 0) AS rest FROM s GROUP BY 1)
SELECT t.doc_id, coalesce(n_bytes, 0) AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans,
       sha256(unhex(CASE WHEN n_removed > 0 THEN coalesce(array_to_string([substr(x, CAST(2 * j + 1 AS BIGINT), 2) FOR j IN rest], ''), '') ELSE x END)) AS kept_sha256
FROM t LEFT JOIN g USING (doc_id)
"""
