"""Exchanges that the span-removing operators share: hashes that occur in more than one document, and texts in buckets.

Rows are (side, bucket, data): ``data`` is a compressed block of many entries, so a shuffle moves few, wide rows.
"""

from __future__ import annotations

import numpy as np
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import by_bucket, group_starts, materialise, pack, spread, unpack

SENT = "side int, bucket int, data binary"


def arrow_rows(rows):
    import pyarrow as pa

    return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.binary())], ["side", "bucket", "data"])


def pandas_rows(rows, side: bool = False):
    import pandas as pd

    out = {"bucket": np.array([r[1] for r in rows], np.int32), "data": [r[2] for r in rows]}
    return pd.DataFrame({"side": np.array([r[0] for r in rows], np.int32), **out} if side else out)


# ------------------------------------------------------------------------------------------------------ ids


def ordered_ids(docs: DataFrame, id_col: str) -> tuple[DataFrame, DataFrame | None]:
    """``docs`` with _id, a long in the order of the ids, and the table (_id, _name) that leads back to other ids than integers.

    Other types are sorted by range; the numbers of their rows rise within and across partitions, whatever their count.
    """
    kind = docs.schema[id_col].dataType
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return docs.withColumn("_id", F.col(id_col).cast("long")), None
    names = docs.select(F.col(id_col).alias("_name")).where("_name is not null").distinct()
    names = materialise(names.repartitionByRange("_name").sortWithinPartitions("_name").select("_name", F.monotonically_increasing_id().alias("_id")), "ids")
    return docs.join(names, F.col(id_col) == F.col("_name"), "left").drop("_name"), names


def named_again(out: DataFrame, names: DataFrame | None, id_col: str = "doc_id") -> DataFrame:
    """``out`` with its number column ``id_col`` replaced by the ids that :func:`ordered_ids` numbered."""
    if names is None:
        return out
    rest = [c for c in out.columns if c != id_col]
    return out.join(names, F.col(id_col) == F.col("_id"), "left").select(F.col("_name").alias(id_col), *rest)


def id_spans(ids: np.ndarray) -> dict[int, tuple[int, int]]:
    """Where each id's entries lie in a sorted array."""
    starts = group_starts(ids)
    return dict(zip(ids[starts].tolist(), zip(starts.tolist(), np.append(starts[1:], len(ids)).tolist())))


# ------------------------------------------------------------------------ hashes that occur in two documents


def _repeats(h: np.ndarray, ids: np.ndarray):
    """Sorted distinct (hash, id) pairs and whether each pair's hash has another id."""
    order = np.lexsort((ids, h))
    h, ids = h[order], ids[order]
    fresh = np.concatenate(([True], (h[1:] != h[:-1]) | (ids[1:] != ids[:-1])))
    h, ids = h[fresh], ids[fresh]
    starts = group_starts(h)
    runs = np.diff(np.append(starts, len(h)))
    return h, ids, starts, np.repeat(runs > 1, runs)


def _planes(h: np.ndarray) -> list[np.ndarray]:
    """48-bit hashes as three 16-bit planes."""
    return [(h >> np.uint64(s)).astype(np.uint16) for s in (32, 16, 0)]


def unplane(data: bytes):
    a, b, c, ids = unpack(data, np.uint16, np.uint16, np.uint16, np.int64)
    return (a.astype(np.uint64) << np.uint64(32)) | (b.astype(np.uint64) << np.uint64(16)) | c, ids


def _return(h, ids, parts):
    for b, at in by_bucket(spread(ids, parts), parts):
        at = at[np.lexsort((h[at], ids[at]))]
        yield 1, b, pack(*_planes(h[at]), ids[at])


def _count(pieces_of, parts: int, flush: int):
    def send(held):
        h, ids, starts, multi = _repeats(*(np.concatenate(x) for x in zip(*held)))
        rows = []
        # of the ids that share a hash in this task the smallest two go on, which tell others that it repeats
        second = starts + 1
        second = second[(second < len(h)) & (h[np.minimum(second, len(h) - 1)] == h[second - 1])] if len(h) else second
        out = np.sort(np.concatenate([starts, second]))
        for b, at in by_bucket((h[out] >> np.uint64(17)).astype(np.int64) * parts >> 31, parts):
            rows.append((0, b, pack(*_planes(h[out[at]]), ids[out[at]])))
        rest = multi.copy()
        rest[out] = False
        if rest.any():
            rows += _return(h[rest], ids[rest], parts)
        return arrow_rows(rows) if rows else None

    def run(batches):
        held, count = [], 0
        for b in batches:
            for h, ids in pieces_of(b):
                held.append((h, ids))
                count += len(h)
                if count >= flush:
                    yield send(held)
                    held, count = [], 0
        if count:
            yield send(held)

    return run


def _settle(parts: int):
    def run(pdf):
        if pdf["side"].iloc[0] == 1:
            return pdf[["bucket", "data"]]
        h, ids, _, multi = _repeats(*(np.concatenate(x) for x in zip(*map(unplane, pdf["data"]))))
        return pandas_rows(list(_return(h[multi], ids[multi], parts)))

    return run


def repeated_hashes(docs: DataFrame, pieces_of, parts: int, flush: int) -> DataFrame:
    """(bucket, data): for the ids of each bucket, those of their 48-bit hashes that another id has too (see :func:`unplane`).

    ``pieces_of(batch)`` yields (hashes, ids) of an Arrow batch of ``docs``. It is a test on hashes: it may let too much
    through, never too little. A hash that a third of all documents share reaches its bucket twice per task at most.
    """
    return docs.mapInArrow(_count(pieces_of, parts, flush), SENT).groupBy("side", "bucket").applyInPandas(_settle(parts), "bucket int, data binary")


def known_hashes(blocks):
    """(hashes, id -> range) of the blocks of one bucket, sorted by id and hash."""
    if not len(blocks):
        return np.empty(0, np.uint64), {}
    h, ids = (np.concatenate(x) for x in zip(*map(unplane, blocks)))
    order = np.lexsort((h, ids))
    return h[order], id_spans(ids[order])


# ------------------------------------------------------------------------------------- documents in buckets


def pack_texts(parts: int, first: int | None = None, flush: int = 4 << 20):
    """mapInArrow function of (_id, text bytes): compressed blocks by bucket of the ids, or of the first buckets only; rows
    without an id are dealt evenly."""

    def send(held):
        ids, null, texts = zip(*held)
        ids, null = np.array(ids, np.int64), np.array(null, np.uint8)
        lengths = np.array([len(t) for t in texts], np.int64)
        bucket = np.where(null > 0, np.arange(len(ids)) % parts, spread(ids, parts))
        rows = []
        for b, at in by_bucket(bucket, parts):
            if first is not None and b >= first:
                break
            head = pack(ids[at], null[at], lengths[at])
            body = zstandard.ZstdCompressor(level=3).compress(b"".join(texts[x] for x in at))
            rows.append((0, b, len(head).to_bytes(4, "little") + head + body))
        return arrow_rows(rows)

    def run(batches):
        held, count = [], 0
        for b in batches:
            for i, d in zip(b.column(0), b.column(1)):
                text = b"" if not d.is_valid else bytes(d.as_buffer())
                held.append((i.as_py() or 0, not i.is_valid, text))
                count += len(text) + 64
                if count >= flush:
                    yield send(held)
                    held, count = [], 0
        if held:
            yield send(held)

    return run


def unpack_head(data: bytes):
    n = int.from_bytes(data[:4], "little")
    return unpack(data[4 : 4 + n], np.int64, np.uint8, np.int64)[:2]


def unpack_texts(data: bytes):
    """(ids, is the id null, bounds, bytes) of a block."""
    n = int.from_bytes(data[:4], "little")
    ids, null, lengths = unpack(data[4 : 4 + n], np.int64, np.uint8, np.int64)
    body = zstandard.ZstdDecompressor().decompress(data[4 + n :])
    return ids, null, np.concatenate(([0], np.cumsum(lengths))), body


RANK = 40  #: places are below 2**40; the rank of a text among those of its id stands above


def text_ranks(blocks):
    """A function (id, text) -> which of the different texts of its id it is, times 2**RANK, over the blocks of one bucket.

    Rows of one id share a bucket, so every group function that sees the bucket gives the same ranks.
    """
    heads = [unpack_head(d) for d in blocks]
    ids = np.concatenate([i[null == 0] for i, null in heads]) if heads else np.empty(0, np.int64)
    seen, times = np.unique(ids, return_counts=True)
    twice = set(seen[times > 1].tolist())
    texts: dict[int, set] = {}
    for d in blocks if twice else ():
        own, null, at, body = unpack_texts(d)
        for x in range(len(own)):
            if not null[x] and int(own[x]) in twice:
                texts.setdefault(int(own[x]), set()).add(body[at[x] : at[x + 1]])
    rank = {i: {t: k << RANK for k, t in enumerate(sorted(ts))} for i, ts in texts.items()}
    return lambda i, text: rank[i][text] if i in rank else 0


def in_buckets(docs: DataFrame, parts: int, extra: DataFrame, first: int | None = None) -> DataFrame:
    """Texts of ``docs`` (_id, binary) as side 0 and ``extra`` (bucket, data) as side 1, to be grouped by bucket."""
    texts = docs.mapInArrow(pack_texts(parts, first), SENT)
    extra = extra if first is None else extra.where(F.col("bucket") < first)
    return texts.unionAll(extra.select(F.lit(1).alias("side"), "bucket", "data"))
