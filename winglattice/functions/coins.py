"""Coins: whether an edge exists in a trial is a pure function of (seed text, trial, edge), never a stored random number.

All methods that use one seed see the same worlds, and a task that runs again sees its world again.
``portable`` coins exist in DuckDB too; ``fast`` ones chain 64-bit hashes and have a numpy twin.
"""

from __future__ import annotations

import zlib

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

COINS = ("portable", "fast")


def _seed_number(seed: str) -> int:
    return zlib.crc32(str(seed).encode())


def coin(seed: str, trial: Column, l: Column, r: Column, kind: str = "portable") -> Column:
    """48 uniform bits as a bigint; the edge exists where they are below its threshold."""
    if kind == "portable":
        text = F.concat_ws("|", F.lit(str(seed)), trial.cast("string"), l.cast("string"), r.cast("string"))
        return F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("long")
    if kind == "fast":
        return F.shiftrightunsigned(F.xxhash64(F.lit(_seed_number(seed)).cast("long"), trial.cast("long"), l, r), 16)
    raise ValueError(f"coin must be one of {COINS}, not {kind!r}")


def present(seed: str, kind: str = "portable") -> Column:
    return coin(seed, F.col("trial"), F.col("l"), F.col("r"), kind) < F.col("p_thr")


def trial_table(spark, n_trials: int, first: int = 0) -> DataFrame:
    return spark.range(first, first + n_trials).withColumnRenamed("id", "trial")


def flip(edges: DataFrame, trials, seed: str = "42", kind: str = "portable") -> DataFrame:
    """Edges of every trial's world. ``trials`` is a count, or a table of open trial numbers: eight bytes a trial, broadcast
    because their number is the caller's, not the data's."""
    if isinstance(trials, int):
        if trials < 1:
            raise ValueError(f"n_trials must be 1 or more, not {trials}")
        rows = edges.withColumn("trial", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(trials - 1).cast("long"))))
    else:
        rows = edges.crossJoin(F.broadcast(trials))
    return rows.where(present(seed, kind))


_P1, _P2, _P3, _P4, _P5 = 0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5


def _hash_long(x: np.ndarray, seed: np.ndarray) -> np.ndarray:
    u = np.uint64
    rotl = lambda v, n: (v << u(n)) | (v >> u(64 - n))
    h = seed + u(_P5) + u(8)
    h = h ^ (rotl(x * u(_P2), 31) * u(_P1))
    h = rotl(h, 27) * u(_P1) + u(_P4)
    h ^= h >> u(33)
    h *= u(_P2)
    h ^= h >> u(29)
    h *= u(_P3)
    return h ^ (h >> u(32))


def fast_coins(seed: str, trial: int, l: np.ndarray, r: np.ndarray) -> np.ndarray:
    """numpy twin of the fast coin."""
    with np.errstate(over="ignore"):
        h = _hash_long(np.array([_seed_number(seed)], np.uint64), np.array([42], np.uint64))
        h = _hash_long(np.array([trial], np.uint64), h)
        h = _hash_long(l.view(np.uint64), np.broadcast_to(h, l.shape))
        h = _hash_long(r.view(np.uint64), h)
    return (h >> np.uint64(16)).astype(np.int64)


def draw_numbers(stream: str, trials: np.ndarray, items: np.ndarray) -> np.ndarray:
    """48 uniform bits for every (trial, item), a pure function of the stream's name and both numbers."""
    with np.errstate(over="ignore"):
        h = _hash_long(np.array([_seed_number(stream)], np.uint64), np.array([42], np.uint64))
        h = _hash_long(trials.view(np.uint64), np.broadcast_to(h, trials.shape))
        h = _hash_long(np.broadcast_to(items.view(np.uint64), (len(trials), len(items))), h[:, None])
    return (h >> np.uint64(16)).astype(np.int64)
