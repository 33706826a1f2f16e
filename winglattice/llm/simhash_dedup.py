"""SimHash near-dedup with a pigeonring filter.

1. ``fingerprints``: each text becomes 64 bits, the majority of the XXH64 bits of its word shingles.
2. Distinct fingerprints are cut into ``m`` segments on a ring. If two differ in at most t bits, some start on the ring
   exists from which every chain of l consecutive segments holds at most floor(l t / m) differing bits. The chains whose
   budget is zero must agree exactly, and of the next ones, whose budget is one, all segments but one must: those
   segments are the join key, one key per start and per segment left out (24 keys of 32 bits at m = 8, t = 3).
3. Pairs that share a key must pass every chain budget from that start, then the full Hamming test.
4. A key shared by many different fingerprints is compared in blocks that yield a spanning forest, never all pairs.
5. Components join the classes of equal fingerprints.

Equal texts collapse before step 2, so copies never multiply. Defined results: null and empty texts have fingerprint
zero; a row with a null id gets the component of its fingerprint, where null ids don't count as smallest.
"""

from __future__ import annotations

import functools

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import drop_materialised, materialise, salted_join, table
from .components import connected_components

BITS = 64
HEAVY_KEY = 512  #: fingerprints in one key above which blocks are compared
BLOCK = 1024


def _fingerprint(text: bytes, k: int, seed: int, chunk: int = 1 << 15) -> int:
    import xxhash

    words = text.lower().split()  # bytes.lower and bytes.split know ASCII only, as the contract asks
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    joined = b" ".join(words)
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    ends = np.cumsum(lengths + 1) - 1
    starts = (ends - lengths).tolist()
    n = max(1, len(words) - k + 1)
    ends = ends[len(words) - n :].tolist()
    ones = np.zeros(BITS, np.int64)
    for at in range(0, n, chunk):
        to = min(n, at + chunk)
        h = np.array([digest(joined[s:e], seed) for s, e in zip(starts[at:to], ends[at:to])], np.uint64)
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(ones * 2 > n, bitorder="little").view(np.int64)[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, fp): the 64-bit SimHash of each row's text as a signed long."""

    def run(batches):
        import pyarrow as pa

        for b in batches:
            fp = [0 if t is None else _fingerprint(t.encode(), shingle, seed) for t in map(lambda x: x.as_py(), b.column(1))]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fp, pa.int64())], ["doc_id", "fp"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, f"doc_id {kind}, fp bigint")


def chain_budgets(m: int, t: int) -> list[int]:
    """Most differing bits that a chain of 1..m consecutive segments may hold."""
    return [length * t // m for length in range(1, m + 1)]


def key_plan(m: int, t: int) -> list[tuple[int, list[int]]]:
    """(start, segments that must agree) of every key."""
    budgets = chain_budgets(m, t)
    zero = sum(b == 0 for b in budgets)
    one = sum(b <= 1 for b in budgets)
    plan = []
    for s in range(m):
        fixed = list(range(zero))
        choices = [fixed + [x for x in range(zero, one) if x != out] for out in range(zero, one)] or [fixed]
        plan += [(s, [(s + x) % m for x in c]) for c in choices]
    return plan


def _segment(fp: Column, i: int, m: int) -> tuple[Column, int]:
    lo, hi = i * BITS // m, (i + 1) * BITS // m
    return F.shiftrightunsigned(fp, lo).bitwiseAND(F.lit((1 << (hi - lo)) - 1)), hi - lo


def _keys(fp: Column, m: int, t: int) -> Column:
    out = []
    for tag, (start, segments) in enumerate(key_plan(m, t)):
        value = F.lit(0).cast("long")
        for s in segments:
            part, width = _segment(fp, s, m)
            value = F.shiftleft(value, width).bitwiseOR(part)
        out.append(F.struct(F.lit(tag).alias("tag"), F.lit(start).alias("start"), value.alias("value")))
    return F.array(*out)


def _chain_ok(x: Column, start: Column, m: int, t: int) -> Column:
    """Do the differing bits in ``x`` keep to every chain budget from ``start``?"""
    counts = [F.bit_count(_segment(x, i, m)[0]) for i in range(m)]
    branches = None
    for s in range(m):
        run, ok = F.lit(0), F.lit(True)
        for i, b in enumerate(chain_budgets(m, t)):
            run = run + counts[(s + i) % m]
            ok = ok & (run <= b)
        branches = F.when(start == s, ok) if branches is None else branches.when(start == s, ok)
    return branches


def _chain_mask(start: int, length: int, m: int) -> int:
    """The bits of a chain of segments on the ring, as a signed long."""
    mask = 0
    for i in range(start, start + length):
        lo, hi = i % m * BITS // m, (i % m + 1) * BITS // m
        mask |= (1 << hi) - (1 << lo)
    return mask - (mask >> 63 << 64)


def chain_found(x: Column, m: int, t: int) -> Column:
    """Does some start on the ring keep to every chain budget? It does for any x of at most t bits; the whole ring, which is
    the Hamming test, is left to the caller."""
    budgets = chain_budgets(m, t)
    chain = lambda s, n: F.bit_count(x.bitwiseAND(F.lit(_chain_mask(s, n, m)))) <= budgets[n - 1]
    return functools.reduce(lambda a, b: a | b, [functools.reduce(lambda a, b: a & b, [chain(s, n) for n in range(1, m)]) for s in range(m)])


def _forest(pdf, t: int):
    """Edges of a spanning forest of the pairs within t bits, in or across the blocks of one group."""
    import pandas as pd

    i, j = int(pdf["i"].iloc[0]), int(pdf["j"].iloc[0])
    left = pdf.loc[pdf["block"] == i, "fp"].to_numpy(np.int64)
    right = left if i == j else pdf.loc[pdf["block"] == j, "fp"].to_numpy(np.int64)
    nodes = np.unique(np.concatenate([left, right]))
    parent = np.arange(len(nodes))

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    a, b = [], []
    at_right = np.searchsorted(nodes, right)
    for x in left:
        near = np.flatnonzero(np.bitwise_count((right ^ x).view(np.uint64)) <= t)
        p = int(np.searchsorted(nodes, x))
        for q in at_right[near]:
            rp, rq = find(p), find(int(q))
            if rp != rq:
                parent[rq] = rp
                a.append(int(x))
                b.append(int(nodes[q]))
    return pd.DataFrame({"a": np.array(a, np.int64), "b": np.array(b, np.int64)})


def near_edges(fps: DataFrame, max_bits: int = 3, segments: int = 8, heavy: int = HEAVY_KEY) -> DataFrame:
    """(a, b) edges over distinct fingerprints whose components are those of all pairs within ``max_bits``."""
    keyed = fps.select("fp", F.explode(_keys(F.col("fp"), segments, max_bits)).alias("k")).select("fp", "k.*")
    sizes = keyed.groupBy("tag", "value").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    shared = materialise(keyed.join(sizes, ["tag", "value"]), "simhash-keys")
    light = shared.where(F.col("size") <= heavy).select("tag", "value", "start", "fp")
    x = F.col("fp").bitwiseXOR(F.col("other"))
    pairs = (
        light.join(light.select("tag", "value", F.col("fp").alias("other")), ["tag", "value"])
        .where("fp < other")
        .where(_chain_ok(x, F.col("start"), segments, max_bits))
        .where(F.bit_count(x) <= max_bits)
        .select(F.col("fp").alias("a"), F.col("other").alias("b"))
    )
    blocks = F.ceil(F.col("size") / BLOCK)
    crowd = (
        shared.where(F.col("size") > heavy)
        .withColumn("n", blocks.cast("int"))
        .withColumn("block", F.pmod(F.xxhash64("fp"), F.col("n")).cast("int"))
        .withColumn("partner", F.explode(F.sequence(F.lit(0), F.col("n") - 1)))
        .select("tag", "value", "fp", "block", F.least("block", "partner").alias("i"), F.greatest("block", "partner").alias("j"))
    )
    forest = crowd.groupBy("tag", "value", "i", "j").applyInPandas(lambda pdf: _forest(pdf, max_bits), "a bigint, b bigint")
    return pairs.unionAll(forest).distinct()


def near_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_bits: int = 3, segments: int = 8, heavy: int = HEAVY_KEY, **kind) -> DataFrame:
    """One row per input row: doc_id, fp, component_id (smallest id that links reach)."""
    rows = materialise(fingerprints(docs, id_col, text_col, **kind), "simhash")
    classes = rows.groupBy("fp").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("size"))
    comps = connected_components(near_edges(classes.select("fp"), max_bits, segments, heavy))
    named = materialise(classes.join(comps.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "rep", "size", "comp"), "simhash-named")
    linked = named.where("comp IS NOT NULL")
    smallest = materialise(linked.groupBy("comp").agg(F.min("rep").alias("component_id"), F.count(F.lit(1)).alias("members")), "simhash-smallest")
    alone = named.where("comp IS NULL").select("fp", F.col("rep").alias("component_id"), "size")
    by_class = salted_join(linked, smallest, ["comp"], "members").select("fp", "component_id", "size").unionAll(alone)
    by_class = materialise(by_class, "simhash-classes")
    for t in (named, smallest):
        drop_materialised(t)
    return salted_join(rows, by_class, ["fp"], "size").select("doc_id", "fp", "component_id")


def drop_near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **kind) -> DataFrame:
    """One row of each component stays, the one with the smallest id. Rows without an id stay; so do rows that repeat it."""
    row = F.struct(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("digest"))  # tells rows of one id apart
    rows = docs.select(F.when(F.col(id_col).isNotNull(), row).alias("row"), F.col(text_col).alias("text"))
    gone = near_components(rows, "row", "text", **kind).where("doc_id.id <> component_id.id").select(F.col("doc_id.id").alias("_wl_id"), F.col("doc_id.digest").alias("_wl_digest"))
    return docs.join(gone.distinct(), (F.col(id_col) == F.col("_wl_id")) & (F.xxhash64(text_col) == F.col("_wl_digest")), "left_anti")


def op3_simhash_pigeonring(spark, sf_dir: str) -> DataFrame:
    out = near_components(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
