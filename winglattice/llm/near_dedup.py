"""SimHash near-dedup at a similarity: texts whose five-word shingle sets have a Jaccard similarity of 0.8 or more are linked.

1. ``signatures``: lower-cased words make shingles; 64-bit shingle hashes make a set, whose bit majorities are its SimHash
   fingerprint. Texts of equal sets are one class from here on, so copies never multiply.
2. Two sets of similarity 0.8 differ in 9.7 of 64 bits on average, with a deviation of 2.9: :func:`radius` bits hold all but
   one in a million of them. No segment of a fingerprint stays equal at such a distance, so segments can't be the join key as they
   are in ``simhash_dedup.near_edges``; minima over the set make the keys here. A pair of similarity s is missed by all
   keys with probability (1 - s^5)^32: 3e-6 at 0.8, less above.
3. Classes that share a key must keep to the pigeonring's chain budgets from some start, then pass the Hamming test.
4. Every class is first tested against two hubs of each of its keys; the classes that stay apart are then tested against
   every class of another component that shares a key. A dense group so costs a few tests a member, never all pairs. Before the
   second round, hashes that one set alone has bound what it can share: a set with over a fifth of such hashes has no partner.
   A pair's common hashes are bounded too, by the smaller of both sets' counts in each of 256 ranges (:func:`sketch`). Both
   bounds are never below the truth, so they lose no link; above about a thousand words the second one prunes little.
5. The last test is exact: it counts the common hashes of both whole sets. Two different shingles meet with probability 2^-64.

Defined results: null and empty texts are one class; a text under five words is one shingle; a row without an id stays.
"""

from __future__ import annotations

import functools

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BLOCK, NON_SPACE, Words, blocks, drop_materialised, materialise, mix, salted_join, windows
from .components import connected_components
from .simhash_dedup import BITS, chain_found

SHINGLE = 5
SIMILARITY = 0.8
BANDS = 32
ROWS = 5
_rng = np.random.default_rng(20)
_FACTORS = _rng.integers(0, 1 << 32, BANDS * ROWS, np.uint32) | np.uint32(1)
_MASKS = _rng.integers(0, 1 << 32, BANDS * ROWS, np.uint32)
_BAND_FACTORS = _rng.integers(0, 1 << 63, ROWS, np.uint64) | np.uint64(1)


def shingle_sets(buf: np.ndarray, bounds: np.ndarray, shingle: int = SHINGLE):
    """The sorted distinct shingle hashes of each text of a block."""
    words = Words(buf, bounds, NON_SPACE, lower=True)
    long = windows(words.hash, shingle)
    for s, e in zip(words.first[:-1].tolist(), words.first[1:].tolist()):
        if e - s >= shingle:
            yield np.unique(long[s : e - shingle + 1])
        elif e > s:
            yield windows(words.hash[s:e], e - s) ^ mix(np.array([e - s], np.uint64))
        else:
            yield np.empty(0, np.uint64)


def class_of(hashes: np.ndarray) -> int:
    """A name for a set: equal sets have equal names."""
    import xxhash

    return int(np.uint64(xxhash.xxh3_64_intdigest(hashes.tobytes())).view(np.int64)) if len(hashes) else 0


def band_keys(hashes: np.ndarray, chunk: int = 256) -> np.ndarray:
    low = np.full(BANDS * ROWS, 0xFFFFFFFF, np.uint32)
    half = (hashes >> np.uint64(32)).astype(np.uint32)
    for at in range(0, len(half), chunk):
        part = half[at : at + chunk, None] ^ _MASKS
        part *= _FACTORS
        np.minimum(low, part.min(0), out=low)
    return mix((low.reshape(BANDS, ROWS).astype(np.uint64) * _BAND_FACTORS).sum(1, dtype=np.uint64)).view(np.int64)


def majority(hashes: np.ndarray, chunk: int = 1 << 15) -> int:
    """The SimHash fingerprint of a set: a bit is 1 if it is set in over half the hashes."""
    ones = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), chunk):
        ones += np.unpackbits(hashes[at : at + chunk].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(hashes), bitorder="little").view(np.int64)[0])


RANGES = 256  #: of hash values that a sketch counts
WIDTH = 4  #: largest count of a range that it holds; the rest is in its overflow


def sketch(hashes: np.ndarray) -> tuple[np.ndarray, int]:
    """Counts of the ranges in unary, as 16 words, and what is above WIDTH: two sets have in common no more hashes than the set
    bits of both words ANDed and the smaller overflow."""
    counts = np.bincount((hashes >> np.uint64(56)).astype(np.int64), minlength=RANGES)
    held = counts[:, None] > np.arange(WIDTH)
    return np.packbits(held.ravel(), bitorder="little").view(np.int64), int(len(hashes) - held.sum())


def bit_difference(a: int, b: int, common: int) -> float:
    """Probability that a fingerprint bit differs between sets of a and b hashes with ``common`` ones in both."""
    from math import comb

    def tail(n, least):
        return sum(comb(n, k) for k in range(max(0, least), n + 1)) / 2**n

    p = 0.0
    for k in range(common + 1):
        x, y = tail(a - common, a // 2 + 1 - k), tail(b - common, b // 2 + 1 - k)
        p += comb(common, k) / 2**common * (x + y - 2 * x * y)
    return p


@functools.cache
def radius(similarity: float, deviations: float = 5.0) -> int:
    """Bits within which sets of that similarity lie, by the worst pair of set sizes up to 40 (larger sets differ less)."""
    worst = 0.0
    for a in range(1, 41):
        for b in range(a, 41):
            common = int(np.ceil(similarity * (a + b) / (1 + similarity) - 1e-9))
            if common <= a:
                worst = max(worst, bit_difference(a, b, common))
    return min(BITS, int(np.ceil(BITS * worst + deviations * np.sqrt(BITS * worst * (1 - worst)))))


def _map_sets(docs: DataFrame, columns, schema: str, make):
    """``docs`` with text last -> the other columns and what ``make`` gives for each text's set."""

    def run(batches):
        import pyarrow as pa

        for b in batches:
            at = b.num_columns - 1
            for i, j, buf, bounds in blocks(b, at, BLOCK):
                made = make(list(shingle_sets(buf, bounds)))
                arrays = [b.column(k).slice(i, j - i) for k in range(at)] + made
                yield pa.RecordBatch.from_arrays(arrays, names)

    names = [c.split(" ")[0] for c in schema.split(", ")]
    return docs.select(*columns).mapInArrow(run, schema)


def signatures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, digest, cls, n, fp, keys): one row per input row; digest tells rows of one id apart."""

    def make(sets):
        import pyarrow as pa

        return [pa.array([class_of(s) for s in sets], pa.int64()), pa.array([len(s) for s in sets], pa.int32()), pa.array([majority(s) for s in sets], pa.int64()), pa.array([band_keys(s) if len(s) else [] for s in sets], pa.list_(pa.int64()))]

    kind = docs.schema[id_col].dataType.simpleString()
    columns = [F.col(id_col).alias("doc_id"), F.xxhash64(text_col).alias("digest"), F.col(text_col).alias("text")]
    return _map_sets(docs, columns, f"doc_id {kind}, digest bigint, cls bigint, n int, fp bigint, keys array<bigint>", make)


def _sets(docs: DataFrame, text_col: str) -> DataFrame:
    def make(sets):
        import pyarrow as pa

        return [pa.array([class_of(s) for s in sets], pa.int64()), pa.array([s.tobytes() for s in sets], pa.binary())]

    return _map_sets(docs, [F.col(text_col).alias("text")], "cls bigint, hashes binary", make)


def _similar(pairs: DataFrame, sets: DataFrame, similarity: float) -> DataFrame:
    """Those of the pairs (a, b) whose sets are similar enough."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            keep = []
            for x, y in zip(batch.column(2), batch.column(3)):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                both = np.sort(np.concatenate([x, y]), kind="stable")
                common = int((both[1:] == both[:-1]).sum())
                keep.append(common >= similarity * (len(x) + len(y) - common))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    left = sets.select(F.col("cls").alias("a"), F.col("hashes").alias("x"))
    right = sets.select(F.col("cls").alias("b"), F.col("hashes").alias("y"))
    return pairs.select("a", "b").join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(run, "a bigint, b bigint")


def _fits(x, y, similarity: float, segments: int = 8):
    """Do sizes and fingerprints leave a pair of (cls, n, fp) a chance? Chain budgets first, then the whole distance."""
    bits = radius(similarity)
    differ = x["fp"].bitwiseXOR(y["fp"])
    sizes = F.least(x["n"], y["n"]) >= F.lit(similarity) * F.greatest(x["n"], y["n"])
    return sizes & chain_found(differ, segments, bits) & (F.bit_count(differ) <= bits)


def _pairs(rows: DataFrame, x, y, similarity: float) -> DataFrame:
    return rows.where(x["cls"] != y["cls"]).where(_fits(x, y, similarity)).select(F.least(x["cls"], y["cls"]).alias("a"), F.greatest(x["cls"], y["cls"]).alias("b")).distinct()


def _own_hashes(sets: DataFrame) -> DataFrame:
    """(cls, own): how many of a set's hashes no other of the sets has."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            sizes = [len(x.as_buffer()) // 8 for x in batch.column(1)]
            flat = np.concatenate([np.frombuffer(x.as_buffer(), np.int64) for x in batch.column(1)]) if sizes else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(batch.column(0).to_numpy(zero_copy_only=False), sizes)), pa.array(flat)], ["cls", "h"])

    each = sets.select("cls", "hashes").mapInArrow(run, "cls bigint, h bigint")
    alone = each.groupBy("h").agg(F.count(F.lit(1)).alias("c"), F.min("cls").alias("cls")).where("c = 1")
    return alone.groupBy("cls").agg(F.count(F.lit(1)).alias("own"))


def _sketches(sets: DataFrame) -> DataFrame:
    """(cls, held, over): the sketch of each set."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            made = [sketch(np.frombuffer(x.as_buffer(), np.uint64)) for x in batch.column(1)]
            held = pa.array([x for x, _ in made], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column(0), held, pa.array([x for _, x in made], pa.int32())], ["cls", "held", "over"])

    return sets.select("cls", "hashes").mapInArrow(run, "cls bigint, held array<bigint>, over int")


def similar_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = SIMILARITY) -> DataFrame:
    """One row per input row: doc_id, digest, component_id (smallest id that links reach)."""
    rows = materialise(signatures(docs, id_col, text_col), "near")
    classes = rows.select("cls", "n", "fp", "keys").dropDuplicates(["cls"])
    keyed = classes.select(F.struct("cls", "n", "fp").alias("one"), F.posexplode("keys").alias("band", "key")).select("one", F.xxhash64("band", "key").alias("key"))
    both = keyed.groupBy("key").agg(F.min("one.cls").alias("lo"), F.max("one.cls").alias("hi")).where("lo <> hi")
    shared = materialise(keyed.join(both, "key", "left_semi"), "near-keys")
    sets = _sets(docs, text_col).join(shared.select("one.cls").distinct(), "cls").groupBy("cls").agg(F.first("hashes").alias("hashes"))
    sets = materialise(sets, "near-sets")

    hubs = shared.groupBy("key").agg(F.min("one").alias("lo"), F.max("one").alias("hi"))
    hubs = shared.join(hubs, "key").select("one", F.explode(F.array("lo", "hi")).alias("hub"))
    tested = materialise(_pairs(hubs, F.col("one"), F.col("hub"), similarity), "near-hubs")
    edges = materialise(_similar(tested, sets, similarity), "near-edges")
    comps = materialise(connected_components(edges), "near-comps")

    named = shared.join(comps, F.col("one.cls") == F.col("node"), "left").select("key", "one", F.coalesce("comp", "one.cls").alias("comp"))
    apart = named.groupBy("key").agg(F.min("comp").alias("c1"), F.max("comp").alias("c2")).where("c1 <> c2").select("key")
    named = materialise(named.join(apart, "key", "left_semi"), "near-apart")
    # a set with more hashes of its own than the similarity leaves has no partner; the others' bounds count for each pair
    open_sets = materialise(sets.join(named.select("one.cls").distinct(), "cls", "left_semi"), "near-open")
    own = materialise(_sketches(open_sets).join(_own_hashes(open_sets), "cls", "left"), "near-own")
    left = named.join(own, F.col("one.cls") == F.col("cls")).select("key", "one", "comp", (F.col("one.n") - F.coalesce("own", F.lit(0))).alias("most"), "held", "over")
    left = left.where(F.col("most") >= F.lit(similarity) * F.col("one.n"))
    other = left.select("key", F.col("one").alias("two"), F.col("comp").alias("comp2"), F.col("most").alias("most2"), F.col("held").alias("held2"), F.col("over").alias("over2"))
    enough = lambda common: common >= F.lit(similarity) * (F.col("one.n") + F.col("two.n") - common)
    both_hold = functools.reduce(lambda a, b: a + b, [F.bit_count(F.col("held")[i].bitwiseAND(F.col("held2")[i])) for i in range(RANGES * WIDTH // 64)])
    able = enough(F.least("most", "most2")) & enough(both_hold + F.least("over", "over2"))
    rest = _pairs(left.join(other, "key").where("comp < comp2").where(able), F.col("one"), F.col("two"), similarity).join(tested, ["a", "b"], "left_anti")
    whole = materialise(connected_components(edges.unionAll(_similar(rest, sets, similarity))), "near-all")
    for t in (shared, sets, tested, edges, comps, named, open_sets, own):
        drop_materialised(t)

    classes = rows.groupBy("cls").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("size"))
    named = materialise(classes.join(whole.withColumnRenamed("node", "cls"), "cls", "left").select("cls", "rep", "size", "comp"), "near-named")
    linked = named.where("comp IS NOT NULL")
    smallest = materialise(linked.groupBy("comp").agg(F.min("rep").alias("component_id"), F.count(F.lit(1)).alias("members")), "near-smallest")
    alone = named.where("comp IS NULL").select("cls", "size", F.col("rep").alias("component_id"))
    by_class = salted_join(linked, smallest, ["comp"], "members").select("cls", "size", "component_id").unionAll(alone)
    by_class = materialise(by_class, "near-classes")
    for t in (whole, named, smallest):
        drop_materialised(t)
    return salted_join(rows.select("doc_id", "digest", "cls"), by_class, ["cls"], "size").select("doc_id", "digest", "component_id")


def drop_similar(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = SIMILARITY) -> DataFrame:
    """One row of each component stays, the one with the smallest id. Rows without an id stay; so do rows that repeat it."""
    gone = similar_components(docs, id_col, text_col, similarity).where("doc_id <> component_id")
    gone = gone.select(F.col("doc_id").alias("_wl_id"), F.col("digest").alias("_wl_digest")).distinct()
    return docs.join(gone, (F.col(id_col) == F.col("_wl_id")) & (F.xxhash64(text_col) == F.col("_wl_digest")), "left_anti")
