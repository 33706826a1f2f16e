"""Quality classifier: regularised quadratic discriminant over transformed statistics of each text.

One pass measures every text (byte and word counts only; ids, labels, language and source never enter). Per-class counts,
sums and cross products of the labelled rows are added up in Spark, so fitting uses all of them and the driver sees two
small matrices. Each class covariance is shrunk towards the pooled one and towards a scaled identity; its Cholesky factor
is computed once and travels with the broadcast model. A score is the logistic of the difference of the two Mahalanobis
log densities plus the log prior odds.

Defined results: null and empty texts get the features of an empty text and a score; labels without a row or rows without
a label are left out of fitting; with fewer than two rows of some class every score is the share of label 1 (0.5 if none).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BLOCK, NON_SPACE, Words, blocks, table

FEATURES = [
    "log_words", "word_length", "word_length_spread", "upper", "symbols", "shouting", "digits", "repeated_word",
    "repeated_pair", "distinct_words", "top_word", "sentence_ends", "lines", "bars", "short_words", "unlike_letters",
]
_CLASSES = np.zeros((6, 256), bool)  # upper, letters, digits, symbols, '!', '|'
_CLASSES[0, 0x41:0x5B] = True
_CLASSES[1, [*range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
_CLASSES[2, 0x30:0x3A] = True
_CLASSES[3, [b for b in range(0x21, 0x7F) if not chr(b).isalnum() and chr(b) not in ".,"]] = True
_CLASSES[4, ord("!")] = True
_CLASSES[5, ord("|")] = True


def _log_share(part, whole, floor: float = 2e-3):
    return np.log(floor + part / np.maximum(whole, 1))


def measure(buf: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Feature rows of the texts that lie back to back in ``buf``."""
    n_docs = len(bounds) - 1
    w = Words(buf, bounds, NON_SPACE)

    def per_text(mask_or_values, at):
        total = np.zeros(len(mask_or_values) + 1, np.float64)
        np.cumsum(mask_or_values, out=total[1:])
        return total[at[1:]] - total[at[:-1]]

    size = np.diff(bounds).astype(np.float64)
    words = np.diff(w.first).astype(np.float64)
    upper, letters, digits, symbols, shouts, bars = (per_text(c[buf], bounds) for c in _CLASSES)
    lines = per_text(buf == 10, bounds)
    length = (w.end - w.start).astype(np.float64)
    mean = per_text(length, w.first) / np.maximum(words, 1)
    spread = np.sqrt(np.maximum(0, per_text(length * length, w.first) / np.maximum(words, 1) - mean**2))
    same = np.zeros(len(w.hash), bool)
    if len(same) > 1:
        same[1:] = (w.hash[1:] == w.hash[:-1]) & (w.doc[1:] == w.doc[:-1])
    near = np.zeros(len(w.hash), bool)
    if len(near) > 2:
        near[2:] = (w.hash[2:] == w.hash[:-2]) & (w.doc[2:] == w.doc[:-2]) & ~same[2:]
    order = np.lexsort((w.hash, w.doc))
    h, d = w.hash[order], w.doc[order]
    fresh = np.ones(len(h), bool)
    fresh[1:] = (h[1:] != h[:-1]) | (d[1:] != d[:-1])
    starts = np.flatnonzero(fresh)
    runs = np.diff(np.append(starts, len(h)))
    distinct = np.bincount(d[starts], minlength=n_docs).astype(np.float64)
    top = np.zeros(n_docs)
    np.maximum.at(top, d[starts], runs)
    ends = (buf[w.end - 1] == ord(".")) if len(w.end) else np.empty(0, bool)
    n = np.maximum(words, 1)
    out = np.stack(
        [
            np.log1p(words),
            np.log1p(mean),
            np.log1p(spread),
            _log_share(upper, letters),
            _log_share(symbols, size),
            _log_share(shouts, size),
            _log_share(digits, size),
            _log_share(per_text(same, w.first), words),
            _log_share(per_text(near, w.first), words),
            np.log((1 + distinct) / (1 + n)) + 0.12 * np.log1p(words),  # distinct words thin out as texts grow
            np.log((1 + top) / (1 + n)),
            _log_share(per_text(ends, w.first), words, 1e-2),
            _log_share(lines, words),
            _log_share(bars, size),
            _log_share(per_text(length <= 2, w.first), words, 1e-2),
            _log_share(size - letters, size, 1e-2),
        ],
        axis=1,
    )
    return np.where(words[:, None] > 0, out, -6.0)


@dataclass
class Model:
    means: np.ndarray
    factors: np.ndarray  #: inverse Cholesky factors of the two covariances
    log_dets: np.ndarray
    prior: float  #: log odds of label 1

    def scores(self, x: np.ndarray) -> np.ndarray:
        if self.factors is None:
            return np.full(len(x), 1 / (1 + np.exp(-self.prior)))
        density = []
        for c in (0, 1):
            z = (x - self.means[c]) @ self.factors[c].T
            density.append(-0.5 * ((z * z).sum(1) + self.log_dets[c]))
        odds = np.clip(density[1] - density[0] + self.prior, -500, 500)
        return 1 / (1 + np.exp(-odds))


def fit(counts, sums, squares, shrink_pooled: float = 0.5, shrink_identity: float = 0.1) -> Model:
    """Fit from per-class sufficient statistics."""
    counts = np.asarray(counts, float)
    if counts.min() < 2:
        share = counts[1] / counts.sum() if counts.sum() else 0.5
        share = min(max(share, 1e-6), 1 - 1e-6)
        return Model(None, None, None, float(np.log(share / (1 - share))))
    means = sums / counts[:, None]
    cov = [squares[c] / counts[c] - np.outer(means[c], means[c]) for c in (0, 1)]
    pooled = (counts[0] * cov[0] + counts[1] * cov[1]) / counts.sum()
    scale = np.diag(np.maximum(np.diag(pooled), 1e-4))
    factors, log_dets = [], []
    for c in (0, 1):
        s = (1 - shrink_pooled - shrink_identity) * cov[c] + shrink_pooled * pooled + shrink_identity * scale
        low = np.linalg.cholesky(s + 1e-9 * np.eye(len(s)))
        factors.append(np.linalg.inv(low))
        log_dets.append(2 * np.log(np.diag(low)).sum())
    return Model(means, np.array(factors), np.array(log_dets), float(np.log(counts[1] / counts[0])))


def features(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block: int = 1 << 20) -> DataFrame:
    """(doc_id, x): feature vectors, one per row."""

    def run(batches):
        import pyarrow as pa

        for b in batches:
            rows = [measure(buf, bounds) for _, _, buf, bounds in blocks(b, 1, block)]
            x = np.concatenate(rows) if rows else np.empty((0, len(FEATURES)))
            flat = pa.ListArray.from_arrays(np.arange(len(x) + 1, dtype=np.int32) * len(FEATURES), pa.array(x.ravel()))
            yield pa.RecordBatch.from_arrays([b.column(0), flat], ["doc_id", "x"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, f"doc_id {kind}, x array<double>")


def held_out(id_col: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def _statistics(batches):
    """Counts, sums and cross products of each class in one task: two rows at most."""
    import pyarrow as pa

    p = len(FEATURES)
    total = np.zeros((2, 1 + p + p * p))
    for b in batches:
        x = b.column(0).flatten().to_numpy(zero_copy_only=False).reshape(-1, p)
        y = b.column(1).to_numpy(zero_copy_only=False)
        for c in (0, 1):
            xc = x[y == c]
            total[c] += np.concatenate([[len(xc)], xc.sum(0), (xc.T @ xc).ravel()])
    kind = pa.list_(pa.float64())
    yield pa.RecordBatch.from_arrays([pa.array([0, 1], pa.int32()), pa.array(list(total), kind)], ["quality", "s"])


def train(feats: DataFrame, labels: DataFrame, label_col: str = "quality", **kind) -> Model:
    """Fit on every labelled row that isn't held out."""
    y = labels.where(F.col(label_col).isin(0, 1) & ~held_out()).select("doc_id", F.col(label_col).cast("int").alias("_y"))
    parts = feats.join(y, "doc_id").select("x", "_y").mapInArrow(_statistics, "quality int, s array<double>")
    p = len(FEATURES)
    width = 1 + p + p * p
    added = parts.groupBy("quality").agg(F.array(*[F.sum(F.col("s")[i]) for i in range(width)]).alias("s")).collect()  # two rows
    s = np.zeros((2, width))
    for r in added:
        s[r["quality"]] = r["s"]
    return fit(s[:, 0], s[:, 1 : p + 1], s[:, p + 1 :].reshape(2, p, p), **kind)


def scored(feats: DataFrame, model: Model) -> DataFrame:
    """(doc_id, score) of every feature row; the model is a few kilobytes."""
    shared = feats.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        import pyarrow as pa

        for b in batches:
            x = b.column(1).flatten().to_numpy(zero_copy_only=False).reshape(-1, len(FEATURES))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(shared.value.scores(x))], ["doc_id", "score"])

    return feats.select("doc_id", "x").mapInArrow(run, f"doc_id {feats.schema['doc_id'].dataType.simpleString()}, score double")


def score_documents(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", **kind) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``."""
    from .common import materialise

    feats = materialise(features(docs, id_col, text_col), "quality")
    return scored(feats, train(feats, labels, **kind)).select(
        "doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted")
    )


def keep_good(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.5, **kind) -> DataFrame:
    """The rows of ``docs`` that score ``threshold`` or more, with all their columns; texts are scored where they lie."""
    model = docs.sparkSession.sparkContext.broadcast(train(features(docs, id_col, text_col, BLOCK), labels, **kind))
    at = docs.columns.index(text_col)

    def run(batches):
        import pyarrow as pa

        for b in batches:
            keep = [model.value.scores(measure(buf, bounds)) >= threshold for _, _, buf, bounds in blocks(b, at, BLOCK)]
            yield b.filter(pa.array(np.concatenate(keep) if keep else np.empty(0, bool)))

    return docs.mapInArrow(run, docs.schema)


def op7_quality_qda(spark, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
