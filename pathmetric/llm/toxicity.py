"""Toxicity: FTRL-proximal logistic regression over hashed word n-grams and skip-grams."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .common import Scratch
from .textops import IS_WORD, bounds, mix, slices, word_hashes

#: Buckets of the hashed feature space; labelled ids that are learned from at most, and features of their rows (128 MB).
FEATURE_BITS = 20
TRAIN_ROWS, TRAIN_FEATURES = 12_000, 1 << 25
#: Share of the rows that FOLD_COUNT folds hold out: those of fold 0.
FOLD_COUNT = 5

_SALTS = [np.uint64(x) for x in (0xA24BAED4963EE407, 0x9FB21C651E98DF25, 0xC2B2AE3D27D4EB4F)]


def text_features(column, bits: int = FEATURE_BITS, wanted: np.ndarray | None = None):
    """Per slice ``(first row, end row, row, bucket)``: each bucket a text has, once.

    Features are words, neighbouring pairs and pairs with one word between them.  ``wanted``
    (a mask over buckets) drops the others before repeats are removed.
    """
    shift = np.uint64(64 - bits)
    for at, end, raw, off in slices(column):
        h, doc = word_hashes(raw, off, IS_WORD)
        rows, buckets = [doc], [mix(h ^ _SALTS[0]) >> shift]
        for gap in (1, 2):
            if len(h) > gap:
                same = doc[gap:] == doc[:-gap]
                pair = mix(h[:-gap] * np.uint64(3) + mix(h[gap:] ^ _SALTS[gap]) + np.uint64(gap))
                rows.append(doc[gap:][same])
                buckets.append(pair[same] >> shift)
        row, bucket = np.concatenate(rows), np.concatenate(buckets).astype(np.int64)
        if wanted is not None:
            hit = wanted[bucket]
            row, bucket = row[hit], bucket[hit]
        key = np.unique((row << bits) | bucket)
        yield at, end, key >> bits, key & ((1 << bits) - 1)


@dataclass
class ToxicityModel:
    """Compact weights: the buckets that the L1 penalty left non-zero."""

    bits: int
    buckets: np.ndarray
    weights: np.ndarray
    bias: float

    def dense(self) -> np.ndarray:
        out = np.zeros(1 << self.bits)
        out[self.buckets] = self.weights
        return out


class FtrlProximal:
    """Follow-the-regularised-leader with per-coordinate rates and lazily derived weights."""

    def __init__(self, bits: int, alpha: float = 1.0, beta: float = 1.0, l1: float = 15.0, l2: float = 0.5):
        self.alpha, self.beta, self.l1, self.l2, self.bits = alpha, beta, l1, l2, bits
        self.z, self.n = np.zeros((1 << bits) + 1), np.zeros((1 << bits) + 1)

    def weights(self, at: np.ndarray) -> np.ndarray:
        z = self.z[at]
        l1 = np.where(at == 1 << self.bits, 0.0, self.l1)  # the bias is not penalised
        over = np.abs(z) - l1
        return np.where(over <= 0, 0.0, -np.sign(z) * over / ((self.beta + np.sqrt(self.n[at])) / self.alpha + self.l2))

    def step(self, at: np.ndarray, label: float) -> None:
        w = self.weights(at)
        p = 1 / (1 + np.exp(-np.clip(w.sum(), -35, 35)))
        g = p - label
        n = self.n[at]
        grown = np.sqrt(n + g * g) - np.sqrt(n)
        self.z[at] += g - grown / self.alpha * w
        self.n[at] = n + g * g


def fit_ftrl(
    examples: list[tuple[np.ndarray, float]], bits: int, passes: int = 12, seed: int = 7, **rates
) -> ToxicityModel:
    """Train on ``(buckets, label)`` examples; without examples every weight is 0 (score 0.5).

    The L1 penalty grows with the root of the number of examples, as the noise in a coordinate's
    summed gradient does.  Rare buckets only let single texts be learned by heart: they take no part.
    """
    least_seen = min(8, 2 + len(examples) // 1000)
    rates = {"l1": max(1.0, 0.2 * len(examples) ** 0.5)} | rates
    ftrl, rng = FtrlProximal(bits, **rates), np.random.default_rng(seed)
    bias = np.array([1 << bits], np.int32)
    seen = np.zeros(1 << bits, np.int32)
    for x, _ in examples:
        seen[x] += 1
    examples = [(np.concatenate([x[seen[x] >= least_seen], bias]), y) for x, y in examples]
    if not examples:
        return ToxicityModel(bits, np.zeros(0, np.int64), np.zeros(0), 0.0)
    for _ in range(passes):
        for k in rng.permutation(len(examples)):
            ftrl.step(*examples[k])
    live = np.flatnonzero(np.abs(ftrl.z[:-1]) > ftrl.l1)
    return ToxicityModel(bits, live, ftrl.weights(live), float(ftrl.weights(bias)[0]))


def fit_toxicity(
    docs: DataFrame,
    labels: DataFrame,
    rows: int = TRAIN_ROWS,
    bits: int = FEATURE_BITS,
    folds: int = FOLD_COUNT,
    most_features: int = TRAIN_FEATURES,
) -> ToxicityModel:
    """Learn from at most ``rows`` labelled ids outside the held-out fold, in the order of a hash of the id.

    Chosen ids (bounded by ``rows``) are broadcast; their features, not their texts, reach the driver.
    Very long or oft-repeated texts end the sample sooner: it holds the first ids whose rows come to
    at most ``most_features`` features together, each id with all its rows and whole texts.
    """
    known = labels.filter("doc_id is not null and toxic in (0, 1)").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    known = known.filter(F.crc32(F.col("doc_id").cast("string")) % folds != 0)
    order = [F.xxhash64(F.lit(5), "doc_id"), F.col("doc_id")]
    chosen = known.orderBy(*order).limit(rows)

    def featured(batches):
        for b in batches:
            for at, end, row, bucket in text_features(b.column("text"), bits):
                cut = bounds(row, end - at)
                parts = pa.LargeListArray.from_arrays(pa.array(cut, pa.int64()), pa.array(bucket.astype(np.int32)))
                yield pa.RecordBatch.from_arrays(
                    [b.column("doc_id").slice(at, end - at), b.column("toxic").slice(at, end - at), parts.cast(pa.list_(pa.int32()))],
                    ["doc_id", "toxic", "buckets"],
                )

    train = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    got = Scratch(docs.sparkSession).save(train.mapInArrow(featured, "doc_id long, toxic int, buckets array<int>"))
    sizes = got.groupBy("doc_id").agg(F.sum(F.size("buckets")).alias("n")).orderBy(*order).toArrow()  # at most ``rows`` ids
    held = int((np.cumsum(sizes.column("n").to_numpy()) <= most_features).sum())
    if held < sizes.num_rows:
        ids = docs.sparkSession.createDataFrame(sizes.select(["doc_id"]).slice(0, held))
        got = got.join(F.broadcast(ids), "doc_id", "left_semi")
    found = got.toArrow().sort_by("doc_id")
    lists = found.column("buckets").combine_chunks()
    values = lists.values.to_numpy(zero_copy_only=False)[lists.offsets[0].as_py() if len(lists) else 0 :]
    cuts = np.asarray(lists.offsets, np.int64) if len(lists) else np.zeros(1, np.int64)
    cuts = cuts - cuts[0]
    y = found.column("toxic").to_numpy().astype(float)
    return fit_ftrl([(values[cuts[k] : cuts[k + 1]], y[k]) for k in range(len(y))], bits)


def score_texts(column, model: ToxicityModel, dense: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    total = np.full(len(column), model.bias)
    for at, end, row, bucket in text_features(column, model.bits, wanted):
        total[at:end] += np.bincount(row, dense[bucket], minlength=end - at)
    return 1 / (1 + np.exp(-np.clip(total, -35, 35)))


def score_toxicity(docs: DataFrame, model: ToxicityModel, text_col: str = "text", score_col: str = "toxicity") -> DataFrame:
    """``docs`` plus a score in [0, 1] of every whole text; no shuffle, the weights are broadcast.

    The model's size is bounded by its buckets (2^20).  Null or empty text scores the bias alone;
    repeated rows score alike; an empty table stays empty; an existing column of the score's name is replaced.
    """
    docs = docs.drop(score_col)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = StructType([*docs.schema.fields, StructField(score_col, DoubleType())])

    def scored(batches):
        m = shared.value
        dense = m.dense()
        wanted = dense != 0
        for b in batches:
            score = pa.array(score_texts(b.column(text_col), m, dense, wanted))
            yield pa.RecordBatch.from_arrays([*b.columns, score], [*b.schema.names, score_col])

    return docs.mapInArrow(scored, schema)


def drop_toxic(docs: DataFrame, labels: DataFrame, at_least: float = 0.5) -> DataFrame:
    """``docs`` without the rows that score ``at_least``; columns unchanged."""
    model = fit_toxicity(docs, labels)
    return score_toxicity(docs, model, score_col="__toxicity").filter(F.col("__toxicity") < at_least).drop("__toxicity")
