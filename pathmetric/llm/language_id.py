"""Language ID: presence kernels of blended n-gram spectra, Nyström landmarks, one-versus-rest kernel ridge."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from .textops import LOWER, bounds, mix, slices

#: N-grams of 1 to LONGEST bytes of UTF-8, hashed into 2^GRAM_BITS presence flags.
LONGEST, GRAM_BITS = 3, 15
#: Labelled rows learned from and landmarks taken: of each language at most, and of all together, which many
#: languages share evenly (every one keeps a row).
ROWS_PER_LANG, ROWS, LANDMARKS_PER_LANG, LANDMARKS = 400, 40_000, 64, 1024
#: Rows with this remainder are held out.
FOLD_COUNT, HELD_OUT = 3, 1
UNKNOWN = "und"
#: Texts of a matrix product.
BATCH = 64

_LETTER = np.zeros(256, bool)
_LETTER[65:91] = _LETTER[97:123] = True


def presence(column, bits: int = GRAM_BITS, longest: int = LONGEST):
    """Per slice ``(first row, end row, flags)``: a boolean row of n-gram presence for each text."""
    for at, end, raw, off in slices(column):
        raw = LOWER[raw].astype(np.uint64)
        doc = np.repeat(np.arange(end - at), np.diff(off))
        flags = np.zeros((end - at, 1 << bits), bool)
        code = np.zeros(len(raw), np.uint64)
        for n in range(1, longest + 1):
            if len(raw) < n:
                break
            code = code[: len(raw) - n + 1] * np.uint64(257) + raw[n - 1 :] + np.uint64(1)
            inside = slice(None) if n == 1 else doc[: len(code)] == doc[n - 1 :]
            gram = (mix(code[inside]) >> np.uint64(64 - bits)).astype(np.int64)
            flags[doc[: len(code)][inside], gram] = True
        yield at, end, flags


@dataclass
class LanguageModel:
    langs: list[str]
    #: Landmark expansion folded into one matrix: flags x languages.
    weights: np.ndarray
    bits: int

    def predict(self, flags: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        size = np.sqrt(np.maximum(flags.sum(1), 1.0))
        margin = (flags.astype(np.float64) @ self.weights) / size[:, None]
        best = margin.argmax(1)
        # Rounded past what the order of summation in a product may change: a text scores alike in any batch.
        return best, np.round(np.clip((margin[np.arange(len(best)), best] + 1) / 2, 0.0, 1.0), 9)


def fit_kernel_ridge(
    grams: list[np.ndarray], langs: list[str], bits: int = GRAM_BITS, landmarks: int = LANDMARKS_PER_LANG, ridge: float = 1e-3
) -> LanguageModel:
    """One-versus-rest kernel ridge regression on Nyström features of the normalised presence kernel."""
    names = sorted(set(langs))
    y = np.array([names.index(x) for x in langs])
    each = int(np.clip(LANDMARKS // len(names), 1, landmarks))
    marks = np.concatenate([np.flatnonzero(y == c)[:each] for c in range(len(names))])[:LANDMARKS]

    def rows(which) -> np.ndarray:
        out = np.zeros((len(which), 1 << bits), np.float32)
        for k, i in enumerate(which):
            out[k, grams[i]] = 1 / max(1.0, np.sqrt(len(grams[i])))
        return out

    base = rows(marks)
    value, vector = np.linalg.eigh((base @ base.T).astype(float))
    good = value > 1e-6 * value.max()
    root = vector[:, good] / np.sqrt(value[good])
    features = np.concatenate([rows(range(k, min(k + BATCH, len(y)))) @ base.T for k in range(0, len(y), BATCH)]) @ root
    target = np.where(y[:, None] == np.arange(len(names)), 1.0, -1.0)
    weight = 1 / np.bincount(y, minlength=len(names))[y]  # languages count alike
    scaled = features * weight[:, None]
    solved = np.linalg.solve(features.T @ scaled + ridge * len(names) * np.eye(features.shape[1]), scaled.T @ target)
    return LanguageModel(names, base.T.astype(np.float64) @ (root @ solved), bits)


def fit_language(docs: DataFrame, rows: int = ROWS_PER_LANG, bits: int = GRAM_BITS) -> LanguageModel | None:
    """Learn from ``text`` and non-null ``lang`` outside the held-out fold; None where no such row has a letter.

    Of each language some rows are drawn by a hash of the id (all rows of a rarer language), at most
    ``rows`` of it and ``ROWS`` of all languages together; only their n-grams reach the driver.
    """
    known = docs.filter("lang is not null and text is not null").filter(
        F.crc32(F.col("doc_id").cast("string")) % FOLD_COUNT != HELD_OUT
    )
    sizes = known.groupBy("lang").count()
    rows = int(np.clip(ROWS // max(1, sizes.count()), 1, rows))
    rates = sizes.select("lang", ((1.5 * rows + 8) / F.col("count")).alias("rate"))
    rank = F.pmod(F.xxhash64(F.lit(3), "doc_id"), F.lit(1 << 30)) / float(1 << 30)
    drawn = known.select("doc_id", "text", "lang", rank.alias("rank")).join(F.broadcast(rates), "lang").filter("rank < rate")

    def grams(batches):
        for b in batches:
            for at, end, flags in presence(b.column("text"), bits):
                row, gram = np.nonzero(flags)
                lists = pa.ListArray.from_arrays(
                    pa.array(bounds(row, end - at), pa.int32()), pa.array(gram.astype(np.int32))
                )
                cols = [b.column(c).slice(at, end - at) for c in ("lang", "rank", "doc_id")]
                yield pa.RecordBatch.from_arrays([*cols, lists], ["lang", "rank", "doc_id", "grams"])

    got = drawn.select("text", "lang", "rank", "doc_id").mapInArrow(
        grams, "lang string, rank double, doc_id long, grams array<int>"
    )
    found = got.filter(F.size("grams") > 0).toArrow().sort_by([("lang", "ascending"), ("rank", "ascending"), ("doc_id", "ascending")])
    taken: dict[str, int] = {}
    kept = []
    for k, lang in enumerate(found.column("lang").to_pylist()):
        taken[lang] = taken.get(lang, 0) + 1
        if taken[lang] <= rows:
            kept.append((lang, found.column("grams")[k].values.to_numpy().astype(np.int64)))
    return fit_kernel_ridge([g for _, g in kept], [c for c, _ in kept], bits) if kept else None


def _lettered(column, at: int, end: int, raw: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Which texts hold a letter."""
    seen = np.zeros(len(raw) + 1, np.int64)
    np.cumsum(_LETTER[raw], out=seen[1:])
    has = seen[off[1:]] > seen[off[:-1]]
    for k in np.flatnonzero(~has & (np.diff(off) > 0)):
        text = column[at + int(k)].as_py()
        has[k] = text is not None and any(map(str.isalpha, text))
    return has


def identify_language(docs: DataFrame, model: LanguageModel | None, text_col: str = "text") -> DataFrame:
    """``docs`` plus ``lang_pred`` and ``score``, from every whole text; no shuffle.

    Null, empty or letterless text, and a model of no languages, give ``und`` with score 0.  Repeated
    rows get one answer; an empty table stays empty; columns named like the results are replaced.
    The broadcast model holds 2^15 weights (256 KB) for each learned language.
    """
    docs = docs.drop("lang_pred", "score")
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = StructType([*docs.schema.fields, StructField("lang_pred", StringType()), StructField("score", DoubleType())])

    def predicted(batches):
        m = shared.value
        for b in batches:
            column = b.column(text_col)
            pred, score = [UNKNOWN] * len(column), np.zeros(len(column))
            if m is not None:
                lettered = np.concatenate([_lettered(column, *s) for s in slices(column)]) if len(column) else []
                for at, end, flags in presence(column, m.bits):
                    for k in range(0, end - at, BATCH):
                        best, sure = m.predict(flags[k : k + BATCH])
                        for i, (c, p) in enumerate(zip(best, sure), at + k):
                            if lettered[i]:
                                pred[i], score[i] = m.langs[c], p
            yield pa.RecordBatch.from_arrays(
                [*b.columns, pa.array(pred, pa.string()), pa.array(score)], [*b.schema.names, "lang_pred", "score"]
            )

    return docs.mapInArrow(predicted, schema)
