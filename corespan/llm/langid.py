"""Language identification by error-correcting output codes over byte trigrams."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import kernels as K
from .scratch import small_batches

#: Different texts to learn from, over all languages (one of each language at least), and of
#: one language, at most.  They are read whole.
FIT_ROWS, FIT_EACH = 12_000, 1000
#: Trigrams share this many counters.
BUCKETS = 1 << 16
#: Loss difference of the two nearest codewords below which a text counts as ambiguous.
MARGIN = 1.0
LETTER = re.compile(r"[^\W\d_]")


def codewords(classes: int) -> np.ndarray:
    """A matrix of +1 and -1, a row a class.  Few classes get every way to split them in two
    (all rows then differ in just over half of the bits); more get the best of many random
    codes, judged by the nearest two rows."""
    if classes < 2:
        return np.ones((classes, 1))
    if classes <= 6:
        splits = [[1] + [1 - 2 * (s >> i & 1) for i in range(classes - 1)] for s in range(1, 2 ** (classes - 1))]
        return np.array(splits, dtype=float).T
    rng, bits, best = np.random.default_rng(7), int(np.ceil(10 * np.log2(classes))), None
    for _ in range(200):
        code = rng.choice([-1.0, 1.0], (classes, bits))
        if (np.abs(code.sum(0)) == classes).any():
            continue
        gap = (bits - (code @ code.T - 2 * bits * np.eye(classes)).max()) / 2
        if best is None or gap > best[0]:
            best = gap, code
    return best[1]


@dataclass
class LanguageModel:
    languages: list[str]
    code: np.ndarray  # classes x bits
    weights: np.ndarray  # bits x buckets: mean of them over a text is a bit's margin
    slope: np.ndarray
    offset: np.ndarray
    sharp: float  # turns losses into a score


def trigrams(data: np.ndarray) -> np.ndarray:
    """Bucket of the trigram at each byte but the last two; bytes that are no letters count
    as blanks."""
    blank = np.arange(256, dtype=np.uint32)
    blank[[i for i in range(128) if not chr(i).isalpha()]] = 32
    b = blank[data]
    return ((b[:-2] << np.uint32(16) | b[1:-1] << np.uint32(8) | b[2:]) * np.uint32(2654435761)) >> np.uint32(16)


def lowered(column: pa.Array) -> pa.Array:
    """Lower case, with blanks around each text, so that any text has a trigram."""
    column = pc.fill_null(column, "")
    return pc.binary_join_element_wise(" ", pc.utf8_lower(column), " ", "")


def margins(column: pa.Array, weights: np.ndarray) -> np.ndarray:
    """Mean weight of each text's trigrams for each bit (rows x bits)."""
    out = np.zeros((len(column), len(weights)))
    for lo, hi, data, offsets in K.utf8_chunks(lowered(column)):
        at = trigrams(data)
        n = np.diff(offsets) - 2  # the joined text has two blanks at least
        n_safe = np.maximum(n, 1)
        blank = n <= 0
        for k, w in enumerate(weights):
            sums = np.concatenate([[0.0], np.cumsum(w[at], dtype=np.float64)])
            got = (sums[np.minimum(offsets[1:] - 2, len(at)).clip(0)] - sums[np.minimum(offsets[:-1], len(at))]) / n_safe
            out[lo:hi, k] = np.where(blank, 0, got)
    return out


def losses(f: np.ndarray, code: np.ndarray) -> np.ndarray:
    """Logistic loss of each row's margins against each codeword (rows x classes)."""
    return np.logaddexp(0, -f[:, None, :] * code[None]).sum(2)


def learning_rows(docs: DataFrame) -> DataFrame:
    return docs.where("lang is not null and text is not null").where(F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3, F.lit(0)) != 1)


def fit(docs: DataFrame, fit_rows: int = FIT_ROWS) -> LanguageModel | None:
    """docs: text, lang of the rows to learn from.  The sample is bounded: of the different
    texts of each language those with the smallest hashes, an equal number for each language.
    A third of them calibrates; of a language with fewer than three, all serve for both."""
    order = F.xxhash64("text")
    kinds = docs.where("text <> ''").select("lang", order.alias("order")).distinct().groupBy("lang").agg(F.count(F.lit(1)).alias("texts"))
    texts_of = {r.lang: r.texts for r in kinds.collect()}
    names = sorted(texts_of)
    if not names:
        return None
    each = min(FIT_EACH, max(1, fit_rows // len(names)))
    # hashes below this hold more than enough texts; what is sorted for the exact choice is small
    least = docs.sparkSession.createDataFrame([(k, min(1.0, (8 * each + 100) / n)) for k, n in texts_of.items()], "lang string, share double")
    rows = docs.where("text <> ''").select("lang", "text", order.alias("order")).join(F.broadcast(least), "lang")
    rows = rows.where(F.pmod("order", F.lit(1 << 20)) < F.col("share") * (1 << 20)).dropDuplicates(["lang", "text"])
    rank = F.row_number().over(Window.partitionBy("lang").orderBy("order", "text"))
    number, label = {k: i for i, k in enumerate(names)}, []
    counts, calibrating = np.zeros((len(names), BUCKETS), dtype=np.uint32), []
    for r in rows.withColumn("rank", rank).where(F.col("rank") <= each).select("lang", "rank", "text").orderBy("lang", "rank").toLocalIterator():
        few = min(each, texts_of[r.lang]) < 3
        if r.rank % 3 or few:
            for _, _, data, _ in K.utf8_chunks(lowered(pa.array([r.text]))):
                counts[number[r.lang]] += np.bincount(trigrams(data), minlength=BUCKETS).astype(np.uint32)
        if r.rank % 3 == 0 or few:
            calibrating.append(r.text)
            label.append(number[r.lang])
    code = codewords(len(names))
    bits = code[label]
    weights = []
    for k in range(code.shape[1]):
        plus, minus = (counts[code[:, k] == s].sum(0, dtype=np.float64) + 0.5 for s in (1, -1))
        weights.append(np.log(plus / plus.sum()) - np.log(minus / minus.sum()))
    weights = np.array(weights, dtype=np.float32)
    f = margins(pa.array(calibrating, pa.string()), weights)
    slope, offset = np.ones(code.shape[1]), np.zeros(code.shape[1])
    for k in range(code.shape[1]):
        a = b = 0.0
        x, y = f[:, k], (bits[:, k] > 0).astype(float)
        for _ in range(200):  # ridge keeps separable bits finite
            p = 1 / (1 + np.exp(-np.clip(a * x + b, -30, 30)))
            c = np.maximum(p * (1 - p), 1e-6)
            grad = np.array([((y - p) * x).sum() - 1e-3 * a, (y - p).sum() - 1e-3 * b])
            hess = np.array([[(c * x * x).sum() + 1e-3, (c * x).sum()], [(c * x).sum(), c.sum() + 1e-3]])
            step = np.clip(np.linalg.solve(hess, grad), -2, 2)
            a, b = a + step[0], b + step[1]
            if np.abs(step).max() < 1e-6:
                break
        slope[k], offset[k] = a, b
    return LanguageModel(names, code, weights, slope, offset, 1.0 / max(1, code.shape[1] / 4))


def decode(f: np.ndarray, model: LanguageModel) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Nearest codeword, score and ambiguity of each row of margins."""
    loss = losses(f * model.slope + model.offset, model.code)
    best = loss.argmin(1)
    p = np.exp(-(loss - loss.min(1, keepdims=True)) * model.sharp)
    two = np.partition(loss, 1, axis=1)[:, :2] if loss.shape[1] > 1 else np.c_[loss, loss + MARGIN]
    return best, 1 / p.sum(1), two[:, 1] - two[:, 0] < MARGIN


def identify(docs: DataFrame, model: LanguageModel | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score, ambiguous for every row of docs.

    A text that is null or has no letter gets ``und`` and score 0, as does every text when
    there is nothing to learn from.  Repeated rows get equal results; a null doc_id may be
    learned from; further columns are ignored."""
    model = model or fit(learning_rows(small_batches(docs)))
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1)
            lettered = [t is not None and LETTER.search(t) is not None for t in texts.to_pylist()]
            if model is None:
                lettered = [False] * len(texts)
                best, sure, doubt = np.zeros(len(texts), int), np.zeros(len(texts)), np.zeros(len(texts), bool)
            else:
                best, sure, doubt = decode(margins(texts, model.weights), model)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0),
                    pa.array([model.languages[b] if has else "und" for b, has in zip(best, lettered, strict=True)], pa.string()),
                    pa.array([float(s) if has else 0.0 for s, has in zip(sure, lettered, strict=True)], pa.float64()),
                    pa.array([bool(d) or not has for d, has in zip(doubt, lettered, strict=True)], pa.bool_()),
                ],
                names=["doc_id", "lang_pred", "score", "ambiguous"],
            )

    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, lang_pred string, score double, ambiguous boolean").select("doc_id", held.alias("held_out"), "lang_pred", "score", "ambiguous")
