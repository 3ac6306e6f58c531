"""Text quality by compression: which of two dictionaries, built from good and from bad
labelled text, makes a text smaller."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .scratch import free_name, small_batches

#: Labelled rows of each class that a fit uses at most: half build the dictionaries, half
#: calibrate the score.  The rows with the smallest hashes of doc_id are taken, their texts
#: whole; ``SAMPLE_BYTES`` of a text make one sample of the dictionaries.
FIT_ROWS = 5000
SAMPLE_BYTES = 2000
DICTIONARY_BYTES = 65536
LEVEL = 3
RIDGE = 1e-4


@dataclass
class QualityModel:
    bad: bytes
    good: bytes
    raw: bool  # dictionaries that are plain text, as there was too little to train on
    centre: np.ndarray
    scale: np.ndarray
    weights: np.ndarray  # intercept first


def compressor(content: bytes, raw: bool) -> zstandard.ZstdCompressor:
    kind = zstandard.DICT_TYPE_RAWCONTENT if raw else zstandard.DICT_TYPE_FULLDICT
    return zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(content, dict_type=kind), write_content_size=False, write_dict_id=False, write_checksum=False)


def sizes_to_features(n: int, bad: int, good: int) -> tuple[float, float, float, float]:
    """Size differences, normalised by the smaller compressed size and by the text's length,
    how well the text compresses at all, and its length."""
    least = min(bad, good)
    return (bad - good) / (least + 1), (bad - good) / (n + 20), least / (n + 20), float(np.log1p(n))


def expand(x: np.ndarray, centre: np.ndarray, scale: np.ndarray) -> np.ndarray:
    z = np.clip((x - centre) / scale, -4, 4)
    k = z.shape[1]
    return np.column_stack([np.ones(len(z)), z, *[z[:, i] * z[:, j] for i in range(k) for j in range(i + 1)]])


def logistic(x: np.ndarray, y: np.ndarray, w: np.ndarray, ridge: float) -> np.ndarray:
    """Weighted ridge logistic regression by Newton steps; the intercept is not shrunk."""
    beta = np.zeros(x.shape[1])
    shrink = np.full(x.shape[1], ridge * w.sum())
    shrink[0] = 1e-9
    for _ in range(80):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        curve = w * np.maximum(p * (1 - p), 1e-9)
        step = np.linalg.solve((x * curve[:, None]).T @ x + np.diag(shrink), x.T @ (w * (y - p)) - shrink * beta)
        step *= min(1.0, 5 / max(np.abs(step).max(), 1e-12))
        beta += step
        if np.abs(step).max() < 1e-7:
            break
    return beta


def train(pieces: list[bytes]) -> tuple[bytes, bool]:
    pieces = [p for p in pieces if p]
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, pieces).as_bytes(), False
    except zstandard.ZstdError:  # too few samples: the text itself serves
        return b"".join(pieces)[-DICTIONARY_BYTES:] or b"\0" * 8, True


def measured(rows: DataFrame, text: str, bad: bytes, good: bytes, raw: bool) -> tuple[DataFrame, list[str]]:
    """rows with four features of each whole text (null: empty), under names of their own."""
    names = rows.columns
    added = []
    for i in range(4):
        added.append(free_name([*names, *added], f"f{i}"))
    at = names.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tools = compressor(bad, raw), compressor(good, raw)
        for batch in batches:
            out = []
            for text in batch.column(at):
                body = (text.as_py() or "").encode()
                out.append(sizes_to_features(len(body), *[len(c.compress(body)) for c in tools]))
            f = np.array(out, dtype=np.float64).reshape(-1, 4)
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(f[:, i]) for i in range(4))], names=[*names, *added])

    fields = StructType([*rows.schema.fields, *(StructField(c, DoubleType()) for c in added)])
    return rows.mapInArrow(run, fields), added


def fit(docs: DataFrame, labels: DataFrame, fit_rows: int = FIT_ROWS) -> QualityModel | float:
    """docs: doc_id, text; labels: doc_id, quality (the rows to learn from).

    With labels of one class only, or none, the share of label 1 (0.5 for none) is the model."""
    small_batches(docs)
    labels = labels.where("doc_id is not null and quality in (0, 1)").select("doc_id", F.col("quality").cast("int").alias("quality"))
    counts = {r.quality: r["count"] for r in labels.groupBy("quality").count().collect()}
    place = F.row_number().over(Window.partitionBy("quality").orderBy("order", "doc_id"))
    ordered = labels.groupBy("doc_id").agg(F.min("quality").alias("quality")).withColumn("order", F.xxhash64("doc_id"))
    # the smallest hashes of each class: a sort with a limit keeps few rows a task
    sample = [ordered.where(F.col("quality") == q).orderBy("order", "doc_id").limit(fit_rows) for q in (0, 1)]
    sample = sample[0].unionByName(sample[1]).withColumn("half", (place % 2).cast("int"))
    rows = docs.where("text is not null").select("doc_id", "text").join(F.broadcast(sample), "doc_id")
    total = sum(counts.values())
    if len(counts) < 2:
        return counts.get(1, 0) / total if total else 0.5
    texts: dict[int, list[bytes]] = {0: [], 1: []}
    for r in rows.where("half = 1").select("quality", F.encode("text", "utf-8").alias("body")).orderBy("order", "doc_id", "body").toLocalIterator():
        body = bytes(r.body)
        texts[r.quality] += [body[i : i + SAMPLE_BYTES] for i in range(0, len(body), SAMPLE_BYTES)]
    (bad, raw_bad), (good, raw_good) = (train(texts[q]) for q in (0, 1))
    if raw_bad != raw_good:
        bad, good = (b"".join(texts[q])[-DICTIONARY_BYTES:] or b"\0" * 8 for q in (0, 1))
    raw = raw_bad or raw_good
    held = measured(rows.select("doc_id", "quality", "half", "text"), "text", bad, good, raw)[0].drop("text")
    # text that is in a dictionary looks too good; only with few labels is it used again
    got = held.where("half = 0").orderBy("doc_id").collect()
    if len({r.quality for r in got}) < 2:
        got = held.orderBy("doc_id").collect()
    x, y = np.array([[r.f0, r.f1, r.f2, r.f3] for r in got]).reshape(-1, 4), np.array([r.quality for r in got])
    if len(set(y.tolist())) < 2:
        return counts[1] / total
    share = {q: counts[q] / total / max(1, (y == q).sum()) * len(y) for q in (0, 1)}
    centre, scale = x.mean(0), x.std(0) + 1e-9
    beta = logistic(expand(x, centre, scale), y.astype(float), np.where(y == 1, share[1], share[0]), RIDGE * max(1.0, 1000 / len(y)))
    return QualityModel(bad, good, raw, centre, scale, beta)


def score(docs: DataFrame, model: QualityModel | float, name: str = "score") -> DataFrame:
    """docs and a score from 0 to 1 of each whole text (null: empty), as column ``name``."""
    if isinstance(model, float):
        return docs.withColumn(name, F.lit(model))
    x, f = measured(docs, "text", model.bad, model.good, model.raw)
    z = [F.least(F.lit(4.0), F.greatest(F.lit(-4.0), (F.col(f[i]) - F.lit(float(model.centre[i]))) / F.lit(float(model.scale[i])))) for i in range(4)]
    terms = z + [z[i] * z[j] for i in range(4) for j in range(i + 1)]
    total = F.lit(float(model.weights[0]))
    for w, t in zip(model.weights[1:], terms, strict=True):
        total = total + F.lit(float(w)) * t
    return x.select(*[F.col(f"`{c}`") for c in docs.columns], (1 / (1 + F.exp(-total))).alias(name))


def learning_rows(labels: DataFrame) -> DataFrame:
    """Labels that a model may learn from: crc32 of doc_id as text is no multiple of 5."""
    return labels.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0)


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of docs.

    Null and empty texts get the score of an empty text; very long texts are compressed
    whole; repeated rows get equal scores; a null doc_id is never held out; further columns
    are ignored; with no documents there are no rows."""
    model = fit(docs, learning_rows(labels))
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(False))
    scored = score(docs.select("doc_id", "text"), model)
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def good_only(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """The rows of docs whose score reaches the threshold, with all their columns, whatever
    their names.  Nulls, empty and very long texts and repeated rows as in ``classify``."""
    name = free_name(docs.columns, "score")
    scored = score(docs, fit(docs, learning_rows(labels)), name)
    return scored.where(F.col(f"`{name}`") >= threshold).drop(name)
