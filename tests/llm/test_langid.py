import numpy as np
import pytest
from pyspark.sql import functions as F

from corespan.llm import langid as L

DOCS = "/root/testdata/sf0.1/documents.parquet"


def test_codewords_are_far_apart():
    for classes in (2, 3, 4, 6, 12, 40):
        code = L.codewords(classes)
        gaps = [(a != b).sum() for i, a in enumerate(code) for b in code[:i]]
        assert min(gaps) >= code.shape[1] / 4 and code.shape[0] == classes
        assert (np.abs(code.sum(0)) < classes).all()


def test_decoding_mends_a_wrong_bit():
    code = L.codewords(4)
    model = L.LanguageModel(list("abcd"), code, None, np.ones(7), np.zeros(7), 1.0)
    for k in range(4):
        for bit in range(7):
            f = code[k] * 3
            f[bit] *= -1
            best, sure, _ = L.decode(f[None], model)
            assert best[0] == k and 0 < sure[0] <= 1
    assert L.decode(np.zeros((1, 7)), model)[2][0]


def test_held_out_accuracy(spark):
    docs = spark.read.parquet(DOCS)
    truth = {r.doc_id: r.lang for r in docs.select("doc_id", "lang").collect()}
    got = [r for r in L.identify(docs).collect()]
    held = [r for r in got if r.held_out]
    assert len(got) == len(truth) and len(held) > 2000
    assert sum(r.lang_pred == truth[r.doc_id] for r in held) / len(held) > 0.98


def test_odd_rows(spark):
    schema = "doc_id bigint, text string, lang string, source string, score int"
    rows = [(1, None, "en", "s", 1), (2, "", "en", "s", 1), (None, "the cat and the dog", "en", "s", 1), (4, "1234 !!", "en", "s", 1), (5, "le chat et le chien", "fr", "s", 1), (5, "le chat et le chien", "fr", "s", 1), (6, "x" * 200_000, None, None, None), (9, "é", "fr", "s", 1)]
    docs = spark.createDataFrame(rows, schema)
    got = L.identify(docs).collect()
    assert len(got) == len(rows)
    assert all((r.lang_pred == "und") == (r.doc_id in (1, 2, 4)) and 0 <= r.score <= 1 for r in got)
    assert {r.lang_pred for r in L.identify(docs.where("lang is null")).collect()} == {"und"}
    assert L.identify(docs.where("false")).count() == 0


def test_against_plain_dictionaries(spark):
    """Sample, trigram counts, bit weights, margins, calibration (by its optimality
    conditions), losses and decoding, once more without the module's functions."""
    import math
    from collections import Counter, defaultdict

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = docs.select("doc_id", "lang", "text", F.xxhash64("text").alias("h"), (F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3).alias("r")).collect()
    model = L.fit(L.learning_rows(docs), 300)
    learn = defaultdict(dict)
    for r in rows:
        if r.r != 1 and r.lang is not None and r.text:
            learn[r.lang][r.text] = r.h
    assert model.languages == sorted(learn)

    def grams(text):
        body = (" " + text.lower() + " ").encode()
        body = bytes(c if c > 127 or chr(c).isalpha() else 32 for c in body)
        return Counter((((body[i] << 16) | (body[i + 1] << 8) | body[i + 2]) * 2654435761 & 0xFFFFFFFF) >> 16 for i in range(len(body) - 2))

    counts, held = defaultdict(Counter), []
    for lang, texts in learn.items():
        for rank, text in enumerate(sorted(texts, key=lambda t: (texts[t], t))[:75], 1):
            if rank % 3:
                counts[lang].update(grams(text))
            else:
                held.append((lang, text))
    bits = model.code.shape[1]
    assert bits == 2 ** (len(learn) - 1) - 1 and all((model.code[i] != model.code[j]).sum() == (bits + 1) // 2 for i in range(len(learn)) for j in range(i))
    margin = []
    for k in range(bits):
        sides = []
        for side in (1, -1):
            of = [counts[lang] for lang, row in zip(model.languages, model.code, strict=True) if row[k] == side]
            sides.append((of, sum(sum(c.values()) for c in of) + 0.5 * 65536))
        weight = {}

        def w(g, sides=sides, weight=weight):
            if g not in weight:
                weight[g] = math.log((sum(c[g] for c in sides[0][0]) + 0.5) / sides[0][1]) - math.log((sum(c[g] for c in sides[1][0]) + 0.5) / sides[1][1])
            return weight[g]

        margin.append(lambda text, w=w: sum(w(g) * n for g, n in grams(text).items()) / max(1, sum(grams(text).values())))
    for k in range(bits):
        x = [margin[k](t) for _, t in held]
        y = [model.code[model.languages.index(lang)][k] > 0 for lang, _ in held]
        slack = [b - 1 / (1 + math.exp(-model.slope[k] * a - model.offset[k])) for a, b in zip(x, y, strict=True)]
        assert abs(sum(slack) - 1e-3 * model.offset[k]) < 1e-2 and abs(sum(s * a for s, a in zip(slack, x, strict=True)) - 1e-3 * model.slope[k]) < 1e-2
    got = {r.doc_id: r for r in L.identify(docs, model).collect()}
    for r in rows[::7]:
        if r.text and any(c.isalpha() for c in r.text):
            f = [model.slope[k] * margin[k](r.text) + model.offset[k] for k in range(bits)]
            loss = [sum(math.log1p(math.exp(-f[k] * row[k])) for k in range(bits)) for row in model.code]
            assert got[r.doc_id].lang_pred == model.languages[min(range(len(loss)), key=loss.__getitem__)]
            assert got[r.doc_id].score == pytest.approx(1 / sum(math.exp(-(v - min(loss)) * model.sharp) for v in loss), abs=1e-4)
        assert got[r.doc_id].held_out == (r.r == 1)


def test_copies_and_many_languages(spark):
    """A language whose rows are copies of a few texts is learned; so are languages by the
    hundred, however they sort."""
    import random

    rng, rows = random.Random(5), []
    for k in range(150):
        letters = [chr(rng.randrange(97, 123)) for _ in range(3)] + [chr(0x400 + (k * 37) % 200), chr(0x400 + (k * 53) % 200)]
        for i in range(3 if k % 2 else 1):
            text = " ".join("".join(rng.choice(letters) for _ in range(5)) for _ in range(30))
            rows += [(3 * len(rows), text, f"z{k:03}")] * (40 if k % 2 else 1)
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    model = L.fit(docs, 400)
    assert len(model.languages) == 150
    got = L.identify(docs, model).collect()
    truth = {r[1]: r[2] for r in rows}
    right = [truth[t] for t in truth]
    pred = {d.text: p.lang_pred for d, p in zip(sorted(docs.collect(), key=lambda r: r.doc_id), sorted(got, key=lambda r: r.doc_id), strict=True)}
    assert sum(pred[t] == truth[t] for t in truth) > 0.95 * len(right)
