import zlib

import pytest

from corespan.llm import quality as Q

DOCS = "/root/testdata/sf0.1/documents.parquet"
LABELS = "/root/testdata/sf0.1/labels.parquet"


def test_held_out_accuracy(spark):
    docs, labels = spark.read.parquet(DOCS), spark.read.parquet(LABELS)
    got = {r.doc_id: r for r in Q.classify(docs, labels).collect()}
    assert len(got) == docs.count()
    truth = {r.doc_id: r.quality for r in labels.collect()}
    held = [(got[k], v) for k, v in truth.items() if zlib.crc32(str(k).encode()) % 5 == 0]
    assert all(r.held_out for r, _ in held) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got.values())
    good = [r.predicted for r, v in held if v]
    bad = [r.predicted for r, v in held if not v]
    assert sum(good) / len(good) > 0.99 and sum(bad) / len(bad) < 0.15


def test_odd_rows(spark):
    schema = "doc_id bigint, text string, score string, quality int"
    rows = [(1, None, "x", 1), (2, "", "x", 1), (None, "abc", "x", 1), (3, "word " * 60_000, "x", 0), (3, "word " * 60_000, "x", 0)]
    docs = spark.createDataFrame(rows, schema)
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(9)] + [(None, 1, 0), (4, None, 0)], "doc_id bigint, quality int, toxic int")
    got = Q.classify(docs, labels).collect()
    assert len(got) == 5 and len({r.score for r in got if r.doc_id == 3}) == 1
    assert len({r.score for r in got if r.doc_id in (1, 2)}) == 1
    assert [r.held_out for r in got if r.doc_id is None] == [False]
    none = labels.where("false")
    assert {r.score for r in Q.classify(docs, none).collect()} == {0.5}
    assert {r.score for r in Q.classify(docs, labels.where("quality = 1")).collect()} == {1.0}
    assert Q.classify(docs.where("false"), labels).count() == 0


def test_labels_held_out_do_not_matter(spark):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    flipped = labels.selectExpr("doc_id", "case when crc32(cast(cast(doc_id as string) as binary)) % 5 = 0 then 1 - quality else quality end as quality")
    a, b = (sorted((r.doc_id, r.score) for r in Q.classify(docs, x).collect()) for x in (labels, flipped))
    assert a == b


def test_sizes():
    assert Q.sizes_to_features(0, 9, 9)[0] == 0
    assert Q.sizes_to_features(100, 80, 40)[0] == pytest.approx(40 / 41)


def test_against_one_row_at_a_time(spark):
    """Scores from scratch: labels, dictionaries, sizes and calibration without the module's
    own functions; the calibration is checked by its optimality conditions."""
    import numpy as np
    import zstandard

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = Q.fit(docs, Q.learning_rows(labels))
    text = {r.doc_id: (r.text or "").encode() for r in docs.collect()}
    hashes = {r.doc_id: r.h for r in labels.selectExpr("doc_id", "xxhash64(doc_id) as h").collect()}
    learn = {r.doc_id: r.quality for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 5}
    parts = {}
    for q in (0, 1):
        for place, k in enumerate(sorted((k for k in learn if learn[k] == q), key=lambda k: (hashes[k], k)), 1):
            parts[k] = place % 2  # 1: dictionaries, 0: calibration
    for q, dictionary in ((0, model.bad), (1, model.good)):
        samples = [text[k][i : i + 2000] for k in sorted(parts, key=lambda k: (hashes[k], k)) if parts[k] and learn[k] == q for i in range(0, len(text[k]), 2000)]
        assert dictionary == zstandard.train_dictionary(65536, samples).as_bytes()

    def size(body, content):
        d = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_FULLDICT)
        return len(zstandard.ZstdCompressor(level=3, dict_data=d, write_content_size=False, write_dict_id=False, write_checksum=False).compress(body))

    def features(body):
        a, b, n = size(body, model.bad), size(body, model.good), len(body)
        return [(a - b) / (min(a, b) + 1), (a - b) / (n + 20), min(a, b) / (n + 20), np.log1p(n)]

    held = [k for k in parts if not parts[k]]
    x = np.array([features(text[k]) for k in held])
    mean, spread = x.mean(0), x.std(0) + 1e-9

    def terms(rows):
        z = np.clip((rows - mean) / spread, -4, 4)
        return np.array([[1, *r, *[r[i] * r[j] for i in range(4) for j in range(i + 1)]] for r in z])

    t, y = terms(x), np.array([learn[k] for k in held])
    weight = np.array([sum(v == learn[k] for v in learn.values()) / len(learn) / (y == learn[k]).sum() * len(y) for k in held])
    slack = t.T @ (weight * (y - 1 / (1 + np.exp(-t @ model.weights))))
    ridge = 1e-4 * max(1, 1000 / len(y)) * weight.sum()
    assert np.abs(slack[1:] - ridge * model.weights[1:]).max() < 1e-4 and abs(slack[0]) < 1e-4
    got = {r.doc_id: r for r in Q.classify(docs, labels).collect()}
    for k, body in text.items():
        want = 1 / (1 + np.exp(-(terms(np.array([features(body)])) @ model.weights)[0]))
        assert got[k].score == pytest.approx(want, abs=1e-9) and got[k].held_out == (zlib.crc32(str(k).encode()) % 5 == 0)
        assert got[k].predicted == int(got[k].score >= 0.3)
