from collections import defaultdict

import numpy as np
import pytest
from test_overlap import shingles
from test_packing import verify
from test_private import plain

import corpus_pipeline as C
from corespan.llm import quality
from corespan.llm.mixing import mix
from corespan.llm.scratch import stored

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def outputs(spark):
    docs, out = spark.read.parquet(f"{SF}/documents.parquet"), []
    columns = docs.columns
    for name, stage in C.STAGES:
        docs = stored(stage(spark, docs, SF), name)
        if name != C.STAGES[-1][0]:
            assert docs.columns == columns
        out.append(docs)
    return [spark.read.parquet(f"{SF}/documents.parquet"), *out]


def test_quality_keeps_what_the_model_says(spark, outputs):
    docs = outputs[0]
    model = quality.fit(docs, quality.learning_rows(spark.read.parquet(f"{SF}/labels.parquet")))
    bad, good = (quality.compressor(x, model.raw) for x in (model.bad, model.good))
    want = {}
    for r in docs.collect():
        body = r.text.encode()
        x = quality.expand(np.array([quality.sizes_to_features(len(body), len(bad.compress(body)), len(good.compress(body)))]), model.centre, model.scale)
        if 1 / (1 + np.exp(-(x @ model.weights)[0])) >= 0.3:
            want[r.doc_id] = r.text
    got = {r.doc_id: r.text for r in outputs[1].collect()}
    assert got == want and 800 < len(got) < 1000


def test_one_of_each_group_stays(outputs):
    rows = outputs[1].collect()
    sets = {r.doc_id: shingles(r.text, 5) for r in rows}
    parent = {k: k for k in sets}

    def root(k):
        while parent[k] != k:
            k = parent[k]
        return k

    lists = defaultdict(list)
    for k, s in sets.items():
        for x in s:
            lists[x].append(k)
    tried = set()
    for same in lists.values():
        for i, a in enumerate(same):
            for b in same[:i]:
                if (a, b) not in tried and root(a) != root(b):
                    tried.add((a, b))
                    if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                        x, y = sorted((root(a), root(b)))
                        parent[y] = x
    want = {k for k in sets if root(k) == k}
    assert {r.doc_id for r in outputs[2].collect()} == want and outputs[2].count() == len(want) < len(rows)


def test_personal_data_goes(outputs):
    before, after = ({r.doc_id: r for r in x.collect()} for x in outputs[2:4])
    assert before.keys() == after.keys()
    changed = 0
    for k, r in after.items():
        assert not plain(r.text)
        if r.text != before[k].text:
            changed += 1
            assert r.n_chars == len(r.text)
        else:
            assert not plain(before[k].text) and r == before[k]
    assert changed > 20


def test_mixture_keeps_rows_and_sets_their_order(outputs):
    place = {r.doc_id: r.position for r in mix(outputs[3].select("doc_id", "source")).collect()}
    rows = outputs[4].select("*", "_metadata.file_name", "_metadata.row_index").collect()
    got = [place[r.doc_id] for r in sorted(rows, key=lambda r: (r.file_name, r.row_index))]
    assert got == list(range(len(place)))
    assert sorted(map(str, outputs[4].collect())) == sorted(map(str, outputs[3].collect()))


def test_packing(outputs):
    texts = {r.doc_id: r.text for r in outputs[4].collect()}
    ids, covered, _ = verify(outputs[5].collect(), texts)
    assert {k: len(v) for k, v in ids.items()} == dict(covered)


def test_run(spark, outputs):
    assert sorted(map(str, C.run(spark, SF).collect())) == sorted(map(str, outputs[5].collect()))


def test_odd_rows(spark):
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint"
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (None, "one two three", "en", "a", 13), (4, "long " * 50_000, "en", "a", 250_000), (5, "same words here and there a@b.co", "en", "b", 32), (5, "same words here and there a@b.co", "en", "b", 32), (6, "same words here and there a@b.co", "en", "b", 32)]
    docs = spark.createDataFrame(rows, schema)
    assert stored(C.quality_classifier(spark, docs, SF), "quality").columns == docs.columns
    for name, stage in C.STAGES[1:]:
        docs = stored(stage(spark, docs, SF), name)
        if name == "near_duplicates":
            assert sorted(str(r.doc_id) for r in docs.collect()) == ["1", "2", "4", "5", "None"]
    assert {r.doc_id for r in docs.collect()} == {1, 2, 4, 5, None}
    none = spark.createDataFrame([], schema)
    for name, stage in C.STAGES:
        none = stored(stage(spark, none, SF), name)
        assert none.count() == 0


def test_clashing_names_and_ties(spark):
    """Columns named as the operators' own, and rows that differ in such a column alone."""
    names = ["score", "f0", "position", "slot", "nth", "turn", "code", "range", "place", "component_id", "n", "kept_id", "row", "i", "file", "shard", "spans", "sid", "tk"]
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint, " + ", ".join(f"{c} int" for c in names)
    rows = [(k // 2, f"word{k // 2} " * (k // 2 + 7), "en", "ab"[k % 2], 3, *range(100 - k, 100 - k + len(names))) for k in range(20)]
    rows += [(None, None, None, None, None, *[None] * len(names))] * 2
    docs = spark.createDataFrame(rows, schema)
    for name, stage in C.STAGES:
        columns, docs = docs.columns, stored(stage(spark, docs, SF), name)
        if name == "quality_classifier":
            docs = spark.createDataFrame(rows, schema)  # whatever it keeps of such texts
        if name != C.STAGES[-1][0]:
            assert docs.columns == columns
        if name == "near_duplicates":  # of two equal texts that with the smaller lang, source, ...
            assert sorted((r.doc_id, r.source, r.score) for r in docs.where("doc_id is not null").collect()) == [(k, "a", 100 - 2 * k) for k in range(10)]
            assert docs.where("doc_id is null").count() == 2
    assert {r.doc_id for r in docs.collect()} == {*range(10), None}
