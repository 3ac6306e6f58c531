import numpy as np
import pytest

from corespan.llm import neighbours as N

SCHEMA = "vec_id bigint, embedding array<float>, node int, query int"


def brute(x, ids, q, k):
    d = np.sqrt(((x - x[ids.index(q)]) ** 2).sum(1))
    return [i for _, i in sorted(zip(d, ids)) if i != q][:k]


@pytest.mark.parametrize("leaf", [400, 40])
def test_recall(spark, leaf, monkeypatch):
    monkeypatch.setattr(N, "LEAF", leaf)
    rows = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    got = {}
    for r in N.approximate_neighbours(rows).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    data = rows.orderBy("vec_id").collect()
    ids, x = [r.vec_id for r in data], np.array([r.embedding for r in data], dtype=float)
    hits = 0
    for q, found in got.items():
        assert [r for r, _, _ in sorted(found)] == list(range(1, 11)) and q not in [i for _, i, _ in found]
        for _, i, s in found:
            assert s == pytest.approx(np.linalg.norm(x[ids.index(q)] - x[ids.index(i)]), rel=1e-12)
        hits += len({i for _, i, _ in found} & set(brute(x, ids, q, 10)))
    assert len(got) == 20 and hits / 200 >= 0.9


def test_odd_rows(spark):
    rows = [(100, [1.0, 2.0], 0, 0), (1, None, 0, 0), (2, [], 0, 0), (3, [1.0, None], 0, 0), (4, [float("nan"), 1.0], 0, 0), (200, [0.0, 0.0], 0, 0), (None, [1.0, 1.0], 0, 0)]
    rows += [(i, [1.0, 2.0], 0, 0) for i in range(10, 40)] + [(300, [1.0, 2.0], 0, 0), (60, [4.0, 6.0], 0, 0), (60, [4.0, 6.0], 0, 0)]
    table = spark.createDataFrame(rows, SCHEMA)
    got = sorted(tuple(r) for r in N.approximate_neighbours(table).collect())
    assert got == [(q, n + 1, 10 + n, 0.0) for q in (100, 300) for n in range(10)]
    few = N.approximate_neighbours(table.where("vec_id in (100, 60)")).collect()
    assert [tuple(r) for r in few] == [(100, 1, 60, 5.0)]
    assert N.approximate_neighbours(table.where("false")).count() == 0


@pytest.mark.parametrize("kind", ["float", "double"])
def test_recall_in_a_tight_group(spark, kind):
    """Near copies far from the origin, closer to each other than a step of 8 bits (for
    doubles: than the precision of 32-bit floats)."""
    rng = np.random.default_rng(8)
    x = rng.standard_normal(64) + rng.standard_normal((1200, 64)) * (1e-4 if kind == "float" else 1e-9)
    x = x.astype(np.float32).astype(float) if kind == "float" else x
    rows = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], f"vec_id bigint, embedding array<{kind}>")
    got = {}
    for r in N.approximate_neighbours(rows).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    ids = list(range(1200))
    recall = sum(len(found & set(brute(x, ids, q, 10))) for q, found in got.items()) / (10 * len(got))
    print("recall", kind, recall)
    assert len(got) == 12 and recall >= 0.9


def shuffled(spark):
    """Bytes that the stages of this session have written for others so far."""
    none = spark._jvm.java.util.ArrayList()
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(none, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), none)
    return sum(stages.apply(i).shuffleWriteBytes() for i in range(stages.size()))


def test_a_vector_travels_once(spark, monkeypatch):
    """Whatever the rounds: what is moved and stored stays near the vectors' own size."""
    monkeypatch.setattr(N, "USUAL", 500, raising=False)
    kept, store = [], N.stored

    def stored(df, what):
        table = store(df, what)
        kept.append((what, sum(f.getLen() for f in files(table))))
        return table

    def files(table):
        path = spark._jvm.org.apache.hadoop.fs.Path(table.stored_at)
        return path.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(path)

    monkeypatch.setattr(N, "stored", stored)
    rows = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    before = shuffled(spark)
    got = N.approximate_neighbours(rows).collect()
    own = 2000 * 64 * 4
    assert len(got) == 200
    assert shuffled(spark) - before <= 2 * own and sum(n for _, n in kept) <= own, kept


def test_many_blocks_and_a_common_vector(spark, monkeypatch):
    """Blocks that a class is alone in or that have no node at all; a vector in most rows;
    an id with two vectors; -0.0 and 0.0 are equal."""
    monkeypatch.setattr(N, "USUAL", 100, raising=False)
    common = [1.0, 0.0, -1.0]
    rows = [(i, common if i % 2 else [1.0, -0.0, -1.0], 0, 0) for i in range(5000)]
    rows += [(5000 + i, [float(i), 1.0, 0.0], 0, 0) for i in range(1, 30)] + [(5001, [9.0, 9.0, 9.0], 0, 0)]
    table = spark.createDataFrame(rows, SCHEMA).repartition(7)
    got = {}
    for r in N.approximate_neighbours(table).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    assert sorted(got) == list(range(0, 5000, 100))
    for q, found in got.items():
        assert sorted(found) == [(n + 1, i, 0.0) for n, i in enumerate([i for i in range(12) if i != q][:10])]
    apart = spark.createDataFrame([(i, [float(i), 1.0, 0.0], 0, 0) for i in range(100, 701)], SCHEMA)
    for r in N.approximate_neighbours(apart).collect():
        assert r.score == abs(r.vec_id - r.query_id)
        if 100 < r.query_id < 700:
            assert r.vec_id == r.query_id + [-1, 1, -2, 2, -3, 3, -4, 4, -5, 5][r.rank - 1]
