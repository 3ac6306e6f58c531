import math
from collections import Counter
from fractions import Fraction

import duckdb
import numpy as np
import pytest

from pyspark.sql import functions as F

from corespan.llm import mixing as M

SCHEMA = "doc_id bigint, text string, source string, n bigint, number int"


def test_every_prefix_is_within_one_block(spark):
    shares = {"a": 0.5, "b": 0.3, "c": 0.13, "d": 0.07}
    rows = [(i, "t", s, 0, 0) for s, w in shares.items() for i in range(int(2000 * w))]
    weights = spark.createDataFrame(list(shares.items()), "source string, weight double")
    got = sorted((r.position, r.source, r.slot, r.released, r.due) for r in M.mix(spark.createDataFrame(rows, SCHEMA), weights).collect())
    assert [g[0] for g in got] == list(range(2000))
    seen = Counter()
    for t, (_, source, slot, released, due) in enumerate(got, 1):
        assert released <= slot < due
        seen[source] += 1
        assert all(abs(seen[s] - w * t) < 1 for s, w in shares.items())


def one_by_one(rows, weights, block):
    """Earliest deadline first, slot by slot, in fractions: (source, block number) -> slot."""
    total = sum(weights.values())
    share = {s: Fraction(w) / total for s, w in weights.items() if w > 0}
    left = {s: -(-rows.get(s, 0) // block) for s in share}
    done, t, out = dict.fromkeys(share, 0), 0, {}
    while some := [s for s in share if done[s] < left[s]]:
        t = max(t, min(math.floor(done[s] / share[s]) for s in some))  # slots without a block
        due, s = min((math.ceil((done[s] + 1) / share[s]), s) for s in some if math.floor(done[s] / share[s]) <= t)
        assert t < due
        out[s, done[s]] = t
        done[s], t = done[s] + 1, t + 1
    return out


@pytest.mark.parametrize("seed", range(6))
def test_stretches_side_by_side_agree_with_one_queue(spark, seed):
    rng = np.random.default_rng(seed)
    k, block, stretch = int(rng.integers(1, 14)), int(rng.integers(1, 4)), int(rng.integers(2, 40))
    rows = {f"s{i:02}": int(rng.integers(1, 10 ** rng.integers(1, 4))) for i in range(k)}
    weights = {s: int(rng.integers(1, 10 ** rng.integers(1, 9))) for s in rows}
    weights["nobody"] = 5
    docs = spark.createDataFrame([(i, s) for s, n in rows.items() for i in range(n)], "doc_id bigint, source string")
    got = M.mix(docs, spark.createDataFrame(list(weights.items()), "source string, weight bigint"), block, stretch).collect()
    assert sorted(r.position for r in got) == list(range(sum(rows.values())))
    assert [r.slot for r in sorted(got, key=lambda r: r.position)] == sorted(r.slot for r in got)
    slots = {}
    for r in got:
        assert r.released <= r.slot < r.due
        slots.setdefault(r.source, set()).add(r.slot)
    want = {}
    for (s, _), t in one_by_one(rows, weights, block).items():
        want.setdefault(s, set()).add(t)
    assert slots == want


def deviation(order, share, upto):
    """The largest distance from the target after any number of slots, of any source."""
    order, worst = np.asarray(order[:upto]), 0.0
    for s, w in share.items():
        at = np.flatnonzero(order == s)
        j = np.arange(len(at))
        worst = max(worst, np.abs(j - w * at).max(initial=0), np.abs(j + 1 - w * (at + 1)).max(initial=0), abs(len(at) - w * len(order)))
    return worst


def test_no_drift_from_irrational_weights(spark):
    """One source holds a third of the rows, others a long tail; shares are square roots."""
    rows = [100_000, *(int(200_000 / (i + 8)) for i in range(40))]
    docs = spark.range(1).select(F.explode(F.array(*[F.struct(F.lit(i).alias("s"), F.lit(n).alias("n")) for i, n in enumerate(rows)])).alias("x")).select(F.explode(F.sequence(F.lit(1), F.col("x.n"))).alias("doc_id"), F.col("x.s").alias("source"))
    got = M.mix(docs.repartition(8)).select("position", "source", "slot").toPandas().sort_values("position")
    root = np.sqrt(rows)
    share = dict(enumerate(root / root.sum()))
    upto = int(min(n / share[i] for i, n in enumerate(rows)))  # until the first runs out
    assert upto > 20_000 and (got.slot.values[:upto] == np.arange(upto)).all()
    assert deviation(got.source.values, share, upto) < 1
    # others go on in their ratio: by slots, each is within a block of its target to its end
    for i, n in enumerate(rows):
        at = got.slot.values[got.source.values == i]
        j = np.arange(n)
        assert (np.abs(j - share[i] * at) < 1 + 1e-6).all() and (np.abs(j + 1 - share[i] * (at + 1)) < 1 + 1e-6).all()


def test_uneven_weights_and_many_sources(spark):
    """Shares of 0.6004, 0.3994 and 0.0002; and a thousand sources, no two alike."""
    share = {0: 0.6004, 1: 0.3994, 2: 0.0002}
    docs = spark.range(60_000).select(F.col("id").alias("doc_id"), (F.when(F.col("id") < 30_000, 0).when(F.col("id") < 55_000, 1).otherwise(2)).alias("source"))
    got = M.mix(docs, spark.createDataFrame(list(share.items()), "source int, weight double")).select("position", "source").toPandas().sort_values("position")
    assert deviation(got.source.values, share, 49_000) < 1
    many = {i: 1000.0 + i * math.pi for i in range(1000)}
    docs = spark.range(60_000).select(F.col("id").alias("doc_id"), (F.col("id") % 1000).cast("int").alias("source"))
    got = M.mix(docs, spark.createDataFrame(list(many.items()), "source int, weight double")).select("position", "source").toPandas().sort_values("position")
    total = sum(many.values())
    many = {i: w / total for i, w in many.items()}
    assert deviation(got.source.values, many, int(min(60 / w for w in many.values()))) < 1


def test_clashing_names_and_unweighted_sources(spark):
    names = "doc_id bigint, source string, position int, slot string, nth int, turn int, code string, range int, row int, i int, j int, `a.b` int, late int"
    rows = [(k, s, -k, f"x{k}", 7, 7, "c", 3, 1, 2, 3, 4, 5) for k, s in enumerate(["a", "a", "b", None, "c", "c", "b"])]
    docs = spark.createDataFrame(rows, names)
    weights = spark.createDataFrame([("a", 2), ("b", 1), ("c", 0)], "source string, weight int")
    got = M.mix(docs, weights)
    assert got.columns == [*["doc_id", "source", "input_position", "input_slot"], *docs.columns[4:], "slot", "released", "due", "position"]
    got = sorted(got.collect(), key=lambda r: r.position)
    assert [r.position for r in got] == list(range(7))
    assert [r.source for r in got] == ["a", "a", "b", "b", None, "c", "c"] and [r.slot for r in got[4:]] == [None] * 3
    assert all(r.input_position == -r.doc_id and r.input_slot == f"x{r.doc_id}" for r in got)
    assert M.ordered(docs).columns == docs.columns
    assert sorted(map(str, M.ordered(docs).collect())) == sorted(map(str, docs.collect()))


def test_blocks_stay_together_and_rows_run_out(spark):
    rows = [(i, "t", s, 0, 0) for s, n in (("a", 10), ("b", 33)) for i in range(n)]
    weights = spark.createDataFrame([("a", 0.5), ("b", 0.5)], "source string, weight double")
    got = sorted((r.position, r.source) for r in M.mix(spark.createDataFrame(rows, SCHEMA), weights, block=4).collect())
    assert [p for p, _ in got] == list(range(43))
    assert "".join(s for _, s in got) == "aaaabbbb" * 2 + "aabbbb" + "b" * 21


def test_odd_rows(spark):
    rows = [(1, "x", None, 1, 1), (1, "x", None, 1, 1), (None, None, "a", 1, 1), (2, "", "a", 1, 1), (3, "z" * 100_000, "b", 1, 1)]
    docs = spark.createDataFrame(rows, SCHEMA)
    got = M.mix(docs)
    assert got.columns == [*docs.columns, "slot", "released", "due", "position"]
    assert sorted(r.position for r in got.collect()) == [0, 1, 2, 3, 4]
    assert M.mix(docs.where("false")).count() == 0
    assert sorted(map(str, M.ordered(docs).collect())) == sorted(map(str, docs.collect()))


def test_ordered_files_follow_the_schedule(spark, tmp_path):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    place = {r.doc_id: r.position for r in M.mix(docs.select("doc_id", "source")).collect()}
    M.ordered(docs).write.parquet(str(tmp_path / "out"))
    back = spark.read.parquet(str(tmp_path / "out")).select("doc_id", "_metadata.file_name", "_metadata.row_index").collect()
    got = [place[r.doc_id] for r in sorted(back, key=lambda r: (r.file_name, r.row_index))]
    assert got == sorted(got) and len(got) == 1000


@pytest.mark.parametrize("sf", ["0.001", "0.01"])
def test_against_sql(spark, sf):
    path = f"/root/testdata/sf{sf}/documents.parquet"
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{path}'")
    got = sorted(tuple(r) for r in M.mix(spark.read.parquet(path).select("doc_id", "source")).collect())
    assert got == sorted(con.execute(M.ORACLE).fetchall())
