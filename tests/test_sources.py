from graphs import adjacency, all_ecc

from corespan.graph import build_graph
from corespan.operators.diameter import exact_diameter
from corespan.sources import edges, generated, store


def write(tmp_path, text):
    (tmp_path / "edges.txt").write_text(text)
    return str(tmp_path / "edges.txt")


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_edge_list(spark, tmp_path):
    path = write(tmp_path, "# a comment\n1 2\n\n2\t3 0.5\nx y\n  3   1\n")
    assert rows(edges.read_edge_list(spark, path)) == [(1, 2), (2, 3), (3, 1)]


def test_coordinate(spark, tmp_path):
    path = write(tmp_path, "%%Matrix coordinate\n% more\n3 3 2\n1 2 5.0\n3 1 1.0\n")
    assert rows(edges.read_coordinate(spark, path)) == [(0, 1), (2, 0)]


def test_dimacs(spark, tmp_path):
    path = write(tmp_path, "c road\np sp 3 2\na 1 2 7\na 2 3 9\ne 3 1\n")
    assert rows(edges.read_dimacs(spark, path)) == [(1, 2), (2, 3), (3, 1)]


def test_formats(spark, tmp_path):
    table = spark.createDataFrame([(1, 2), (2, 3)], "src bigint, dst bigint")
    for fmt in ("parquet", "orc", "json"):
        table.write.format(fmt).save(str(tmp_path / fmt))
        assert rows(edges.read_edges(spark, str(tmp_path / fmt), fmt)) == [(1, 2), (2, 3)]
    table.write.option("header", "true").csv(str(tmp_path / "csv"))
    assert rows(edges.read_edges(spark, str(tmp_path / "csv"), "csv")) == [(1, 2), (2, 3)]


def test_dictionary(spark):
    words = [f"w{i % 37}" for i in range(200)] + ["é", "", None]
    got = rows(edges.dictionary(spark.createDataFrame([(w,) for w in words], "value string")))
    assert got == [(w, i) for i, w in enumerate(sorted({w for w in words if w is not None}, key=lambda w: w.encode()))]


def test_store(spark, tmp_path):
    g = build_graph(generated.lattice(spark, 4, 5), "lattice")
    path = str(tmp_path / "g")
    store.save_graph(g, path, 4)
    back = store.load_graph(spark, path)
    assert (back.n, back.m, back.name) == (20, 31, "lattice")
    assert rows(back.half_edges) == rows(g.half_edges)
    some = store.edges_of(spark, path, [0, 7])
    assert rows(some) == sorted(r for r in rows(g.half_edges) if r[0] in (0, 7))
    assert "PartitionFilters: [bucket" in some._jdf.queryExecution().executedPlan().toString()
    store.write_metrics(exact_diameter(back)[0], str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).first().max_component_diameter == 7


def test_generated(spark):
    want = {
        "path": (generated.path(spark, 9), 8),
        "cycle": (generated.cycle(spark, 9), 4),
        "star": (generated.star(spark, 6), 2),
        "complete": (generated.complete(spark, 6), 1),
        "lattice": (generated.lattice(spark, 3, 7), 8),
        "torus": (generated.torus(spark, 5, 6), 5),
        "comb": (generated.comb(spark, 6), 7),
        "tree": (generated.binary_tree(spark, 4), 8),
    }
    for name, (df, diameter) in want.items():
        assert exact_diameter(build_graph(df, name))[0].first().max_component_diameter == diameter, name
    for df in (generated.random_pairs(spark, 30, 40), generated.rmat(spark, 6, 60)):
        assert exact_diameter(build_graph(df))[0].first().max_component_diameter == max(all_ecc(adjacency(rows(df))).values())
