"""The entry points where the text operators are not installed."""

import importlib.util
import os
import shutil
import subprocess
import sys

import pytest

from corespan import lineage

HERE = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


@pytest.mark.parametrize("pipeline_too", [True, False])
def test_without_the_text_operators(tmp_path, pipeline_too):
    """With corespan/llm gone the rest works, whether or not corpus_pipeline.py is there."""
    kept = [x for x in ("corespan", "__spark_entry__.py", "corpus_pipeline.py") if os.path.exists(f"{HERE}/{x}")]
    for x in kept:
        if x == "corespan":
            shutil.copytree(f"{HERE}/{x}", tmp_path / x, ignore=shutil.ignore_patterns("llm", "__pycache__"))
        elif pipeline_too or x != "corpus_pipeline.py":
            shutil.copy(f"{HERE}/{x}", tmp_path / x)
    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert q and set(o) <= set(q); print(len(q), [k for k in q if k.startswith('op') or k == 'pipeline'])"
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    got = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=120)
    assert got.returncode == 0, got.stderr
    assert got.stdout.strip().endswith("[]")


def test_queries_and_their_sql():
    import __spark_entry__ as entry

    queries, sql = entry.queries(), entry.oracle_sql()
    assert set(sql) <= set(queries)
    if importlib.util.find_spec("corespan.llm"):
        assert sum(k.startswith("op") and k[2].isdigit() for k in queries) == 10


def test_a_cluster_needs_a_shared_folder(spark):
    class Conf:
        get = staticmethod(lambda key, default=None: default)

    class Held:
        isDefined = staticmethod(lambda: False)

    class Context:
        master = "spark://somewhere:7077"
        _jsc = type("J", (), {"sc": staticmethod(lambda: type("S", (), {"getCheckpointDir": staticmethod(lambda: Held)}))})

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        lineage.shared_dir(type("Session", (), {"conf": Conf, "sparkContext": Context}))
