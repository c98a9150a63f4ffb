import subprocess
import sys

import __spark_entry__ as entry


def test_entry(spark):
    out = entry.entry(spark)
    assert out.columns == ["center_ix", "group", "n", "share", "max_distance"] and sum(r["n"] for r in out.collect()) == 150


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_import_without_llm(tmp_path):
    """Without the llm folder and corpus_pipeline.py the other queries are there."""
    import os
    import shutil

    root = os.path.dirname(os.path.abspath(entry.__file__))
    shutil.copytree(f"{root}/equicenter", tmp_path / "equicenter", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{root}/__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'fair_two_round_billing' in q and not any(n.startswith('op') for n in q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={k: v for k, v in os.environ.items() if k != "PYTHONPATH"})


def test_a_cluster_needs_a_shared_folder(spark):
    import pytest

    from equicenter.plans import scratch

    class Context:
        master = "yarn"

    class Session:
        sparkContext, conf = Context, type("Conf", (), {"get": staticmethod(lambda key, default=None: default)})

    with pytest.raises(RuntimeError):
        scratch.root(Session)
    assert scratch.root(spark)
