"""The driver contract, with and without the subpackage of training-data operators."""

import shutil
import subprocess
import sys
from pathlib import Path

import __spark_entry__ as entry

ROOT = Path(__file__).resolve().parents[1]


def test_every_sql_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_the_rest_works_without_the_subpackage(tmp_path):
    shutil.copytree(ROOT / "stlayers", tmp_path / "stlayers", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    code = ("import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert 'pipeline' not in q and not any(k.startswith('op') and k[2].isdigit() for k in q); "
            "assert len(q) > 60 and set(o) <= set(q); print('works')")
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    for with_pipeline in (True, False):
        pipeline = tmp_path / "corpus_pipeline.py"
        if with_pipeline and (ROOT / "corpus_pipeline.py").exists():
            shutil.copy(ROOT / "corpus_pipeline.py", pipeline)
        else:
            pipeline.unlink(missing_ok=True)
        done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, capture_output=True, text=True, timeout=120, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)})
        assert "works" in done.stdout, done.stderr
