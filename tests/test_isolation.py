"""The engine without its training-data operators."""

import os
import shutil
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def listed(folder):
    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); print(len(q), len(o), any(n.startswith('op') or n == 'pipeline' for n in q))"
    done = subprocess.run([sys.executable, "-c", code], cwd=folder, capture_output=True, text=True, timeout=120)
    assert done.returncode == 0, done.stderr[-2000:]
    return done.stdout.split()


def test_queries_do_not_need_the_operators(tmp_path):
    for name, gone in (("with-pipeline", ()), ("bare", ("corpus_pipeline.py",))):
        copy = tmp_path / name
        copy.mkdir()
        for f in ("__spark_entry__.py", "corpus_pipeline.py"):
            if f not in gone and os.path.exists(os.path.join(ROOT, f)):
                shutil.copy(os.path.join(ROOT, f), copy / f)
        shutil.copytree(os.path.join(ROOT, "superstep"), copy / "superstep", ignore=shutil.ignore_patterns("llm", "__pycache__"))
        queries, oracles, others = listed(copy)
        assert int(queries) > 200 and int(oracles) > 200 and others == "False"


def test_nothing_else_imports_the_operators():
    for folder, _, files in os.walk(os.path.join(ROOT, "superstep")):
        if "llm" in folder.split(os.sep):
            continue
        for f in files:
            if f.endswith(".py"):
                text = open(os.path.join(folder, f), encoding="utf-8").read()
                assert "import llm" not in text and ".llm" not in text, f
