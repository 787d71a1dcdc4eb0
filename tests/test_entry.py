"""The driver's entry works with and without the training-data operators."""

from __future__ import annotations

import os
import shutil
import subprocess
import sys

REPO = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
ASK = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert set(o) <= set(q); print(len(q), 'pipeline' in q)"


def ask(folder: str) -> list[str]:
    done = subprocess.run([sys.executable, "-B", "-c", ASK], cwd=folder, env=os.environ | {"PYTHONPATH": ""}, capture_output=True, text=True, timeout=120)
    assert not done.returncode, done.stderr[-2000:]
    return done.stdout.split()


def test_entry_without_the_operators(tmp_path):
    shutil.copytree(f"{REPO}/phrasecat", tmp_path / "phrasecat", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{REPO}/__spark_entry__.py", tmp_path)
    n, pipeline = ask(str(tmp_path))
    assert int(n) > 100 and pipeline == "False"


def test_registry_without_spark_jars(tmp_path):
    import pyspark

    real, fake = os.path.dirname(pyspark.__file__), tmp_path / "site" / "pyspark"
    fake.mkdir(parents=True)
    for name in os.listdir(real):
        if name != "jars":
            os.symlink(os.path.join(real, name), fake / name)
    ask_ = "import os, pyspark; assert not os.path.exists(os.path.join(os.path.dirname(pyspark.__file__), 'jars')); " + ASK
    env = {k: v for k, v in os.environ.items() if k != "SPARK_HOME"} | {"PYTHONPATH": str(tmp_path / "site")}
    done = subprocess.run([sys.executable, "-B", "-c", ask_], cwd=REPO, env=env, capture_output=True, text=True, timeout=120)
    assert not done.returncode, done.stderr[-2000:]
    assert int(done.stdout.split()[0]) > 100


def test_entry_of_the_repository():
    here = os.path.isdir(f"{REPO}/phrasecat/llm") and os.path.exists(f"{REPO}/corpus_pipeline.py")
    n, pipeline = ask(REPO)
    assert int(n) > 100 and pipeline == str(here)


def test_flagship(spark):
    sys.path.insert(0, REPO)
    import __spark_entry__

    report = __spark_entry__.entry(spark)
    assert report.columns == ["cluster", "size", "density", "is_categorical", "top_phrases"] and report.count() > 0
