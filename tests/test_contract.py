import os
import shutil
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def test_queries_can_be_listed_without_a_session():
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"], cwd=ROOT, capture_output=True, text=True)
    assert said.returncode == 0, said.stderr[-500:]


def test_the_rest_works_without_the_corpus_operators(tmp_path):
    copy = tmp_path / "repo"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "llm", "corpus_pipeline.py", "__pycache__", "*.json", "*.md"))
    script = "import __spark_entry__ as e; q = e.queries(); assert q and set(e.oracle_sql()) <= set(q) and not any(n.startswith('op1_') or n == 'pipeline' for n in q); print('works')"
    env = {**os.environ, "PYTHONPATH": str(copy)}
    said = subprocess.run([sys.executable, "-c", script], cwd=copy, env=env, capture_output=True, text=True)
    assert said.stdout.strip() == "works", said.stderr[-800:]
    listed = subprocess.run([sys.executable, "-m", "pytest", "--collect-only", "-q", "tests"], cwd=copy, env=env, capture_output=True, text=True)
    assert listed.returncode == 0, listed.stdout[-800:]


def test_a_missing_library_is_not_taken_for_a_missing_part(tmp_path):
    copy = tmp_path / "repo"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "__pycache__", "*.json", "*.md"))
    script = "import sys; sys.modules['xxhash'] = None\nimport __spark_entry__"
    said = subprocess.run([sys.executable, "-c", script], cwd=copy, env={**os.environ, "PYTHONPATH": str(copy)}, capture_output=True, text=True)
    if os.path.isdir(os.path.join(ROOT, "simjoin", "llm")):
        assert said.returncode != 0 and "xxhash" in said.stderr
    else:
        assert said.returncode == 0, said.stderr[-800:]
