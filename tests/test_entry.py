import os
import shutil
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def test_rest_works_without_the_corpus_operators(tmp_path):
    for name in ("sensegroup", "__spark_entry__.py"):
        at = os.path.join(ROOT, name)
        (shutil.copytree if os.path.isdir(at) else shutil.copy)(at, tmp_path / name)
    shutil.rmtree(tmp_path / "sensegroup" / "llm", ignore_errors=True)
    code = "import __spark_entry__ as e; q = e.queries(); assert not any(k.startswith('op') for k in q) and 'pipeline' not in q and set(e.oracle_sql()) <= set(q) and len(q) > 100"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={k: v for k, v in os.environ.items() if k != "PYTHONPATH"})


def test_a_pipeline_without_its_folder_is_left_out(tmp_path):
    if not os.path.exists(os.path.join(ROOT, "corpus_pipeline.py")):
        return
    for name in ("sensegroup", "__spark_entry__.py", "corpus_pipeline.py"):
        at = os.path.join(ROOT, name)
        (shutil.copytree if os.path.isdir(at) else shutil.copy)(at, tmp_path / name)
    shutil.rmtree(tmp_path / "sensegroup" / "llm", ignore_errors=True)
    code = "import __spark_entry__ as e; q = e.queries(); assert not any(k.startswith('op') and k[2].isdigit() for k in q) and 'pipeline' not in q"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={k: v for k, v in os.environ.items() if k != "PYTHONPATH"})


def test_nothing_outside_imports_the_corpus_operators():
    for folder, _, names in os.walk(os.path.join(ROOT, "sensegroup")):
        if os.path.basename(folder) == "llm":
            continue
        for name in (n for n in names if n.endswith(".py")):
            assert "llm" not in open(os.path.join(folder, name)).read(), name
