"""The driver's contract without the training-data operators, and with a library missing."""

import pathlib
import shutil
import subprocess
import sys

ROOT = pathlib.Path(__file__).resolve().parent.parent


def run(folder, code: str) -> subprocess.CompletedProcess:
    return subprocess.run([sys.executable, "-c", code], cwd=folder, capture_output=True, text=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(folder)})


def without_operators(tmp_path) -> pathlib.Path:
    shutil.copytree(ROOT / "dupest", tmp_path / "dupest", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    return tmp_path


def test_the_rest_stands_alone(tmp_path):
    folder = without_operators(tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert set(e.oracle_sql()) <= set(q) and len(q) > 100; print(sum(k.startswith('op') for k in q), 'pipeline' in q)"
    done = run(folder, code)
    assert done.returncode == 0 and done.stdout.split() == ["0", "False"], done.stderr


def test_what_is_left_of_the_folder_does_no_harm(tmp_path):
    folder = without_operators(tmp_path)
    (folder / "dupest" / "llm" / "__pycache__").mkdir(parents=True)
    assert run(folder, "import __spark_entry__ as e; e.queries()").returncode == 0


def test_a_missing_library_is_an_error(tmp_path):
    """Not a silent loss of operators."""
    if not (ROOT / "dupest" / "llm").exists():
        return
    done = run(ROOT, "import sys; sys.modules['xxhash'] = None; import __spark_entry__")
    assert done.returncode != 0 and "xxhash" in done.stderr
