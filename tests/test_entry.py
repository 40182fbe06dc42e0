import os
import shutil
import subprocess
import sys

HERE = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def test_entry_without_the_text_operators(tmp_path):
    """With the folders of the text operators deleted the entry point imports and offers everything else."""
    gone = shutil.ignore_patterns("llm", ".git", "__pycache__")
    for pipeline in (True, False):
        copy = tmp_path / f"copy{pipeline}"
        shutil.copytree(HERE, copy, ignore=gone)
        if not pipeline:
            (copy / "corpus_pipeline.py").unlink(missing_ok=True)
        code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert q and set(o) <= set(q); print(len([n for n in q if n.startswith('op') and n[2].isdigit() or n == 'pipeline']))"
        out = subprocess.run([sys.executable, "-c", code], cwd=copy, env={**os.environ, "PYTHONPATH": str(copy)}, capture_output=True, text=True, check=False)
        assert out.returncode == 0, out.stderr
        assert out.stdout.strip() == "0"
