import subprocess
import sys

from tests.conftest import ROOT


def test_entry_without_the_corpus_operators(tmp_path):
    """The library works where hotregion/llm and corpus_pipeline.py are gone."""
    code = "import sys, importlib.abc\nclass Gone(importlib.abc.MetaPathFinder):\n    def find_spec(self, name, path, target=None):\n        if name.startswith(('hotregion.llm', 'corpus_pipeline')):\n            raise ModuleNotFoundError(name, name=name)\nsys.meta_path.insert(0, Gone())\nimport __spark_entry__ as e\nassert len(e.queries()) > 100 and not any(n.startswith('op') and n[2].isdigit() for n in e.queries())\nassert set(e.oracle_sql()) <= set(e.queries())\n"
    assert subprocess.run([sys.executable, "-c", code], cwd=ROOT, capture_output=True, text=True).returncode == 0


def test_entry_answers(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 5
    assert set(e.oracle_sql()) <= set(e.queries())
