"""The driver's entry: it imports with and without the training-data subpackage, and names match."""

import os
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).columns == ["qid", "fp_id", "inter", "uni", "score"]
    assert set(e.oracle_sql()) <= set(e.queries())


def test_without_the_subpackage():
    code = "import sys; sys.modules['bitsim.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; assert e.queries() and not any(n.startswith('op') or n == 'pipeline' for n in e.queries())"
    subprocess.run([sys.executable, "-c", code], cwd=ROOT, check=True)
