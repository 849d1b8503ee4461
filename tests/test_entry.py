"""The entry module works with and without the training-data operators."""

import subprocess
import sys


def test_entry_has_rows(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())


def test_imports_without_training_data_operators():
    code = "import sys; sys.modules['rulemill.llm'] = None; import __spark_entry__ as e; q = e.queries(); assert 'pipeline' not in q and len(q) > 200, len(q)"
    subprocess.run([sys.executable, "-c", code], check=True, timeout=120)
