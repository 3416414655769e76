"""The driver's contract: names, SQL for known names only, a flagship with rows, imports without a session."""

import subprocess
import sys

import __spark_entry__ as contract


def test_names():
    queries, sql = contract.queries(), contract.oracle_sql()
    assert set(sql) <= set(queries) and len(queries) > 100


def test_import_needs_no_session():
    code = "import __spark_entry__ as e; assert e.queries() and e.oracle_sql()"
    assert subprocess.run([sys.executable, "-c", code], capture_output=True).returncode == 0


def test_entry(spark):
    out = contract.entry(spark)
    assert out.columns == ["doc_id", "query_id"] and out.count() > 0
