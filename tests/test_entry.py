import os
import subprocess
import sys

import __spark_entry__ as entry


def test_registry_and_flagship(spark):
    queries, sql = entry.queries(), entry.oracle_sql()
    assert set(sql) <= set(queries) and len(queries) > 150
    assert entry.entry(spark).count() >= 0


def test_registry_needs_no_session():
    root = os.path.dirname(os.path.abspath(entry.__file__))
    subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; e.queries(); e.oracle_sql()"], cwd=root, check=True)
