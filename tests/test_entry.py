"""The entry module: it imports without a session, and its registry is whole."""

import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parents[1]


def test_import_without_a_session():
    run = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert set(o) <= set(q) and len(q) > 200, len(q)"
    subprocess.run([sys.executable, "-c", run], cwd=ROOT, check=True)


def test_entry(spark):
    sys.path.insert(0, str(ROOT))
    import __spark_entry__

    rows = __spark_entry__.entry(spark)
    assert rows.columns == ["var", "node_id", "dst_var", "dst"] and rows.count() > 0
