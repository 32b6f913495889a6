import os
import subprocess
import sys


def test_names_are_known_without_a_session():
    """Tools list the queries before any session exists."""
    top = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    code = "import __spark_entry__ as e; q = e.queries(); s = e.oracle_sql(); assert len(q) > 200 and set(s) <= set(q)"
    done = subprocess.run([sys.executable, "-c", code], cwd=top, capture_output=True, text=True, timeout=120)
    assert done.returncode == 0, done.stderr[-800:]
