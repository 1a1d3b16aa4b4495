"""Queries are listed without a session."""

import subprocess
import sys
from pathlib import Path


def test_queries_without_a_session():
    code = "import __spark_entry__ as e; assert len(e.queries()) > 100 and set(e.oracle_sql()) <= set(e.queries())"
    subprocess.run([sys.executable, "-B", "-c", code], cwd=Path(__file__).resolve().parents[1], check=True, timeout=120)
