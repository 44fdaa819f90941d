"""The entry module: names agree, and it works where the training-data folder is missing."""

import subprocess
import sys

import __spark_entry__ as entry


def test_names_agree():
    assert set(entry.oracle_sql()) <= set(entry.queries()) and len(entry.queries()) > 90


def test_works_without_llm():
    code = "import sys; sys.modules['sigscreen.llm'] = None; import __spark_entry__ as e; assert e.llm is None and len(e.queries()) > 80 and not any(n.startswith('op') for n in e.queries())"
    assert subprocess.run([sys.executable, "-c", code], capture_output=True).returncode == 0


def test_flagship(spark):
    assert entry.entry(spark).columns == ["file_id", "sig_id"]
    assert {(r.file_id, r.sig_id) for r in entry.entry(spark).collect()} == {(r.file_id, r.sig_id) for r in entry.queries()["exact_literal_scan"](spark, "/root/testdata/sf0.001").collect()}
