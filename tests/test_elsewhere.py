"""The engine needs neither its own folder as working directory nor an import path on the workers."""

import os
import subprocess
import sys
from pathlib import Path

SCRIPT = """
import sys
sys.path.insert(0, {repo!r})
from pyspark.sql import SparkSession
import __spark_entry__ as e
spark = SparkSession.builder.master("local[2]").config("spark.sql.shuffle.partitions", "2").config("spark.ui.enabled", "false").getOrCreate()
assert e.entry(spark).count() > 0
for name in ("protocol_nps", "stream_running_totals", "search_passages", "gini_udaf"):
    assert e.queries()[name](spark, {data!r}).count() > 0, name
print("fine")
"""


def test_from_another_folder(tmp_path, small):
    repo = str(Path(__file__).resolve().parent.parent)
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    out = subprocess.run([sys.executable, "-c", SCRIPT.format(repo=repo, data=small)], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=240)
    assert "fine" in out.stdout, out.stderr[-2000:]
