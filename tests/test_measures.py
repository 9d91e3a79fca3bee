"""Measures that read Spark's own records."""

from __future__ import annotations

import subprocess
import sys

from conftest import ROOT

FORGETFUL = """
import json
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from deferview.functions.measures import work

spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").config("spark.ui.retainedStages", {kept}).config("spark.sql.autoBroadcastJoinThreshold", -1).getOrCreate()
o = spark.read.parquet("{sf}/orders.parquet")

def query():
    return o.groupBy("o_custkey").count().join(o, "o_custkey").groupBy("o_orderstatus").agg(F.sum("count"))

for _ in range({before}):
    query().collect()
print(json.dumps(work(spark, query)))
"""


def _work(sf, kept, before):
    code = FORGETFUL.format(sf=sf, kept=kept, before=before)
    return subprocess.run([sys.executable, "-c", code], cwd=ROOT, capture_output=True, text=True, timeout=300)


def test_work_counts_all_rows_when_spark_forgets_skipped_stages(sf):
    want, got = _work(sf, 1000, 0), _work(sf, 8, 6)
    assert got.returncode == 0, got.stderr[-2000:]
    assert got.stdout.split("\n")[-2] == want.stdout.split("\n")[-2]


def test_work_says_so_when_spark_forgets_stages_that_have_run(sf):
    got = _work(sf, 1, 0)
    assert got.returncode and "raise spark.ui.retainedStages" in got.stderr
