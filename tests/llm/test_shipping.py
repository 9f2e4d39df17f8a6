import os
import pathlib
import subprocess
import sys

import pytest

REPO = str(pathlib.Path(__file__).resolve().parents[2])
RUN = """
import sys
sys.path.insert(0, {repo!r})
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
import __spark_entry__
print("ROWS", __spark_entry__.queries()[{query!r}](spark, {data!r}).count())
"""


@pytest.mark.parametrize("query,least", [("op4_posting_list_search", 1), ("op6_toxicity", 200)])
def test_workers_need_no_copy_of_the_package(tmp_path, data, query, least):
    """The folder of the repository is on the driver's path alone."""
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    said = subprocess.run([sys.executable, "-c", RUN.format(repo=REPO, query=query, data=data)], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=300)
    assert said.returncode == 0, said.stderr[-3000:]
    assert int(said.stdout.split("ROWS")[-1]) >= least
