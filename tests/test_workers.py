"""Queries where Python workers can't import the package, as on a cluster that has no copy of it."""

import os
import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parents[1]
SCRIPT = """
import sys
sys.path.insert(0, {root!r})
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.checkpoint.dir", "file://{folder}/shared").config("spark.sql.warehouse.dir", "{folder}/warehouse").getOrCreate()
{load}
for name in {names!r}:
    QUERIES[name](spark, {small!r}).write.format("noop").mode("overwrite").save()
print("all ran")
"""


def run_elsewhere(folder, small: str, load: str, names: list[str]) -> None:
    """Run the queries from another folder, in a process of their own whose workers find nothing of the repository."""
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    code = SCRIPT.format(root=str(ROOT), folder=folder, load=load, names=names, small=small)
    done = subprocess.run([sys.executable, "-c", code], cwd=folder, env=env, capture_output=True, text=True, timeout=600)
    assert "all ran" in done.stdout, done.stderr[-3000:]


def test_queries_without_the_package(small, tmp_path):
    run_elsewhere(tmp_path, small, "from spectralayout.plans.experiments import QUERIES", ["bfs_per_task", "block_bfs", "vector_cgs_s2", "partition_pixels"])
