"""Executors of a cluster do not have this package: what travels to them must load without it."""

import subprocess
import sys
import textwrap
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parents[2]
SMALL = "/root/testdata/sf0.001"
TEST = """
    import os, sys
    sys.path.insert(0, {root!r})  # of this process only, not of its workers
    from pyspark.sql import SparkSession
    spark = (SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false")
             .config("spark.checkpoint.dir", {folder!r}).getOrCreate())
    def absent(batches):
        import importlib.util
        for b in batches:
            assert importlib.util.find_spec("tallystream") is None
            yield b
    spark.range(4).mapInArrow(absent, "id long").count()
    import __spark_entry__ as e
    for name, run in sorted(e.queries().items()):
        if name.startswith("op") or name == "pipeline":
            run(spark, {small!r}).write.format("noop").mode("overwrite").save()
            print("ran", name, flush=True)
"""


def test_every_query_runs_on_workers_without_the_package(tmp_path):
    if not Path(SMALL).exists():
        pytest.skip("no tables here")
    script = tmp_path / "run.py"
    script.write_text(textwrap.dedent(TEST.format(root=str(ROOT), folder=str(tmp_path / "checkpoint"), small=SMALL)))
    got = subprocess.run([sys.executable, str(script)], cwd=tmp_path, capture_output=True, text=True, timeout=900)
    assert got.stdout.count("ran ") == 11, got.stderr[-3000:]
