import subprocess
import sys
from pathlib import Path

import pytest

import __spark_entry__ as e

ROOT = Path(__file__).resolve().parents[1]
SMALL = "/root/testdata/sf0.001"


def test_names_and_sql_go_together():
    q = e.queries()
    assert set(e.oracle_sql()) <= set(q) and len(q) > 90


def test_entry_runs(spark):
    if not Path(SMALL).exists():
        pytest.skip("no tables here")
    assert e.entry(spark).count() > 0


def test_the_rest_imports_without_the_training_data_operators(tmp_path):
    """A copy of the repository without the subpackage still has its other queries."""
    import shutil

    shutil.copytree(ROOT / "tallystream", tmp_path / "tallystream", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); print(len(q), sum(k.startswith('op') for k in q), 'pipeline' in q)"
    got = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, capture_output=True, text=True, timeout=120)
    n, ops, pipe = got.stdout.split()[-3:]
    assert int(n) > 80 and ops == "0" and pipe == "False", got.stderr[-500:]


def test_a_query_runs_without_them_and_a_missing_part_is_an_error(tmp_path):
    import shutil

    if not Path(SMALL).exists():
        pytest.skip("no tables here")
    shutil.copytree(ROOT / "tallystream", tmp_path / "tallystream", ignore=shutil.ignore_patterns("__pycache__"))
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    run = lambda code: subprocess.run([sys.executable, "-c", code], cwd=tmp_path, capture_output=True, text=True, timeout=240)
    if (tmp_path / "tallystream" / "llm").exists():
        got = run("import __spark_entry__ as e; e.queries()")
        assert got.returncode and "corpus_pipeline" in got.stderr
        shutil.rmtree(tmp_path / "tallystream" / "llm")
    start = "from pyspark.sql import SparkSession; s = SparkSession.builder.master('local[2]').config('spark.sql.shuffle.partitions', '2').config('spark.ui.enabled', 'false').getOrCreate()"
    got = run(f"{start}; import __spark_entry__ as e; print('rows', e.queries()['exact_items_words'](s, '{SMALL}').count())")
    assert int(got.stdout.split()[-1]) > 0, got.stderr[-500:]
