"""Every query runs, and equals its SQL where it has one."""

import os
import re
import subprocess
import sys

import pytest

import __spark_entry__ as entry
from dpcorpus.plans import registry
from tests.conftest import ROOT, SF


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_sql_twins(same_rows, name):
    same_rows(registry.queries()[name], registry.oracle_sql()[name])


@pytest.mark.parametrize("name", sorted(set(registry.queries()) - set(registry.oracle_sql())))
def test_others_run(spark, name):
    df = registry.queries()[name](spark, SF)
    assert df.columns and df.count() >= 0


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_the_flagship_has_one_shuffle_and_reads_one_column(spark):
    plan = registry.queries()["hist_released"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and re.search(r"FileScan parquet \[text#\d+\]", plan) and plan.count("regexp_extract_all") == 1


@pytest.mark.parametrize("gone", [("llm", "corpus_pipeline.py"), ("llm",)])
def test_works_without_the_training_data_subpackage(tmp_path, gone):
    """The entry point works where the subpackage is absent, with the pipeline's file or without."""
    import shutil

    shutil.copytree(ROOT, tmp_path / "repo", ignore=shutil.ignore_patterns(".git", *gone, "__pycache__", "spark-warehouse"))
    code = f"""
import __spark_entry__ as e
from pyspark.sql import SparkSession
q = e.queries()
assert 'hist_released' in q and 'pipeline' not in q and not any(k.startswith('op') and k[2].isdigit() for k in q) and set(e.oracle_sql()) <= set(q)
spark = SparkSession.builder.master('local[2]').config('spark.ui.enabled', 'false').getOrCreate()
assert q['words_split'](spark, {SF!r}).count() > 0
"""
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path / "repo", check=True, timeout=200, env={**os.environ, "PYTHONPATH": str(tmp_path / "repo")})


def test_an_error_inside_the_subpackage_is_not_hidden(tmp_path):
    import shutil

    if not (ROOT / "dpcorpus" / "llm").exists():
        pytest.skip("the subpackage is absent")
    shutil.copytree(ROOT, tmp_path / "repo", ignore=shutil.ignore_patterns(".git", "__pycache__", "spark-warehouse"))
    (tmp_path / "repo" / "dpcorpus" / "llm" / "registry.py").write_text("import no_such_module\n")
    run = subprocess.run([sys.executable, "-c", "import __spark_entry__"], cwd=tmp_path / "repo", timeout=100, env={**os.environ, "PYTHONPATH": str(tmp_path / "repo")}, capture_output=True)
    assert run.returncode and b"no_such_module" in run.stderr


@pytest.mark.parametrize("name", ["privacy_grid", "recursive_cte", "sharding_overlooked", "training_epsilon_grid"])
def test_grids_follow_their_tables(spark, tmp_path, name):
    """Of fewer documents and lines the result is another one."""
    for t in ("documents", "lineitem"):
        spark.read.parquet(f"{SF}/{t}.parquet").limit(60).write.parquet(f"{tmp_path}/{t}.parquet")
    few, all_rows = (registry.queries()[name](spark, x).collect() for x in (str(tmp_path), SF))
    assert few and all_rows and few != all_rows
