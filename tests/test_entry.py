"""The registered queries against DuckDB on the smallest tables."""

import math
import os
import pathlib
import shutil
import subprocess
import sys

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from gridtop import workloads
from gridtop.operators import queries as operators
from gridtop.sources import tables


def norm(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 6)
    return v if v is None or isinstance(v, (int, bool)) else str(v)


#: Sides of 20 and more exceed the ten suppliers of the smallest tables, and Spark's queries fit the box to the grid.
SMALL_GRID = {"w_size_20_overlap", "w_size_20_disjoint", "w_size_30_overlap", "w_size_30_disjoint"}
NAMES = sorted((set(workloads.ORACLES) | set(operators.ORACLES)) - SMALL_GRID)


@pytest.mark.parametrize("name", NAMES)
def test_oracle(spark, duck, sf_dir, name):
    df = entry.queries()[name](spark, sf_dir)
    want = duck.sql(entry.oracle_sql()[name])
    assert sorted(df.columns) == sorted(want.columns)
    got = sorted(([norm(x) for x in r] for r in df.select(*want.columns).collect()), key=str)
    assert got == sorted(([norm(x) for x in r] for r in want.fetchall()), key=str)


#: Looked at more closely below.
MEASURED = {"w_comm", "w_delays", "w_groups", "w_variants", "w_tile_storage", "w_scale_work"}


@pytest.mark.parametrize("name", sorted((set(workloads.QUERIES) | set(operators.QUERIES)) - set(workloads.ORACLES) - set(operators.ORACLES) - MEASURED))
def test_runs(spark, sf_dir, name):
    assert entry.queries()[name](spark, sf_dir).count() > 0


def test_entry(spark):
    rows = entry.entry(spark).collect()
    assert [r["rank"] for r in rows] == list(range(1, len(rows) + 1)) and rows


def test_methods_agree_on_a_table(spark, sf_dir):
    for name in ("w_hot_disjoint", "w_sparse_hour_disjoint", "w_text_hot"):
        want = None
        for method in ("exhaustive", "exhaustive+slide", "progressive", "progressive+slide", "progressive+slide+density", "progressive+slide+tiledensity", "progressive+slide+tilesum", "auto"):
            got = [tuple(r) for r in workloads.workload(name, method)(spark, sf_dir).orderBy("rank").collect()]
            want = want or got
            assert got == want, (name, method)


def test_density_visits_fewer_tiles(spark):
    share = {r["bound"]: r["share"] for r in workloads.w_methods(spark, "/root/testdata/sf0.01").collect()}
    assert share["max"] > share["chunk"] > share["tile"] > share["tilesum"]


def test_planted_scale(spark, sf_dir):
    """Nearly all answers are planted boxes, and what is visited doesn't grow as the cells do."""
    rows = workloads.w_scale_work(spark, sf_dir).collect()
    assert all(r["n_planted"] == r["n_answers"] == 10 for r in rows)
    assert rows[-1]["n_cells"] == 16 * rows[0]["n_cells"] and rows[-1]["boxes_scored"] < 8 * rows[0]["boxes_scored"]


def test_work_of_the_measured_workloads(spark, sf_dir):
    for r in workloads.w_comm(spark, sf_dir).collect():
        assert r["within"] and r["messages"] == r["requests"] + r["replies"] + r["announcements"] and r["halo_bytes"] > 0 and r["reply_bytes"] > 0
    rows = workloads.w_delays(spark, sf_dir).collect()
    assert {(r["grid"], r["sliding"]) for r in rows} == {(g, s) for g in ("sales_hot", "synthetic") for s in (True, False)} and all(r["n_answers"] == 10 for r in rows)
    same = workloads.w_groups(spark, sf_dir).collect()
    assert all(r["same"] and r["messages"] <= r["bound"] for r in same) and [r["groups"] for r in same] == [1, 2, 4, 8]
    assert all(r["same"] for r in workloads.w_variants(spark, sf_dir).collect())
    kb = [r["kb"] for r in workloads.w_tile_storage(spark, sf_dir).orderBy("tile").collect()]
    assert kb == sorted(kb, reverse=True)


def test_readers_and_sinks(spark, tmp_path):
    rows = spark.createDataFrame([(1, 2.5), (2, -1.0)], "a long, b double")
    for fmt in ("csv", "json", "orc", "parquet"):
        tables.write_answers(rows, f"{tmp_path}/{fmt}", fmt)
        assert sorted(map(tuple, tables.read_any(spark, f"{tmp_path}/{fmt}", fmt, "a long, b double").collect())) == [(1, 2.5), (2, -1.0)]
    tables.write_answers(rows.select(F.col("a").cast("string")), f"{tmp_path}/text", "text")
    assert sorted(r[0] for r in tables.read_any(spark, f"{tmp_path}/text", "text").collect()) == ["1", "2"]


def test_the_rest_works_without_the_optional_operators(tmp_path):
    """Imported and asked for its queries in a copy without those folders."""
    root = pathlib.Path(workloads.__file__).parents[1]
    shutil.copytree(root / "gridtop", tmp_path / "gridtop", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), any(n[:2] == 'op' and n[2].isdigit() for n in e.queries()), len(e.oracle_sql()))"], cwd=tmp_path, env={**os.environ, "PYTHONPATH": str(tmp_path)}, capture_output=True, text=True)
    assert said.stdout.split() == [str(len(workloads.QUERIES) + len(operators.QUERIES)), "False", str(len(workloads.ORACLES) + len(operators.ORACLES))], said.stderr
