"""Registered queries against their SQL, and the entry point."""

import math
import os
import subprocess
import sys

import duckdb
import pytest

import __spark_entry__ as entry
from boxdigest import catalog

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
FEW = ["m_line_dp_weighted", "m_line_min_size", "m_greedy_pair", "c_audited_loss", "m_curve_grouping", "o_agg_quantiles", "m_pyramid_nodes", "m_level_descent", "m_budget_descent", "b_kmeans_lloyd", "o_join_asof", "o_win_rank", "o_agg_rollup_levels", "s_tumbling", "s_late", "o_pyramid_source", "u_sql_surface", "m_attr_counts"]


@pytest.fixture(scope="module")
def tables(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')")
    return con


def rows_of(frame):
    frame = frame[sorted(frame.columns)]
    clean = lambda v: None if v is None or str(v) == '<NA>' or (isinstance(v, float) and math.isnan(v)) else round(float(v), 6) if isinstance(v, (int, float)) or hasattr(v, "dtype") else str(v)
    return sorted([tuple(clean(v) for v in r) for r in frame.itertuples(index=False, name=None)], key=str)


@pytest.mark.parametrize("name", FEW)
def test_query_equals_its_sql(spark, sf_dir, tables, name):
    got = catalog.queries()[name](spark, sf_dir).toPandas()
    want = tables.sql(catalog.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows_of(got) == rows_of(want)


def test_range_source_reads_its_table(spark, sf_dir, tables):
    """One range for each part, not numbers of the query's own."""
    made = catalog.queries()["o_range_source"](spark, sf_dir)
    assert made.inputFiles()
    got, want = made.toPandas(), tables.sql(catalog.oracle_sql()["o_range_source"]).df()
    assert len(got) == tables.sql("SELECT sum(p_size) FROM part").fetchall()[0][0]
    assert sorted(got.columns) == sorted(want.columns)
    order = ["id", "no"]
    assert (got.sort_values(order)[[*order, "x", "y"]].to_numpy(float) == want.sort_values(order)[[*order, "x", "y"]].to_numpy(float)).all()


def test_entry(spark):
    rows = entry.entry(spark).collect()
    assert 0 < len(rows) <= 8


def test_names():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(catalog.queries()) > 140


def test_rest_stands_without_the_text_subpackage(tmp_path):
    """The entry point imports and offers the engine's queries where the subpackage is gone."""
    root = os.path.dirname(os.path.abspath(entry.__file__))
    for name in ("boxdigest", "__spark_entry__.py"):
        os.symlink(f"{root}/{name}", tmp_path / name) if name.endswith(".py") else None
    os.mkdir(tmp_path / "boxdigest")
    for name in os.listdir(f"{root}/boxdigest"):
        if name not in ("llm", "__pycache__"):
            os.symlink(f"{root}/boxdigest/{name}", tmp_path / "boxdigest" / name)
    os.unlink(tmp_path / "__spark_entry__.py")
    with open(f"{root}/__spark_entry__.py") as f:
        (tmp_path / "__spark_entry__.py").write_text(f.read())
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 140 and not any(n.startswith('op') or n == 'pipeline' for n in q); e.oracle_sql()"
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    subprocess.run([sys.executable, "-B", "-c", code], cwd=tmp_path, env=env, check=True)
