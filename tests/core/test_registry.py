"""A few registry queries against their SQL on the smallest tables; the driver runs all of them at a larger size."""

import os

import duckdb
import pytest

from lockstride.plans import registry

SOME = ["pagerank_weighted", "labelprop_brand", "fof_adjacent_split", "edge_cut_brand", "join_double", "distinct_actors_parts", "load_multi_source", "halting_vote",
        "op_join_asof", "op_agg_cube", "op_stream_tumbling", "op_formats_roundtrip"]


def rows(df):
    cols = sorted(df.columns)
    return cols, sorted(str(tuple(r)) for r in df[cols].astype(object).itertuples(index=False, name=None))


@pytest.mark.parametrize("name", SOME)
def test_query_equals_sql(spark, sf, name):
    c = duckdb.connect()
    for f in os.listdir(sf):
        c.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{sf}/{f}'")
    assert rows(registry.QUERIES[name](spark, sf).toPandas()) == rows(c.sql(registry.ORACLES[name]).df())


def test_every_oracle_has_a_query():
    assert set(registry.ORACLES) <= set(registry.QUERIES) and len(registry.QUERIES) > 100


def test_entry_imports_without_the_training_part(tmp_path):
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    shutil.copytree(os.path.join(root, "lockstride"), tmp_path / "lockstride", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(os.path.join(root, "__spark_entry__.py"), tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'pagerank_weighted' in q and not any(n.startswith('op1_') for n in q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env=os.environ | {"PYTHONPATH": str(tmp_path)})
