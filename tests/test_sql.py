"""A few queries against their SQL at the smallest scale; the driver compares all of them."""

import os
import shutil
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry
from hostrank.plans.queries import QUERIES, SQL
from hostrank.sources.io import TABLES

SOME = ["links_href", "links_trade", "global_rank_docs", "local_rank_vertex_count_docs", "host_rank_local_link_docs", "refine_scores_vertex_local_docs", "accuracy_table_scores_docs", "topk_distance_vertex_docs", "route_progressive_closed_10_docs", "message_bytes_front_counts_click", "query_averages_overlay", "coordinator_messages_overlay", "raw_link_profile_click"]


def norm(v):
    return "NULL" if v is None or v != v else repr(round(v, 8)) if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", SOME)
def test_same_as_sql(spark, sf, name):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from '{sf}/{t}.parquet'")
    got, want = QUERIES[name](spark, sf).toPandas(), c.sql(SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    rows = lambda d: sorted(tuple(norm(x) for x in t) for t in d[sorted(d.columns)].itertuples(index=False, name=None))
    assert rows(got) == rows(want)


def test_entry(spark):
    assert entry.entry(spark).count() == 20
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_entry_works_without_the_operators_folder(tmp_path):
    """All other queries are there, and run, where the training-data folders are gone, with the pipeline's file or without."""
    root = Path(entry.__file__).resolve().parent
    for keep in (True, False):
        copy = tmp_path / str(keep)
        shutil.copytree(root, copy, ignore=shutil.ignore_patterns("llm", ".git", "__pycache__", *([] if keep else ["corpus_pipeline.py"])))
        told = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), len(set(e.oracle_sql()) - set(e.queries())), sum(q.startswith('op') or q == 'pipeline' for q in e.queries()))"], cwd=copy, env=os.environ | {"PYTHONPATH": str(copy)}, capture_output=True, text=True, check=True).stdout.split()
        assert int(told[0]) > 150 and told[1:] == ["0", "0"]
