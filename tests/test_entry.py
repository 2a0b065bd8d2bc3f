"""The driver contract."""

import os
import shutil
import subprocess
import sys

import pytest

import __spark_entry__ as e


def test_entry(spark):
    assert e.entry(spark).count() > 0


def test_oracles_belong_to_queries():
    assert set(e.oracle_sql()) <= set(e.queries()) and len(e.queries()) > 100


@pytest.mark.parametrize("name", ["cut_blocks", "roundtrip_rd_zzz", "join_asof_bale", "plan_cheapest", "read_range"])
def test_oracle(spark, data, name):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "events", "pages", "labels"):
        con.sql(f"create view {t} as select * from '{data}/{t}.parquet'")
    df = e.queries()[name](spark, data)
    cols = sorted(df.columns)
    norm = lambda v: round(v, 6) if isinstance(v, float) else v
    got = sorted((tuple(norm(r[c]) for c in cols) for r in df.collect()), key=repr)
    r = con.sql(e.oracle_sql()[name])
    at = [r.columns.index(c) for c in cols]
    assert sorted(r.columns) == cols and got == sorted((tuple(norm(x[i]) for i in at) for x in r.fetchall()), key=repr)


ALONE = """
import sys
sys.path.insert(0, {root!r})
import __spark_entry__ as e
assert not any(q.startswith("op") and q[2].isdigit() for q in e.queries()) and "pipeline" not in e.queries() and set(e.oracle_sql()) <= set(e.queries())
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
assert e.queries()["cut_blocks"](spark, {data!r}).count() > 0
"""


def run_alone(code: str, cwd) -> None:
    """A driver of its own; its workers start in cwd and do not have the repository on their path."""
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    done = subprocess.run([sys.executable, "-c", code], cwd=cwd, env=env, capture_output=True, text=True, timeout=900)
    assert done.returncode == 0, done.stderr[-3000:]


def test_without_training_data_subpackage(tmp_path, data):
    """The registry works when the subpackage, its tests and corpus_pipeline.py are deleted."""
    here = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    copy = tmp_path / "copy"
    shutil.copytree(here, copy, ignore=shutil.ignore_patterns(".git", "llm", "corpus_pipeline.py", "__pycache__"))
    run_alone(ALONE.format(root=str(copy), data=data), tmp_path)


CLEAN = """
import sys
sys.path.insert(0, {root!r})
import __spark_entry__ as e
from pyspark.sql import SparkSession
conf = {{"spark.ui.enabled": "false", "spark.sql.shuffle.partitions": "2", "spark.sql.session.timeZone": "UTC"}}
spark = SparkSession.builder.master("local[4]").config(map=conf).getOrCreate()
for name in {names!r}:
    if name in e.queries():
        assert e.queries()[name](spark, {data!r}).count() > 0, name
"""


def test_workers_without_the_repository(tmp_path, data):
    """Code travels by value: nothing that runs on a worker imports the package there."""
    names = ["udtf_read_bytes", "datasource_blocks", "roundtrip_rd_zzz", "adaptive_dictionary", "cut_blocks_streamed", "access_dict_disk", "op1_ngram_jaccard_join", "op3_exact_top_k", "op5_token_planes", "op8_substring_dedup", "op10_embedding_near_dedup"]
    run_alone(CLEAN.format(root=os.path.dirname(os.path.dirname(os.path.abspath(__file__))), names=names, data=data), tmp_path)
