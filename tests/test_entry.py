"""The entry module works with and without the training-text subpackage, and the catalogue agrees with its SQL."""

import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

ROOT = Path(__file__).resolve().parent.parent
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_without_training_text(tmp_path):
    """A copy without the subpackage and the pipeline still imports and lists its queries."""
    import shutil

    shutil.copytree(ROOT / "quarry", tmp_path / "quarry", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(ROOT / "__spark_entry__.py", tmp_path)
    done = subprocess.run([sys.executable, "-B", "-c", "import __spark_entry__ as e; print(len(e.queries()), any(k.startswith('op') for k in e.queries()))"], cwd=tmp_path, capture_output=True, text=True, env={"PYTHONPATH": str(tmp_path), "PATH": "/usr/bin:/bin"}, timeout=100)
    assert done.returncode == 0, done.stderr[-500:]
    assert done.stdout.split()[-1] == "False"


@pytest.mark.parametrize("name", ["vocab_band", "pair_counts_top", "candidates_r3", "maxent_r3_counts", "bounded_surprise_max_r3", "bounded_avg_min_r3", "facet_rollup", "stream_day_counts"])
def test_against_sql(spark, sf_dir, name):
    from quarry.plans import catalog

    db = duckdb.connect()
    for table in TABLES:
        db.execute(f"create view {table} as select * from read_parquet('{sf_dir}/{table}.parquet')")
    rows = catalog.QUERIES[name](spark, sf_dir)
    columns = sorted(rows.columns)
    cursor = db.execute(catalog.ORACLES[name])
    places = [[d[0] for d in cursor.description].index(c) for c in columns]
    wanted = sorted(str(tuple(row[i] for i in places)) for row in cursor.fetchall())
    assert sorted(str(tuple(row[c] for c in columns)) for row in rows.collect()) == wanted
