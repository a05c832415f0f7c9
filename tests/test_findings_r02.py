"""What the findings of round 2 were about: each test failed before its finding was settled."""

from math import comb

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from quarry.collection import Collection
from quarry.functions import scores
from quarry.maxent.cells import cells
from quarry.operators import baselines, counts, exact, measure
from quarry.operators.rankers import Best, Task
from quarry.plans import catalog, experiments
from quarry.plans.setup import Setup
from quarry.sources import synthetic
from quarry.sources.tables import load


def against_sql(spark, folder, name, tables):
    """Rows of a query and of its SQL, both as sorted text."""
    db = duckdb.connect()
    for table, path in tables.items():
        db.execute(f"create view {table} as select * from read_parquet('{path}')")
    rows = experiments.catalogue()[name](spark, str(folder))
    cursor = db.execute(catalog.ORACLES[name])
    names = [d[0] for d in cursor.description]
    wanted = sorted(str(tuple(row[names.index(c)] for c in rows.columns)) for row in cursor.fetchall())
    return sorted(str(tuple(row)) for row in rows.collect()), wanted


@pytest.mark.parametrize("name", ["stream_known_words", "stream_index_merge", "stream_dedup", "stream_top_items"])
def test_streams_of_tables_in_folders(spark, sf_dir, tmp_path, name):
    """a table may be a folder of files, of which a filter by the table's name matches none."""
    for table in ("documents", "events"):
        load(spark, sf_dir, table).repartition(3).write.parquet(f"{tmp_path}/{table}.parquet")
    got, wanted = against_sql(spark, tmp_path, name, {t: f"{tmp_path}/{t}.parquet/*.parquet" for t in ("documents", "events")})
    assert got and got == wanted


def test_full_materialisation_of_many_units(spark):
    """130 million tuples of 10,000 equal units were refused; each distinct set is expanded once."""
    names = [f"w{i:02d}" for i in range(24)]
    sets = spark.range(10_000).select(F.col("id").alias("unit_id"), F.array(*map(F.lit, names)).alias("words"), (F.col("id") % 2).cast("double").alias("rating"))
    coll = Collection(sets, (0.0, 1.0))
    vocab = counts.vocabulary(counts.unigram_counts(coll), coll.n)
    rows = baselines.materialise_all(coll, vocab, 4).groupBy(F.size("words").alias("r")).agg(F.count("*").alias("sets"), F.sum("cnt").alias("tuples"), F.sum(F.col("by_rating")[1]).alias("rated")).collect()
    assert sorted(map(tuple, rows)) == [(r, comb(24, r), comb(24, r) * 10_000, comb(24, r) * 5_000) for r in (1, 2, 3, 4)]


def test_triples_with_query_words_are_those_of_all_triples(spark, sf_dir):
    """only sets that hold a query word are counted, and those in full."""
    s = Setup(spark, sf_dir, 3)
    few = s.vocab.orderBy(F.col("df").desc(), "word").limit(20)
    asked = [row["word"] for row in few.orderBy("word").limit(3).collect()]
    wanted = counts.wordset_counts(s.coll, few, 3).where(F.arrays_overlap("words", F.array(*map(F.lit, asked))))
    got = sorted(map(str, counts.triples_with(s.coll, few, asked).collect()))
    assert len(got) > 50 and got == sorted(map(str, wanted.collect()))


@pytest.fixture
def few_vectors(spark, sf_dir, tmp_path):
    """(folder, shares of each row's first 32 values): a folder with 12 embeddings, one of them all 0."""
    rows = load(spark, sf_dir, "embeddings").where("vec_id < 11").unionByName(load(spark, sf_dir, "embeddings").where("vec_id = 11").withColumn("embedding", F.transform("embedding", lambda v: v * 0)))
    rows.write.parquet(f"{tmp_path}/embeddings.parquet")
    values = {row["vec_id"]: np.abs(np.array(row["embedding"], float)) for row in rows.collect()}
    return str(tmp_path), {i: x for i, x in values.items() if x.sum() > 0}


@pytest.mark.parametrize(("name", "work", "columns"), [("solver_convergence", measure.convergence, 4), ("volume_reduction", measure.volume_curve, 1)])
def test_solver_measures_are_over_the_table(spark, few_vectors, name, work, columns):
    """F8, F14: means over all vectors of the table."""
    folder, values = few_vectors
    got = {row["r"]: tuple(row)[1 : 1 + columns] for row in experiments.catalogue()[name](spark, folder).collect()}
    assert sorted(got) == [3, 4, 5]
    for r in (3, 4):
        p = np.array([x[: 2**r] / x[: 2**r].sum() for x in values.values()])
        assert got[r] == pytest.approx([x / len(p) for x in work(r, p)], rel=1e-2)  # the last step of an interval may depend on the batch


def test_step_costs_are_over_the_table(spark, few_vectors):
    """every vector is started and stepped."""
    folder, values = few_vectors
    rows = measure.over_vectors(load(spark, folder, "embeddings"), measure.solver_cost, ["start", "spent", "steps"]).collect()
    assert {row["r"]: row["candidates"] for row in rows} == dict.fromkeys((3, 4, 5), len(values)) and all(row["steps"] >= len(values) for row in rows)
    assert all(row["start_us"] > 0 and row["step_us"] > 0 for row in catalog.QUERIES["solver_step_cost"](spark, folder).collect())


def test_series_are_drawn_from_the_table(spark, few_vectors):
    """a row for each vector, of its own values."""
    folder, values = few_vectors
    rows = {row["cand_id"]: row for row in catalog.QUERIES["synth_uniform"](spark, folder).collect()}
    assert sorted(rows) == sorted(values)
    for i, x in values.items():
        p = x[:8] / x[:8].sum()
        assert rows[i]["c"][0] == pytest.approx((cells(3).A @ p).tolist()) and rows[i]["true_pn"] == pytest.approx([p[-1]])
    kept = {row["series"]: row for row in catalog.QUERIES["synth_correlated"](spark, folder).collect()}
    assert sorted(kept) == sorted(synthetic.SERIES) and all(0 < row["kept"] <= len(values) for row in kept.values()) and kept["C4"]["rejected"] > 0
    for row in synthetic.vector_correlated(load(spark, folder, "embeddings"), "C2").where(F.size("c") > 0).collect():
        _, a, b, c, ab, ac, bc = row["c"][0]
        assert all(0.25 <= max(two) / one <= 0.5 for one, two in ((a, (ab, ac)), (b, (ab, bc)), (c, (ac, bc)))) and all(500 <= x <= 1000 for x in (ab, ac, bc))


@pytest.mark.parametrize("name", ["source_of_candidates", "system_dimensions"])
def test_queries_without_a_table_read_one(spark, sf_dir, tmp_path, name):
    """rows follow the tables, here with some of their rows left out."""
    for table, column in (("documents", "doc_id"), ("lineitem", "l_orderkey"), ("orders", "o_orderkey"), ("part", None)):
        rows = load(spark, sf_dir, table)
        (rows if column is None else rows.where(F.pmod(column, F.lit(7)) > 2)).write.parquet(f"{tmp_path}/{table}.parquet")
    got, wanted = against_sql(spark, tmp_path, name, {t: f"{tmp_path}/{t}.parquet/*.parquet" for t in ("documents", "lineitem", "orders", "part")})
    assert got and got == wanted


def test_scores_are_rounded_as_in_sql(spark):
    """F4 to F6: values at a half of the last decimal are ordered as SQL orders them, by Spark and in a task."""
    values = [(2 * i + 1) * 5e-7 + 2 for i in range(4_000)] + [i / 128 for i in range(256)]
    db = duckdb.connect()
    wanted = [db.execute("select round(?::double, 6)", [x]).fetchone()[0] for x in values]
    frame = spark.createDataFrame([(x, float(i % 7), [f"w{i:05d}"]) for i, x in enumerate(values)], "score double, est double, words array<string>")
    got = {row["words"][0]: row["x"] for row in frame.select("words", scores.rounded(F.col("score")).alias("x")).collect()}
    assert [got[f"w{i:05d}"] for i in range(len(values))] == wanted and scores.rounded_batch(np.array(values)).tolist() == wanted
    order = sorted(range(len(values)), key=lambda i: (wanted[i], -float(i % 7), f"w{i:05d}"))[:500]
    assert [row["words"][0] for row in exact.top(frame, 500, "min").orderBy("rank").collect()] == [f"w{i:05d}" for i in order]
    best = Best(Task("avg", "min", 500, 2, (10, 10), (1.0,)))
    x = np.array(values)
    best.add([[f"w{i:05d}"] for i in range(len(x))], x, np.arange(len(x)) % 7 * 1.0, x, x, np.zeros(len(x), int), "solved")
    assert [row[2][0] for row in best.rows] == [f"w{i:05d}" for i in order]
