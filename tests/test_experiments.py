"""Queries added for the experiments: the same rows as SQL, the behaviour the comparisons must show, and counts of three as constraints."""

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from quarry.collection import Collection
from quarry.maxent.cells import cells
from quarry.maxent.ipf import ipf
from quarry.operators import counts
from quarry.operators.candidates import candidates
from quarry.operators.index import around, build
from quarry.operators.rankers import Task, rank_stats
from quarry.operators.solve import estimate, estimate_known, with_triples
from quarry.plans import catalog, experiments
from quarry.sources import synthetic
from quarry.sources.scratch import scratch_root

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
AGAINST_SQL = ["case_study", "score_bounds_avg", "score_bounds_var", "overlap_avg_min", "observed_candidates", "words_of_two_languages", "sketches", "daily_windows", "formats_round_trip", "text_folder", "sql_expand_query", "sql_best_three", "sql_parameters", "rated_by_lexicon", "rated_by_cuts", "words_by_label", "stream_sliding", "stream_late_rows", "stream_known_words", "stream_top_items", "source_of_candidates", "materialise_all_sizes", "stopword_anti", "pair_prune_ratio"]


@pytest.mark.parametrize("name", AGAINST_SQL)
def test_against_sql(spark, sf_dir, name):
    db = duckdb.connect()
    for table in TABLES:
        db.execute(f"create view {table} as select * from read_parquet('{sf_dir}/{table}.parquet')")
    rows = experiments.catalogue()[name](spark, sf_dir)
    columns = sorted(rows.columns)
    cursor = db.execute(catalog.ORACLES[name])
    names = [d[0] for d in cursor.description]
    assert sorted(names) == columns
    wanted = sorted(str(tuple(row[names.index(c)] for c in columns)) for row in cursor.fetchall())
    assert sorted(str(tuple(row[c] for c in columns)) for row in rows.collect()) == wanted


@pytest.fixture(scope="module")
def words(spark):
    draw = np.random.default_rng(3)
    rows = [(i, sorted({w for w, p in zip("abcdef", (0.6, 0.5, 0.5, 0.4, 0.4, 0.3), strict=True) if draw.random() < p})) for i in range(300)]
    return Collection(spark.createDataFrame(rows, "unit_id bigint, words array<string>").withColumn("rating", F.lit(None).cast("double"))), rows


def test_stored_triples_are_constraints(words):
    """Estimates of four words with stored counts of three, against fitting the cells in plain Python."""
    coll, rows = words
    vocab = counts.vocabulary(counts.unigram_counts(coll), coll.n)
    index = build(coll, vocab, None).kept()
    cands = candidates(index, ["a"], 4)
    got = {tuple(r["words"]): r["est"] for r in estimate_known(with_triples(cands, counts.wordset_counts(coll, vocab, 3), 1), index.totals, 4).collect()}
    system, n = cells(4, 3), len(rows)
    assert len(got) == 10
    for names, est in got.items():
        c = np.array([[sum(all(names[i] in ws for i in s) for _, ws in rows) for s in system.subsets]], float)
        assert est == pytest.approx(ipf(c / n, system, tol=1e-11)[0][0, -1] * n, abs=1e-3)
    true = {k: sum(set(k) <= set(ws) for _, ws in rows) for k in got}
    plain = {tuple(r["words"]): r["est"][0] for r in estimate(cands, index.totals, 4).collect()}
    assert sum(abs(got[k] - true[k]) for k in got) <= sum(abs(plain[k] - true[k]) for k in got)


def test_negated_counts_add_nothing(words):
    """Counts of units without a word follow from the known ones: as further rows of the system they change no estimate."""
    _, rows = words
    n, names = len(rows), "abc"
    system = cells(3)
    held = np.array([[w in ws for w in names] for _, ws in rows])
    c = np.array([held[:, list(s)].all(1).sum() for s in system.subsets], float)
    bits = (np.arange(8)[:, None] >> np.arange(2, -1, -1)) & 1
    without = [((bits[:, i] == 0) & (bits[:, j] == 1)).astype(float) for i in range(3) for j in range(3) if i != j]
    more = np.vstack([system.A, *without])
    extra = np.array([(~held[:, i] & held[:, j]).sum() for i in range(3) for j in range(3) if i != j], float)
    assert np.linalg.matrix_rank(more) == np.linalg.matrix_rank(system.A)
    p = np.full(8, 1 / 8)
    target = np.concatenate([c, extra]) / n
    for _ in range(2_000):
        for row, want in zip(more, target, strict=True):
            p = np.where(row > 0, p * (want / p[row > 0].sum()), p)
    assert p[-1] == pytest.approx(ipf(c[None] / n, system, tol=1e-12)[0][0, -1], abs=1e-7)


def test_index_around_a_query_equals_the_stored_one(words):
    coll, _ = words
    vocab = counts.vocabulary(counts.unigram_counts(coll), coll.n)
    a, b = (sorted(map(str, candidates(ix, ["a"], 3).collect())) for ix in (build(coll, vocab, 0.3, 5), around(coll, vocab, ["a"], 0.3, 5)))
    assert a == b and a


def test_small_and_large_vocabularies_give_the_same_pairs(words, monkeypatch):
    coll, _ = words
    vocab = counts.vocabulary(counts.unigram_counts(coll), coll.n).where("word <> 'f'")
    small = sorted(map(str, counts.pair_counts(coll, vocab, early_ratio=0.2).collect()))
    monkeypatch.setattr(counts, "ROW_WORDS", 1)
    assert small == sorted(map(str, counts.pair_counts(coll, vocab, early_ratio=0.2).collect()))


def test_costs_count_all_candidates_and_the_seeds(spark):
    cands = synthetic.as_candidates(synthetic.correlated(spark, 400, 3, "C2", 3), 3)
    task = Task("surprise", "max", 10, 3, (3_000_000, 1_000_000, 1_000_000, 1_000_000), (0.0, 1.0, 2.0))
    rows = rank_stats(cands, task, "bounded", seeds=50).collect()
    assert sum(r["candidates"] for r in rows) == 400 and sum(r["solved"] for r in rows) >= 50
    assert sum(r["pruned"] + r["solved"] for r in rows) >= 400


@pytest.mark.parametrize(("measure", "direction"), experiments.MEASURES)
def test_bounds_spare_iterations(spark, measure, direction):
    """On uniform candidates the bounded ranker needs far fewer iterations than fitting every candidate."""
    cands = synthetic.as_candidates(synthetic.uniform(spark, 600, 3, 3, total=1e6), 3)
    work = {r["ranker"]: r for r in experiments.compared(cands, measure, direction, 3, (3_000_000, 1_000_000, 1_000_000, 1_000_000), (0.0, 1.0, 2.0)).collect()}
    assert work["direct"]["solved"] == work["direct"]["candidates"] == work["bounded"]["candidates"] == 600
    if measure == "surprise":
        assert work["bounded"]["pruned"] > 500
    assert work["bounded"]["iterations"] < work["direct"]["iterations"]


def test_skewed_series(spark):
    for dist in ("exp", "zipf", "beta"):
        rows = synthetic.uniform(spark, 50, 3, 2, dist=dist, total=1000.0).collect()
        assert all(abs(sum(c[0] for c in r["c"]) - 2000) < 1e-6 and len(r["true_pn"]) == 2 for r in rows)


def test_no_local_folder_on_a_cluster(spark):
    class Conf:
        def get(self, name, default=None):
            return {"spark.master": "spark://host:7077"}.get(name, default)

    class Session:
        conf = Conf()

    with pytest.raises(ValueError):
        scratch_root(Session())
