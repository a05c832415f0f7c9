"""The mini collection by hand, rankers against each other, index, drill-down, baselines and streams."""

import pytest
from pyspark.sql import functions as F

from quarry.collection import Collection
from quarry.functions.surface import register
from quarry.functions.text import units
from quarry.operators import baselines, exact, measure
from quarry.operators.candidates import candidates
from quarry.operators.counts import pair_counts, pair_counts_by_join, unigram_counts, vocabulary, wordset_counts
from quarry.operators.drilldown import Drilldown
from quarry.operators.index import PairIndex, build
from quarry.operators.rankers import Task, expand, rank
from quarry.operators.solve import bisect_column, estimate
from quarry.sources import synthetic
from quarry.streaming import feed

MINI = [("abc", 2), ("abc", 2), ("abd", 1), ("ab", 0), ("acd", 2), ("bc", 0), ("ad", 1), ("c", 1), ("d", 0), ("", 1), ("bd", 0), ("abcd", 2)]


@pytest.fixture(scope="module")
def mini(spark):
    rows = [(i, list(w), float(r)) for i, (w, r) in enumerate(MINI, 1)]
    return Collection(spark.createDataFrame(rows, "unit_id bigint, words array<string>, rating double"), (0.0, 1.0, 2.0))


@pytest.fixture(scope="module")
def index(mini):
    return build(mini, vocabulary(unigram_counts(mini), mini.n), None).kept()


def counts(rows, key):
    return {tuple(row[k] for k in key): (row["cnt"], list(row["by_rating"])) for row in rows.collect()}


def test_counts(mini):
    vocab = vocabulary(unigram_counts(mini), mini.n)
    assert mini.totals == [12, 4, 4, 4]
    assert counts(unigram_counts(mini), ["word"]) == {("a",): (7, [1, 2, 4]), ("b",): (7, [3, 1, 3]), ("c",): (6, [1, 1, 4]), ("d",): (6, [2, 2, 2])}
    pairs = counts(pair_counts(mini, vocab, self_pairs=False), ["wi", "wj"])
    assert pairs == {("a", "b"): (5, [1, 1, 3]), ("a", "c"): (4, [0, 0, 4]), ("a", "d"): (4, [0, 2, 2]), ("b", "c"): (4, [1, 0, 3]), ("b", "d"): (3, [1, 1, 1]), ("c", "d"): (2, [0, 0, 2])}
    assert pairs == counts(pair_counts_by_join(mini, vocab), ["wi", "wj"])
    assert {"".join(r["words"]): r["cnt"] for r in wordset_counts(mini, vocab, 3).collect()} == {"abc": 3, "abd": 2, "acd": 2, "bcd": 1}


def test_estimates_and_scores(mini, index):
    rows = {"".join(r["words"]): r for r in estimate(candidates(index, ["a"], 3), index.totals, 3).collect()}
    assert {k: round(r["est"][0], 6) for k, r in rows.items()} == {"abc": 3.045497, "abd": 2.5, "acd": 1.635525}
    column = candidates(index, ["a"], 3).select("words", bisect_column(12.0, F.col("c1"), F.col("c2")).alias("t")).collect()
    assert {"".join(r["words"]): round(r["t"], 6) for r in column} == {"abc": 3.045497, "abd": 2.5, "acd": 1.635525}
    est = [("".join(r["words"]), round(r["score"], 6)) for r in expand(index, ["a"], "surprise", 3, r=3, ranker="direct").collect()]
    assert est == [("abc", 1.491672), ("abd", 1.22449), ("acd", 0.934585)]
    vocab = vocabulary(unigram_counts(mini), mini.n)
    true = [("".join(r["words"]), round(r["score"], 6)) for r in exact.rank_exact(mini, vocab, ["a"], "surprise", 3, r=3).collect()]
    assert true == [("abc", 1.469388), ("acd", 1.142857), ("abd", 0.979592)]
    rated = {"".join(r["words"]): round(r["score"], 6) for r in exact.rank_exact(mini, vocab, ["a"], "avg", 5, "max", 3).collect()}
    assert rated == {"abc": 2.0, "acd": 2.0, "abd": 1.5}
    spread = {"".join(r["words"]): round(r["score"], 6) for r in exact.rank_exact(mini, vocab, ["a"], "var", 5, r=3).collect()}
    assert spread == {"abc": 0.0, "acd": 0.0, "abd": 0.25}


@pytest.mark.parametrize(("m", "d", "r"), [("surprise", "max", 2), ("surprise", "max", 3), ("surprise", "max", 4), ("avg", "max", 3), ("avg", "min", 3), ("var", "min", 3), ("avg", "max", 4)])
def test_bounded_equals_direct(index, m, d, r):
    for k in (1, 3, 10):
        a, b = ([(r_["words"], round(r_["score"], 5)) for r_ in expand(index, ["a"], m, k, d, r, ranker, min_support=0.0).orderBy("rank").collect()] for ranker in ("direct", "bounded"))
        assert a == b


@pytest.mark.parametrize("series", ["U", "C1", "C4"])
@pytest.mark.parametrize(("m", "d"), [("surprise", "max"), ("avg", "min"), ("var", "min")])
def test_rankers_agree_on_synthetic(spark, series, m, d):
    rows = synthetic.uniform(spark, 300, 3, 3, total=1e6, partitions=2) if series == "U" else synthetic.correlated(spark, 300, 3, series, 3, partitions=2)
    cands = synthetic.as_candidates(rows, 3)
    found = []
    for ranker, options in (("direct", {}), ("bounded", {}), ("bounded", {"faithful": True})):
        task = Task(m, d, 5, 3, (3_000_000, 1_000_000, 1_000_000, 1_000_000), (0.0, 1.0, 2.0))
        found.append([(r["words"], round(r["score"], 4)) for r in rank(cands, task, [], ranker, batch_rows=64, **options).orderBy("rank").collect()])
    assert found[0] == found[1] == found[2]


def test_synthetic_does_not_depend_on_partitions(spark):
    a, b = (synthetic.correlated(spark, 50, 3, "C0", partitions=p).orderBy("cand_id").collect() for p in (1, 5))
    assert a == b


def test_bad_arguments(index):
    for bad in (lambda: candidates(index, ["a"], 1), lambda: candidates(index, ["a", "a"], 3), lambda: expand(index, ["a"], "surprise", 0), lambda: expand(index, ["a"], "var", 3, "max"), lambda: candidates(index, ["a"], 7)):
        with pytest.raises(ValueError):
            bad()
    assert candidates(index, ["zzz"], 2).count() == 0
    assert expand(index, ["zzz"], "surprise", 3).count() == 0


def test_chain_holds_all_cliques(index):
    clique = {tuple(r["words"]) for r in candidates(index, ["a"], 3).collect()}
    chain = {tuple(r["words"]) for r in candidates(index, ["a"], 3, "chain").collect()}
    assert clique <= chain


def test_stored_index(spark, index, tmp_path):
    index.write(f"{tmp_path}/ix", 4)
    back = PairIndex.read(spark, f"{tmp_path}/ix")
    assert back.totals == index.totals and back.domain == index.domain
    assert sorted(map(str, candidates(back, ["a"], 3).collect())) == sorted(map(str, candidates(index, ["a"], 3).collect()))
    plan = back.of_words(["a"])._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "bucket" in plan.split("PartitionFilters")[1][:120]


def test_column_estimate_needs_no_worker(index):
    plan = candidates(index, ["a"], 3).select(bisect_column(12.0, F.col("c1"), F.col("c2")))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "MapInArrow" not in plan


def test_drilldown(mini, index):
    walk = Drilldown(mini, index, ["a"])
    walk.expand("surprise", 3)
    assert walk.drill(1) == ["a", "b"] or len(walk.query) == 2
    assert walk.documents().count() == exact.match_by_join(mini, walk.query).count()
    assert walk.back() == ["a"]
    with pytest.raises(ValueError):
        walk.drill(1)


def test_baselines(mini):
    vocab = vocabulary(unigram_counts(mini), mini.n)
    stored = baselines.materialise_all(mini, vocab, 3)
    a = [(r["words"], round(r["score"], 6)) for r in baselines.expand_from_sets(stored, mini.totals, ["a"], 3).collect()]
    b = [(r["words"], round(r["score"], 6)) for r in baselines.expand_on_the_fly(mini, vocab, ["a"], 3).collect()]
    assert a == b
    with pytest.raises(ValueError):
        baselines.materialise_all(mini, vocab, 3, limit=5)


def test_cost_of_four_words(spark):
    from quarry.operators.counts import materialisation_cost

    rows = spark.range(1).select(F.lit(1).alias("unit_id"), F.transform(F.sequence(F.lit(1), F.lit(200)), lambda x: x.cast("string")).alias("words"), F.lit(None).cast("double").alias("rating"))
    assert materialisation_cost(Collection(rows), (4,)).first()["tuples"] == 64_684_950


def test_overlap(index):
    a = expand(index, ["a"], "surprise", 3, r=3, ranker="direct")
    row = measure.overlap(a, a).first()
    assert (row["k"], row["shared"], row["tau"]) == (3, 3, 1.0)


def test_units(spark):
    docs = spark.createDataFrame([(1, "Ab cd. Ef ab\ncd gh"), (2, None)], "doc_id bigint, text string")
    size = lambda unit: units(docs, "doc_id", "text", unit).count()
    assert (size("document"), size("paragraph"), size("sentence"), size(("window", 2))) == (2, 3, 3, 4)


def test_sql_surface(spark):
    register(spark)
    row = spark.sql("select surprise(40D, array(5000, 2000, 10000), 250000D) s, avg_rating(array(1D, 1D), array(0D, 2D)) a, var_rating(array(1D, 1D), array(0D, 2D)) v, maxent_count(250000D, array(5000D, 2000D, 10000D), array(1000D, 200D, 80D)) m").first()
    assert (round(row["s"], 6), row["a"], row["v"], round(row["m"], 4)) == (25.0, 1.0, 1.0, 40.0)
    assert [r["item"] for r in spark.sql("select * from best_of(array('x', 'y', 'z'), array(1D, 3D, 2D), 2)").collect()] == ["y", "z"]


def test_streams_restart_and_running_top(spark, sf_dir, tmp_path):
    events = lambda: feed.read_stream(spark, sf_dir, feed.EVENTS, "events.parquet")
    for _ in range(2):  # the second run has nothing new
        feed.run_to_end(events().select("event_id"), f"{tmp_path}/out", f"{tmp_path}/cp")
    assert spark.read.parquet(f"{tmp_path}/out").count() == 1000
    deltas = events().select(F.lit("all").alias("key"), F.col("event_type").alias("item"), F.lit(1).cast("bigint").alias("n"))
    feed.running_top(deltas, 2).writeStream.format("memory").queryName("tops").outputMode("update").option("checkpointLocation", f"{tmp_path}/cp2").trigger(availableNow=True).start().awaitTermination()
    assert spark.sql("select * from tops").count() == 2
