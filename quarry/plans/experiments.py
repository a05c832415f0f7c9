"""Experiment workloads, measures and surrounding operators, added to the catalogue; with DuckDB SQL where it says the same.

Queries that time a solver have no SQL; of those the rows besides the times are the same in every run.
"""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from quarry.functions import scores, surface
from quarry.operators import exact, measure
from quarry.operators.candidates import candidates
from quarry.operators.counts import triples_with, unigram_counts
from quarry.operators.index import PairIndex, file_bytes
from quarry.operators.rankers import Task, expand, prune, rank, rank_stats, seed_threshold
from quarry.operators.solve import estimate, estimate_known, frechet_columns, with_triples
from quarry.plans.catalog import QUERIES, Query, _exact_sql, _ranked_sql, query, r4, spelled
from quarry.plans.setup import LEAST, RATIO, Setup, sql_base, sql_three
from quarry.sources import adapters, synthetic, tables
from quarry.sources.scratch import fresh_path, staged
from quarry.sources.tables import load
from quarry.streaming import feed

MEASURES = (("surprise", "max"), ("avg", "max"), ("avg", "min"), ("var", "min"))
#: Stopping rule of the cost comparisons, for both rankers (fixed value of the experiments).
SAME_TOL = 1e-6


# --- cost comparisons --------------------------------------------------------------------------------------------------


def compared(cands: DataFrame, measure_name: str, direction: str, r: int, totals: tuple, domain, support: float = 0.0, k: int = 10) -> DataFrame:
    """A row for each ranker on the same candidates: iterative fitting in full, and bounds; both stop at the same tolerance."""
    out = None
    for ranker in ("direct", "bounded"):
        task = Task(measure_name, direction, k, r, totals, domain, support, solver="ipf" if ranker == "direct" else "auto", tol=SAME_TOL, stop=SAME_TOL)
        row = measure.totals(rank_stats(cands, task, ranker)).select(F.lit(measure_name).alias("measure"), F.lit(direction).alias("direction"), F.lit(ranker).alias("ranker"), "*")
        out = row if out is None else out.unionByName(row)
    return out


def series_rows(spark: SparkSession, series: str, n: int, r: int, b: int) -> DataFrame:
    rows = synthetic.uniform(spark, n, r, b, total=1e6) if series == "U" else synthetic.correlated(spark, n, r, series, b)
    return staged(synthetic.as_candidates(rows, r), "series")


def grid(spark: SparkSession, n: int, r: int, measures, names=("U", *synthetic.SERIES)) -> DataFrame:
    """Both rankers on synthetic series (U and C0 to C4) for some measures, three ratings. n: candidates of a series."""
    out = None
    for series in names:
        cands = series_rows(spark, series, n, r, 3)
        for measure_name, direction in measures:
            rows = compared(cands, measure_name, direction, r, (3_000_000, 1_000_000, 1_000_000, 1_000_000), (0.0, 1.0, 2.0)).select(F.lit(series).alias("series"), F.lit(r).alias("r"), "*")
            out = rows if out is None else out.unionByName(rows)
    return out


@query()
def grid_surprise_r3(spark, sf_dir):
    """20,000 candidates a series; drawing feasible counts is most of the time, and ``grid`` takes any number."""
    return grid(spark, 20_000, 3, MEASURES[:1])


@query()
def grid_average_r3(spark, sf_dir):
    return grid(spark, 4_000, 3, MEASURES[1:3])


@query()
def grid_variance_r3(spark, sf_dir):
    return grid(spark, 4_000, 3, MEASURES[3:])


@query()
def grid_r4(spark, sf_dir):
    """100 candidates of two series: drawing feasible counts of four words and fitting sixteen cells take far longer."""
    return grid(spark, 100, 4, MEASURES, ("U", "C2"))


@query("SELECT * FROM (VALUES ('U', 'surprise', 'max', 0), ('U', 'avg', 'max', 0), ('U', 'avg', 'min', 0), ('U', 'var', 'min', 0), ('C2', 'surprise', 'max', 0), ('C2', 'avg', 'max', 0), ('C2', 'avg', 'min', 0), ('C2', 'var', 'min', 0)) t(series, measure, direction, differing)")
def grid_agreement(spark, sf_dir):
    """How many of the ten best differ between the rankers on synthetic candidates; none may."""
    out = None
    for series in ("U", "C2"):
        cands = series_rows(spark, series, 2_000, 3, 3)
        for measure_name, direction in MEASURES:
            task = Task(measure_name, direction, 10, 3, (3_000_000, 1_000_000, 1_000_000, 1_000_000), (0.0, 1.0, 2.0))
            a, b = (rank(cands, task, [], ranker).select("rank", "words") for ranker in ("direct", "bounded"))
            row = a.exceptAll(b).agg(F.count("*").cast("int").alias("differing")).select(F.lit(series).alias("series"), F.lit(measure_name).alias("measure"), F.lit(direction).alias("direction"), "differing")
            out = row if out is None else out.unionByName(row)
    return out


@query()
def ratings_growth(spark, sf_dir):
    """CPU by the number of ratings (3, 5, 10) on series U, and each ranker's CPU a rating; linear growth leaves that level."""
    out = None
    for b in (3, 5, 10):
        cands = series_rows(spark, "U", 4_000, 3, b)
        rows = compared(cands, "avg", "max", 3, (b * 1_000_000, *[1_000_000] * b), tuple(map(float, range(b)))).select(F.lit(b).alias("ratings"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out.withColumn("cpu_ms_a_rating", F.col("cpu_ms") / F.col("ratings"))


@query()
def synth_skewed(spark, sf_dir):
    """Skewed cells: share of candidates pruned and solved by the bounded ranker for each distribution."""
    out = None
    for dist in ("exp", "zipf", "beta"):
        cands = staged(synthetic.as_candidates(synthetic.uniform(spark, 5_000, 3, 3, dist=dist, total=1e6), 3), "skewed")
        for measure_name, direction in MEASURES[:2]:
            rows = compared(cands, measure_name, direction, 3, (3_000_000, 1_000_000, 1_000_000, 1_000_000), (0.0, 1.0, 2.0)).select(F.lit(dist).alias("dist"), "*")
            out = rows if out is None else out.unionByName(rows)
    return out


@query()
def solver_convergence(spark, sf_dir):
    """Sweeps and iterations until each solver's own rule stops it, and how far both answers then are apart, over candidates whose
    cells are the embeddings' values."""
    names = ["sweeps", "steps", "fit_error", "interval_width"]
    rows = measure.over_vectors(load(spark, sf_dir, "embeddings"), measure.convergence, names)
    return rows.select("r", *((F.col(k) / F.col("candidates")).alias(k) for k in names))


# --- real texts --------------------------------------------------------------------------------------------------------


def random_queries(spark: SparkSession, sf_dir: str, measure_name: str, direction: str, many: int = 10) -> DataFrame:
    """One-word queries drawn by a hash of the word: for each the work of both rankers on its three-word expansions. Queries run
    side by side, four at a time."""
    s = Setup(spark, sf_dir, None if measure_name == "surprise" else 3)
    ix, support = s.index(), 0.0 if measure_name == "surprise" else 5.0
    asked = [row["word"] for row in s.vocab.orderBy(F.md5("word")).limit(many).collect()]

    def one(word: str) -> DataFrame:
        cands = staged(candidates(ix, [word], 3), "candidates")
        work = compared(cands, measure_name, direction, 3, tuple(ix.totals), ix.domain, support)
        return staged(work.select(F.lit(word).alias("query"), "*"), "query")  # two rows

    with ThreadPoolExecutor(4) as pool:
        parts = list(pool.map(one, asked))
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out


@query()
def random_queries_surprise(spark, sf_dir):
    return random_queries(spark, sf_dir, "surprise", "max")


@query()
def random_queries_avg(spark, sf_dir):
    return random_queries(spark, sf_dir, "avg", "max").unionByName(random_queries(spark, sf_dir, "avg", "min"))


@query()
def random_queries_var(spark, sf_dir):
    return random_queries(spark, sf_dir, "var", "min")


_case_sql = f"""WITH {sql_base(rated=3, words=3)}, m AS (SELECT q.word AS q, b.word AS v, count(*) AS cnt, count(*) FILTER (a.rating = 1) AS s1, count(*) FILTER (a.rating = 2) AS s2 FROM q JOIN post a ON a.word = q.word JOIN post b ON a.unit_id = b.unit_id AND a.word <> b.word JOIN vocab w ON w.word = b.word GROUP BY ALL),
x AS (SELECT q, v, m.cnt, round(m.cnt * CAST(n AS DOUBLE) / a.cnt / b.cnt, 6) AS sur, round((s1 + 2 * s2) / CAST(m.cnt AS DOUBLE), 6) AS av, round((s1 + 4 * s2) / CAST(m.cnt AS DOUBLE) - ((s1 + 2 * s2) / CAST(m.cnt AS DOUBLE)) * ((s1 + 2 * s2) / CAST(m.cnt AS DOUBLE)), 6) AS va FROM m JOIN uni a ON a.word = q JOIN uni b ON b.word = v, total WHERE m.cnt > {RATIO} * a.cnt AND m.cnt > {RATIO} * b.cnt AND m.cnt >= {LEAST}),
lists AS (SELECT q, v, cnt, 'surprise max' AS list, sur AS score, -sur AS key FROM x UNION ALL SELECT q, v, cnt, 'avg max', av, -av FROM x UNION ALL SELECT q, v, cnt, 'avg min', av, av FROM x UNION ALL SELECT q, v, cnt, 'var min', va, va FROM x)
SELECT q AS query, list, CAST(rank AS INTEGER) AS rank, v AS added, round(score + 1e-9, 4) AS score FROM (SELECT *, row_number() OVER (PARTITION BY q, list ORDER BY key, cnt DESC, v) AS rank FROM lists) WHERE rank <= 3"""


@query(_case_sql)
def case_study(spark, sf_dir):
    """Three queries, four lists each: the three best added words by every measure, from one look-up in the stored index."""
    s = Setup(spark, sf_dir, 3)
    ix, asked = s.index(), s.query(3)
    ones = ix.rows.where("w = v").select("w", F.col("cnt").alias("one"))
    rows = ix.of_words(asked).where("w <> v").join(ones, "w").join(ones.select(F.col("w").alias("v"), F.col("one").alias("other")), "v")
    counts = [F.col("by_rating")[i].cast("double") for i in range(3)]
    n = float(ix.totals[0])
    values = {"surprise max": F.col("cnt") * n / F.col("one") / F.col("other"), "avg max": scores.average(counts, ix.domain), "avg min": scores.average(counts, ix.domain), "var min": scores.variance(counts, ix.domain)}
    each = F.explode(F.array(*(F.struct(F.lit(name).alias("list"), F.round(value, 6).alias("score")) for name, value in values.items())))
    lists = rows.select(F.col("w").alias("query"), F.col("v").alias("added"), "cnt", each.alias("x")).select("query", "added", "cnt", "x.*")
    key = F.when(F.col("list").endswith("max"), -F.col("score")).otherwise(F.col("score"))
    place = F.row_number().over(Window.partitionBy("query", "list").orderBy(key, F.col("cnt").desc(), "added"))
    return lists.withColumn("rank", place).where("rank <= 3").select("query", "list", "rank", "added", r4("score").alias("score"))


def _overlap_sql(measure_name: str, direction: str, rated: int | None, support: int) -> str:
    return f"""WITH a AS (SELECT rank AS ra, words FROM ({_ranked_sql(measure_name, direction, 3, rated, float(support))}) x), b AS (SELECT rank AS rb, words FROM ({_exact_sql(measure_name, direction, rated, support)}) y), both_ AS (SELECT ra, rb FROM a JOIN b USING (words))
SELECT (SELECT count(*) FROM a) AS k, (SELECT count(*) FROM both_) AS shared, (SELECT round(sum(sign(y.rb - x.rb)) / count(*) + 1e-9, 4) FROM both_ x JOIN both_ y ON x.ra < y.ra) AS tau"""


def _overlap(measure_name: str, direction: str, rated: int | None, support: int):
    def run(spark, sf_dir):
        s = Setup(spark, sf_dir, rated)
        q = s.query()
        best = expand(s.index(), q, measure_name, 10, direction, 3, "bounded", min_support=float(support))
        true = exact.rank_exact(s.coll, s.vocab, q, measure_name, 10, direction, 3, support)
        return measure.overlap(best, true).select("k", "shared", r4("tau").alias("tau"))

    return run


for _m, _d, _b, _s in (("surprise", "max", None, 0), ("avg", "max", 3, 5), ("avg", "min", 3, 5), ("var", "min", 3, 5)):
    query(_overlap_sql(_m, _d, _b, _s), f"overlap_{_m}_{_d}")(_overlap(_m, _d, _b, _s))


# --- intervals, known triples, storage ---------------------------------------------------------------------------------

_box = """box AS (SELECT q, u, v, s, greatest(0, ab + ac - a, ab + bc - b, ac + bc - c)::DOUBLE AS l, greatest(least(ab, ac, bc, n - a - b - c + ab + ac + bc), greatest(0, ab + ac - a, ab + bc - b, ac + bc - c))::DOUBLE AS h FROM cand_s)"""


def _ratio_sql(weight: str, low: float, high: float) -> str:
    """Ends of the weighted average over a box, clipped to the weights' range."""
    bottom, top = f"sum(least({weight} * l, {weight} * h))", f"sum(greatest({weight} * l, {weight} * h))"
    corners = ", ".join(f"{x} / nullif({y}, 0)" for x in (bottom, top) for y in ("sum(l)", "sum(h)"))
    return f"CASE WHEN sum(l) > 0 THEN greatest({low}, least({high}, least({corners}))) ELSE {low} END AS lo, CASE WHEN sum(l) > 0 THEN greatest({low}, least({high}, greatest({corners}))) ELSE {high} END AS hi"


def _bounds(kind):
    def run(spark, sf_dir):
        s = Setup(spark, sf_dir, 3)
        ix = s.index()
        boxes = [frechet_columns(float(ix.totals[i]), F.col("c1"), F.col("c2"), 3, i) for i in range(1, 4)]
        low, high = kind([lo for lo, _ in boxes], [hi for _, hi in boxes], ix.domain)
        return candidates(ix, s.query(), 3).select(spelled(), r4(low).alias("lo"), r4(high).alias("hi"))

    return run


query(f"WITH RECURSIVE {sql_three(3)}, {_box} SELECT concat_ws(' ', q, u, v) AS words, round(lo + 1e-9, 4) AS lo, round(hi + 1e-9, 4) AS hi FROM (SELECT q, u, v, {_ratio_sql('s', 0.0, 2.0)} FROM box GROUP BY q, u, v)", "score_bounds_avg")(_bounds(scores.average_bounds_columns))
query(
    f"""WITH RECURSIVE {sql_three(3)}, {_box}, m AS (SELECT q, u, v, {_ratio_sql('(s - 1)', -1.0, 1.0)} FROM box GROUP BY q, u, v), x AS (SELECT q, u, v, {_ratio_sql('(s - 1) * (s - 1)', 0.0, 1.0)} FROM box GROUP BY q, u, v)
SELECT concat_ws(' ', q, u, v) AS words, round(greatest(0, least(1, x.lo - greatest(m.lo * m.lo, m.hi * m.hi))) + 1e-9, 4) AS lo, round(greatest(0, least(1, x.hi - CASE WHEN m.lo <= 0 AND m.hi >= 0 THEN 0 ELSE least(m.lo * m.lo, m.hi * m.hi) END)) + 1e-9, 4) AS hi FROM x JOIN m USING (q, u, v)""",
    "score_bounds_var",
)(_bounds(scores.variance_bounds_columns))


@query()
def maxent_r4_known_triples(spark, sf_dir):
    """Four words with stored counts of three: estimates next to those from pairs only, and the true counts."""
    s = Setup(spark, sf_dir)
    q, ix = s.query(together=True), s.index()
    cands = staged(candidates(ix, q, 4), "candidates")
    near = cands.select(F.explode("words").alias("word")).distinct().join(s.vocab, "word")
    triples = triples_with(s.coll, staged(near, "near"), q)  # each three of a candidate holds a query word
    known = estimate_known(with_triples(cands, triples, len(ix.totals)), ix.totals, 4)
    pairs_only = estimate(cands, ix.totals, 4, solver="ipf", tol=SAME_TOL).select("words", F.col("est")[0].alias("from_pairs"))
    true = exact.expansion_counts(s.coll, s.vocab, q, 4).select(F.array_sort("words").alias("name"), F.col("cnt").alias("true_count"))
    rows = known.join(pairs_only, "words").withColumn("name", F.array_sort("words")).join(true, "name", "left")
    return rows.select(spelled(), r4("est").alias("est"), r4("from_pairs").alias("from_pairs"), F.coalesce("true_count", F.lit(0)).alias("true_count"))


@query()
def index_bytes(spark, sf_dir):
    """Stored pair index: pairs, words, files and bytes."""
    s = Setup(spark, sf_dir)
    path = fresh_path(spark, "pair-index")
    s.index().write(path, 16)
    return PairIndex.read(spark, path).stats().crossJoin(file_bytes(spark, path))  # one row each


@query(f"WITH RECURSIVE {sql_three()} SELECT count(*) AS candidates FROM cand")
def observed_candidates(spark, sf_dir):
    """Candidates counted by an observation of the plan that ranks them, without a pass of its own."""
    s = Setup(spark, sf_dir)
    q, ix = s.query(), s.index()
    seen = Observation("candidates")
    rows = candidates(ix, q, 3).observe(seen, F.count(F.lit(1)).alias("candidates"))
    rank(rows, Task("surprise", "max", 10, 3, tuple(ix.totals)), q, "direct").collect()  # ten rows
    return spark.createDataFrame([(seen.get["candidates"],)], "candidates bigint")


@query()
def observed_pruning(spark, sf_dir):
    """Candidates before and after the filter by counts alone."""
    s = Setup(spark, sf_dir)
    q, ix = s.query(), s.index()
    cands = staged(candidates(ix, q, 3), "candidates")
    task = Task("surprise", "max", 10, 3, tuple(ix.totals))
    before, after = Observation("before"), Observation("after")
    kept = prune(cands.observe(before, F.count(F.lit(1)).alias("n")), replace(task, threshold=seed_threshold(cands, task, 500))).observe(after, F.count(F.lit(1)).alias("n"))
    kept.write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(before.get["n"], after.get["n"])], "before bigint, after bigint")


# --- surrounding operators ---------------------------------------------------------------------------------------------


@query(f"WITH {sql_base()}, p AS (SELECT word, lang FROM post JOIN documents ON doc_id = unit_id), a AS (SELECT word, count(*) AS n FROM p WHERE lang = 'en' GROUP BY word), b AS (SELECT word, count(*) AS n FROM p WHERE lang = 'fr' GROUP BY word) SELECT word, a.n AS en, b.n AS fr FROM a FULL JOIN b USING (word)")
def words_of_two_languages(spark, sf_dir):
    """Full outer join: words of either language, with a null where the other lacks them."""
    s = Setup(spark, sf_dir)
    langs = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("unit_id"), "lang")
    rows = s.coll.sets.join(langs, "unit_id").select("lang", F.explode("words").alias("word"))
    one = lambda lang: rows.where(F.col("lang") == lang).groupBy("word").agg(F.count("*").alias(lang))
    return one("en").join(one("fr"), "word", "full_outer").select("word", "en", "fr")


@query("WITH p AS (SELECT doc_id, n_chars, lang FROM documents) SELECT lang, count(*) AS n, true AS sketch_near, true AS median_near, bool_and(n_chars >= 0) AS sane, count(DISTINCT doc_id) AS ids FROM p GROUP BY lang")
def sketches(spark, sf_dir):
    """Approximate counts and medians hold their promised accuracy beside the exact ones."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "n_chars", "lang")
    near = F.abs(F.approx_count_distinct("doc_id", 0.02) - F.count_distinct("doc_id")) <= 0.1 * F.count_distinct("doc_id")
    middle = F.percentile_approx("n_chars", 0.5, 10_000).between(F.percentile("n_chars", 0.48), F.percentile("n_chars", 0.52))
    return docs.groupBy("lang").agg(F.count("*").alias("n"), near.alias("sketch_near"), middle.alias("median_near"), F.bool_and(F.col("n_chars") >= 0).alias("sane"), F.count_distinct("doc_id").alias("ids"))


@query("""WITH d AS (SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, event_type, count(*) AS n FROM events GROUP BY ALL)
SELECT day, event_type, CAST(ntile(4) OVER (PARTITION BY event_type ORDER BY n, day) AS INTEGER) AS quarter, round(percent_rank() OVER (PARTITION BY event_type ORDER BY n), 6) AS share, nth_value(n, 2) OVER (PARTITION BY event_type ORDER BY day ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second,
CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS week, first_value(n) OVER (PARTITION BY event_type ORDER BY day) AS first, CAST(dense_rank() OVER (PARTITION BY event_type ORDER BY n DESC) AS INTEGER) AS dense, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS last_three FROM d""")
def daily_windows(spark, sf_dir):
    daily = load(spark, sf_dir, "events").groupBy(F.date_trunc("day", "ts").alias("day"), "event_type").agg(F.count("*").alias("n"))
    by = Window.partitionBy("event_type")
    whole = by.orderBy("day").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    week = by.orderBy(F.unix_timestamp("day")).rangeBetween(-6 * 86_400, 0)
    return daily.select("day", "event_type", F.ntile(4).over(by.orderBy("n", "day")).alias("quarter"), F.round(F.percent_rank().over(by.orderBy("n")), 6).alias("share"), F.nth_value("n", 2).over(whole).alias("second"), F.sum("n").over(week).alias("week"), F.first("n").over(by.orderBy("day")).alias("first"), F.dense_rank().over(by.orderBy(F.col("n").desc())).alias("dense"), F.sum("n").over(by.orderBy("day").rowsBetween(-2, 0)).alias("last_three"))


@query("SELECT lang, count(*) AS n, true AS near_share FROM documents GROUP BY lang")
def sampled_languages(spark, sf_dir):
    """A stratified sample by language (an operator whose feature is to sample) keeps about the share asked for."""
    docs = load(spark, sf_dir, "documents").select("doc_id", "lang")
    asked = {"en": 0.5, "fr": 0.5, "de": 0.5, "es": 0.5}
    drawn = docs.sampleBy("lang", asked, 7).groupBy("lang").agg(F.count("*").alias("drawn"))
    whole = docs.groupBy("lang").agg(F.count("*").alias("n")).join(drawn, "lang", "left")
    return whole.select("lang", "n", (F.abs(F.coalesce("drawn", F.lit(0)) - 0.5 * F.col("n")) <= 3 * F.sqrt(0.25 * F.col("n")) + 1).alias("near_share"))


@query("SELECT fmt, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS ids, CAST(sum(length(props)) AS BIGINT) AS chars FROM events, (VALUES ('orc'), ('json'), ('csv'), ('parquet')) t(fmt) GROUP BY fmt")
def formats_round_trip(spark, sf_dir):
    """Events written to and read back from each built-in format."""
    events, out = load(spark, sf_dir, "events"), None
    for fmt in ("orc", "json", "csv", "parquet"):
        path = fresh_path(spark, f"events-{fmt}")
        tables.write(events, path, fmt)
        back = tables.read(spark, path, fmt, None if fmt in ("orc", "parquet") else events.schema)
        row = back.agg(F.lit(fmt).alias("fmt"), F.count("*").alias("n"), F.sum("event_id").alias("ids"), F.sum(F.length("props")).alias("chars")).select("fmt", "n", "ids", "chars")
        out = row if out is None else out.unionByName(row)
    return out


@query("SELECT count(*) AS files, CAST(sum(length(text)) AS BIGINT) AS chars FROM (SELECT item_id, coalesce(text, '') AS text FROM benchmark)")
def text_folder(spark, sf_dir):
    """A folder of plain texts, one file for each benchmark item, read back whole."""
    rows, path = load(spark, sf_dir, "benchmark"), fresh_path(spark, "texts")
    named = rows.select(F.coalesce("text", F.lit("")).alias("value"), F.col("item_id").cast("string").alias("item"))
    named.repartition("item").write.partitionBy("item").option("lineSep", "\n").text(path)
    back = tables.read_texts(spark, f"{path}/*")
    return back.agg(F.count("*").alias("files"), F.sum(F.length(F.regexp_replace("text", "\n$", ""))).alias("chars"))


@query("SELECT CAST(count(DISTINCT doc_id) AS INTEGER) AS rows, 0 AS differing FROM documents")
def source_of_candidates(spark, sf_dir):
    """The Python data source gives the same rows as the generator, for the ids of all documents."""
    spark.dataSource.register(synthetic.CandidateSource)
    ids = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("cand_id")).distinct()
    n = (ids.agg(F.max("cand_id")).first()[0] or 0) + 1
    source = spark.read.format("synthetic_candidates").options(n=str(n), r="3", b="2", seed="42", partitions=str(max(3, n // 20_000))).load()
    rows = staged(source.join(ids, "cand_id").select("cand_id", "c"), "source")
    same = synthetic.uniform_of(ids, 3, 2).select("cand_id", "c")
    differing = rows.exceptAll(same).agg(F.count("*").cast("int").alias("differing"))
    return rows.agg(F.count("*").cast("int").alias("rows")).crossJoin(differing)  # one row each


_view_sql = f"WITH RECURSIVE {sql_three()}, p AS (SELECT q AS query, concat_ws(' ', u, v) AS words, round(least(ab, ac, bc) * n / a * n / b / c, 6) AS score FROM cand)"


def _views(spark: SparkSession, sf_dir: str) -> None:
    """Views of what a query meets: postings, unigrams, pairs, candidates, proposals."""
    s = Setup(spark, sf_dir)
    q, ix = s.query(), s.index()
    cands = candidates(ix, q, 3)
    least = F.array_min(F.transform("c2", lambda v: v[0]))
    best = F.round(scores.surprise(least, F.transform("c1", lambda v: v[0]), ix.totals[0]), 6)
    proposals = cands.select(F.col("words")[0].alias("query"), F.concat_ws(" ", F.col("words")[1], F.col("words")[2]).alias("words"), best.alias("score"))
    surface.register(spark, {"postings": s.coll.postings(), "unigrams": s.unigrams, "pairs": ix.rows, "candidates": cands, "proposals": proposals})


@query(f"{_view_sql} SELECT query, CAST(rank AS INTEGER) AS rank, words, round(score + 1e-9, 4) AS score FROM (SELECT *, row_number() OVER (PARTITION BY query ORDER BY score DESC, words) AS rank FROM p) WHERE rank <= 5")
def sql_expand_query(spark, sf_dir):
    """A table function over the view of proposals, in SQL."""
    _views(spark, sf_dir)
    rows = spark.sql("SELECT * FROM expand_query(TABLE(SELECT query, words, score FROM proposals) PARTITION BY query)")
    return rows.select("query", "rank", "words", r4("score").alias("score"))


@query(f"{_view_sql} SELECT query, array_to_string(list(words ORDER BY score DESC, words)[1:3], ',') AS best FROM p GROUP BY query")
def sql_best_three(spark, sf_dir):
    """A user-defined aggregate over the same view."""
    _views(spark, sf_dir)
    return spark.sql("SELECT query, best_three(words, score) AS best FROM proposals GROUP BY query").select("query", F.array_join("best", ",").alias("best"))


@query(f"WITH {sql_base()}, g AS (SELECT post.word, post.unit_id FROM post JOIN vocab USING (word)) SELECT word, count(*) AS cnt FROM g GROUP BY word HAVING count(*) >= 0.1 * (SELECT n FROM total)")
def sql_parameters(spark, sf_dir):
    """A statement with parameters over the views."""
    _views(spark, sf_dir)
    s = Setup(spark, sf_dir)
    return spark.sql("SELECT word, cnt FROM unigrams WHERE cnt >= :low AND cnt <= :high", args={"low": 0.1 * s.coll.n, "high": s.band[1] * s.coll.n})


LEXICON = (["the", "of", "and"], ["les", "der", "los"])


@query(r"""WITH w AS (SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '\p{L}+') AS w FROM documents), s AS (SELECT doc_id, len(list_filter(w, lambda x: x IN ('the', 'of', 'and'))) - len(list_filter(w, lambda x: x IN ('les', 'der', 'los'))) AS score FROM w) SELECT CAST(sign(score) + 1 AS DOUBLE) AS rating, count(*) AS n FROM s GROUP BY 1""")
def rated_by_lexicon(spark, sf_dir):
    return adapters.rate_by_lexicon(load(spark, sf_dir, "documents"), *LEXICON).groupBy("rating").agg(F.count("*").alias("n"))


@query("SELECT CAST((value > 50)::INT + (value > 150)::INT AS DOUBLE) AS rating, count(*) AS n FROM events GROUP BY 1")
def rated_by_cuts(spark, sf_dir):
    return adapters.rate_by_cuts(load(spark, sf_dir, "events"), "event_id", "value", [50.0, 150.0]).groupBy("rating").agg(F.count("*").alias("n"))


@query(r"WITH r AS (SELECT doc_id, CAST(1 + quality - toxic AS DOUBLE) AS rating FROM labels), p AS (SELECT DISTINCT doc_id, rating, unnest(regexp_extract_all(lower(coalesce(text, '')), '\p{L}+')) AS word FROM documents JOIN r USING (doc_id)) SELECT word, count(*) AS cnt, count(*) FILTER (rating = 0) AS s0, count(*) FILTER (rating = 1) AS s1, count(*) FILTER (rating = 2) AS s2 FROM p WHERE length(word) >= 3 GROUP BY word HAVING count(*) >= 10")
def words_by_label(spark, sf_dir):
    """Counts by the rating that labels give, over labelled documents only."""
    coll = adapters.from_documents(spark, sf_dir, min_len=3).rated(adapters.rate_by_labels(load(spark, sf_dir, "labels")), (0.0, 1.0, 2.0))
    return unigram_counts(coll).where("cnt >= 10").select("word", "cnt", *(F.col("by_rating")[i].alias(f"s{i}") for i in range(3)))


# --- streams -----------------------------------------------------------------------------------------------------------


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feed.read_table(spark, sf_dir, "events", feed.EVENTS)


def _run(stream: DataFrame) -> DataFrame:
    spark, path = stream.sparkSession, fresh_path(stream.sparkSession, "stream")
    feed.run_to_end(stream, path, fresh_path(spark, "checkpoint"))
    return spark.read.schema(stream.schema).parquet(path)


@query("WITH w AS (SELECT event_type, unnest(generate_series(date_trunc('day', ts) - INTERVAL 6 DAY, date_trunc('day', ts), INTERVAL 1 DAY)) AS d FROM events), top AS (SELECT max(ts) - INTERVAL 1 DAY AS mark FROM events) SELECT CAST(d AS TIMESTAMP) AS since, event_type, count(*) AS n FROM w, top WHERE d + INTERVAL 7 DAY <= mark GROUP BY ALL")
def stream_sliding(spark, sf_dir):
    """Weeks that begin each day, as far as the watermark has closed them."""
    return _run(feed.sliding_counts(_events(spark, sf_dir)))


@query("""WITH i AS (SELECT event_id, ts, unnest([event_type, event_type || '_' || json_extract_string(props, '$.k')]) AS item FROM events), m AS (SELECT max(ts) FILTER (event_id % 2 = 0) - INTERVAL 1 DAY AS mark, max(ts) - INTERVAL 1 DAY AS last FROM events)
SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, item, count(*) AS n FROM i, m WHERE (event_id % 4 <> 3 OR date_trunc('day', ts) + INTERVAL 1 DAY > mark) AND date_trunc('day', ts) + INTERVAL 1 DAY <= last GROUP BY ALL""")
def stream_late_rows(spark, sf_dir):
    """Three files, one a batch. The first moves the watermark, which closes days in the second batch; what the third brings for
    closed days is too late and is dropped."""
    events, path = load(spark, sf_dir, "events"), fresh_path(spark, "late")
    for rest in ((0, 2), (1,), (3,)):
        events.where(F.pmod("event_id", F.lit(4)).isin(*rest)).coalesce(1).write.mode("append").parquet(path)
    return _run(feed.day_counts(feed.read_stream(spark, path, feed.EVENTS, files_per_batch=1)))


@query(f"WITH {sql_base()} SELECT unit_id AS doc_id, word FROM post JOIN vocab USING (word)")
def stream_known_words(spark, sf_dir):
    """A stream of documents joined with the static vocabulary."""
    return _run(feed.known_words(feed.read_table(spark, sf_dir, "documents", feed.DOCUMENTS), Setup(spark, sf_dir).vocab))


@query("""WITH c AS (SELECT event_type AS key, json_extract_string(props, '$.k') AS item, count(*) AS n FROM events GROUP BY ALL) SELECT key, item, n, CAST(rank AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY key ORDER BY n DESC, item) AS rank FROM c) WHERE rank <= 3""")
def stream_top_items(spark, sf_dir):
    """Running sums in state, one entry for each item; the best of each key at the end of the feed."""
    deltas = _events(spark, sf_dir).select(F.col("event_type").alias("key"), F.get_json_object("props", "$.k").alias("item"), F.lit(1).cast("bigint").alias("n"))
    path = fresh_path(spark, "sums")
    feed.keep_sums(feed.running_sums(deltas), path, fresh_path(spark, "checkpoint"))
    return feed.top_sums(spark, path, 3)


def catalogue() -> dict[str, Query]:
    """All queries: those of the catalogue and those added here."""
    return QUERIES
