"""The catalogue of queries by name, each with DuckDB SQL that says the same where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quarry.functions import scores
from quarry.functions.text import html_text, units, words
from quarry.operators import baselines, exact, measure
from quarry.operators.candidates import candidates, neighbours
from quarry.operators.counts import correlations, materialisation_cost, pair_counts, prune_pairs, unigram_counts, vocabulary, wordset_counts
from quarry.operators.drilldown import Drilldown
from quarry.operators.index import PairIndex, build
from quarry.operators.rankers import Task, expand, rank, rank_stats
from quarry.operators.solve import bisect_column, estimate, estimate_fixed, frechet_columns
from quarry.plans.setup import Setup, sql_base, sql_bisect, sql_index, sql_three
from quarry.sources import adapters, synthetic
from quarry.sources.scratch import fresh_path, staged
from quarry.sources.tables import load
from quarry.streaming import feed

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
#: SQL that says the first rows of a query (by words) only, where recursion over all of them is too slow; tests compare those.
FIRST_ROWS: dict[str, str] = {}
WORD_SQL = r"regexp_extract_all(lower(coalesce(text, '')), '\p{L}+')"


def query(sql: str | None = None, name: str | None = None, first: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name or f.__name__] = f
        if first is not None:
            FIRST_ROWS[name or f.__name__] = first
        if sql is not None:
            ORACLES[name or f.__name__] = sql
        return f

    return add


def spelled(column: str = "words", by: str = " ") -> F.Column:
    return F.concat_ws(by, column).alias("words")


def r4(x) -> F.Column:
    """Four decimals; the small shift keeps exact halves from falling differently in the two engines."""
    return F.round((F.col(x) if isinstance(x, str) else x) + 1e-9, 4)


# --- texts -------------------------------------------------------------------------------------------------------------


@query(f"SELECT doc_id, len(w) AS n_words, len(list_distinct(w)) AS n_distinct FROM (SELECT doc_id, {WORD_SQL} AS w FROM documents)")
def tokens_count(spark, sf_dir):
    w = load(spark, sf_dir, "documents").select("doc_id", words(F.col("text")).alias("w"))
    return w.select("doc_id", F.size("w").cast("bigint").alias("n_words"), F.size(F.array_distinct("w")).cast("bigint").alias("n_distinct"))


@query(f"WITH {sql_base()} SELECT (SELECT n FROM total) AS n_units, count(*) AS n_postings, count(DISTINCT word) AS n_words, (SELECT max(c) FROM (SELECT count(*) AS c FROM post GROUP BY unit_id)) AS largest FROM post")
def postings_stats(spark, sf_dir):
    s = Setup(spark, sf_dir)
    sizes = s.coll.sets.agg(F.count("*").alias("n_units"), F.max(F.size("words")).cast("bigint").alias("largest"))
    posts = s.unigrams.agg(F.sum("cnt").alias("n_postings"), F.count("*").alias("n_words"))
    return sizes.crossJoin(posts).select("n_units", "n_postings", "n_words", "largest")  # one row each


@query(f"WITH {sql_base()} SELECT word, df FROM vocab")
def vocab_band(spark, sf_dir):
    return Setup(spark, sf_dir).vocab


@query(rf"SELECT doc_id, count(*) AS paragraphs, CAST(sum(len(list_distinct(regexp_extract_all(lower(part), '\p{{L}}+')))) AS BIGINT) AS postings FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS part FROM documents) GROUP BY doc_id")
def paragraph_units(spark, sf_dir):
    rows = units(load(spark, sf_dir, "documents"), "doc_id", "text", "paragraph")
    return rows.groupBy("doc_id").agg(F.count("*").alias("paragraphs"), F.sum(F.size("words")).alias("postings"))


@query(r"""WITH plain AS (SELECT page_id, regexp_replace(regexp_replace(regexp_replace(regexp_replace(html, '<script[^>]*>.*?</script>', ' ', 'gis'), '<style[^>]*>.*?</style>', ' ', 'gis'), '<!--.*?-->', ' ', 'gs'), '<[^>]*>', ' ', 'g') AS t FROM pages),
clean AS (SELECT page_id, replace(replace(replace(replace(replace(replace(replace(replace(t, '&nbsp;', ' '), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&copy;', '©'), '&middot;', '·'), '&amp;', '&') AS text FROM plain)
SELECT page_id, len(w) AS n_words, len(list_distinct(w)) AS n_distinct FROM (SELECT page_id, regexp_extract_all(lower(text), '\p{L}+') AS w FROM clean)""")
def pages_text_words(spark, sf_dir):
    w = load(spark, sf_dir, "pages").select("page_id", words(html_text(F.col("html"))).alias("w"))
    return w.select("page_id", F.size("w").cast("bigint").alias("n_words"), F.size(F.array_distinct("w")).cast("bigint").alias("n_distinct"))


@query(f"SELECT conv_id, count(DISTINCT word) AS n_distinct FROM (SELECT conv_id, unnest({WORD_SQL}) AS word FROM conversations) GROUP BY conv_id")
def conversation_words(spark, sf_dir):
    return adapters.from_conversations(spark, sf_dir).sets.select(F.col("unit_id").alias("conv_id"), F.size("words").cast("bigint").alias("n_distinct")).where("n_distinct > 0")


@query(f"WITH {sql_base(band=(0.02, 1.0))}, stop AS (SELECT word FROM uni ORDER BY cnt DESC, word LIMIT 50) SELECT word, df FROM vocab ANTI JOIN stop USING (word)")
def stopword_anti(spark, sf_dir):
    s = Setup(spark, sf_dir)
    stop = s.unigrams.orderBy(F.col("cnt").desc(), "word").limit(50).select("word")
    return vocabulary(s.unigrams, s.coll.n, min_df_ratio=0.02, stopwords=stop)


@query(rf"WITH {sql_base(band=(0.0, 1.0))}, book AS (SELECT DISTINCT unnest(regexp_extract_all(lower(text), '\p{{L}}+')) AS word FROM benchmark) SELECT word, df FROM vocab WHERE word IN (SELECT word FROM book)")
def dictionary_semi(spark, sf_dir):
    s = Setup(spark, sf_dir)
    book = load(spark, sf_dir, "benchmark").select(F.explode(words(F.col("text"))).alias("word")).distinct()
    return vocabulary(s.unigrams, s.coll.n, dictionary=book)


# --- counts ------------------------------------------------------------------------------------------------------------


@query(f"WITH {sql_base(rated=3)} SELECT word, count(*) AS cnt, count(*) FILTER (rating = 0) AS s0, count(*) FILTER (rating = 1) AS s1, count(*) FILTER (rating = 2) AS s2 FROM post GROUP BY word HAVING count(*) >= 5")
def unigram_counts_by_rating(spark, sf_dir):
    rows = Setup(spark, sf_dir, rated=3).unigrams.where("cnt >= 5")
    return rows.select("word", "cnt", *(F.col("by_rating")[i].alias(f"s{i}") for i in range(3)))


PAIRS_SQL = "kept AS (SELECT post.* FROM post JOIN vocab USING (word)), pairs AS (SELECT a.word AS wi, b.word AS wj, count(*) AS cnt, count(*) FILTER (a.rating = 0) AS s0, count(*) FILTER (a.rating = 1) AS s1, count(*) FILTER (a.rating = 2) AS s2 FROM kept a JOIN kept b ON a.unit_id = b.unit_id AND a.word < b.word GROUP BY ALL)"


@query(f"WITH {sql_base()}, {PAIRS_SQL} SELECT wi, wj, cnt FROM pairs ORDER BY cnt DESC, wi, wj LIMIT 100")
def pair_counts_top(spark, sf_dir):
    s = Setup(spark, sf_dir)
    return pair_counts(s.coll, s.vocab, self_pairs=False).select("wi", "wj", "cnt").orderBy(F.col("cnt").desc(), "wi", "wj").limit(100)


@query(f"WITH {sql_base(rated=3)}, {PAIRS_SQL} SELECT wi, wj, cnt, s0, s1, s2 FROM pairs ORDER BY cnt DESC, wi, wj LIMIT 100")
def pair_counts_by_rating(spark, sf_dir):
    s = Setup(spark, sf_dir, rated=3)
    rows = pair_counts(s.coll, s.vocab, self_pairs=False).orderBy(F.col("cnt").desc(), "wi", "wj").limit(100)
    return rows.select("wi", "wj", "cnt", *(F.col("by_rating")[i].alias(f"s{i}") for i in range(3)))


@query(f"WITH {sql_base()}, {PAIRS_SQL} SELECT wi, wj, p.cnt, round(p.cnt / a.cnt, 6) AS ratio_i, round(p.cnt / b.cnt, 6) AS ratio_j FROM pairs p JOIN uni a ON a.word = wi JOIN uni b ON b.word = wj WHERE p.cnt > 0.25 * a.cnt AND p.cnt > 0.25 * b.cnt AND p.cnt >= 5")
def pair_prune_ratio(spark, sf_dir):
    s = Setup(spark, sf_dir)
    kept = prune_pairs(pair_counts(s.coll, s.vocab, early_ratio=0.25), s.unigrams, 0.25, 5)
    return correlations(kept, s.unigrams).select("wi", "wj", "cnt", F.round("ratio_i", 6).alias("ratio_i"), F.round("ratio_j", 6).alias("ratio_j"))


@query(f"WITH {sql_base(baskets=True)} SELECT concat_ws(' ', a.word, b.word, c.word) AS words, count(*) AS cnt FROM post a JOIN post b ON a.unit_id = b.unit_id AND a.word < b.word JOIN post c ON b.unit_id = c.unit_id AND b.word < c.word GROUP BY ALL")
def triple_counts_exact(spark, sf_dir):
    """All triples of brands over all orders; triples of words of texts number tens of millions."""
    s = Setup(spark, sf_dir, baskets=True)
    return wordset_counts(s.coll, s.vocab, 3).select(spelled(), "cnt")


@query(f"WITH {sql_base(baskets=True)} SELECT a.word AS wi, b.word AS wj, count(*) AS cnt, {', '.join(f'count(*) FILTER (a.rating = {i + 1}) AS s{i}' for i in range(5))} FROM post a JOIN post b ON a.unit_id = b.unit_id AND a.word < b.word GROUP BY ALL")
def basket_pair_counts(spark, sf_dir):
    s = Setup(spark, sf_dir, baskets=True)
    return pair_counts(s.coll, s.vocab, self_pairs=False).select("wi", "wj", "cnt", *(F.col("by_rating")[i].alias(f"s{i}") for i in range(5)))


@query(f"WITH {sql_base()}, d AS (SELECT count(word)::DOUBLE AS k FROM documents LEFT JOIN post ON doc_id = unit_id GROUP BY doc_id) SELECT 2 AS r, sum(k * (k - 1) / 2) AS tuples FROM d UNION ALL SELECT 3, sum(round(k * (k - 1) / 2 * (k - 2) / 3)) FROM d")
def materialisation_tuples(spark, sf_dir):
    return materialisation_cost(Setup(spark, sf_dir).coll, (2, 3))


@query(f"WITH {sql_base()}, {PAIRS_SQL} SELECT count(*) AS pairs, (SELECT count(*) FROM vocab) AS words FROM pairs p JOIN uni a ON a.word = wi JOIN uni b ON b.word = wj WHERE p.cnt > 0.05 * a.cnt AND p.cnt > 0.05 * b.cnt")
def index_size(spark, sf_dir):
    s = Setup(spark, sf_dir)
    path = fresh_path(spark, "pair-index")
    build(s.coll, s.vocab, 0.05).write(path, 16)
    return PairIndex.read(spark, path).stats()


@query(f"WITH {sql_base()}, kept AS (SELECT post.* FROM post JOIN vocab USING (word)) SELECT b.word, count(*) AS cnt FROM q JOIN post a ON a.word = q.word JOIN kept b ON a.unit_id = b.unit_id AND a.word <> b.word GROUP BY b.word")
def index_lookup(spark, sf_dir):
    s = Setup(spark, sf_dir)
    path = fresh_path(spark, "pair-index")
    build(s.coll, s.vocab, None).write(path, 16)
    return neighbours(PairIndex.read(spark, path), s.query()).select("word", F.col("with_query")[0][0].alias("cnt"))


# --- queries and candidates --------------------------------------------------------------------------------------------


@query(f"WITH {sql_base(together=True)} SELECT unit_id AS doc_id FROM post JOIN q USING (word) GROUP BY unit_id HAVING count(*) = 2")
def match_conjunctive(spark, sf_dir):
    s = Setup(spark, sf_dir)
    return exact.match(s.coll, s.query(together=True)).select(F.col("unit_id").alias("doc_id"))


@query(f"WITH {sql_index()} SELECT v AS word, cnt FROM side")
def query_neighbours(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    return neighbours(s.index(), q).select("word", F.col("with_query")[0][0].alias("cnt"))


@query(f"WITH {sql_index()} SELECT concat_ws(' ', s.q, s.v) AS words, a.cnt AS c_q, b.cnt AS c_v, s.cnt AS c_qv FROM side s JOIN one a ON a.word = s.q JOIN one b ON b.word = s.v")
def candidates_r2(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    return candidates(s.index(), q, 2).select(spelled(), F.col("c1")[0][0].alias("c_q"), F.col("c1")[1][0].alias("c_v"), F.col("c2")[0][0].alias("c_qv"))


@query(f"WITH RECURSIVE {sql_three()} SELECT concat_ws(' ', q, u, v) AS words, a AS c_q, b AS c_u, c AS c_v, ab AS c_qu, ac AS c_qv, bc AS c_uv FROM cand")
def candidates_r3(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    c1, c2 = (lambda i: F.col("c1")[i][0]), (lambda i: F.col("c2")[i][0])
    return candidates(s.index(), q, 3).select(spelled(), c1(0).alias("c_q"), c1(1).alias("c_u"), c1(2).alias("c_v"), c2(0).alias("c_qu"), c2(1).alias("c_qv"), c2(2).alias("c_uv"))


@query(f"WITH {sql_index()}, first AS (SELECT q, v, round(s.cnt * CAST(n AS DOUBLE) / a.cnt / b.cnt, 6) AS score FROM side s JOIN one a ON a.word = s.q JOIN one b ON b.word = s.v, total ORDER BY score DESC, s.cnt DESC, v LIMIT 1) SELECT a.unit_id AS doc_id FROM first f JOIN post a ON a.word = f.q JOIN post b ON b.word = f.v AND a.unit_id = b.unit_id")
def drilldown_step(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    walk = Drilldown(s.coll, s.index(), q)
    walk.expand("surprise", 3)
    walk.drill(1)
    return walk.documents().select(F.col("unit_id").alias("doc_id"))


# --- exact answers -----------------------------------------------------------------------------------------------------


def _exact_sql(measure_name: str, direction: str, rated: int | None, support: int) -> str:
    base = sql_base(rated)
    counts = "count(*) AS cnt" + "".join(f", count(*) FILTER (a.rating = {s}) AS s{s}" for s in range(rated or 0))
    mean, square = "(s1 + 2 * s2) / CAST(cnt AS DOUBLE)", "(s1 + 4 * s2) / CAST(cnt AS DOUBLE)"
    score = {"surprise": "cnt / n / oq.cnt * n / ou.cnt * n / ov.cnt * n", "avg": mean, "var": f"greatest({square} - {mean} * {mean}, 0)"}[measure_name]
    order = "DESC" if direction == "max" else "ASC"
    return f"""WITH {base}, kept AS (SELECT post.* FROM post JOIN vocab USING (word) WHERE word NOT IN (SELECT word FROM q)),
sets AS (SELECT q.word AS q, a.word AS u, b.word AS v, {counts} FROM q JOIN post h ON h.word = q.word JOIN kept a ON a.unit_id = h.unit_id JOIN kept b ON b.unit_id = h.unit_id AND a.word < b.word GROUP BY ALL),
scored AS (SELECT concat_ws(' ', q, u, v) AS words, round({score.replace('cnt', 'x.cnt', 1) if measure_name == 'surprise' else score.replace('cnt', 'x.cnt')}, 6) AS score, x.cnt AS docs, q, u, v FROM sets x JOIN uni oq ON oq.word = q JOIN uni ou ON ou.word = u JOIN uni ov ON ov.word = v, (SELECT CAST(n AS DOUBLE) AS n FROM total) WHERE x.cnt >= {support})
SELECT CAST(row_number() OVER (ORDER BY score {order}, docs DESC, q, u, v) AS INTEGER) AS rank, words, round(score + 1e-9, 4) AS score, CAST(docs AS BIGINT) AS docs FROM scored ORDER BY score {order}, docs DESC, q, u, v LIMIT 10"""


def _exact(measure_name: str, direction: str, rated: int | None, support: int) -> Query:
    def run(spark, sf_dir):
        s = Setup(spark, sf_dir, rated)
        rows = exact.rank_exact(s.coll, s.vocab, s.query(), measure_name, 10, direction, 3, support)
        return rows.select("rank", spelled(), r4(scores.rounded(F.col("score"))).alias("score"), F.col("est").cast("bigint").alias("docs"))

    return run


for _m, _d, _b, _s in (("surprise", "max", None, 0), ("avg", "max", 3, 5), ("avg", "min", 3, 5), ("var", "min", 3, 5)):
    query(_exact_sql(_m, _d, _b, _s), f"exact_{_m}_{_d}_r3")(_exact(_m, _d, _b, _s))


def _basket_sql(measure_name: str, direction: str) -> str:
    mean = f"({' + '.join(f'{i + 1} * s.s{i}' for i in range(5))}) / CAST(s.cnt AS DOUBLE)"
    square = f"({' + '.join(f'{(i + 1) ** 2} * s.s{i}' for i in range(5))}) / CAST(s.cnt AS DOUBLE)"
    score = {"surprise": "s.cnt * CAST(n AS DOUBLE) / a.cnt / b.cnt", "avg": mean, "var": f"{square} - {mean} * {mean}"}[measure_name]
    order = "DESC" if direction == "max" else "ASC"
    return f"""WITH {sql_index(baskets=True, ratio=None, least=0)}, scored AS (SELECT concat_ws(' ', s.q, s.v) AS words, s.v, round({score}, 6) AS score, s.cnt AS docs FROM side s JOIN one a ON a.word = s.q JOIN one b ON b.word = s.v, total WHERE s.cnt >= 5)
SELECT CAST(row_number() OVER (ORDER BY score {order}, docs DESC, v) AS INTEGER) AS rank, words, round(score + 1e-9, 4) AS score, docs FROM scored ORDER BY score {order}, docs DESC, v LIMIT 10"""


def _basket(measure_name: str, direction: str) -> Query:
    def run(spark, sf_dir):
        s = Setup(spark, sf_dir, baskets=True)
        q = s.query()
        rows = expand(s.index(None, 0), q, measure_name, 10, direction, 2, min_support=5.0)
        return rows.select("rank", spelled(), r4(scores.rounded(F.col("score"))).alias("score"), F.col("est").cast("bigint").alias("docs"))

    return run


for _m, _d in (("surprise", "max"), ("avg", "max"), ("avg", "min"), ("var", "min")):
    query(_basket_sql(_m, _d), f"basket_{_m}_{_d}")(_basket(_m, _d))


_sizes = "".join(f" UNION ALL SELECT {r} AS r, count(*) AS sets, CAST(sum(cnt) AS BIGINT) AS tuples FROM (SELECT count(*) AS cnt FROM post p1 {' '.join(f'JOIN post p{i} ON p{i}.unit_id = p1.unit_id AND p{i - 1}.word < p{i}.word' for i in range(2, r + 1))} GROUP BY {', '.join(f'p{i}.word' for i in range(1, r + 1))})" for r in (2, 3, 4))


@query(f"WITH {sql_base(baskets=True)} SELECT 1 AS r, count(*) AS sets, CAST(sum(cnt) AS BIGINT) AS tuples FROM uni{_sizes}")
def materialise_all_sizes(spark, sf_dir):
    """All sets of up to four brands over all orders: stored sets and generated tuples of each size."""
    s = Setup(spark, sf_dir, baskets=True)
    rows = baselines.materialise_all(s.coll, s.vocab, 4)
    return rows.groupBy(F.size("words").alias("r")).agg(F.count("*").alias("sets"), F.sum("cnt").alias("tuples"))


# --- estimates ---------------------------------------------------------------------------------------------------------


@query(f"WITH RECURSIVE {sql_three()}, {sql_bisect('cand', 'q, u, v')} SELECT concat_ws(' ', q, u, v) AS words, round(t + 1e-9, 4) AS est FROM est")
def maxent_r3_counts(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    ix = s.index()
    return estimate(candidates(ix, q, 3), ix.totals, 3).select(spelled(), r4(F.col("est")[0]).alias("est"))


@query(ORACLES["maxent_r3_counts"], first=f"WITH RECURSIVE {sql_three()}, few AS (SELECT * FROM cand ORDER BY u, v LIMIT 2000), {sql_bisect('few', 'q, u, v')} SELECT concat_ws(' ', q, u, v) AS words, round(t + 1e-9, 4) AS est FROM est")
def maxent_r3_column(spark, sf_dir):
    """The estimate as one column expression, without workers."""
    s = Setup(spark, sf_dir)
    q = s.query()
    ix = s.index()
    return candidates(ix, q, 3).select(spelled(), r4(bisect_column(float(ix.totals[0]), F.col("c1"), F.col("c2"))).alias("est"))


def _ipf_sql(r: int, source: str, names: list[str], sweeps: int) -> str:
    """Iterative fitting with a fixed number of sweeps, one row of the system in each step of the recursion."""
    from quarry.maxent.cells import cells

    system = cells(r)
    cell = [f"p{i}" for i in range(system.n)]
    current = "CASE k % {m} {cases} END".format(m=system.m, cases=" ".join(f"WHEN {row} THEN {' + '.join(c for c, a in zip(cell, marks, strict=True) if a)}" for row, marks in enumerate(system.A)))
    want = "CASE k % {m} {cases} END".format(m=system.m, cases=" ".join(f"WHEN {row} THEN {name}" for row, name in enumerate(names)))
    moved = ", ".join(f"CASE WHEN k % {system.m} IN ({', '.join(str(row) for row in range(system.m) if system.A[row, i])}) THEN {c} * f ELSE {c} END" for i, c in enumerate(cell))
    keep = ", ".join(["words", *names])
    return f"""fit AS (SELECT {keep}, {', '.join(f'{names[0]} / {float(system.n)} AS {c}' for c in cell)}, 0 AS k FROM {source}
  UNION ALL SELECT {keep}, {moved}, k + 1 FROM (SELECT *, CASE WHEN cur > 0 THEN want / cur ELSE 1 END AS f FROM (SELECT *, {current} AS cur, {want} AS want FROM fit WHERE k < {system.m * sweeps})))
SELECT words, round(p{system.n - 1} + 1e-9, 4) AS est FROM fit WHERE k = {system.m * sweeps}"""


@query(first=f"WITH RECURSIVE {sql_three()}, few AS (SELECT concat_ws(' ', q, u, v) AS words, n, a, b, c, ab, ac, bc FROM cand ORDER BY u, v LIMIT 200), {_ipf_sql(3, 'few', ['n', 'a', 'b', 'c', 'ab', 'ac', 'bc'], 60)}")
def ipf_r3(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    ix = s.index()
    return estimate_fixed(candidates(ix, q, 3), ix.totals, 3, 60).select(spelled(), r4("est").alias("est"))


_four = """x AS (SELECT word FROM q WHERE place = 1), y AS (SELECT word FROM q WHERE place = 2),
m AS (SELECT s.v, s.cnt AS cx, t.cnt AS cy, o.cnt AS own FROM side s JOIN side t ON s.v = t.v JOIN one o ON o.word = s.v WHERE s.q = (SELECT word FROM x) AND t.q = (SELECT word FROM y)),
few AS (SELECT concat_ws(' ', (SELECT word FROM x), (SELECT word FROM y), u.v, v.v) AS words, CAST(n AS DOUBLE) AS n, (SELECT cnt FROM one JOIN x USING (word)) AS a, (SELECT cnt FROM one JOIN y USING (word)) AS b, u.own AS c, v.own AS d,
 coalesce((SELECT cnt FROM link WHERE w = (SELECT word FROM x) AND v = (SELECT word FROM y)), 0) AS ab, u.cx AS ac, v.cx AS ad, u.cy AS bc, v.cy AS bd, l.cnt AS cd
 FROM m u JOIN pair l ON l.wi = u.v JOIN m v ON l.wj = v.v CROSS JOIN total ORDER BY u.v, v.v LIMIT 200)"""


@query(first=f"WITH RECURSIVE {sql_index(together=True)}, {_four}, {_ipf_sql(4, 'few', ['n', 'a', 'b', 'c', 'd', 'ab', 'ac', 'ad', 'bc', 'bd', 'cd'], 40)}")
def maxent_r4_counts(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query(together=True)
    ix = s.index()
    return estimate_fixed(candidates(ix, q, 4), ix.totals, 4, 40).select(spelled(), r4("est").alias("est"))


@query(f"WITH RECURSIVE {sql_three()} SELECT concat_ws(' ', q, u, v) AS words, greatest(0, ab + ac - a, ab + bc - b, ac + bc - c)::DOUBLE AS lo, greatest(least(ab, ac, bc, n - a - b - c + ab + ac + bc), greatest(0, ab + ac - a, ab + bc - b, ac + bc - c))::DOUBLE AS hi FROM cand")
def frechet_bounds(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    ix = s.index()
    low, high = frechet_columns(float(ix.totals[0]), F.col("c1"), F.col("c2"), 3)
    return candidates(ix, q, 3).select(spelled(), low.alias("lo"), high.alias("hi"))


@query(f"WITH RECURSIVE {sql_three()} SELECT concat_ws(' ', q, u, v) AS words, round(n * a / n * b / n * c / n, 6) AS est FROM cand")
def independence_estimate(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    ix = s.index()
    return candidates(ix, q, 3).select(spelled(), F.round(scores.independent(F.transform("c1", lambda v: v[0]), ix.totals[0]), 6).alias("est"))


@query(f"""WITH RECURSIVE {sql_three()}, {sql_bisect('cand', 'q, u, v')},
true_sets AS (SELECT u, v, count(*) AS cnt FROM (SELECT a.word AS u, b.word AS v FROM q JOIN post h ON h.word = q.word JOIN near_post a ON a.unit_id = h.unit_id JOIN near_post b ON b.unit_id = h.unit_id AND a.word < b.word WHERE a.word <> q.word AND b.word <> q.word) GROUP BY ALL),
joined AS (SELECT e.t, coalesce(x.cnt, 0) AS cnt FROM est e LEFT JOIN true_sets x ON x.u = e.u AND x.v = e.v)
SELECT count(*) AS candidates, round(avg(abs(t - cnt)) + 1e-9, 4) AS mean_abs_error, round((avg(abs(t - cnt) / cnt) FILTER (cnt > 0)) + 1e-9, 4) AS mean_rel_error, round(corr(t, cnt) + 1e-9, 4) AS correlation FROM joined""")
def estimate_error(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    ix = s.index()
    est = estimate(candidates(ix, q, 3), ix.totals, 3)
    truth = exact.expansion_counts(s.coll, s.vocab, q, 3)
    return measure.estimate_error(est, truth).select("candidates", *(r4(c).alias(c) for c in ("mean_abs_error", "mean_rel_error", "correlation")))


# --- rankings ----------------------------------------------------------------------------------------------------------


def _ranked(measure_name: str, direction: str, r: int, rated: int | None, ranker: str, support: float) -> Query:
    def run(spark, sf_dir):
        s = Setup(spark, sf_dir, rated)
        q = s.query()
        rows = expand(s.index(), q, measure_name, 10, direction, r, ranker, min_support=support)
        return rows.select("rank", spelled(), r4(scores.rounded(F.col("score"))).alias("score"), r4("est").alias("est"))

    return run


def _ranked_sql(measure_name: str, direction: str, r: int, rated: int | None, support: float) -> str:
    order = "DESC" if direction == "max" else "ASC"
    tail = f"SELECT CAST(row_number() OVER (ORDER BY score {order}, e DESC, u, v) AS INTEGER) AS rank, words, round(score + 1e-9, 4) AS score, round(est + 1e-9, 4) AS est FROM (SELECT *, round(est, 6) AS e FROM scored) ORDER BY score {order}, e DESC, u, v LIMIT 10"
    if r == 2:
        return f"WITH {sql_index()}, scored AS (SELECT concat_ws(' ', s.q, s.v) AS words, s.v AS u, '' AS v, round(s.cnt * CAST(n AS DOUBLE) / a.cnt / b.cnt, 6) AS score, CAST(s.cnt AS DOUBLE) AS est FROM side s JOIN one a ON a.word = s.q JOIN one b ON b.word = s.v, total) {tail}"
    if measure_name == "surprise":
        return f"WITH RECURSIVE {sql_three()}, {sql_bisect('cand', 'q, u, v')}, scored AS (SELECT concat_ws(' ', q, u, v) AS words, u, v, round(t * n / a * n / b / c, 6) AS score, t AS est FROM est JOIN cand USING (q, u, v)) {tail}"
    mean, square = "sum(s * t) / nullif(sum(t), 0)", "sum(s * s * t) / nullif(sum(t), 0)"
    score = mean if measure_name == "avg" else f"greatest({square} - ({mean}) * ({mean}), 0)"
    return f"WITH RECURSIVE {sql_three(rated)}, {sql_bisect('cand_s', 'q, u, v, s')}, scored AS (SELECT concat_ws(' ', q, u, v) AS words, u, v, round({score}, 6) AS score, sum(t) AS est FROM est GROUP BY q, u, v HAVING sum(t) >= {support} AND sum(t) > 0) {tail}"


for _ranker in ("direct", "bounded"):
    for _m, _d, _r, _b, _s in (("surprise", "max", 2, None, 0.0), ("surprise", "max", 3, None, 0.0), ("avg", "max", 3, 3, 5.0), ("avg", "min", 3, 3, 5.0), ("var", "min", 3, 3, 5.0)):
        query(_ranked_sql(_m, _d, _r, _b, _s), f"{_ranker}_{_m}_{_d}_r{_r}")(_ranked(_m, _d, _r, _b, _ranker, _s))


@query()
def bounded_surprise_r4(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query(together=True)
    rows = expand(s.index(), q, "surprise", 10, r=4, ranker="bounded")
    return rows.select("rank", spelled(), r4(scores.rounded(F.col("score"))).alias("score"), r4("est").alias("est"))


@query("SELECT * FROM (VALUES ('avg', 'max', 0), ('avg', 'min', 0), ('surprise', 'max', 0), ('var', 'min', 0)) t(measure, direction, differing)")
def ranker_agreement(spark, sf_dir):
    """How many of the ten rows of the direct and the bounded ranker differ; none may."""
    s = Setup(spark, sf_dir, 3)
    q = s.query()
    ix = s.index()
    out = None
    for measure_name, direction in (("avg", "max"), ("avg", "min"), ("surprise", "max"), ("var", "min")):
        a, b = (expand(ix, q, measure_name, 10, direction, 3, ranker).select("rank", "words", F.round("score", 5).alias("score")) for ranker in ("direct", "bounded"))
        row = a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").cast("int").alias("differing")).select(F.lit(measure_name).alias("measure"), F.lit(direction).alias("direction"), "differing")
        out = row if out is None else out.unionByName(row)
    return out


@query(f"WITH RECURSIVE {sql_three()} SELECT CAST(row_number() OVER (ORDER BY e DESC, u, v) AS INTEGER) AS rank, concat_ws(' ', q, u, v) AS words, round(x + 1e-9, 4) AS est FROM (SELECT *, n * a / n * b / n * c / n AS x, round(n * a / n * b / n * c / n, 6) AS e FROM cand) ORDER BY e DESC, u, v LIMIT 10")
def rank_independent(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    ix = s.index()
    rows = baselines.rank_independent(candidates(ix, q, 3), ix.totals, q)
    return rows.select("rank", spelled(), r4("est").alias("est"))


@query(f"""WITH RECURSIVE {sql_three()}, b AS (SELECT *, greatest(0, ab + ac - a, ab + bc - b, ac + bc - c) AS lo, greatest(least(ab, ac, bc, n - a - b - c + ab + ac + bc), greatest(0, ab + ac - a, ab + bc - b, ac + bc - c)) AS hi FROM cand)
SELECT concat_ws(' ', q, u, v) AS words, round(lo / n / a * n / b * n / c * n + 1e-9, 4) AS lo, round(hi / n / a * n / b * n / c * n + 1e-9, 4) AS hi FROM b""")
def score_bounds_surprise(spark, sf_dir):
    s = Setup(spark, sf_dir)
    q = s.query()
    ix = s.index()
    low, high = frechet_columns(float(ix.totals[0]), F.col("c1"), F.col("c2"), 3)
    one = F.transform("c1", lambda v: v[0])
    return candidates(ix, q, 3).select(spelled(), r4(scores.surprise(low, one, ix.totals[0])).alias("lo"), r4(scores.surprise(high, one, ix.totals[0])).alias("hi"))


@query()
def ranker_costs(spark, sf_dir):
    """Work of both rankers on the same candidates: iterative fitting in full against bounds, with one tolerance."""
    from quarry.plans.experiments import compared

    s = Setup(spark, sf_dir, 3)
    ix = s.index()
    cands, out = staged(candidates(ix, s.query(), 3), "candidates"), None
    for measure_name, direction in (("surprise", "max"), ("avg", "max"), ("avg", "min"), ("var", "min")):
        rows = compared(cands, measure_name, direction, 3, tuple(ix.totals), ix.domain, 0.0 if measure_name == "surprise" else 5.0)
        out = rows if out is None else out.unionByName(rows)
    return out


# --- synthetic candidates ----------------------------------------------------------------------------------------------


@query()
def synth_uniform(spark, sf_dir):
    """Series U with the embeddings' values as cells."""
    return synthetic.vector_uniform(load(spark, sf_dir, "embeddings"), 3)


@query()
def synth_correlated(spark, sf_dir):
    """How often each series draws counts that no distribution satisfies; draws are taken from the embeddings' values."""
    out = None
    for series in synthetic.SERIES:
        rows = synthetic.vector_correlated(load(spark, sf_dir, "embeddings"), series)
        row = rows.agg(F.lit(series).alias("series"), F.count_if(F.size("c") > 0).alias("kept"), F.sum("rejected").alias("rejected"))
        out = row if out is None else out.unionByName(row)
    return out


@query()
def synth_rankings(spark, sf_dir):
    """Both rankers on each series and measure, r = 3: work done and the same best scores."""
    out = None
    for series in ("U", *synthetic.SERIES):
        rows = synthetic.uniform(spark, 2_000, 3, 3, total=1e6) if series == "U" else synthetic.correlated(spark, 2_000, 3, series, 3)
        n = 1_000_000
        cands = staged(synthetic.as_candidates(rows, 3), "series")
        for measure_name, direction in (("surprise", "max"), ("avg", "max"), ("avg", "min"), ("var", "min")):
            for ranker in ("direct", "bounded"):
                task = Task(measure_name, direction, 10, 3, (3 * n, n, n, n), (0.0, 1.0, 2.0), solver="ipf" if ranker == "direct" else "auto", tol=1e-6, stop=1e-6)
                row = measure.totals(rank_stats(cands, task, ranker)).select(F.lit(series).alias("series"), F.lit(measure_name).alias("measure"), F.lit(direction).alias("direction"), F.lit(ranker).alias("ranker"), "*")
                out = row if out is None else out.unionByName(row)
    return out


@query(f"WITH {sql_base(baskets=True)}, sizes AS (SELECT k AS r, count(*) AS units FROM (SELECT count(*) AS k FROM post GROUP BY unit_id) GROUP BY k) SELECT CAST(r AS INTEGER) AS r, CAST(1 << r AS INTEGER) AS n, CAST(1 + r + r * (r - 1) / 2 AS INTEGER) AS m, CAST((1 << r) - (1 + r + r * (r - 1) / 2) AS INTEGER) AS g, units FROM sizes WHERE r BETWEEN 3 AND 5")
def system_dimensions(spark, sf_dir):
    """Systems of three to five brands, with the number of orders that hold so many."""
    held = Setup(spark, sf_dir, baskets=True).coll.sets.groupBy(F.size("words").alias("r")).agg(F.count("*").alias("units"))
    return held.join(F.broadcast(measure.dimensions(spark)), "r").select("r", "n", "m", "g", "units")  # three rows


@query()
def volume_reduction(spark, sf_dir):
    """Mean share of the ellipsoid's volume that a step removes, over candidates whose cells are the embeddings' values."""
    rows = measure.over_vectors(load(spark, sf_dir, "embeddings"), measure.volume_curve, ["share"])
    sure = F.create_map(*(F.lit(x) for r in (3, 4, 5) for x in (r, measure.guaranteed_reduction(r))))
    return rows.select("r", (F.col("share") / F.col("candidates")).alias("reduction"), sure[F.col("r")].alias("guaranteed"))


@query()
def solver_step_cost(spark, sf_dir):
    """Microseconds of CPU to start a candidate and for a step of it, over candidates whose cells are the embeddings' values."""
    rows = measure.over_vectors(load(spark, sf_dir, "embeddings"), measure.solver_cost, ["start", "spent", "steps"])
    return rows.select("r", (F.col("start") / F.col("candidates")).alias("start_us"), (F.col("spent") / F.greatest("steps", F.lit(1.0))).alias("step_us"))


# --- facets and what surrounds a ranking -------------------------------------------------------------------------------


@query("SELECT lang, source, CAST(grouping(lang, source) AS BIGINT) AS level, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")
def facet_rollup(spark, sf_dir):
    return baselines.facet_counts(load(spark, sf_dir, "documents"), ["lang", "source"])


@query("SELECT r_name, n_name, c_mktsegment, CAST(grouping(r_name, n_name, c_mktsegment) AS BIGINT) AS level, count(*) AS n, avg(CAST(floor(c_acctbal / 1000) AS BIGINT)) AS avg_rating FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, n_name, c_mktsegment)")
def facet_cube(spark, sf_dir):
    rows = load(spark, sf_dir, "customer").join(load(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(load(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return baselines.facet_counts(rows, ["r_name", "n_name", "c_mktsegment"], "cube", F.floor(F.col("c_acctbal") / 1000)).drop("var_rating")


@query(f"""WITH {sql_base(words=5)}, s AS (SELECT q.word AS q, b.word AS v, round(count(*) * CAST(any_value(n) AS DOUBLE) / any_value(x.cnt) / any_value(y.cnt), 6) AS score, count(*) AS cnt FROM q JOIN post a ON a.word = q.word JOIN post b ON a.unit_id = b.unit_id AND b.word <> q.word JOIN vocab w ON w.word = b.word JOIN uni x ON x.word = q.word JOIN uni y ON y.word = b.word, total GROUP BY ALL HAVING count(*) >= 5)
SELECT q AS query, CAST(rank AS INTEGER) AS rank, v AS added, round(score + 1e-9, 4) AS score FROM (SELECT *, row_number() OVER (PARTITION BY q ORDER BY score DESC, cnt DESC, v) AS rank FROM s) WHERE rank <= 3""")
def topk_per_query(spark, sf_dir):
    """Several one-word queries at once: pairs are stored, so their scores are exact."""
    s = Setup(spark, sf_dir)
    asked = s.query(5)
    held = s.coll.postings().where(F.col("word").isin(*asked)).select("unit_id", F.col("word").alias("query"))
    met = s.coll.postings().join(s.vocab, "word").join(held, "unit_id").where("word <> query").groupBy("query", "word").agg(F.count("*").alias("cnt"), F.first("df").alias("df")).where("cnt >= 5")
    sizes = s.vocab.where(F.col("word").isin(*asked)).select(F.col("word").alias("query"), F.col("df").alias("df_q"))
    rows = met.join(F.broadcast(sizes), "query").withColumn("score", F.col("cnt") * float(s.coll.n) / F.col("df_q") / F.col("df")).withColumn("est", F.col("cnt").cast("double")).withColumn("words", F.array("word"))
    return exact.top(rows, 3, "max", by="query").select("query", "rank", F.col("word").alias("added"), r4(scores.rounded(F.col("score"))).alias("score"))


_sets_sql = f"""WITH {sql_index(rated=3)}, x AS (SELECT s.v, round(s.cnt * CAST(n AS DOUBLE) / a.cnt / b.cnt, 6) AS sur, round((s.s1 + 2 * s.s2) / CAST(s.cnt AS DOUBLE), 6) AS av, s.cnt FROM side s JOIN one a ON a.word = s.q JOIN one b ON b.word = s.v, total),
t1 AS (SELECT v FROM x ORDER BY sur DESC, cnt DESC, v LIMIT 50), t2 AS (SELECT v FROM x WHERE cnt >= 5 ORDER BY av DESC, cnt DESC, v LIMIT 50)"""


def _two_rankings(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    s = Setup(spark, sf_dir, 3)
    q = s.query()
    ix = s.index()
    return tuple(expand(ix, q, m, 50, r=2, ranker="direct").select(F.col("added")[0].alias("word")) for m in ("surprise", "avg"))


@query(f"{_sets_sql} SELECT v AS word FROM (SELECT v FROM t1 INTERSECT SELECT v FROM t2)")
def proposal_intersect(spark, sf_dir):
    a, b = _two_rankings(spark, sf_dir)
    return a.intersect(b)


@query(f"{_sets_sql} SELECT v AS word FROM (SELECT v FROM t1 EXCEPT SELECT v FROM t2)")
def proposal_except(spark, sf_dir):
    a, b = _two_rankings(spark, sf_dir)
    return a.exceptAll(b)


@query(f"{_sets_sql} SELECT v AS word FROM (SELECT v FROM t1 UNION SELECT v FROM t2)")
def proposal_union(spark, sf_dir):
    a, b = _two_rankings(spark, sf_dir)
    return a.union(b).distinct()


@query("""WITH daily AS (SELECT user_id, date_trunc('day', ts) AS day, count(*) AS n FROM events GROUP BY ALL), snap AS (SELECT user_id, day, sum(n) OVER (PARTITION BY user_id ORDER BY day) AS so_far FROM daily)
SELECT event_id, CAST(arg_max(so_far, day) AS BIGINT) AS so_far FROM (SELECT e.event_id, s.so_far, s.day FROM events e LEFT JOIN snap s ON s.user_id = e.user_id AND s.day < date_trunc('day', e.ts) WHERE e.event_type = 'purchase') GROUP BY event_id""")
def asof_snapshot(spark, sf_dir):
    """For each purchase the latest earlier daily snapshot of its user's event count."""
    events = load(spark, sf_dir, "events")
    daily = events.groupBy("user_id", F.date_trunc("day", "ts").alias("day")).agg(F.count("*").alias("n"))
    snap = daily.withColumn("so_far", F.sum("n").over(Window.partitionBy("user_id").orderBy("day"))).select(F.col("user_id").alias("u"), "day", "so_far")
    asked = events.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    joined = asked.join(snap, (F.col("u") == F.col("user_id")) & (F.col("day") < F.date_trunc("day", "ts")), "left")
    return joined.groupBy("event_id").agg(F.max_by("so_far", "day").alias("so_far"))


@query("SELECT a.user_id, a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'purchase'")
def interval_join_events(spark, sf_dir):
    """Range join with hour buckets as an equality, so that it is a hash join and no nested loop."""
    events = load(spark, sf_dir, "events")
    hour = F.floor(F.unix_timestamp("ts") / 3600)
    a = events.where("event_type = 'view'").select("user_id", F.col("event_id").alias("first_id"), F.col("ts").alias("ta"), F.explode(F.array(hour, hour + 1)).alias("hour"))
    b = events.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("second_id"), F.col("ts").alias("tb"), hour.alias("hour"))
    return a.join(b, ["user_id", "hour"]).where("tb >= ta and tb <= ta + interval 1 hour").select("user_id", "first_id", "second_id")


SESSIONS_SQL = """WITH g AS (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS no FROM g)
SELECT user_id, min(ts) AS since, count(*) AS n, array_to_string(list_sort(list_distinct(list(event_type))), ' ') AS words FROM s GROUP BY user_id, no"""


@query(SESSIONS_SQL)
def session_windows(spark, sf_dir):
    rows = load(spark, sf_dir, "events").groupBy("user_id", F.session_window("ts", "30 minutes").alias("s"))
    return rows.agg(F.count("*").alias("n"), F.concat_ws(" ", F.array_sort(F.collect_set("event_type"))).alias("words")).select("user_id", F.col("s.start").alias("since"), "n", "words")


@query("SELECT d AS since, event_type, count(*) AS n FROM (SELECT event_type, unnest(generate_series(date_trunc('day', ts) - INTERVAL 6 DAY, date_trunc('day', ts), INTERVAL 1 DAY)) AS d FROM events) GROUP BY ALL")
def sliding_windows(spark, sf_dir):
    rows = load(spark, sf_dir, "events").groupBy(F.window("ts", "7 days", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n"))
    return rows.select(F.col("w.start").alias("since"), "event_type", "n")


@query("SELECT *, n - lag(n) OVER (PARTITION BY event_type ORDER BY day) AS change, CAST(rank() OVER (PARTITION BY event_type ORDER BY n DESC) AS INTEGER) AS place FROM (SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n FROM events GROUP BY ALL)")
def daily_delta_lag(spark, sf_dir):
    daily = load(spark, sf_dir, "events").groupBy(F.date_trunc("day", "ts").alias("day"), "event_type").agg(F.count("*").alias("n"))
    w = Window.partitionBy("event_type")
    return daily.withColumn("change", F.col("n") - F.lag("n").over(w.orderBy("day"))).withColumn("place", F.rank().over(w.orderBy(F.col("n").desc())))


@query("SELECT lang, count(*) AS n, count(quality) AS labelled, CAST(coalesce(sum(quality), 0) AS BIGINT) AS good FROM documents LEFT JOIN labels USING (doc_id) GROUP BY lang")
def labelled_by_language(spark, sf_dir):
    joined = load(spark, sf_dir, "documents").select("doc_id", "lang").join(load(spark, sf_dir, "labels"), "doc_id", "left")
    return joined.groupBy("lang").agg(F.count("*").alias("n"), F.count("quality").alias("labelled"), F.coalesce(F.sum("quality"), F.lit(0)).alias("good"))


@query(f"WITH {sql_base()}, r AS (SELECT CAST(CAST(substr(source, 4) AS INTEGER) % 3 AS INTEGER) AS rating, doc_id FROM documents) SELECT word, count(*) FILTER (rating = 0) AS r0, count(*) FILTER (rating = 1) AS r1, count(*) FILTER (rating = 2) AS r2 FROM (SELECT word, unit_id FROM post JOIN vocab USING (word)) JOIN r ON doc_id = unit_id GROUP BY word")
def rating_pivot(spark, sf_dir):
    s = Setup(spark, sf_dir, 3)
    rows = s.coll.postings().join(s.vocab, "word").groupBy("word").pivot("rating", [0.0, 1.0, 2.0]).count()
    return rows.select("word", *(F.coalesce(F.col(f"`{i}.0`"), F.lit(0)).alias(f"r{i}") for i in range(3)))


@query("SELECT vec_id AS unit_id, count(*) AS n_words FROM (SELECT vec_id, unnest(embedding) AS x FROM embeddings) WHERE x > CAST(0.1 AS FLOAT) GROUP BY vec_id")
def embedding_sets(spark, sf_dir):
    return adapters.from_embeddings(spark, sf_dir).sets.select("unit_id", F.size("words").cast("bigint").alias("n_words")).where("n_words > 0")


# --- streams -----------------------------------------------------------------------------------------------------------


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return feed.read_table(spark, sf_dir, "events", feed.EVENTS)


def _run(stream: DataFrame) -> DataFrame:
    spark = stream.sparkSession
    path = fresh_path(spark, "stream")
    feed.run_to_end(stream, path, fresh_path(spark, "checkpoint"))
    return spark.read.schema(stream.schema).parquet(path)


@query("WITH i AS (SELECT ts, unnest([event_type, event_type || '_' || json_extract_string(props, '$.k')]) AS item FROM events), top AS (SELECT max(ts) - INTERVAL 1 DAY AS mark FROM events) SELECT date_trunc('day', ts)::TIMESTAMP AS day, item, count(*) AS n FROM i, top GROUP BY ALL HAVING date_trunc('day', any_value(ts)) + INTERVAL 1 DAY <= any_value(mark)")
def stream_day_counts(spark, sf_dir):
    """Days that the watermark has closed at the end of the feed."""
    return _run(feed.day_counts(_events(spark, sf_dir)))


@query(f"SELECT x.* FROM ({SESSIONS_SQL}) x JOIN (WITH g AS (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS no FROM g) SELECT user_id, min(ts) AS since, max(ts) AS last FROM s GROUP BY user_id, no) y USING (user_id, since), (SELECT max(ts) - INTERVAL 1 DAY AS mark FROM events) WHERE y.last + INTERVAL 30 MINUTE <= mark")
def stream_sessions(spark, sf_dir):
    return _run(feed.session_units(_events(spark, sf_dir)).select("user_id", "since", "n", F.concat_ws(" ", "words").alias("words")))


@query("SELECT event_id, event_type FROM events")
def stream_dedup(spark, sf_dir):
    """Every event twice on the way in, once on the way out."""
    events = _events(spark, sf_dir)
    twice = events.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))).drop("copy")
    return _run(feed.without_repeats(twice).select("event_id", "event_type"))


@query(f"WITH {sql_base()}, kept AS (SELECT post.* FROM post JOIN vocab USING (word)) SELECT a.word AS wi, b.word AS wj, count(*) AS cnt FROM kept a JOIN kept b ON a.unit_id = b.unit_id AND a.word <= b.word GROUP BY ALL")
def stream_index_merge(spark, sf_dir):
    s = Setup(spark, sf_dir)
    path = fresh_path(spark, "stream-index")
    feed.merge_index(feed.read_table(spark, sf_dir, "documents", feed.DOCUMENTS), s.vocab, path, fresh_path(spark, "checkpoint"))
    return feed.compacted(spark, path)


@query("SELECT a.user_id, a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'purchase'")
def stream_followed(spark, sf_dir):
    return _run(feed.followed(_events(spark, sf_dir), "view", "purchase"))


FLAGSHIP = "bounded_surprise_max_r3"
__all__ = ["FLAGSHIP", "ORACLES", "QUERIES", "Query", "rank", "unigram_counts"]
