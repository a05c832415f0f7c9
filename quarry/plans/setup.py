"""What the catalogue's queries share: a collection with its vocabulary band and query word, chosen by one rule in both engines."""

from __future__ import annotations

from dataclasses import replace
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.collection import Collection
from quarry.operators.counts import unigram_counts, vocabulary
from quarry.operators.exact import match
from quarry.operators.index import PairIndex, build
from quarry.sources import adapters
from quarry.sources.scratch import kept, kept_path
from quarry.sources.tables import load

LOW, HIGH, RATIO, LEAST = 0.05, 0.3, 0.05, 5
MIN_LEN = 3
FOLDERS = 16


class Setup:
    """documents, optionally rated by source number modulo b, or "baskets" of brands rated by order priority."""

    def __init__(self, spark: SparkSession, sf_dir: str, rated: int | None = None, baskets: bool = False, band: tuple[float, float] = (LOW, HIGH)):
        self.spark, self.sf_dir, self.band = spark, sf_dir, band
        self.key = (sf_dir, rated, baskets)
        if baskets:
            self.coll = adapters.from_baskets(spark, sf_dir)
            self.band = (0.0, 1.0)
        else:
            self.coll = adapters.from_documents(spark, sf_dir, min_len=MIN_LEN)
            if rated:
                self.coll = self.coll.rated(adapters.rate_by_source(load(spark, sf_dir, "documents"), rated), tuple(map(float, range(rated))))
        self.coll = replace(self.coll, sets=kept(self.coll.sets, "sets", *self.key))  # texts are read and split once
        self.baskets = baskets

    @cached_property
    def unigrams(self) -> DataFrame:
        return kept(unigram_counts(self.coll), "unigrams", *self.key)

    @cached_property
    def vocab(self) -> DataFrame:
        return vocabulary(self.unigrams, self.coll.n, min_df_ratio=self.band[0], max_df_ratio=self.band[1])

    def query(self, words: int = 1, together: bool = False) -> list[str]:
        """The words whose document counts are nearest to a tenth of all units; one row for each. together: the nearest one and
        the word that shares most units with it."""
        near = self.vocab.orderBy(F.abs(F.col("df") - F.lit(0.1 * self.coll.n)), "word").limit(1 if together else words)
        found = [row["word"] for row in near.collect()]
        if together:
            held = match(self.coll, found).select(F.explode("words").alias("word")).join(self.vocab, "word").where(~F.col("word").isin(*found))
            found += [row["word"] for row in held.groupBy("word").count().orderBy(F.col("count").desc(), "word").limit(1).collect()]
        return found

    def index(self, ratio: float | None = RATIO, least: int = LEAST) -> PairIndex:
        """The stored pair index over the vocabulary: built once, then read by the folders of a query's words."""
        make = lambda path: build(self.coll, self.vocab, ratio, least, self.unigrams).write(path, FOLDERS)
        return PairIndex.read(self.spark, kept_path(self.spark, make, "pair-index", *self.key, self.band, ratio, least))


def sql_base(rated: int | None = None, baskets: bool = False, band: tuple[float, float] = (LOW, HIGH), words: int = 1, together: bool = False) -> str:
    """The same as common table expressions: post(unit_id, word[, rating]), total(n), uni, vocab, q(word, place)."""
    if baskets:
        post = "post AS MATERIALIZED (SELECT DISTINCT l_orderkey AS unit_id, p_brand AS word, CAST(substr(o_orderpriority, 1, 1) AS DOUBLE) AS rating FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey)"
        total, band = "total AS (SELECT count(DISTINCT unit_id) AS n FROM post)", (0.0, 1.0)
    else:
        rating = f"CAST(CAST(substr(source, 4) AS INTEGER) % {rated} AS DOUBLE)" if rated else "CAST(NULL AS DOUBLE)"
        post = f"post AS MATERIALIZED (SELECT DISTINCT doc_id AS unit_id, word, rating FROM (SELECT doc_id, {rating} AS rating, unnest(regexp_extract_all(lower(coalesce(text, '')), '\\p{{L}}+')) AS word FROM documents) WHERE length(word) >= {MIN_LEN})"
        total = "total AS (SELECT count(*) AS n FROM documents)"
    low, high = band
    return f"""{post}, {total},
uni AS MATERIALIZED (SELECT word, count(*) AS cnt FROM post GROUP BY word),
vocab AS MATERIALIZED (SELECT word, cnt AS df FROM uni, total WHERE cnt >= greatest(1.0, {low} * n) AND cnt <= {high} * n),
{sql_query(words, together)}"""


def sql_query(words: int, together: bool) -> str:
    near = "(SELECT word, row_number() OVER (ORDER BY gap, word) AS place FROM (SELECT word, abs(df - 0.1 * n) AS gap FROM vocab, total) ORDER BY gap, word LIMIT {})"
    if not together:
        return f"q AS {near.format(words)}"
    return f"""q0 AS {near.format(1)}, q AS (SELECT * FROM q0 UNION ALL SELECT word, 2 AS place FROM (SELECT b.word, count(*) AS n FROM q0 JOIN post a ON a.word = q0.word JOIN post b ON a.unit_id = b.unit_id AND b.word <> q0.word JOIN vocab v ON v.word = b.word GROUP BY b.word ORDER BY n DESC, b.word LIMIT 1))"""


def sql_index(rated: int | None = None, baskets: bool = False, ratio: float | None = RATIO, least: int = LEAST, words: int = 1, band: tuple[float, float] = (LOW, HIGH), together: bool = False) -> str:
    """pair(wi, wj, cnt, s0...) thinned, among the vocabulary words that every query word is stored with, and the query's own."""
    domain = range(1, 6) if baskets else range(rated or 0)
    sums = "".join(f", count(*) FILTER (a.rating = {s}) AS s{i}" for i, s in enumerate(domain))
    ones = "".join(f", count(*) FILTER (rating = {s}) AS s{i}" for i, s in enumerate(domain))
    keep = f"WHERE p.cnt > {ratio} * a.cnt AND p.cnt > {ratio} * b.cnt AND p.cnt >= {least}" if ratio is not None else f"WHERE p.cnt >= {least}"
    return f"""{sql_base(rated, baskets, band, words, together)},
touch AS (SELECT q.word AS q, b.word, count(*) AS met FROM q JOIN post a ON a.word = q.word JOIN post b USING (unit_id) JOIN vocab v ON v.word = b.word GROUP BY ALL),
near AS (SELECT t.word FROM touch t JOIN uni a ON a.word = t.q JOIN uni b ON b.word = t.word {keep.replace("p.cnt", "t.met").replace(f"AND t.met >= {least}", f"AND (t.met >= {least} OR t.q = t.word)").replace(f"WHERE t.met >= {least}", f"WHERE (t.met >= {least} OR t.q = t.word)")} GROUP BY t.word HAVING count(*) = (SELECT count(*) FROM q) UNION SELECT word FROM q),
near_post AS (SELECT post.* FROM post JOIN near USING (word)),
one AS (SELECT word, count(*) AS cnt{ones} FROM near_post GROUP BY word),
raw_pair AS (SELECT a.word AS wi, b.word AS wj, count(*) AS cnt{sums} FROM near_post a JOIN near_post b ON a.unit_id = b.unit_id AND a.word < b.word GROUP BY ALL),
pair AS (SELECT p.* FROM raw_pair p JOIN one a ON a.word = p.wi JOIN one b ON b.word = p.wj {keep}),
link AS (SELECT wi AS w, wj AS v, * EXCLUDE (wi, wj) FROM pair UNION ALL SELECT wj AS w, wi AS v, * EXCLUDE (wi, wj) FROM pair),
side AS (SELECT l.* EXCLUDE (w), l.w AS q FROM link l JOIN q ON q.word = l.w WHERE l.v NOT IN (SELECT word FROM q))"""


def sql_three(rated: int | None = None, ratio: float | None = RATIO, least: int = LEAST, baskets: bool = False) -> str:
    """cand(q, u, v, n, a, b, c, ab, ac, bc) for the whole collection, and cand_s(q, u, v, s, ...) for each rating."""
    domain = range(1, 6) if baskets else range(rated or 0)
    parts = [f"SELECT su.q, su.v AS u, sv.v AS v, {s} AS s, n{i} AS n, oq.s{i} AS a, ou.s{i} AS b, ov.s{i} AS c, su.s{i} AS ab, sv.s{i} AS ac, l.s{i} AS bc FROM side su JOIN side sv ON su.v < sv.v JOIN pair l ON l.wi = su.v AND l.wj = sv.v JOIN one oq ON oq.word = su.q JOIN one ou ON ou.word = su.v JOIN one ov ON ov.word = sv.v, totals" for i, s in enumerate(domain)]
    units = "SELECT DISTINCT unit_id, rating FROM post" if baskets else f"SELECT doc_id, CAST(CAST(substr(source, 4) AS INTEGER) % {rated or 1} AS DOUBLE) AS rating FROM documents"
    totals = f"totals AS (SELECT count(*) AS n{''.join(f', count(*) FILTER (rating = {s}) AS n{i}' for i, s in enumerate(domain))} FROM ({units}))"
    whole = "cand AS (SELECT su.q, su.v AS u, sv.v AS v, CAST(n AS DOUBLE) AS n, oq.cnt AS a, ou.cnt AS b, ov.cnt AS c, su.cnt AS ab, sv.cnt AS ac, l.cnt AS bc FROM side su JOIN side sv ON su.v < sv.v JOIN pair l ON l.wi = su.v AND l.wj = sv.v JOIN one oq ON oq.word = su.q JOIN one ou ON ou.word = su.v JOIN one ov ON ov.word = sv.v, total)"
    return f"{sql_index(rated, baskets, ratio, least)}, {totals}, {whole}" + (f", cand_s AS ({' UNION ALL '.join(parts)})" if parts else "")


def sql_bisect(source: str, keys: str, steps: int = 50) -> str:
    """est(keys, t): the estimated count of three words for rows of source; products take the place of sums of logarithms."""
    return f"""seg AS (SELECT *, greatest(0, ab + ac - a, ab + bc - b, ac + bc - c)::DOUBLE AS lo, greatest(least(ab, ac, bc, n - a - b - c + ab + ac + bc), greatest(0, ab + ac - a, ab + bc - b, ac + bc - c))::DOUBLE AS hi FROM {source}),
it AS (SELECT {keys}, CAST(n AS DOUBLE) AS n, a, b, c, ab, ac, bc, lo, hi, 0 AS k FROM seg WHERE hi > lo AND least(ab, ac, bc) > 0
  UNION ALL SELECT {keys}, n, a, b, c, ab, ac, bc, CASE WHEN up THEN m ELSE lo END, CASE WHEN up THEN hi ELSE m END, k + 1 FROM (SELECT *, m * (a - ab - ac + m) * (b - ab - bc + m) * (c - ac - bc + m) < (ab - m) * (ac - m) * (bc - m) * (n - a - b - c + ab + ac + bc - m) AS up FROM (SELECT *, (lo + hi) / 2 AS m FROM it WHERE k < {steps}))),
est AS (SELECT {keys}, (lo + hi) / 2 AS t FROM it WHERE k = {steps} UNION ALL SELECT {keys}, CASE WHEN least(ab, ac, bc) > 0 THEN lo ELSE 0 END AS t FROM seg WHERE NOT (hi > lo AND least(ab, ac, bc) > 0))"""
