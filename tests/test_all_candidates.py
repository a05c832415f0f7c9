"""Estimates over all candidates of the query words, against brute force in plain Python and against the SQL of the first rows."""

from collections import Counter
from itertools import combinations, product

import duckdb
import numpy as np
import pytest
from test_entry import TABLES

from quarry.plans import catalog
from quarry.plans.setup import HIGH, LEAST, LOW, MIN_LEN, RATIO, Setup

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for table in TABLES:
        con.execute(f"create view {table} as select * from read_parquet('{SMALL}/{table}.parquet')")
    return con


def brute_estimates(db, q, sweeps):
    """Each clique of kept pairs around the query words, fitted cell by cell from a uniform start."""
    units = {}
    for unit, word in db.execute(rf"SELECT DISTINCT doc_id, word FROM (SELECT doc_id, unnest(regexp_extract_all(lower(coalesce(text, '')), '\p{{L}}+')) AS word FROM documents) WHERE length(word) >= {MIN_LEN}").fetchall():
        units.setdefault(unit, set()).add(word)
    n = db.execute("SELECT count(*) FROM documents").fetchone()[0]
    one = Counter(w for words in units.values() for w in words)
    band = {w for w, c in one.items() if max(1.0, LOW * n) <= c <= HIGH * n}
    both = Counter(p for words in units.values() for p in combinations(sorted(words & band), 2))
    count = lambda a, b: c if (c := both[min(a, b), max(a, b)]) >= LEAST and c > RATIO * one[a] and c > RATIO * one[b] else 0
    around = sorted(w for w in band - set(q) if all(count(x, w) for x in q))
    sets = [(*q, u, v) for u, v in combinations(around, 2) if count(u, v)]
    r = len(q) + 2
    corners = list(product((0, 1), repeat=r))
    groups = [(), *combinations(range(r), 1), *combinations(range(r), 2)]
    wanted = np.array([[n, *(one[w] for w in s), *(count(a, b) for a, b in combinations(s, 2))] for s in sets], float)
    p = np.repeat(wanted[:, :1] / len(corners), len(corners), 1)
    for _ in range(sweeps):
        for i, group in enumerate(groups):
            inside = [k for k, corner in enumerate(corners) if all(corner[g] for g in group)]
            now = p[:, inside].sum(1)
            p[:, inside] *= np.where(now > 0, wanted[:, i] / np.where(now > 0, now, 1), 1)[:, None]
    return {" ".join(s): x for s, x in zip(sets, p[:, corners.index((1,) * r)], strict=True)}


@pytest.mark.parametrize(("name", "together", "sweeps", "cut"), [("ipf_r3", False, 60, 200), ("maxent_r4_counts", True, 40, 200), ("maxent_r3_column", False, 0, 2000)])
def test_all_candidates(spark, db, name, together, sweeps, cut):
    rows = catalog.QUERIES[name](spark, SMALL).collect()
    got = {x["words"]: x["est"] for x in rows}
    want = brute_estimates(db, Setup(spark, SMALL).query(together=together), sweeps)
    if not sweeps:  # fitting reaches an end of the segment only in the limit, so the SQL of all candidates gives the estimates
        full = dict(db.execute(catalog.ORACLES[name]).fetchall())
        assert set(full) == set(want)
        want = full
    assert len(got) == len(rows) and len(want) > cut
    assert got == pytest.approx(want, abs=1.1e-4)
    first = dict(db.execute(catalog.FIRST_ROWS[name]).fetchall())
    assert len(first) == cut and {words: got[words] for words in first} == pytest.approx(first, abs=1.1e-4)
