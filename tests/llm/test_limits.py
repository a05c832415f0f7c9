"""Long, odd and look-alike inputs: time linear in a text's length, ties, public licence texts, harder personal data."""

import hashlib
import os
import random
import time
import zlib

import numpy as np
from quarry import _tokenizer_assets
import pytest
import tiktoken
from pyspark.sql import functions as F

from quarry.llm import common, op02_license, op03_bpe, op05_pii, op06_counts, op08_tokens, op09_media, op10_setjoin
from quarry.llm.vocab import load_tokenizer, public_path, read_ranks

LICENCES = "/usr/share/common-licenses"
#: Public licence texts by file name, and the names they must get.
NAMED = {
    "Apache-2.0": "apache-2.0", "Artistic": "artistic-1.0", "BSD": "bsd-3-clause", "CC0-1.0": "cc0-1.0", "GFDL": "gfdl-1.3", "GFDL-1.2": "gfdl-1.2", "GFDL-1.3": "gfdl-1.3", "GPL": "gpl-3.0", "GPL-1": "gpl-1.0", "GPL-2": "gpl-2.0",
    "GPL-3": "gpl-3.0", "LGPL": "lgpl-3.0", "LGPL-2": "lgpl-2.0", "LGPL-2.1": "lgpl-2.1", "LGPL-3": "lgpl-3.0", "MPL-1.1": "mpl-1.1", "MPL-2.0": "mpl-2.0",
}


def within(seconds, work):
    began = time.process_time()
    out = work()
    assert time.process_time() - began < seconds
    return out


def test_bpe_of_long_pieces():
    path = public_path(op03_bpe.VOCABULARY)
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=read_ranks(path), special_tokens={})
    own = op03_bpe.Codec(path, _tokenizer_assets.PATTERN, memo=50)
    r = random.Random(1)
    for letters, n in (("abcdefghijklmnopqrstuvwxyz", 200_000), ("ab", 100_000), ("日本語の文字列は", 50_000), ("-=~.", 50_000), ("a b", 100_000)):
        text = "".join(r.choices(letters, k=n))
        assert within(30, lambda text=text: own.encode(text)) == library.encode_ordinary(text)
    texts = ["".join(r.choices("abc dé.\n", k=r.randint(0, 200))) for _ in range(500)]
    own.transducer.limit = 200  # tables that start afresh again and again
    assert [x.tolist() for x in own.encode_arrays(texts)] == [library.encode_ordinary(text) for text in texts]
    assert len(own.young) <= 50 + len({p for text in texts for p in own.split(text)})


def test_token_counts_without_white_space():
    r = random.Random(2)
    for name in (op06_counts.VOCABULARY, "byte_bpe_50k.json"):
        tokenizer = load_tokenizer(public_path(name))
        want = lambda text: len(tokenizer.encode(text, add_special_tokens=False).ids)  # noqa: B023, E731
        counter = op06_counts.ChunkedCounter(tokenizer)
        for text in ("".join(r.choices("日本語の文字列はすべて連結", k=300_000)), "x" + "a" * 300_000, "-=" * 100_000):
            assert within(20, lambda text=text: counter.count(text)) == want(text)  # noqa: B023
        kinds = [[*"abcd  \n.,é12", "<|endoftext|>", "a" * 40], ["a"], ["ab", "'s", "'ll", "'", "!"], ["日", "本", "。", "漢字"], ["e", "́", "ᄀ", "ᅡ", "ᆨ", "가", " "], ["İ", "Σ", "ß", "A"], ["\n", " ", "\t", "x", "  "]]
        for _ in range(300):
            text = "".join(r.choice(r.choice(kinds)) for _ in range(r.randint(1, 300))) if r.random() < 0.5 else "".join(r.choices(r.choice(kinds), k=r.randint(1, 300)))
            assert op06_counts.ChunkedCounter(tokenizer, r.choice([16, 50, 100]), r.choice([2, 8, 16])).count(text) == want(text)
    assert op06_counts.drops_white_space(load_tokenizer(public_path(op06_counts.VOCABULARY)))
    assert not op06_counts.drops_white_space(load_tokenizer(public_path("byte_bpe_50k.json")))


def test_token_counts_with_another_vocabulary(spark, sf_dir):
    """A vocabulary that merges white space is counted right as well."""
    docs, path = common.table(spark, sf_dir, "documents").limit(60), public_path("byte_bpe_50k.json")
    tokenizer = load_tokenizer(path)
    for row in op06_counts.count_tokens(docs, path, chunk=300, overlap=16).join(docs.select("doc_id", "text"), "doc_id").collect():
        assert row["n_tokens"] == len(tokenizer.encode(row["text"] or "", add_special_tokens=False).ids)


def test_personal_data_in_linear_time():
    model = op05_pii.span_model()
    for text in ("a" * 300_000 + " (at) x", "(" + "at" * 150_000, "a (at) b " * 30_000, "7" * 300_000, 'tok = "46d6a7e6a8a7bb8c02c2f090c991ec47d826f64d" ' * 4_000, "a@" * 150_000, "1.2.3.4 " * 30_000):
        within(10, lambda text=text: op05_pii.find_spans([text], model))


def test_personal_data_thresholds_bind_and_hold():
    """On examples the fit never saw: precision near the wanted one, and most of each kind found."""
    model = op05_pii.span_model()
    assert len({round(t, 6) for t in model.thresholds.values()}) == len(op05_pii.MORE_KINDS)
    rows = op05_pii.made_examples(99, 6_000)
    p = model.scores(np.array([op05_pii.features(text, kind, a, b) for text, kind, a, b, _ in rows]))
    label, kinds = np.array([row[-1] for row in rows]), np.array([row[1] for row in rows])
    for kind in op05_pii.MORE_KINDS:
        mine = kinds == kind
        taken = mine & (p >= model.thresholds[kind])
        assert label[taken].mean() > 0.85 and label[taken].sum() / label[mine].sum() > 0.7, kind
    sure = [label[(p >= low) & (p < low + 0.25)].mean() for low in (0.0, 0.25, 0.75)]
    assert sure[0] < 0.1 and 0.1 < sure[1] < 0.6 and sure[2] > 0.85


def test_personal_data_of_the_table(spark, sf_dir):
    """Planted credentials are found, the digests are those of a plain search, and nothing else is added to clean texts."""
    import re

    from test_operators import plain_base

    docs = common.table(spark, "/root/testdata/sf0.01", "documents")
    got = {r["doc_id"]: r for r in op05_pii.scan(docs).collect()}
    planted = 0
    for row in docs.collect():
        text, mine = row["text"] or "", got[row["doc_id"]]
        base = ",".join(f"{k}:{a}:{b}" for k, a, b in plain_base(text))
        assert mine["base_sha256"] == hashlib.sha256(base.encode()).hexdigest()
        assert mine["spans"].startswith(base) and mine["n_spans"] == len([s for s in mine["spans"].split(",") if s])
        tokens = [m.span(1) for m in re.finditer(r'token = "([0-9a-f]{40})"', text)]
        planted += len(tokens)
        assert all(f"secret:{a}:{b}" in mine["spans"].split(",") for a, b in tokens) and mine["n_more"] == len(tokens)
    assert planted > 5


def test_letters_only_credentials_are_proposed():
    text = 'api key = "QwErTyUiOpAsDfGhJkLzXcVbNm" here'
    assert ("secret", 11, 37) in op05_pii.candidates(text)
    assert ("spelled", 5, 33) in op05_pii.candidates("mail jane.doe [at] ex-a [dot] org now")


def test_token_store_ties_do_not_depend_on_the_order_of_rows(spark, tmp_path):
    rows = [(1, t) for t in ("bbb", "aaa", "ddd", "ccc", "aaa", "dd", None)] + [(0, "x"), (2, "y"), (None, "zz"), (None, "yy")]
    seen = []
    for n, order in enumerate((rows, rows[::-1])):
        docs = spark.createDataFrame(order, "doc_id bigint, text string").repartition(n + 1)
        path = f"file://{tmp_path}/ties{n}"
        op08_tokens.write_store(docs, path, public_path(op08_tokens.VOCABULARY), _tokenizer_assets.PATTERN)
        seen.append([(r["doc_id"], tuple(r["ids"])) for r in sorted(op08_tokens.read_store(spark, path).collect(), key=lambda r: r["start"])])
    assert seen[0] == seen[1] and len(seen[0]) == len(rows)


def test_token_store_query_against_the_library(spark, sf_dir, tmp_path):
    tokenizer, place, want = load_tokenizer(public_path(op08_tokens.VOCABULARY)), 0, []
    for row in sorted(common.table(spark, sf_dir, "documents").collect(), key=lambda r: r["doc_id"]):
        ids = [*tokenizer.encode(row["text"] or "", add_special_tokens=False).ids, 0]
        want.append((row["doc_id"], place, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        place += len(ids)
    assert sorted(tuple(r[c] for c in ("doc_id", "start", "n_tokens", "ids_crc32")) for r in op08_tokens.op8_token_store(spark, sf_dir).collect()) == want
    path = f"file://{tmp_path}/none"
    op08_tokens.write_store(common.table(spark, sf_dir, "documents").where("false"), path, public_path(op08_tokens.VOCABULARY), _tokenizer_assets.PATTERN)
    assert op08_tokens.list_checksums(op08_tokens.read_store(spark, path)).count() == 0


@pytest.mark.skipif(not os.path.isdir(LICENCES), reason="no public licence texts here")
def test_public_licence_texts(spark):
    rows = [(i, f"d{i}/LICENSE", open(f"{LICENCES}/{name}", errors="replace").read(), "x") for i, name in enumerate(NAMED)]
    files = spark.createDataFrame(rows, "k bigint, path string, text string, segments string")
    got = {r["k"]: r["own_licence"] for r in op02_license.scan(files, "k", F.col("path")).collect()}
    assert got == dict(enumerate(NAMED.values()))
    full = op02_license.read_templates(spark, f"file://{LICENCES}/BSD")
    assert [name for name, _ in full] == ["bsd"] and "Redistribution" in full[0][1]
    alone = op02_license.scan(files, "k", F.col("path"), templates=full)
    assert {r["k"]: r["own_licence"] for r in alone.where("own_score > 0.999").collect()} == {2: "bsd"}


def test_wrapped_headers(spark):
    header = "/*\n * This Source Code Form is subject to the terms of the Mozilla Public\n * License, v. 2.0. If a copy of the MPL was not distributed with this\n * file, You can obtain one at http://mozilla.org/MPL/2.0/.\n */\n\nint main() {}\n"
    gpl = "# This program is free software: you can redistribute it and/or modify\n# it under the terms of the GNU General Public License as published by\n# the Free Software Foundation, either version 3 of the License, or\n# (at your option) any later version.\n#\n# code\n" + "x = 1\n" * 50_000
    files = spark.createDataFrame([(0, "a/x.c", header, 1), (1, "a/y.py", gpl, 2), (2, "a/z.py", "x = 1", 3)], "k bigint, path string, text string, term int")
    got = {r["k"]: (r["own_licence"], r["licence"]) for r in op02_license.scan(files, "k", F.col("path")).collect()}
    assert got == {0: ("mpl-2.0", "mpl-2.0"), 1: ("gpl-3.0", "gpl-3.0"), 2: (None, None)}  # source files do not declare


def test_sound_in_a_binary_column(spark):
    tune = (op09_media.play(np.random.default_rng(1).normal(size=80)) * 30_000).astype("<i2")
    stereo = np.stack([tune, tune], 1)
    rows = spark.createDataFrame([(0, bytearray(tune.tobytes()), 5), (1, None, 5), (2, bytearray(b"\x01"), 5), (3, bytearray(b""), 5)], "media_id bigint, data binary, samples int")
    got = {r["media_id"]: r["samples"] for r in op09_media.decode_pcm(rows).collect()}
    assert np.allclose(got[0], tune / 32_768) and got[1] == got[2] == got[3] == []
    prints = common.staged(op09_media.fingerprints(op09_media.decode_pcm(rows)), "t")
    assert [tuple(r)[:4] for r in op09_media.alignments(prints, prints).select("query_id", "media_id", "shift", "bit_error").collect()] == [(0, 0, 0, 0.0)]
    assert np.array_equal(op09_media.pcm_samples(stereo.tobytes(), 2), op09_media.pcm_samples(tune.tobytes()))


@pytest.mark.parametrize(("noise", "least"), [(0.05, 0.97), (0.1, 0.9)])
def test_media_recall_does_not_fall_with_size(spark, noise, least):
    """Planted copies among unrelated recordings: the share found, and unrelated ones wrongly met, at 2,000 and 20,000 recordings."""
    found, r = [], np.random.default_rng(5)
    first = r.normal(size=(100, 64))
    copies = first + r.normal(0, noise, (100, 64))
    for n in (2_000, 20_000):
        base = np.concatenate([first, r.normal(size=(n - 100, 64))])  # the same copies among more recordings
        rows = [(i, x.tolist()) for i, x in enumerate(base)] + [(n + i, x.tolist()) for i, x in enumerate(copies)]
        prints = common.staged(op09_media.embedding_prints(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>").repartition(8)), "t")
        got = {(x["query_id"], x["media_id"]) for x in op09_media.pairs(prints, prints.where(F.col("media_id") >= n)).collect()}
        found.append(np.mean([(n + i, i) in got for i in range(100)]))
        assert sum(m != q and m != q - n for q, m in got) <= 100 * n // 20_000 + 5
    assert min(found) >= least and found[1] == found[0]


def test_frequent_hashes_by_many_ranges(spark, monkeypatch):
    """Ranges grow with the table; counts are those of a plain count."""
    from collections import Counter

    texts = [" ".join(f"w{(i * 7 + k) % 90}" for k in range(40)) for i in range(200)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").repartition(4)
    monkeypatch.setattr(op10_setjoin, "RANGE_BYTES", 500)
    keys, n = op10_setjoin.frequent_hashes(docs, least=3)
    plain = Counter(h for text in texts for h in (op10_setjoin.shingle_hashes(text) >> np.uint64(24)).tolist())
    assert dict(zip(keys.tolist(), n.tolist(), strict=True)) == {h: c for h, c in plain.items() if c > 3}
