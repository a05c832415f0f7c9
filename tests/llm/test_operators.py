"""Each operator against brute force, and on nulls, empty and long texts, ties, repeated rows, empty tables and extra columns."""

import hashlib
import random
import re
import zlib

import numpy as np
from quarry import _tokenizer_assets
import pytest
import tiktoken
from pyspark.sql import functions as F

from quarry.llm import common, op01_decontaminate, op02_license, op03_bpe, op04_chat, op05_pii, op06_counts, op07_quality, op08_tokens, op09_media, op10_setjoin
from quarry.llm.components import least_members
from quarry.llm.vocab import load_tokenizer, public_path, read_ranks

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint, id bigint, n int, path string"


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls everywhere, empty and long texts, repeated rows, columns with names that operators use inside."""
    long = " ".join(f"w{i % 977}x{i % 13}" for i in range(30_000))
    texts = [None, "", "   ", "one two three", "one two three four five six seven eight nine ten", long, "née à côté <|endoftext|> \x1c ²½ 日本", "one two three four five six seven eight nine ten"]
    rows = [(i, t, "en", f"src{i}", len(t or ""), 7, 1, "p") for i, t in enumerate(texts)] + [(None, "no id", None, None, None, None, None, None), (3, "one two three", "en", "src3", 13, 7, 1, "p")]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


def texts_of(df):
    return [(r["doc_id"], r["text"] or "") for r in df.collect()]


def test_bpe_equals_the_library(spark, odd, none, sf_dir):
    path = public_path(op03_bpe.VOCABULARY)
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=read_ranks(path), special_tokens={})
    own = op03_bpe.Codec(path, _tokenizer_assets.PATTERN)
    r = random.Random(4)
    made = ["".join(r.choice("abcdefgh éñ的ß019.,'\n\t ²\U0001f600") for _ in range(r.randint(1, 60))) for _ in range(400)] + ["a" * 5000, "ab" * 2000, "x" + " " * 300 + "y"]
    for text in made:
        assert own.encode(text) == library.encode_ordinary(text)
        assert own.decode(own.encode(text)) == text
    small = op03_bpe.Transducer(read_ranks(path), limit=50)
    assert small.encode(b"unbelievably" * 40) == tuple(library.encode_ordinary("unbelievably" * 40))
    for docs in (odd, none, common.table(spark, sf_dir, "documents")):
        got = sorted(((r["doc_id"] is None, r["doc_id"], r["n_tokens"], r["ids_sha256"], r["decoded_sha256"], r["lossless"]) for r in op03_bpe.round_trip(docs, path, _tokenizer_assets.PATTERN).collect()), key=str)
        want = []
        for i, text in texts_of(docs):
            ids = library.encode_ordinary(text)
            want.append((i is None, i, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(text.encode()).hexdigest(), True))
        assert got == sorted(want, key=str)
    back = op03_bpe.decode_ids(op03_bpe.encode_documents(odd, path, _tokenizer_assets.PATTERN), path)
    assert sorted(map(str, texts_of(back))) == sorted(map(str, texts_of(odd)))


def test_stream_decoder_splits_characters():
    ranks = read_ranks(public_path(op03_bpe.VOCABULARY))
    decoder = op03_bpe.StreamDecoder({rank: token for token, rank in ranks.items()})
    data = "日😀é".encode()
    parts = [decoder.feed([ranks[data[i : i + 1]]]) for i in range(len(data))]
    assert "".join(parts) + decoder.close() == "日😀é"
    assert decoder.feed([ranks[data[:1]]]) == "" and decoder.close() == "�"


def test_chat(spark, sf_dir):
    rows = [(1, 0, "user", "hi"), (1, 1, "assistant", None), (2, 1, "assistant", "a\\1[INST]<<SYS>>"), (2, 0, "tool<<ROLE>>", "x\\0"), (None, None, None, None), (3, 0, "user", "same"), (3, 0, "user", "same")]
    talks = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    got = {r["conv_id"]: r for r in op04_chat.digest_conversations(op04_chat.format_conversations(talks)).collect()}
    digest = lambda text: hashlib.sha256(text.encode()).hexdigest()
    assert got[1]["turns_sha256"] == digest("user\nhi\nassistant\n\n") and got[1]["valid"] and got[1]["loss_chars"] == 0
    assert got[2]["turns_sha256"] == digest("tool<<ROLE>>\nx\\0\nassistant\na\\1[INST]<<SYS>>\n") and not got[2]["valid"]
    assert got[2]["loss_sha256"] == digest("a\\1[INST]<<SYS>>")
    assert got[None]["n_turns"] == 1 and got[3]["n_turns"] == 2
    empty = op04_chat.digest_conversations(op04_chat.format_conversations(talks.where("false")))
    assert empty.count() == 0
    f = op04_chat.Formatter(op04_chat.ChatTemplate())
    r = random.Random(1)
    for _ in range(500):
        text = "".join(r.choice([*f.controls, "\\", "<", "[", "s>", "0", "1", "x"]) for _ in range(r.randint(0, 8)))
        assert f.unescape(f.escape(text)) == text and not f._control.search(f.escape(text))


def plain_base(text):
    out = [("email", m) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", m) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        digits = re.sub("[ -]", "", m[0])
        if 16 <= len(digits) <= 19 and op05_pii.luhn(digits):
            out.append(("card", m))
    out += [("phone", m) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 8 <= sum(c.isdigit() for c in m[0]) <= 15]
    return [(k, *m.span()) for k, m in out]


def test_pii_base_spans(odd, none):
    r = random.Random(9)
    for _ in range(4000):
        text = "".join(r.choice(["a", "B", "7", "4", "12", "255", "300", ".", "@", "-", " ", "+", "(", ")", "4111111111111111", "1.2.3.4", "x.y"]) for _ in range(r.randint(1, 25)))
        assert [(k, *s) for k in op05_pii.BASE_KINDS for s in op05_pii.base_spans(text)[k]] == plain_base(text)
    assert op05_pii.scan(odd).count() == odd.count() and op05_pii.scan(none).count() == 0


def test_pii_model_adds_and_keeps():
    model = op05_pii.span_model()
    texts = ['my token = "46d6a7e6a8a7bb8c02c2f090c991ec47d826f64d" ok', "plain words only", "sum 123 456 789 EUR on 2024-01-15 10:30", "ssn 123-45-6789 mail a@b.co"]
    found = op05_pii.find_spans(texts, model)
    assert [k for k, *_ in found[0][1]] == ["secret"] and not found[1][1] and not found[2][1]
    assert {"email", "identity"} <= {k for k, *_ in found[3][1]}
    assert op05_pii.redact(texts[0], found[0][1]) == 'my token = "[SECRET]" ok'


def test_token_counts(spark, odd, none, sf_dir):
    tokenizer = load_tokenizer(public_path(op06_counts.VOCABULARY))
    for docs in (odd, none, common.table(spark, sf_dir, "documents")):
        got = sorted(((r["doc_id"], r["n_bytes"], r["n_tokens"]) for r in op06_counts.count_tokens(docs, public_path(op06_counts.VOCABULARY), chunk=2000, overlap=16).collect()), key=str)
        assert got == sorted(((i, len(t.encode()), len(tokenizer.encode(t, add_special_tokens=False).ids)) for i, t in texts_of(docs)), key=str)
    r = random.Random(3)
    for _ in range(200):
        text = "".join(r.choice([*"abcd  \n.,é12", "<|endoftext|>", "a" * 40]) for _ in range(r.randint(1, 300)))
        want = len(tokenizer.encode(text, add_special_tokens=False).ids)
        assert op06_counts.ChunkedCounter(tokenizer, r.choice([16, 50]), r.choice([2, 8])).count(text) == want


def test_quality(spark, odd, none, sf_dir):
    docs, labels = common.table(spark, "/root/testdata/sf0.01", "documents"), common.table(spark, "/root/testdata/sf0.01", "labels")
    rows = op07_quality.score_documents(docs, labels).join(labels, "doc_id").where("held_out").collect()
    good, bad = ([r["score"] for r in rows if r["quality"] == q] for q in (1, 0))
    assert np.mean([a > b for a in good for b in bad]) > 0.95
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in rows)
    assert op07_quality.score_documents(odd, labels.where("false")).where("score = 0.5").count() == odd.count()
    assert op07_quality.score_documents(none, labels).count() == 0
    assert op07_quality.keep_good(odd, labels).columns == odd.columns


def test_token_store(spark, odd, none, tmp_path):
    tokenizer = load_tokenizer(public_path(op08_tokens.VOCABULARY))
    path = f"file://{tmp_path}/store"
    op08_tokens.write_store(odd, path, public_path(op08_tokens.VOCABULARY), _tokenizer_assets.PATTERN)
    rows = op08_tokens.read_store(spark, path).collect()
    assert sorted((str(r["doc_id"]), tuple(r["ids"])) for r in rows) == sorted((str(i), (*tokenizer.encode(t, add_special_tokens=False).ids, 0)) for i, t in texts_of(odd))
    place = 0
    for r in sorted(rows, key=lambda r: r["start"]):
        assert r["start"] == place
        place += r["n_tokens"]
    order = [r["doc_id"] for r in sorted(rows, key=lambda r: r["start"])]
    assert order == sorted(order, key=lambda i: -1 if i is None else i)
    one = op08_tokens.read_store(spark, path, F.col("doc_id") == 4, with_ids=False)
    assert one.count() == 1 and "ids" not in one._jdf.queryExecution().executedPlan().toString().split("ReadSchema")[1][:80]
    op08_tokens.write_store(none, f"{path}-none", public_path(op08_tokens.VOCABULARY), _tokenizer_assets.PATTERN)


def test_media(spark):
    r = np.random.default_rng(0)
    tune = op09_media.play(r.normal(size=96))
    noisy = tune + r.normal(0, 0.02, len(tune)).astype(np.float32)
    cut = noisy[op09_media.HOP * 10 :]
    rows = [(0, tune.tolist()), (1, cut.tolist()), (2, op09_media.play(r.normal(size=96)).tolist()), (3, []), (4, None), (5, [0.0] * 40_000), (0, tune.tolist())]
    prints = common.staged(op09_media.fingerprints(spark.createDataFrame(rows, "media_id bigint, samples array<float>")), "t")
    got = {(r_["query_id"], r_["media_id"]): r_ for r_ in op09_media.alignments(prints, prints).collect()}
    assert got[0, 0]["bit_error"] == 0 and got[0, 1]["shift"] == -10 and got[0, 1]["bit_error"] < 0.1
    assert (0, 2) not in got and not any(5 in k or 3 in k or 4 in k for k in got)
    classes = {r_["query_id"]: (r_["class_id"], r_["members"], r_["shift"]) for r_ in op09_media.search(prints, prints).collect()}
    assert classes[0] == (0, 2, 0) and classes[1] == (0, 2, 10) and classes[2][:2] == (2, 1) and classes[5] == (5, 1, None)


def test_media_copies_recall(spark):
    """Copies among the embeddings, against brute force over the vectors themselves."""
    r = np.random.default_rng(4)
    base = r.normal(size=(60, 64))
    made = np.concatenate([base, np.repeat(base[:3], 12, 0) + r.normal(0, 0.02, (36, 64))])
    rows = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(made)], "vec_id bigint, embedding array<double>")
    got = {x["media_id"]: x["class_id"] for x in op09_media.copies(common.staged(op09_media.embedding_prints(rows), "t")).collect()}
    want = {60 + i: i // 12 for i in range(36)}
    assert np.mean([got[i] == c for i, c in want.items()]) >= 0.9
    assert all(got[i] == i for i in range(3, 60))


def brute_alignments(prints, asked):
    """The best offset of every pair, by counting all of them."""
    out = {}
    for q in asked:
        for m in prints:
            (a, wa), (b, wb) = prints[q], prints[m]
            votes = {}
            for i in np.flatnonzero(wa):
                for j in np.flatnonzero(wb & (b == a[i])):
                    votes[j - i] = votes.get(j - i, 0) + 1
            shift = min(votes, key=lambda d: (-votes[d], d)) if votes else 0
            if votes.get(shift, 0) >= op09_media.LEAST_VOTES:
                x, y = a[max(0, -shift) :], b[max(0, shift) :]
                width = min(len(x), len(y))
                errors = sum(int(v).bit_count() for v in x[:width] ^ y[:width]) / (32 * width)
                if 2 * width >= min(len(a), len(b)) and errors <= op09_media.MOST_ERRORS:
                    out[q, m] = (shift, votes[shift], round(errors, 6))
    return out


def rows_of_alignments(df):
    return {(x["query_id"], x["media_id"]): (x["shift"], x["votes"], pytest.approx(x["bit_error"], abs=2e-6)) for x in df.collect()}


def test_media_copies_behind_unrelated_first_holders(spark):
    """Copies 30, 31 and 32 share forty integers, two of each with an earlier recording that is no copy of theirs."""
    r = np.random.default_rng(8)
    made = {i: r.integers(0, 2**32, 40) for i in range(20)}
    tune = r.integers(0, 2**32, 40)
    for i in range(20):
        made[i][[3, 30]] = tune[[2 * i, 2 * i + 1]]
    made |= {30: tune, 31: tune.copy(), 32: np.where(np.arange(40) % 4 == 3, tune ^ 5, tune)}
    rows = spark.createDataFrame([(i, x.tolist(), [True] * 40) for i, x in made.items()], "media_id bigint, packed array<bigint>, seed array<boolean>")
    got = {x["media_id"]: x["class_id"] for x in op09_media.copies(rows).collect()}
    assert got == {i: 30 if i > 20 else i for i in made}
    want = brute_alignments({i: (x, np.ones(40, bool)) for i, x in made.items()}, [0, 31])
    assert set(want) == {(0, 0), (31, 30), (31, 31), (31, 32)}
    assert rows_of_alignments(op09_media.pairs(rows, rows.where("media_id in (0, 31)"))) == want


def classes_of_links(ids, links):
    """The least id that links lead to, for each id."""
    least = {i: i for i in ids}
    while True:
        before = dict(least)
        for a, b in links:
            least[a] = least[b] = min(least[a], least[b])
        if least == before:
            return least


def nearest(want, q):
    """(n_links, near_id, shift, votes, bit_error) of a query by its brute-force alignments."""
    mates = sorted((x[2], m, x[0], x[1]) for (a, m), x in want.items() if a == q != m)
    return (len(mates), mates[0][1], mates[0][2], mates[0][3], pytest.approx(mates[0][0], abs=2e-6)) if mates else (0, None, None, None, None)


def test_media_query_against_every_pair(spark, sf_dir):
    """Every pair of the search, and the query's classes and counts, which are made of them."""
    prints = common.staged(op09_media.embedding_prints(common.table(spark, sf_dir, "embeddings")), "t")
    arrays = {x["media_id"]: (np.array(x["packed"], np.int64), np.array(x["seed"], bool)) for x in prints.collect()}
    asked = [i for i in arrays if i % 20 == 0]
    want = brute_alignments(arrays, asked)
    assert want and rows_of_alignments(op09_media.pairs(prints, prints.where("media_id % 20 = 0"))) == want
    got = {r[0]: tuple(r)[1:] for r in op09_media.op9_media_alignment(spark, sf_dir).collect()}
    least = classes_of_links(arrays, want)
    assert got == {i: (least[i], *(nearest(want, i) if i in asked else [None] * 5)) for i in arrays}


def test_media_classes_keep_every_link(spark):
    """Near copies, exact copies with and without a query among them, silence, and nothing at all: links as of brute force."""
    r = np.random.default_rng(11)
    base = r.integers(0, 2**32, (6, 30))
    made, heard = {}, {}
    for i in range(60):
        x = base[i % 6].copy()
        if i >= 12:
            x[r.choice(30, r.integers(0, 29), False)] = r.integers(0, 2**32)
        made[i], heard[i] = x[i % 3 * 4 :], np.ones(30 - i % 3 * 4, bool)
    made |= {i: base[0] ^ np.uint32(2**31) for i in (60, 61, 62)} | {i: base[1] ^ np.uint32(2**31) for i in (63, 64)}
    heard |= {i: np.ones(30, bool) for i in range(60, 65)}
    for i in (65, 66):
        made[i], heard[i] = np.full(30, 7), np.zeros(30, bool)
    for i in (67, 80):
        made[i], heard[i] = np.zeros(0, np.int64), np.zeros(0, bool)
    rows = spark.createDataFrame([(i, made[i].tolist(), heard[i].tolist()) for i in made] + [(None, [1, 2], [True, True]), (0, made[0].tolist(), [True] * 30)], "media_id bigint, packed array<bigint>, seed array<boolean>")
    want = brute_alignments({i: (made[i].astype(np.int64), heard[i]) for i in made}, made)
    asked = [i for i in made if i % 20 == 0]
    some = {k: v for k, v in want.items() if k[0] in asked}
    got = {x[0]: tuple(x)[1:] for x in op09_media.linked(rows, rows.where("media_id % 20 = 0")).collect()}
    equal = [(a, b) for a, b in want if np.array_equal(made[a], made[b])]  # exact copies are a class, asked or not
    least = classes_of_links(made, [*some, *equal])
    assert got == {i: (least[i], *(nearest(some, i) if i in asked else [None] * 5)) for i in made}
    assert least[64] == 63 and least[66] == 66 and got[60][1] >= 2 and got[80] == (80, 0, None, None, None, None)


@pytest.mark.parametrize(("ahead", "holders"), [(256, 4_096), (3, 2)])
def test_media_pairs_need_two_votes(spark, monkeypatch, ahead, holders):
    """Recordings that share one frequent integer and nothing else are no candidates, whatever their number; those of two
    votes at one offset are, once, however far apart the two are and however many hold their integers."""
    monkeypatch.setattr(op09_media, "AHEAD", ahead)
    monkeypatch.setattr(op09_media, "HOLDERS", holders)
    r = np.random.default_rng(12)
    made = {i: r.integers(0, 2**32, 40) for i in range(200)}
    for i, x in made.items():
        x[i % 40] = 77
    for i in range(5):
        made[200 + i] = np.concatenate([made[i][:1], r.integers(0, 2**32, 38), made[i][39:]])
    made |= {210: made[9].copy()}
    rows = spark.createDataFrame([(i, x.tolist(), [True] * 40) for i, x in made.items()], "media_id bigint, packed array<bigint>, seed array<boolean>")
    got = [tuple(x) for x in op09_media.candidates(rows, rows.where("media_id % 2 = 0 or media_id >= 200")).collect()]
    two = {(i, i) for i in made if i % 2 == 0 or i >= 200} | {(200 + i, i) for i in range(5)} | {(i, 200 + i) for i in (0, 2, 4)} | {(210, 9)}
    assert len(got) == len(set(got)) and two <= set(got)
    if ahead > 40:
        assert set(got) == two
    want = brute_alignments({i: (x, np.ones(40, bool)) for i, x in made.items()}, [0, 9, 100, 204, 210])
    assert rows_of_alignments(op09_media.alignments(rows, rows.where("media_id in (0, 9, 100, 204, 210)"))) == want


def test_media_one_vote_if_asked_for(spark, monkeypatch):
    monkeypatch.setattr(op09_media, "LEAST_VOTES", 1)
    r = np.random.default_rng(13)
    made = {i: r.integers(0, 2**32, 20) for i in range(8)}
    made |= {8 + i: np.where(np.arange(20) % (2 + i) == 1, x ^ 3, x) ^ np.where(np.arange(20) == 4, 0, 1) for i, x in made.items()}  # only the fifth integer is left
    rows = spark.createDataFrame([(i, x.tolist(), [True] * 20) for i, x in made.items()], "media_id bigint, packed array<bigint>, seed array<boolean>")
    want = brute_alignments({i: (x, np.ones(20, bool)) for i, x in made.items()}, made)
    assert any(q != m and x[1] == 1 for (q, m), x in want.items())
    assert rows_of_alignments(op09_media.alignments(rows, rows, 1)) == want


def brute_components(rows, percent=80):
    sets = {}
    for i, text in rows:
        words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text))
        sets[i] = {tuple(words[k : k + 5]) for k in range(max(1, len(words) - 4))} if words else set()
    root = {i: i for i in sets}
    find = lambda x: x if root[x] == x else find(root[x])
    for a in sets:
        for b in sets:
            both = len(sets[a] & sets[b])
            if a < b and both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                u, v = find(a), find(b)
                root[max(u, v)] = min(u, v)
    return {i: (len(sets[i]), find(i)) for i in sets}


def test_near_duplicates(spark, odd, none, sf_dir, monkeypatch):
    r = random.Random(6)
    word = lambda: "".join(r.choices("abcdefghij", k=3))
    passage, rows = [word() for _ in range(30)], []
    for family in range(12):
        base = [word() for _ in range(r.choice([5, 8, 11, 14, 20, 60, 150]))]
        for _ in range(r.choice([1, 3, 12, 25])):
            text = list(base)
            for _ in range(r.randint(0, 2 + len(base) // 40)):
                text[r.randrange(len(text))] = word()
            if family % 3 == 0:
                text += passage
            rows.append((len(rows), " ".join(text).upper() if r.random() < 0.2 else " ".join(text)))
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("id", F.lit(1)).withColumn("hash", F.lit(2))
    want = brute_components(rows)
    for short in (32, 2):  # short lists so low that the block products do the work
        monkeypatch.setattr(op10_setjoin, "SHORT_LIST", short)
        monkeypatch.setattr(op10_setjoin, "BLOCK_SETS", 512 if short == 32 else 4)
        got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in op10_setjoin.near_duplicates(docs).collect()}
        assert got == want
    monkeypatch.undo()
    kept = sorted(x["doc_id"] for x in op10_setjoin.keep_one(docs).collect())
    assert kept == sorted({c for _, c in want.values()})
    found = [(x["doc_id"], x["n_shingles"], x["component_id"]) for x in op10_setjoin.near_duplicates(odd).collect()]
    assert len(found) == odd.count() and (7, 6, 4) in found and (2, 0, 2) in found and found.count((3, 1, 3)) == 2
    assert op10_setjoin.near_duplicates(none).count() == 0
    assert op10_setjoin.keep_one(odd).where("doc_id = 3").count() == 1 and op10_setjoin.keep_one(odd).where("doc_id is null").count() == 1


def test_components(spark):
    edges = [(i, i + 1) for i in range(1, 40)] + [(100, 101), (101, 103), (102, 103), (7, 7)]
    got = {r["id"]: r["component"] for r in least_members(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert all(got[i] == 1 for i in range(1, 41)) and all(got[i] == 100 for i in range(100, 104))


def test_decontamination(spark, odd, none):
    r = random.Random(2)
    word = lambda: "".join(r.choices("abcdefghijklm", k=5))
    items = [(i, " ".join(word() for _ in range(40))) for i in range(5)] + [(5, None), (6, "two words"), (7, "")]
    benchmark = spark.createDataFrame(items, "item_id bigint, text string").withColumn("doc_id", F.lit(0))
    filler = lambda n: " ".join(word() for _ in range(n))
    edited = items[1][1].split()
    for at in range(3, 40, 8):
        edited[at] = word()
    texts = [f"{filler(30)} {items[0][1].upper()}. {filler(30)}", f"{filler(10)}\n{' '.join(edited)}", filler(200), " ".join(items[2][1].split()[:8])] + [items[3][1]] * 30
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string").withColumn("item_id", F.lit(9))
    got = {(x["doc_id"], x["item_id"]): x for x in op01_decontaminate.contamination(docs, benchmark).collect()}
    assert set(got) == {(0, 0), (1, 1), *((i, 3) for i in range(4, 34))}
    assert got[0, 0]["score"] == 1.0 and (got[0, 0]["first_word"], got[0, 0]["last_word"]) == (30, 70) and 0.6 < got[1, 1]["score"] < 1
    assert op01_decontaminate.contamination(odd, benchmark).count() == 0
    assert op01_decontaminate.contamination(none, benchmark).count() == 0
    assert op01_decontaminate.contamination(docs, benchmark.where("false")).count() == 0


@pytest.mark.parametrize("verbatim", [0, 3])
@pytest.mark.parametrize("every", [4, 5])
def test_decontamination_of_evenly_edited_copies(spark, every, verbatim):
    """Copies that lost most n-grams of the item, alone or beside verbatim copies, against an alignment of every pair."""
    r = random.Random(every)
    word = lambda: "".join(r.choices("abcdefghijklm", k=5))
    item = [word() for _ in range(40)]
    edited = [word() if at % every == every - 1 else w for at, w in enumerate(item)]
    filler = [" ".join(word() for _ in range(60)) for _ in range(20)]
    texts = [f"{filler[0]} {' '.join(edited)} {filler[1]}", *filler, *[" ".join(item)] * verbatim]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    benchmark = spark.createDataFrame([(0, " ".join(item))], "item_id bigint, text string")
    index = op01_decontaminate.SeedIndex([(0, " ".join(item))])
    scores = {i: op01_decontaminate.align(index.coded[0], index.code(t))[0] / (op01_decontaminate.MATCH * 40) for i, t in enumerate(texts)}
    want = {i: s for i, s in scores.items() if s >= op01_decontaminate.LEAST}
    assert set(want) == {0, *range(21, 21 + verbatim)}
    assert {x["doc_id"]: x["score"] for x in op01_decontaminate.contamination(docs, benchmark).collect()} == pytest.approx(want)


def test_licences(spark, odd, none):
    files = [("a/LICENSE", "Released under the MIT License."), ("a/x.py", "print(1)"), ("a/b/y.py", "Licensed under CC BY-NC 4.0.\ncode"), ("a/b/z.py", None), ("c/w.py", ""), ("top", "x"), (None, "x"), ("a/b/c/LICENSE.txt", "Licensed under the Apache License, Version 2.0."), ("a/b/c/d/q", "q"), ("a/x.py", "print(1)")]
    rows = spark.createDataFrame([(i, p, t) for i, (p, t) in enumerate(files)], "k bigint, p string, text string").withColumn("term", F.lit("x"))
    got = {r["k"]: (r["own_licence"], r["licence"], r["from_dir"]) for r in op02_license.scan(rows, "k", F.col("p")).collect()}
    assert got == {0: ("mit", "mit", None), 1: (None, "mit", "a"), 2: ("cc-by-nc-4.0", "cc-by-nc-4.0", None), 3: (None, "mit", "a"), 4: (None, None, None), 5: (None, None, None), 6: (None, None, None), 7: ("apache-2.0", "apache-2.0", None), 8: (None, "apache-2.0", "a/b/c"), 9: (None, "mit", "a")}
    assert op02_license.scan(odd.drop("path"), "doc_id", F.col("source")).count() == odd.count()
    assert op02_license.scan(none.drop("path"), "doc_id", F.col("source")).count() == 0


def test_pipeline(spark, sf_dir, odd, none):
    """The whole pipeline against its parts, applied one after the other in plain Python."""
    import corpus_pipeline

    docs = {r["doc_id"]: r["text"] for r in common.table(spark, sf_dir, "documents").collect()}
    scored = {r["doc_id"]: r["predicted"] for r in op07_quality.score_documents(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels")).collect()}
    docs = {i: t for i, t in docs.items() if scored[i]}
    parts = brute_components(list(docs.items()))
    docs = {i: t for i, t in docs.items() if parts[i][1] == i}
    items = [(r["item_id"], r["text"]) for r in common.table(spark, sf_dir, "benchmark").collect()]
    index = op01_decontaminate.SeedIndex(items)
    docs = {i: t for i, t in docs.items() if not op01_decontaminate.matches(index, t, op01_decontaminate.LEAST)}
    found = op05_pii.find_spans(list(docs.values()), op05_pii.span_model())
    docs = {i: op05_pii.redact(t, every) for (i, t), (_, every) in zip(docs.items(), found, strict=True)}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=read_ranks(public_path(op03_bpe.VOCABULARY)), special_tokens={})
    got = {r["doc_id"]: (list(r["ids"]), r["text_sha256"]) for r in corpus_pipeline.run(spark, sf_dir).collect()}
    assert got == {i: (library.encode_ordinary(t), hashlib.sha256(t.encode()).hexdigest()) for i, t in docs.items()}
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, none, sf_dir).count() == 0, name
        out = stage(spark, odd, sf_dir)
        out.collect()
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == odd.columns, name
