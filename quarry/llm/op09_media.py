"""Media columns: chroma fingerprints of sound and their alignment.

A recording is cut into overlapping frames; the spectrum of each is folded onto twelve pitch classes and normalised. Over the
integral image of frames by classes, sixteen filters compare the sums of two parts of a window (earlier and later, lower and
higher, middle and border, checkers), each at its own place and width; a comparison is quantised to two bits of a Gray code by
fixed cuts. So each window gives one packed 32-bit integer.

Two recordings are aligned by the integers they share: the differences of their places are counted in an offset histogram for
each pair, the fullest offset is taken, and the share of differing bits over the overlap there decides, which must be half the
shorter recording at least. Windows of silence are no seeds, and within a recording a run of one repeated integer seeds only by its first window; both count as bits.

Most recordings that share an integer share no second one at the same offset, and their number grows with the square of the
table. So no pair is made of one integer: a seed travels with the seeds that follow it, and the holders of an integer meet by a
second integer at the same distance from it. Only pairs with two votes for an offset get a histogram.

Sound in a binary column of 16-bit samples is decoded first. The tables at hand hold no sound, so the query plays each embedding as a short tune: one step in time for each dimension,
its pitch class from the value.

Null, empty or too short recordings have no fingerprint and match nothing. Repeated rows share an id and count as one.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.llm import common
from quarry.llm.components import least_members

RATE = 8_000
FRAME = 1_024
HOP = 512
SPAN = 12
CUTS = (-0.12, 0.0, 0.12)
GRAY = np.array([0, 1, 3, 2], np.uint32)
LEAST_VOTES = 2
MOST_ERRORS = 0.25
AHEAD = 256  # places; a gap has nine bits in _meet
HOLDERS = 4_096
HITS = 4_000_000


@lru_cache(maxsize=1)
def _class_matrix(rate: int = RATE) -> np.ndarray:
    """Which of the twelve pitch classes each spectrum bin belongs to (0/1, bins by classes)."""
    bins = np.fft.rfftfreq(FRAME, 1 / rate)
    out = np.zeros((len(bins), 12))
    heard = (bins >= 110) & (bins <= 3_520)
    out[np.flatnonzero(heard), np.round(12 * np.log2(bins[heard] / 440)).astype(int) % 12] = 1
    return out


def filters() -> list[tuple[int, int, int, int]]:
    """(kind, first class, classes, frames) of the sixteen filters, from a rule."""
    return [(k % 4, (5 * k) % 12, (3, 4, 6, 8)[k // 4], (4, 6, 8, 12)[(k + k // 4) % 4]) for k in range(16)]


def chroma(samples: np.ndarray, rate: int = RATE) -> np.ndarray:
    """Frames by twelve classes; each frame sums to 1, or to 0 if silent."""
    count = (len(samples) - FRAME) // HOP + 1
    if count <= 0:
        return np.zeros((0, 12))
    frames = np.lib.stride_tricks.sliding_window_view(samples, FRAME)[::HOP][:count]
    folded = np.abs(np.fft.rfft(frames * np.hanning(FRAME), axis=1)) @ _class_matrix(rate)
    total = folded.sum(1, keepdims=True)
    return np.where(total > 1e-3, folded / np.maximum(total, 1e-9), 0)


def fingerprint(samples: np.ndarray, rate: int = RATE) -> tuple[np.ndarray, np.ndarray]:
    """(packed integers, which of them are seeds) of a recording."""
    image = chroma(samples.astype(float), rate)
    places = len(image) - SPAN + 1
    if places <= 0:
        return np.zeros(0, np.uint32), np.zeros(0, bool)
    wide = np.concatenate([image, image], axis=1)  # classes wrap around
    area = np.zeros((len(image) + 1, 25))
    area[1:, 1:] = wide.cumsum(0).cumsum(1)
    at = np.arange(places)

    def box(t0: int, t1: int, c0: int, c1: int) -> np.ndarray:
        return area[at + t1, c1] - area[at + t0, c1] - area[at + t1, c0] + area[at + t0, c0]

    packed = np.zeros(places, np.uint32)
    for kind, first, classes, frames in filters():
        half_t, half_c, last = frames // 2, max(1, classes // 2), first + classes
        if kind == 0:
            plus, minus = box(half_t, frames, first, last), box(0, half_t, first, last)
        elif kind == 1:
            plus, minus = box(0, frames, first + half_c, last), box(0, frames, first, first + half_c)
        elif kind == 2:
            inner = box(frames // 4, frames - frames // 4, first, last)
            plus, minus = inner, box(0, frames, first, last) - inner
        else:
            plus = box(0, half_t, first, first + half_c) + box(half_t, frames, first + half_c, last)
            minus = box(0, frames, first, last) - plus
        value = np.log((plus + 0.1) / (minus + 0.1))
        packed = packed << np.uint32(2) | GRAY[np.searchsorted(CUTS, value)]
    seeds = (box(0, SPAN, 0, 12) > 0.5) & np.concatenate([[True], packed[1:] != packed[:-1]])
    return packed, seeds


def fingerprints(media: DataFrame, rate: int = RATE) -> DataFrame:
    """media (media_id, samples array<float>) to (media_id, packed array<bigint>, seed array<boolean>)."""
    common.small_batches(media.sparkSession)

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            made = [fingerprint(np.array(x or (), np.float32), rate) for x in batch.column(1).to_pylist()]
            return {"media_id": batch.column(0), "packed": [p.astype(np.int64) for p, _ in made], "seed": [s for _, s in made]}

        return step

    return common.map_batches(media.select(F.col("media_id").cast("bigint"), "samples"), "media_id bigint,packed array<bigint>,seed array<boolean>", make)


def _seeds(prints: DataFrame, name: str) -> DataFrame:
    rows = prints.select(F.col("media_id").alias(name), F.posexplode(F.arrays_zip("packed", "seed")).alias("place", "x"))
    return rows.where("x.seed").select(name, F.col("x.packed").alias("code"), "place")


def _decide(met: DataFrame, prints: DataFrame, least_votes: int, most_errors: float) -> DataFrame:
    """met has shared integers (query_id, media_id, there, place); the fullest offset of each pair and its bit errors decide."""
    met = met.groupBy("query_id", "media_id", (F.col("place") - F.col("there")).alias("shift")).agg(F.count("*").alias("votes"))
    best = met.groupBy("query_id", "media_id").agg(F.max(F.struct("votes", (-F.col("shift")).alias("back"))).alias("best")).where(F.col("best.votes") >= least_votes)
    best = best.select("query_id", "media_id", (-F.col("best.back")).alias("shift"), F.col("best.votes").alias("votes"))
    one = prints.dropDuplicates(["media_id"])
    both = best.join(one.select(F.col("media_id").alias("query_id"), F.col("packed").alias("q")), "query_id").join(one.select("media_id", F.col("packed").alias("m")), "media_id")
    first = F.greatest(F.lit(0), -F.col("shift"))
    width = F.least(F.size("q") - first, F.size("m") - first - F.col("shift"))
    pairs = F.zip_with(F.slice("q", first + 1, width), F.slice("m", first + F.col("shift") + 1, width), lambda a, b: F.bit_count(a.bitwiseXOR(b)))
    errors = F.aggregate(pairs, F.lit(0), lambda t, x: t + x) / (32 * F.size(pairs))
    return both.select("query_id", "media_id", "shift", "votes", F.round(errors, 6).alias("bit_error"), (2 * width >= F.least(F.size("q"), F.size("m"))).alias("long")).where(F.col("long") & (F.col("bit_error") <= most_errors)).drop("long")


def align(a: np.ndarray, seeds_a: np.ndarray, b: np.ndarray, seeds_b: np.ndarray) -> tuple[int, int, float, bool] | None:
    """(offset, votes, share of differing bits, whether the overlap is half the shorter one) at the fullest offset of b to a;
    ties go to the smaller one, None if no seed is shared."""
    at_a, at_b = np.flatnonzero(seeds_a), np.flatnonzero(seeds_b)
    at_b = at_b[np.argsort(b[at_b], kind="stable")]
    low, high = np.searchsorted(b[at_b], a[at_a]), np.searchsorted(b[at_b], a[at_a], "right")
    many = high - low
    if not many.any():
        return None
    shifts, votes = np.unique(at_b[_ranges(low, many)] - np.repeat(at_a, many), return_counts=True)
    best = int(votes.argmax())
    shift = int(shifts[best])
    x, y = a[max(0, -shift) :], b[max(0, shift) :]
    width = min(len(x), len(y))
    errors = int(np.bitwise_count(x[:width] ^ y[:width]).sum()) / (32 * width)
    return shift, int(votes[best]), errors, 2 * width >= min(len(a), len(b))


def _ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The whole numbers from each start on, as many as its length, one range after another."""
    ends = lengths.cumsum()
    return np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - lengths - starts, lengths)


def _arrays(column: pa.ListArray) -> list[np.ndarray]:
    """Each row's list as a view of one array."""
    values, ends = column.values.to_numpy(zero_copy_only=False), column.offsets.to_numpy()
    return [values[i:j] for i, j in zip(ends[:-1], ends[1:], strict=True)]


def _followed(seeds: DataFrame, codes: DataFrame, asked: bool, lone: bool) -> DataFrame:
    """A row for each seed whose integer is in codes, with those that follow it within ``AHEAD`` places, as gaps and integers.
    ``open`` says that more follow beyond (with lone: always). A held seed goes to one part of its integer, an asked one to all."""
    whole = seeds.join(codes, "code").groupBy("media_id").agg(F.sort_array(F.collect_list(F.struct("place", "code", "parts"))).alias("x"))
    whole = whole.select("media_id", F.col("x.place").alias("place"), F.col("x.code").alias("code"), F.col("x.parts").alias("parts"))

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            out = {k: [] for k in ("code", "part", "asked", "media_id", "open", "gaps", "later")}
            for media_id, place, code, parts in zip(batch.column(0).to_pylist(), *map(_arrays, batch.columns[1:]), strict=True):
                ends = np.searchsorted(place, place + AHEAD, "right")
                short = code.astype(np.uint32)
                for k, end in enumerate(ends.tolist()):
                    gaps, later = (place[k + 1 : end] - place[k]).astype(np.uint16).tobytes(), short[k + 1 : end].tobytes()
                    of = int(parts[k])
                    for part in range(of) if asked else (media_id * 2_654_435_761 % 2**32 * of >> 32,):
                        for name, value in zip(out, (int(code[k]), part, asked, media_id, lone or end < len(place), gaps, later), strict=True):
                            out[name].append(value)
            return out

        return step

    return common.map_batches(whole, "code bigint,part bigint,asked boolean,media_id bigint,open boolean,gaps binary,later binary", make)


def _meet(rows: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """(asked ids, held ids) of whole groups of one integer and part, sorted by them: an asked and a held row meet if exactly one
    further integer follows both at the same gap. So of all votes for an offset the last but one brings it forward. Rows that
    are open also meet if none is seen."""
    code, part, asked, ids, is_open = (rows.column(k).to_numpy() for k in ("code", "part", "asked", "media_id", "open"))
    n, asked, is_open = len(code), asked.astype(bool), is_open.astype(bool)
    group = np.concatenate([[0], ((code[1:] != code[:-1]) | (part[1:] != part[:-1])).cumsum()])
    gaps = rows.column("gaps").to_pylist()
    of = np.repeat(np.arange(n), [len(x) // 2 for x in gaps])
    key = group[of] << 41 | np.frombuffer(b"".join(gaps), np.uint16).astype(np.int64) << 32 | np.frombuffer(b"".join(rows.column("later").to_pylist()), np.uint32)
    held = np.flatnonzero(~asked[of])
    held = held[np.argsort(key[held], kind="stable")]
    mine = np.flatnonzero(asked[of])
    low = np.searchsorted(key[held], key[mine])
    many = np.searchsorted(key[held], key[mine], "right") - low
    found = [np.zeros(0, np.int64)]
    for run in _runs(of[mine], many):
        seen, times = np.unique(np.repeat(of[mine[run]], many[run]) * n + of[held[_ranges(low[run], many[run])]], return_counts=True)
        found.append(seen[times == 1])
    if is_open.any():
        starts = np.flatnonzero(np.diff(group, prepend=-1))
        for i, j in zip(starts, [*starts[1:], n], strict=True):
            others = i + np.flatnonzero(~asked[i:j])
            for q in i + np.flatnonzero(asked[i:j]) if is_open[i:j].any() else ():
                near = others if is_open[q] else others[is_open[others]]
                mates = slice(*np.searchsorted(of[mine], [q, q + 1]))
                seen = of[held[_ranges(low[mates], many[mates])]]
                found.append(q * n + np.setdiff1d(near, seen))
    pair = np.concatenate(found)
    return ids[pair // n], ids[pair % n]


def _runs(owner: np.ndarray, many: np.ndarray) -> list[slice]:
    """Slices of about ``HITS`` hits, none of which parts the entries of one owner; owners are in order."""
    ends = many.cumsum()
    cuts, at = [], 0
    while at < len(owner):
        end = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + HITS, "right")))
        end = int(np.searchsorted(owner, owner[end - 1], "right"))
        cuts.append(slice(at, end))
        at = end
    return cuts


def candidates(prints: DataFrame, queries: DataFrame, least_votes: int = LEAST_VOTES) -> DataFrame:
    """(query_id, media_id), once each: every pair with least_votes votes for some offset (of two, if more are asked for), and
    none with fewer unless a recording goes on for more than ``AHEAD`` places."""
    asked, held = _seeds(queries, "media_id"), _seeds(prints, "media_id")
    counts = asked.select("code", F.lit(1).alias("q"), F.lit(0).alias("n")).unionByName(held.select("code", F.lit(0).alias("q"), F.lit(1).alias("n")))
    counts = counts.groupBy("code").agg(F.sum("q").alias("q"), F.sum("n").alias("n")).where("q > 0 and n > 0")
    codes = counts.select("code", F.ceil(F.col("n") / HOLDERS).alias("parts"))
    rows = _followed(asked, codes, True, least_votes < 2).unionByName(_followed(held, codes, False, least_votes < 2))

    def run(batches):
        kept = None
        for batch in batches:
            kept = pa.Table.from_batches([batch]) if kept is None else pa.concat_tables([kept, pa.Table.from_batches([batch])])
            code, part = kept.column("code").to_numpy(), kept.column("part").to_numpy()
            whole = int(np.flatnonzero((code != code[-1]) | (part != part[-1])).max(initial=-1)) + 1  # the last group may go on
            if whole:
                yield pa.RecordBatch.from_arrays(list(map(pa.array, _meet(kept.slice(0, whole)))), ["query_id", "media_id"])
                kept = kept.slice(whole)
        if kept is not None and kept.num_rows:
            yield pa.RecordBatch.from_arrays(list(map(pa.array, _meet(kept))), ["query_id", "media_id"])

    dealt = rows.repartition("code", "part").sortWithinPartitions("code", "part")
    return dealt.mapInArrow(run, "query_id bigint, media_id bigint").distinct()


def alignments(prints: DataFrame, queries: DataFrame, least_votes: int = LEAST_VOTES, most_errors: float = MOST_ERRORS) -> DataFrame:
    """(query_id, media_id, shift, votes, bit_error): each query's recordings, itself included, whose best offset has enough
    votes and few enough differing bits over the overlap. Ties between offsets go to the smaller one. Every pair that shares
    enough integers at one offset is compared and every pair of copies is a row; the holders of an integer that many share are
    dealt over tasks."""
    asked, held = (x.where("media_id is not null").dropDuplicates(["media_id"]) for x in (queries, prints))
    return _align_all(held, asked, least_votes, most_errors)


def _align_all(held: DataFrame, asked: DataFrame, least_votes: int, most_errors: float) -> DataFrame:
    """As ``alignments``, of recordings whose ids are not null and not repeated."""
    common.small_batches(held.sparkSession)
    met = candidates(held, asked, least_votes)
    both = met.join(asked.select(F.col("media_id").alias("query_id"), F.col("packed").alias("q"), F.col("seed").alias("qs")), "query_id")
    both = both.join(held.select("media_id", F.col("packed").alias("m"), F.col("seed").alias("ms")), "media_id").select("query_id", "media_id", "q", "qs", "m", "ms")

    def make():
        def step(batch: pa.RecordBatch) -> dict | None:
            made = [align(*x) for x in zip(*map(_arrays, batch.columns[2:]), strict=True)]
            good = [i for i, x in enumerate(made) if x and x[1] >= least_votes and x[3]]
            if not good:
                return None
            ids = batch.select([0, 1]).take(pa.array(good))
            return {"query_id": ids.column(0), "media_id": ids.column(1)} | {k: [made[i][n] for i in good] for n, k in enumerate(("shift", "votes", "bit_error"))}

        return step

    found = common.map_batches(both, "query_id bigint,media_id bigint,shift int,votes bigint,bit_error double", make)
    return found.withColumn("bit_error", F.round("bit_error", 6)).where(F.col("bit_error") <= most_errors)


def kinds(prints: DataFrame) -> DataFrame:
    """(media_id, packed, seed, kind_id): a row for each recording, with the least id that has the same fingerprint."""
    one = prints.where("media_id is not null").dropDuplicates(["media_id"])
    return one.join(one.groupBy("packed", "seed").agg(F.min("media_id").alias("kind_id")), ["packed", "seed"]).select("media_id", "packed", "seed", "kind_id")


def pairs(prints: DataFrame, queries: DataFrame, least_votes: int = LEAST_VOTES, most_errors: float = MOST_ERRORS) -> DataFrame:
    """(query_id, media_id, shift, votes, bit_error) as of ``alignments``: every recording that matches each query, itself
    included. Recordings of one fingerprint are aligned once and each gets its row."""
    all_ = common.staged(kinds(prints), "kinds")
    first = all_.where("media_id = kind_id").drop("kind_id")
    asked = queries.select("media_id").distinct().join(all_.select("media_id", "kind_id"), "media_id").select(F.col("media_id").alias("asked_id"), F.col("kind_id").alias("query_id"))
    found = _align_all(first, first.join(asked.select(F.col("query_id").alias("media_id")), "media_id", "left_semi"), least_votes, most_errors)
    members = all_.select(F.col("media_id").alias("member_id"), F.col("kind_id").alias("media_id"))
    return found.join(asked, "query_id").join(members, "media_id").select(F.col("asked_id").alias("query_id"), F.col("member_id").alias("media_id"), "shift", "votes", "bit_error")


def copies(prints: DataFrame, least_votes: int = LEAST_VOTES, most_errors: float = MOST_ERRORS) -> DataFrame:
    """(media_id, class_id): recordings joined by alignments, with the least id of each class. Each fingerprint is compared with
    every other one that shares an integer; the links found are closed to components, so members of a class may be joined
    through others only. Recordings that are linked to nothing are a class of their own."""
    all_ = common.staged(kinds(prints), "kinds")
    first = all_.where("media_id = kind_id").drop("kind_id")
    links = _align_all(first, first, least_votes, most_errors).where("query_id <> media_id")
    parts = least_members(links.select(F.col("media_id").alias("a"), F.col("query_id").alias("b"))).withColumnRenamed("id", "kind_id")
    return all_.join(parts, "kind_id", "left").select("media_id", F.coalesce("component", "kind_id").alias("class_id"))


def search(prints: DataFrame, queries: DataFrame, least_votes: int = LEAST_VOTES, most_errors: float = MOST_ERRORS) -> DataFrame:
    """(query_id, class_id, members, shift, votes, bit_error), a row for each query: its class of copies, how many recordings
    that holds (itself included), and its alignment with the class's first one; nulls if it is joined to that through others
    only."""
    member = common.staged(copies(prints, least_votes, most_errors), "copies")
    sizes = member.groupBy("class_id").agg(F.count("*").alias("members"))
    asked = queries.select("media_id").distinct().join(member, "media_id").join(sizes, "class_id").select(F.col("media_id").alias("query_id"), "class_id", "members")
    mine = _seeds(queries, "query_id").withColumnRenamed("place", "there").join(asked.select("query_id", F.col("class_id").alias("media_id")), "query_id")
    found = _decide(mine.join(_seeds(prints, "media_id"), ["media_id", "code"]), prints, 1, most_errors)
    return asked.join(found.drop("media_id"), "query_id", "left")


def pcm_samples(data: bytes | None, channels: int = 1) -> np.ndarray:
    """Samples from -1 to 1 of little-endian signed 16-bit sound, channels averaged; a last incomplete frame is dropped, null is silence of no length."""
    whole = len(data or b"") // (2 * channels) * 2 * channels
    return (np.frombuffer(data[:whole], "<i2").reshape(-1, channels).mean(1) / 32_768).astype(np.float32) if whole else np.zeros(0, np.float32)


def decode_pcm(media: DataFrame, channels: int = 1) -> DataFrame:
    """media (media_id, data binary) to (media_id, samples array<float>)."""
    common.small_batches(media.sparkSession)

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            return {"media_id": batch.column(0), "samples": [pcm_samples(x, channels) for x in batch.column(1).to_pylist()]}

        return step

    return common.map_batches(media.select(F.col("media_id").cast("bigint"), "data"), "media_id bigint,samples array<float>", make)


def play(embedding: np.ndarray, rate: int = RATE) -> np.ndarray:
    """A tune of one hop for each value: pitch class by the value in twelfths of its spread, one octave above in half strength."""
    if not len(embedding):
        return np.zeros(0, np.float32)
    spread = embedding.std() or 1.0
    steps = np.clip(np.floor((embedding / spread + 3) * 2), 0, 11)
    phase = 2 * np.pi * np.cumsum(np.repeat(220 * 2 ** (steps / 12), HOP)) / rate
    return (0.6 * np.sin(phase) + 0.3 * np.sin(2 * phase)).astype(np.float32)


def play_embeddings(embeddings: DataFrame) -> DataFrame:
    """(media_id, samples) from embeddings (vec_id, embedding)."""
    common.small_batches(embeddings.sparkSession)

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            return {"media_id": batch.column(0), "samples": [play(np.array([v or 0.0 for v in x or ()], np.float32)) for x in batch.column(1).to_pylist()]}

        return step

    return common.map_batches(embeddings.select(F.col("vec_id").cast("bigint"), F.col("embedding").cast("array<float>")), "media_id bigint,samples array<float>", make)


def embedding_prints(embeddings: DataFrame) -> DataFrame:
    """Fingerprints of played embeddings in one step, so that no samples leave the worker."""
    common.small_batches(embeddings.sparkSession)

    def make():
        def step(batch: pa.RecordBatch) -> dict:
            made = [fingerprint(play(np.array([v or 0.0 for v in x or ()], np.float32))) for x in batch.column(1).to_pylist()]
            return {"media_id": batch.column(0), "packed": [p.astype(np.int64) for p, _ in made], "seed": [s for _, s in made]}

        return step

    return common.map_batches(embeddings.select(F.col("vec_id").cast("bigint"), F.col("embedding").cast("array<float>")), "media_id bigint,packed array<bigint>,seed array<boolean>", make)


def linked(prints: DataFrame, queries: DataFrame, least_votes: int = LEAST_VOTES, most_errors: float = MOST_ERRORS) -> DataFrame:
    """(media_id, class_id, n_links, near_id, shift, votes, bit_error): a row for each recording. A link joins a query and
    another recording that matches it; recordings joined by links, or of one fingerprint that matches itself, have the least id
    of their class. For a query n_links counts the recordings that match it, itself left out, and the rest is the match with
    the fewest differing bits (the least id among equals); these columns are null for other recordings. Recordings of one
    fingerprint are aligned once and never put out in pairs."""
    all_ = common.staged(kinds(prints), "kinds")
    first = all_.where("media_id = kind_id").drop("kind_id")
    asked = queries.select("media_id").distinct().join(all_.select("media_id", "kind_id"), "media_id")
    found = common.staged(_align_all(first, first.join(asked.select(F.col("kind_id").alias("media_id")), "media_id", "left_semi"), least_votes, most_errors), "found")
    parts = least_members(found.select(F.col("media_id").alias("a"), F.col("query_id").alias("b"))).withColumnRenamed("id", "kind_id")
    same = F.size(F.filter("seed", lambda x: x)) >= least_votes  # a fingerprint matches itself at offset 0
    out = all_.join(parts, "kind_id", "left").select("media_id", F.when(same, F.coalesce("component", "kind_id")).otherwise(F.col("media_id")).alias("class_id"))

    # Of each kind: how many it holds, its least two. A match of a query's own kind is with another one of it.
    size = all_.groupBy("kind_id").agg(F.count("*").alias("n"), F.min(F.when(F.col("media_id") != F.col("kind_id"), F.col("media_id"))).alias("second"))
    match = found.join(size.select(F.col("kind_id").alias("media_id"), "n", "second"), "media_id")
    other = F.col("query_id") != F.col("media_id")
    best = lambda near: F.min(F.when(near.isNotNull(), F.struct("bit_error", near.alias("near_id"), "shift", "votes")))
    match = match.groupBy(F.col("query_id").alias("kind_id")).agg(
        (F.sum("n") - F.max(F.when(other, 0).otherwise(1))).alias("n_links"),
        best(F.when(other, F.col("media_id")).otherwise(F.col("second"))).alias("of_first"),
        best(F.col("media_id")).alias("of_rest"),
    )
    near = F.when(F.col("media_id") == F.col("kind_id"), F.col("of_first")).otherwise(F.col("of_rest"))
    match = asked.join(match, "kind_id", "left").select("media_id", F.coalesce("n_links", F.lit(0)).alias("n_links"), near.alias("x"))
    return out.join(match, "media_id", "left").select("media_id", "class_id", "n_links", "x.near_id", "x.shift", "x.votes", "x.bit_error")


def op9_media_alignment(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every twentieth embedding, played, against all; a row for each recording with its class, and for the queries how many match and the nearest."""
    prints = common.staged(embedding_prints(common.table(spark, sf_dir, "embeddings")), "prints")
    return linked(prints, prints.where(F.col("media_id") % 20 == 0))
