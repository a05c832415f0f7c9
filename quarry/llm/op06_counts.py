"""Token counts of whole texts; huge ones are encoded in overlapping chunks and spliced.

A chunk is encoded with offsets. The next one starts at a token of its predecessor and overlaps it; the two are spliced at a
place inside the overlap where a token of the same id ends in both encodings. That place is *proven* for a vocabulary of
merges: a run of tokens is what merging makes iff each two neighbours may stand side by side, and the token that both share
has its left neighbour in one encoding and its right neighbour in the other. A piece that ends there carries its mark of a
word's end in both, so the rule for pieces agrees as well; it looks ahead a few characters at most, or by a special string, and
places that near the cut are not taken, nor those before a character that composes with the one before it. If the overlap holds no such place it is
doubled; at worst it reaches back to the last splice. Vocabularies of another kind are given whole texts.

Texts up to a chunk are counted as the sum over their runs without ASCII white space, each of which the library counts once
while a bounded memo holds it. That is done only for vocabularies which are seen to drop white space and to hold no merge
across it when they are loaded; with others such a text is given to the library whole.
"""

from __future__ import annotations

import json
import re
import sys
import unicodedata
from bisect import bisect_right
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.llm import common
from quarry.llm.vocab import load_tokenizer, public_path

VOCABULARY = "word_bpe_49k.json"
RUN = re.compile(r"[^ \t\n\r]+")
CHUNK, OVERLAP = 8_192, 256


class RunCounts(dict):
    """Number of tokens of a run without white space, from the library; full, it starts afresh."""

    def __init__(self, tokenizer, limit: int = 600_000):
        super().__init__()
        self.tokenizer, self.limit = tokenizer, limit

    def __missing__(self, run: str) -> int:
        n = len(self.tokenizer.encode(run, add_special_tokens=False).ids)
        if len(self) >= self.limit:
            self.clear()
        if len(run) <= 64:
            self[run] = n
        return n


def run_counts(path: str) -> RunCounts:
    return common.only_cache(("run counts", path), lambda: RunCounts(load_tokenizer(path)))


@lru_cache(maxsize=1)
def composing() -> frozenset[str]:
    """Characters that may combine with one before them when a text is normalised."""
    every = map(chr, (c for c in range(sys.maxunicode + 1) if not 0xD800 <= c <= 0xDFFF))
    out = {chr(c) for c in (*range(0x1161, 0x1176), *range(0x11A8, 0x11C3))}  # vowels and finals of Hangul
    for c in every:
        if unicodedata.combining(c):
            out.add(c)
        elif (parts := unicodedata.decomposition(c).split()) and not parts[0].startswith("<"):
            out.update(chr(int(part, 16)) for part in parts[1:])
    return frozenset(out)


def merges_only(tokenizer) -> bool:
    """The vocabulary is one of merges without drop-out, so that neighbours prove an encoding."""
    model = json.loads(tokenizer.to_str())["model"]
    return model["type"] == "BPE" and not model.get("dropout") and not model.get("ignore_merges")


def drops_white_space(tokenizer) -> bool:
    """ASCII white space gives no tokens and no merge holds it, in plain or byte-level spelling; so runs between it are independent."""
    spec = json.loads(tokenizer.to_str())
    if spec["model"]["type"] != "BPE" or tokenizer.encode(" \t\n\r a \t\n\r", add_special_tokens=False).ids != tokenizer.encode("a", add_special_tokens=False).ids:
        return False
    white = set(" \t\n\r\u0120\u0109\u010a\u010d\u2581")
    merged = ("".join(m) if isinstance(m, list) else m.replace(" ", "", 1) for m in spec["model"]["merges"])
    return not any(white & set(token) for token in merged) and not any(white & set(t["content"]) or t["lstrip"] or t["rstrip"] for t in spec["added_tokens"])


class ChunkedCounter:
    """count(text): number of tokens of the whole text. chunk, overlap: characters."""

    def __init__(self, tokenizer, chunk: int = CHUNK, overlap: int = OVERLAP):
        self.tokenizer, self.overlap = tokenizer, overlap
        self.ahead = max([4, *(len(token.content) for token in tokenizer.get_added_tokens_decoder().values())])
        self.chunk = max(chunk, overlap + 2 * self.ahead) if merges_only(tokenizer) else sys.maxsize

    def _tokens(self, text: str, start: int, stop: int) -> list[tuple[int, int, int]]:
        code = self.tokenizer.encode(text[start:stop], add_special_tokens=False)
        return [(a + start, b + start, i) for (a, b), i in zip(code.offsets, code.ids, strict=True)]

    def count(self, text: str) -> int:
        if len(text) <= self.chunk:
            return len(self.tokenizer.encode(text, add_special_tokens=False).ids)
        total, begin, stop = 0, 0, self.chunk
        left = self._tokens(text, 0, stop)
        while stop < len(text):
            overlap, after = self.overlap, min(len(text), stop + self.chunk - self.overlap)
            while True:
                start = self._token_start(left, stop - overlap, begin)
                right = self._tokens(text, start, after)
                splice = self._common(text, left, right, stop - self.ahead)
                if splice is not None:
                    total += splice[0]
                    begin, left, stop = splice[2], right[splice[1] :], after
                    break
                if start == begin:  # nothing in common since the last splice: encode on from there
                    left, stop = right, after
                    break
                overlap *= 2
        return total + len(left)

    @staticmethod
    def _token_start(left: list[tuple[int, int, int]], wanted: int, begin: int) -> int:
        """The last place up to the wanted one at which a token of left begins with a character; begin if there is none."""
        at = bisect_right(left, (wanted, sys.maxsize, 0))
        while at > 1:
            at -= 1
            if left[at - 1][1] <= left[at][0]:
                return max(begin, left[at][0])
        return begin

    @staticmethod
    def _common(text: str, left: list, right: list, last: int) -> tuple[int, int, int] | None:
        """(tokens of left, tokens of right, place) up to the first proven place, at ``last`` at most, at which both can be cut."""
        if not right:
            return None
        low, combine = right[0][0], composing()
        ends = {}
        for at in range(bisect_right(left, (low, -1, 0)), len(left) - 1):
            if left[at][1] <= left[at + 1][0]:
                ends[left[at][1]] = (at + 1, left[at][2])
        for at, (_, end, token) in enumerate(right[:-1], 1):
            if end > last:
                break
            if end <= right[at][0] and (met := ends.get(end)) and met[1] == token and text[end] not in combine:
                return met[0], at, end
        return None


def count_tokens(docs: DataFrame, path: str, limit: int = 2048, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) for every row; null and empty texts have 0; repeated rows stay, and so do the
    rows of a null doc_id. An empty table gives none. Time is linear in a text's length, with white space or without."""
    common.small_batches(docs.sparkSession)

    def make():
        tokenizer = load_tokenizer(path)
        counter, memo = ChunkedCounter(tokenizer, chunk, overlap), run_counts(path)
        by_runs = drops_white_space(tokenizer)

        def count(text: str) -> int:
            return sum(map(memo.__getitem__, RUN.findall(text))) if by_runs and len(text) <= chunk else counter.count(text)

        def step(batch: pa.RecordBatch) -> dict:
            texts = batch.column(1).to_pylist()
            n = list(map(count, texts))
            return {"doc_id": batch.column(0), "n_bytes": [len(t.encode("utf-8", "surrogatepass")) for t in texts], "n_tokens": n, "over_limit": [x > limit for x in n]}

        return step

    return common.map_batches(docs.select(F.col("doc_id").cast("bigint"), common.text_column()), "doc_id bigint,n_bytes bigint,n_tokens bigint,over_limit boolean", make)


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token counts of every whole text of documents."""
    return count_tokens(common.table(spark, sf_dir, "documents"), public_path(VOCABULARY))
