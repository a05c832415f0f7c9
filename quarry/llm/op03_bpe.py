"""Byte-level BPE by a lazily determinised transducer, and streaming decoding by a UTF-8 state machine.

Encoding. After any prefix of a piece its encoding is unique, and it ends in a token whose start lies at most one
vocabulary length back. So a machine that reads bytes from the left needs only the *open* starts: places from which the
bytes read so far spell a proper prefix of some token. A state is the list of open starts, each with its node in the
vocabulary trie and the token that ends there. Reading a byte extends all open starts; the first of those that now spell
a token which may follow the token before it ends the new prefix, and the move puts that token out. What lies before the
furthest place that the paths of all open starts share is settled and emitted: the lookahead is bounded by the longest
token. States and moves are made when first met and kept in a table of bounded size, which starts afresh when it is full.

Two tokens may stand side by side iff undoing their merges, newest first, along the touching edges meets no pair that
would have been merged earlier across the border.

Decoding. Tokens that begin and end between characters decode by look-up; others step a UTF-8 machine byte by byte, which
holds an unfinished character until its last byte arrives, and replaces malformed bytes as Python's decoder does.
"""

from __future__ import annotations

import codecs
import hashlib
from array import array
from itertools import repeat
from os.path import commonprefix

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarry.llm import common
from quarry.llm.pieces import splitter
from quarry.llm.vocab import public_path, read_ranks

VOCABULARY = "byte_bpe_multi_50k.tiktoken"

#: Pieces that are encoded together, and cells (pieces by bytes) of one joint reading.
GROUP, STEP_CELLS = 40_000, 1_000_000
#: Bytes of a long piece for which moves are made ahead.
SEGMENT = 1 << 15


class MergeTable:
    """What the ranks say of merges: how each token was made and which tokens may be neighbours."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.width = max(map(len, ranks), default=1)
        room = max(ranks.values(), default=-1) + 1
        self.left, self.right = np.full(room, -1, np.int32), np.full(room, -1, np.int32)  # halves of each merged token
        for token, rank in sorted(ranks.items(), key=lambda item: item[1]):
            if len(token) > 1 and len(parts := self._merge_below(token, rank)) == 2:
                self.left[rank], self.right[rank] = ranks[parts[0]], ranks[parts[1]]
        merged = np.flatnonzero(self.left >= 0)
        keys = self.left[merged].astype(np.int64) << 32 | self.right[merged]
        order = np.argsort(keys)
        self.pairs, self.made = keys[order], merged[order]  # left << 32 | right, and the token they make

    def usable(self, token: bytes, rank: int) -> bool:
        """Whether merging can ever make the token."""
        return len(token) == 1 or self.left[rank] >= 0

    def _merge_below(self, token: bytes, limit: int) -> list[bytes]:
        """Merge single bytes as long as a pair ranks under limit, lowest first."""
        parts = [token[i : i + 1] for i in range(len(token))]
        ranks = self.ranks
        while len(parts) > 2:
            best, at = limit, -1
            for i in range(len(parts) - 1):
                rank = ranks.get(parts[i] + parts[i + 1], limit)
                if rank < best:
                    best, at = rank, i
            if at < 0:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def fits(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """For each pair of tokens, whether they may stand side by side."""
        out, open_ = np.ones(len(left), bool), np.arange(len(left))
        newest = np.full(len(left), 1 << 62)
        while len(open_):
            at, known = _find(self.pairs, left << 32 | right)
            bad = known & (self.made[at] < newest) if len(self.made) else known
            out[open_[bad]] = False
            inner_left, inner_right = self.right[left], self.left[right]
            undo_left = (inner_left >= 0) & ((inner_right < 0) | (left > right))
            undo_right = ~undo_left & (inner_right >= 0)
            newest = np.where(undo_left, left, right + 1)
            left, right = np.where(undo_left, inner_left, left).astype(np.int64), np.where(undo_right, inner_right, right).astype(np.int64)
            still = ~bad & (undo_left | undo_right)
            open_, newest, left, right = open_[still], newest[still], left[still], right[still]
        return out


def _find(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(place in the sorted keys, whether it holds the wanted one)."""
    if not len(keys):
        return np.zeros(len(wanted), np.int64), np.zeros(len(wanted), bool)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return at, keys[at] == wanted


class Transducer:
    """Bytes in, token ids out; see the module's text. ``limit`` bounds the number of kept moves, and with them the states.

    A state is a run of open starts, each as one number: node << 32 | token before it + 1. A move is kept under
    state << 8 | byte as next state << 24 | token that ends there. Moves are made in bulk, for all pieces read together.
    """

    def __init__(self, ranks: dict[bytes, int], limit: int = 120_000):
        if max(ranks.values(), default=0) >= 1 << 24:
            raise ValueError("a rank does not fit a move")
        self.merges = MergeTable(ranks)
        self.limit = limit
        self.size_of = np.zeros(max(ranks.values(), default=-1) + 1, np.int64)
        for token, rank in ranks.items():
            self.size_of[rank] = len(token)
        self.sizes = self.size_of.tolist()
        self._trie(sorted(token for token, rank in ranks.items() if self.merges.usable(token, rank)), ranks)
        self._restart()

    def _trie(self, tokens: list[bytes], ranks: dict[bytes, int]) -> None:
        """Nodes are numbered as met in sorted tokens; ``edges`` (node << 8 | byte) are sorted, ``after`` are their ends."""
        edges, spells, depth, trail, before = array("q"), array("i", [-1]), array("H", [0]), [0], b""
        for token in tokens:
            same = len(commonprefix((before, token)))
            del trail[same + 1 :]
            for byte in token[same:]:
                edges.append(trail[-1] << 8 | byte)
                trail.append(len(spells))
                spells.append(-1)
                depth.append(len(trail) - 1)
            spells[trail[-1]] = ranks[token]
            before = token
        made = np.array(edges, np.int64)
        order = np.argsort(made)
        self.edges, self.after = made[order], order + 1
        self.spells, self.depth, self.open = np.array(spells, np.int64), depth, np.zeros(len(spells), bool)
        self.open[self.edges >> 8] = True

    def _restart(self) -> None:
        self.moves: dict[int, int] = {}
        self.ids: dict[bytes, int] = {np.zeros(1, np.int64).tobytes(): 0}
        self.starts, self.offset = array("q", [0]), array("q", [0, 1])

    def _make(self, keys: np.ndarray) -> np.ndarray:
        """The moves for distinct keys that are not known yet."""
        starts, offset = np.frombuffer(self.starts, np.int64), np.frombuffer(self.offset, np.int64)
        state, byte = keys >> 8, keys & 255
        begin, count = offset[state], offset[state + 1] - offset[state]
        row = np.repeat(np.arange(len(keys)), count)
        start = starts[np.arange(len(row)) + np.repeat(begin - np.cumsum(count) + count, count)]
        del starts, offset
        at, goes_on = _find(self.edges, start >> 32 << 8 | byte[row])
        row, before, after = row[goes_on], start[goes_on] & 0xFFFFFFFF, self.after[at[goes_on]]
        token = self.spells[after]
        ends = np.flatnonzero(token >= 0)
        ends = ends[(before[ends] == 0) | self.merges.fits(np.maximum(before[ends] - 1, 0), token[ends])]
        ending = np.full(len(keys), -1)
        ending[row[ends][::-1]] = token[ends][::-1]  # of several the first stays
        if (ending < 0).any():
            raise ValueError("a byte has no token")
        still = self.open[after]
        owner = np.concatenate([row[still], np.arange(len(keys))])
        order = np.argsort(owner, kind="stable")
        spelled = np.concatenate([after[still] << 32 | before[still], ending + 1])[order].tobytes()
        stops = (8 * np.cumsum(np.bincount(owner))).tolist()
        numbers, a = [], 0
        for b in stops:
            numbers.append(self._number(spelled[a:b]))
            a = b
        made = np.array(numbers, np.int64) << 24 | ending
        self.moves.update(zip(keys.tolist(), made.tolist(), strict=True))
        return made

    def _number(self, state: bytes) -> int:
        number = self.ids.get(state)
        if number is None:
            number = self.ids[state] = len(self.offset) - 1
            self.starts.frombytes(state)
            self.offset.append(len(self.starts))
        return number

    def _moved(self, keys: np.ndarray) -> np.ndarray:
        made = np.fromiter(map(self.moves.get, keys.tolist(), repeat(-1)), np.int64, len(keys))
        missing = np.flatnonzero(made < 0)
        if len(missing):
            fresh, place = np.unique(keys[missing], return_inverse=True)
            made[missing] = self._make(fresh)[place]
        return made

    def _settled(self, number: int, at: int, last: list[int], done: int) -> int:
        """The furthest place that the paths of all open starts share; what is before it can be emitted."""
        open_places = {at - self.depth[start >> 32] for start in self.starts[self.offset[number] : self.offset[number + 1]]}
        while len(open_places) > 1:
            far = max(open_places)
            open_places.remove(far)
            open_places.add(max(done, far - self.sizes[last[far - done]]))
        return open_places.pop()

    def _path(self, last: list[int], upto: int) -> list[int]:
        out, sizes = [], self.sizes
        while upto > 0:
            token = last[upto]
            out.append(token)
            upto -= sizes[token]
        out.reverse()
        return out

    def encode(self, piece: bytes) -> tuple[int, ...]:
        """Ids of one piece. A piece that is itself in the vocabulary is one token, as in the public library."""
        return tuple(np.frombuffer(self.encode_many([piece])[0], "<u4").tolist())

    def encode_many(self, pieces: list[bytes]) -> list[bytes]:
        """Packed ids (little-endian unsigned 32-bit) of each piece. All pieces step through the moves together, longest
        first, so that each step is one look-up for each piece that is still being read. The tables are bounded between calls."""
        out: list[bytes] = [b""] * len(pieces)
        ranks, room, order = self.merges.ranks, 8 * self.merges.width, []
        for at, piece in enumerate(pieces):
            whole = ranks.get(piece)
            if whole is not None:
                out[at] = whole.to_bytes(4, "little")
            elif len(piece) < room:
                order.append(at)
            else:
                out[at] = array("I", self._stream(piece, room)).tobytes()  # workers are little-endian
        order.sort(key=lambda at: len(pieces[at]), reverse=True)
        while order:
            many = max(1, STEP_CELLS // max(1, len(pieces[order[0]])))
            self._lockstep(pieces, order[:many], out)
            order = order[many:]
        return out

    def _lockstep(self, pieces: list[bytes], chosen: list[int], out: list[bytes]) -> None:
        if len(self.moves) > self.limit:
            self._restart()
        own = [pieces[at] for at in chosen]
        length = np.fromiter(map(len, own), np.int64, len(own))
        start = np.cumsum(length) - length
        flat = np.frombuffer(b"".join(own), np.uint8).astype(np.int64)
        ends = np.zeros((len(own), length[0] + 1 if len(own) else 1), np.int32)
        state = np.zeros(len(own), np.int64)
        for place in range(int(length[0]) if len(own) else 0):
            still = int(np.searchsorted(-length, -place))
            made = self._moved(state[:still] << 8 | flat[start[:still] + place])
            state = made >> 24
            ends[:still, place + 1] = made & 0xFFFFFF
        at, reading, found, row = length.copy(), np.arange(len(own)), [], []
        while len(reading := reading[at[reading] > 0]):
            token = ends[reading, at[reading]]
            found.append(token)
            row.append(reading)
            at[reading] -= self.size_of[token]
        row = np.concatenate(row[::-1])
        order = np.argsort(row, kind="stable")
        packed = np.concatenate(found[::-1])[order].astype("<u4").tobytes()
        stop = (np.cumsum(np.bincount(row, minlength=len(own))) * 4).tolist()
        begin = 0
        for place, end in zip(chosen, stop, strict=True):
            out[place] = packed[begin:end]
            begin = end

    def _stream(self, piece: bytes, room: int) -> list[int]:
        """As encode, for a piece of any length: emits on the way what no later byte can change."""
        number, last, done, out = 0, [-1], 0, []
        for at, byte in enumerate(piece, 1):
            if at % SEGMENT == 1:
                keep = self.starts[self.offset[number] : self.offset[number + 1]].tobytes()
                if len(self.moves) > self.limit:
                    self._restart()
                self._meet(piece[at - 1 : at - 1 + SEGMENT])
                number = self._number(keep)
            key = number << 8 | byte
            move = self.moves.get(key)
            if move is None:
                move = int(self._make(np.array([key]))[0])
            number = move >> 24
            last.append(move & 0xFFFFFF)
            if len(last) > room:
                upto = self._settled(number, at, last, done)
                out += self._path(last, upto - done)
                last, done = [-1, *last[upto - done + 1 :]], upto
        return out + self._path(last, len(last) - 1)

    def _meet(self, segment: bytes) -> None:
        """Make in bulk the moves that a segment will ask for: read it from many places together. A state depends on little
        but the bytes just read, so nearly all that the stream then asks for is there; the rest is made one by one."""
        flat = np.frombuffer(segment, np.uint8).astype(np.int64)
        places = np.arange(0, len(flat), 64)
        state = np.zeros(len(places), np.int64)
        for ahead in range(128):
            reading = places + ahead < len(flat)
            places, state = places[reading], state[reading]
            state = self._moved(state << 8 | flat[places + ahead]) >> 24


class StreamDecoder:
    """Ids in, text out; holds the bytes of an unfinished character between calls."""

    def __init__(self, tokens: dict[int, bytes]):
        self.tokens = tokens
        self.plain: list[str | None] = [None] * (max(tokens, default=-1) + 1)
        for number, token in tokens.items():
            try:
                self.plain[number] = token.decode("utf-8")
            except UnicodeDecodeError:
                pass
        self.machine = codecs.getincrementaldecoder("utf-8")("replace")

    def feed(self, ids) -> str:
        if not self.machine.getstate()[0]:
            try:
                return "".join(map(self.plain.__getitem__, ids))
            except TypeError:  # a token that is no whole character
                pass
        out, plain, tokens, machine, between = [], self.plain, self.tokens, self.machine, not self.machine.getstate()[0]
        for number in ids:
            text = plain[number] if between else None
            if text is None:
                text = machine.decode(tokens[number])
                between = not machine.getstate()[0]
            out.append(text)
        return "".join(out)

    def close(self) -> str:
        """End of the stream: what is unfinished becomes a replacement character."""
        rest = self.machine.decode(b"", True)
        self.machine.reset()
        return rest


class Codec:
    """Encoder and decoder of one vocabulary, with a memo of pieces of bounded size: when the young table holds ``memo`` pieces
    it becomes the elder one, from which pieces that are met again come back, and a new one is begun."""

    def __init__(self, path: str, pattern: str, memo: int = 60_000):
        ranks = read_ranks(path)
        self.transducer = Transducer(ranks)
        self.tokens = {rank: token for token, rank in ranks.items()}
        self.decoder = StreamDecoder(self.tokens)
        self.names = [str(i) for i in range(max(self.tokens, default=-1) + 1)]
        self.split = splitter(pattern)
        self.limit = memo
        self.young: dict[str, bytes] = {}
        self.elder: dict[str, bytes] = {}

    def encode_packed(self, texts: list[str]) -> list[bytes]:
        """The ids of each text, little-endian unsigned 32-bit. Texts are encoded in groups of bounded size, a long one in parts."""
        out: list[list[bytes]] = [[] for _ in texts]
        held, size = [], 0
        for at, text in enumerate(texts):
            for pieces in self.split.parts(text, GROUP):
                held.append((at, pieces))
                size += len(pieces)
                if size >= GROUP:
                    self._group(held, out)
                    held, size = [], 0
        self._group(held, out)
        return [b"".join(parts) for parts in out]

    def _group(self, held: list[tuple[int, list[str]]], out: list[list[bytes]]) -> None:
        distinct = set().union(*(pieces for _, pieces in held))
        fresh = [piece for piece in distinct if piece not in self.young]
        if len(self.young) + len(fresh) > self.limit:
            self.elder, self.young, fresh = self.young, {}, list(distinct)
        unknown = []
        for piece in fresh:
            packed = self.elder.get(piece)
            if packed is None:
                unknown.append(piece)
            else:
                self.young[piece] = packed
        self.young.update(zip(unknown, self.transducer.encode_many([piece.encode("utf-8", "surrogatepass") for piece in unknown]), strict=True))
        ids = self.young.__getitem__
        for at, pieces in held:
            out[at].append(b"".join(map(ids, pieces)))
        for piece in unknown:
            if len(piece) > 64:
                del self.young[piece]

    def encode_arrays(self, texts: list[str]) -> list[np.ndarray]:
        return [np.frombuffer(packed, "<u4") for packed in self.encode_packed(texts)]

    def encode(self, text: str) -> list[int]:
        return self.encode_arrays([text])[0].tolist()

    def decode(self, ids) -> str:
        return self.decoder.feed(ids) + self.decoder.close()


def codec(path: str, pattern: str) -> Codec:
    """One codec per worker process, kept between tasks."""
    return common.only_cache(("codec", path, pattern), lambda: Codec(path, pattern))


def encode_documents(docs: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id_col, n_tokens, ids array<int>) for every row; null and empty texts give an empty list; repeated rows stay."""
    common.small_batches(docs.sparkSession)

    def make():
        own = codec(path, pattern)

        def step(batch: pa.RecordBatch) -> dict:
            ids = own.encode_arrays(batch.column(1).to_pylist())
            return {id_col: batch.column(0), "n_tokens": list(map(len, ids)), "ids": common.int_lists(ids)}

        return step

    return common.map_batches(docs.select(F.col(id_col).cast("bigint"), common.text_column(text_col)), f"{id_col} bigint,n_tokens bigint,ids array<int>", make)


def decode_ids(encoded: DataFrame, path: str, id_col: str = "doc_id") -> DataFrame:
    """(id_col, text) from lists of ids; a null list gives an empty text."""

    def make():
        decoder = StreamDecoder({rank: token for token, rank in read_ranks(path).items()})

        def step(batch: pa.RecordBatch) -> dict:
            return {id_col: batch.column(0), "text": [decoder.feed(ids or ()) + decoder.close() for ids in batch.column(1).to_pylist()]}

        return step

    return common.map_batches(encoded.select(F.col(id_col).cast("bigint"), "ids"), f"{id_col} bigint,text string", make)


def round_trip(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """Digests of the encoding and of its decoding, in one pass so that no list of ids leaves the worker."""
    common.small_batches(docs.sparkSession)

    def make():
        own = codec(path, pattern)

        def one(text: str, ids: list[int]) -> tuple[int, str, str, bool]:
            back = own.decode(ids)
            spelled = ",".join(map(own.names.__getitem__, ids)).encode()
            return len(ids), hashlib.sha256(spelled).hexdigest(), hashlib.sha256(back.encode("utf-8", "surrogatepass")).hexdigest(), back == text

        def step(batch: pa.RecordBatch) -> dict:
            texts = batch.column(1).to_pylist()
            rows = [one(text, ids.tolist()) for text, ids in zip(texts, own.encode_arrays(texts), strict=True)]
            n, ids_hash, text_hash, same = zip(*rows, strict=True)
            return {"doc_id": batch.column(0), "n_tokens": n, "ids_sha256": ids_hash, "decoded_sha256": text_hash, "lossless": same}

        return step

    schema = "doc_id bigint,n_tokens bigint,ids_sha256 string,decoded_sha256 string,lossless boolean"
    return common.map_batches(docs.select(F.col("doc_id").cast("bigint"), common.text_column()), schema, make)


def op3_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every whole text encoded and decoded again: doc_id, n_tokens, ids_sha256, decoded_sha256, lossless."""
    from quarry import _tokenizer_assets

    return round_trip(common.table(spark, sf_dir, "documents"), public_path(VOCABULARY), _tokenizer_assets.PATTERN)
