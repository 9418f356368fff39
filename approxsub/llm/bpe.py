"""Byte-level BPE as a lazily determinised finite-state transducer, with a streaming UTF-8 decoder.

A token sequence is the BPE encoding of its bytes exactly if merging any two neighbours alone gives the same two tokens
back. Reading a piece byte by byte, the transducer's state holds every boundary from which a longer token may still
come: where that token has got to in the vocabulary's trie, and the token before it. States and moves are made when first
met and kept; both tables are bounded and start anew when full, which changes no result.
"""

from __future__ import annotations

import base64
import hashlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import BinaryType, LongType, StringType, StructField

from .common import keeps
from .pieces import PieceTable
from .textmap import map_text

MAX_STATES = 100_000
MAX_JOINS = 200_000
#: Bytes after which a piece's tokens are emitted at the next settled boundary.
FLUSH = 256
CHUNK_TOKENS = 1 << 16


def load_ranks(path: str) -> dict[bytes, int]:
    """A ``.tiktoken`` file: base64 token and rank on each line."""
    with open(path, "rb") as file:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in file if line.strip())}


class Joins:
    """Tells whether two tokens stay apart when merged next to each other, by the last merge that made each token: the
    cut between them survives unless some merge across it comes before the merges that bury it."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.token = {v: k for k, v in ranks.items()}
        self.halves: dict[int, tuple[int, int] | None] = {}

    def split(self, piece: bytes, least: int = 1) -> list[bytes]:
        """Reference merging by ranks, down to ``least`` parts."""
        parts = [piece[k : k + 1] for k in range(len(piece))]
        while len(parts) > least:
            found = [(self.ranks.get(a + b), k) for k, (a, b) in enumerate(zip(parts, parts[1:]))]
            best = min(((r, k) for r, k in found if r is not None), default=None)
            if best is None:
                break
            k = best[1]
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        return parts

    def half(self, token: int) -> tuple[int, int] | None:
        if token not in self.halves:
            data = self.token[token]
            parts = self.split(data, 2) if len(data) > 1 else []
            self.halves[token] = (self.ranks[parts[0]], self.ranks[parts[1]]) if len(parts) == 2 else None
        return self.halves[token]

    def apart(self, a: int, b: int) -> bool:
        bound = 1 << 62
        while True:
            joined = self.ranks.get(self.token[a] + self.token[b])
            if joined is not None and joined < bound:
                return False
            left, right = self.half(a), self.half(b)
            if left is None and right is None:
                return True
            if right is None or (left is not None and a > b):
                bound, a = a, left[1]
            else:
                bound, b = b + 1, right[0]


class Transducer:
    """States are tuples (trie node, token before it, trie node, token before it, ...): one pair for each boundary from
    which a token may still grow, oldest first, and last the boundary just reached. A move's output is the token that
    ends at the new boundary. Tokens are emitted at each boundary that no older one can outlive, by following ends back
    to the one before; the wait is bounded by the longest run of overlapping tokens."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks, self.joined = ranks, Joins(ranks)
        self.child: dict[int, int] = {}
        self.final: list[int] = [-1]
        self.inner: list[bool] = [False]
        self.length = {rank: len(token) for token, rank in ranks.items()}
        for token, rank in ranks.items():
            at = 0
            for b in token:
                self.inner[at] = True
                to = self.child.get(at << 8 | b)
                if to is None:
                    to = self.child[at << 8 | b] = len(self.final)
                    self.final.append(-1)
                    self.inner.append(False)
                at = to
            self.final[at] = rank
        self.joins: dict[int, bool] = {}
        self.forget()

    def forget(self) -> None:
        """Drops all states but the first."""
        first = (0, -1)
        self.number = {first: 0}
        self.state = [first]
        self.moves: dict[int, int] = {}

    def move(self, k: int, byte: int) -> int:
        """The state after ``byte``, times 2 ** 20, and the token that ends there."""
        entries, child, final, inner = self.state[k], self.child, self.final, self.inner
        after: list[int] = []
        ended = -1
        for j in range(0, len(entries), 2):
            to = child.get(entries[j] << 8 | byte)
            if to is None:
                continue
            before = entries[j + 1]
            if ended < 0:
                token = final[to]
                if token >= 0:
                    if before < 0:
                        ended = token
                    else:
                        pair = before << 20 | token
                        fits = self.joins.get(pair)
                        if fits is None:
                            if len(self.joins) > MAX_JOINS:
                                self.joins.clear()
                            fits = self.joins[pair] = self.joined.apart(before, token)
                        if fits:
                            ended = token
            if inner[to]:
                after.append(to)
                after.append(before)
        if ended < 0:
            raise ValueError("the vocabulary lacks single bytes")
        after.append(0)
        after.append(ended)
        new = tuple(after)
        number = self.number.get(new)
        if number is None:
            number = self.number[new] = len(self.state)
            self.state.append(new)
        step = self.moves[k << 8 | byte] = number << 20 | ended
        return step

    def encode(self, piece: bytes) -> list[int]:
        """Tokens of one piece; a piece that is a token itself is that token."""
        if not piece:
            return []
        whole = self.ranks.get(piece)
        if whole is not None:
            return [whole]
        if len(self.state) > MAX_STATES:
            self.forget()
        moves, length = self.moves, self.length
        out: list[int] = []
        ends: list[int] = []
        k = 0
        for byte in piece:
            step = moves.get(k << 8 | byte)
            if step is None:
                step = self.move(k, byte)
            k = step >> 20
            ends.append(step & 0xFFFFF)
            if len(ends) >= FLUSH and len(self.state[k]) == 2:
                out += self._back(ends, length)
                ends = []
        return out + self._back(ends, length) if out else self._back(ends, length)

    @staticmethod
    def _back(ends: list[int], length: dict[int, int]) -> list[int]:
        at = len(ends)
        out = []
        while at:
            token = ends[at - 1]
            out.append(token)
            at -= length[token]
        out.reverse()
        return out


class Encoder:
    """Encodes whole texts: each new piece goes through the transducer once."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.machine = Transducer(ranks)
        self.table = PieceTable(pattern, self.pieces)

    def pieces(self, pieces: list[bytes]) -> list[list[int]]:
        return list(map(self.machine.encode, pieces))

    def encode(self, column: pa.Array) -> list[bytes]:
        """The ids of each text as little-endian unsigned 32-bit integers."""
        return [ids.tobytes() for ids in self.table.encode(column)]


#: Bytes of a UTF-8 character by its first byte; 0: no first byte.
UTF8_LENGTH = bytes([1] * 0x80 + [0] * 0x42 + [2] * 0x1E + [3] * 0x10 + [4] * 5 + [0] * 0x0B)


class Utf8Stream:
    """Incremental UTF-8 decoding: ``push`` returns the text that is complete so far and holds back at most three bytes
    of an unfinished character; ``end`` returns what is left. Bytes that can't be UTF-8 become U+FFFD."""

    def __init__(self):
        self.held = b""

    def push(self, chunk: bytes) -> str:
        data = self.held + chunk
        cut = len(data)
        for back in range(1, min(3, len(data)) + 1):
            byte = data[-back]
            if byte & 0xC0 != 0x80:
                if UTF8_LENGTH[byte] > back:
                    cut -= back
                break
        self.held = data[cut:]
        return data[:cut].decode("utf-8", "replace")

    def end(self) -> str:
        rest, self.held = self.held, b""
        return rest.decode("utf-8", "replace")


class Decoder:
    def __init__(self, ranks: dict[bytes, int]):
        self.token = [b""] * (max(ranks.values(), default=-1) + 1)
        for token, rank in ranks.items():
            self.token[rank] = token

    def chunks(self, ids: bytes):
        """Decoded texts of 65,536 tokens at a time; joined they are the text."""
        stream, numbers, look = Utf8Stream(), np.frombuffer(ids, "<u4"), self.token.__getitem__
        for lo in range(0, len(numbers), CHUNK_TOKENS):
            yield stream.push(b"".join(map(look, numbers[lo : lo + CHUNK_TOKENS].tolist())))
        yield stream.end()

    def decode(self, ids: bytes) -> str:
        return "".join(self.chunks(ids))


@lru_cache(maxsize=4)
def _coder(path: str, pattern: str) -> tuple[Encoder, Decoder]:
    """One pair a worker process, kept between tasks."""
    ranks = load_ranks(path)
    return Encoder(ranks, pattern), Decoder(ranks)


keeps(_coder.cache_clear)


def encode_column(df: DataFrame, path: str, pattern: str, keep: list[str], text: str = "text") -> DataFrame:
    """``keep`` columns and ``ids`` (binary, little-endian unsigned 32-bit integers). A null text has no ids."""

    def start():
        encoder, _ = _coder(path, pattern)
        return lambda col: [pa.array(encoder.encode(col), pa.binary())]

    return map_text(df, keep, [StructField("ids", BinaryType())], start, text, cached=True)


def round_trip(df: DataFrame, path: str, pattern: str, keep: list[str], text: str = "text") -> DataFrame:
    """Encodes and decodes whole texts: ``keep`` columns, n_tokens, ids_sha256, decoded_sha256 and ``decoded_text``.

    Null and empty texts: no tokens, digests of nothing, decoded text empty. Long texts are decoded in chunks. Repeated
    rows give repeated rows; other columns are not read.
    """

    def start():
        encoder, decoder = _coder(path, pattern)

        def run(col):
            n, ids_digest, text_digest, texts = [], [], [], []
            for ids in encoder.encode(col):
                digest, parts = hashlib.sha256(), []
                for part in decoder.chunks(ids):
                    digest.update(part.encode())
                    parts.append(part)
                n.append(len(ids) // 4)
                ids_digest.append(hashlib.sha256(ids).hexdigest())
                text_digest.append(digest.hexdigest())
                texts.append("".join(parts))
            return [pa.array(n, pa.int64()), pa.array(ids_digest), pa.array(text_digest), pa.array(texts, pa.string())]

        return run

    fields = [StructField("n_tokens", LongType()), StructField("ids_sha256", StringType()), StructField("decoded_sha256", StringType()), StructField("decoded_text", StringType())]
    return map_text(df, keep, fields, start, text, cached=True)
