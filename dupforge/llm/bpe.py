"""Byte-level BPE by dynamic programming over prefixes.

The encoding of a prefix ends in exactly one token that a correct encoding can end in, so one number per byte
position describes the encodings of all prefixes. A new byte needs only the tokens that end there: the one that
may follow the stored last token of the shorter prefix is the answer. Appending therefore costs the same at any
length, cutting costs nothing, and an edit is re-encoded from its place until the stored values agree again.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from itertools import chain

from dupforge import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Patterns in which a space between two characters that are no white space always begins a piece: no piece of them goes on
#: over a space, and each that begins with a space takes what follows it.
SPACED = frozenset({_tokenizer_assets.PATTERN})

#: Marks that are a piece of their own behind a word, under those patterns.
ENDS = frozenset(".,;:!?")

#: Bytes of the prefixes whose last tokens are kept.
HEAD = 6


@dataclass
class Vocabulary:
    """Ranks of byte strings, with what the prefix program needs: each token's two parts and the pairs that merge."""

    ranks: dict[bytes, int]
    text: list[bytes] = field(init=False)
    parts: list[tuple[int, int]] = field(init=False)
    merged: dict[tuple[int, int], int] = field(init=False)
    usable: list[bool] = field(init=False)
    heads: dict[bytes, int] = field(init=False)
    names: list[bytes] = field(init=False)
    moves: dict[int, tuple[int, tuple[tuple[int, int], ...]]] = field(init=False)
    begins: dict[bytes, tuple[int, tuple[int, ...]]] = field(init=False)
    reach: int = field(init=False)
    borders: dict[int, bool] = field(init=False)
    codecs: dict[str, Codec] = field(init=False)

    def __post_init__(self) -> None:
        if sorted(self.ranks.values()) != list(range(len(self.ranks))):
            raise ValueError("ranks must be 0, 1, 2, ... without gaps")
        self.text = [b""] * len(self.ranks)
        for piece, rank in self.ranks.items():
            self.text[rank] = piece
        if missing := [b for b in range(256) if bytes([b]) not in self.ranks]:
            raise ValueError(f"bytes without a token: {missing}")
        self.parts, self.merged, self.usable = [], {}, []
        for rank, piece in enumerate(self.text):
            split = (rank, rank) if len(piece) == 1 else self._halves(piece, rank)
            self.parts.append(split or (rank, rank))
            self.usable.append(split is not None)
            if split and split[0] != rank:
                self.merged[split] = rank
        self.reach, self.borders = max(map(len, self.text)), {}
        self.names = sorted({piece[:i] for piece in self.text for i in range(len(piece) + 1)})
        self.heads = {piece: i for i, piece in enumerate(self.names)}
        self.moves, self.begins, self.codecs = {}, {}, {}

    def codec(self, pattern: str) -> Codec:
        """The codec of a splitting pattern; it stays with the vocabulary, so a Python worker learns pieces once for all its tasks."""
        if (found := self.codecs.get(pattern)) is None:
            found = self.codecs[pattern] = Codec(self, pattern)
        return found

    def _move(self, state: int, byte: int) -> tuple[int, tuple[tuple[int, int], ...]]:
        """The automaton's next state (the longest end of what was read that begins some token) and the tokens that end there,
        longest first. Made when first needed."""
        read = self.names[state] + bytes([byte])
        while read not in self.heads:
            read = read[1:]
        tails = ((self.ranks.get(read[i:]), len(read) - i) for i in range(len(read)))
        to = self.moves[state << 8 | byte] = self.heads[read], tuple((rank, size) for rank, size in tails if rank is not None and self.usable[rank])
        return to

    def extend(self, data: bytes, last: list[int], offset: int = 0, state: int = 0, start: int = 0) -> int:
        """Appends to ``last`` until it covers ``data``, whose first byte is at position ``offset`` of the whole.

        The automaton, in ``state`` after ``data[:start]``, names the tokens that end at each position; it returns the state
        after all of ``data``. Just one of them can end a prefix, so the shortest needs no test when the others fail.
        """
        moves, borders, done = self.moves.get, self.borders, len(last) - offset
        for i in range(start, len(data)):
            state, ends = moves(state << 8 | data[i]) or self._move(state, data[i])
            if i < done:
                continue
            end = offset + i
            for token, size in ends:
                if size == 1 or size > end:
                    break
                border = last[end - size] << 32 | token
                if (free := borders.get(border)) is None:
                    if len(borders) >= 1_000_000:
                        borders.clear()
                    free = borders[border] = self.may_follow(last[end - size], token)
                if free:
                    break
            last.append(token)
        return state

    def encode_piece(self, data: bytes) -> tuple[int, ...]:
        """The encoding of one piece. The last tokens of short prefixes are kept, so that a piece that begins like an earlier
        one is an append to what is known."""
        whole = self.ranks.get(data)
        if whole is not None:
            return (whole,)
        at, begins = HEAD, self.begins
        if len(data) <= at:
            self.extend(data, last := [])
        else:
            if (known := begins.get(head := data[:at])) is None:
                state = self.extend(head, last := [])
                if len(begins) >= 200_000:
                    begins.clear()
                known = begins[head] = state, tuple(last)
            last = list(known[1])
            self.extend(data, last, 0, known[0], at)
        return tuple(self.tokens_of(last))

    def tokens_of(self, last: list[int]) -> list[int]:
        """The encoding that the last tokens of all prefixes describe."""
        out, end = [], len(last)
        while end:
            out.append(last[end - 1])
            end -= len(self.text[out[-1]])
        return out[::-1]

    def _halves(self, piece: bytes, rank: int) -> tuple[int, int] | None:
        """The two tokens that merge into ``piece`` last, or None if merging by rank never yields it."""
        part = [bytes([b]) for b in piece]
        while len(part) > 2:
            best, at = rank, -1
            for i in range(len(part) - 1):
                r = self.ranks.get(part[i] + part[i + 1], rank)
                if r < best:
                    best, at = r, i
            if at < 0:
                return None
            part[at : at + 2] = [part[at] + part[at + 1]]
        return self.ranks[part[0]], self.ranks[part[1]]

    def may_follow(self, left: int, right: int) -> bool:
        """Whether merging by rank leaves the border between two adjacent tokens alone.

        Undo the later of the two tokens' own merges again and again: a merge across the border that ranks before
        the one undone last would have come first.
        """
        bound, parts, merged = len(self.text), self.parts, self.merged
        while True:
            across = merged.get((left, right))
            if across is not None and across < bound:
                return False
            inner_left, inner_right = parts[left][1], parts[right][0]
            if inner_left == left and inner_right == right:
                return True
            if inner_right == right or (left > right and inner_left != left):
                bound, left = left, inner_left
            else:
                bound, right = right + 1, inner_right


class PrefixEncoder:
    """The encodings of every prefix of a growing or edited byte string (one match of the splitting pattern)."""

    def __init__(self, vocabulary: Vocabulary, data: bytes = b""):
        self.v, self.data, self.last = vocabulary, bytearray(), []
        self.append(data)

    def append(self, more: bytes) -> PrefixEncoder:
        self.data += more
        base = max(0, len(self.last) - self.v.reach)
        self.v.extend(bytes(self.data[base:]), self.last, base)
        return self

    def cut(self, length: int) -> PrefixEncoder:
        del self.data[length:], self.last[length:]
        return self

    def replace(self, start: int, stop: int, new: bytes) -> int:
        """Exchanges data[start:stop]; returns how many positions had to be encoded anew.

        Behind the edit the old values are taken over once as many positions in a row agree as the longest token has
        bytes, since no later position looks further back.
        """
        tail, old = bytes(self.data[stop:]), self.last[stop:]
        self.cut(start).append(new)
        same = 0
        for i, byte in enumerate(tail):
            self.append(bytes([byte]))
            same = same + 1 if self.last[-1] == old[i] else 0
            if same >= self.v.reach:
                self.data += tail[i + 1 :]
                self.last += old[i + 1 :]
                return len(new) + i + 1
        return len(new) + len(tail)

    def tokens(self) -> list[int]:
        return self.v.tokens_of(self.last)


def load_ranks(path: str) -> dict[bytes, int]:
    """A rank file: a base64 byte string and its rank in each line."""
    with open(path, "rb") as f:
        return {base64.b64decode(piece): int(rank) for piece, rank in map(bytes.split, filter(bytes.strip, f))}


class PieceTokens(dict):
    """piece of text -> its token ids. When full, only the entries used since the last time stay, so memory is bounded."""

    def __init__(self, vocabulary: Vocabulary, limit: int = 100_000):
        super().__init__()
        self.v, self.limit, self.older = vocabulary, limit, {}

    def __missing__(self, piece: str) -> tuple[int, ...]:
        if (ids := self.older.get(piece)) is None:
            ids = self.v.encode_piece(piece.encode("utf-8", "surrogatepass"))
            if len(piece) > 64:
                return ids
        if len(self) >= self.limit:
            self.older = dict(self)
            self.clear()
        self[piece] = ids
        return ids


class OddSpacing(Exception):
    """A space stands beside other white space, so it needn't begin a piece."""


class PartTokens(dict):
    """What stands between two spaces -> ids of the space and it; where ``named``, these and their decimals. Bounded as PieceTokens."""

    def __init__(self, codec: Codec, named: bool, limit: int = 250_000):
        super().__init__()
        self.codec, self.named, self.limit, self.older = codec, named, limit, {}

    def __missing__(self, part: str) -> tuple[int, ...] | tuple[tuple[int, ...], str]:
        if (got := self.older.get(part)) is None:
            if part.isalpha():
                ids = self.codec.v.encode_piece(b" " + part.encode())
            elif part[-1:] in ENDS and part[:-1].isalpha():
                word = self[part[:-1]]
                ids = (word[0] if self.named else word) + self.codec.known[part[-1]]
            elif not part or part[0].isspace() or part[-1].isspace():
                raise OddSpacing
            else:
                ids = tuple(self.codec.encode_pieces(" " + part))
            got = (ids, ",".join(map(str, ids))) if self.named else ids
            if len(part) > 64:
                return got
        if len(self) >= self.limit:
            self.older = dict(self)
            self.clear()
        self[part] = got
        return got


class Codec:
    """Encoder and decoder of whole texts: pieces by the splitting pattern, each encoded on its own.

    Under the patterns of SPACED a text is cut at its single spaces first: what stands between them is encoded once and
    then looked up, and the pattern reads only what is new. Texts with other white space beside a space are read by the
    pattern as a whole.
    """

    def __init__(self, vocabulary: Vocabulary, pattern: str):
        self.v, self.split, self.known = vocabulary, regex.compile(pattern).findall, PieceTokens(vocabulary)
        self.parts, self.named = (PartTokens(self, False), PartTokens(self, True)) if pattern in SPACED else (None, None)

    def encode_pieces(self, text: str) -> list[int]:
        return list(chain.from_iterable(map(self.known.__getitem__, self.split(text))))

    def _by_spaces(self, text: str | None, parts: PartTokens | None) -> tuple[str, list] | None:
        """What stands before the first space and what ``parts`` knows of the rest; None where the pattern has to read the whole text."""
        if not text or parts is None:
            return None
        first, *rest = text.split(" ")
        try:
            got = [*map(parts.__getitem__, rest)]
        except OddSpacing:
            return None
        return None if first and first[-1].isspace() and got else (first, got)

    def encode_named(self, text: str | None) -> tuple[list[int], str]:
        """Token ids and the same as decimals joined by commas."""
        if (cut := self._by_spaces(text, self.named)) is not None:
            ids = self.encode_pieces(cut[0])
            names = [",".join(map(str, ids))] if ids else []
            for more, name in cut[1]:
                ids += more
                names.append(name)
            return ids, ",".join(names)
        ids = self.encode_pieces(text) if text else []
        return ids, ",".join(map(str, ids))

    def encode(self, text: str | None) -> list[int]:
        """Token ids alone; no decimals are made or kept for them."""
        if (cut := self._by_spaces(text, self.parts)) is not None:
            return self.encode_pieces(cut[0]) + [*chain.from_iterable(cut[1])]
        return self.encode_pieces(text) if text else []

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.v.text.__getitem__, ids))


def _codecs(docs: DataFrame, ranks_path: str, pattern: str):
    """Broadcast of the vocabulary tables; their size is that of the rank file, whatever the data."""
    shared = docs.sparkSession.sparkContext.broadcast(Vocabulary(load_ranks(ranks_path)))
    return lambda: shared.value.codec(pattern)


def encode_documents(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """Per row of ``docs`` (doc_id, text): doc_id, n_tokens, tokens (array of ids).

    Null and empty texts have no tokens; doc_id may be null or repeat; other columns are ignored; a narrow operator
    without shuffle, so an empty table gives an empty result.
    """
    make = _codecs(docs, ranks_path, pattern)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = make()
        for batch in batches:
            for at in range(0, len(batch), 500):
                part = batch.slice(at, 500)
                ids = [codec.encode(t.as_py()) for t in part.column(1)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(map(len, ids), pa.int64()), pa.array(ids, pa.list_(pa.int32()))], ["doc_id", "n_tokens", "tokens"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id bigint, n_tokens bigint, tokens array<int>")


def decode_documents(encoded: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """(doc_id, tokens) -> doc_id, bytes; null tokens decode to empty bytes."""
    make = _codecs(encoded, ranks_path, pattern)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = make()
        for batch in batches:
            data = [codec.decode(t.as_py() or []) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(data, pa.binary())], ["doc_id", "bytes"])

    return encoded.select("doc_id", "tokens").mapInArrow(run, "doc_id bigint, bytes binary")


def round_trip(docs: DataFrame, ranks_path: str, pattern: str) -> DataFrame:
    """Digests of a whole encode and decode: doc_id, n_tokens, ids_sha256, decoded_sha256 (rules as encode_documents)."""
    make = _codecs(docs, ranks_path, pattern)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = make()
        for batch in batches:
            n, ids_hash, text_hash = [], [], []
            for t in batch.column(1):
                ids, names = codec.encode_named(t.as_py())
                n.append(len(ids))
                ids_hash.append(hashlib.sha256(names.encode()).hexdigest())
                text_hash.append(hashlib.sha256(codec.decode(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(ids_hash, pa.string()), pa.array(text_hash, pa.string())], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string")
