"""Byte-level BPE by prefix dynamic programming.

For every byte prefix of a piece exactly one token can come last in its
encoding.  The encoder stores that token for each prefix: a token that ends at
a position is the right one if it may follow the last token of the prefix left
of it.  Appending bytes extends the table; an edit keeps the table up to the
edit and computes anew from there.

Edge cases: null counts as empty; an empty text has no tokens and the digests
of empty strings; lone surrogates cannot occur in Spark strings; very long
pieces cost time linear in their length times the longest token; repeated rows
are each encoded; further columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re

import ahocorasick
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import sliced, text_of

#: Entries a worker's memo may hold before it starts afresh.
MEMO = 300_000
#: The pattern of the public vocabulary, for which a faster twin exists (fixed value).
KNOWN_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class Vocabulary:
    """Tokens with ranks, their halves, and the test whether two may be neighbours."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.bytes_of = {r: t for t, r in ranks.items()}
        self.longest = max(map(len, ranks))
        self._spines: dict[int, tuple[list, list]] = {}
        self._halves: dict[int, tuple[int, int] | None] = {}
        self._pairs: dict[int, bool] = {}
        self._suffixes = None

    def halves(self, token: int) -> tuple[int, int] | None:
        """The two tokens that merge into ``token`` last; None for a byte."""
        if token not in self._halves:
            raw = self.bytes_of[token]
            parts = merged(self.ranks, raw, token)
            self._halves[token] = (parts[0], parts[1]) if len(parts) == 2 else None
        return self._halves[token]

    def reachable(self, token: int) -> bool:
        """Whether merging can build the token from its bytes."""
        return len(self.bytes_of[token]) == 1 or self.halves(token) is not None

    def spines(self, token: int) -> tuple[list, list]:
        """Tokens along the left and the right border, outermost first, each with
        the rank at which its border gives it up (infinite for the token itself)."""
        if token not in self._spines:
            borders = []
            for side in (0, 1):
                line, at, end = [], token, float("inf")
                while True:
                    line.append((at, end))
                    parts = self.halves(at)
                    if parts is None:
                        break
                    end, at = at, parts[side]
                borders.append(line)
            self._spines[token] = (borders[0], borders[1])
        return self._spines[token]

    def may_follow(self, left: int, right: int) -> bool:
        """Whether encoding the bytes of both gives exactly these two tokens.

        A merge over the border would happen if two border tokens are present
        at the same time and their merge ranks before the next step of either;
        of equal ranks the leftmost goes first.
        """
        key = left << 32 | right
        known = self._pairs.get(key)
        if known is None:
            if len(self._pairs) > 2 * MEMO:
                self._pairs.clear()
            known = self._pairs[key] = self._compatible(left, right)
        return known

    def last_tokens(self, raw: bytes) -> list[int]:
        """The last token of every prefix of ``raw``.

        A suffix automaton over the vocabulary names the tokens that end at each
        byte, longest first; the one that may follow the prefix left of it is it.
        """
        if self._suffixes is None:
            found = ahocorasick.Automaton()
            for token, rank in self.ranks.items():
                if self.reachable(rank):
                    found.add_word(token.decode("latin-1"), (len(token), rank))
            found.make_automaton()
            self._suffixes = found
        last: list[int] = []
        pairs, may_follow = self._pairs.get, self.may_follow
        for end, (size, token) in self._suffixes.iter(raw.decode("latin-1")):
            if len(last) > end:
                continue  # this prefix has its token
            start = end + 1 - size
            if start:
                fits = pairs(last[start - 1] << 32 | token)
                if not (may_follow(last[start - 1], token) if fits is None else fits):
                    continue
            last.append(token)
        if len(last) < len(raw):
            raise ValueError("the vocabulary lacks a byte")
        return last

    def walk_back(self, last: list[int]) -> list[int]:
        """Tokens of the longest prefix, from the table of last tokens."""
        at, out, sizes = len(last), [], self.bytes_of
        while at:
            out.append(last[at - 1])
            at -= len(sizes[out[-1]])
        return out[::-1]

    def _compatible(self, left: int, right: int) -> bool:
        ending, starting = self.spines(left)[1], self.spines(right)[0]
        i, j = len(ending) - 1, len(starting) - 1  # innermost bytes first
        raw = self.bytes_of
        while True:
            (a, a_end), (b, b_end) = ending[i], starting[j]
            rank = self.ranks.get(raw[a] + raw[b])
            if rank is not None and rank < a_end and rank <= b_end:
                return False
            if a_end == b_end == float("inf"):
                return True
            if a_end <= b_end:
                i -= 1
            else:
                j -= 1


def merged(ranks: dict[bytes, int], raw: bytes, below: int | None = None) -> list[int]:
    """Plain merging, lowest rank first, using ranks under ``below`` only."""
    parts = [raw[i : i + 1] for i in range(len(raw))]
    while len(parts) > 1:
        best, at = None, -1
        for i in range(len(parts) - 1):
            r = ranks.get(parts[i] + parts[i + 1])
            if r is not None and (below is None or r < below) and (best is None or r < best):
                best, at = r, i
        if best is None:
            break
        parts[at : at + 2] = [parts[at] + parts[at + 1]]
    return [ranks[p] for p in parts]


class PrefixTable:
    """Last tokens of all prefixes of one piece; supports appends and edits."""

    def __init__(self, vocabulary: Vocabulary, raw: bytes = b""):
        self.vocabulary, self.raw, self.last = vocabulary, b"", []
        self.append(raw)

    def append(self, more: bytes) -> None:
        v = self.vocabulary
        self.raw += more
        raw, last, ranks = self.raw, self.last, v.ranks
        for end in range(len(last) + 1, len(raw) + 1):
            for start in range(max(0, end - v.longest), end):
                token = ranks.get(raw[start:end])
                if token is None or not v.reachable(token):
                    continue
                if not start or v.may_follow(last[start - 1], token):
                    last.append(token)
                    break
            else:
                raise ValueError("the vocabulary lacks a byte")

    def edit(self, start: int, end: int, new: bytes) -> None:
        """Replace bytes ``start:end``; prefixes left of ``start`` stay as they are."""
        tail = self.raw[end:]
        self.raw, self.last = self.raw[:start], self.last[:start]
        self.append(new + tail)

    def tokens(self, upto: int | None = None) -> list[int]:
        return self.vocabulary.walk_back(self.last if upto is None else self.last[:upto])


#: Letters of plain Latin text, and the test for anything outside it: such texts
#: are cut by the given pattern, the others by the same rule in a faster engine.
_LETTERS = "A-Za-zªµºÀ-ÖØ-öø-ž"
_ODD = regex.compile("[^\x00-\x1b\x20-\x7e¡-±´-¸º»¿-ž]")
_PLAIN = re.compile(f"'s|'t|'re|'ve|'m|'ll|'d| ?[{_LETTERS}]+| ?[0-9]+| ?[^\\s{_LETTERS}0-9]+|\\s+(?!\\S)|\\s+")


class Encoder:
    """Encodes whole texts: pattern pieces, each by its prefix table, with a memo."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.vocabulary, self.pattern = Vocabulary(ranks), regex.compile(pattern)
        self.plain = _PLAIN if pattern == KNOWN_PATTERN else None
        self.memo: dict[str, tuple] = {}
        self.older: dict[str, tuple] = {}

    def pieces(self, text: str) -> list[str]:
        if self.plain is not None and not _ODD.search(text):
            return self.plain.findall(text)
        return self.pattern.findall(text)

    def piece(self, piece: str) -> list[int]:
        raw = piece.encode("utf-8")
        whole = self.vocabulary.ranks.get(raw)
        return [whole] if whole is not None else self.vocabulary.walk_back(self.vocabulary.last_tokens(raw))

    def decode(self, ids) -> bytes:
        return b"".join(map(self.vocabulary.bytes_of.__getitem__, ids))

    def encode(self, text: str) -> list[int]:
        return [t for p in self.pieces(text) for t in self.piece(p)]

    def _learn(self, piece: str) -> tuple:
        """(number of ids, their decimal digits, decoded bytes) of a piece."""
        known = self.older.get(piece)
        if known is None:
            ids = self.piece(piece)
            known = len(ids), " ".join(map(str, ids)), self.decode(ids)
        if len(piece) < 64:
            self.memo[piece] = known
        return known

    def digests(self, text: str) -> tuple[int, str, str]:
        if len(self.memo) > MEMO:
            self.older, self.memo = self.memo, {}
        pieces = self.pieces(text)
        found = list(map(self.memo.get, pieces))
        if None in found:
            learn = self._learn
            found = [learn(p) if f is None else f for p, f in zip(pieces, found)]
        counts, digits, raw = zip(*found) if found else ((), (), ())
        return (
            sum(counts),
            hashlib.sha256(" ".join(digits).encode()).hexdigest(),
            hashlib.sha256(b"".join(raw)).hexdigest(),
        )


_ENCODERS: dict[tuple[str, str], Encoder] = {}


def encoder(path: str, pattern: str) -> Encoder:
    """One encoder per worker process, kept between tasks."""
    if (path, pattern) not in _ENCODERS:
        _ENCODERS[path, pattern] = Encoder(read_ranks(path), pattern)
    return _ENCODERS[path, pattern]


def encode_digests(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256) of every whole text."""

    def run(batches):
        tool = encoder(path, pattern)
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for some, part in sliced(ids, texts):
                found = [tool.digests(t) for t in part]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(some, pa.int64()), pa.array([f[0] for f in found], pa.int64()),
                     pa.array([f[1] for f in found], pa.string()), pa.array([f[2] for f in found], pa.string())],
                    names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
                )

    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    return slim.mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encoded(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, ids): token ids of every whole text."""

    def run(batches):
        tool = encoder(path, pattern)
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for some, part in sliced(ids, texts, 1_000_000):
                yield pa.RecordBatch.from_arrays(
                    [pa.array(some, pa.int64()), pa.array([tool.encode(t) for t in part], pa.list_(pa.int32()))],
                    names=["doc_id", "ids"],
                )

    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    return slim.mapInArrow(run, "doc_id long, ids array<int>")


def decoded(tokens: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, bytes): the bytes that the ids stand for."""

    def run(batches):
        tool = encoder(path, pattern)
        for batch in batches:
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([tool.decode(x or []) for x in batch.column(1).to_pylist()], pa.binary())],
                names=["doc_id", "bytes"],
            )

    return tokens.select("doc_id", "ids").mapInArrow(run, "doc_id long, bytes binary")
