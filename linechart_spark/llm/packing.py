"""Sequence packing along a Hilbert curve.

Each document becomes token ids and a hashed bag-of-tokens vector, projected to
four dimensions and quantised; the Hilbert key of that cell gives its place on
the curve.  Documents are range-sorted by key, and their tokens run on along
the curve; sequences are consecutive stretches of that run, so all but the very
last are full.

Edge cases: null counts as empty; an empty text holds the closing id only; very
long texts are cut over as many sequences as they need; repeated rows are
packed each; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import re
from itertools import accumulate, pairwise
from statistics import NormalDist

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from .common import stored, text_of

HASHED, DIMS, BITS = 1024, 4, 12
CLOSING = 1
MEMO = 400_000
#: Bytes of texts taken together: more meet a word once, fewer hold less.
PORTION = 16_000_000
#: Letters of plain Latin text; anything outside these, ASCII and plain signs
#: sends a word the slower way.  Patterns are written for RE2.
_LETTERS = "a-zªµºß-öø-ÿĀ-įĲ-ž"
_ODD = r"[^\x00-\x1b\x20-\x7e¡-±´-¸º»¿-įĲ-ž]"
#: The tokenizer's own pattern, on lower-case text of such characters.
_PARTS = rf"'s|'t|'re|'ve|'m|'ll|'d|[{_LETTERS}]+|[0-9]|[^\s{_LETTERS}0-9]+"


def _byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in the vocabulary; the space, which parts never hold, stays."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    others = (b for b in range(256) if b not in shown)
    return {b: chr(b) for b in shown} | {b: chr(256 + n) for n, b in enumerate(others) if b != 32}


def joined(values: pa.Array, index: pa.Array, bounds: pa.Array) -> pa.Array:
    """Large binary values at ``index`` run together between ``bounds``, offsets into it."""
    taken = values.take(index)
    _, places, data = taken.buffers()
    ends = np.frombuffer(places, np.int64)[taken.offset :][bounds.to_numpy()]
    return pa.Array.from_buffers(pa.large_binary(), len(bounds) - 1, [None, pa.py_buffer(ends), data or pa.py_buffer(b"")])


class WordTokenizer:
    """Token ids of whole texts with a memo over the parts its pattern cuts.

    The tokenizer composes and lowers characters, drops white space, and encodes
    each part by itself, never over white space.  Texts are cut at white space
    and each different word of a call is looked at once: plain Latin ones are cut
    into parts here, others are one part.  Plain parts not seen before reach the
    merges alone, others the whole library.  Added tokens are cut out before
    anything else, as the library does.  Two generations of the memo keep
    frequent parts when it fills up.
    """

    def __init__(self, path: str):
        self.tool = Tokenizer.from_file(path)
        added = self.tool.get_added_tokens_decoder()
        if any(t.lstrip or t.rstrip or t.single_word or t.normalized for t in added.values()):
            raise ValueError("added tokens must stand for exactly their own characters")
        self.added = {t.content: np.array([i], dtype="<u2").tobytes() for i, t in added.items()}
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.added, key=len, reverse=True))) + ")") if added else None
        self.memo: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}
        if self.tool.get_vocab_size() > 1 << 16:
            raise ValueError("ids are kept as 16-bit numbers: the vocabulary may hold 65,536 at most")
        self.odd, self.letters, self.merges = re.compile(_ODD), _byte_letters(), self.tool.model.tokenize

    def _learn(self, parts: list[str]) -> None:
        """Encode parts; plain ones need no more than their bytes' letters and the merges."""
        memo, odd = self.memo, self.odd.search
        plain, rest = [p for p in parts if not odd(p)], [p for p in parts if odd(p)]
        spelt = " ".join(plain).encode().decode("latin-1").translate(self.letters).split(" ") if plain else []
        found = [[t.id for t in self.merges(word)] for word in spelt]
        raw = np.array([i for ids in found for i in ids], dtype="<u2").tobytes()
        ends = [0, *accumulate(2 * len(ids) for ids in found)]
        memo.update(zip(plain, [raw[a:b] for a, b in pairwise(ends)]))
        for at in range(0, len(rest), 20_000):
            some = rest[at : at + 20_000]
            for word, one in zip(some, self.tool.encode_batch(some, add_special_tokens=False)):
                memo[word] = np.array(one.ids, dtype="<u2").tobytes()

    def _found(self, parts: list[str]) -> list[bytes]:
        """Ids of different parts, from the memo where it has them."""
        if len(self.memo) > MEMO:
            self.older, self.memo = self.memo, {}
        memo, older = self.memo, self.older
        known = list(map(memo.get, parts))
        new = [p for p, found in zip(parts, known) if found is None]
        if new:
            memo.update((p, older[p]) for p in new if p in older)
            self._learn([p for p in new if p not in memo])
            known = [memo[p] if found is None else found for p, found in zip(parts, known)]
        return known

    def encoded(self, texts: pa.Array) -> pa.Array:
        """Ids of texts as large binary values of 16-bit numbers; the vocabulary holds no more."""
        if self.cut is None or not any(pc.any(pc.match_substring(texts, name)).as_py() for name in self.added):
            return self._plain(texts)
        cut = [self.cut.split(t) for t in texts.to_pylist()]
        between = iter(self._plain(pa.array([p for parts in cut for p in parts[::2]], pa.large_string())).to_pylist())
        whole = [b"".join(next(between) if i % 2 == 0 else self.added[p] for i, p in enumerate(parts)) for parts in cut]
        return pa.array(whole, pa.large_binary())

    def _plain(self, texts: pa.Array) -> pa.Array:
        """Ids of texts without added tokens."""
        if not len(texts):
            return pa.array([], pa.large_binary())
        rows = pc.ascii_split_whitespace(texts)
        words = rows.values.dictionary_encode()
        names = words.dictionary
        apart = pc.replace_substring_regex(pc.utf8_lower(names), _PARTS, r"\0 ")
        pieces = pc.ascii_split_whitespace(pc.if_else(pc.match_substring_regex(names, _ODD), names, apart))
        parts = pieces.values.dictionary_encode()
        each = pa.array(self._found(parts.dictionary.to_numpy(zero_copy_only=False).tolist()), pa.large_binary())
        return joined(joined(each, parts.indices, pieces.offsets), words.indices, rows.offsets)

    def ids(self, texts: list[str]) -> list[np.ndarray]:
        return [np.frombuffer(raw, dtype="<u2") for raw in self.encoded(pa.array(texts, pa.string())).to_pylist()]


def projections(vocabulary: int, seed: int = 11) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Slot and sign of each id in the hashed vector, and the projection matrix."""
    rng = np.random.default_rng(seed)
    return rng.integers(0, HASHED, vocabulary), rng.choice([-1.0, 1.0], vocabulary), rng.standard_normal((HASHED, DIMS))


def hilbert_keys(cells: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Place of integer cells (n x d) on the Hilbert curve of ``bits`` a side.

    Follows the published transposition form: undo the excess turns from the
    top bit down, Gray-encode, then interleave the bits.
    """
    x = cells.astype(np.int64).T.copy()
    dims = x.shape[0]
    for b in range(bits - 1, 0, -1):
        bit, low = 1 << b, (1 << b) - 1
        for i in range(dims):
            on = (x[i] & bit) != 0
            swap = np.where(on, 0, (x[0] ^ x[i]) & low)
            x[0] = np.where(on, x[0] ^ low, x[0] ^ swap)
            x[i] ^= swap
    for i in range(1, dims):
        x[i] ^= x[i - 1]
    turn = np.zeros(x.shape[1], np.int64)
    for b in range(bits - 1, 0, -1):
        turn = np.where(x[-1] & (1 << b), turn ^ ((1 << b) - 1), turn)
    x ^= turn
    key = np.zeros(x.shape[1], np.int64)
    for b in range(bits - 1, -1, -1):
        for i in range(dims):
            key = (key << 1) | ((x[i] >> b) & 1)
    return key


def curve_keys(ids: list[np.ndarray], tables) -> np.ndarray:
    slot, sign, matrix = tables
    places = np.zeros((len(ids), DIMS))
    for k, one in enumerate(ids):
        if one.size:
            v = np.bincount(slot[one], weights=sign[one], minlength=HASHED)
            places[k] = (v / max(np.sqrt(v @ v), 1e-12)) @ matrix
    # a unit vector's projections are close to standard normal: even out by its distribution
    grid = np.array([NormalDist().inv_cdf((i + 1) / (1 << BITS)) for i in range((1 << BITS) - 1)])
    return hilbert_keys(np.searchsorted(grid, places))


_TOOLS: dict[str, tuple] = {}


def _tools(path: str) -> tuple:
    if path not in _TOOLS:
        tool = WordTokenizer(path)
        _TOOLS[path] = tool, projections(tool.tool.get_vocab_size())
    return _TOOLS[path]


def numbers(ids: pa.Array) -> list[np.ndarray]:
    """Large binary values of 16-bit ids as arrays over the same bytes."""
    bounds, held = _held(ids)
    return [held[a:b] for a, b in pairwise(bounds.tolist())]


def closed(ids: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """Large binary values of 16-bit ids as binary ones with the closing id, and their counts."""
    bounds, held = _held(ids)
    data = np.insert(held, bounds[1:], CLOSING)
    bounds = bounds + np.arange(len(bounds))
    whole = pa.Array.from_buffers(pa.large_binary(), len(ids), [None, pa.py_buffer(bounds * 2), pa.py_buffer(data)])
    return whole.cast(pa.binary()), np.diff(bounds)


def _held(ids: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bounds of large binary values, in 16-bit ids, and the ids."""
    if not len(ids):
        return np.zeros(1, np.int64), np.zeros(0, "<u2")
    _, places, data = ids.buffers()
    bounds = np.frombuffer(places, np.int64)[ids.offset : ids.offset + len(ids) + 1]
    return (bounds - bounds[0]) // 2, np.frombuffer(data, "<u2", (bounds[-1] - bounds[0]) // 2, bounds[0])


def portions(batch: pa.RecordBatch, column: int, limit: int):
    """Cut a batch so that each part's texts hold ``limit`` bytes and one text at most."""
    load = np.cumsum(pc.binary_length(batch.column(column)).to_numpy(), dtype=np.int64) // limit
    cuts = [0, *(np.flatnonzero(np.diff(load)) + 1).tolist(), len(load)]
    for a, b in pairwise(cuts):
        yield batch.slice(a, b - a)


def tokenised(docs: DataFrame, path: str) -> DataFrame:
    """(doc_id, n, key, ids): ids as little-endian unsigned 16-bit numbers, closing id included."""

    def run(batches):
        tool, tables = _tools(path)
        for batch in batches:
            for part in portions(batch, 1, PORTION):
                found = tool.encoded(part.column(1))
                keys = curve_keys(numbers(found), tables)
                raw, n = closed(found)
                yield pa.RecordBatch.from_arrays(
                    [part.column(0), pa.array(n, pa.int64()), pa.array(keys, pa.int64()), raw], names=["doc_id", "n", "key", "ids"]
                )

    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    return slim.mapInArrow(run, "doc_id long, n long, key long, ids binary")


def _offsets(batches):
    """Tokens before each row inside its partition; rows come sorted along the curve."""
    before = 0
    for batch in batches:
        n = batch.column(1).to_numpy()
        at = before + np.cumsum(n) - n
        before += int(n.sum())
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(2), pa.array(at, pa.int64()), pa.array(at + n, pa.int64())],
            names=["row", "part", "before", "upto"],
        )


def widened(ids: pa.Array) -> pa.Array:
    """Binary values of 16-bit ids as such of 32-bit ids, a whole array at once."""
    if not len(ids):
        return pa.array([], pa.binary())
    ids = ids.cast(pa.large_binary())
    _, places, data = ids.buffers()
    bounds = np.frombuffer(places, np.int64)[ids.offset : ids.offset + len(ids) + 1]
    held = np.frombuffer(data, "<u2", (bounds[-1] - bounds[0]) // 2, bounds[0]).astype("<u4")
    ends = ((bounds - bounds[0]) * 2).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(ids), [None, pa.py_buffer(ends), pa.py_buffer(held)])


def _widen(batches):
    for batch in batches:
        columns = {name: batch.column(i) for i, name in enumerate(batch.schema.names)}
        columns["ids"] = widened(columns["ids"])
        yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))


def packed(docs: DataFrame, path: str, length: int = 2048) -> DataFrame:
    """(doc_id, start, length, ids, doc_tokens, sequence_id, offset), a row per piece.

    ``ids`` of a piece are little-endian unsigned 32-bit numbers; up to the last
    step they are stored and shuffled as 16-bit ones.

    The tokens are written once; only (row, key, count) takes part in the range
    sort, whose partition totals (one number a partition) give every document
    its place in the run of all tokens.
    """
    rows = stored(tokenised(docs, path).withColumn("row", F.monotonically_increasing_id()))
    # ties go by identifier and content, so that places do not hang on how the input is laid out
    order = ["key", "doc_id", "mark", "row"]
    placed = stored(
        rows.select("row", "n", "key", "doc_id", F.xxhash64("ids").alias("mark")).repartitionByRange(*order).sortWithinPartitions(*order)
        .select("row", "n", F.spark_partition_id().alias("part"))
        .mapInArrow(_offsets, "row long, part int, before long, upto long")
    )
    total = placed.groupBy("part").agg(F.max("upto").alias("tokens"))
    base = total.select(
        "part", (F.sum("tokens").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, 0)) - F.col("tokens")).alias("base")
    )
    # ``base`` has one row per partition of the range sort: bounded by their number
    starts = placed.join(F.broadcast(base), "part").select("row", (F.col("base") + F.col("before")).alias("at"))
    cut = F.lit(length).cast("long")
    first, last = F.expr(f"at div {length}"), F.expr(f"(at + n - 1) div {length}")
    # one row per document on either side: no size bound, so never a broadcast
    pieces = rows.join(starts.hint("merge"), "row").withColumn("sequence_id", F.explode(F.sequence(first, last)))
    begin = F.greatest(F.col("at"), F.col("sequence_id") * cut)
    end = F.least(F.col("at") + F.col("n"), (F.col("sequence_id") + 1) * cut)
    pieces = pieces.withColumns({"start": begin - F.col("at"), "length": end - begin, "offset": begin - F.col("sequence_id") * cut})
    cuts = pieces.select(
        "doc_id", "start", "length",
        F.expr("substring(ids, cast(start * 2 + 1 as int), cast(length * 2 as int))").alias("ids"),
        F.col("n").alias("doc_tokens"), "sequence_id", "offset",
    )
    return cuts.mapInArrow(
        _widen, "doc_id long, start long, length long, ids binary, doc_tokens long, sequence_id long, offset long"
    )
