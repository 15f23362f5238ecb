"""Near-duplicate detection with 64-bit SimHash and pigeonhole blocks.

Edge cases: a null text counts as empty; a text without words has fingerprint
zero and is linked like any other; repeated rows keep one result row each; null
identifiers are carried and never become a component's identifier unless the
component holds nothing else; an empty table gives an empty result; further
columns of the input are ignored.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import hot_shares, sliced, spread_join, stored, text_of
from .components import connected

SEED = 42
SHINGLE = 3
BLOCKS, SHARED = 6, 3
DISTANCE = 3
#: Distinct fingerprints in one tile of a crowded block.
TILE = 8192


def print_of(values: np.ndarray) -> int:
    """64-bit fingerprint (unsigned) of shingle hashes: a bit is 1 if set in over half of them."""
    counts = np.zeros(64, dtype=np.int64)
    for at in range(0, values.size, 1 << 16):
        part = values[at : at + (1 << 16)]
        counts += np.unpackbits(part.view(np.uint8), bitorder="little").reshape(-1, 64).sum(0, dtype=np.int64)
    bits = (2 * counts > values.size).astype(np.uint8)
    return int(np.packbits(bits, bitorder="little").view("<u8")[0])


def fingerprint(text: str, shingle: int = SHINGLE) -> int:
    """64-bit fingerprint of one text (unsigned)."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    digest = xxhash.xxh64_intdigest
    if len(words) < shingle:
        hashes = [digest(b" ".join(words), SEED)]
    else:
        joined = b" ".join
        hashes = [digest(joined(t), SEED) for t in zip(*(words[i:] for i in range(shingle)))]
    return print_of(np.array(hashes, dtype="<u8"))


def _fingerprint_batches(shingle: int):
    def run(batches):
        for batch in batches:
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for some, part in sliced(ids, texts):
                prints = np.array([fingerprint(t, shingle) for t in part], dtype="<u8").view("<i8")
                yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array(prints)], names=["doc_id", "fp"])

    return run


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp): signed 64-bit fingerprint of every whole text."""
    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    return slim.mapInArrow(_fingerprint_batches(shingle), "doc_id long, fp long")


def block_masks(blocks: int = BLOCKS, shared: int = SHARED) -> list[int]:
    """Masks of all choices of ``shared`` blocks out of ``blocks`` (signed)."""
    edges = [round(64 * i / blocks) for i in range(blocks + 1)]
    single = [sum(1 << b for b in range(lo, hi)) for lo, hi in zip(edges, edges[1:])]
    masks = [sum(single[i] for i in c) for c in combinations(range(blocks), shared)]
    return [m - (1 << 64) if m >> 63 else m for m in masks]


def links_in(values: np.ndarray, distance: int) -> list[tuple[int, int]]:
    """Spanning links of the graph that joins fingerprints at ``distance`` or less.

    Every value meets only the values that no component has taken yet, so a
    dense family costs far less than all its pairs and yields one link a member.
    """
    links, rest = [], values
    while rest.size > 1:
        queue, rest = [rest[0]], rest[1:]
        while queue and rest.size:
            at = queue.pop()
            near = np.bitwise_count(rest ^ at) <= distance
            if near.any():
                hit = rest[near]
                links += [(int(at), int(x)) for x in hit]
                queue.extend(hit)
                rest = rest[~near]
    return links


def _link_batches(distance: int):
    """Kernel over rows sorted by (block, key, tile pair): links of each run."""

    def verify(keys: np.ndarray, values: np.ndarray):
        starts = np.flatnonzero(np.r_[True, (keys[1:] != keys[:-1]).any(1)])
        sizes = np.diff(np.r_[starts, len(keys)])
        two = starts[sizes == 2]
        a, b = values[two], values[two + 1]
        near = np.bitwise_count(a ^ b) <= distance
        out = list(zip(a[near].tolist(), b[near].tolist()))
        for s, n in zip(starts[sizes > 2], sizes[sizes > 2]):
            out += links_in(np.unique(values[s : s + n]), distance)
        return out

    def run(batches):
        keys, values = np.zeros((0, 4), np.int64), np.zeros(0, np.uint64)

        def emit(found):
            pair = np.array(found, dtype=np.uint64).reshape(-1, 2).view(np.int64)
            return pa.RecordBatch.from_arrays([pa.array(pair[:, 0]), pa.array(pair[:, 1])], names=["a", "b"])

        for batch in batches:
            cols = [batch.column(i).to_numpy().astype(np.int64) for i in range(4)]
            keys = np.vstack([keys, np.stack(cols, 1)])
            values = np.r_[values, batch.column(4).to_numpy().view(np.uint64)]
            if not len(keys):
                continue
            changed = np.flatnonzero((keys[1:] != keys[:-1]).any(1))
            if changed.size:  # the last run may go on in the next batch
                cut = changed[-1] + 1
                yield emit(verify(keys[:cut], values[:cut]))
                keys, values = keys[cut:], values[cut:]
        if len(keys):
            yield emit(verify(keys, values))

    return run


def candidate_links(prints: DataFrame, distance: int = DISTANCE, tile: int = TILE) -> DataFrame:
    """(a, b): links that connect distinct fingerprints within ``distance``.

    ``prints`` has one column ``fp`` without repeats.  Two values that differ in
    at most three bits agree on three of six blocks at least, so they share one
    of the twenty block choices.  A crowded block, which holds more than
    its share of all rows, is dealt into tiles and each pair of tiles
    becomes a task of its own: all pairs are still compared, none is emitted
    that a spanning forest does not need.
    """
    masks = block_masks()
    if distance > BLOCKS - SHARED:
        raise ValueError(f"{BLOCKS} blocks with {SHARED} shared cover a distance of {BLOCKS - SHARED} at most")
    keys = prints.select(
        "fp", F.posexplode(F.array(*[F.col("fp").bitwiseAND(F.lit(m).cast("long")) for m in masks])).alias("choice", "key")
    )
    # only blocks past their share of all rows are dealt into tiles: few, so they can be broadcast
    hot = hot_shares(keys, ["choice", "key"])
    if hot is None:
        tiles = keys.withColumn("tiles", F.lit(1).cast("long"))
    else:
        held = keys.join(F.broadcast(hot), ["choice", "key"], "left_semi").groupBy("choice", "key").agg(F.ceil(F.count("*") / tile).alias("tiles"))
        tiles = keys.join(F.broadcast(held), ["choice", "key"], "left").withColumn("tiles", F.coalesce("tiles", F.lit(1).cast("long")))
    own = F.pmod(F.xxhash64(F.lit(7), "fp"), F.col("tiles"))
    dealt = tiles.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("tiles") - 1)))
    dealt = dealt.select(
        F.col("choice").cast("long").alias("choice"), "key",
        F.least("own", "other").alias("lo"), F.greatest("own", "other").alias("hi"), "fp",
    )
    order = ["choice", "key", "lo", "hi"]
    found = dealt.repartition(*order).sortWithinPartitions(*order).mapInArrow(_link_batches(distance), "a long, b long")
    return found.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def near_duplicates(docs: DataFrame, distance: int = DISTANCE, shingle: int = SHINGLE) -> DataFrame:
    """(doc_id, fp, component_id): one row per document.

    ``component_id`` is the smallest identifier reachable through links between
    fingerprints that differ in ``distance`` bits or fewer.
    """
    prints = stored(fingerprints(docs, shingle))
    distinct = stored(prints.groupBy("fp").agg(F.min("doc_id").alias("least")))
    roots = connected(candidate_links(distinct.select("fp"), distance))
    named = distinct.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select(
        "fp", "least", F.coalesce("root", "fp").alias("root")
    )
    named = stored(named)
    ids = named.groupBy("root").agg(F.min("least").alias("component_id"))
    by_print = named.join(ids, "root").select("fp", "component_id")
    # a third of all documents may share one fingerprint
    return spread_join(prints, by_print, ["fp"], hot_shares(prints, ["fp"])).select("doc_id", "fp", "component_id")


def hex_digits(fp: Column) -> Column:
    """16 lowercase hexadecimal digits of a signed fingerprint."""
    return F.lower(F.lpad(F.hex(fp), 16, "0"))
