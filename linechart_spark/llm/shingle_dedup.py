"""Near copies by exact similarity of word shingles.

Two texts are linked where the Jaccard similarity of their sets of five-word
shingles is 0.8 or more.  SimHash blocks over the fingerprints of these sets bring
together the closest pairs.  As pairs at 0.8 may differ in more bits than any
affordable number of blocks covers, a second search completes them: of every set
only the first fifth, in one order that all texts share, is searched, and two sets
that alike must have a shingle in common there, so no linked pair is missed.
Frequent shingles come last in that order, which changes the number of pairs to
compare but not the result.  Pairs that the bit sketches of their sets show to be
too far apart go first, which loses none; the rest are verified on whole texts.

Edge cases: a null text counts as empty; texts without words are alike; a text of
fewer than five words is one shingle; repeated rows, null identifiers, empty
tables and further columns as in ``simhash``; columns may have any names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import simhash
from .common import gathered, hot_shares, sliced, spread_join, stored, text_of
from .components import connected

SEED = 42
SHINGLE = 5
#: Similarity as a fraction.
OVER, UNDER = 4, 5
#: Texts, about, from which the order learns frequent shingles, and how many it keeps.
SAMPLE, FREQUENT = 10_000, 100_000
#: Sets under one key up to which those that can be alike with no other are looked for.
CROWD = 64
#: Sets in one tile of a crowded key, and bytes of text in one tile of a crowded bundle.
TILE, TILE_BYTES = 1024, 8 << 20


def shingles(text: str, size: int = SHINGLE) -> np.ndarray:
    """Distinct 64-bit hashes of the word shingles of a whole text, ascending."""
    words = text.encode("utf-8", "surrogatepass").lower().split()
    digest, joined = xxhash.xxh64_intdigest, b" ".join
    if len(words) < size:
        return np.array([digest(joined(words), SEED)], dtype="<u8")
    return np.unique(np.array([digest(joined(t), SEED) for t in zip(*(words[i:] for i in range(size)))], dtype="<u8"))


def set_print(values: np.ndarray) -> int:
    """Signed 64-bit digest of a set of shingles."""
    return int(np.uint64(xxhash.xxh64_intdigest(values.tobytes(), SEED)).view(np.int64))


def alike(a: np.ndarray, b: np.ndarray) -> bool:
    """Whether two sets reach the similarity, in whole numbers."""
    if UNDER * min(a.size, b.size) < OVER * max(a.size, b.size):
        return False
    both = np.intersect1d(a, b, assume_unique=True).size
    return UNDER * both >= OVER * (a.size + b.size - both)


def prefix(values: np.ndarray, frequent: np.ndarray, place: np.ndarray) -> np.ndarray:
    """The shingles of which a set that is alike must hold one, in the common order."""
    n = values.size
    keep = n - -(-OVER * n // UNDER) + 1
    if frequent.size:
        at = np.minimum(np.searchsorted(frequent, values), frequent.size - 1)
        rank = np.where(frequent[at] == values, place[at], 0)
        values = values[np.lexsort((values, rank))]
    return values[:keep]


def sketch(values: np.ndarray) -> bytes:
    """Parities of a set's hashes in 2 n bits or more, a power of two: two sets differ in no fewer members than bits."""
    bits = min(1 << 17, max(256, 1 << int(2 * values.size - 1).bit_length()))
    odd = np.bincount((values & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


class Sketches:
    """Sketches of many sets; those of different length are folded to the shorter one."""

    def __init__(self, sizes: np.ndarray, raw: list[bytes]):
        self.sizes, parts = sizes, [np.frombuffer(r, "<u8") for r in raw]
        self.length = np.array([p.size for p in parts], dtype=np.int64)
        self.row, self.table = np.zeros(len(parts), np.int64), {}
        for size in np.unique(self.length):
            here = np.flatnonzero(self.length == size)
            self.row[here] = np.arange(here.size)
            self.table[int(size)] = np.stack([parts[i] for i in here])

    def _at(self, size: int, rows, length: int) -> np.ndarray:
        found = self.table[size][rows]
        return np.bitwise_xor.reduce(found.reshape(len(found), size // length, length), axis=1)

    def close(self, i: int, others: np.ndarray) -> np.ndarray:
        """Those of ``others`` that may be alike with the i-th set."""
        out, mine = np.zeros(len(others), bool), int(self.length[i])
        for size in np.unique(self.length[others]):
            here = np.flatnonzero(self.length[others] == size)
            length = min(mine, int(size))
            apart = self._at(int(size), self.row[others[here]], length) ^ self._at(mine, self.row[[i]], length)
            out[here] = (OVER + UNDER) * np.bitwise_count(apart).sum(1, dtype=np.int64) <= self.sizes[i] + self.sizes[others[here]]
        return out


def frequent_shingles(docs: DataFrame, most: int = SAMPLE, kept: int = FREQUENT) -> tuple[np.ndarray, np.ndarray]:
    """(hash, texts of the sample that hold it), by hash: shingles in three or more sampled texts."""

    def run(batches):
        for batch in batches:
            for t in batch.column(1).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array(shingles(t).view("<i8"))], names=["key"])

    slim = docs.select(docs["doc_id"].cast("long").alias("doc_id"), text_of(docs).alias("text"))
    share = min(1.0, most / max(1, docs.count()))
    part = slim.where(F.pmod(F.xxhash64(F.lit(23), "doc_id", "text"), F.lit(1 << 20)) < F.lit(round(share * (1 << 20))))
    seen = part.mapInArrow(run, "key long").groupBy("key").agg(F.count("*").alias("n"))
    found = seen.where("n > 2").orderBy(F.desc("n"), "key").limit(kept).toArrow()
    keys = found.column("key").to_numpy().astype(np.int64).view(np.uint64)
    order = np.argsort(keys)
    return keys[order], found.column("n").to_numpy().astype(np.int64)[order]


_SETS = "fp long, print long, n int, keys array<long>, sketch binary"


def _marked(docs: DataFrame) -> DataFrame:
    """(place, doc_id, row, fp, print, n, keys, sketch): every row once, with what is needed of its text's set."""
    frequent, place = frequent_shingles(docs)
    held = docs.sparkSession.sparkContext.broadcast((frequent, place))

    def run(batches):
        known, places = held.value
        for batch in batches:
            texts = pc.struct_field(batch.column("row"), "text").cast(pa.string()).fill_null("").to_pylist()
            for some, part in sliced(range(len(texts)), texts):
                if not len(some):
                    continue
                sets = [shingles(t) for t in part]
                columns = [
                    pa.array([set_print(x) for x in sets], pa.int64()),
                    pa.array(np.array([simhash.print_of(x) for x in sets], dtype="<u8").view("<i8")),
                    pa.array([x.size for x in sets], pa.int32()),
                    pa.array([prefix(x, known, places).view("<i8") for x in sets], pa.list_(pa.int64())),
                    pa.array([sketch(x) for x in sets], pa.binary()),
                ]
                rest = batch.slice(some[0], len(some))
                yield pa.RecordBatch.from_arrays([*rest.columns, *columns], names=[*rest.schema.names, "fp", "print", "n", "keys", "sketch"])

    row = F.struct(*[docs[c] for c in docs.columns])
    slim = docs.select(F.monotonically_increasing_id().alias("place"), docs["doc_id"].cast("long").alias("doc_id"), row.alias("row"))
    schema = T.StructType([*slim.schema.fields, *T.StructType.fromDDL(_SETS).fields])
    return stored(slim.mapInArrow(run, schema))


def _possible(n, at, m, bt):
    """Whether sets of n and m shingles can be alike whose first common one, in the common order, is their at-th and bt-th.

    Every pair meets under its first common shingle, so a pair that only meets
    under a later one may be turned away there.
    """
    short, long = np.minimum(n, m), np.maximum(n, m)
    return (UNDER * short >= OVER * long) & ((OVER + UNDER) * np.minimum(n - at, m - bt) >= OVER * (n + m))


def _runs(batches, columns: int):
    """Rows (columns of int64, then the rest as lists) of whole keys, from rows sorted by their first column."""
    held = []
    for batch in batches:
        rows = np.stack([batch.column(i).to_numpy().astype(np.int64) for i in range(columns)], 1)
        more = batch.column(columns).to_pylist() if batch.num_columns > columns else [None] * len(rows)
        if not len(rows):
            continue
        changed = np.flatnonzero(rows[1:, 0] != rows[:-1, 0])
        if held and held[-1][0][-1, 0] != rows[0, 0]:
            changed = np.r_[-1, changed]
        if not changed.size:  # the key may go on in the next batch
            held.append((rows, more))
            continue
        cut = changed[-1] + 1
        held.append((rows[:cut], more[:cut]))
        yield np.concatenate([r for r, _ in held]), [m for _, x in held for m in x]
        held = [(rows[cut:], more[cut:])]
    if held:
        yield np.concatenate([r for r, _ in held]), [m for _, x in held for m in x]


def _shared_batches(few: int):
    """Kernel over rows (part, key, n, fp, at, hot) sorted by (part, n, fp): those that share a key with a set they may be alike with.

    Every row gets a lead of like size to be compared with first.  Rows of hot keys,
    of which other parts hold more, all stay.
    """

    def leads(n, fp):
        out, at = np.empty(len(n), np.int64), 0
        while at < len(n):
            end = max(at + 1, int(np.searchsorted(n, UNDER * n[at] // OVER, "right")))
            out[at:end] = fp[at]
            at = end
        return out

    def run(batches):
        for rows, _ in _runs(batches, 6):
            starts = np.flatnonzero(np.r_[True, rows[1:, 0] != rows[:-1, 0]])
            sizes = np.diff(np.r_[starts, len(rows)])
            two = starts[(sizes == 2) & (rows[starts, 5] == 0)]
            ok = two[_possible(rows[two, 2], rows[two, 4], rows[two + 1, 2], rows[two + 1, 4])]
            kept, lead = [np.r_[ok, ok + 1]], [np.r_[rows[ok, 3], rows[ok, 3]]]
            for s, size in zip(starts, sizes):
                hot = rows[s, 5]
                if size < 3 and not hot:
                    continue
                here = np.arange(s, s + size)
                if size <= few and not hot:
                    n, at = rows[here, 2], rows[here, 4]
                    can = _possible(n[:, None], at[:, None], n, at)
                    np.fill_diagonal(can, False)
                    here = here[can.any(1)]
                kept.append(here)
                lead.append(leads(rows[here, 2], rows[here, 3]))
            kept, lead = np.concatenate(kept), np.concatenate(lead)
            for i in range(0, kept.size, 1 << 16):
                some = rows[kept[i : i + (1 << 16)]]
                columns = [pa.array(some[:, j]) for j in (1, 3, 4)] + [pa.array(lead[i : i + (1 << 16)])]
                yield pa.RecordBatch.from_arrays(columns, names=["key", "fp", "at", "lead"])

    return run


def _groups(batches, columns: int):
    """(rows, rest) of each part that holds sets of different roots, from rows (part, fp, root, ...) sorted by part."""
    for rows, rest in _runs(batches, columns):
        starts = np.flatnonzero(np.r_[True, rows[1:, 0] != rows[:-1, 0]])
        for s, e in zip(starts, np.r_[starts[1:], len(rows)]):
            if rows[s:e, 2].min() != rows[s:e, 2].max():
                yield rows[s:e], rest[s:e]


def _suspects(root: np.ndarray, n: np.ndarray, at: np.ndarray, known: Sketches):
    """(i, those that may be alike with the i-th set and come from another root): every such pair once.

    Members of the largest root start no search.  Where the caller joins roots
    in ``root`` on the way, pairs of joined roots are left out from then on.
    """
    every, own = np.arange(len(root)), root.copy()
    major = np.bincount(root).argmax()
    for i in np.flatnonzero(own != major):
        others = every[(root != root[i]) & ((own == major) | (every > i)) & _possible(n[i], at[i], n, at)]
        if others.size:
            close = others[known.close(i, others)]
            if close.size:
                yield i, close


def _link_batches(found: list[tuple[int, int]]):
    for i in range(0, len(found), 1 << 16):
        yield pa.RecordBatch.from_arrays([pa.array([f[k] for f in found[i : i + (1 << 16)]], pa.int64()) for k in (0, 1)], names=["a", "b"])


def _bundle_batches(batches):
    """Kernel over rows (part, fp, root, n, at, sketch) sorted by (part, fp): sets of different roots that may be alike, tied together.

    Each set of a part that may be alike with another is tied to the least one it
    reaches there, so a part of n sets makes fewer than n rows.
    """
    for rows, raw in _groups(batches, 5):
        n = rows[:, 3]
        label = np.arange(len(rows))
        for i, close in _suspects(np.unique(rows[:, 2], return_inverse=True)[1], n, rows[:, 4], Sketches(n, raw)):
            tied = np.unique(label[np.r_[i, close]])
            if tied.size > 1:
                label[np.isin(label, tied)] = tied[0]
        more = np.flatnonzero(label != np.arange(len(rows)))
        yield from _link_batches(list(zip(rows[more, 1].tolist(), rows[label[more], 1].tolist())))


def _exact_batches(batches):
    """Kernel over rows (part, fp, root, text) sorted by part: links between sets that are alike, by their whole texts.

    A link is made only between roots that no link of the part connects yet, so a
    part of r roots makes fewer than r rows.
    """
    for rows, texts in _groups(batches, 3):
        sets = [shingles(t) for t in texts]
        root, n = np.unique(rows[:, 2], return_inverse=True)[1], np.array([x.size for x in sets], dtype=np.int64)
        out = []
        for i, close in _suspects(root, n, np.zeros(len(n), np.int64), Sketches(n, [sketch(x) for x in sets])):
            for j in close:
                if root[i] != root[j] and alike(sets[i], sets[j]):
                    out.append((int(rows[i, 1]), int(rows[j, 1])))
                    root[root == root[j]] = root[i]
        yield from _link_batches(out)


def _close_batches(batches):
    """Kernel over (a, b, na, nb, sa, sb): the pairs whose sketches leave them alike."""
    for batch in batches:
        a, b, na, nb = (batch.column(i).to_numpy().astype(np.int64) for i in range(4))
        if not a.size:
            continue
        known = Sketches(np.r_[na, nb], batch.column(4).to_pylist() + batch.column(5).to_pylist())
        keep = np.array([known.close(i, np.array([a.size + i]))[0] for i in range(a.size)], dtype=bool)
        yield pa.RecordBatch.from_arrays([pa.array(a[keep]), pa.array(b[keep])], names=["a", "b"])


def _verify_batches(batches):
    """Kernel over (a, b, ta, tb): the pairs whose texts are alike."""
    last, mine = None, None
    for batch in batches:
        a, b, ta, tb = (batch.column(i).to_pylist() for i in range(4))
        out = []
        for x, y, s, t in zip(a, b, ta, tb):
            if x != last:
                last, mine = x, shingles(s)
            if alike(mine, shingles(t)):
                out.append((x, y))
        yield pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], pa.int64()) for i in (0, 1)], names=["a", "b"])


def _texts(marked: DataFrame, nodes: DataFrame) -> DataFrame:
    """(fp, text): one text of each set in ``nodes``."""
    one = marked.select("fp", "place").join(nodes.distinct(), "fp", "left_semi").groupBy("fp").agg(F.min("place").alias("place"))
    rows = marked.select("place", F.coalesce(F.col("row")["text"].cast("string"), F.lit("")).alias("text"))
    return stored(rows.join(one, "place").select("fp", "text"))


def _close_prints(distinct: DataFrame, sets: int) -> DataFrame:
    """(a, b): sets brought together by SimHash blocks, as links that connect all of them."""
    named = distinct.select("fp", "print")
    lead = stored(gathered(named.groupBy("print").agg(F.min("fp").alias("lead")), sets))
    same = spread_join(named, lead, ["print"], hot_shares(named, ["print"])).where("fp <> lead").select(F.col("lead").alias("a"), F.col("fp").alias("b"))
    near = simhash.candidate_links(lead.select(F.col("print").alias("fp")))
    near = near.join(lead.select(F.col("print").alias("a"), F.col("lead").alias("la")), "a").join(lead.select(F.col("print").alias("b"), F.col("lead").alias("lb")), "b")
    return same.unionByName(near.select(F.col("la").alias("a"), F.col("lb").alias("b")))


def _hot_ends(pairs: DataFrame) -> tuple[DataFrame | None, DataFrame | None]:
    """Sets that stand in very many pairs, as a lead does, on either side."""
    return hot_shares(pairs, ["a"]), hot_shares(pairs, ["b"])


def _alike_pairs(marked: DataFrame, pairs: DataFrame, hot: tuple, sets: int) -> DataFrame:
    """(a, b): those of the distinct ``pairs`` whose whole texts are alike."""
    texts = _texts(marked, pairs.select(F.col("a").alias("fp")).unionByName(pairs.select(F.col("b").alias("fp"))))
    sides = spread_join(pairs, texts.select(F.col("fp").alias("a"), F.col("text").alias("ta")), ["a"], hot[0])
    sides = spread_join(sides, texts.select(F.col("fp").alias("b"), F.col("text").alias("tb")), ["b"], hot[1])
    return stored(gathered(sides.select("a", "b", "ta", "tb").mapInArrow(_verify_batches, "a long, b long"), sets))


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def _unsketched(pairs: DataFrame, distinct: DataFrame, hot: tuple) -> DataFrame:
    """``pairs`` without those that their sketches show to be too far apart."""
    side = lambda x: distinct.select(F.col("fp").alias(x), F.col("n").alias(f"n{x}"), F.col("sketch").alias(f"s{x}"))
    both = spread_join(spread_join(pairs, side("a"), ["a"], hot[0]), side("b"), ["b"], hot[1])
    return both.select("a", "b", "na", "nb", "sa", "sb").mapInArrow(_close_batches, "a long, b long")


def _met(rest: DataFrame, tile: int) -> DataFrame:
    """(part, then the columns of ``rest`` but key and bytes): sets under one key dealt so that those of different roots meet.

    ``rest`` has key, fp, root, bytes and others.  Of a key's groups the largest is
    not compared within itself.  The others are dealt into tiles that meet one another
    and the tiles of the largest, so no run of a kernel holds more than two tiles
    of about ``tile`` sets or ``TILE_BYTES``, or than two sets that are longer.
    """
    by_root = rest.groupBy("key", "root").agg(F.count("*").alias("c"), F.sum("bytes").alias("w"))
    by_root = by_root.groupBy("key").agg(F.max(F.struct("c", "root", "w")).alias("most"), F.sum("c").alias("all"), F.sum("w").alias("whole"))
    tiles = lambda c, w: F.ceil(F.greatest(c / tile, w / TILE_BYTES)).cast("int")
    by_root = by_root.where("most.c < all").select(
        "key", F.col("most.root").alias("major"), tiles(F.col("most.c"), F.col("most.w")).alias("many"), tiles(F.col("all") - F.col("most.c"), F.col("whole") - F.col("most.w")).alias("few")
    )
    rest = spread_join(rest, by_root, ["key"], hot_shares(rest, ["key"]))
    upto = lambda n: F.sequence(F.lit(0), n - 1)
    meet = lambda kind, i, j: F.xxhash64("key", F.lit(kind), i, j)
    own = F.pmod(F.xxhash64(F.lit(3), "fp"), F.when(F.col("root") == F.col("major"), F.col("many")).otherwise(F.col("few"))).cast("int")
    rest = rest.withColumn("own", own)
    others = F.transform(F.filter(upto(F.col("few")), lambda o: o != F.col("own")), lambda o: meet(1, F.least("own", o), F.greatest("own", o)))
    mine = F.concat(F.transform(upto(F.col("many")), lambda j: meet(0, F.col("own"), j)), others)
    theirs = F.transform(upto(F.col("few")), lambda i: meet(0, i, F.col("own")))
    part = F.explode(F.when(F.col("root") == F.col("major"), theirs).otherwise(mine)).alias("part")
    return rest.select(part, *[c for c in rest.columns if c not in ("key", "bytes", "major", "many", "few", "own")])


def _rooted(rows: DataFrame, found: DataFrame, sets: int) -> DataFrame:
    """``rows`` with the group of ``found`` links that each set belongs to."""
    roots = connected(found, nodes=sets).select(F.col("node").alias("fp"), "root")
    return rows.join(roots, "fp", "left").withColumn("root", F.coalesce("root", "fp"))


def _across(marked: DataFrame, shared: DataFrame, distinct: DataFrame, found: DataFrame, tile: int, sets: int) -> DataFrame:
    """(a, b): links between the groups of ``found`` links that hold sets that are alike.

    Under the keys that more than one group still holds, sets that may be alike by
    their sketches are tied into bundles.  The texts of a bundle then meet once and
    decide; pairs that may be alike are never written out.
    """
    rest = stored(_rooted(shared.select("key", "fp", "at"), found, sets))
    whole = _met(rest.withColumn("bytes", F.lit(0)), tile).join(distinct.select("fp", "n", "sketch"), "fp").select("part", "fp", "root", "n", "at", "sketch")
    ties = stored(gathered(whole.repartition("part").sortWithinPartitions("part", "fp").mapInArrow(_bundle_batches, "a long, b long"), sets))
    bundles = stored(gathered(connected(ties, nodes=sets).select(F.col("node").alias("fp"), F.col("root").alias("key")), sets))
    named = rest.select("fp", "root").distinct().join(bundles, "fp")
    texts = stored(named.join(_texts(marked, bundles.select("fp")), "fp").withColumn("bytes", F.octet_length("text").cast("long")))
    met = _met(texts, tile).select("part", "fp", "root", "text")
    return stored(gathered(met.repartition("part").sortWithinPartitions("part").mapInArrow(_exact_batches, "a long, b long"), sets))


def links(marked: DataFrame, distinct: DataFrame, sets: int, crowd: int = CROWD, tile: int = TILE) -> DataFrame:
    """(a, b): links that connect all sets that are alike; ``distinct`` has (fp, print, n, keys, sketch) of each of ``sets``.

    SimHash blocks and one lead a key link most families first.  Only sets of
    different groups that still share a key are then compared with one another.
    """
    rows = distinct.select("fp", "n", F.posexplode("keys").alias("at", "key"))
    hot = hot_shares(rows, ["key"])
    dealt = rows.withColumns({"part": F.col("key"), "hot": F.lit(0)})
    if hot is not None:
        share = F.xxhash64("key", F.pmod(F.xxhash64("fp"), F.col("shares")))
        dealt = rows.join(F.broadcast(hot), "key", "left").withColumns({"part": F.coalesce(F.when(F.col("shares") > 0, share), "key"), "hot": F.when(F.col("shares") > 0, 1).otherwise(0)})
    narrow = dealt.select("part", "key", "n", "fp", "at", "hot").repartition("part").sortWithinPartitions("part", "n", "fp")
    shared = stored(narrow.mapInArrow(_shared_batches(crowd), "key long, fp long, at long, lead long"))
    pairs = stored(gathered(_ordered(shared.select(F.col("lead").alias("a"), F.col("fp").alias("b")).unionByName(_close_prints(distinct, sets))), sets))
    hot = _hot_ends(pairs)
    found = _alike_pairs(marked, stored(gathered(_unsketched(pairs, distinct, hot), sets)), hot, sets)
    return found.unionByName(_across(marked, shared, distinct, found, tile, sets))


def _named(marked: DataFrame, crowd: int, tile: int) -> DataFrame:
    """(fp, root): the group of linked sets that each set belongs to."""
    distinct = stored(marked.groupBy("fp").agg(F.first("print").alias("print"), F.first("n").alias("n"), F.first("keys").alias("keys"), F.first("sketch").alias("sketch")))
    sets = distinct.count()
    roots = connected(links(marked, distinct, sets, crowd, tile), nodes=sets).select(F.col("node").alias("fp"), "root")
    return stored(gathered(distinct.select("fp").join(roots, "fp", "left").select("fp", F.coalesce("root", "fp").alias("root")), sets))


def _grouped(marked: DataFrame, crowd: int, tile: int) -> tuple[DataFrame, DataFrame]:
    """Rows (place, doc_id, fp, root), and (root, least, stays): its smallest identifier and the row that stays."""
    named = _named(marked, crowd, tile)
    rows = spread_join(marked.select("place", "doc_id", "fp"), named, ["fp"], hot_shares(marked, ["fp"]))
    ends = rows.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "place")).alias("m"))
    return rows, stored(ends.select("root", F.col("m.doc_id").alias("component_id"), F.col("m.place").alias("stays")))


def near_copies(docs: DataFrame, crowd: int = CROWD, tile: int = TILE) -> DataFrame:
    """(doc_id, fp, root, component_id): one row per document.

    ``root`` names the group of linked sets, ``component_id`` is its smallest identifier.
    """
    rows, ends = _grouped(_marked(docs), crowd, tile)
    return spread_join(rows, ends, ["root"], hot_shares(rows, ["root"])).select("doc_id", "fp", "root", "component_id")


def representatives(docs: DataFrame, crowd: int = CROWD, tile: int = TILE) -> DataFrame:
    """The rows of ``docs`` that stay: one of each group, the smallest identifier's.

    A row without an identifier stays only where its whole group has none, and of
    rows of one group that share the smallest identifier one stays.
    """
    marked = _marked(docs)
    rows, ends = _grouped(marked, crowd, tile)
    gone = rows.select("place").join(ends.select(F.col("stays").alias("place")), "place", "left_anti")
    return marked.select("place", "row").join(gone, "place", "left_anti").select("row.*")
