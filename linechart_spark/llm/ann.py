"""Approximate nearest neighbours with a hash-prefix forest.

Every tree gives a vector a long hash string of signs of random projections; a
tree is the sorted array of those strings.  A query descends in every tree to its
longest prefix match; the deepest level at which one tree holds enough of them is
where it starts.  From there it ascends in all trees together, level by level in
rounds, and looks at the vectors that came in since the round before, each pair
once.  It stops at the level at which, by the cosines of the neighbours found so
far, the expected share of missed ones is small enough: those found can only be
farther than the true ones, so the estimate errs on the careful side.

For the inner product, vectors get one more component that makes all norms
equal, so that the nearest direction is the largest product.

Edge cases: vectors that are null, zero, of another length than most, or hold
null or non-finite components take no part, neither as query nor as candidate;
rows that repeat identifier and vector count once; equal vectors form one class
that carries the smallest identifiers only; fewer candidates than k are all
returned; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import hot_shares, spread_join, stored

TREES, DEPTH = 16, 30
#: Expected share of the k nearest that may be missed.
MISS = 0.06
#: Vectors of one shard of a tree.
SHARD = 4096
#: Prefix matches in one tree at which the ascent starts.
FIRST = 64


def planes(dims: int, trees: int, depth: int, seed: int) -> np.ndarray:
    return np.random.default_rng(seed).standard_normal((dims, trees * depth))


def hash_strings(vectors: np.ndarray, lift: np.ndarray, trees: int, depth: int, seed: int) -> np.ndarray:
    """(n x trees) hash strings as integers, first bit highest."""
    signs = np.hstack([vectors, lift[:, None]]) @ planes(vectors.shape[1] + 1, trees, depth, seed) > 0
    weights = 1 << np.arange(depth - 1, -1, -1, dtype=np.int64)
    return signs.reshape(len(vectors), trees, depth) @ weights


def missed(cosines: np.ndarray, level: int, trees: int) -> float:
    """Expected share of vectors at these cosines that no tree shows at ``level``.

    Two vectors at cosine c agree on a bit with chance 1 - arccos(c) / pi.
    """
    agree = 1 - np.arccos(np.clip(cosines, -1, 1)) / math.pi
    return float(((1 - agree**level) ** trees).mean())


def needed_level(cosines: np.ndarray, trees: int, depth: int, miss: float) -> int:
    """Deepest level at which few enough neighbours at these cosines are missed."""
    low, high = 0, depth
    while low < high:
        mid = (low + high + 1) // 2
        low, high = (mid, high) if missed(cosines, mid, trees) <= miss else (low, mid - 1)
    return low


def _best(scores: np.ndarray, ids: np.ndarray, k: int):
    """Columns of the k largest scores of a row, ties to the smaller identifier."""
    if len(scores) > k:
        at_least = np.partition(scores, len(scores) - k)[len(scores) - k]
        pick = np.flatnonzero(scores >= at_least)
    else:
        pick = np.arange(len(scores))
    pick = pick[np.lexsort((ids[pick], -scores[pick]))][:k]
    return pick[scores[pick] > -np.inf]


def _prepare(df: DataFrame, id_col: str, vector_col: str) -> tuple[DataFrame, str]:
    """(vid, vec) with usable vectors of the most frequent length, in double precision; their stored form."""
    kind = df.schema[vector_col].dataType
    form = "<f4" if isinstance(kind, T.ArrayType) and isinstance(kind.elementType, T.FloatType) else "<f8"
    rows = df.select(F.col(id_col).cast("long").alias("vid"), F.col(vector_col).cast("array<double>").alias("vec"))
    sound = F.forall("vec", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    rows = rows.where(F.col("vid").isNotNull() & F.col("vec").isNotNull()).where(sound & F.exists("vec", lambda x: x != 0))
    top = rows.groupBy(F.size("vec").alias("d")).count().orderBy(F.desc("count"), "d").first()
    return rows.where(F.size("vec") == (top["d"] if top else -1)), form


def _classes(rows: DataFrame, hot: DataFrame | None, most: int) -> DataFrame:
    """(cid, code, vec, members): a row per distinct vector with its ``most`` smallest identifiers."""
    def least(df: DataFrame, *keys: str) -> DataFrame:
        per = Window.partitionBy(*keys).orderBy("vid")
        return df.withColumn("r", F.row_number().over(per)).where(F.col("r") <= most).drop("r")

    slim = rows.select("code", "vec", "vid")
    if hot is not None:
        cold = slim.join(F.broadcast(hot), "code", "left_anti")
        dealt = slim.withColumn("place", F.monotonically_increasing_id()).join(F.broadcast(hot), "code")
        dealt = dealt.withColumn("share", F.pmod(F.xxhash64("place"), F.col("shares")))
        slim = cold.unionByName(least(dealt, "code", "vec", "share").select("code", "vec", "vid"))
    grouped = least(slim, "code", "vec").groupBy("code", "vec").agg(F.array_sort(F.collect_list("vid")).alias("members"))
    return grouped.select(F.element_at("members", 1).alias("cid"), "code", "vec", "members")



class _Shard:
    """Kernels over one shard of one tree: its vectors (``level`` null) and its queries."""

    def __init__(self, trees: int, depth: int, k: int, form: str):
        self.trees, self.depth, self.k, self.form = trees, depth, k, form

    def _matrix(self, column) -> np.ndarray:
        return np.stack([np.frombuffer(x, dtype=self.form) for x in column]).astype(float)

    def _split(self, tree: int, pdf: pd.DataFrame):
        mine, ask = pdf[pdf["level"].isna()], pdf[pdf["level"].notna()]
        if not len(mine) or not len(ask):
            return None
        own, want = np.stack(mine["keys"].to_numpy()), np.stack(ask["keys"].to_numpy())
        order = np.lexsort((mine["cid"].to_numpy(), own[:, tree]))
        return mine.iloc[order], own[order], ask, want

    def descend(self, first: int):
        """Deepest level at which this tree holds ``first`` matches of a query."""
        depth = self.depth

        def run(key, pdf: pd.DataFrame) -> pd.DataFrame:
            parts = self._split(0, pdf)
            if parts is None:
                return pd.DataFrame({"cid": [], "level": []})
            _, own, ask, want = parts
            keys, want = own[:, 0], want[:, 0]
            level = np.zeros(len(want), np.int64)
            for at in range(depth, 0, -1):
                prefix = want >> (depth - at)
                held = np.searchsorted(keys, (prefix + 1) << (depth - at)) - np.searchsorted(keys, prefix << (depth - at))
                level = np.where((level == 0) & (held >= first), at, level)
            return pd.DataFrame({"cid": ask["cid"].to_numpy(), "level": level})

        return run

    def ascend(self, key, pdf: pd.DataFrame) -> pd.DataFrame:
        """Exact products of every query with the vectors that its level brings in here.

        A pair counts in the first tree that shows it, and only if no tree showed
        it at the level before.
        """
        tree, depth, found = int(key[0]), self.depth, []
        parts = self._split(tree, pdf)
        if parts is None:
            return pd.DataFrame({"qid": [], "cid": [], "score": [], "seen": []})
        mine, own, ask, want = parts
        ids, x, q = mine["cid"].to_numpy(), self._matrix(mine["raw"]), self._matrix(ask["raw"])
        level, before, qid = (ask[c].to_numpy().astype(np.int64) for c in ("level", "before", "cid"))
        prefix = want[:, tree] >> (depth - level)
        lo = np.searchsorted(own[:, tree], prefix << (depth - level))
        hi = np.searchsorted(own[:, tree], (prefix + 1) << (depth - level))
        order = np.lexsort((before, level, hi, lo))
        marks = np.stack([lo, hi, level, before], 1)[order]
        starts = np.flatnonzero(np.r_[True, (marks[1:] != marks[:-1]).any(1)])
        for s, e in zip(starts, np.r_[starts[1:], len(order)]):
            a, b, now, old = marks[s].tolist()
            for at in range(s, e if b > a else s, 256):  # queries with the same stretch share one product
                who = order[at : min(at + 256, e)]
                new = np.ones((len(who), b - a), bool)
                for t in range(self.trees):
                    if t < tree or old <= depth:
                        new &= (want[who, t][:, None] ^ own[a:b, t]) >> (depth - (now if t < tree else old)) != 0
                scores = np.where(new, q[who] @ x[a:b].T, -np.inf)
                for i, row, seen in zip(who, scores, new.sum(1)):
                    best = _best(row, ids[a:b], self.k + 1)
                    if len(best):
                        found.append((np.full(len(best), qid[i]), ids[a:b][best], row[best], np.r_[seen, np.zeros(len(best) - 1, np.int64)]))
        if not found:
            return pd.DataFrame({"qid": [], "cid": [], "score": [], "seen": []})
        return pd.DataFrame({n: np.concatenate(c) for n, c in zip(("qid", "cid", "score", "seen"), zip(*found))})


def nearest(
    df: DataFrame, is_query, k: int = 20, id_col: str = "vec_id", vector_col: str = "embedding",
    trees: int = TREES, depth: int = DEPTH, miss: float = MISS, shard: int = SHARD, first: int = FIRST, seed: int = 5,
) -> DataFrame:
    """(query_id, rank, vec_id, score, visited_share): the k largest inner products found.

    ``is_query`` is a condition on column ``vid``.  Every row is indexed in every
    tree.  Shards are (tree, leading bits, share): leading bits cut a tree into
    shards of about ``shard`` vectors, and a prefix that holds more is dealt into
    shares.  Each round writes the queries that go on with the best they have
    found, so a lost executor costs one round.  Scores are exact products.
    """
    spark = df.sparkSession
    usable, form = _prepare(df, id_col, vector_col)
    rows = stored(usable.withColumn("code", F.xxhash64("vec")).groupBy("code", "vec", "vid").agg(F.lit(1).alias("one")).withColumn("query", is_query).drop("one"))
    limits = rows.agg(F.max(F.aggregate("vec", F.lit(0.0), lambda a, x: a + x * x)).alias("m"), F.count("*").alias("n")).first()
    if not limits["n"]:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double, visited_share double")
    largest = float(limits["m"])
    hot = hot_shares(rows, ["code"])
    pack = F.pandas_udf(lambda s: s.map(lambda x: np.asarray(x, dtype=form).tobytes()), "binary")
    points = stored(_classes(rows, hot, k + 1).withColumn("raw", pack("vec")))
    asking = stored(spread_join(rows.where("query").select("code", "vec", F.col("vid").alias("query_id")), points.select("code", "vec", F.col("cid").alias("qid")), ["code", "vec"], hot).drop("vec"))
    total = points.count()
    bits = min(depth, max(0, math.ceil(math.log2(max(1, total / shard)))))

    def strings(part):
        for pdf in part:
            if len(pdf):
                x = np.stack([np.frombuffer(r, dtype=form) for r in pdf["raw"]]).astype(float)
                lift = np.sqrt(np.maximum(largest - (x * x).sum(1), 0))
                own = hash_strings(x, lift, trees, depth, seed)
                asked = hash_strings(x, np.zeros(len(x)), trees, depth, seed)
                yield pd.DataFrame({"cid": pdf["cid"], "code": pdf["code"], "raw": pdf["raw"], "own": list(own), "asked": list(asked)})

    hashed = stored(points.select("cid", "code", "raw").mapInPandas(strings, "cid long, code long, raw binary, own array<long>, asked array<long>"))
    queries = asking.select(F.col("qid").alias("cid")).distinct().join(hashed, "cid").select(F.col("cid").alias("qid"), "code", "raw", F.col("asked").alias("keys"))
    queries = stored(queries)
    lead = lambda key: F.shiftright(key, depth - bits) if bits else F.lit(0).cast("long")
    tree_ids = F.explode(F.sequence(F.lit(0), F.lit(trees - 1)))
    entries = hashed.select("cid", "raw", F.col("own").alias("keys"), tree_ids.alias("tree"))
    entries = entries.withColumn("lead", lead(F.expr("keys[tree]")))
    crowd = stored(entries.groupBy("tree", "lead").agg(F.ceil(F.count("*") / (2 * shard)).cast("int").alias("shares")).where("shares > 1"))
    own_share = F.coalesce(F.pmod(F.xxhash64("cid"), F.col("shares")).cast("int"), F.lit(0))
    dealt = entries.join(crowd, ["tree", "lead"], "left").withColumn("share", own_share).drop("shares")
    kernels = _Shard(trees, depth, k, form)
    sides = ["tree", "lead", "share", "part", "cid", "keys", "raw", "level", "before"]

    def meet(index: DataFrame, asks: DataFrame, kernel, schema: str) -> DataFrame:
        """Queries (cid, keys, raw, level, before, tree, lead) with the shards they visit."""
        parts = asks.groupBy("tree", "lead").agg(F.ceil(F.count("*") / shard).cast("int").alias("parts"))
        every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
        mine = index.join(parts, ["tree", "lead"]).withColumn("part", every("parts"))
        mine = mine.withColumns({"level": F.lit(None).cast("int"), "before": F.lit(None).cast("int")})
        there = asks.join(crowd, ["tree", "lead"], "left").withColumn("shares", F.coalesce("shares", F.lit(1)))
        there = there.withColumn("share", every("shares")).join(parts, ["tree", "lead"])
        there = there.withColumn("part", F.pmod(F.xxhash64("cid"), F.col("parts")).cast("int"))
        both = mine.select(*sides).unionByName(there.select(*sides))
        return both.groupBy("tree", "lead", "share", "part").applyInPandas(kernel, schema)

    # descent needs the strings of one tree only, and no vectors
    none, one = F.lit(None).cast("binary"), lambda c: F.array(F.expr(f"{c}[tree]"))
    bare = dealt.select("tree", "lead", "share", "cid", one("keys").alias("keys"), none.alias("raw"))
    start = queries.select(F.col("qid").alias("cid"), "keys", tree_ids.alias("tree"))
    start = start.select("cid", "tree", lead(F.expr("keys[tree]")).alias("lead"), one("keys").alias("keys"), none.alias("raw"), F.lit(depth).alias("level"), F.lit(depth).alias("before"))
    deepest = meet(bare, start, kernels.descend(first), "cid long, level long").groupBy(F.col("cid").alias("qid")).agg(F.max("level").alias("level"))
    state = queries.join(deepest, "qid", "left").select(
        "qid", "code", "raw", "keys", F.greatest(F.coalesce("level", F.lit(0)), F.lit(bits)).cast("int").alias("level"), F.lit(depth + 1).alias("before"),
        F.lit(0).cast("long").alias("visited"), F.array().cast("array<struct<far:double,cid:long>>").alias("best"),
    )

    def next_level(raw: pd.Series, level: pd.Series, best: pd.Series) -> pd.Series:
        out = []
        for r, at, b in zip(raw, level, best):
            v = np.frombuffer(r, dtype=form).astype(float)
            far = np.array([-x["far"] for x in b])
            cosines = far / math.sqrt(float(v @ v) * largest) if len(b) >= min(k + 1, total) else np.array([-1.0])
            need = needed_level(cosines, trees, depth, miss)
            # half the way up at a time: what comes in may bring the end nearer
            out.append(max(need, at - max(1, (at - need + 1) // 2)) if need < at else at)
        return pd.Series(out, dtype="int32")

    step = F.pandas_udf(next_level, "int")
    done = []
    while True:
        state = stored(state)
        # at level 0 one tree holds everything
        asks = state.select(F.col("qid").alias("cid"), "keys", "raw", "level", "before", tree_ids.alias("tree")).where("level > 0 or tree = 0")
        if bits:
            free = f"greatest({bits} - level, 0)"  # all shards whose leading bits agree with the prefix
            base = F.expr(f"shiftleft(shiftright(shiftright(keys[tree], {depth - bits}), {free}), {free})")
            asks = asks.withColumn("lead", F.explode(F.sequence(base, base + F.expr(f"shiftleft(1L, {free})") - 1)))
        else:
            asks = asks.withColumn("lead", F.lit(0).cast("long"))
        hits = meet(dealt, asks, lambda key, pdf: kernels.ascend(key, pdf), "qid long, cid long, score double, seen long")
        top = Window.partitionBy("qid").orderBy(F.desc("score"), "cid")
        hits = hits.withColumns({"r": F.row_number().over(top), "all": F.sum("seen").over(Window.partitionBy("qid"))}).where(F.col("r") <= k + 1)
        fresh = hits.groupBy("qid").agg(F.collect_list(F.struct((-F.col("score")).alias("far"), "cid")).alias("new"), F.max("all").alias("seen"))
        merged = state.join(fresh, "qid", "left").withColumn("best", F.slice(F.array_sort(F.concat("best", F.coalesce("new", F.array().cast("array<struct<far:double,cid:long>>")))), 1, k + 1))
        merged = merged.withColumn("visited", F.col("visited") + F.coalesce("seen", F.lit(0))).withColumn("next", step("raw", "level", "best"))
        merged = stored(merged.select("qid", "code", "raw", "keys", "level", "next", "visited", "best"))
        done.append(merged.where("next = level").select("qid", "code", "visited", "best"))
        state = merged.where("next < level").select("qid", "code", "raw", "keys", F.col("next").alias("level"), F.col("level").alias("before"), "visited", "best")
        if state.isEmpty():
            break

    ended = done[0]
    for more in done[1:]:
        ended = ended.unionByName(more)
    hit = ended.select("qid", "code", "visited", F.explode("best").alias("b")).select("qid", "code", "visited", F.col("b.far").alias("far"), F.col("b.cid").alias("cid"))
    named = hit.join(points.select("cid", "members"), "cid").select("qid", "code", "visited", "far", F.explode("members").alias("vid"))
    lists = named.groupBy("qid", "code", "visited").agg(F.slice(F.array_sort(F.collect_list(F.struct("far", "vid"))), 1, k + 1).alias("near"))
    # rows of one hot vector ask the same question: the answer goes to each of its shares
    asked = spread_join(asking, lists, ["code", "qid"], hot)
    own = F.slice(F.filter("near", lambda x: x["vid"] != F.col("query_id")), 1, k)
    share = (F.col("visited") / F.lit(float(total))).alias("visited_share")
    return asked.select("query_id", share, F.posexplode(own).alias("rank", "x")).select(
        "query_id", (F.col("rank") + 1).cast("int").alias("rank"), F.col("x.vid").alias("vec_id"), (-F.col("x.far")).alias("score"), "visited_share"
    )
