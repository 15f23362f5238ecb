"""The iterative triangle sampler and its one-pass special case.

A map-side pass keeps only hull vertices of each bucket's part of a partition,
with counts and sums for the average start; the parts of a bucket are merged in
parallel; all passes run inside one task on at most m hulls.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import geometry
from . import buckets

SAMPLE_DDL = "series_id string, bucket int, t bigint, v double"
TRACE_DDL = "series_id string, pass int, changed int, recomputed int, reused int, area double, status string"
#: Buckets whose hulls a task holds before it hands them on.
KEYS = 100_000
_PART_DDL = (
    "series_id string, bucket int, t0 bigint, t array<bigint>, v array<double>, n bigint, sum_u bigint, sum_v double, sum_scaled bigint"
)


def _partial(scale: float | None, use_hull: bool):
    """Hull vertices and sums of each (series, bucket) in a partition.

    Rows come in any order; a key's vertices are hulled again when they double.
    """

    def reduce(t, v):
        order = np.lexsort((v, t))
        t, v = t[order], v[order]
        if len(t) > 2 and use_hull:
            keep = geometry.hull((t - t[0]).astype(float), v)
            t, v = t[keep], v[keep]
        return t, v

    def run(batches):
        held: dict[tuple, list] = {}
        for batch in batches:
            pdf = batch.to_pandas()
            for key, part in pdf.groupby(["series_id", "bucket"], sort=False):
                t, v = part["t"].to_numpy(), part["v"].to_numpy()
                t0 = int(part["t0"].iloc[0])
                sums = [len(t), int((t - t0).sum()), float(v.sum()), int(np.rint(v * scale).sum()) if scale else 0]
                ht, hv = reduce(t, v)
                old = held.get(key)
                if old is None:
                    held[key] = [t0, [ht], [hv], sums, len(ht), len(ht)]
                    continue
                old[1].append(ht)
                old[2].append(hv)
                old[3] = [a + b for a, b in zip(old[3], sums)]
                old[4] += len(ht)
                if old[4] > 2 * max(old[5], 64):
                    ht, hv = reduce(np.concatenate(old[1]), np.concatenate(old[2]))
                    old[1], old[2], old[4], old[5] = [ht], [hv], len(ht), len(ht)
            if len(held) > KEYS:
                yield from emit(held)
                held = {}
        yield from emit(held)

    def emit(held):
        keys = list(held)
        for at in range(0, len(keys), 4096):
            rows = []
            for key in keys[at : at + 4096]:
                t0, ts, vs, sums, *_ = held[key]
                t, v = reduce(np.concatenate(ts), np.concatenate(vs))
                rows.append((key[0], int(key[1]), t0, t.tolist(), v.tolist(), *sums))
            yield _part_batch(rows)

    return run


def _part_batch(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.string(), pa.int32(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.float64()), pa.int64(), pa.int64(), pa.float64(), pa.int64()]
    names = ["series_id", "bucket", "t0", "t", "v", "n", "sum_u", "sum_v", "sum_scaled"]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names=names)


def _inner_boxes(ts: list[np.ndarray], vs: list[np.ndarray], t0: int) -> np.ndarray:
    """Which parts of a bucket have a box strictly inside the hull of all parts' extremes."""
    pts = sorted({(int(t[i]), float(v[i])) for t, v in zip(ts, vs) for i in (0, -1, int(v.argmax()), int(v.argmin()))})
    u, v = np.array([p[0] - t0 for p in pts], float), np.array([p[1] for p in pts])
    if len(u) < 3 or not (np.diff(u) > 0).all():
        return np.zeros(len(ts), bool)
    low, up = geometry.chains(u, v)
    inside = np.ones(len(ts), bool)
    for x in (np.array([t.min() for t in ts]), np.array([t.max() for t in ts])):
        for y in (np.array([w.min() for w in vs]), np.array([w.max() for w in vs])):
            inside &= geometry.inside_hull((x - t0).astype(float), y, u[low], v[low], u[up], v[up])
    return inside


def _merge(skip: bool):
    """Kernel over rows sorted by (series, bucket): one row each, the hull of all its parts' hulls."""

    def close(rows: list[tuple]) -> tuple:
        if len(rows) == 1:
            return rows[0]
        ts, vs = [np.asarray(r[3], np.int64) for r in rows], [np.asarray(r[4], float) for r in rows]
        if skip and len(rows) > 3:
            inner = _inner_boxes(ts, vs, rows[0][2])
            ts, vs = [t for t, x in zip(ts, inner) if not x], [v for v, x in zip(vs, inner) if not x]
        t, v = np.concatenate(ts), np.concatenate(vs)
        order = np.lexsort((v, t))
        t, v = t[order], v[order]
        if len(t) > 2:
            keep = geometry.hull((t - t[0]).astype(float), v)
            t, v = t[keep], v[keep]
        return (*rows[0][:3], t.tolist(), v.tolist(), *[sum(r[i] for r in rows) for i in range(5, 9)])

    def run(batches):
        held, done = [], []
        for batch in batches:
            for row in zip(*[c.to_pylist() for c in batch.columns]):
                if held and held[0][:2] != row[:2]:
                    done.append(close(held))
                    held = []
                    if len(done) >= 4096:
                        yield _part_batch(done)
                        done = []
                held.append(row)
        if held:
            done.append(close(held))
        if done:
            yield _part_batch(done)

    return run


def merged(parts: DataFrame, scale: float | None = None, skip_dominated: bool = True) -> DataFrame:
    """One row per (series, bucket) from the rows of all partitions.

    Buckets are merged in parallel, so the task of a series receives m hulls
    however many partitions its points came from.
    """
    keys = ["series_id", "bucket"]
    columns = ["series_id", "bucket", "t0", "t", "v", "n", "sum_u", "sum_v", "sum_scaled"]
    return parts.select(*columns).repartition(*keys).sortWithinPartitions(*keys, "t0", "n", "sum_u").mapInArrow(_merge(skip_dominated), _PART_DDL)


def one_part(df: DataFrame) -> bool:
    """Whether all rows are known to come from one partition; nothing is run, where that would be needed the answer is no."""
    plan = df._jdf.queryExecution().executedPlan()
    text = plan.toString()
    return "Exchange" not in text and "AdaptiveSparkPlan" not in text and plan.execute().getNumPartitions() == 1


def partial_candidates(bucketed: DataFrame, scale: float | None = None, use_hull: bool = True) -> DataFrame:
    """One row per (series, bucket, partition): hull vertices, count and sums."""
    cols = bucketed.select("series_id", "bucket", "t", "v", "t0")
    return cols.mapInArrow(_partial(scale, use_hull), _PART_DDL)


@dataclass
class Bucket:
    """Candidates of one bucket: arrays by time, in pages where there are any."""

    number: int
    t: np.ndarray
    u: np.ndarray
    v: np.ndarray
    start: tuple[float, float]
    pages: list = field(default_factory=list)
    chains: tuple | None = None


@dataclass
class Outcome:
    picks: list[int]  # index into each bucket's arrays
    status: str
    passes: list[dict]
    visited: int = 0
    calls: int = 0
    reused: int = 0


def total_area(u: np.ndarray, v: np.ndarray) -> float:
    if len(u) < 3:
        return 0.0
    return float(geometry.doubled_area(u[:-2], v[:-2], u[1:-1], v[1:-1], u[2:], v[2:]).sum() / 2)


def run_passes(parts: list[Bucket], k: int, reuse: bool = True, strategy: str = "bisect", keep: str = "last", search=None) -> Outcome:
    """k refinement passes over buckets in time order; first and last are fixed.

    The left neighbour is this pass's pick, the right one the previous pass's.  A
    bucket whose neighbours both kept still is not searched again (never in the
    first pass).  Stops when nothing moved, or when a state of picks returns.
    """
    n = len(parts)
    now = [p.start for p in parts]
    for end in (0, n - 1):
        now[end] = (float(parts[end].u[0]), float(parts[end].v[0]))
    picks = [0] * n
    out = Outcome(picks, "limit", [])
    if n <= 2:
        out.status = "stable"
        return out
    moved_before = [True] * n
    seen: dict[tuple, int] = {}
    states: list[list[int]] = []
    best = (-1.0, list(picks))
    for turn in range(1, k + 1):
        moved = [False] * n
        changed = recomputed = reused = 0
        for i in range(1, n - 1):
            still = turn > 1 and not moved[i - 1] and not (i + 1 < n - 1 and moved_before[i + 1])
            if still and reuse:
                reused += 1
                continue
            recomputed += 1
            b = parts[i]
            if search is not None:
                at, cost = search(b, now[i - 1], now[i + 1])
            elif strategy == "bisect" and len(b.u) > 3:
                if b.chains is None:
                    b.chains = geometry.chains(b.u, b.v)
                _, at, cost = geometry.bisect_chains(b.u, b.v, *b.chains, now[i - 1], now[i + 1])
            else:
                _, at, cost = geometry.farthest(b.u, b.v, now[i - 1], now[i + 1], "scan" if strategy == "bisect" else strategy)
            out.visited += cost
            out.calls += 1
            spot = (float(b.u[at]), float(b.v[at]))
            if spot != now[i]:
                changed += 1
                moved[i] = True
                now[i] = spot
            picks[i] = at
        area = total_area(np.array([p[0] for p in now]), np.array([p[1] for p in now]))
        out.reused += reused
        out.passes.append({"pass": turn, "changed": changed, "recomputed": recomputed, "reused": reused, "area": area})
        if area > best[0]:
            best = (area, list(picks))
        if not changed:
            out.status = "stable"
            break
        states.append(list(picks))
        mark = tuple(picks)
        if mark in seen:  # from here on the states repeat: the k-th one is known
            out.status = "cycle"
            picks = states[seen[mark] - 1 + (k - seen[mark]) % (turn - seen[mark])]
            break
        seen[mark] = turn
        moved_before = moved
    out.picks = best[1] if keep == "best_area" else picks
    return out


def wave_passes(parts: list[Bucket], k: int) -> list[int]:
    """The same k passes as m + 2 k vectorised waves, for very many buckets.

    Cell (pass, bucket) needs only cells of the wave before: bucket + 2 pass - 1.
    """
    n = len(parts)
    if n <= 2:
        return [0] * n
    sizes = np.array([len(p.u) for p in parts])
    first = np.r_[0, np.cumsum(sizes)[:-1]]
    u, v = np.concatenate([p.u for p in parts]), np.concatenate([p.v for p in parts])
    qu = np.empty((k + 1, n))
    qv = np.empty((k + 1, n))
    qu[0], qv[0] = zip(*[p.start for p in parts])
    for end, p in ((0, parts[0]), (n - 1, parts[-1])):
        qu[:, end], qv[:, end] = p.u[0], p.v[0]
    picks = np.zeros(n, np.int64)
    for wave in range(3, n - 2 + 2 * k + 1):
        turn = np.arange(max(1, -(-(wave - n + 2) // 2)), min(k, (wave - 1) // 2) + 1)
        at = wave - 2 * turn
        good = (at >= 1) & (at <= n - 2)
        turn, at = turn[good], at[good]
        if not len(at):
            continue
        size = sizes[at]
        starts = np.r_[0, np.cumsum(size)[:-1]]
        rows = np.repeat(first[at] - starts, size) + np.arange(size.sum())
        spread = lambda x: np.repeat(x, size)
        lu, lv, ru, rv = (spread(x) for x in (qu[turn, at - 1], qv[turn, at - 1], qu[turn - 1, at + 1], qv[turn - 1, at + 1]))
        area = geometry.doubled_area(lu, lv, u[rows], v[rows], ru, rv)
        top = np.maximum.reduceat(area, starts)
        hit = np.flatnonzero(area == spread(top))
        _, one = np.unique(np.repeat(np.arange(len(at)), size)[hit], return_index=True)
        chosen = rows[hit[one]]
        qu[turn, at], qv[turn, at] = u[chosen], v[chosen]
        final = turn == k
        picks[at[final]] = chosen[final] - first[at[final]]
    return picks.tolist()


def gather(pdf: pd.DataFrame, init: str, seed: int, scale: float | None) -> list[Bucket]:
    """Merge the partial rows of one series into buckets, hulls of hulls."""
    parts = []
    for number, rows in pdf.groupby("bucket", sort=True):
        t = np.concatenate([np.asarray(x, dtype=np.int64) for x in rows["t"]])
        v = np.concatenate([np.asarray(x, dtype=float) for x in rows["v"]])
        order = np.lexsort((v, t))
        t, v = t[order], v[order]
        t0 = int(rows["t0"].iloc[0])
        u = (t - t0).astype(float)
        if len(u) > 2 and init != "raw":
            keep = geometry.hull(u, v)
            t, u, v = t[keep], u[keep], v[keep]
        n = int(rows["n"].sum())
        value = rows["sum_scaled"].sum() / scale / n if scale else rows["sum_v"].sum() / n
        parts.append(Bucket(int(number), t, u, v, (rows["sum_u"].sum() / n, float(value))))
    return parts


def _emit(name: str, parts: list[Bucket], picks: list[int]) -> pd.DataFrame:
    return pd.DataFrame({
        "series_id": [name] * len(parts), "bucket": np.array([p.number for p in parts], dtype=np.int32),
        "t": np.array([int(p.t[i]) for p, i in zip(parts, picks)], dtype=np.int64), "v": np.array([float(p.v[i]) for p, i in zip(parts, picks)]),
    })


def _starts_random(bucketed: DataFrame, seed: int) -> DataFrame:
    """A member of each bucket picked by a hash of its time: stable under retries."""
    mark = F.pmod(F.pmod(F.col("t") - F.col("t0"), F.lit(2_147_483_647)) * 1_103_515 + seed * 12_345, F.lit(2_147_483_647))
    return bucketed.groupBy("series_id", "bucket").agg(F.min_by(F.struct("t", "v"), F.struct(mark, F.col("t"))).alias("start"))


def iterative_triangle(
    df: DataFrame, m: int, k: int = 4, init: str = "avg", edge: str = "right", seed: int = 1, prune: str = "reuse,hull",
    keep: str = "last", scale: float | None = None, t_range: tuple[int, int] | None = None, trace: bool = False, strategy: str = "bisect",
    waves: bool = False, interval: tuple[int, int, int] | None = None,
) -> DataFrame:
    """SAMPLE rows (series_id, bucket, t, v), or TRACE rows with ``trace=True``.

    ``scale``: values are whole numbers after multiplication by it, so averages
    are exact and do not depend on the order of rows.  At most one point per
    bucket, first and last point always kept; series of one or two points return
    themselves.  ``waves`` runs the passes as vectorised waves, which pays for very
    many buckets; it searches every bucket in every pass.  ``interval`` (start, end,
    width) takes [start, end) by fixed intervals in place of m buckets.
    """
    if waves and (keep != "last" or trace):
        raise ValueError("waves know the last pass only")
    if init not in ("avg", "random"):
        raise ValueError(f"init={init!r}")
    if k < 1:
        raise ValueError("k must be 1 or more")
    bucketed = buckets.assign(df, m, edge, t_range, interval)
    parts = partial_candidates(bucketed, scale, "hull" in prune)
    # rows of one partition already have one hull a bucket
    if "hull" in prune and not one_part(df):
        parts = merged(parts, scale, skip_dominated=False)
    reuse = "reuse" in prune
    if init == "random":
        start = _starts_random(bucketed, seed)
        parts = parts.join(start, ["series_id", "bucket"]).select(*parts.columns, F.col("start.t").alias("start_t"), F.col("start.v").alias("start_v"))

    def kernel(key, pdf: pd.DataFrame) -> pd.DataFrame:
        name = key[0]
        rows = gather(pdf, init, seed, scale)
        if init == "random":
            t0 = int(pdf["t0"].iloc[0])
            first = pdf.groupby("bucket").first()
            for b in rows:
                b.start = (float(first["start_t"][b.number] - t0), float(first["start_v"][b.number]))
        if waves:
            return _emit(name, rows, wave_passes(rows, k))
        done = run_passes(rows, k, reuse, strategy, keep)
        if not trace:
            return _emit(name, rows, done.picks)
        out = pd.DataFrame(done.passes, columns=["pass", "changed", "recomputed", "reused", "area"])
        return out.assign(series_id=name, status=done.status)[["series_id", "pass", "changed", "recomputed", "reused", "area", "status"]]

    return parts.groupBy("series_id").applyInPandas(kernel, TRACE_DDL if trace else SAMPLE_DDL)


def one_pass_triangle(df: DataFrame, m: int, **options) -> DataFrame:
    """Average start and a single pass."""
    return iterative_triangle(df, m, k=1, **options)


def trace(df: DataFrame, m: int, k: int = 12, **options) -> DataFrame:
    """Per pass: buckets changed, searched again, reused, and total area."""
    return iterative_triangle(df, m, k=k, trace=True, **options)
