"""Acceleration levels of the sampler with their counters.

a: plain scans; b: with the reuse rule; c: with page hulls; d: with page boxes.
All levels pick the same points.

The farthest point of a part of a page is a vertex of its hull, so parts are brought
down to their hulls and counts in parallel, and the levels count from these what each
would touch: a plain scan costs all points of a part, a page hull its vertices.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import geometry
from ..operators import buckets, refine
from . import hull_index

LEVELS = {"a": (False, False, False), "b": (True, False, False), "c": (True, True, False), "d": (True, True, True)}
COUNTERS_DDL = (
    "series_id string, level string, passes int, routine_calls bigint, reused bigint, pages_loaded bigint, pages_distinct bigint, "
    "pages_skipped bigint, boxes_tested bigint, points_traversed bigint, vertices_visited bigint"
)


def _search(counts: dict, use_hull: bool, use_box: bool, order: str):
    """Search of one bucket through its pages, counting what it touches."""

    def run(b: refine.Bucket, l, r):  # noqa: E741
        best, at, cost = -1.0, 0, 0
        pages = b.pages
        bounds = [geometry.box_upper_bound(p["box"], l, r) for p in pages] if use_box else []
        if use_box:
            counts["boxes_tested"] += len(pages)
            counts["points_traversed"] += 4 * len(pages)
        ranks = np.argsort([-x for x in bounds], kind="stable") if use_box and order == "bound" else range(len(pages))
        for i in ranks:
            p = pages[i]
            # equal distances go to the earlier point, so an equal bound may skip later pages only
            if use_box and best >= 0 and (bounds[i] < best or (bounds[i] == best and p["first"] > at)):
                counts["pages_skipped"] += 1
                continue
            counts["pages_loaded"] += 1
            counts["seen"].add((b.number, int(i)))
            idx = p["at"]
            d, j, visited = geometry.farthest(b.u[idx], b.v[idx], l, r, "hull_scan")
            if not (use_hull and p["whole"]):
                visited = p["n"]
            cost += visited
            if use_hull and p["whole"]:
                counts["vertices_visited"] += visited
            counts["points_traversed"] += visited
            j = int(idx[j])
            if d > best or (d == best and j < at):
                best, at = d, j
        return at, cost

    return run


#: Points that one call of the kernel for parts takes.
GROUP = 8192
_PART_DDL = "series_id string, bucket int, page_id bigint, whole boolean, t0 bigint, n bigint, sum_t bigint, sum_v double, t array<bigint>, v array<double>"


def parts(df: DataFrame, m: int, c: int = 128, edge: str = "right", scale: float | None = None, pages: DataFrame | None = None) -> DataFrame:
    """One row per page and bucket: hull, count and sums, times of the sums from the part's first.

    ``pages``: the pages of ``df`` where they are stored already.
    """
    pages = hull_index.cut_pages(df, c) if pages is None else pages
    st = buckets.stats(df).select("series_id", "t0", "tn")
    group = F.call_function("div", F.col("page_id"), F.lit(max(1, GROUP // c)).cast("long"))
    rows = pages.join(st, "series_id").select("series_id", "page_id", "t", "v", "t0", buckets.number(F.col("t"), F.col("t0"), F.col("tn"), m, edge).alias("bucket"), group.alias("grp"))

    def kernel(key, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["page_id", "t", "v"])
        page, t, v, bucket = (pdf[x].to_numpy() for x in ("page_id", "t", "v", "bucket"))
        turn = np.r_[True, page[1:] != page[:-1]]
        starts = np.flatnonzero(turn | np.r_[True, bucket[1:] != bucket[:-1]])
        whole = np.bincount(np.cumsum(turn)[starts] - 1)[np.cumsum(turn)[starts] - 1] == 1
        out = []
        for a, b, one in zip(starts, np.r_[starts[1:], len(t)], whole):
            u, x = t[a:b] - t[a], v[a:b]
            keep = geometry.hull(u.astype(float), x)
            total = np.rint(x * scale).sum() if scale else x.sum()
            out.append((key[0], bucket[a], page[a], one, pdf["t0"].iloc[0], b - a, u.sum(), total, t[a:b][keep].tolist(), x[keep].tolist()))
        return pd.DataFrame(out, columns=[x.split()[0] for x in _PART_DDL.split(", ")])

    return rows.groupBy("series_id", "grp").applyInPandas(kernel, _PART_DDL)


def _gather(pdf: pd.DataFrame, scale: float | None) -> list[refine.Bucket]:
    """Buckets with their pages from the rows of ``parts`` of one series."""
    out = []
    for number, rows in pdf.sort_values(["bucket", "page_id"]).groupby("bucket", sort=True):
        t0 = int(rows["t0"].iloc[0])
        t, v = np.concatenate(rows["t"].to_list()).astype(np.int64), np.concatenate(rows["v"].to_list()).astype(float)
        n = int(rows["n"].sum())
        total = sum(int(s) + int(k) * (int(x[0]) - t0) for s, k, x in zip(rows["sum_t"], rows["n"], rows["t"]))
        b = refine.Bucket(int(number), t, (t - t0).astype(float), v, (float(total) / n, float(rows["sum_v"].sum() / (scale or 1) / n)))
        first = 0
        for k, one, x, y in zip(rows["n"], rows["whole"], rows["t"], rows["v"]):
            idx = np.arange(first, first + len(x))
            b.pages.append({"at": idx, "n": int(k), "whole": bool(one), "first": first, "box": (b.u[first], b.u[idx[-1]], min(y), max(y))})
            first += len(x)
        out.append(b)
    return out


def run(
    df: DataFrame, m: int, level: str, k: int = 4, c: int = 128, edge: str = "right", scale: float | None = None, order: str = "bound", picks: bool = False,
    ready: DataFrame | None = None,
) -> DataFrame:
    """COUNTERS rows (or SAMPLE rows with ``picks``) of one level.

    ``ready``: the rows of ``parts`` where they are stored already.  The task of a series
    holds the hulls of its pages' parts, not its points.
    """
    reuse, use_hull, use_box = LEVELS[level]

    def kernel(key, pdf: pd.DataFrame) -> pd.DataFrame:
        found = _gather(pdf, scale)
        counts = {n: 0 for n in ("pages_loaded", "pages_skipped", "boxes_tested", "points_traversed", "vertices_visited")} | {"seen": set()}
        done = refine.run_passes(found, k, reuse, search=_search(counts, use_hull, use_box, order))
        if picks:
            return refine._emit(key[0], found, done.picks)
        return pd.DataFrame([{
            "series_id": key[0], "level": level, "passes": len(done.passes), "routine_calls": done.calls, "reused": done.reused,
            "pages_loaded": counts["pages_loaded"], "pages_distinct": len(counts["seen"]), "pages_skipped": counts["pages_skipped"],
            "boxes_tested": counts["boxes_tested"], "points_traversed": counts["points_traversed"], "vertices_visited": counts["vertices_visited"],
        }])

    rows = parts(df, m, c, edge, scale) if ready is None else ready
    return rows.groupBy("series_id").applyInPandas(kernel, refine.SAMPLE_DDL if picks else COUNTERS_DDL)
