"""Answering a sampling query from a page index where a fresh one is known."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from ..operators import refine
from . import hull_index


def source_files(df: DataFrame) -> tuple | None:
    """Path, length and time of change of every file behind ``df``; None if it reads anything else or one is gone."""
    spark = df.sparkSession
    conf = spark._jsc.hadoopConfiguration()
    out = []
    for name in sorted(df.inputFiles()):
        path = spark._jvm.org.apache.hadoop.fs.Path(name)
        system = path.getFileSystem(conf)
        if not system.exists(path):
            return None
        status = system.getFileStatus(path)
        out.append((name, status.getLen(), status.getModificationTime()))
    return tuple(out) or None


@dataclass
class IndexCatalog:
    """Known indexes by name, each with the plan and the files of its source.

    An index answers for a frame only if that frame has the same analysed plan, so
    that no filter or other step came in between, over the same files, unchanged
    since.  A time range is asked for by the option ``t_range``, not by a filter.
    """

    known: dict = field(default_factory=dict)

    def register(self, name: str, source: DataFrame, built: hull_index.HullIndex) -> None:
        self.known[name] = (source, source_files(source), built)

    def fresh(self, name: str, df: DataFrame) -> hull_index.HullIndex | None:
        held = self.known.get(name)
        if held is None or held[1] is None or not df.sameSemantics(held[0]):
            return None
        return held[2] if source_files(df) == held[1] else None

    def sample(self, name: str, df: DataFrame, m: int, k: int = 4, **options) -> DataFrame:
        """The iterative sample, from the index if it is fresh and the options allow, else from the points."""
        built = self.fresh(name, df) if not set(options) - {"scale", "edge", "t_range"} else None
        if built is not None and options.get("scale") == built.scale:
            return hull_index.query(built, m, k, options.get("edge", "right"), options.get("t_range"))
        return refine.iterative_triangle(df, m, k=k, **options)
