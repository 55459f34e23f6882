"""A store of time levels: one Parquet folder for each committed level, old ones retired."""

from __future__ import annotations

import atexit
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class LevelStore:
    """Committed strips of a run. A folder counts once its success file is written, so a block may be run again.

    A folder is named after the newest level it has; its columns p0, p1, ...
    are that level and those before, up to four. The newest ``keep`` folders
    stay, and older ones that have some of the newest four levels; the others
    are deleted after a commit.
    """

    def __init__(self, spark: SparkSession, folder: str | None = None, keep: int = 2):
        base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.sql.warehouse.dir")
        self.spark, self.keep, self.level = spark, keep, 0
        self.folder = folder or f"{base.rstrip('/')}/levels-{uuid.uuid4().hex[:12]}"
        if folder is None:  # nobody can name it later
            atexit.register(self._forget)

    def _forget(self) -> None:
        try:
            self.drop()
        except Exception:  # the session has ended before
            pass

    def _fs(self, path: str):
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def path(self, level: int) -> str:
        return f"{self.folder}/level={level}"

    def committed(self) -> list[int]:
        fs, p = self._fs(self.folder)
        if not fs.exists(p):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(p)]
        done = [int(n.split("=")[1]) for n in names if n.startswith("level=")]
        return sorted(n for n in done if fs.exists(self._fs(f"{self.path(n)}/_SUCCESS")[1]))

    def resume(self, first: DataFrame) -> DataFrame:
        """The newest committed levels (see newest()), or ``first`` where there are none."""
        done = self.committed()
        self.level = done[-1] if done else 0
        return self.newest(first) if done else first

    def read(self, level: int) -> DataFrame:
        return self.spark.read.parquet(self.path(level))

    def _pieces(self) -> list[tuple[int, DataFrame, int]]:
        """(level, strips, levels) of the folders that have some of the newest four levels, newest first."""
        out, have = [], 0
        for n in reversed(self.committed()):
            strips = self.read(n)
            out.append((n, strips, len(strips.columns) - 2))
            have = self.level - n + out[-1][2]
            if have >= 4:
                break
        return out

    def complete(self) -> bool:
        """Whether the newest folder has four levels (or there is none yet)."""
        return all(n == 4 for _, _, n in self._pieces()[:1])

    def newest(self, first: DataFrame) -> DataFrame:
        """(y, xc, p0..p3) rows with the newest four levels; where a folder has fewer, a strip's levels stand in several rows.

        ``first`` are the strips before the first step, for levels that no folder has yet.
        """
        names, rows = ("p0", "p1", "p2", "p3"), None
        pieces = self._pieces()
        if not pieces or self.level - pieces[-1][0] + pieces[-1][2] < 4:
            pieces.append((0, first, 4))
        for level, strips, n in pieces:
            off = self.level - level
            part = strips.select("y", "xc", *[(strips[names[i - off]] if 0 <= i - off < n else F.lit(None).cast("binary")).alias(p) for i, p in enumerate(names)])
            rows = part if rows is None else rows.unionByName(part)
        return rows

    def commit(self, strips: DataFrame, level: int) -> DataFrame:
        strips.write.mode("overwrite").parquet(self.path(level))
        self.level = level
        needed = {n for n, _, _ in self._pieces()} | set(self.committed()[-self.keep :])
        for old in set(self.committed()) - needed:
            fs, p = self._fs(self.path(old))
            fs.delete(p, True)
        return self.read(level)

    def drop(self) -> None:
        fs, p = self._fs(self.folder)
        fs.delete(p, True)
