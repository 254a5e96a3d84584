"""A minimal versioned table: data files, and a commit log that says which came and went with each version."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession

from lakeindex.errors import ConcurrentOpAborted
from lakeindex.oplog.store import HadoopStore
from lakeindex.sources.files import Source, resolve, tidy


class VersionedLake:
    """``<path>/data`` holds Parquet files, ``<path>/_versions/<n>`` a JSON object with ``add`` and ``remove``."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path, self.store = spark, tidy(path), HadoopStore(spark)

    def latest(self) -> int:
        names = [int(x) for x in self.store.names(f"{self.path}/_versions") if x.isdigit()]
        return max(names, default=0)

    def commit(self, add: list[str], remove: list[str] = []) -> int:  # noqa: B006
        """A new version; whoever commits the same number second is aborted."""
        n = self.latest() + 1
        if not self.store.put_if_absent(f"{self.path}/_versions/{n:010d}", json.dumps({"add": [tidy(x) for x in add], "remove": [tidy(x) for x in remove]})):
            raise ConcurrentOpAborted(f"version {n} is taken")
        return n

    def append(self, df: DataFrame, remove: list[str] = []) -> int:  # noqa: B006
        """Writes rows as new files and commits them."""
        folder = f"{self.path}/data/{self.latest() + 1:06d}"
        df.write.mode("append").parquet(folder)
        return self.commit([f"{folder}/{x}" for x in self.store.names(folder) if x.endswith(".parquet")], remove)

    def changes(self, n: int) -> tuple[list[str], list[str]]:
        d = json.loads(self.store.read(f"{self.path}/_versions/{n:010d}"))
        return d["add"], d["remove"]

    def files(self, version: int | None = None) -> list[str]:
        """The files of a version, by replaying the log; the folder is never listed."""
        live: dict[str, None] = {}
        for n in range(1, (version or self.latest()) + 1):
            add, remove = self.changes(n)
            live |= dict.fromkeys(add)
            for x in remove:
                live.pop(x, None)
        return list(live)

    def delta(self, a: int, b: int) -> tuple[list[str], list[str]]:
        """(added, removed) files on the way from version ``a`` to ``b``; ``b`` may be the earlier one."""
        one, two = set(self.files(a)), set(self.files(b))
        return sorted(two - one), sorted(one - two)

    def read(self, version: int | None = None) -> DataFrame:
        return self.spark.read.parquet(*self.files(version))

    def source(self, version: int | None = None) -> Source:
        return resolve(self.read(version))
