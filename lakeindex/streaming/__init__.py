"""Indexes of sources that a stream keeps adding to."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql.streaming import StreamingQuery

from lakeindex.api import Indexes
from lakeindex.operators.actions import fragmentation


@dataclass(frozen=True)
class Policy:
    """Note changes after each batch, index them every so many, merge files beyond so many a bucket."""

    incremental_every: int = 5
    files_per_bucket: float = 4.0


def maintain(stream: DataFrame, path: str, indexes: Indexes, names: list[str], checkpoint: str, policy: Policy = Policy(), after: Callable[[int], None] = lambda n: None) -> StreamingQuery:
    """Appends each micro-batch to ``path`` as Parquet and keeps indexes up by the policy.

    A batch is written to a folder of its own number, so a batch that is run again overwrites itself.
    """

    def batch(df: DataFrame, n: int) -> None:
        df.write.mode("overwrite").parquet(f"{path}/batch={n:08d}")
        for name in names:
            indexes.refresh(name, "incremental" if (n + 1) % policy.incremental_every == 0 else "quick")
            if fragmentation(indexes.entry(name))["files_per_bucket"] > policy.files_per_bucket:
                indexes.optimize(name, "quick")
        after(n)

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
