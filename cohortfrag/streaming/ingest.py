"""Incremental load: micro-batches of new rows go to the fragments of their terms, new terms extend the clustering.

A batch overwrites the part that its id names, so a batch that is run again after a failure leaves the same rows.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators import clustering, fragments
from ..sources import materialize


def fragment_stream(stream: DataFrame, assignment: DataFrame, attribute: str = "term") -> DataFrame:
    """A stream with the fragment of each row: the assignment is the static side, broadcast behind a count check."""
    key = assignment.select(F.col("term").alias("_term"), "cluster_id")
    if key.count() <= fragments.BROADCAST_TERMS:
        key = F.broadcast(key)
    return stream.join(key, F.col(attribute) == F.col("_term"), "left").select(*stream.columns, F.coalesce("cluster_id", F.lit(fragments.CATCH_ALL)).alias("fragment_id"))


class ClusterState:
    """The current assignment and positions; batches with unknown terms add to them.

    Each state is written under ``path`` by the id of the batch that made it. A driver that starts again takes the last one, and a batch
    that runs again starts from the state before it, so its terms get the clusters that they got the first time.
    """

    def __init__(self, assignment: DataFrame, positions: DataFrame, alpha: float, path: str):
        self.spark, self.alpha, self.path = assignment.sparkSession, alpha, path
        self.schemas = {"assignment": assignment.schema, "positions": positions.select("term", "tree_number").schema}
        if not self._versions():
            self._put(-1, assignment, positions.select("term", "tree_number"))

    def _versions(self) -> list[int]:
        """Batches whose state is whole, in order: the positions are written last."""
        root = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/positions/batch=*/_SUCCESS")
        found = root.getFileSystem(self.spark._jsc.hadoopConfiguration()).globStatus(root) or []
        return sorted(int(f.getPath().getParent().getName().split("=")[1]) for f in found)

    def _put(self, batch: int, assignment: DataFrame, positions: DataFrame) -> None:
        for name, df in (("assignment", assignment), ("positions", positions)):
            df.write.mode("overwrite").parquet(f"{self.path}/{name}/batch={batch}")

    def _get(self, name: str, before: int | None = None) -> DataFrame:
        last = max(v for v in self._versions() if before is None or v < before)
        return self.spark.read.schema(self.schemas[name]).parquet(f"{self.path}/{name}/batch={last}")

    @property
    def assignment(self) -> DataFrame:
        return self._get("assignment")

    @property
    def positions(self) -> DataFrame:
        return self._get("positions")

    def absorb(self, rows: DataFrame, batch: int) -> DataFrame:
        """The assignment with the terms of a batch."""
        assignment, positions = self._get("assignment", batch), self._get("positions", batch)
        new = rows.select("term", "tree_number").where("term is not null and tree_number is not null").distinct().join(assignment, "term", "left_anti")
        new = materialize(new, "new-terms")
        if new.isEmpty():
            return assignment
        self._put(batch, clustering.insert_terms(assignment, positions, new, self.alpha), positions.unionByName(new).distinct())
        return self._get("assignment", batch + 1)


def ingest(stream: DataFrame, state: ClusterState, path: str, checkpoint: str, *, transform: Callable[[DataFrame], DataFrame] = lambda x: x) -> StreamingQuery:
    """Write the stream's rows (term, tree_number, …) under their fragments; ends when all input there is has been read."""

    def put(batch: DataFrame, batch_id: int) -> None:
        rows = materialize(transform(batch), "batch")
        placed = fragments.primary(rows, "term", state.absorb(rows, batch_id)).withColumn("batch", F.lit(batch_id))
        placed.write.partitionBy("batch", "fragment_id").mode("overwrite").option("partitionOverwriteMode", "dynamic").parquet(path)

    return stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def counts_by_fragment(stream: DataFrame, time: str, window: str, late: str, slide: str | None = None) -> DataFrame:
    """Rows by window and fragment; rows later than the watermark are dropped by the engine."""
    w = F.window(time, window, slide) if slide else F.window(time, window)
    return stream.withWatermark(time, late).groupBy(w.alias("w"), "fragment_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("begin"), "fragment_id", "n")


def late_rows(batch: DataFrame, time: str, seen_until: str, late: str) -> DataFrame:
    """Rows of a batch that a watermark of ``late`` behind ``seen_until`` would drop: to count them on the side."""
    return batch.where(F.col(time).cast("timestamp") < F.to_timestamp(F.lit(seen_until)) - F.expr(f"interval {late}"))


def replay_windows(rows: DataFrame, time: str, window: str) -> DataFrame:
    """What a stream over the same rows without late ones counts, as a batch."""
    return rows.groupBy(F.window(time, window).alias("w"), "fragment_id").agg(F.count("*").alias("n")).select(F.col("w.start").alias("begin"), "fragment_id", "n")
