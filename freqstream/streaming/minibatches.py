"""Methods under Structured Streaming: a micro-batch is a minibatch, state is a versioned table.

Version v of a method's state lies in ``root/v=<batch id>`` with its counters beside it; a batch id that is
already committed is not applied again, so a replay after a failure changes nothing.  What a batch writes on its
way is deleted with it.  Windows count items, so late rows are simply the newest ones.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import frequencies, segments
from ..plans import ordinal
from ..session import discard, materialize, scope

_META = "batch_id long, length long"


class VersionedState:
    """The committed versions of one state table; ``keep`` of them stay, the older ones are deleted.

    A replay needs the version before the batch that is replayed, so two are the least.
    """

    def __init__(self, spark: SparkSession, root: str, keep: int = 2):
        self.spark, self.root, self.keep = spark, root.rstrip("/"), max(2, keep)

    def _exists(self, path: str) -> bool:
        p = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(p)

    def versions(self) -> list[int]:
        """Committed batch ids, ascending."""
        p = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.root)
        fs = p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        if not fs.exists(p):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(p)]
        return sorted(int(n[2:]) for n in names if n.startswith("v=") and self._exists(f"{self.root}/{n}/meta/_SUCCESS"))

    def read(self, version: int) -> tuple[DataFrame, int]:
        length = self.spark.read.schema(_META).parquet(f"{self.root}/v={version}/meta").first()["length"]
        return self.spark.read.parquet(f"{self.root}/v={version}/state"), length

    def commit(self, version: int, state: DataFrame, length: int) -> None:
        """State first, then the meta row whose success marks the commit."""
        state.write.mode("overwrite").parquet(f"{self.root}/v={version}/state")
        self.spark.createDataFrame([(version, length)], _META).coalesce(1).write.mode("overwrite").parquet(f"{self.root}/v={version}/meta")
        for old in [v for v in self.versions() if v < version][: -(self.keep - 1)]:
            discard(self.spark, f"{self.root}/v={old}")


def frequency_updater(spark: SparkSession, root: str, eps, item: str = "item") -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function that keeps whole-stream frequencies."""
    store = VersionedState(spark, root)

    def update(batch: DataFrame, batch_id: int) -> None:
        done = store.versions()
        if done and batch_id <= done[-1]:
            return
        state, m = store.read(done[-1]) if done else (None, 0)
        with scope(spark):
            # Read the minibatch once; its length is the histogram's sum.
            hist, _ = materialize(segments.histogram(batch, item), "histogram")
            mu = hist.agg(F.coalesce(F.sum("freq"), F.lit(0))).first()[0]
            store.commit(batch_id, frequencies.augment(state, hist, frequencies.summary_size(eps)), m + mu)

    return update


def sliding_updater(spark: SparkSession, root: str, eps, n: int, order_by: list[str], item: str = "item") -> Callable[[DataFrame, int], None]:
    """A ``foreachBatch`` function that keeps windowed frequencies by the work-efficient version."""
    store = VersionedState(spark, root)

    def update(batch: DataFrame, batch_id: int) -> None:
        done = store.versions()
        if done and batch_id <= done[-1]:
            return
        method = frequencies.SlidingEfficient(spark, eps, n, batch.schema[item].dataType.simpleString())
        if done:
            method.state, method.t = store.read(done[-1])
        with scope(spark):
            # Positions are written as they are assigned, so the minibatch itself is read once.
            named = list(dict.fromkeys([*order_by, item]))
            placed = ordinal.assign(batch.select(*named).withColumn("item", F.col(item)), order_by, start=method.t)
            method.process(placed, ordinal.length(placed) - method.t if placed.limit(1).count() else 0)
            if method.state is not None:
                store.commit(batch_id, method.state, method.t)

    return update


def run(stream: DataFrame, update: Callable[[DataFrame, int], None], checkpoint: str) -> None:
    """Work through everything that the source holds now, a minibatch at a time."""
    query = stream.writeStream.foreachBatch(update).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()


def event_time_counts(stream: DataFrame, time: str, late: str, size: str, by: list[str], slide: str | None = None, gap: str | None = None) -> DataFrame:
    """Counts over event-time windows: tumbling, sliding (``slide``) or session (``gap``).

    On a stream, rows later than ``late`` are dropped by the watermark, unlike with windows that count items.
    """
    marked = stream.withWatermark(time, late) if stream.isStreaming else stream
    frame = F.session_window(time, gap) if gap else F.window(time, size, slide or size)
    return marked.groupBy(frame.alias("frame"), *by).agg(F.count(F.lit(1)).alias("n"))


def distinct_in_watermark(stream: DataFrame, time: str, late: str, keys: list[str]) -> DataFrame:
    return stream.withWatermark(time, late).dropDuplicatesWithinWatermark(keys)
