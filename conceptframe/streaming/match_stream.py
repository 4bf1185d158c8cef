"""Matching over streams of rows, and upkeep from streams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import broadcast_if_small, materialize
from conceptframe.model import Ontology
from conceptframe.operators.match import related


def match_stream(stream: DataFrame, col: str, rel: str, term2: str, ont: Ontology) -> DataFrame:
    """Rows of a stream whose term is related, with the distance; stateless, the static side is small."""
    hits = related(ont, rel, term2).select(F.col("term").alias("__t"), "distance")
    return stream.join(broadcast_if_small(materialize(hits, "hits"), 1_000_000), stream[col] == F.col("__t")).drop("__t")


def windowed_counts(matched: DataFrame, ts: str = "ts", width: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Matches per window; rows later than the watermark are dropped in append mode."""
    return matched.withWatermark(ts, late).groupBy(F.window(ts, width, slide) if slide else F.window(ts, width)).agg(F.count("*").alias("n"))


def session_counts(matched: DataFrame, key: str, ts: str = "ts", gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return matched.withWatermark(ts, late).groupBy(F.session_window(ts, gap), key).agg(F.count("*").alias("n"))


def deduplicated(stream: DataFrame, key: str, ts: str = "ts", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark([key])


def nearest_per_key(matched: DataFrame, key: str) -> DataFrame:
    """The least distance seen so far for each key; complete mode."""
    return matched.groupBy(key).agg(F.min("distance").alias("distance"))


def paired(left: DataFrame, right: DataFrame, key: str, ts: str = "ts", within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Interval join of two matched streams on a key."""
    a, b = left.withWatermark(ts, late).alias("a"), right.withWatermark(ts, late).alias("b")
    near = F.expr(f"a.{key} = b.{key} and b.{ts} between a.{ts} and a.{ts} + interval {within}")
    return a.join(b, near).select(F.col(f"a.{key}").alias(key), F.col(f"a.{ts}").alias("first_ts"), F.col(f"b.{ts}").alias("second_ts"))


def _once(spark, folder: str, batch_id: int, work) -> None:
    """Do a batch's work unless a marker in the folder says that it is done: a restarted query replays its
    last batch. Work that was cut off before the marker is done again, so it must bear that."""
    marker = spark._jvm.org.apache.hadoop.fs.Path(f"{folder}/done/batch-{batch_id}")
    files = marker.getFileSystem(spark._jsc.hadoopConfiguration())
    if not files.exists(marker):
        work()
        files.create(marker, True).close()


def index_sink(index):
    """foreachBatch function that appends a batch's rows to a term index, once for each batch id, also
    after a restart with TermIndex.open."""

    def write(batch: DataFrame, batch_id: int) -> None:
        path = f"{index.path}/rows/batch-{batch_id}"

        def work() -> None:
            batch.write.mode("overwrite").parquet(path)
            index.append(path, part=f"batch-{batch_id}")
            index.save()

        _once(batch.sparkSession, index.path, batch_id, work)

    return write


def closure_sink(store, rel: str | None = None):
    """foreachBatch function that applies a batch of changes(op, child[, relation], ancestor) to a closure
    store, once for each batch id, also after a restart with ClosureStore.open. Applying a batch again
    changes nothing: facts are a set, and deletions go first."""

    def write(batch: DataFrame, batch_id: int) -> None:
        def work() -> None:
            rows = materialize(batch, "changes")
            store.apply(rel, inserts=rows.where("op = 'insert'").drop("op"), deletes=rows.where("op = 'delete'").drop("op"))
            store.save()

        _once(batch.sparkSession, store.path, batch_id, work)

    return write
