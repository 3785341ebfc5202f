"""The counts as streams: sums merge, so micro-batches give the totals of a batch."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from cooccur.functions.context import NeighbourSpec
from cooccur.functions.textprep import token_table
from cooccur.operators import pairs, stripes


def read_stream(spark: SparkSession, folder: str, schema: str, files_a_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch).parquet(folder)


def _timed(stream: DataFrame) -> DataFrame:
    """Watermarks need a timestamp with a zone; one without is read in the session's."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def cells(stream: DataFrame, spec: NeighbourSpec) -> DataFrame:
    """Incremental cells of a stream of documents; state is one row a cell."""
    return pairs.count(token_table(stream), spec)


def windowed(stream: DataFrame, size: str, slide: str | None = None, late: str = "1 hour", by: str = "event_type") -> DataFrame:
    """Counts in tumbling or sliding windows; rows later than the watermark are dropped, and counted in the query's progress."""
    span = F.window("ts", size, slide) if slide else F.window("ts", size)
    return _timed(stream).withWatermark("ts", late).groupBy(span.alias("span"), by).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("value"))


def sessions(stream: DataFrame, gap: str, late: str = "1 hour", by: str = "user_id") -> DataFrame:
    return _timed(stream).withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("span"), by).agg(F.count(F.lit(1)).alias("n"))


def unique(stream: DataFrame, key: str = "event_id", late: str = "1 hour") -> DataFrame:
    return _timed(stream).withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def transitions(stream: DataFrame) -> DataFrame:
    """``(a, b, n)`` a user and batch: an event's type and the next one's, with the last type of each user as state.

    Rows of a batch are put in order of time; a batch must not hold rows older than
    those of an earlier one for the same user.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        types = ([state.get[0]] if state.exists else []) + rows["event_type"].tolist()
        state.update((types[-1],))
        moves = pd.Series(list(zip(types, types[1:], strict=False)))
        counts = moves.value_counts()
        yield pd.DataFrame({"user_id": [key[0]] * len(counts), "a": [p[0] for p in counts.index], "b": [p[1] for p in counts.index], "n": counts.to_numpy()})

    return stream.groupBy("user_id").applyInPandasWithState(step, "user_id long, a string, b string, n long", "last string", "append", GroupStateTimeout.NoTimeout)


def enrich(stream: DataFrame, table: DataFrame, stream_key: str, table_key: str) -> DataFrame:
    """A stream joined with a static table."""
    return stream.join(table, F.col(stream_key) == F.col(table_key))


def join_streams(left: DataFrame, right: DataFrame, key: str, seconds: int, late: str = "1 hour") -> DataFrame:
    """Pairs of two streams of one key whose right time follows within ``seconds``; the bound lets state be dropped."""
    a = _timed(left).withWatermark("ts", late).select(F.col(key).alias("k"), F.col("ts").alias("l_ts"), F.struct(*left.columns).alias("l"))
    b = _timed(right).withWatermark("ts", late).select(F.col(key).alias("r_k"), F.col("ts").alias("r_ts"), F.struct(*right.columns).alias("r"))
    return a.join(b, F.expr(f"k = r_k AND r_ts >= l_ts AND r_ts <= l_ts + INTERVAL {int(seconds)} SECONDS")).select("k", "l", "r")


def merge_batch(stored: DataFrame, batch: DataFrame) -> DataFrame:
    """Stored cells with those of a new batch."""
    return stripes.add(stored, batch)


def merge_into(stream: DataFrame, spec: NeighbourSpec, folder: str, checkpoint: str) -> DataFrame:
    """Keep a matrix in a folder up to date with a stream of documents; returns the newest cells when the stream has run dry.

    Each batch writes a new version, named by the batch, from the one before and its
    own cells, and then marks it as whole by Spark's success file.  A batch that is
    repeated after a failure writes the same version again, so no document counts twice;
    readers take the newest whole version, which is the swap.
    """

    def version(k: int) -> str:
        return f"{folder.rstrip('/')}/version={k}"

    def put(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        own = pairs.count(token_table(batch), spec)
        before = newest_version(spark, folder, below=number)
        rows = own if before is None else merge_batch(spark.read.parquet(version(before)), own)
        rows.write.mode("overwrite").parquet(version(number))

    query = stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    spark = stream.sparkSession
    last = newest_version(spark, folder)
    return spark.createDataFrame([], "w string, u string, c long") if last is None else spark.read.parquet(version(last))


def newest_version(spark: SparkSession, folder: str, below: int | None = None) -> int | None:
    """The newest whole version in a folder."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(f"{folder.rstrip('/')}/version=*/_SUCCESS")
    found = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).globStatus(path) or []
    numbers = [int(f.getPath().getParent().getName().split("=")[1]) for f in found]
    return max((n for n in numbers if below is None or n < below), default=None)


def rate(spark: SparkSession, rows_a_batch: int, start: int = 0) -> DataFrame:
    """A stream of numbered rows, the same for every run: a source for load tests."""
    return spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows_a_batch).option("startTimestamp", start).load()


def drain(stream: DataFrame, name: str, checkpoint: str, mode: str = "complete") -> DataFrame:
    """Run a stream over all that is there into a table in memory: for tests and small totals."""
    query = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.table(name)
