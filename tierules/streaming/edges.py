"""Events as a stream: windowed counts, edges between a user's successive events, rules per batch."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, path: str, watermark: str = "10 minutes", **options) -> DataFrame:
    """A stream over Parquet files under path."""
    schema = spark.read.parquet(path).schema
    reader = spark.readStream.schema(schema)
    for k, v in options.items():
        reader = reader.option(k, v)
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    if target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(target).isFile():
        # a file stream watches folders, so a single file is its folder with a filter
        reader, path = reader.option("pathGlobFilter", target.getName()), target.getParent().toString()
    return reader.parquet(path).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def tumbling_counts(stream: DataFrame, width: str = "1 day", slide: str | None = None) -> DataFrame:
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    counts = stream.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"))
    return counts.select(F.col("w.start").cast("timestamp_ntz").alias("window_start"), "event_type", "n")


def session_counts(stream: DataFrame, gap: str = "12 hours") -> DataFrame:
    counts = stream.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return counts.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("session_start"), F.col("w.end").cast("timestamp_ntz").alias("session_end"), "n")


def dedup(stream: DataFrame, ids=("event_id",)) -> DataFrame:
    return stream.dropDuplicatesWithinWatermark(list(ids))


def user_edges(stream: DataFrame) -> DataFrame:
    """Edges from each event of a user to the next one; the last event of each user is state.

    Events of one batch are put in order of (ts, event_id); an event older than the user's state makes no edge.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def run(key, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(parts)).sort_values(["ts", "event_id"])
        last = state.get if state.exists else None
        out = []
        for e in rows.itertuples():
            at = int(e.ts.value // 1000)
            if last is not None and (at, e.event_id) <= (last[1], last[0]):
                continue
            if last is not None:
                out.append((last[0], int(e.event_id), last[2], e.event_type, at - last[1]))
            last = (int(e.event_id), at, e.event_type)
        if last is not None:
            state.update(last)
        yield pd.DataFrame(out, columns=["src", "dst", "src_type", "dst_type", "gap_us"])

    return stream.groupBy("user_id").applyInPandasWithState(run, "src long, dst long, src_type string, dst_type string, gap_us long", "event_id long, at long, event_type string", "append", GroupStateTimeout.NoTimeout)


def collect_now(stream: DataFrame, mode: str, folder: str) -> DataFrame:
    """Run a stream over all that is there, into Parquet under `folder` in the shared storage, and read the result.

    "append" keeps what every batch adds; "complete" keeps the last batch's whole result.
    """
    out, spark, done = f"{folder}/rows", stream.sparkSession, []
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", out).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/{batch_id}")
        done.append(batch_id)

    writer.foreachBatch(keep).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/{done[-1]}") if done else spark.createDataFrame([], stream.schema)


def top_of_window(counts: DataFrame, k: int) -> DataFrame:
    """The k most frequent event types of each window of a result of tumbling_counts(); ties go to the smaller text."""
    best = Window.partitionBy("window_start").orderBy(F.desc("n"), "event_type")
    return counts.withColumn("at", F.row_number().over(best)).where(F.col("at") <= k)


def mine_each_batch(edges: DataFrame, mine_one, folder: str):
    """Add each batch's edges to those stored under folder, then call mine_one(all edges, batch id)."""

    def step(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/edges/batch={batch_id}")
        stored = batch.sparkSession.read.schema(batch.schema).parquet(*[f"{folder}/edges/batch={i}" for i in range(batch_id + 1)])
        mine_one(stored, batch_id)

    return edges.writeStream.foreachBatch(step).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start()
