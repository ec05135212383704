"""Streams: standing rule queries over arriving facts, and windowed relations with late data."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .engine import Evaluation
from .store import shared_dir


class StandingQuery:
    """Keeps an evaluation's ledger and pushes new facts of one stored predicate through its tickets."""

    def __init__(self, evaluation: Evaluation, pred: str) -> None:
        self.evaluation, self.pred = evaluation, pred

    def on_batch(self, rows: DataFrame, batch_id: int) -> None:
        rows = rows.persist()
        if not rows.isEmpty():
            self.evaluation.add_facts(self.pred, rows)
        rows.unpersist()

    def answers(self) -> DataFrame:
        return self.evaluation.root_rows()

    def start(self, stream: DataFrame, checkpoint: str | None = None):
        """stream: columns in argument order.  Processes what is available, then stops."""
        spark = stream.sparkSession
        at = checkpoint or f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
        return stream.writeStream.foreachBatch(self.on_batch).option("checkpointLocation", at).trigger(availableNow=True).start()


def run_to_table(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there now and returns what it wrote (a memory sink: results of bounded size)."""
    spark = stream.sparkSession
    at = f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def run_to_files(stream: DataFrame) -> DataFrame:
    """The same for results of any size: what the stream appends goes to Parquet in the shared folder and never to the driver."""
    spark = stream.sparkSession
    at = f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    out = stream.writeStream.format("parquet").option("path", f"{at}/rows").option("checkpointLocation", f"{at}/progress")
    out.outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{at}/rows")


def late_counts(events: DataFrame, width: str, delay: str) -> DataFrame:
    """Tumbling counts per type; rows later than the watermark are left out."""
    return events.withWatermark("ts", delay).groupBy(F.window("ts", width), "event_type").count()


def first_seen(events: DataFrame, key: str, delay: str) -> DataFrame:
    """The first row of each key inside the watermark."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])


def last_per_key(stream: DataFrame) -> DataFrame:
    """Stateful: the newest event of each user after every batch (columns user_id, event_id, ts)."""
    import pandas as pd
    from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

    class Newest(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.state = handle.getValueState("newest", "event_id bigint, ts timestamp")

        def handleInputRows(self, key, rows, timer_values):  # noqa: N802
            best = self.state.get() if self.state.exists() else None
            for batch in rows:
                top = batch.sort_values(["ts", "event_id"]).iloc[-1]
                if best is None or (top["ts"], int(top["event_id"])) > (pd.Timestamp(best[1]), int(best[0])):
                    best = (int(top["event_id"]), top["ts"].to_pydatetime())
            self.state.update(best)
            yield pd.DataFrame({"user_id": [key[0]], "event_id": [best[0]], "ts": [best[1]]})

        def close(self) -> None:
            pass

    return stream.groupBy("user_id").transformWithStateInPandas(statefulProcessor=Newest(), outputStructType="user_id bigint, event_id bigint, ts timestamp", outputMode="Update", timeMode="None")


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/event[s].parquet").withColumn("ts", F.col("ts").cast("timestamp"))
