"""Streams of events: sources, ends, and what is kept between batches."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from exemplar.storage import importable, shared_dir


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as they arrive, with an event time that watermarks accept."""
    schema = importable(spark).read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/events*.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def drained(df: DataFrame, mode: str) -> DataFrame:
    """Run a stream to its end with a restartable checkpoint, and give its table."""
    spark, name = df.sparkSession, f"stream_{uuid.uuid4().hex}"
    base = f"{shared_dir(spark)}/{name}"
    if mode == "append":
        df.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).outputMode(mode).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{base}/out")

    def put(batch: DataFrame, n: int) -> None:
        # A batch that is run again after a failure overwrites what it wrote before.
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={n}" if mode == "update" else f"{base}/out")

    df.writeStream.foreachBatch(put).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).outputMode(mode).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{base}/out/*" if mode == "update" else f"{base}/out")


def in_order(parts: list[DataFrame], label: str) -> DataFrame:
    """A stream that gets the parts one after another, a batch each."""
    spark = parts[0].sparkSession
    folder = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    for p in parts:
        p.coalesce(1).write.mode("append").parquet(folder)
    return spark.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(folder)


def gather_examples(stream: DataFrame, key: str, value: str, need: int = 3) -> DataFrame:
    """``(key, examples)`` each time that ``need`` values of a key have arrived; fewer are held until more come.

    What is held for a key is less than ``need`` values, whatever the stream brings.
    """

    def add(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = list(state.get[0]) if state.exists else []
        done = []
        for b in batches:
            for v in b[value]:
                held.append(v)
                if len(held) == need:
                    done.append(held)
                    held = []
        state.update((held,))
        yield pd.DataFrame({key: [k[0]] * len(done), "examples": done})

    kind = stream.schema[key].dataType.simpleString()
    return stream.groupBy(key).applyInPandasWithState(add, f"{key} {kind}, examples array<string>", "held array<string>", "append", GroupStateTimeout.NoTimeout)
