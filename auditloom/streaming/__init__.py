"""Checks of records while they arrive: scoring, windowed flag rates, repeated loads, late rows and drift."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.score import flag, score
from ..operators.tree import StructureModel


def events_stream(spark: SparkSession, path: str, schema) -> DataFrame:
    """A file stream of events; ``ts`` becomes a timestamp, as watermarks need."""
    return spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def audit_stream(stream: DataFrame, model: StructureModel, min_conf: float = 0.8) -> DataFrame:
    """Scores every record by itself: the batch result, record by record, and no state."""
    return flag(score(stream, model), min_conf)


def flag_rates(flagged: DataFrame, window: str, slide: str | None = None, by: tuple[str, ...] = (), late: str = "1 day") -> DataFrame:
    """Counts and flags in tumbling or sliding windows of ``ts``."""
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return flagged.withWatermark("ts", late).groupBy(w.alias("w"), *by).agg(F.count("*").alias("n"), F.sum(F.col("flagged").cast("long")).alias("flags"))


def sessions(events: DataFrame, gap: str, by: str, late: str = "1 day") -> DataFrame:
    """Sessions of ``by`` that end after a gap."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), by).agg(F.count("*").alias("n"))


def first_loads(events: DataFrame, key: str, within: str) -> DataFrame:
    """Drops records that a load repeats within a time span."""
    return events.withWatermark("ts", within).dropDuplicatesWithinWatermark([key])


def drift(stream: DataFrame, key: str, value: str, expected: dict[str, float], least: int = 100) -> DataFrame:
    """Per key, the total variation distance between the values seen so far and the model's class distribution."""
    names = sorted(expected)

    def update(k: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        counts = list(state.get) if state.exists else [0] * len(names)
        for pdf in batches:
            seen = pdf[value].value_counts()
            counts = [c + int(seen.get(n, 0)) for c, n in zip(counts, names, strict=True)]
        state.update(tuple(counts))
        total = sum(counts)
        if total >= least:
            distance = 0.5 * sum(abs(c / total - expected[n]) for c, n in zip(counts, names, strict=True))
            yield pd.DataFrame({key: [k[0]], "n": [total], "distance": [distance]})

    shape = ", ".join(f"c{i} long" for i in range(len(names)))
    return stream.groupBy(key).applyInPandasWithState(update, f"{key} {stream.schema[key].dataType.simpleString()}, n long, distance double", shape, "update", "NoTimeout")


def run_once(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs a query over all input there is and returns its result as a table.

    State goes to a folder of its own in ``spark.checkpoint.dir`` where that is set, which all executors share. What is
    appended is written to files there; the other modes rewrite rows, so they come back through the memory sink
    and suit results of bounded size (one row for each group).
    """
    spark = stream.sparkSession
    shared = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    home = f"{shared.rstrip('/')}/streams/{name}-{uuid.uuid4().hex}" if shared else None
    writer = stream.writeStream.outputMode(mode).trigger(availableNow=True)
    if home:
        writer = writer.option("checkpointLocation", f"{home}/state")
    to_files = home is not None and mode == "append"
    query = (writer.format("parquet").option("path", f"{home}/rows") if to_files else writer.format("memory").queryName(name)).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{home}/rows") if to_files else spark.table(name)
