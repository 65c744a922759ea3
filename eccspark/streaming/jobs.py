"""Streams: windows over arriving edges, repeats dropped, and a cover kept over arriving sets."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.runtime import shared_dir


def _shared(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"


def source(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """A table's files as a stream; times without a zone become instants of the session's."""
    path = f"{sf_dir}/{table}.parquet"
    schema = spark.read.parquet(path).schema
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    files = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    reader = spark.readStream.schema(schema)
    # A stream reads folders; a table that is one file is found by name in its folder.
    stream = reader.parquet(path) if files.getFileStatus(at).isDirectory() else reader.option("pathGlobFilter", f"{table}.parquet").parquet(sf_dir)
    return stream.withColumns({f.name: F.col(f.name).cast("timestamp") for f in schema if f.dataType.typeName() == "timestamp_ntz"})


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream to the end of what there is and reads what it wrote; appended rows go to files in shared storage."""
    spark, at = stream.sparkSession, _shared(stream.sparkSession)
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/check").trigger(availableNow=True).start()
    else:
        schema = stream.schema

        def keep(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(f"{at}/out")

        q = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{at}/check").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(schema).parquet(f"{at}/out")
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{at}/out")


def windowed_edges(events: DataFrame, size: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """start, edges, users: edges user - event type of each window, in complete mode."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    counted = events.withWatermark("ts", late).groupBy(w.alias("w"), "user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    return counted.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "user_id", "event_type", "n")


def sessions(events: DataFrame, gap: str = "2 hours", late: str = "1 hour") -> DataFrame:
    """user_id, start, end, n of runs of events no more than gap apart."""
    s = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return s.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), "n")


def distinct_edges(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """src, dst: user - hour edges, each once; the state of hours that are over by more than ``late`` is dropped."""
    rows = events.select(F.col("user_id").alias("src"), F.date_trunc("hour", "ts").alias("dst")).withWatermark("dst", late)
    return rows.dropDuplicates(["src", "dst"]).select("src", F.col("dst").cast("timestamp_ntz").alias("dst"))


def with_table(events: DataFrame, known: DataFrame, key: str, of: str) -> DataFrame:
    """Arriving rows with the row of a table at rest that has their key; keeps no state."""
    return events.join(known, F.col(key) == F.col(of))


def followed(events: DataFrame, first: str, then: str, within: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """user_id, first, then: ids of a user's events of two types, the second no more than ``within`` after the first.  Rows wait
    on each side until the watermarks tell that no partner can come."""
    side = lambda kind, at, of, name: events.where(F.col("event_type") == kind).select(F.col("user_id").alias(of), F.col("ts").alias(at), F.col("event_id").alias(name)).withWatermark(at, late)
    one, two = side(first, "_at", "user_id", "first"), side(then, "_then", "_of", "then")
    near = (F.col("_then") >= F.col("_at")) & (F.col("_then") <= F.col("_at") + F.expr(f"interval {within}"))
    return one.join(two, (F.col("user_id") == F.col("_of")) & near).select("user_id", "first", "then")


def degree_updates(events: DataFrame) -> DataFrame:
    """user_id, degree: hours in which a user was seen, kept as events arrive."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def fold(key, pdfs, state):
        seen = set(state.get[0]) if state.exists else set()
        for pdf in pdfs:
            seen.update(pdf["hour"].tolist())
        state.update((sorted(seen),))
        yield pd.DataFrame({"user_id": [key[0]], "degree": [len(seen)]})

    rows = events.select("user_id", F.unix_seconds(F.date_trunc("hour", "ts")).alias("hour"))
    return rows.groupBy("user_id").applyInPandasWithState(fold, "user_id long, degree long", "hours array<long>", "update", GroupStateTimeout.NoTimeout)


def stream_set_cover(sets: DataFrame, elem: str, of: str, threshold: int) -> DataFrame:
    """set_id: in one pass over arriving (element, set) rows, sets that on arrival bring at least threshold elements that
    no taken set has, by falling gain within a batch.  Elements covered are kept as a table in shared storage."""
    spark, at = sets.sparkSession, _shared(sets.sparkSession)
    taken: list = []
    schema = sets.select(F.col(elem).alias("elem")).schema
    covered = [spark.createDataFrame([], schema)]

    def fold(batch: DataFrame, number: int) -> None:
        left = batch.select(F.col(elem).alias("elem"), F.col(of).alias("set_id")).distinct()
        while True:
            left = left.join(covered[0], "elem", "left_anti").checkpoint()
            best = left.groupBy("set_id").agg(F.count(F.lit(1)).alias("gain")).orderBy(F.desc("gain"), "set_id").first()
            if best is None or best["gain"] < threshold:
                return
            taken.append((best["set_id"], best["gain"]))
            covered[0] = covered[0].union(left.where(F.col("set_id") == best["set_id"]).select("elem")).distinct().checkpoint()

    q = sets.writeStream.foreachBatch(fold).option("checkpointLocation", f"{at}/check").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.createDataFrame(taken, "set_id long, gain long")
