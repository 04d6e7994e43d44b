"""Requests as streams: counts of fetched tokens, private answers, sessions, and
budgets for each user. Every function takes a streaming or batch DataFrame with
(ts TIMESTAMP, user_id, token or x and y)."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from privnn.util import drop, new_path, settle


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet*").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def token_counts(requests: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return requests.withWatermark("ts", late).groupBy(w.alias("w"), "token").agg(F.count("*").alias("n")).select(F.col("w.start").alias("w_start"), "token", "n")


def sessions(requests: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    return requests.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("s_start"), "n")


def once(requests: DataFrame, keys: list[str], late: str = "1 hour") -> DataFrame:
    """Repeated requests within the watermark count once."""
    stream = requests.withWatermark("ts", late)
    return stream.dropDuplicatesWithinWatermark(keys) if requests.isStreaming else stream.dropDuplicates(keys)


def answered(requests: DataFrame, responses: DataFrame, within: str = "5 minutes") -> DataFrame:
    """Interval join of requests and responses by qid."""
    a = requests.withWatermark("ts", within).select("qid", F.col("ts").alias("asked"))
    b = responses.withWatermark("ts", within).select(F.col("qid").alias("rid"), F.col("ts").alias("got"))
    return a.join(b, F.expr(f"qid = rid and got >= asked and got <= asked + interval {within}")).select("qid", "asked", "got")


def private_answers(client, server, queries: DataFrame) -> DataFrame:
    """Each query of a stream by its own token: the client locates it in its
    directory, fetches that one element and resolves it; no element is opened that no
    query asked for. Run through foreachBatch (see answer_stream) or on a batch."""
    located = settle(client.locate(queries), "located")
    return client.answer(located, server.fetch(located.select("token")))


def answer_stream(client, server, queries: DataFrame, path: str):
    """A query that appends (qid, pid, dist2, status) of every micro-batch to path."""

    def answer(batch: DataFrame, number: int) -> None:
        asked = settle(batch, "asked")
        located = settle(client.locate(asked), "located")
        client.answer(located, server.fetch(located.select("token"))).withColumn("batch", F.lit(number)).write.mode("append").parquet(path)
        drop(asked, located)

    return queries.writeStream.foreachBatch(answer).trigger(availableNow=True).option("checkpointLocation", new_path(queries.sparkSession, "stream")).start()


def late_rows(requests: DataFrame, late: str = "10 minutes") -> int:
    """How many rows a stream drops because they come after the watermark."""
    counted = requests.withWatermark("ts", late).groupBy(F.window("ts", "1 hour"), "user_id").count()
    query = counted.writeStream.format("noop").outputMode("append").trigger(availableNow=True).option("checkpointLocation", new_path(requests.sparkSession, "stream")).start()
    query.awaitTermination()
    return sum(int(o.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for o in p["stateOperators"])


def budget(requests: DataFrame, most: int = 100) -> DataFrame:
    """Requests of each user so far, and whether the user is over budget."""
    return requests.groupBy("user_id").agg(F.count("*").alias("n")).withColumn("over", F.col("n") > most)


class Budget(StatefulProcessor):
    """A user's requests left in the present day of event time: the count expires
    with the day by a timer, and each request is allowed or refused."""

    def __init__(self, most: int) -> None:
        self.most = most

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.state = handle.getValueState("used", "day long, n long")

    def handleInputRows(self, key, rows, timerValues):  # noqa: N802, N803
        for pdf in rows:
            out = []
            for ts in sorted(pdf.ts):
                day = int(ts.timestamp() // 86400)
                had = self.state.get() if self.state.exists() else (day, 0)
                n = (had[1] if had[0] == day else 0) + 1
                self.state.update((day, n))
                out.append((int(key[0]), ts, n <= self.most))
            self.handle.registerTimer((int(pdf.ts.max().timestamp() // 86400) + 1) * 86_400_000)
            yield pd.DataFrame(out, columns=["user_id", "ts", "allowed"])

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):  # noqa: N802, N803
        self.state.clear()
        yield pd.DataFrame({"user_id": pd.Series(dtype="int64"), "ts": pd.Series(dtype="datetime64[ns]"), "allowed": pd.Series(dtype="bool")})

    def close(self) -> None:
        pass


def daily_budget(requests: DataFrame, most: int, late: str = "10 minutes") -> DataFrame:
    """(user_id, ts, allowed) of every request; needs the RocksDB state store
    (spark.sql.streaming.stateStore.providerClass)."""
    asked = requests.withWatermark("ts", late).select("user_id", "ts")
    return asked.groupBy("user_id").transformWithStateInPandas(Budget(most), "user_id long, ts timestamp, allowed boolean", "Append", "EventTime")


def run_once(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Everything that is there now, through a checkpointed query to its end. Append
    goes to files; complete and update write each batch, the last one of a key counts."""
    spark, path = stream.sparkSession, new_path(stream.sparkSession, "sink")
    start = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", new_path(spark, "stream"))
    if mode == "append":
        query = start.format("parquet").start(path)
    else:
        query = start.foreachBatch(lambda batch, number: batch.write.mode("overwrite" if mode == "complete" else "append").parquet(path)).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)
