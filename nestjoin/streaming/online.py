"""The stack join on a stream of open and close tokens, and windowed event counts, with Structured Streaming."""

from __future__ import annotations

import json
import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

PAIRS = "doc_id long, a_start long, d_start long"


def stream_stack_join(tokens: DataFrame, useless_below: int = 0) -> DataFrame:
    """Pairs (doc_id, a_start, d_start) as soon as a descendant opens.

    Tokens: (doc_id, at, side, opens, start) with side a or d, in order of `at` in each document over the micro-batches.
    State is the stack of open ancestors of a document, so it is as deep as they nest. `useless_below` is
    the horizon that a consumer gave back: tokens of starts below it are dropped before they are joined.
    """

    def work(key, frames, state):
        stack = json.loads(state.get[0]) if state.exists else []
        out = []
        rows = pd.concat(list(frames)).sort_values("at")
        for side, opens, start in zip(rows["side"], rows["opens"], rows["start"], strict=True):
            if side == "a":
                if opens:
                    stack.append(int(start))
                elif stack and stack[-1] == start:
                    stack.pop()
            elif opens:
                out += [(key[0], s, int(start)) for s in stack if s != start]
        state.update((json.dumps(stack),))
        yield pd.DataFrame(out, columns=["doc_id", "a_start", "d_start"]).astype("int64")

    useful = tokens.where(F.col("start") >= useless_below)
    return useful.groupBy("doc_id").applyInPandasWithState(work, PAIRS, "stack string", "append", GroupStateTimeout.NoTimeout)


def tokens_of(a: DataFrame, d: DataFrame) -> DataFrame:
    both = a.select("doc_id", "start", "end", F.lit("a").alias("side")).unionByName(d.select("doc_id", "start", "end", F.lit("d").alias("side")))
    each = F.explode(F.array(F.struct(F.col("start").alias("at"), F.lit(True).alias("opens")), F.struct(F.col("end").alias("at"), F.lit(False).alias("opens"))))
    return both.select("doc_id", "side", "start", each.alias("x")).select("doc_id", "x.at", "side", "x.opens", "start").where("side = 'a' or opens")


def drained(frame: DataFrame, mode: str, folder: str) -> DataFrame:
    """Runs a streaming frame over what is there now and gives the result table, written to `folder`: nothing goes through the driver."""
    at = f"{folder}/drained_{uuid.uuid4().hex}"
    out = frame.writeStream.outputMode(mode).option("checkpointLocation", f"{at}-log").trigger(availableNow=True)
    if mode == "append":
        out = out.format("parquet").option("path", at)
    else:  # each batch is the whole result so far
        out = out.foreachBatch(lambda rows, _: rows.write.mode("overwrite").parquet(at))
    out.start().awaitTermination()
    return frame.sparkSession.read.schema(frame.schema).parquet(at)


def session_join(spark: SparkSession, tops_at: str, events_at: str, late: str = "2 hours") -> DataFrame:
    """(doc_id, session, at) of each event inside a session of its user: a join of two streams with watermarks on the axis of time.

    The bounds of time let the engine drop state once both watermarks have passed it.
    """
    stream = lambda at: spark.readStream.schema(spark.read.parquet(at).schema).parquet(at)
    tops = stream(tops_at).withWatermark("begins", late)
    events = stream(events_at).withWatermark("ts", late)
    inside = (F.col("user") == F.col("doc_id")) & (F.col("ts") > F.col("begins")) & (F.col("ts") < F.col("ends")) & (F.col("ts") < F.col("begins") + F.expr("interval 30 days"))
    return tops.join(events, inside).select("doc_id", "session", "ts")


def split_late(rows: DataFrame, late: int, seen: int | None = None, span: int = 3_600_000_000) -> DataFrame:
    """Adds `is_late`: the row's time `at` lies more than `late` behind the latest of the rows that arrived before it.

    Rows arrive in order of (arrival, event_id); `seen` is the latest time of earlier batches. The running latest goes over ranges of
    arrival first, so no window holds a whole batch.
    """
    ranged = rows.withColumn("range", F.floor(F.col("arrival") / span))
    tops = ranged.groupBy("range").agg(F.max("at").alias("m"))
    carried = tops.select("range", F.max("m").over(W.orderBy("range").rowsBetween(W.unboundedPreceding, -1)).alias("m0"))
    own = F.max("at").over(W.partitionBy("range").orderBy("arrival", "event_id").rowsBetween(W.unboundedPreceding, -1))
    latest = F.greatest("m", "m0", F.lit(seen).cast("long"))
    marked = ranged.withColumn("m", own).join(F.broadcast(carried), "range")
    return marked.withColumn("is_late", F.coalesce(latest - F.col("at") > late, F.lit(False))).drop("range", "m", "m0")


def route_late(spark: SparkSession, source: str, folder: str, late: int) -> str:
    """Runs over the new files of `source` and writes each batch to <folder>/rows, parted by `batch` and `is_late`: what is late goes to a side
    output and isn't dropped. A batch that is run again overwrites its own rows; the latest time so far is read from earlier ones."""

    def work(batch: DataFrame, number: int) -> None:
        seen = spark.read.parquet(f"{folder}/rows").where(F.col("batch") < number).agg(F.max("at")).first()[0] if number else None
        split_late(batch, late, seen).write.mode("overwrite").partitionBy("is_late").parquet(f"{folder}/rows/batch={number}")

    stream = spark.readStream.schema(spark.read.parquet(source).schema).parquet(source)
    stream.writeStream.foreachBatch(work).option("checkpointLocation", f"{folder}/log").trigger(availableNow=True).start().awaitTermination()
    return f"{folder}/rows"


def event_windows(spark: SparkSession, sf_dir: str, width: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Streaming counts by tumbling window and type."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    stream = stream.withColumn("ts", F.col("ts").cast("timestamp"))
    micros = F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast(window.start as timestamp_ntz))")
    return stream.withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("n")).select(micros.alias("window_start"), "event_type", "n")
