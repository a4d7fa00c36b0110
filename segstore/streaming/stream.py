"""Streaming: windows, late rows, joins, and the cone run buffer by buffer.

Tests and queries replay ``events`` as files with ``availableNow`` and read back what the sink wrote.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.bounds import ErrorBound
from ..operators.codec import CHUNK_LEN, compress_long, decompress, shared_dir, store_of

US = "timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', {})"


def source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``events`` as a stream of files."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    base, name = path.rsplit("/", 1)
    return spark.readStream.schema(schema).option("pathGlobFilter", name).option("maxFilesPerTrigger", 1).parquet(base)


def replay(df: DataFrame, mode: str = "append") -> DataFrame:
    """Run the stream over all there is and read the sink back."""
    spark = df.sparkSession
    at = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    if mode == "append":
        q = df.writeStream.format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/cp").trigger(availableNow=True).start()
    else:
        q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/cp").foreachBatch(lambda b, i: b.write.mode("overwrite").parquet(f"{at}/out")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{at}/out")


def timed(df: DataFrame, late: str = "2 hours") -> DataFrame:
    return df.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", late)


def tumbling(s, d):
    g = source(s, d).groupBy(F.window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("n"))
    return replay(g, "complete").select(F.expr(US.format("window.start") + " div 21600000000").alias("w"), "n")


def sliding(s, d):
    g = source(s, d).groupBy(F.window("ts", "6 hours", "2 hours")).agg(F.count(F.lit(1)).alias("n"))
    return replay(g, "complete").select(F.expr(US.format("window.start")).alias("w"), "n")


def session(s, d):
    """Sessions of each user that the watermark closed; those still open at the end stay in the state and are not sent."""
    g = timed(source(s, d)).groupBy("user_id", F.session_window("at", "12 hours").alias("sw")).agg(F.count(F.lit(1)).alias("n"))
    out = replay(g, "append")
    return out.select("user_id", F.unix_micros("sw.start").alias("start_us"), "n")


def dedup(s, d):
    e = source(s, d).select("event_type", (F.col("user_id") % 7).alias("m")).dropDuplicates(["event_type", "m"])
    return replay(e)


def static_join(s, d):
    users = s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    g = source(s, d).join(users, "user_id").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))
    return replay(g, "complete")


#: Every tenth event comes in a third file, after all others; those whose hour the watermark of the first has passed are dropped
#: (a batch drops by the mark that stood when the batch before it began to send).
FIRST, LATE = "event_id % 10 NOT IN (3, 4)", "event_id % 10 = 3"


def late(s, d):
    """Counts by hour from three files in turn, the last with the late rows, under a watermark of two hours."""
    at, events = f"{shared_dir(s)}/late-{uuid.uuid4().hex}", s.read.parquet(f"{d}/events.parquet")
    for rows in (FIRST, f"NOT ({FIRST}) AND NOT ({LATE})", LATE):
        events.where(rows).coalesce(1).write.mode("append").parquet(f"{at}/in")
    rows = s.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{at}/in")
    g = timed(rows).groupBy(F.window("at", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    return replay(g, "append").select(F.unix_micros("window.start").alias("w"), "n")


def compressed(s, d):
    """The cone over the stream: each micro-batch's buffers (user, chunk) are compressed as they fill; read back, every event is
    there inside its bound.  A buffer's positions are its events in turn, without the gaps between a user's event_ids (which
    decoding would fill), and ``ids`` keeps the event_id of each."""
    at = f"{shared_dir(s)}/stream-{uuid.uuid4().hex}"
    bound, tags = ErrorBound.rel(0.01), ("user_id", "batch")

    def sink(batch: DataFrame, number: int) -> None:
        chunk = F.expr(f"event_id div {CHUNK_LEN}")
        turn = Window.partitionBy("user_id", chunk).orderBy("event_id", "value")
        turns = batch.select("user_id", F.lit(number).cast("long").alias("batch"), "event_id", "value", (chunk * CHUNK_LEN + F.row_number().over(turn) - 1).cast("long").alias("pos"))
        turns.select(*tags, "pos", "event_id").write.mode("overwrite").parquet(f"{at}/ids/{number}")
        points = turns.select(*tags, F.lit("v").alias("col"), "pos", F.col("value").alias("v"))
        compress_long(points, tags, bound, min_len=5).write.mode("overwrite").parquet(f"{at}/out/{number}")

    q = source(s, d).writeStream.foreachBatch(sink).option("checkpointLocation", f"{at}/cp").trigger(availableNow=True).start()
    q.awaitTermination()
    st = store_of(s.read.option("recursiveFileLookup", True).parquet(f"{at}/out"), tags, bound)
    ids = s.read.option("recursiveFileLookup", True).parquet(f"{at}/ids")
    got = decompress(st).select(F.col("user_id").alias("u"), F.col("batch").alias("k"), F.col("pos").alias("p"), F.col("v").alias("w"))
    got = got.join(ids, F.col("u").eqNullSafe(F.col("user_id")) & (F.col("k") == F.col("batch")) & (F.col("p") == F.col("pos"))).select("u", F.col("event_id").alias("i"), "w")
    e = s.read.parquet(f"{d}/events.parquet").select("user_id", "event_id", "value")
    j = e.join(got, F.col("user_id").eqNullSafe(F.col("u")) & (F.col("event_id") == F.col("i")), "left")
    ok = F.abs(F.col("w") - F.col("value")) <= F.abs("value") * 0.01 * (1 + 1e-6)
    return j.agg(F.count(F.lit(1)).alias("n"), F.count_if(~F.coalesce(ok, F.lit(False))).alias("n_violations"))


#: The watermark is the latest time, in whole milliseconds, less two hours.
_MARK = "(max(epoch_us(ts)) // 1000 * 1000 - 7200000000)"
SESSIONS = f"SELECT user_id, min(u) AS start_us, cast(count(*) AS bigint) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY u, event_id ROWS UNBOUNDED PRECEDING) AS k FROM (SELECT user_id, event_id, epoch_us(ts) AS u, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 43200000000 THEN 0 ELSE 1 END AS fresh FROM events) a) b GROUP BY user_id, k HAVING max(u) + 43200000000 <= (SELECT {_MARK} FROM events)"
HOURS = f"SELECT u // 3600000000 * 3600000000 AS w, cast(count(*) AS bigint) AS n FROM (SELECT epoch_us(ts) AS u, {LATE} AS is_late FROM events) e WHERE (NOT is_late OR u // 3600000000 * 3600000000 + 3600000000 > (SELECT {_MARK} FROM events WHERE {FIRST})) AND u // 3600000000 * 3600000000 + 3600000000 <= (SELECT {_MARK} FROM events) GROUP BY 1"
ENTRIES = {
    "stream_tumbling": (tumbling, "SELECT epoch_us(ts) // 21600000000 AS w, cast(count(*) AS bigint) AS n FROM events GROUP BY 1"),
    "stream_sliding": (sliding, "SELECT s * 7200000000 AS w, cast(count(*) AS bigint) AS n FROM (SELECT unnest(range(epoch_us(ts) // 7200000000 - 2, epoch_us(ts) // 7200000000 + 1)) AS s FROM events) t GROUP BY s"),
    "stream_session": (session, SESSIONS),
    "stream_dedup": (dedup, "SELECT DISTINCT event_type, user_id % 7 AS m FROM events"),
    "stream_static_join": (static_join, "SELECT c_mktsegment, cast(count(*) AS bigint) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment"),
    "stream_late": (late, HOURS),
    "stream_compress": (compressed, "SELECT cast(count(*) AS bigint) AS n, cast(0 AS bigint) AS n_violations FROM events"),
}
