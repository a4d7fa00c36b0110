"""Runtime settings of a session that change no result."""

from __future__ import annotations

from pyspark.sql import SparkSession

#: Greatest size in bytes of a table that Spark may broadcast by its own estimate.
BROADCAST_BYTES = 256 << 10


def small_broadcasts(spark: SparkSession, most: int = BROADCAST_BYTES) -> None:
    """Lower the size up to which Spark broadcasts a table by itself; a runtime setting that changes no result.

    It goes by the size of compressed files and by default sizes of arrays, while the driver builds each table unpacked and
    several at once.  Lower limits, and broadcasts that are asked for, stay as they are."""
    for name in ("spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold"):
        # a limit that nobody set is Spark's own 10 MB, which get() with a default would hide; the adaptive one follows it unless set
        now = spark.conf.get(name, None) if ".adaptive." in name else spark.conf.get(name)
        if now is not None and not now.startswith("-") and spark._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(now) > most:
            spark.conf.set(name, str(most))
