"""Streams replayed to their end, held against batch SQL over the same rows."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Threshold, WindowSpec
from ..sources.shared import shared_dir
from . import miner

Q: dict = {}
SQL: dict[str, str] = {}
_N, _S = 5000, 1000


def _stream(spark: SparkSession, sf: str) -> DataFrame:
    """The events file as a stream: the source wants a folder, so the folder's other files are left out by name."""
    schema = spark.read.parquet(f"{sf}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").option("recursiveFileLookup", "true").parquet(sf)


def _finished(df: DataFrame, mode: str = "complete") -> DataFrame:
    """Runs a stream over all that is there and returns what came out, from the shared folder: no row of it goes to the driver.

    In complete mode the last batch has the whole result, else each has a part of it; a batch that is run again replaces its rows."""
    folder, done = f"{shared_dir(df.sparkSession)}/out-{uuid.uuid4().hex}", []

    def keep(batch: DataFrame, batch_id: int) -> None:
        path = f"{folder}/batch-{batch_id}"
        batch.write.mode("overwrite").parquet(path)
        if path not in done:
            done.append(path)

    df.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    spark = df.sparkSession
    return spark.read.schema(df.schema).parquet(*(done[-1:] if mode == "complete" else done)) if done else spark.createDataFrame([], df.schema)


def replay_last_window(spark: SparkSession, sf: str) -> DataFrame:
    """The whole stream of type baskets in three micro-batches; patterns of the last window at 2 %."""
    from ..plans.workloads import WORKLOADS

    folder = f"{shared_dir(spark)}/replay-{uuid.uuid4().hex}"
    tx = WORKLOADS["type"].tx(spark, sf)
    n = tx.count()
    for k in range(3):
        tx.where((F.col("tid") > n * k // 3) & (F.col("tid") <= n * (k + 1) // 3)).coalesce(1).write.parquet(f"{folder}/in/part={k}")
    live = spark.readStream.schema("tid long, items array<string>").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{folder}/in")
    own = miner.SlidingMiner(spark, f"{folder}/window", WindowSpec(_N, _S), ["tid"])
    own.start(live, f"{folder}/checkpoint").awaitTermination()
    found = own.patterns(Threshold(pct="2"))
    return found.select("pattern", "k", "reg", "cnt") if found is not None else spark.createDataFrame([], "pattern string, k long, reg long, cnt long")


def time_windows(spark: SparkSession, sf: str) -> DataFrame:
    return _finished(miner.window_gauges(miner.timed(_stream(spark, sf)), "event_type", "10 days", "1 day"))


def tumbling(spark: SparkSession, sf: str) -> DataFrame:
    return _finished(miner.window_gauges(miner.timed(_stream(spark, sf)), "event_type", "1 day"))


def session(spark: SparkSession, sf: str) -> DataFrame:
    return _finished(miner.sessions(miner.timed(_stream(spark, sf)), "user_id", "6 hours"))


def keyed(spark: SparkSession, sf: str) -> DataFrame:
    """Each user's own stream of events, windows of 20 slid by 10, event types regular within 8."""
    live = _stream(spark, sf).select("user_id", F.col("event_id").cast("long").alias("seq"), F.array(F.col("event_type").cast("string")).alias("items"))
    return _finished(miner.keyed_miner(live, "user_id", WindowSpec(20, 10), Threshold(max_reg=8), 1), "append")


def _windows_sql(days: int) -> str:
    return f"""WITH e AS (SELECT DISTINCT event_type AS item, epoch_us(ts) AS t, epoch_us(date_trunc('day', ts)) AS d FROM events),
      w AS (SELECT CAST(d - i * 86400000000 AS BIGINT) AS start, item, t FROM e, generate_series(0, {days - 1}) g(i)),
      g AS (SELECT start, item, t, t - coalesce(lag(t) OVER (PARTITION BY start, item ORDER BY t), start) AS gap FROM w)
      SELECT start, item, count(*) AS cnt, CAST(greatest(max(gap), start + {days} * 86400000000 - max(t)) AS BIGINT) AS reg_us FROM g GROUP BY start, item"""


Q |= {"stream_replay_last_window": replay_last_window, "stream_time_windows": time_windows, "stream_tumbling": tumbling, "stream_session": session, "stream_keyed": keyed}
SQL |= {
    "stream_time_windows": _windows_sql(10),
    "stream_tumbling": _windows_sql(1),
    "stream_session": """WITH e AS (SELECT user_id, epoch_us(ts) AS t, epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events),
      s AS (SELECT user_id, t, count(CASE WHEN gap IS NULL OR gap > 6 * 3600000000 THEN 1 END) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS k FROM e)
      SELECT user_id, CAST(min(t) AS BIGINT) AS start, CAST(max(t) + 6 * 3600000000 AS BIGINT) AS stop, count(*) AS cnt FROM s GROUP BY user_id, k""",
    "stream_keyed": """WITH t AS (SELECT user_id, event_type AS item, row_number() OVER (PARTITION BY user_id ORDER BY event_id) AS tid FROM events),
      m AS (SELECT user_id, max(tid) AS n FROM t GROUP BY user_id), b AS (SELECT user_id, base FROM m, generate_series(0, 100000, 10) g(base) WHERE base + 20 <= n),
      g AS (SELECT t.user_id, base, item, tid, tid - coalesce(lag(tid) OVER (PARTITION BY t.user_id, base, item ORDER BY tid), base) AS gap FROM t JOIN b ON t.user_id = b.user_id AND tid > base AND tid <= base + 20)
      SELECT user_id, CAST(base // 10 + 1 AS BIGINT) AS win_id, CAST(item AS VARCHAR) AS pattern, CAST(greatest(max(gap), base + 20 - max(tid)) AS BIGINT) AS reg FROM g GROUP BY user_id, base, item HAVING greatest(max(gap), base + 20 - max(tid)) <= 8""",
}


def _late_sql() -> None:
    from ..queries import mine_sql

    SQL["stream_replay_last_window"] = mine_sql("type", "2", 6, f"((SELECT max(tid) FROM whole) - {_N}) // {_S} * {_S}", _N)


_late_sql()
