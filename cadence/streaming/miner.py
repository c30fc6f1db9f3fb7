"""Sliding windows over live streams: a versioned snapshot in foreachBatch, keyed state, and time windows."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Threshold, WindowSpec
from ..operators import mine, paths
from ..operators.encode import ItemDictionary
from ..sources.adapters import number_transactions
from ..sources.shared import stored


class SlidingMiner:
    """Keeps the last whole window of a stream as end rows, for any threshold on request.

    Each micro-batch is numbered after the last position, appended, and the expired positions go. A version
    holds the rows and the dictionary, and its small state row is written last, so a batch that fails is done
    again from the version before, and a batch that is seen twice changes nothing."""

    def __init__(self, spark: SparkSession, folder: str, ws: WindowSpec, order: list[str]):
        self.spark, self.folder, self.ws, self.order = spark, folder.rstrip("/"), ws, order

    def _state(self) -> dict | None:
        states = f"{self.folder}/state"
        fs_path = self.spark._jvm.org.apache.hadoop.fs.Path(states)
        if not fs_path.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(fs_path):
            return None
        top = self.spark.read.text(states).agg(F.max("value").alias("v")).first()["v"]
        return json.loads(top.split(" ", 1)[1]) if top else None

    def process_batch(self, batch: DataFrame, batch_id: int) -> None:
        """batch: the order columns and items, in any order within the batch; later batches come later."""
        state = self._state() or {"batch": -1, "last": 0, "base": 0}
        if batch_id <= state["batch"]:
            return
        keys = [f"__o{k}" for k in range(len(self.order))]
        rows = batch.select(*[F.col(c).alias(k) for c, k in zip(self.order, keys, strict=True)], "items")
        numbered = number_transactions(rows, keys, base=state["last"]).select("tid", "items")
        fresh = stored(numbered, "stream-batch")
        arrived = fresh.count()
        old = f"{self.folder}/b={state['batch']}"
        known = ItemDictionary(self.spark.read.parquet(f"{old}/items")).extend(fresh) if state["batch"] >= 0 else ItemDictionary.fit(fresh)
        last = state["last"] + arrived
        n, s = self.ws.size, self.ws.slide
        base = (last - n) // s * s if last >= n else 0
        new = known.encode(fresh).where(F.col("tid") > base)
        whole = paths.slide(self.spark.read.parquet(f"{old}/paths"), new, base) if state["batch"] >= 0 else paths.build_paths(new)
        now = f"{self.folder}/b={batch_id}"
        known.table.write.mode("overwrite").parquet(f"{now}/items")
        whole.write.mode("overwrite").parquet(f"{now}/paths")
        line = f"{batch_id:020d} " + json.dumps({"batch": batch_id, "last": last, "base": base})
        self.spark.createDataFrame([(line,)], "value string").coalesce(1).write.mode("append").text(f"{self.folder}/state")

    def patterns(self, th: Threshold, max_len: int | None = None, engine: str = "projected") -> DataFrame | None:
        """(pattern, k, reg, cnt) of the last whole window, from its end rows; None before one has filled."""
        state = self._state()
        if state is None or state["last"] < self.ws.size:
            return None
        now = f"{self.folder}/b={state['batch']}"
        held, base, n = self.spark.read.parquet(f"{now}/paths"), state["base"], self.ws.size
        whole = held.withColumn("tids", F.filter("tids", lambda t: t <= base + n)).where(F.size("tids") > 0)  # what came after the last slide waits
        if engine == "projected":
            found = mine.mine_paths(whole, th.resolve(n), base, n, max_len)
        else:
            found = mine.mine_window(paths.restore(whole), base, n, th.resolve(n), engine, max_len)
        return ItemDictionary(self.spark.read.parquet(f"{now}/items")).decode(found.withColumn("k", F.size("pattern").cast("long")))

    def start(self, stream: DataFrame, checkpoint: str):
        return stream.writeStream.foreachBatch(self.process_batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def keyed_miner(stream: DataFrame, key: str, ws: WindowSpec, th: Threshold, max_len: int | None = None) -> DataFrame:
    """(key, win_id, pattern, reg) as each key's own window fills: independent streams scale out by key.

    stream: (key, seq long, items array<string>); the state of a key is its last window of transactions."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    from ..operators.trie import WindowPathTree

    n, s, lam = ws.size, ws.slide, th.resolve(ws.size)

    def run(name: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last, win, held = state.get if state.exists else (0, 0, "[]")
        ring = [(t, tuple(i)) for t, i in json.loads(held)]
        rows = sorted((int(q), tuple(sorted(set(i)))) for pdf in batches for q, i in zip(pdf["seq"], pdf["items"], strict=True))
        tree, out = WindowPathTree(win * s), []
        for t, items in ring:
            tree.insert(t, items)
        for _, items in rows:
            last += 1
            ring.append((last, items))
            tree.insert(last, items)
            while last >= win * s + n:
                tree.expire(win * s)
                win += 1
                out += [(name[0], win, "|".join(p), r) for p, r in tree.mine(n, lam, max_len).items()]
        ring = [(t, i) for t, i in ring if t > win * s]
        state.update((last, win, json.dumps(ring)))
        yield pd.DataFrame(out, columns=[key, "win_id", "pattern", "reg"])

    kind = dict(stream.dtypes)[key]
    return stream.groupBy(key).applyInPandasWithState(run, f"{key} {kind}, win_id long, pattern string, reg long", "last long, win long, held string", "append", GroupStateTimeout.NoTimeout)


def timed(events: DataFrame, ts: str = "ts", delay: str = "1 hour") -> DataFrame:
    """Watermarks need timestamps with a zone, which the tables lack."""
    return events.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, delay)


def unique(events: DataFrame, key: str = "event_id") -> DataFrame:
    """Each element once, remembered as long as the watermark."""
    return events.dropDuplicatesWithinWatermark([key])


def split_late(batch: DataFrame, watermark_us: int, ts: str = "ts") -> tuple[DataFrame, DataFrame]:
    """(rows in time, late rows) of a micro-batch: late rows are counted apart, never numbered."""
    late = F.unix_micros(F.col(ts).cast("timestamp")) < watermark_us
    return batch.where(~late), batch.where(late)


def window_gauges(events: DataFrame, item: str, size: str, slide: str | None = None, ts: str = "ts") -> DataFrame:
    """(start, item, cnt, reg_us): regularity in microseconds in sliding or tumbling time windows, closed at the window's end."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    grouped = events.groupBy(w.alias("w"), F.col(item).alias("item")).agg(F.array_sort(F.collect_set(F.unix_micros(ts))).alias("t"))
    lo, hi = F.unix_micros("w.start"), F.unix_micros("w.end")
    gaps = F.zip_with(F.concat("t", F.array(hi)), F.concat(F.array(lo), F.col("t")), lambda a, b: a - b)
    return grouped.select(lo.alias("start"), "item", F.size("t").cast("long").alias("cnt"), F.array_max(gaps).alias("reg_us"))


def sessions(events: DataFrame, key: str, gap: str, ts: str = "ts") -> DataFrame:
    """(key, start, stop, cnt) of each key's sessions."""
    return events.groupBy(F.session_window(ts, gap).alias("w"), key).agg(F.count("*").alias("cnt")).select(key, F.unix_micros("w.start").alias("start"), F.unix_micros("w.end").alias("stop"), "cnt")
