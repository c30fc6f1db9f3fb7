"""Item dictionary: codes whose order is the canonical order of items."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import TRANSACTIONS
from ..sources.adapters import number_transactions

TOLD_ITEMS = 500_000  # that are told to all executors; larger dictionaries are joined


class ItemDictionary:
    """(item, code), append-only: an item never changes its code, new items get larger ones."""

    def __init__(self, table: DataFrame):
        self.table = table

    @classmethod
    def fit(cls, tx: DataFrame, order: str = "lex", given: list | None = None) -> ItemDictionary:
        spark = tx.sparkSession
        if order == "given":
            kind = dict(tx.dtypes)["items"][6:-1]
            return cls(spark.createDataFrame([(x, k) for k, x in enumerate(given)], f"item {kind}, code int"))
        counted = tx.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("c"))
        if order == "freq_desc":
            counted = counted.withColumn("by", -F.col("c"))
        elif order == "freq_asc":
            counted = counted.withColumn("by", F.col("c"))
        elif order == "lex":
            counted = counted.withColumn("by", F.lit(0))
        else:
            raise ValueError(f"order is lex, freq_desc, freq_asc or given, not {order!r}")
        coded = number_transactions(counted, ["by", "item"], out="code", base=-1)
        return cls(coded.select("item", F.col("code").cast("int").alias("code")))

    def encode(self, tx: DataFrame) -> DataFrame:
        """(tid, items) with sorted distinct codes; items that the dictionary lacks are left out, positions stay."""
        rows = tx.select("tid", F.explode_outer("items").alias("item"))
        coded = rows.join(self.table, "item", "left")
        return coded.groupBy("tid").agg(F.array_sort(F.collect_set("code")).alias("items"))

    def extend(self, batch: DataFrame) -> ItemDictionary:
        new = batch.select(F.explode("items").alias("item")).distinct().join(self.table, "item", "left_anti")
        most = self.table.agg(F.max("code")).first()[0]
        most = -1 if most is None else most
        return ItemDictionary(self.table.unionByName(number_transactions(new, ["item"], out="code", base=most).select("item", F.col("code").cast("int").alias("code"))))

    def decode(self, patterns: DataFrame, column: str = "pattern") -> DataFrame:
        """The pattern as a string, items in canonical order. Only rows of the result are joined."""
        keyed = patterns.withColumn("__key", F.col(column))
        rows = keyed.select("__key", F.posexplode(column).alias("__pos", "code")).distinct()
        named = rows.join(self.table, "code").groupBy("__key").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("__pos", F.col("item").cast("string").alias("item")))), lambda x: x["item"]), "|").alias("__text"))
        return keyed.join(named, "__key").withColumn(column, F.col("__text")).drop("__key", "__text")

    def _told(self, column):
        """The dictionary's items in the order of their codes, told to all executors; None if they are too many."""
        count, most = self.table.agg(F.count("*"), F.max("code")).first()
        if count > TOLD_ITEMS or (count and most != count - 1):
            return None
        held = self.table.select("code", column.alias("item")).toArrow()
        names = held.column("item").take(pc.sort_indices(held.column("code"))).combine_chunks()
        return self.table.sparkSession.sparkContext.broadcast(names.chunk(0) if isinstance(names, pa.ChunkedArray) else names)

    def encode_in_place(self, tx: DataFrame) -> DataFrame:
        """As `encode`, without a shuffle where the dictionary is small enough; transactions left without items go."""
        told = self._told(F.col("item"))
        if told is None:
            return self.encode(tx).where(F.size("items") > 0)

        def run(batches):
            for batch in batches:
                lists = batch.column(1)
                owner = pc.list_parent_indices(lists).to_numpy(zero_copy_only=False)
                code = pc.index_in(lists.flatten(), value_set=told.value.cast(lists.type.value_type)).fill_null(-1).to_numpy(zero_copy_only=False)
                have = code >= 0
                owner, code = owner[have], code[have].astype(np.int32)
                by = np.lexsort((code, owner))
                owner, code = owner[by], code[by]
                new = np.ones(len(code), bool)
                new[1:] = (code[1:] != code[:-1]) | (owner[1:] != owner[:-1])
                owner, code = owner[new], code[new]
                size = np.bincount(owner, minlength=batch.num_rows)
                some = np.flatnonzero(size)
                edge = np.concatenate([[0], np.cumsum(size[some])]).astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(some)), pa.ListArray.from_arrays(pa.array(edge), pa.array(code))], names=["tid", "items"])

        return tx.select("tid", "items").mapInArrow(run, TRANSACTIONS)

    def decode_in_place(self, patterns: DataFrame, column: str = "pattern") -> DataFrame:
        """As `decode`, without a shuffle where the dictionary is small enough."""
        told = self._told(F.col("item").cast("string"))
        if told is None:
            return self.decode(patterns, column)
        at = patterns.columns.index(column)
        schema = T.StructType([T.StructField(f.name, T.StringType()) if f.name == column else f for f in patterns.schema])

        def run(batches):
            for batch in batches:
                lists = batch.column(at)
                edge = np.concatenate([[0], np.cumsum(pc.list_value_length(lists).to_numpy(zero_copy_only=False))]).astype(np.int32)
                named = pa.ListArray.from_arrays(pa.array(edge), told.value.take(lists.flatten()))
                yield pa.RecordBatch.from_arrays([*batch.columns[:at], pc.binary_join(named, "|"), *batch.columns[at + 1 :]], names=batch.schema.names)

        return patterns.mapInArrow(run, schema)
