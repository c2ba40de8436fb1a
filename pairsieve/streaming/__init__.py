"""Structured Streaming: windows, exact and filter-based cleaning of pair streams, candidate pairs as they arrive."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from ..functions.bloom import size
from ..functions.keys import halves, shard
from ..operators.sieves import OneFilter

PAGE = 4096


def source(spark: SparkSession, fmt: str, path: str | None = None, schema=None, **options) -> DataFrame:
    """A stream of files (parquet, json, csv, ...) or of the rate source."""
    reader = spark.readStream.format(fmt).options(**options)
    reader = reader.schema(schema) if schema is not None else reader
    return reader.load(path) if path else reader.load()


def sink(df: DataFrame, fmt: str, checkpoint: str, path: str | None = None, mode: str = "append", name: str | None = None, available_now: bool = True, foreach=None):
    """Starts a query; foreach gets (batch, id) instead of a format."""
    w = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint)
    w = w.trigger(availableNow=True) if available_now else w
    w = w.queryName(name) if name else w
    if foreach is not None:
        return w.foreachBatch(foreach).start()
    w = w.format(fmt)
    return w.start(path) if path else w.start()


def event_time(df: DataFrame, column: str = "ts", late: str = "1 hour") -> DataFrame:
    """A watermark needs a timestamp with time zone; session time should be UTC."""
    return df.withColumn(column, F.col(column).cast("timestamp")).withWatermark(column, late)


def tumbling(df: DataFrame, width: str = "1 hour", by: str = "event_type", ts: str = "ts") -> DataFrame:
    return _windows(df, F.window(ts, width), by)


def sliding(df: DataFrame, width: str = "1 hour", slide: str = "30 minutes", by: str = "event_type", ts: str = "ts") -> DataFrame:
    return _windows(df, F.window(ts, width, slide), by)


def session(df: DataFrame, gap: str = "30 minutes", by: str = "user_id", ts: str = "ts") -> DataFrame:
    return _windows(df, F.session_window(ts, gap), by)


def _windows(df, w, by):
    return df.groupBy(w.alias("w"), by).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), by, "n")


def exact_dedup(pairs: DataFrame, ts: str | None = None) -> DataFrame:
    """First occurrence of each pair as it arrives; with an event time, within the watermark only, so state stays bounded."""
    return pairs.dropDuplicatesWithinWatermark(["i", "j"]) if ts else pairs.dropDuplicates(["i", "j"])


class _FilterState(StatefulProcessor):
    """A shard's bits as a map of pages; a batch touches and writes back only the pages that its positions fall on."""

    def __init__(self, m: int, k: int, columns: list[str]):
        self.m, self.k, self.columns = m, k, columns

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.pages = handle.getMapState("pages", "page long", "bits binary")

    def handleInputRows(self, key, rows, timers):
        got = pd.concat([r for r in rows if len(r)])
        got = got.sort_values(["o", "block_key", "i", "j"], kind="stable")
        a, b = got["hash_a"].to_numpy(), got["hash_b"].to_numpy()
        pos = (a[:, None] + np.arange(self.k)[None] * b[:, None]) % self.m
        page, inverse = np.unique(pos // PAGE, return_inverse=True)
        bits = np.zeros((len(page), PAGE), bool)
        for n, p in enumerate(page):
            if self.pages.containsKey((int(p),)):
                bits[n] = np.unpackbits(np.frombuffer(self.pages.getValue((int(p),))[0], np.uint8)).astype(bool)
        flat = (inverse.ravel() * PAGE + (pos % PAGE).ravel()).astype(np.int64)
        fresh = np.nonzero(~bits.ravel()[flat])[0]
        _, first = np.unique(flat[fresh], return_index=True)
        own = np.zeros(len(flat), bool)
        own[fresh[first]] = True
        bits.reshape(-1)[flat] = True
        for n, p in enumerate(page):
            self.pages.updateValue((int(p),), (np.packbits(bits[n]).tobytes(),))
        yield got[own.reshape(pos.shape).any(1)][self.columns]

    def close(self) -> None:
        pass


def bloom_sieve(pairs: DataFrame, m: int, k: int, shards: int = 8, family: str = "md5") -> DataFrame:
    """A stream of pairs (o, block_size, block_key, i, j) through filters of m bits a shard, kept as state.

    Within a micro-batch rows are taken in the pairs' order, across batches as they arrive. Needs the RocksDB state store.
    """
    columns = [f.name for f in pairs.schema]
    a, b = halves(F.col("i"), F.col("j"), family)
    keyed = pairs.withColumns({"hash_a": a, "hash_b": b, "shard": shard(F.col("i"), F.col("j"), shards, family)})
    return keyed.groupBy("shard").transformWithStateInPandas(_FilterState(m, k, columns), pairs.schema, "append", "none")


class _RotatingState(_FilterState):
    """Two generations of bits: a pair that either knows is dropped, others go to the younger one, which becomes the
    older once it has let ``capacity`` pairs through; what the older one knew is then forgotten."""

    def __init__(self, m: int, k: int, columns: list[str], capacity: int):
        super().__init__(m, k, columns)
        self.capacity = capacity

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("generations", "young binary, old binary, accepted long")

    def handleInputRows(self, key, rows, timers):
        got = pd.concat([r for r in rows if len(r)]).sort_values(["o", "block_key", "i", "j"], kind="stable")
        a, b = got["hash_a"].to_numpy(), got["hash_b"].to_numpy()
        young, old, n = OneFilter(self.m, self.k), OneFilter(self.m, self.k), 0
        if self.state.exists():
            x, y, n = self.state.get()
            young.bits, old.bits = np.frombuffer(x, np.uint8).copy(), np.frombuffer(y, np.uint8).copy()
        keep, todo = np.zeros(len(got), bool), np.arange(len(got))
        while len(todo):
            rows = todo[~old.has(old.positions(a[todo], b[todo])).all(1)]
            pos = young.positions(a[rows], b[rows])
            own = young.owners(pos)
            full = np.nonzero(n + np.cumsum(own.any(1)) >= self.capacity)[0]
            stop = int(full[0]) + 1 if len(full) else len(rows)
            young.add(pos[:stop][own[:stop]])
            keep[rows[:stop][own[:stop].any(1)]] = True
            n += int(own[:stop].any(1).sum())
            if not len(full):
                break
            # what the older generation knew may be new again after it
            todo = todo[todo > rows[stop - 1]]
            young, old, n = OneFilter(self.m, self.k), young, 0
        self.state.update((young.bits.tobytes(), old.bits.tobytes(), n))
        yield got[keep][self.columns]


def rotating_sieve(pairs: DataFrame, capacity: int, p: float = 0.1, shards: int = 8, family: str = "md5") -> DataFrame:
    """A stream without end through filters that forget: each shard remembers its last ``capacity`` to twice as many pairs."""
    columns = [f.name for f in pairs.schema]
    a, b = halves(F.col("i"), F.col("j"), family)
    keyed = pairs.withColumns({"hash_a": a, "hash_b": b, "shard": shard(F.col("i"), F.col("j"), shards, family)})
    return keyed.groupBy("shard").transformWithStateInPandas(_RotatingState(*size(capacity, p), columns, capacity), pairs.schema, "append", "none")


def candidate_pairs(arriving: DataFrame, index: DataFrame) -> DataFrame:
    """Stream-static: arriving entities' blocks joined with a stored block index (block_key, entity_id)."""
    old = index.select("block_key", F.col("entity_id").alias("i"))
    return arriving.select("block_key", F.col("entity_id").alias("j")).join(old, "block_key").where("i <> j").select("block_key", "i", "j")


def interval_pairs(left: DataFrame, right: DataFrame, minutes: int = 30) -> DataFrame:
    """Stream-stream: events of one user at most so many minutes apart; both sides carry event_time()."""
    l, r = left.alias("l"), right.alias("r")
    near = F.expr(f"r.ts BETWEEN l.ts - INTERVAL {minutes} MINUTES AND l.ts + INTERVAL {minutes} MINUTES")
    return l.join(r, F.expr("l.user_id = r.user_id AND l.event_id < r.event_id") & near).select(F.col("l.event_id").alias("i"), F.col("r.event_id").alias("j"))
