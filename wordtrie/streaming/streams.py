"""Windows over streamed readings, words of the last n readings, continuous search, insertion, drift."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions import core, words
from ..plans import search, trie

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str, delay: str = "1 hour") -> DataFrame:
    """The events table as a stream; its times become timestamps, which watermarks need."""
    rows = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there now, and its result as a table."""
    name = f"t{uuid.uuid4().hex}"
    out = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", tempfile.mkdtemp(prefix="stream-")).trigger(availableNow=True).start()
    out.awaitTermination()
    return stream.sparkSession.table(name)


def tumbling(rows: DataFrame, size: str = "1 day") -> DataFrame:
    return rows.groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def sliding(rows: DataFrame, size: str = "1 day", step: str = "12 hours") -> DataFrame:
    return rows.groupBy(F.window("ts", size, step).alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(rows: DataFrame, gap: str = "6 hours") -> DataFrame:
    return rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(rows: DataFrame) -> DataFrame:
    return rows.dropDuplicatesWithinWatermark(["event_id"])


def series_words(rows: DataFrame, n: int, w: int, inner: list[list[float]], stride: int = 1) -> DataFrame:
    """key, at, word: the word of the last n readings of each event type, after every stride readings. State: n values a key."""
    cuts = np.array(inner, float)

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held, seen = (list(state.get[0]), state.get[1]) if state.exists else ([], 0)
        new = pd.concat(list(batches)).sort_values(["ts", "event_id"])["value"].tolist()
        at, cut = [], []
        for v in new:
            held.append(float(v))
            seen += 1
            del held[:-n]
            if len(held) == n and (seen - n) % stride == 0:
                at.append(seen)
                cut.append(list(held))
        spelt = words.spell(core.symbols(core.dft(core.znorm(np.array(cut)), w), cuts)) if cut else []
        state.update((held, seen))
        yield pd.DataFrame({"key": [key[0]] * len(at), "at": at, "word": spelt})

    return rows.select("event_type", "ts", "event_id", "value").groupBy("event_type").applyInPandasWithState(step, "key string, at bigint, word string", "held array<double>, seen bigint", "append", GroupStateTimeout.NoTimeout)


class Inserter:
    """foreachBatch sink that keeps an index up to date; a batch that comes again is left out."""

    def __init__(self, index: trie.Index):
        self.index, self.done = index, set()

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        if batch_id not in self.done:
            self.index = trie.insert_batch(self.index, batch.select("series_id", "values"))
            self.done.add(batch_id)


def insert_stream(index: trie.Index, series: DataFrame) -> trie.Index:
    sink = Inserter(index)
    run = series.writeStream.foreachBatch(sink).option("checkpointLocation", tempfile.mkdtemp(prefix="stream-")).trigger(availableNow=True).start()
    run.awaitTermination()
    return sink.index


def continuous_knn(index: trie.Index, queries: DataFrame, k: int, path: str):
    """Streamed queries (query_id, values) answered batch by batch against a fixed index, written to path."""
    answer = lambda batch, _: search.exact_knn_many(index, batch, k).write.mode("append").parquet(path)
    return queries.writeStream.foreachBatch(answer).option("checkpointLocation", tempfile.mkdtemp(prefix="stream-")).trigger(availableNow=True).start()


def standing_range(rows: DataFrame, query_coeffs: np.ndarray, breaks: dict, n: int, eps: float) -> DataFrame:
    """Streamed words whose bound to a standing query is within eps; the caller refines them."""
    lo, hi = core.edges(breaks)
    table = core.gap_table(query_coeffs, lo, hi, core.weights(n, len(query_coeffs)))

    @F.pandas_udf("double")
    def bound(word: pd.Series) -> pd.Series:
        return pd.Series(core.lb_word(np.array([words.symbols_of(x) for x in word]), table) if len(word) else [])

    return rows.withColumn("bound", bound("word")).filter(F.col("bound") <= eps)


def drift(rows: DataFrame, c: int) -> DataFrame:
    """key, edge_share: how much of the words' symbols are the lowest or highest (2 / c when the breakpoints still fit)."""
    low, high = chr(words.BASE), chr(words.BASE + c - 1)
    edge = F.length("word") - F.length(F.translate("word", low + high, ""))
    return rows.groupBy("key").agg((F.sum(edge) / F.sum(F.length("word"))).alias("edge_share"))
