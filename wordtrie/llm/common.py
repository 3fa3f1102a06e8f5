"""Helpers shared by the training-data operators."""

from __future__ import annotations

import itertools
import os
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows of a key from which a join treats the key as hot: at least HOT_ROWS, and at least 1/HOT_KEYS of all
#: rows. So at most HOT_KEYS keys can be hot, whatever the size of the data, and their side can be broadcast.
HOT_ROWS, HOT_KEYS = 2_000, 1_000
#: The six white-space bytes that the contracts name.
SPACES = b" \t\n\x0b\x0c\r"
#: Characters of text that one vectorised step works on, so that its arrays stay within a few dozen MB.
STEP = 1 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession) -> str:
    """A new folder that driver and executors share: under spark.checkpoint.dir, or a local one where that is unset (tests)."""
    top = spark.conf.get("spark.checkpoint.dir", None)
    if not top:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        top = held.get() if held.isDefined() else None
    if not top:
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="stages-"))
        top = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return f"{top.rstrip('/')}/{uuid.uuid4().hex}"


def staged(df: DataFrame) -> DataFrame:
    """Cut lineage: write to the shared folder, read again. A lost executor costs only its own tasks."""
    spark, path = df.sparkSession, scratch(df.sparkSession)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def slots(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def attach(left: DataFrame, right: DataFrame, keys: list[str], heavy: DataFrame | None = None) -> DataFrame:
    """left LEFT JOIN right on keys, right having one row a key, without a hot key landing in one task.

    heavy: the keys of left with their row counts as "n_rows" (default: counted here, pre-aggregated). Keys from
    HOT_ROWS and 1/HOT_KEYS of all rows on are at most HOT_KEYS, so their rows of right are broadcast; left rows
    that this has served take a random negative salt in the second, shuffled join and so spread evenly.
    """
    values = [c for c in right.columns if c not in keys]
    if heavy is None:
        heavy = left.groupBy(*keys).agg(F.count(F.lit(1)).alias("n_rows"))
    sizes = heavy.agg(F.sum("n_rows").alias("n"), F.max("n_rows").alias("most")).first()
    least = max(HOT_ROWS, (sizes["n"] or 0) // HOT_KEYS)
    if (sizes["most"] or 0) < least:
        return left.join(right, keys, "left")
    hot_keys = heavy.filter(F.col("n_rows") >= least).select(*keys)
    hot = hot_keys.join(right, keys, "inner").withColumn("__hot", F.lit(True))
    served = left.join(F.broadcast(hot), keys, "left")
    salt = F.when(F.col("__hot"), F.xxhash64(F.monotonically_increasing_id())).alias("__salt")
    cold = right.select(*keys, *[F.col(c).alias(f"__c_{c}") for c in values], F.lit(0).cast("bigint").alias("__salt"))
    served = served.withColumn("__salt", F.coalesce(salt, F.lit(0).cast("bigint")))
    out = served.join(cold, [*keys, "__salt"], "left")
    kept = [c for c in left.columns if c not in keys]
    return out.select(*keys, *kept, *[F.when(F.col("__hot"), F.col(c)).otherwise(F.col(f"__c_{c}")).alias(c) for c in values])


def rows_kept(docs: DataFrame, kept: DataFrame) -> DataFrame:
    """The rows of docs, with all their columns, whose doc_id and text's xxhash64 (text_key) are in kept."""
    kept = kept.select(F.col("doc_id").alias("_id"), F.col("text_key").alias("_key"))
    same = docs["doc_id"].eqNullSafe(F.col("_id")) & (F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == F.col("_key"))
    return docs.join(kept.hint("shuffle_hash"), same, "left_semi")


def one_row_kept(docs: DataFrame, kept: DataFrame, group: str) -> DataFrame:
    """The rows of docs, with all their columns, that stay when each group of kept (doc_id, text_key, group) keeps one row.

    Groups are counted pre-aggregated; only rows of a (doc_id, text_key) that several kept rows have are dealt by it, and
    each task has reduced them to one row before. Which of them stays, where other columns differ, isn't defined.
    """
    chosen = kept.groupBy(group).agg(F.min(F.struct("doc_id", "text_key")).alias("row"), F.count(F.lit(1)).alias("n_rows"))
    chosen = staged(chosen.select("row.doc_id", "row.text_key", "n_rows"))
    alone, tied = rows_kept(docs, chosen.filter("n_rows = 1")), chosen.filter("n_rows > 1")
    if not tied.head(1):
        return alone
    again = rows_kept(docs, tied).withColumn("__key", F.xxhash64(F.coalesce("text", F.lit(""))))
    return alone.unionByName(again.dropDuplicates(["doc_id", "__key"]).drop("__key"))


def pieces_of(batch: pa.RecordBatch, column: str = "text", step: int = STEP):
    """Cut an Arrow batch into slices of about step bytes of text (a longer text alone); nulls count as nothing."""
    texts = batch.column(column)
    kind = np.int64 if pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type) else np.int32
    n = len(texts)
    if not n:
        return
    ends = np.frombuffer(texts.buffers()[1], kind, n + 1, texts.offset * np.dtype(kind).itemsize)
    begin = 0
    while begin < n:
        end = max(begin + 1, int(np.searchsorted(ends, ends[begin] + step, "right")) - 1)
        yield batch.slice(begin, end - begin)
        begin = end


def text_bytes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string array end to end, and the n + 1 limits of its texts; null is empty."""
    if texts.null_count:
        texts = texts.fill_null("")
    texts = pa.concat_arrays([texts.cast(pa.large_binary())])
    ends = np.frombuffer(texts.buffers()[1], np.int64, len(texts) + 1, texts.offset * 8)
    data = texts.buffers()[2]
    flat = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return flat[ends[0] : ends[-1]], ends - ends[0]


def limits(counts: np.ndarray) -> np.ndarray:
    out = np.zeros(len(counts) + 1, np.int64)
    np.cumsum(counts, out=out[1:])
    return out


def sums(values: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Sum of each slice of values between consecutive ends, empty slices being 0."""
    total = np.zeros(len(values) + 1, np.result_type(values, np.int64))
    np.cumsum(values, out=total[1:])
    return total[ends[1:]] - total[ends[:-1]]


def ranges(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """starts[0], starts[0] + 1, ... (counts[0] of them), then those of starts[1], and so on."""
    at = limits(counts)
    return np.arange(at[-1]) - np.repeat(at[:-1] - starts, counts)


def mixed(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads 64-bit values over all bits."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(29))
    x = x * np.uint64(0xA3B195354A39B70D)
    return x ^ (x >> np.uint64(32))


class Growing:
    """An array that is appended to, with or without first values."""

    def __init__(self, kind, *first):
        self.room, self.used = np.zeros(1 << 16, kind), 0
        for value in first:
            self.add(value)

    def add(self, values) -> None:
        need = self.used + np.size(values)
        if need > len(self.room):
            self.room = np.concatenate([self.room, np.zeros(max(len(self.room), need - len(self.room)), self.room.dtype)])
        self.room[self.used : need] = values
        self.used = need


class Rolling:
    """Polynomial hashes modulo 2**64 of any range of a symbol array, from prefix sums.

    Some ranges that differ share a hash by construction, so it may bring things together or choose among them, but what is
    equal is decided by the symbols or a digest of them.
    """

    BASE = 0x9E3779B97F4A7C15
    _powers: tuple[np.ndarray, np.ndarray] | None = None

    def __init__(self, symbols: np.ndarray):
        n = len(symbols)
        if Rolling._powers is None or len(Rolling._powers[0]) < n + 1:
            room = max(n + 1, 2 * STEP)
            both = []
            for base in (self.BASE, pow(self.BASE, -1, 1 << 64)):
                steps = np.full(room, base, np.uint64)
                steps[0] = 1
                both.append(np.multiply.accumulate(steps))
            Rolling._powers = tuple(both)
        self.back = Rolling._powers[1]
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(symbols * Rolling._powers[0][:n], out=self.sums[1:])

    def of(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        return mixed((self.sums[ends] - self.sums[starts]) * self.back[starts] + (ends - starts).astype(np.uint64))

    def grams(self, k: int) -> np.ndarray:
        n = len(self.sums) - k
        return mixed((self.sums[k:] - self.sums[:-k]) * self.back[:n]) if n > 0 else np.zeros(0, np.uint64)


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def groups_of(batches, column: str):
    """From Arrow batches sorted by a column: a table for each run of whole groups, as they come.

    Only the last group of a batch is held back, until the next batch shows where it ends.
    """
    held: list[pa.Table] = []
    for batch in itertools.chain(batches, [None]):
        if batch is None:
            if held:
                yield pa.concat_tables(held).combine_chunks()
            return
        if not batch.num_rows:
            continue
        rows = pa.Table.from_batches([batch])
        keys = batch.column(column)
        first, last = keys[0].as_py(), keys[len(keys) - 1].as_py()
        if first == last:
            if held and held[0].column(column)[0].as_py() != first:
                yield pa.concat_tables(held).combine_chunks()
                held = []
            held.append(rows)
            continue
        values = keys.to_numpy(zero_copy_only=False)
        cut = int(np.flatnonzero(values != last)[-1]) + 1
        yield pa.concat_tables([*held, rows.slice(0, cut)]).combine_chunks()
        held = [rows.slice(cut)]


def vocabulary(name: str) -> str:
    """Where a public tokenizer's file is on this machine."""
    from wordtrie import _tokenizer_assets

    return _tokenizer_assets.path(name)


def single_threaded() -> None:
    """Before a tokenizer library is first used: a task has one core."""
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    os.environ.setdefault("RAYON_NUM_THREADS", "1")
