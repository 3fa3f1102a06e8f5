"""Windows that are cut where they are read: recordings are held in pieces, so overlapping windows are never written."""

from __future__ import annotations

import dataclasses
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .series import PLACES, source_of, start_of, window_id

#: Bytes of windows' values that a task holds at a time.
BATCH = 1 << 22
PIECES = "source_id bigint, begin bigint, windows int, values array<double>"


def lists(rows: list[np.ndarray]) -> pa.Array:
    """Rows of floats as an Arrow list column."""
    ends = np.cumsum([0, *map(len, rows)]).astype(np.int32)
    return pa.ListArray.from_arrays(ends, np.concatenate([np.zeros(0), *rows]))


class _Piecewise:
    """Pieces of recordings whose readings come in order, recording by recording; a piece holds the values of so many windows."""

    def __init__(self, n: int, stride: int, most: int, walk: bool):
        self.n, self.stride, self.most, self.walk = n, stride, most, walk
        self.source, self.out = None, []

    def add(self, source: int, values: np.ndarray, mean: float) -> None:
        if source != self.source:
            self.close()
            self.source, self.begin, self.at, self.sum, self.held, self.size = source, 0, 0, None, [], 0
        if self.walk:
            values = values - mean
            values = np.cumsum(values) if self.sum is None else np.cumsum(np.r_[self.sum, values])[1:]
            self.sum = values[-1]
        skip = max(0, self.begin - self.at)  # strides beyond n leave readings between windows
        self.at += len(values)
        self.held.append(values[skip:])
        self.size += len(values[skip:])
        if self.size >= (self.most - 1) * self.stride + self.n:
            self.cut()

    def cut(self, last: bool = False) -> None:
        """Gives the pieces that are whole, and at a recording's end its last windows."""
        held, whole, step = np.concatenate([np.zeros(0), *self.held]), (self.most - 1) * self.stride + self.n, self.most * self.stride
        while len(held) >= (self.n if last else whole):
            windows = min(self.most, (len(held) - self.n) // self.stride + 1)
            self.out.append((self.source, self.begin, windows, held[: (windows - 1) * self.stride + self.n]))
            self.begin, held = self.begin + step, held[step:].copy()
        self.held, self.size = [held], len(held)

    def close(self) -> None:
        if self.source is not None:
            self.cut(last=True)

    def batch(self) -> pa.RecordBatch:
        rows, self.out = self.out, []
        columns = [pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.int32()), lists([r[3] for r in rows])]
        return pa.RecordBatch.from_arrays(columns, names=["source_id", "begin", "windows", "values"])


@dataclasses.dataclass
class Cut:
    """The windows of n values at multiples of stride of recordings, which are in pieces of most windows each.

    pieces: source_id, begin, windows, values; in an index also leaves, those of its windows in order.
    """

    pieces: DataFrame
    n: int
    stride: int
    most: int

    @property
    def sparkSession(self):
        return self.pieces.sparkSession

    def count(self) -> int:
        return self.pieces.agg(F.sum("windows")).first()[0] or 0

    def ids(self) -> DataFrame:
        """series_id of all windows."""
        at = F.explode(F.sequence(F.lit(0).cast("bigint"), (F.col("windows") - 1).cast("bigint")))
        return self.pieces.select("source_id", "begin", at.alias("_w")).select(window_id(F.col("source_id"), F.col("begin") + F.col("_w") * self.stride).alias("series_id"))

    def begin_of(self, series_id: str = "series_id"):
        """Where the piece that holds a window begins, and the window's place in it."""
        start, step = start_of(series_id).cast("bigint"), self.stride * self.most
        begin = F.floor(start / step) * step
        return begin.cast("bigint"), start - begin

    def some(self, chosen: DataFrame) -> DataFrame:
        """series_id, values of the few windows that chosen (series_id) names."""
        begin, place = self.begin_of()
        at = chosen.select("series_id", source_of("series_id").alias("source_id"), begin.alias("begin"), place.alias("_p"))
        return self.pieces.join(F.broadcast(at), ["source_id", "begin"]).select("series_id", F.slice("values", (F.col("_p") + 1).cast("int"), self.n).alias("values"))

    def each(self, run, schema: str, columns=("values",), wanted=None) -> DataFrame:
        """run's rows; it gets batches of series_id and of columns: values, packed (bytes of what make gives of them), leaf, or names of made columns.

        columns holds names or (name, Arrow's function of the windows' values as rows). With wanted, windows of other leaves aren't cut.
        """
        n, stride, leaves = self.n, self.stride, "leaf" in columns
        step = max(1, BATCH // (8 * n))

        def batch(ids, x, names):
            ids, x = np.concatenate(ids), np.concatenate(x)
            made = []
            for c in columns:
                if c == "leaf":
                    made.append(pa.array(np.concatenate(names), pa.string()))
                elif c == "values":
                    made.append(pa.ListArray.from_arrays(np.arange(0, len(x) * n + 1, n, dtype=np.int32), x.ravel()))
                else:
                    made.append(c[1](x))
            return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), *made], names=["series_id", *(c if isinstance(c, str) else c[0] for c in columns)])

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, x, names, held = [], [], [], 0
            for rows in batches:
                source, begin, windows = (rows.column(c).to_numpy() for c in ("source_id", "begin", "windows"))
                for i in range(rows.num_rows):
                    at = np.arange(windows[i])
                    if leaves:
                        own = np.array(rows.column("leaves")[i].as_py(), object)
                        if wanted is not None:
                            at = at[[leaf in wanted for leaf in own]]
                    if not len(at):
                        continue
                    values = rows.column("values")[i].values.to_numpy(zero_copy_only=False)
                    view = np.lib.stride_tricks.sliding_window_view(values, n)[::stride]
                    for a in range(0, len(at), step):
                        some = at[a : a + step]
                        ids.append(source[i] * PLACES + begin[i] + some * stride)
                        x.append(view[some])
                        names.append(own[some] if leaves else None)
                        held += len(some)
                        if held >= step:
                            yield batch(ids, x, names)
                            ids, x, names, held = [], [], [], 0
            if held:
                yield batch(ids, x, names)

        rows = self.pieces.select("source_id", "begin", "windows", "values", *(["leaves"] if leaves else []))
        return rows.mapInArrow(lambda batches: run(cut(batches)), schema)

    def made(self, kernel, names=("coeffs",), schema: str = "coeffs array<double>", leaf: bool = False) -> DataFrame:
        """series_id, leaf if asked, and what the kernel makes of the values."""
        return self.each(lambda batches: batches, "series_id bigint, " + "leaf string, " * leaf + schema, (*(["leaf"] * leaf), *((name, kernel) for name in names)))

    def windows(self) -> DataFrame:
        return self.each(lambda batches: batches, "series_id bigint, values array<double>")


def matrix_column(x: np.ndarray) -> pa.Array:
    """Rows of numbers, all of one length, as an Arrow list column."""
    x = np.ascontiguousarray(x)
    return pa.ListArray.from_arrays(np.arange(0, x.size + 1, x.shape[1], dtype=np.int32), x.ravel())


def pieces(readings: DataFrame, key: str, order: list[str], value: str, n: int, stride: int, walk: bool = True) -> Cut:
    """The windows of the recordings' walks (or of the readings), without ever gathering a recording: tasks take its readings in order.

    The same windows as series.windows has of series.walk of series.assemble: a recording with nulls or NaN has none.
    """
    most = max(1, -(-4 * n // stride))
    source = F.col(key).cast("bigint")
    rows = readings.filter(F.col(key).isNotNull()).select(source.alias("source_id"), *order, F.col(value).cast("double").alias("_v"))
    every = W.partitionBy("source_id").orderBy(*order, "_v").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    ordered = rows.withColumn("_m", F.avg("_v").over(every)).withColumn("_bad", F.count_if(F.col("_v").isNull() | F.isnan("_v")).over(every))
    ordered = ordered.filter("_bad = 0").sortWithinPartitions("source_id", *order, "_v").select("source_id", "_v", "_m")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made = _Piecewise(n, stride, most, walk)
        for rows in batches:
            if not rows.num_rows:
                continue
            of, values, mean = (rows.column(c).to_numpy() for c in ("source_id", "_v", "_m"))
            edge = np.flatnonzero(np.r_[True, of[1:] != of[:-1], True]).tolist()
            for a, b in zip(edge[:-1], edge[1:]):
                made.add(int(of[a]), values[a:b], mean[a])
                if sum(len(r[3]) for r in made.out) * 8 > BATCH:
                    yield made.batch()
        made.close()
        if made.out:
            yield made.batch()

    return Cut(ordered.mapInArrow(run, PIECES), n, stride, most)


def with_leaves(cut: Cut, placed: DataFrame, stage) -> Cut:
    """The same windows with their leaves beside them; placed: series_id, leaf of every window."""
    begin, place = cut.begin_of()
    rows = placed.select(source_of("series_id").alias("source_id"), begin.alias("begin"), F.struct(place.alias("p"), "leaf").alias("r"))
    rows = rows.groupBy("source_id", "begin").agg(F.array_sort(F.collect_list("r")).alias("r")).select("source_id", "begin", F.col("r.leaf").alias("leaves"))
    return dataclasses.replace(cut, pieces=stage(cut.pieces.join(rows, ["source_id", "begin"])))
