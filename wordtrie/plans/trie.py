"""The prefix trie over Fourier words: bulk builds, batch insertion and removal, invariants.

The shape doesn't depend on the order of insertion: a prefix is an internal node exactly if more than th words have
it and it is shorter than a word, and a word's leaf is its shortest prefix that is not internal. So a build is counting.
"""

from __future__ import annotations

import contextlib
import dataclasses
import json
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import binning, core, cuts, reduce, words
from ..params import EXACT_ROWS, Params

MEMBER = "series_id bigint, word string, coeffs array<double>, leaf string"


@dataclasses.dataclass
class Index:
    """series: series_id, values, coeffs, word, leaf, packed (what searches compare: the normalised values' bytes). nodes: prefix, parent, depth, is_leaf, n_series, box_lo, box_hi, overflow."""

    series: DataFrame
    nodes: DataFrame
    breaks: dict
    params: Params
    #: The reduction that boxes are over; indexes other than the trie have no breakpoints, and leaves alone as nodes.
    method: str = "dft"

    @property
    def leaves(self) -> DataFrame:
        return self.nodes.filter("is_leaf")

    def read(self, columns: tuple[str, ...], run, schema: str, keep=None, wanted: set[str] | None = None) -> DataFrame:
        """run's rows from Arrow batches of the members' columns; keep lets the wanted leaves through, and perhaps others."""
        rows = self.series.select(*columns)
        return (rows if keep is None else rows.filter(keep)).mapInArrow(run, schema)


@dataclasses.dataclass
class CutIndex(Index):
    """An index of windows that stay in their recordings' pieces, with their leaves beside them: what members are made of is made when they are read."""

    cut: cuts.Cut | None = None

    def made(self, column: str):
        """An Arrow function of the windows' values as rows that makes a column."""
        p, kernel = self.params, reduce.REDUCTIONS[self.method][0]
        held = (lambda x: core.znorm(x)) if p.normalise else (lambda x: x)
        if column == "packed":
            return lambda x: pa.array([row.tobytes() for row in held(x)], pa.binary())
        reduced = (lambda x: core.dft(held(x), p.w, p.normalise)) if self.method == "dft" else (lambda x: kernel(held(x), p.w))
        if column == "coeffs":
            return lambda x: cuts.matrix_column(reduced(x))
        inner = np.array(self.breaks["inner"], float)
        return lambda x: pa.array(words.spell(core.symbols(reduced(x), inner)), pa.string())

    def read(self, columns: tuple[str, ...], run, schema: str, keep=None, wanted: set[str] | None = None) -> DataFrame:
        some = tuple(c if c in ("leaf", "values") else (c, self.made(c)) for c in columns if c != "series_id")
        return self.cut.each(run, schema, some, wanted)

    def members(self, *columns: str) -> DataFrame:
        kinds = {"values": "array<double>", "coeffs": "array<double>", "word": "string", "leaf": "string", "packed": "binary"}
        return self.read(columns, lambda batches: batches, ", ".join(["series_id bigint", *(f"{c} {kinds[c]}" for c in columns)]))


def cut_index(cut: cuts.Cut, placed: DataFrame, breaks: dict, p: Params, method: str = "dft") -> CutIndex:
    """Without nodes as yet; placed: series_id, leaf of every window."""
    index = CutIndex(None, None, breaks, p, method, cuts.with_leaves(cut, placed, staged))
    index.series = index.members("values", "coeffs", *(["word"] if breaks else []), "leaf", "packed")
    return index


#: The folders given since each room was entered, the innermost last.
_rooms: list[list[str]] = []


def scratch(spark: SparkSession) -> str:
    top = spark.conf.get("spark.checkpoint.dir", None)
    if not top:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if not held.isDefined():
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="index-"))
            held = spark.sparkContext._jsc.sc().getCheckpointDir()
        top = held.get()
    path = f"{top.rstrip('/')}/{uuid.uuid4().hex}"
    if _rooms:
        _rooms[-1].append(path)
    return path


#: Bytes of a row group that a writing task holds in memory: long series would fill Parquet's own 128 MB in every task at once.
ROW_GROUP = 1 << 24


#: Removes an action's shuffle files at its end; without it they stay until the driver's objects are collected.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def tidied(spark: SparkSession):
    """Shuffle files of the actions inside go at the end of each."""
    before = spark.conf.get(CLEANUP, None)
    if before is not None:
        spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        if before is not None:
            spark.conf.set(CLEANUP, before)


@contextlib.contextmanager
def room(spark: SparkSession):
    """What is staged inside, and the shuffles made there, are needed inside only: their files go when the room is left."""
    mine: list[str] = []
    _rooms.append(mine)
    try:
        with tidied(spark):
            yield
    finally:
        _rooms.pop()
        for path in mine:
            folder = spark._jvm.org.apache.hadoop.fs.Path(path)
            folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)


def staged(df: DataFrame) -> DataFrame:
    """Written to the folder that all executors share and read again: later steps don't repeat it, and survive lost executors."""
    path = scratch(df.sparkSession)
    with tidied(df.sparkSession):
        df.write.option("parquet.block.size", ROW_GROUP).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def stored(members: DataFrame, p: Params) -> DataFrame:
    """Members written with their normalised values packed: searches read those as they are, without a list to unpack or normalise."""

    @F.pandas_udf("binary")
    def pack(values: pd.Series) -> pd.Series:
        if not len(values):
            return pd.Series([], dtype=object)
        x = np.stack(values.to_numpy()).astype(float)
        return pd.Series([row.tobytes() for row in (core.znorm(x) if p.normalise else x)])

    return staged(members.withColumn("packed", pack("values")))


def represent(series: DataFrame, p: Params, breaks: dict | None = None) -> tuple[DataFrame, dict]:
    """Normalise, transform, learn breakpoints (unless given) and spell words."""
    rows = staged(reduce.reduce(series, p.w, normalise=p.normalise))
    if breaks is None:
        exact = rows.count() <= EXACT_ROWS if p.exact is None else p.exact
        breaks = binning.learned(binning.pcb_width(rows, p.c) if p.binning == "width" else binning.pcb_depth(rows, p.c, exact))
    return words.to_word(rows, breaks), breaks


# ---------------------------------------------------------------- builds


def assign_by_levels(members: DataFrame, w: int, th: int) -> DataFrame:
    """members with their leaf, one level a round: prefixes with more than th words go on to the next."""
    active, done = members, []
    for depth in range(1, w + 1):
        active = active.withColumn("_p", words.prefix("word", depth))
        if depth == w:
            done.append(active.withColumn("leaf", F.col("_p")).drop("_p"))
            break
        full = active.groupBy("_p").agg(F.count(F.lit(1)).alias("_n")).filter(F.col("_n") > th).select("_p")
        full = staged(full)
        done.append(active.join(full, "_p", "left_anti").withColumn("leaf", F.col("_p")).drop("_p"))
        if not full.head(1):
            break
        active = active.join(full, "_p", "left_semi").drop("_p")
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out


def plan_cuts(members: DataFrame, w: int, target: int) -> list[str]:
    """Prefixes that no two of overlap, cover all words and have at most target of them (or all symbols).

    Only prefixes above target are counted deeper. Their parents have more than target >= th words, so cuts are nodes or
    below nodes that are internal for sure.
    """
    cuts, heavy = [], members.select("word")
    for depth in range(1, w + 1):
        counts = heavy.groupBy(words.prefix("word", depth).alias("p")).agg(F.count(F.lit(1)).alias("n")).collect()
        large = [r["p"] for r in counts if r["n"] > target and depth < w]
        cuts += [r["p"] for r in counts if r["n"] <= target or depth == w]
        if not large:
            return cuts
        heavy = heavy.filter(words.prefix("word", depth).isin(large))
    return cuts


def local_leaves(sorted_words: list[str], start: int, w: int, th: int) -> list[tuple[int, int, int]]:
    """(first, last + 1, depth) of the leaves over a sorted run of words that share start symbols."""
    out, todo = [], [(0, len(sorted_words), start)]
    while todo:
        a, b, depth = todo.pop()
        if b - a <= th or depth == w:
            out.append((a, b, depth))
            continue
        at = a
        while at < b:
            key, lo, hi = sorted_words[at][depth], at + 1, b
            while lo < hi:  # the first word whose next symbol differs
                mid = (lo + hi) // 2
                lo, hi = (mid + 1, hi) if sorted_words[mid][depth] == key else (lo, mid)
            todo.append((at, lo, depth + 1))
            at = lo
    return out


class LeafDepths:
    """Depths of the leaves of sorted words that come bit by bit; words of one cut have the cut's length in common.

    A prefix of a word has more than th words if it is shared by th + 1 neighbours in order around it. So a word's leaf is one symbol
    longer than the longest prefix that any two words th places apart, at or around it, share. Only th words are held back.
    """

    def __init__(self, w: int, th: int, least: int):
        self.w, self.th, self.least = w, th, least
        self.words = np.zeros((0, w), np.uint32)  # of the last th words whose depth isn't known, and th before them
        self.shared = np.zeros(0, np.int64)  # the prefix that each of the held words shares with the one th places on
        self.before = 0  # how many of the held words have their depth

    def add(self, spelt: list[str], last: bool = False) -> np.ndarray:
        """The depths that are known now, in order."""
        if len(spelt):
            self.words = np.concatenate([self.words, np.array(spelt, f"U{self.w}").view(np.uint32).reshape(len(spelt), self.w)])
        n, th = len(self.words), self.th
        fresh = max(0, n - th - len(self.shared))
        a = len(self.shared)
        same = self.words[a : a + fresh] == self.words[a + th : a + th + fresh]
        self.shared = np.concatenate([self.shared, np.where(same.all(axis=1), self.w, same.argmin(axis=1))])
        ready = n if last else len(self.shared)
        padded_ = np.full(n + th, -1)
        padded_[th : th + len(self.shared)] = self.shared
        depths = _greatest(padded_, th + 1)[self.before : ready]
        out = np.clip(depths + 1, self.least, self.w)
        # hold th words before the first one that is open, since their shared prefixes reach to it
        cut = max(0, ready - th)
        self.words, self.shared, self.before = self.words[cut:], self.shared[cut:], ready - cut
        return out


def _greatest(values: np.ndarray, width: int) -> np.ndarray:
    """The greatest of each width consecutive values."""
    n = len(values) - width + 1
    blocks = np.full(-(-len(values) // width) * width, np.iinfo(values.dtype).min, values.dtype)
    blocks[: len(values)] = values
    blocks = blocks.reshape(-1, width)
    ahead = np.maximum.accumulate(blocks, axis=1).ravel()
    back = np.maximum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.maximum(back[:n], ahead[width - 1 : width - 1 + n])


def assign(members: DataFrame, w: int, th: int, target: int = 1_000_000) -> DataFrame:
    """members with their leaf, by one shuffle: rows meet by cut in order of their words, and go through with th of them held back."""
    target = max(target, th)
    cuts = plan_cuts(members, w, target)
    by_length: dict[int, set[str]] = {}
    for c in cuts:
        by_length.setdefault(len(c), set()).add(c)
    shared = members.sparkSession.sparkContext.broadcast(by_length)

    @F.pandas_udf("string")
    def cut_of(word: pd.Series) -> pd.Series:
        lengths = sorted(shared.value)
        return pd.Series([next(v[:k] for k in lengths if v[:k] in shared.value[k]) for v in word], dtype=object)

    columns = members.columns

    def build(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cut, open_, depths = None, [], None

        def grown(found: np.ndarray) -> Iterator[pd.DataFrame]:
            """The first rows that are held, with their leaves."""
            while len(found):
                rows = open_.pop(0)
                part, found = found[: len(rows)], found[len(rows) :]
                if len(part) < len(rows):
                    open_.insert(0, rows.iloc[len(part) :])
                    rows = rows.iloc[: len(part)]
                yield rows.assign(leaf=[v[:k] for v, k in zip(rows["word"], part.tolist())])[[*columns, "leaf"]]

        for batch in batches:
            for name, rows in batch.groupby("_cut", sort=False):
                if name != cut:
                    if depths is not None:
                        yield from grown(depths.add([], last=True))
                    cut, depths = name, LeafDepths(w, th, len(name))
                open_.append(rows)
                yield from grown(depths.add(rows["word"].tolist()))
        if depths is not None:
            yield from grown(depths.add([], last=True))

    schema = members.schema.add("leaf", "string")
    n = int(members.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = members.withColumn("_cut", cut_of("word")).repartition(n, "_cut").sortWithinPartitions("_cut", "word")
    return placed.mapInPandas(build, schema)


def node_table(assigned: DataFrame, w: int, th: int) -> DataFrame:
    """All nodes but the root, with counts and boxes: leaves from their members, parents from leaves."""
    size = [(f"_{i}", F.col("coeffs")[i]) for i in range(w)]
    boxes = [F.min(c).alias(f"lo{n}") for n, c in size] + [F.max(c).alias(f"hi{n}") for n, c in size]
    leaves = staged(assigned.groupBy("leaf").agg(F.count(F.lit(1)).alias("n_series"), *boxes))
    up = leaves.withColumn("prefix", F.explode(F.transform(F.sequence(F.lit(1), F.length("leaf")), lambda k: F.substring(F.col("leaf"), F.lit(1), k))))
    again = [F.min(f"lo_{i}").alias(f"lo_{i}") for i in range(w)] + [F.max(f"hi_{i}").alias(f"hi_{i}") for i in range(w)]
    nodes = up.groupBy("prefix").agg(F.sum("n_series").alias("n_series"), F.max((F.col("leaf") == F.col("prefix")).cast("int")).alias("leaf"), *again)
    depth = F.length("prefix")
    return nodes.select(
        "prefix", F.substring(F.col("prefix"), F.lit(1), depth - 1).alias("parent"), depth.alias("depth"), (F.col("leaf") == 1).alias("is_leaf"), "n_series",
        F.array(*[f"lo_{i}" for i in range(w)]).alias("box_lo"), F.array(*[f"hi_{i}" for i in range(w)]).alias("box_hi"), ((F.col("leaf") == 1) & (F.col("n_series") > th)).alias("overflow"),
    )


def represent_cut(cut: cuts.Cut, p: Params, breaks: dict | None = None) -> tuple[DataFrame, dict]:
    """series_id, word of the windows, which are made again for the breakpoints and for the words."""
    made = CutIndex(None, None, breaks or {}, p)
    if breaks is None:
        exact = cut.count() <= EXACT_ROWS if p.exact is None else p.exact
        rows = cut.made(made.made("coeffs"))
        if p.binning == "width":
            made.breaks = binning.learned(binning.pcb_width(rows, p.c))
        elif not exact:
            made.breaks = binning.learned(binning.pcb_depth(rows, p.c, False))
        else:  # values are put in order a few coefficients at a time
            for a in range(0, p.w, TOGETHER):
                some = binning.learned(binning.pcb_depth(rows.withColumn("coeffs", F.slice("coeffs", a + 1, TOGETHER)), p.c))
                made.breaks = {k: made.breaks.get(k, []) + v for k, v in some.items()}
    return staged(cut.made(made.made("word"), ("word",), "word string")), made.breaks


#: Coefficients whose values are put in order at a time, where they are made again for each.
TOGETHER = 32


def build(series: DataFrame | cuts.Cut, p: Params, breaks: dict | None = None, one_shuffle: bool = True, target: int = 1_000_000) -> Index:
    if isinstance(series, cuts.Cut):
        spelt, breaks = represent_cut(series, p, breaks)
        grown = assign(spelt, p.w, p.th, target) if one_shuffle else assign_by_levels(spelt, p.w, p.th)
        index = cut_index(series, grown.select("series_id", "leaf"), breaks, p)
        index.nodes = staged(node_table(index.members("coeffs", "leaf"), p.w, p.th))
        return index
    spelt, breaks = represent(series, p, breaks)
    grown = assign(spelt, p.w, p.th, target) if one_shuffle else assign_by_levels(spelt, p.w, p.th)
    grown = stored(grown, p)
    return Index(grown, staged(node_table(grown, p.w, p.th)), breaks, p)


# ---------------------------------------------------------------- changes


def route(spelt: DataFrame, nodes: DataFrame) -> DataFrame:
    """Each word's leaf where there is one (else null): all its prefixes meet the leaves by an equal join."""
    leaves = nodes.filter("is_leaf").select(F.col("prefix").alias("leaf"))
    up = spelt.select("*", F.explode(F.transform(F.sequence(F.lit(1), F.length("word")), lambda k: F.substring(F.col("word"), F.lit(1), k))).alias("_p"))
    hit = up.join(leaves, F.col("_p") == F.col("leaf")).drop("_p")
    return spelt.join(hit.select("series_id", "leaf"), "series_id", "left")


def insert_batch(index: Index, new: DataFrame) -> Index:
    """A new version with more series: only leaves that the batch makes too full are split, below their own prefix."""
    p = index.params
    spelt, _ = represent(new, p, index.breaks)
    # a word without a leaf hangs under the deepest internal node that is its prefix: as a new leaf one symbol longer
    inner = index.nodes.filter("NOT is_leaf").select(F.col("prefix").alias("_p"), F.lit(True).alias("_inner"))
    up = spelt.select("series_id", "word", F.explode(F.transform(F.sequence(F.lit(0), F.length("word") - 1), lambda k: F.substring(F.col("word"), F.lit(1), k))).alias("_p"))
    deepest = up.join(inner, "_p", "left").filter((F.col("_p") == "") | F.col("_inner")).groupBy("series_id", "word").agg(F.max(F.length("_p")).alias("_d"))
    placed = staged(spelt.join(deepest, ["series_id", "word"]).withColumn("leaf", F.substring(F.col("word"), F.lit(1), F.col("_d") + 1)).drop("_d"))
    together = index.series.select(placed.columns).unionByName(placed)
    touched = placed.select("leaf").distinct()
    full = together.join(touched, "leaf", "left_semi").groupBy("leaf").agg(F.count(F.lit(1)).alias("n")).filter((F.col("n") > p.th) & (F.length("leaf") < p.w)).select("leaf")
    full = staged(full)
    stay = together.join(full, "leaf", "left_anti")
    split = together.join(full, "leaf", "left_semi").drop("leaf")
    grown = stored(stay.unionByName(assign(split, p.w, p.th).select(stay.columns)) if full.head(1) else stay, p)
    return Index(grown, staged(node_table(grown, p.w, p.th)), index.breaks, p)


def delete_batch(index: Index, ids: DataFrame) -> Index:
    """A new version without some series; subtrees that no longer need their depth are merged."""
    p = index.params
    left = index.series.join(ids.select("series_id"), "series_id", "left_anti")
    counts = left.select(F.explode(F.transform(F.sequence(F.lit(1), F.length("leaf")), lambda k: F.substring(F.col("leaf"), F.lit(1), k))).alias("p")).groupBy("p").agg(F.count(F.lit(1)).alias("n"))
    small = counts.filter(F.col("n") <= p.th).select("p")
    up = left.select("series_id", "leaf", F.explode(F.transform(F.sequence(F.lit(1), F.length("leaf")), lambda k: F.substring(F.col("leaf"), F.lit(1), k))).alias("p"))
    highest = up.join(small, "p").groupBy("series_id").agg(F.min(F.length("p")).alias("d"))
    merged = left.join(highest, "series_id", "left").withColumn("leaf", F.coalesce(F.substring(F.col("word"), F.lit(1), F.col("d")), F.col("leaf"))).drop("d")
    merged = staged(merged)
    return Index(merged, staged(node_table(merged, p.w, p.th)), index.breaks, p)


# ---------------------------------------------------------------- checks and views


def invariants(index: Index) -> DataFrame:
    """check, failures: fan-out, thresholds, counts and nesting of boxes (all 0 in a sound index)."""
    p, nodes = index.params, index.nodes
    pairs = nodes.alias("c").join(nodes.alias("p"), F.col("c.parent") == F.col("p.prefix"))
    outside = F.exists(F.zip_with("c.box_lo", "p.box_lo", lambda a, b: a < b), lambda x: x) | F.exists(F.zip_with("c.box_hi", "p.box_hi", lambda a, b: a > b), lambda x: x)
    checks = [
        nodes.filter(F.col("is_leaf") & (F.col("n_series") > p.th) & (F.col("depth") < p.w)).agg(F.lit("leaf_over_threshold").alias("check"), F.count(F.lit(1)).alias("failures")),
        nodes.filter(~F.col("is_leaf") & (F.col("n_series") <= p.th)).agg(F.lit("inner_under_threshold"), F.count(F.lit(1))),
        nodes.groupBy("parent").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > p.c).agg(F.lit("fan_out"), F.count(F.lit(1))),
        pairs.filter(F.col("p.is_leaf")).agg(F.lit("child_of_leaf"), F.count(F.lit(1))),
        pairs.filter(outside).agg(F.lit("box_outside_parent"), F.count(F.lit(1))),
        index.series.filter(F.substring(F.col("word"), F.lit(1), F.length("leaf")) != F.col("leaf")).agg(F.lit("member_outside_leaf"), F.count(F.lit(1))),
        nodes.filter("is_leaf").agg(F.sum("n_series").alias("n")).crossJoin(index.series.agg(F.count(F.lit(1)).alias("m"))).select(F.lit("lost_members"), (F.col("m") - F.coalesce("n", F.lit(0))).cast("bigint")),
    ]
    out = checks[0]
    for c in checks[1:]:
        out = out.union(c)
    return out


def render(nodes: DataFrame, depth: int = 3) -> list[str]:
    """The upper levels as indented lines."""
    rows = nodes.filter(F.col("depth") <= depth).select("prefix", "depth", "is_leaf", "n_series").orderBy("prefix").collect()
    return [f"{'  ' * (r['depth'] - 1)}{r['prefix']} {'leaf' if r['is_leaf'] else 'node'} {r['n_series']}" for r in rows]


def save(index: Index, path: str) -> None:
    """series clustered by leaf (a leaf is a run of rows within row groups that statistics can skip), nodes, and parameters."""
    n = int(index.series.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    index.series.repartitionByRange(n, "leaf").sortWithinPartitions("leaf", "word").write.mode("overwrite").parquet(f"{path}/series")
    index.nodes.repartitionByRange(n, "prefix").sortWithinPartitions("prefix").write.mode("overwrite").parquet(f"{path}/nodes")
    meta = json.dumps({"params": dataclasses.asdict(index.params), "breaks": index.breaks})
    index.series.sparkSession.createDataFrame([(meta,)], "meta string").coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")


def load(spark: SparkSession, path: str) -> Index:
    meta = json.loads(spark.read.parquet(f"{path}/meta").first()["meta"])
    return Index(spark.read.parquet(f"{path}/series"), spark.read.parquet(f"{path}/nodes"), meta["breaks"], Params(**meta["params"]))
