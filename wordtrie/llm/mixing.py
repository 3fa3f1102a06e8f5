"""Mixing sources to target weights by systematic sampling, in DataFrame operations only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import staged

#: Rows of one source and size that are numbered together: RUN, or 1/CELLS of all rows if that is more, so that at
#: most CELLS classes are large and their table can be broadcast.
RUN, CELLS = 20_000, 10_000
#: The hash is MD5 so that the sample can be recomputed in any SQL engine.
DIGITS = 5
WORDS = r"[^\x20\x09-\x0D]+"


def words(text: Column | str) -> Column:
    return F.coalesce(F.regexp_count(F.col(text) if isinstance(text, str) else text, F.lit(WORDS)), F.lit(0)).cast("bigint")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most: int = 3) -> DataFrame:
    """source, source_size, target from source and source_size.

    Sources by code point (null last) weigh as in weights, repeating, and share the sum of all sizes. No target is
    above most times its source's size. Handing the excess on by weight until none is above ends where the
    sources with the least room for their weight are full and the rest share what is left: with the sources in
    order of size / weight, that is the first place at which the share of the rest fits them all.
    """
    everyone = W.orderBy(F.col("source").isNull(), F.col("source"))
    weight = F.element_at(F.array(*[F.lit(w).cast("bigint") for w in weights]), ((F.row_number().over(everyone) - 1) % len(weights) + 1).cast("int"))
    named = sizes.select("source", "source_size", weight.alias("weight"))
    by_room = W.orderBy(F.col("source_size") / F.col("weight"), F.col("source").isNull(), F.col("source"))
    before = by_room.rowsBetween(W.unboundedPreceding, -1)
    whole = W.partitionBy()
    # what stands before a source is taken as full; rest is what the others then share, and over how much weight
    state = named.select(
        "*",
        (F.sum("source_size").over(whole) - most * F.coalesce(F.sum("source_size").over(before), F.lit(0))).alias("rest"),
        (F.sum("weight").over(whole) - F.coalesce(F.sum("weight").over(before), F.lit(0))).alias("over"),
        F.row_number().over(by_room).alias("at"),
    )
    fits = F.col("rest") * F.col("weight") <= most * F.col("source_size") * F.col("over")
    state = state.withColumn("cut", F.min(F.when(fits, F.struct("at", "rest", "over"))).over(whole))
    target = F.when(F.col("at") < F.col("cut.at"), (most * F.col("source_size")).cast("double")).otherwise((F.col("cut.rest") * F.col("weight")).cast("double") / F.col("cut.over"))
    return state.select("source", "source_size", target.alias("target"))


def mix(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most: int = 3, seed: int = 7) -> DataFrame:
    """docs (doc_id, text, source and any other columns) with size, source_size, target, copies and taken.

    Systematic sampling: every document of a source expects target / source_size copies; the running sum of these
    along the source, plus one random offset of the source, passes integers, and a document is emitted once for each
    that it passes. Documents stand in order of size, so both the copies and the words come near the target. The
    running sum is found in steps, so that no source, size or group is numbered by one task: rows are counted by
    source, size and a hash of the document, the counts (small) are summed along the source, and only rows of one
    such cell are numbered together.

    A null or blank text has size 0 and is taken 0 words; a source of size 0 has target 0; a null source is a source
    of its own, last in order. Rows that repeat count each. An empty table gives no rows.
    """
    held = [c for c in docs.columns if c not in ("size", "source_size", "target", "copies", "taken")]
    sized = docs.select(*[f"`{c}`" for c in held], words("text").alias("size"))
    spread = sized.withColumn("_cell", _hashed(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), seed))
    counts = spread.groupBy("source", "size").agg(F.count(F.lit(1)).alias("n"))
    counts = staged(counts.withColumn("run", F.greatest(F.lit(RUN), F.ceil(F.sum("n").over(W.partitionBy()) / CELLS))).withColumn("cells", F.ceil(F.col("n") / F.col("run")).cast("bigint")))
    targets = source_targets(counts.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size")), weights, most)
    large = counts.filter("cells > 1").select(F.col("source").alias("_s"), F.col("size").alias("_z"), "cells")
    placed = spread.join(F.broadcast(large), F.col("source").eqNullSafe(F.col("_s")) & (F.col("size") == F.col("_z")), "left")
    placed = placed.withColumn("_cell", F.pmod("_cell", F.coalesce("cells", F.lit(1)))).drop("_s", "_z", "cells")
    cells = placed.groupBy("source", "size", "_cell").agg(F.count(F.lit(1)).alias("n"))
    before = F.sum("n").over(W.partitionBy("source").orderBy("size", "_cell").rowsBetween(W.unboundedPreceding, -1))
    cells = cells.select(F.col("source").alias("_s"), F.col("size").alias("_z"), F.col("_cell").alias("_c"), F.coalesce(before, F.lit(0)).alias("_before"))
    cells = cells.join(targets.withColumnRenamed("source", "_t"), F.col("_s").eqNullSafe(F.col("_t"))).drop("_t")
    # rows that repeat a doc_id stand in order of hashes of their whole rows, so that reruns take the same ones
    tie = F.xxhash64(*[f"`{f.name}`" for f in docs.schema if f.name in held and "map<" not in f.dataType.simpleString()])
    number = F.row_number().over(W.partitionBy("source", "size", "_cell").orderBy("doc_id", "_tie"))
    rows = placed.withColumn("_tie", tie).withColumn("_number", number)
    rows = rows.join(cells, F.col("source").eqNullSafe(F.col("_s")) & (F.col("size") == F.col("_z")) & (F.col("_cell") == F.col("_c")))
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    offset = _hashed(F.coalesce("source", F.lit("")), seed) / F.lit(float(16**DIGITS))
    at = F.col("_before") + F.col("_number")
    copies = F.floor(at * rate + offset) - F.floor((at - 1) * rate + offset)
    rows = rows.withColumn("copies", F.when(F.col("size") > 0, copies).otherwise(F.lit(0)).cast("bigint"))
    return rows.select(*held, "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))


def _hashed(text: Column, seed: int) -> Column:
    return F.conv(F.substring(F.md5(F.concat(text, F.lit(f"|{seed}"))), 1, DIGITS), 16, 10).cast("bigint")


def mixture(docs: DataFrame, weights: tuple[int, ...] = (5, 2, 1), most: int = 3, seed: int = 7) -> DataFrame:
    """The rows of docs, with all their columns, each as often as the mix takes it."""
    taken = mix(docs.select(F.struct(*docs.columns).alias("row"), "doc_id", "text", "source"), weights, most, seed).filter("copies > 0")
    return taken.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select("row.*")


#: The same in SQL, for documents.
SQL = r"""
WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents),
cls AS (SELECT source, size, count(*) AS n FROM d GROUP BY 1, 2),
big AS (SELECT source, size, CAST(ceil(n / greatest(20000, ceil((SELECT sum(n) FROM cls) / 10000.0))) AS BIGINT) AS cells FROM cls),
p AS (SELECT d.*, CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '') || '|7'), 1, 5) AS BIGINT) % big.cells AS cell
      FROM d JOIN big ON d.source IS NOT DISTINCT FROM big.source AND d.size = big.size),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY 1),
w AS (SELECT *, [5, 2, 1][(row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1] AS weight FROM s),
o AS (SELECT *, row_number() OVER (ORDER BY source_size / weight, source IS NULL, source) AS pos,
      (SELECT sum(source_size) FROM s) - 3 * coalesce(sum(source_size) OVER (ORDER BY source_size / weight, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS rest,
      (SELECT sum(weight) FROM w) - coalesce(sum(weight) OVER (ORDER BY source_size / weight, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS over_w FROM w),
c AS (SELECT pos, rest, over_w FROM o WHERE rest * weight <= 3 * source_size * over_w ORDER BY pos LIMIT 1),
t AS (SELECT o.source, o.source_size, CASE WHEN o.pos < c.pos THEN CAST(3 * o.source_size AS DOUBLE) ELSE CAST(c.rest * o.weight AS DOUBLE) / CAST(c.over_w AS DOUBLE) END AS target FROM o, c),
r AS (SELECT p.*, t.source_size, t.target, row_number() OVER (PARTITION BY p.source ORDER BY size, cell, doc_id) AS pos,
      CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0.0 END AS rate,
      CAST('0x' || substr(md5(coalesce(p.source, '') || '|7'), 1, 5) AS BIGINT) / CAST(1048576 AS DOUBLE) AS shift
      FROM p JOIN t ON p.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target,
       CASE WHEN size > 0 THEN CAST(floor(pos * rate + shift) - floor((pos - 1) * rate + shift) AS BIGINT) * size ELSE 0 END AS taken
FROM r
"""
