"""Accuracy and cost measures."""

from __future__ import annotations

import itertools
import math

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..params import padded
from .trie import Index


def tlb(pairs: DataFrame, lb: str, true: str = "d_true", by: tuple[str, ...] = ()) -> DataFrame:
    """Tightness of a lower bound: mean of bound / distance over pairs with a distance."""
    return pairs.filter(F.col(true) > 0).groupBy(*by).agg(F.avg(F.col(lb) / F.col(true)).alias("tlb"), F.count(F.lit(1)).alias("n_pairs"))


def win_share(per_dataset: DataFrame, a: str, b: str) -> DataFrame:
    return per_dataset.agg(F.avg((F.col(a) > F.col(b)).cast("int")).alias("win_share"))


def rel_tlb(per_dataset: DataFrame, current: str, base: str) -> DataFrame:
    """1 - base / current per dataset (positive: current is tighter), and the ratio the other way round."""
    return per_dataset.select("*", (1 - F.col(base) / F.col(current)).alias("rel"), (1 - F.col(current) / F.col(base)).alias("rel_literal"))


def normal_p(w_plus: float, n: int, ties: float = 0.0) -> float:
    """One-tailed p of a signed-rank sum: normal approximation with continuity and tie corrections."""
    if n == 0:
        return 1.0
    z = (w_plus - n * (n + 1) / 4 - 0.5) / math.sqrt(n * (n + 1) * (2 * n + 1) / 24 - ties / 48)
    return 0.5 * math.erfc(z / math.sqrt(2))


def exact_p(w_plus: float, ranks: list[float]) -> float:
    """The share of sign choices whose rank sum is at least w_plus."""
    sums = [sum(c) for c in itertools.product(*[(0.0, r) for r in ranks])]
    return sum(s >= w_plus - 1e-12 for s in sums) / len(sums)


def signed_ranks(df: DataFrame, a: str, b: str) -> DataFrame:
    """w_plus, n, ties of the differences a - b: zero differences dropped, ties given middle ranks."""
    d = df.select((F.col(a) - F.col(b)).alias("d")).filter("d <> 0").withColumn("m", F.abs("d"))
    by = W.orderBy("m")
    ranked = d.withColumn("t", F.count(F.lit(1)).over(W.partitionBy("m"))).withColumn("r", F.rank().over(by) + (F.col("t") - 1) / 2)
    return ranked.agg(F.coalesce(F.sum(F.when(F.col("d") > 0, F.col("r"))), F.lit(0.0)).alias("w_plus"), F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.col("t") * F.col("t") - 1), F.lit(0)).cast("double").alias("ties"))


def wilcoxon(df: DataFrame, a: str, b: str) -> dict:
    """Is a larger than b? W+, N and p; exact up to 12 differences (the differences are one per dataset)."""
    r = signed_ranks(df, a, b).first()
    if r["n"] <= 12:
        values = [x["d"] for x in df.select((F.col(a) - F.col(b)).alias("d")).filter("d <> 0").collect()]
        size = sorted(map(abs, values))
        ranks = [(size.index(abs(v)) + 1 + size.index(abs(v)) + size.count(abs(v))) / 2 for v in values]
        return {"w_plus": r["w_plus"], "n": r["n"], "p": exact_p(r["w_plus"], ranks)}
    return {"w_plus": r["w_plus"], "n": r["n"], "p": normal_p(r["w_plus"], r["n"], r["ties"])}


def pruning_power(bounds_: DataFrame, nearest: DataFrame, n_objects: DataFrame) -> DataFrame:
    """query_id, power: the share of objects whose bound isn't above the query's 1-NN distance.

    bounds_: query_id, bound of all other objects; nearest: query_id, nn; n_objects: query_id, n.
    """
    hit = bounds_.join(nearest, "query_id").groupBy("query_id").agg(F.count_if(F.col("bound") <= padded(F.col("nn"))).alias("examined"))
    return hit.join(n_objects, "query_id").select("query_id", (F.col("examined") / F.col("n")).alias("power"))


def rel_pruning(power: float, base: float) -> float:
    return 1 - power / base


def index_size(index: Index) -> DataFrame:
    """nodes (with the root), leaves, mean fill and depth."""
    th = index.params.th
    return index.nodes.agg(
        (F.count(F.lit(1)) + 1).alias("nodes"), F.count_if("is_leaf").alias("leaves"), F.avg(F.when(F.col("is_leaf"), F.col("n_series") / th)).alias("fill"), F.max("depth").cast("bigint").alias("depth"), F.count_if("overflow").alias("overflow_leaves"),
    )


def leaf_profile(index: Index, buckets: int = 10) -> DataFrame:
    """depth, bucket of fill, leaves."""
    bucket = F.least(F.lit(buckets), F.floor(F.col("n_series") * buckets / index.params.th)).cast("bigint").alias("bucket")
    return index.leaves.groupBy("depth", bucket).agg(F.count(F.lit(1)).alias("leaves"))


def memory_model(n_series: int, w: int, c: int) -> dict:
    """Bytes of words, of their tables and of numeric values; bits of a word."""
    bits = max(1, (c - 1).bit_length())
    return {"word_bits": w * bits, "words": n_series * w * bits / 8, "tables": w * (c - 1) * 8, "numeric": n_series * w * 8, "sax_table": (c - 1) * 8}


def recall_at_k(found: DataFrame, exact: DataFrame) -> DataFrame:
    """query_id, recall: the share of the exact answer that was found."""
    hits = exact.select("query_id", "series_id").join(found.select("query_id", "series_id", F.lit(1).alias("hit")), ["query_id", "series_id"], "left")
    return hits.groupBy("query_id").agg((F.count("hit") / F.count(F.lit(1))).alias("recall"))


def distinctness(spelt: DataFrame, w: int) -> DataFrame:
    """length, share: distinct prefixes per series, by length of the prefix."""
    up = spelt.select(F.explode(F.transform(F.sequence(F.lit(1), F.lit(w)), lambda k: F.struct(k.alias("length"), F.substring(F.col("word"), F.lit(1), k).alias("p")))).alias("x"))
    return up.groupBy(F.col("x.length").alias("length")).agg((F.countDistinct("x.p") / F.count(F.lit(1))).alias("share"))


def prune_profile(index: Index, bound: DataFrame, caps: DataFrame) -> DataFrame:
    """depth, share of leaves of that depth that a query needn't read."""
    near = bound.join(caps, "query_id").join(index.leaves.select(F.col("prefix").alias("leaf"), "depth"), "leaf")
    return near.groupBy("depth").agg(F.avg((F.col("bound") > padded(F.col("cap"))).cast("int")).alias("pruned"))


def ratios(per_dataset: DataFrame, base: str, ours: str) -> DataFrame:
    return per_dataset.agg(F.expr(f"percentile(CAST({base} AS DOUBLE) / {ours}, 0.5)").alias("median_ratio"))
