"""One query for each relational operator and function family, with the same in SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import register
from ..plans import trie
from ..queries import index, query, steps
from ..sources import walks
from ..sources.tables import embeddings, table


def r6(column):
    return F.round(F.col(column) if isinstance(column, str) else column, 6) + F.lit(0.0)


def rows(spark: SparkSession, d: str, name: str, *columns: str) -> DataFrame:
    found = table(spark, d, name)
    return found.select(*columns) if columns else found


DAY = "CAST(l_shipdate AS DATE)"


@query("op_projection", "SELECT vec_id AS id, label + 1 AS label, len(embedding) AS n FROM embeddings")
def _(spark, d):
    return rows(spark, d, "embeddings").select(F.col("vec_id").alias("id"), (F.col("label") + 1).alias("label"), F.size("embedding").cast("bigint").alias("n"))


@query("op_filter", "SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'F%' AND l_tax IS NOT NULL AND NOT (l_discount > 0.05 OR l_linenumber = 2)")
def _(spark, d):
    c = F.col
    keep = c("l_quantity").between(10, 12) & c("l_returnflag").isin("A", "R") & c("l_linestatus").like("F%") & c("l_tax").isNotNull() & ~((c("l_discount") > 0.05) | (c("l_linenumber") == 2))
    return rows(spark, d, "lineitem").filter(keep).select("l_orderkey", "l_linenumber", "l_partkey")


@query("op_filter_arrays", "SELECT vec_id FROM embeddings WHERE len(list_filter(embedding, lambda x: x > 0.3)) > 0 AND len(list_filter(embedding, lambda x: x < -0.4)) = 0")
def _(spark, d):
    return rows(spark, d, "embeddings", "vec_id", "embedding").filter(F.exists("embedding", lambda x: x > 0.3) & F.forall("embedding", lambda x: x >= -0.4)).select("vec_id")


@query("op_case", "SELECT CASE WHEN o_totalprice < 50000 THEN 'low' WHEN o_totalprice < 150000 THEN 'middle' ELSE 'high' END AS band, coalesce(nullif(o_orderstatus, 'O'), 'open') AS status, count(*) AS n FROM orders GROUP BY 1, 2")
def _(spark, d):
    band = F.when(F.col("o_totalprice") < 50000, "low").when(F.col("o_totalprice") < 150000, "middle").otherwise("high")
    return rows(spark, d, "orders").groupBy(band.alias("band"), F.coalesce(F.nullif("o_orderstatus", F.lit("O")), F.lit("open")).alias("status")).agg(F.count(F.lit(1)).alias("n"))


@query("op_join_inner", "SELECT c_nationkey, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY c_nationkey")
def _(spark, d):
    j = rows(spark, d, "lineitem", "l_orderkey", "l_quantity").join(rows(spark, d, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(rows(spark, d, "customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    return j.groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("bigint")).alias("quantity"))


@query("op_join_broadcast", "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
def _(spark, d):
    return rows(spark, d, "supplier").join(F.broadcast(rows(spark, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


for _kind, _sql in (("left", "LEFT"), ("full_outer", "FULL OUTER")):

    @query(f"op_join_{_kind}", f"SELECT coalesce(d.doc_id, -1) AS doc_id, coalesce(l.doc_id, -1) AS label_id, coalesce(l.toxic, -1) AS toxic FROM documents d {_sql} JOIN labels l ON d.doc_id = l.doc_id")
    def _(spark, d, kind=_kind):
        docs = rows(spark, d, "documents", "doc_id")
        labels = rows(spark, d, "labels").select(F.col("doc_id").alias("label_id"), "toxic")
        joined = docs.join(labels, docs["doc_id"] == labels["label_id"], kind)
        return joined.select(*[F.coalesce(c, F.lit(-1)).alias(c) for c in joined.columns])


for _kind, _sql in (("semi", "EXISTS"), ("anti", "NOT EXISTS")):

    @query(f"op_join_{_kind}", f"SELECT doc_id FROM documents d WHERE {_sql} (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
    def _(spark, d, kind=_kind):
        return rows(spark, d, "documents", "doc_id").join(rows(spark, d, "labels", "doc_id"), "doc_id", f"left_{kind}")


@query("op_join_cross_theta", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) < 20")
def _(spark, d):
    s = rows(spark, d, "supplier", "s_suppkey", "s_acctbal")
    a, b = (s.select(F.col("s_suppkey").alias(x), F.col("s_acctbal").alias(f"bal_{x}")) for x in "ab")
    return a.join(b, (F.col("a") < F.col("b")) & (F.abs(F.col("bal_a") - F.col("bal_b")) < 20)).select("a", "b")


@query("op_join_range_key", "SELECT p_partkey, CAST(b.i AS INTEGER) AS band FROM part JOIN range(0, 5) b(i) ON p_size >= b.i * 10 AND p_size < b.i * 10 + 10")
def _(spark, d):
    bands = spark.range(0, 5).select(F.col("id").cast("int").alias("band"))
    return rows(spark, d, "part", "p_partkey", "p_size").join(F.broadcast(bands), (F.col("p_size") >= F.col("band") * 10) & (F.col("p_size") < F.col("band") * 10 + 10)).select("p_partkey", "band")


@query("op_join_asof", "SELECT a.event_id, coalesce(b.event_id, -1) AS last_purchase FROM (SELECT * FROM events WHERE event_type = 'click') a ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') b ON a.user_id = b.user_id AND a.ts >= b.ts")
def _(spark, d):
    e = rows(spark, d, "events", "event_id", "ts", "user_id", "event_type").filter("event_type IN ('click', 'purchase')")
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True)
    # of one time, purchases come first, so that they count as not later
    order = W.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "purchase", 0).otherwise(1))
    return e.withColumn("last_purchase", last.over(order)).filter("event_type = 'click'").select("event_id", F.coalesce("last_purchase", F.lit(-1)).alias("last_purchase"))


@query("op_join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def _(spark, d):
    e = rows(spark, d, "events", "event_id", "ts", "user_id").withColumn("s", F.unix_timestamp(F.col("ts").cast("timestamp")))
    # hours as buckets make the range an equal join: the partner is in this hour or the next
    a = e.select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta"), F.explode(F.array(F.floor(F.col("s") / 3600), F.floor(F.col("s") / 3600) + 1)).alias("h"))
    b = e.select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb"), F.floor(F.col("s") / 3600).alias("hb"))
    near = a.join(b, (F.col("ua") == F.col("ub")) & (F.col("h") == F.col("hb")))
    return near.filter("a < b AND tb >= ta AND tb <= ta + INTERVAL 1 HOUR").select("a", "b")


@query("op_join_self", "SELECT a.c_custkey AS a, b.c_custkey AS b FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey AND a.c_mktsegment = b.c_mktsegment AND a.c_custkey < b.c_custkey")
def _(spark, d):
    c = rows(spark, d, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    a, b = c.alias("a"), c.alias("b")
    return a.join(b, (F.col("a.c_nationkey") == F.col("b.c_nationkey")) & (F.col("a.c_mktsegment") == F.col("b.c_mktsegment")) & (F.col("a.c_custkey") < F.col("b.c_custkey"))).select(F.col("a.c_custkey").alias("a"), F.col("b.c_custkey").alias("b"))


@query("op_join_skew_salted", "SELECT l_returnflag, count(*) AS n FROM lineitem JOIN (SELECT DISTINCT l_returnflag AS f FROM lineitem) ON l_returnflag = f GROUP BY 1")
def _(spark, d):
    line = rows(spark, d, "lineitem", "l_returnflag", "l_orderkey")
    salted = line.withColumn("salt", F.pmod(F.xxhash64("l_orderkey"), F.lit(8)))
    side = line.select(F.col("l_returnflag").alias("f")).distinct().withColumn("s", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(7).cast("bigint"))))
    return salted.join(side, (F.col("l_returnflag") == F.col("f")) & (F.col("salt") == F.col("s"))).groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


@query("op_agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(avg(l_quantity), 6) + 0.0 AS mean, min(l_shipdate) AS first, max(l_shipdate) AS last, round(stddev_pop(l_quantity), 6) + 0.0 AS sd FROM lineitem WHERE l_shipdate <= TIMESTAMP '1998-09-02' GROUP BY 1, 2")
def _(spark, d):
    line = rows(spark, d, "lineitem", "l_returnflag", "l_linestatus", "l_quantity", "l_shipdate").filter("l_shipdate <= TIMESTAMP_NTZ '1998-09-02'")
    return line.groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), r6(F.avg("l_quantity")).alias("mean"), F.min("l_shipdate").alias("first"), F.max("l_shipdate").alias("last"), r6(F.stddev_pop("l_quantity")).alias("sd"))


@query("op_agg_collect", "SELECT c_nationkey, string_agg(CAST(c_custkey AS VARCHAR), ',' ORDER BY c_custkey) AS customers FROM customer GROUP BY 1")
def _(spark, d):
    return rows(spark, d, "customer").groupBy("c_nationkey").agg(F.array_join(F.transform(F.array_sort(F.collect_list("c_custkey")), lambda x: x.cast("string")), ",").alias("customers"))


@query("op_agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def _(spark, d):
    return rows(spark, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


@query("op_agg_approx_distinct")
def _(spark, d):
    return rows(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))


GROUPED = "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping(l_returnflag) * 2 + grouping(l_linestatus) AS BIGINT) AS level FROM lineitem GROUP BY "


@query("op_agg_rollup", GROUPED + "ROLLUP (l_returnflag, l_linestatus)")
def _(spark, d):
    return rows(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level"))


@query("op_agg_cube", GROUPED + "CUBE (l_returnflag, l_linestatus)")
def _(spark, d):
    return rows(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level"))


@query("op_agg_grouping_sets", GROUPED + "GROUPING SETS ((l_returnflag), (l_linestatus))")
def _(spark, d):
    c = [F.col("l_returnflag"), F.col("l_linestatus")]
    return rows(spark, d, "lineitem").groupingSets([[c[0]], [c[1]]], *c).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level")).select("l_returnflag", "l_linestatus", "n", "level")


@query("op_pivot", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS F, count(*) FILTER (WHERE l_linestatus = 'O') AS O FROM lineitem GROUP BY 1")
def _(spark, d):
    return rows(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count().na.fill(0)


@query("op_unpivot", "SELECT s_suppkey, 'nation' AS what, CAST(s_nationkey AS DOUBLE) AS v FROM supplier UNION ALL SELECT s_suppkey, 'balance', s_acctbal FROM supplier")
def _(spark, d):
    s = rows(spark, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("double").alias("nation"), F.col("s_acctbal").cast("double").alias("balance"))
    return s.unpivot("s_suppkey", ["nation", "balance"], "what", "v")


@query("op_agg_conditional", "SELECT user_id, count(*) FILTER (WHERE value > 50) AS large, arg_min(event_id, ts) AS first, arg_max(event_id, ts) AS last, bool_and(value >= 0) AS positive FROM events GROUP BY 1")
def _(spark, d):
    return rows(spark, d, "events").groupBy("user_id").agg(F.count_if(F.col("value") > 50).alias("large"), F.min_by("event_id", "ts").alias("first"), F.max_by("event_id", "ts").alias("last"), F.bool_and(F.col("value") >= 0).alias("positive"))


@query("op_agg_quantiles", "SELECT event_type, round(quantile_cont(value, 0.5), 6) + 0.0 AS median, round(quantile_cont(value, 0.9), 6) + 0.0 AS p90 FROM events GROUP BY 1")
def _(spark, d):
    return rows(spark, d, "events").groupBy("event_type").agg(r6(F.percentile("value", 0.5)).alias("median"), r6(F.percentile("value", 0.9)).alias("p90"))


@query("op_agg_kll")
def _(spark, d):
    rows(spark, d, "events").createOrReplaceTempView("kll_events")
    return spark.sql("SELECT event_type, kll_sketch_get_quantile_double(kll_sketch_agg_double(value), 0.5D) AS median FROM kll_events GROUP BY event_type")


@query("op_window_rank", "SELECT c_custkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS nt, round(percent_rank() OVER w, 6) + 0.0 AS pr, round(cume_dist() OVER w, 6) + 0.0 AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_custkey)")
def _(spark, d):
    w = W.partitionBy("c_nationkey").orderBy("c_custkey")
    big = lambda c: c.cast("bigint")
    return rows(spark, d, "customer").select("c_custkey", big(F.row_number().over(w)).alias("rn"), big(F.rank().over(w)).alias("rk"), big(F.dense_rank().over(w)).alias("dr"), big(F.ntile(4).over(w)).alias("nt"), r6(F.percent_rank().over(w)).alias("pr"), r6(F.cume_dist().over(w)).alias("cd"))


@query("op_window_leadlag", "SELECT event_id, lag(event_id, 1, -1) OVER w AS before, lead(event_id, 2, -1) OVER w AS later, first_value(event_id) OVER w AS first, coalesce(nth_value(event_id, 2) OVER w, -1) AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def _(spark, d):
    w = W.partitionBy("user_id").orderBy("event_id")
    return rows(spark, d, "events").select("event_id", F.lag("event_id", 1, -1).over(w).alias("before"), F.lead("event_id", 2, -1).over(w).alias("later"), F.first("event_id").over(w).alias("first"), F.coalesce(F.nth_value("event_id", 2).over(w), F.lit(-1)).alias("second"))


@query("op_window_rows", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW), 6) + 0.0 AS smooth FROM events")
def _(spark, d):
    w = W.partitionBy("user_id").orderBy("event_id").rowsBetween(-3, 0)
    return rows(spark, d, "events").select("event_id", r6(F.avg("value").over(w)).alias("smooth"))


@query("op_window_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day FROM events")
def _(spark, d):
    e = rows(spark, d, "events").withColumn("s", F.col("ts").cast("timestamp").cast("double"))
    return e.select("event_id", F.count(F.lit(1)).over(W.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)).alias("day"))


@query("op_sort_limit", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def _(spark, d):
    return rows(spark, d, "orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@query("op_topk_global", "SELECT event_id, round(value, 6) + 0.0 AS value FROM events ORDER BY value DESC, event_id LIMIT 10")
def _(spark, d):
    return rows(spark, d, "events").orderBy(F.desc("value"), "event_id").limit(10).select("event_id", r6("value").alias("value"))


@query("op_topk_group", "SELECT event_type, event_id, r FROM (SELECT *, row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id) AS r FROM events) WHERE r <= 3")
def _(spark, d):
    w = W.partitionBy("event_type").orderBy(F.desc("value"), "event_id")
    return rows(spark, d, "events").withColumn("r", F.row_number().over(w).cast("bigint")).filter("r <= 3").select("event_type", "event_id", "r")


@query("op_offset", "SELECT p_partkey FROM part ORDER BY p_partkey LIMIT 10 OFFSET 20")
def _(spark, d):
    return rows(spark, d, "part", "p_partkey").orderBy("p_partkey").offset(20).limit(10)


A, B = "SELECT c_nationkey AS k FROM customer", "SELECT s_nationkey AS k FROM supplier"


def _sets(spark, d):
    return rows(spark, d, "customer").select(F.col("c_nationkey").alias("k")), rows(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))


for _n, _s, _f in (("union", "UNION ALL", "unionAll"), ("union_by_name", "UNION ALL BY NAME", "unionByName"), ("intersect", "INTERSECT", "intersect"), ("intersect_all", "INTERSECT ALL", "intersectAll"), ("except", "EXCEPT", "subtract"), ("except_all", "EXCEPT ALL", "exceptAll")):

    @query(f"op_{_n}", f"{A} {_s} {B}")
    def _(spark, d, f=_f):
        a, b = _sets(spark, d)
        return getattr(a, f)(b)


def in_sql(spark: SparkSession, d: str, text: str, *names: str) -> DataFrame:
    for n in names:
        table(spark, d, n).createOrReplaceTempView(n)
    return spark.sql(text)


for _n, _text, _names in (
    ("op_subquery_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 400000)", ("customer", "orders")),
    ("op_subquery_scalar", "SELECT s_suppkey FROM supplier WHERE s_acctbal > (SELECT avg(s_acctbal) FROM supplier)", ("supplier",)),
    ("op_subquery_in", "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity > 49)", ("part", "lineitem")),
    ("op_subquery_correlated", "SELECT e.event_id FROM events e WHERE e.value = (SELECT max(x.value) FROM events x WHERE x.user_id = e.user_id)", ("events",)),
    ("op_lateral", "SELECT n.n_nationkey, t.m AS biggest FROM nation n, LATERAL (SELECT max(c_custkey) AS m FROM customer c WHERE c.c_nationkey = n.n_nationkey) t", ("nation", "customer")),
    ("op_cte_recursive", "WITH RECURSIVE t(line, n, f) AS (SELECT CAST(l_linenumber AS BIGINT), CAST(1 AS BIGINT), count(*) FROM lineitem GROUP BY l_linenumber UNION ALL SELECT line, n + 1, f * (n + 1) FROM t WHERE n < 12) SELECT line, n, f FROM t", ("lineitem",)),
):

    @query(_n, _text)
    def _(spark, d, text=_text, names=_names):
        return in_sql(spark, d, text, *names)


@query("op_sample_hash")
def _(spark, d):
    return rows(spark, d, "events", "event_id").filter(F.pmod(F.xxhash64("event_id", F.lit(3)), F.lit(100)) < 10)


@query("fn_math", "SELECT vec_id, round(exp(x) + ln(1 + x) + sqrt(x) + pow(x, 3) + cos(x) + sin(x) + pi(), 6) + 0.0 AS a, CAST(floor(x * 100) + ceil(x * 10) AS BIGINT) AS b, CAST(sign(y) AS BIGINT) AS c, round(greatest(x, y) - least(x, y), 6) + 0.0 AS e, vec_id << 2 AS f, vec_id >> 1 AS g FROM (SELECT vec_id, CAST(abs(embedding[1]) AS DOUBLE) AS x, CAST(embedding[2] AS DOUBLE) AS y FROM embeddings)")
def _(spark, d):
    e = rows(spark, d, "embeddings").select("vec_id", F.abs(F.col("embedding")[0]).cast("double").alias("x"), F.col("embedding")[1].cast("double").alias("y"))
    x, y = F.col("x"), F.col("y")
    return e.select("vec_id", r6(F.exp(x) + F.ln(1 + x) + F.sqrt(x) + F.pow(x, F.lit(3)) + F.cos(x) + F.sin(x) + F.pi()).alias("a"), (F.floor(x * 100) + F.ceil(x * 10)).cast("bigint").alias("b"), F.signum(y).cast("bigint").alias("c"), r6(F.greatest(x, y) - F.least(x, y)).alias("e"), F.shiftleft("vec_id", 2).alias("f"), F.shiftright("vec_id", 1).alias("g"))


@query("fn_array", "SELECT vec_id, round(list_sum(list_transform(e, lambda x: x * x)), 6) + 0.0 AS energy, CAST(len(list_filter(e, lambda x: x > 0)) AS BIGINT) AS positive, round(list_max(e), 6) + 0.0 AS top, round(list_min(e[1:8]), 6) + 0.0 AS low, CAST(list_position(e, list_max(e)) AS BIGINT) AS place FROM (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS e FROM embeddings)")
def _(spark, d):
    e = embeddings(spark, d).select(F.col("series_id").alias("vec_id"), F.col("values").alias("e"))
    energy = F.aggregate(F.transform("e", lambda x: x * x), F.lit(0.0), lambda a, x: a + x)
    return e.select("vec_id", r6(energy).alias("energy"), F.size(F.filter("e", lambda x: x > 0)).cast("bigint").alias("positive"), r6(F.array_max("e")).alias("top"), r6(F.array_min(F.slice("e", 1, 8))).alias("low"), F.array_position("e", F.array_max("e")).alias("place"))


@query("fn_map", "SELECT vec_id, k, round(v * 2, 6) + 0.0 AS v FROM (SELECT vec_id, unnest([1, 2, 3]) AS k, unnest([CAST(embedding[1] AS DOUBLE), CAST(embedding[2] AS DOUBLE), CAST(embedding[3] AS DOUBLE)]) AS v FROM embeddings) WHERE v > 0")
def _(spark, d):
    e = embeddings(spark, d).select(F.col("series_id").alias("vec_id"), F.map_from_arrays(F.array(F.lit(1), F.lit(2), F.lit(3)), F.slice("values", 1, 3)).alias("m"))
    kept = F.transform_values(F.map_filter("m", lambda k, v: v > 0), lambda k, v: v * 2)
    return e.select("vec_id", F.explode(F.map_entries(kept)).alias("e")).select("vec_id", F.col("e.key").alias("k"), r6("e.value").alias("v"))


@query("fn_string", steps("SELECT id, left(word, 4) AS head, lower(word) AS low, lpad(left(word, 2), 4, '-') AS padded, CAST(levenshtein(left(word, 8), 'AAAAAAAA') AS BIGINT) AS far, regexp_extract(word, '([A-D]+)', 1) AS run, concat_ws('/', substring(word, 1, 1), substring(word, 2, 1)) AS path FROM wd"))
def _(spark, d):
    w = index(spark, d).series.select(F.col("series_id").alias("id"), "word")
    return w.select("id", F.left("word", F.lit(4)).alias("head"), F.lower("word").alias("low"), F.lpad(F.left("word", F.lit(2)), 4, "-").alias("padded"), F.levenshtein(F.left("word", F.lit(8)), F.lit("AAAAAAAA")).cast("bigint").alias("far"), F.regexp_extract("word", "([A-D]+)", 1).alias("run"), F.concat_ws("/", F.substring("word", 1, 1), F.substring("word", 2, 1)).alias("path"))


@query("fn_date", "SELECT o_orderkey, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS month, CAST(date_diff('day', TIMESTAMP '1990-01-01', o_orderdate) AS BIGINT) AS days, CAST(quarter(o_orderdate) AS BIGINT) AS q, CAST(CAST(o_orderdate + INTERVAL 2 MONTH AS DATE) AS VARCHAR) AS later, CAST(extract('dow' FROM o_orderdate) + 1 AS BIGINT) AS dow FROM orders")
def _(spark, d):
    o = rows(spark, d, "orders", "o_orderkey", "o_orderdate")
    return o.select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("date").cast("string").alias("month"), F.datediff("o_orderdate", F.lit("1990-01-01")).cast("bigint").alias("days"), F.quarter("o_orderdate").cast("bigint").alias("q"), F.add_months("o_orderdate", 2).cast("string").alias("later"), F.dayofweek("o_orderdate").cast("bigint").alias("dow"))


@query("fn_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def _(spark, d):
    return rows(spark, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("udf_scalar", steps("SELECT query_id, series_id, round(lb, 6) + 0.0 AS lb FROM lbd"))
def _(spark, d):
    register.register(spark)
    embeddings(spark, d).createOrReplaceTempView("udf_series")
    spark.sql("SELECT series_id, ts_dft(ts_znorm(`values`), 16) AS c FROM udf_series").createOrReplaceTempView("udf_coeffs")
    return spark.sql("SELECT q.series_id AS query_id, s.series_id, round(ts_lb_dft(q.c, s.c), 6) + 0.0D AS lb FROM udf_coeffs q, udf_coeffs s WHERE q.series_id % 50 = 0")


@query("udaf_box", steps("SELECT i, round(min(v), 6) + 0.0 AS lo, round(max(v), 6) + 0.0 AS hi FROM c GROUP BY i"))
def _(spark, d):
    box = index(spark, d).series.groupBy().agg(register.ts_box("coeffs").alias("b"))
    parts = F.arrays_zip(F.slice("b", 1, 16).alias("lo"), F.slice("b", 17, 16).alias("hi"))
    return box.select(F.posexplode(parts).alias("i", "e")).select(F.col("i").cast("bigint").alias("i"), r6("e.lo").alias("lo"), r6("e.hi").alias("hi"))


@query("udtf_windows", "SELECT vec_id AS id, CAST(g.k * 16 AS INTEGER) AS start_pos, round(list_sum(list_transform(embedding[g.k * 16 + 1 : g.k * 16 + 32], lambda x: CAST(x AS DOUBLE))), 6) + 0.0 AS total FROM embeddings, range(3) g(k)")
def _(spark, d):
    register.register(spark)
    embeddings(spark, d).createOrReplaceTempView("udtf_series")
    cut = spark.sql("SELECT s.series_id AS id, w.start_pos, w.win FROM udtf_series s, LATERAL ts_windows(s.`values`, 32, 16) w")
    return cut.select("id", "start_pos", r6(F.aggregate("win", F.lit(0.0), lambda a, x: a + x)).alias("total"))


@query("src_python_walk")
def _(spark, d):
    """The source's walk for each supplier that lineitem has."""
    walks.register(spark)
    keys = trie.staged(table(spark, d, "lineitem").select(F.col("l_suppkey").cast("bigint").alias("series_id")).distinct())
    count = (keys.agg(F.max("series_id")).first()[0] or 0) + 1
    made = spark.read.format("random_walk").options(count=count, n=16, parts=max(4, count // 10_000)).load()
    return made.join(keys, "series_id", "left_semi").select("series_id", F.posexplode("values").alias("t", "x"))


for _fmt in ("parquet", "orc", "json"):

    @query(f"sink_roundtrip_{_fmt}", "SELECT vec_id AS series_id, generate_subscripts(embedding, 1) - 1 AS t, round(CAST(unnest(embedding) AS DOUBLE), 6) + 0.0 AS x FROM embeddings")
    def _(spark, d, fmt=_fmt):
        from ..sources.tables import read_series, write_series

        path = trie.scratch(spark)
        write_series(embeddings(spark, d), path, fmt)
        return read_series(spark, path, fmt).select("series_id", F.posexplode("values").alias("t", "x")).select("series_id", F.col("t").cast("bigint").alias("t"), r6("x").alias("x"))
