"""Relational operators and functions that surround training, each on the given tables."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tokenmesh.functions import vec
from tokenmesh.functions.portable import u_col, u_sql
from tokenmesh.sources.tables import table

QUERIES, ORACLES = {}, {}


def query(sql: str):
    def add(f):
        QUERIES[f.__name__], ORACLES[f.__name__] = f, sql
        return f

    return add


def r6(c):
    return F.round(c, 6) + 0.0


@query("SELECT md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey)) AS row_id, round(l_quantity / 50, 6) AS f0, round(l_discount / 0.1, 6) AS f1, (l_returnflag = 'R')::INTEGER AS f2, month(l_shipdate)::INTEGER AS f3 FROM lineitem")
def proj_features(spark, d):
    li = table(spark, d, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_discount", "l_returnflag", "l_shipdate")
    return li.select(F.md5(F.concat_ws("|", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")).alias("row_id"), F.round(F.col("l_quantity") / 50, 6).alias("f0"), F.round(F.col("l_discount") / 0.1, 6).alias("f1"), (F.col("l_returnflag") == "R").cast("int").alias("f2"), F.month("l_shipdate").alias("f3"))


@query("SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS qty FROM lineitem WHERE l_discount BETWEEN 0.02 AND 0.06 AND l_returnflag IN ('A', 'R') AND l_shipdate >= DATE '1995-01-01' AND l_quantity < 40 GROUP BY 1")
def filter_pred(spark, d):
    li = table(spark, d, "lineitem", "l_returnflag", "l_quantity", "l_discount", "l_shipdate")
    kept = li.where(F.col("l_discount").between(0.02, 0.06) & F.col("l_returnflag").isin("A", "R") & (F.col("l_shipdate") >= F.lit("1995-01-01").cast("timestamp_ntz")) & (F.col("l_quantity") < 40))
    return kept.groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"))


@query("SELECT doc_id, lang, toxic, n_chars FROM documents JOIN labels USING (doc_id)")
def join_labels(spark, d):
    return table(spark, d, "documents", "doc_id", "lang", "n_chars").join(table(spark, d, "labels", "doc_id", "toxic"), "doc_id").select("doc_id", "lang", "toxic", "n_chars")


@query("SELECT r_name AS region, count(*) AS customers, round(sum(c_acctbal), 2) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def join_broadcast(spark, d):
    small = table(spark, d, "nation", "n_nationkey", "n_regionkey").join(F.broadcast(table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))  # 25 nations
    return table(spark, d, "customer", "c_nationkey", "c_acctbal").join(F.broadcast(small), F.col("c_nationkey") == F.col("n_nationkey")).groupBy(F.col("r_name").alias("region")).agg(F.count(F.lit(1)).alias("customers"), F.round(F.sum("c_acctbal"), 2).alias("balance"))


@query("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def join_semi(spark, d):
    return table(spark, d, "documents", "doc_id").join(table(spark, d, "labels", "doc_id"), "doc_id", "left_semi")


@query("SELECT doc_id FROM documents d WHERE NOT EXISTS (SELECT 1 FROM benchmark b WHERE contains(d.text, b.text))")
def join_anti(spark, d):
    """Documents without a hold-out passage; passages are looked for in blocks of at most a thousand, each sent to all tasks."""
    held = table(spark, d, "benchmark", "item_id", "text").select("item_id", F.col("text").alias("passage"))
    blocks = max(1, -(-held.count() // 1000))
    docs = table(spark, d, "documents", "doc_id", "text")
    for k in range(blocks):
        some = held.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k).select("passage")
        docs = docs.join(F.broadcast(some), F.contains(F.col("text"), F.col("passage")), "left_anti")
    return docs.select("doc_id")


@query("SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def join_left_traffic(spark, d):
    n = table(spark, d, "orders", "o_custkey").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("orders"))  # aggregated before it is joined
    return table(spark, d, "customer", "c_custkey").join(n, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("orders", F.lit(0)).alias("orders"))


@query("""WITH e AS (SELECT event_id, value, floor(epoch(ts) / 60)::BIGINT AS slot FROM events), z AS (SELECT min(slot) AS s0 FROM e),
r AS (SELECT k AS round, s0 + k * 500 AS first, s0 + k * 500 + 320 AS stop FROM z, range(100) t(k))
SELECT round, count(*) AS events, round(avg(value), 6) AS mean FROM e JOIN r ON slot >= first AND slot < stop GROUP BY 1""")
def join_range_round(spark, d):
    """Events in the rounds whose slots hold them: rounds are cut into bins, events meet their bin, and the exact bounds decide."""
    width = 100
    e = table(spark, d, "events", "event_id", "ts", "value").select("value", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 60_000_000).alias("slot"))
    s0 = e.agg(F.min("slot").alias("s0"))
    rounds = spark.range(100).crossJoin(F.broadcast(s0)).select(F.col("id").alias("round"), (F.col("s0") + F.col("id") * 500).alias("first"), (F.col("s0") + F.col("id") * 500 + 320).alias("stop"))  # one row
    bins = rounds.withColumn("bin", F.explode(F.sequence(F.floor(F.col("first") / width), F.floor(F.col("stop") / width))))
    met = e.withColumn("bin", F.floor(F.col("slot") / width)).join(bins, "bin").where((F.col("slot") >= F.col("first")) & (F.col("slot") < F.col("stop")))
    return met.groupBy("round").agg(F.count(F.lit(1)).alias("events"), r6(F.avg("value")).alias("mean"))


@query("""SELECT p.event_id, coalesce(c.event_id, -1) AS prev_click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts""")
def join_asof(spark, d):
    """Each purchase with its user's latest click: one window over both kinds instead of a join of all pairs."""
    e = table(spark, d, "events", "event_id", "ts", "user_id", "event_type").where("event_type IN ('click', 'purchase')")
    click = F.when(F.col("event_type") == "click", F.col("event_id"))
    before = W.partitionBy("user_id").orderBy("ts", F.col("event_type") == "purchase").rowsBetween(W.unboundedPreceding, 0)
    return e.withColumn("prev", F.last(click, ignorenulls=True).over(before)).where("event_type = 'purchase'").select("event_id", F.coalesce("prev", F.lit(-1)).alias("prev_click_id"))


@query("""WITH a AS (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1), b AS (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1)
SELECT coalesce(a.k, b.k) AS node, coalesce(a.n, 0) AS n_a, coalesce(b.n, 0) AS n_b FROM a FULL JOIN b ON a.k = b.k""")
def join_full_outer(spark, d):
    a = table(spark, d, "customer", "c_nationkey").groupBy(F.col("c_nationkey").alias("node")).agg(F.count(F.lit(1)).alias("n_a"))
    b = table(spark, d, "supplier", "s_nationkey").groupBy(F.col("s_nationkey").alias("node")).agg(F.count(F.lit(1)).alias("n_b"))
    return a.join(b, "node", "full").fillna(0)


@query("SELECT event_type, count(*) AS n, round(sum(value), 4) AS total, round(avg(value), 6) AS mean, round(min(value), 6) AS low, round(max(value), 6) AS high, count(DISTINCT user_id) AS users, count(*) FILTER (value > 50) AS large FROM events GROUP BY 1")
def agg_basic(spark, d):
    v = F.col("value")
    return table(spark, d, "events", "event_type", "value", "user_id").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(v), 4).alias("total"), r6(F.avg(v)).alias("mean"), r6(F.min(v)).alias("low"), r6(F.max(v)).alias("high"), F.countDistinct("user_id").alias("users"), F.count_if(v > 50).alias("large"))


@query("SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS corr, round(covar_samp(l_quantity, l_discount), 6) AS cov, round(regr_slope(l_extendedprice, l_quantity), 3) AS slope FROM lineitem GROUP BY 1")
def agg_stats(spark, d):
    q, p = F.col("l_quantity"), F.col("l_extendedprice")
    return table(spark, d, "lineitem", "l_returnflag", "l_quantity", "l_extendedprice", "l_discount").groupBy("l_returnflag").agg(r6(F.stddev_samp(q)).alias("sd"), r6(F.corr(q, p)).alias("corr"), r6(F.covar_samp("l_quantity", "l_discount")).alias("cov"), F.round(F.regr_slope(p, q), 3).alias("slope"))


@query("SELECT n_regionkey AS region, string_agg(n_name, ',' ORDER BY n_name) AS nations FROM nation GROUP BY 1")
def agg_collect(spark, d):
    return table(spark, d, "nation", "n_regionkey", "n_name").groupBy(F.col("n_regionkey").alias("region")).agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("nations"))


@query("SELECT event_type, arg_max(event_id, (value, event_id)) AS event_id, round(max(value), 6) AS value FROM events GROUP BY 1")
def agg_max_by(spark, d):
    return table(spark, d, "events", "event_type", "event_id", "value").groupBy("event_type").agg(F.max_by("event_id", F.struct("value", "event_id")).alias("event_id"), r6(F.max("value")).alias("value"))


@query("SELECT event_type, true AS ok FROM events GROUP BY 1")
def approx_users(spark, d):
    """Sketched distinct users are within five percent of the exact number."""
    n = F.countDistinct("user_id")
    return table(spark, d, "events", "event_type", "user_id").groupBy("event_type").agg((F.abs(F.approx_count_distinct("user_id", 0.01) - n) <= F.greatest(0.05 * n, F.lit(1))).alias("ok"))


@query("SELECT lang, count(*) FILTER (source = 'src0') AS src0, count(*) FILTER (source = 'src1') AS src1 FROM documents GROUP BY 1")
def label_pivot(spark, d):
    return table(spark, d, "documents", "lang", "source").groupBy("lang").pivot("source", ["src0", "src1"]).count().fillna(0)


@query("UNPIVOT (SELECT round(avg(l_quantity), 6) AS quantity, round(avg(l_discount), 6) AS discount, round(avg(l_tax), 6) AS tax FROM lineitem) ON quantity, discount, tax INTO NAME name VALUE mean")
def unpivot_measures(spark, d):
    means = table(spark, d, "lineitem", "l_quantity", "l_discount", "l_tax").agg(*(r6(F.avg(f"l_{c}")).alias(c) for c in ("quantity", "discount", "tax")))
    return means.unpivot([], ["quantity", "discount", "tax"], "name", "mean")


@query("SELECT p_partkey, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS quarter, round(percent_rank() OVER v, 6) AS pr FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey), v AS (PARTITION BY p_brand ORDER BY p_size)")
def ranking(spark, d):
    w, v = W.partitionBy("p_brand").orderBy("p_size", "p_partkey"), W.partitionBy("p_brand").orderBy("p_size")
    return table(spark, d, "part", "p_partkey", "p_brand", "p_size").select("p_partkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(v).cast("long").alias("rk"), F.dense_rank().over(v).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("quarter"), r6(F.percent_rank().over(v)).alias("pr"))


@query("SELECT event_id, coalesce(lag(event_id) OVER w, -1) AS before, coalesce(lead(event_id) OVER w, -1) AS after, first_value(event_id) OVER w AS first, coalesce(nth_value(event_id, 3) OVER w, -1) AS third FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def analytic(spark, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    or_none = lambda c: F.coalesce(c.over(w), F.lit(-1))
    return table(spark, d, "events", "event_id", "user_id", "ts").select("event_id", or_none(F.lag("event_id")).alias("before"), or_none(F.lead("event_id")).alias("after"), F.first("event_id").over(w).alias("first"), or_none(F.nth_value("event_id", 3)).alias("third"))


@query("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) AS moving, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day FROM events")
def moving_value(spark, d):
    e = table(spark, d, "events", "event_id", "user_id", "ts", "value").withColumn("s", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000 + 0.5))
    rows = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-4, 0)
    return e.select("event_id", r6(F.avg("value").over(rows)).alias("moving"), F.count(F.lit(1)).over(W.partitionBy("user_id").orderBy("s").rangeBetween(-86400, 0)).alias("day"))


@query("SELECT o_orderkey, round(o_totalprice, 2) AS price FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def topk_links(spark, d):
    return table(spark, d, "orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey", F.round("o_totalprice", 2).alias("price"))


@query("SELECT o_orderpriority, o_orderkey, k FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders) WHERE k <= 3")
def topk_per_group(spark, d):
    k = F.row_number().over(W.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    return table(spark, d, "orders", "o_orderpriority", "o_orderkey", "o_totalprice").withColumn("k", k.cast("long")).where("k <= 3").select("o_orderpriority", "o_orderkey", "k")


def _set(kind: str, how: str, sql: str) -> None:
    def run(spark, d):
        a = table(spark, d, "customer", "c_custkey", "c_nationkey").where("c_custkey % 2 = 0").select(F.col("c_nationkey").alias("node"))
        b = table(spark, d, "supplier", "s_suppkey", "s_nationkey").where("s_suppkey % 3 = 0").select(F.col("s_nationkey").alias("node"))
        return getattr(a, how)(b).distinct() if kind == "set_union_edges" else getattr(a, how)(b).groupBy("node").agg(F.count(F.lit(1)).alias("n"))

    run.__name__ = kind
    both = f"SELECT c_nationkey AS node FROM customer WHERE c_custkey % 2 = 0 {sql} SELECT s_nationkey FROM supplier WHERE s_suppkey % 3 = 0"
    query(both if kind == "set_union_edges" else f"SELECT node, count(*) AS n FROM ({both}) GROUP BY 1")(run)


for _kind, _how, _sql in (("set_union_edges", "union", "UNION"), ("set_union_all", "unionAll", "UNION ALL"), ("set_intersect", "intersect", "INTERSECT"), ("set_except", "subtract", "EXCEPT"), ("set_except_all", "exceptAll", "EXCEPT ALL")):
    _set(_kind, _how, _sql)


@query("SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer i WHERE i.c_mktsegment = c.c_mktsegment) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def subq_correlated(spark, d):
    for t in ("customer", "orders"):
        table(spark, d, t).createOrReplaceTempView(f"tokenmesh_{t}")
    return spark.sql("SELECT c_custkey FROM tokenmesh_customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM tokenmesh_customer i WHERE i.c_mktsegment = c.c_mktsegment) AND EXISTS (SELECT 1 FROM tokenmesh_orders WHERE o_custkey = c_custkey)")


@query("SELECT o_orderkey, l_linenumber, round(l_extendedprice, 2) AS price FROM orders, LATERAL (SELECT l_linenumber, l_extendedprice FROM lineitem WHERE l_orderkey = o_orderkey ORDER BY l_extendedprice DESC, l_linenumber, l_partkey LIMIT 1)")
def lateral_join(spark, d):
    best = F.max_by(F.struct("l_linenumber", "l_extendedprice"), F.struct(F.col("l_extendedprice"), -F.col("l_linenumber"), -F.col("l_partkey"))).alias("b")
    top = table(spark, d, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_extendedprice").groupBy("l_orderkey").agg(best)
    return table(spark, d, "orders", "o_orderkey").join(top, F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey", "b.l_linenumber", F.round("b.l_extendedprice", 2).alias("price"))


@query("""WITH w AS (SELECT doc_id, unnest(string_split_regex(lower(text), '[^a-z]+')) AS word FROM documents) SELECT doc_id, (crc % 64)::INTEGER AS bucket, count(*) AS tf
FROM (SELECT doc_id, ('0x' || substr(md5(word), 1, 8))::BIGINT AS crc FROM w WHERE word <> '') GROUP BY ALL""")
def hash_features(spark, d):
    words = table(spark, d, "documents", "doc_id", "text").select("doc_id", F.explode(F.split(F.lower("text"), "[^a-z]+")).alias("word")).where("word <> ''")
    return words.groupBy("doc_id", (F.conv(F.substring(F.md5("word"), 1, 8), 16, 10).cast("long") % 64).cast("int").alias("bucket")).agg(F.count(F.lit(1)).alias("tf"))


@query("SELECT page_id, length(regexp_replace(regexp_replace(html, '<[^>]*>', ' ', 'g'), '[ \\t\\n\\r]+', ' ', 'g'))::INTEGER AS n, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, (length(url) - length(replace(url, '/', '')))::INTEGER AS slashes FROM pages")
def html_strip(spark, d):
    url = F.col("url")
    return table(spark, d, "pages", "page_id", "url", "html").select("page_id", F.length(F.regexp_replace(F.regexp_replace("html", "<[^>]*>", " "), "[ \\t\\n\\r]+", " ")).alias("n"), F.regexp_extract(url, "^[a-z]+://([^/:?#]+)", 1).alias("host"), (F.length(url) - F.length(F.replace(url, F.lit("/"), F.lit("")))).alias("slashes"))


@query("SELECT o_orderkey, year(o_orderdate)::INTEGER AS y, quarter(o_orderdate)::INTEGER AS q, dayofyear(o_orderdate)::INTEGER AS doy, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, date_diff('day', TIMESTAMP '1992-01-01', o_orderdate)::INTEGER AS days FROM orders")
def date_parts(spark, d):
    t = F.col("o_orderdate")
    return table(spark, d, "orders", "o_orderkey", "o_orderdate").select("o_orderkey", F.year(t).alias("y"), F.quarter(t).alias("q"), F.dayofyear(t).alias("doy"), F.date_format(F.date_trunc("month", t), "yyyy-MM-dd").alias("m"), F.datediff(t, F.lit("1992-01-01").cast("date")).alias("days"))


@query("SELECT vec_id, round(sqrt(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[])), 6) AS norm, round(ln(list_sum(list_transform(embedding, lambda x: exp(x::DOUBLE)))), 6) AS lse, round(list_sum(list_transform(embedding[1:8], lambda x: x::DOUBLE)) / 8, 6) AS head FROM embeddings")
def array_math(spark, d):
    e = F.transform("embedding", lambda x: x.cast("double"))
    return table(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", r6(vec.norm2(e)).alias("norm"), r6(vec.log_sum_exp(e)).alias("lse"), r6(vec.total(F.slice(e, 1, 8)) / 8).alias("head"))


@query("SELECT label, (i - 1)::INTEGER AS coord, round(avg(embedding[i]::DOUBLE), 6) + 0.0 AS mean FROM embeddings, range(1, 65) t(i) GROUP BY ALL")
def array_mean_by_label(spark, d):
    return table(spark, d, "embeddings", "label", "embedding").select("label", F.posexplode("embedding").alias("coord", "x")).groupBy("label", "coord").agg(r6(F.avg(F.col("x").cast("double"))).alias("mean"))


@query("""WITH w AS (SELECT doc_id, unnest(string_split(text, ' ')) AS word FROM documents JOIN labels USING (doc_id)), c AS (SELECT doc_id, word, count(*) AS n FROM w GROUP BY ALL)
SELECT doc_id, count(*)::INTEGER AS terms, sum(n)::BIGINT AS total FROM c WHERE n > 1 GROUP BY 1""")
def map_sparse(spark, d):
    """Term counts as a map, filtered and summed there."""
    docs = table(spark, d, "documents", "doc_id", "text").join(table(spark, d, "labels", "doc_id"), "doc_id", "left_semi")
    counts = docs.select("doc_id", F.explode(F.split("text", " ")).alias("word")).groupBy("doc_id", "word").count()
    maps = counts.groupBy("doc_id").agg(F.map_filter(F.map_from_entries(F.collect_list(F.struct("word", "count"))), lambda k, v: v > 1).alias("m"))
    return maps.where(F.size("m") > 0).select("doc_id", F.size("m").alias("terms"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda s, x: s + x).alias("total"))


@query("SELECT event_id, (props::JSON ->> '$.k')::INTEGER AS k, 'k=' || (props::JSON ->> '$.k') AS built FROM events")
def json_props(spark, d):
    k = F.from_json("props", "k int")["k"]
    return table(spark, d, "events", "event_id", "props").select("event_id", k.alias("k"), F.concat(F.lit("k="), F.get_json_object("props", "$.k")).alias("built"))


@query("SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal < 5000 THEN 'some' ELSE 'much' END AS band, coalesce(TRY_CAST(substr(c_name, 10) AS INTEGER), -1) AS number, coalesce(nullif(c_mktsegment, 'BUILDING'), 'none') AS segment FROM customer")
def case_null(spark, d):
    b = F.col("c_acctbal")
    return table(spark, d, "customer", "c_custkey", "c_name", "c_acctbal", "c_mktsegment").select("c_custkey", F.when(b < 0, "debt").when(b < 5000, "some").otherwise("much").alias("band"), F.coalesce(F.expr("try_cast(substring(c_name, 10) AS int)"), F.lit(-1)).alias("number"), F.coalesce(F.nullif("c_mktsegment", F.lit("BUILDING")), F.lit("none")).alias("segment"))


@query("SELECT event_type, strftime(time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01'), '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM events GROUP BY ALL")
def time_windows(spark, d):
    e = table(spark, d, "events", "event_type", "ts").groupBy("event_type", F.window(F.col("ts").cast("timestamp"), "6 hours").alias("w")).count()
    return e.select("event_type", F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), F.col("count").alias("n"))


@query("""WITH b AS (SELECT time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01') AS s FROM events), x AS (SELECT s FROM b UNION ALL SELECT s - INTERVAL 6 HOURS FROM b) SELECT strftime(s, '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM x GROUP BY 1""")
def sliding_windows(spark, d):
    e = table(spark, d, "events", "ts").groupBy(F.window(F.col("ts").cast("timestamp"), "12 hours", "6 hours").alias("w")).count()
    return e.select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), F.col("count").alias("n"))


@query("""WITH g AS (SELECT *, (ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 2 HOURS) IS NOT TRUE AS fresh FROM events), s AS (SELECT *, sum(fresh::INTEGER) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM s GROUP BY user_id, k""")
def session_windows(spark, d):
    e = table(spark, d, "events", "user_id", "ts").groupBy("user_id", F.session_window(F.col("ts").cast("timestamp"), "2 hours").alias("w")).count()
    return e.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.col("count").alias("n"))


@query(f"SELECT lang, count(*) AS n FROM documents WHERE {u_sql(chr(39) + '7' + chr(39), chr(39) + 'sample' + chr(39), 'doc_id')} < 0.25 GROUP BY 1")
def portable_sample(spark, d):
    """A sample that any engine draws alike."""
    return table(spark, d, "documents", "doc_id", "lang").where(u_col(7, "sample", F.col("doc_id")) < 0.25).groupBy("lang").agg(F.count(F.lit(1)).alias("n"))
