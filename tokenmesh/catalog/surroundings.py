"""More operators and functions around training: counting, ranking, frames, text, dates, arrays, maps and user functions."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tokenmesh import sqlapi
from tokenmesh.catalog.measures import NET, PAIRS, itinerary, net, net_sql, two_sql
from tokenmesh.catalog.relational import r6
from tokenmesh.functions import vec
from tokenmesh.functions.portable import u_col, u_sql
from tokenmesh.sources.tables import table

QUERIES, ORACLES = {}, {}


def query(sql: str):
    def add(f):
        QUERIES[f.__name__], ORACLES[f.__name__] = f, sql
        return f

    return add


def seconds(ts: str):
    """Whole seconds since 1970 of a timestamp without zone."""
    return F.floor(F.unix_micros(F.col(ts).cast("timestamp")) / 1_000_000)


@query("SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers, count(DISTINCT (o_custkey, o_orderstatus)) AS pairs FROM orders GROUP BY 1")
def agg_distinct(spark, d):
    """Distinct values and distinct pairs by one pre-aggregation each side of the shuffle."""
    o = table(spark, d, "orders", "o_orderpriority", "o_custkey", "o_orderstatus").where("o_custkey IS NOT NULL AND o_orderstatus IS NOT NULL")
    pairs = o.groupBy("o_orderpriority", "o_custkey", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    by_customer = pairs.groupBy("o_orderpriority", "o_custkey").agg(F.count(F.lit(1)).alias("k"))
    return by_customer.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("customers"), F.sum("k").alias("pairs"))


@query("SELECT l_linestatus, count(*) FILTER (l_returnflag = 'R') AS returned, round(sum(l_quantity) FILTER (l_discount > 0.05), 2) AS qty FROM lineitem GROUP BY 1")
def agg_filter(spark, d):
    li = table(spark, d, "lineitem", "l_linestatus", "l_returnflag", "l_quantity", "l_discount")
    return li.groupBy("l_linestatus").agg(F.expr("count(*) FILTER (WHERE l_returnflag = 'R')").alias("returned"), F.round(F.expr("sum(l_quantity) FILTER (WHERE l_discount > 0.05)"), 2).alias("qty"))


@query("SELECT o_custkey % 5 AS part, sum(CASE WHEN o_orderstatus = 'F' THEN 1 ELSE 0 END)::BIGINT AS done, round(avg(CASE WHEN o_orderpriority LIKE '1%' THEN o_totalprice END), 4) AS urgent FROM orders GROUP BY 1")
def conditional_agg(spark, d):
    o = table(spark, d, "orders", "o_custkey", "o_orderstatus", "o_orderpriority", "o_totalprice")
    urgent = F.when(F.col("o_orderpriority").startswith("1"), F.col("o_totalprice"))
    return o.groupBy((F.col("o_custkey") % 5).alias("part")).agg(F.sum(F.when(F.col("o_orderstatus") == "F", 1).otherwise(0)).alias("done"), F.round(F.avg(urgent), 4).alias("urgent"))


@query("SELECT l_returnflag, true AS ok FROM lineitem GROUP BY 1")
def approx_percentiles(spark, d):
    """Sketched quartiles of quantity hold a rank within one percent of what was asked for."""
    li = table(spark, d, "lineitem", "l_returnflag", "l_quantity")
    asked = (0.25, 0.5, 0.75)
    found = li.groupBy("l_returnflag").agg(F.percentile_approx("l_quantity", list(asked), 10_000).alias("q"))
    met = li.join(F.broadcast(found), "l_returnflag")  # a row per flag
    shares = [(F.avg((F.col("l_quantity") < F.col("q")[k]).cast("double")) <= a + 0.01) & (F.avg((F.col("l_quantity") <= F.col("q")[k]).cast("double")) >= a - 0.01) for k, a in enumerate(asked)]
    return met.groupBy("l_returnflag").agg((shares[0] & shares[1] & shares[2]).alias("ok"))


_shard_draw = u_sql("'5'", "'index'", "doc_id")


@query(f"SELECT doc_id, source AS owner, row_number() OVER (PARTITION BY source ORDER BY {_shard_draw}, doc_id) - 1 AS idx FROM documents")
def shard_index(spark, d):
    """Places of rows in their owner's shard, in a portable shuffled order."""
    w = W.partitionBy("owner").orderBy(u_col(5, "index", F.col("doc_id")), "doc_id")
    return table(spark, d, "documents", "doc_id", "source").select("doc_id", F.col("source").alias("owner")).withColumn("idx", F.row_number().over(w).cast("long") - 1)


@query(f"{net_sql} SELECT src, dst, rank() OVER (PARTITION BY src ORDER BY mean_ms DESC) AS slowest FROM edges")
def rank_links(spark, d):
    return net(spark).select("src", "dst", F.rank().over(W.partitionBy("src").orderBy(F.desc("mean_ms"))).cast("long").alias("slowest"))


@query("SELECT doc_id, ntile(10) OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS tenth FROM documents")
def ntile_docs(spark, d):
    return table(spark, d, "documents", "doc_id", "lang", "n_chars").select("doc_id", F.ntile(10).over(W.partitionBy("lang").orderBy("n_chars", "doc_id")).cast("long").alias("tenth"))


@query("SELECT p_partkey, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice)")
def percent_rank_part(spark, d):
    w = W.partitionBy("p_brand").orderBy("p_retailprice")
    return table(spark, d, "part", "p_partkey", "p_brand", "p_retailprice").select("p_partkey", r6(F.percent_rank().over(w)).alias("pr"), r6(F.cume_dist().over(w)).alias("cd"))


@query(f"{two_sql} SELECT rep, token, hop, slot, coalesce(lead(slot) OVER (PARTITION BY rep, token ORDER BY ord) - slot, -1) AS until_next FROM itinerary")
def lead_idle(spark, d):
    w = W.partitionBy("rep", "token").orderBy("ord")
    return itinerary(spark, PAIRS).select("rep", "token", "hop", "slot", F.coalesce(F.lead("slot").over(w) - F.col("slot"), F.lit(-1)).alias("until_next"))


@query("SELECT user_id, event_type, arg_min(event_id, (ts, event_id)) AS first_event, arg_max(event_id, (ts, event_id)) AS last_event FROM events GROUP BY ALL")
def first_last(spark, d):
    order = F.struct("ts", "event_id")
    return table(spark, d, "events", "event_id", "user_id", "event_type", "ts").groupBy("user_id", "event_type").agg(F.min_by("event_id", order).alias("first_event"), F.max_by("event_id", order).alias("last_event"))


@query("SELECT event_id, coalesce(nth_value(event_id, 2) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), -1) AS second FROM events")
def nth_value(spark, d):
    whole = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return table(spark, d, "events", "event_id", "user_id", "ts").select("event_id", F.coalesce(F.nth_value("event_id", 2).over(whole), F.lit(-1)).alias("second"))


@query("SELECT event_id, count(*) OVER w AS n, round(max(value) OVER w, 6) AS high FROM events WINDOW w AS (PARTITION BY event_type ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 3600 PRECEDING AND 3600 FOLLOWING)")
def range_frame(spark, d):
    e = table(spark, d, "events", "event_id", "event_type", "ts", "value").withColumn("s", seconds("ts"))
    w = W.partitionBy("event_type").orderBy("s").rangeBetween(-3600, 3600)
    return e.select("event_id", F.count(F.lit(1)).over(w).alias("n"), r6(F.max("value").over(w)).alias("high"))


@query("SELECT label AS token, vec_id AS ord, i - 1 AS coord, round(sum(embedding[i]::DOUBLE) OVER (PARTITION BY label, i ORDER BY vec_id ROWS UNBOUNDED PRECEDING), 6) + 0.0 AS value FROM embeddings, (SELECT unnest(range(1, 5))::INTEGER AS i)")
def token_prefix(spark, d):
    """Running sums of increments, one coordinate at a time, as tokens gather them."""
    e = table(spark, d, "embeddings", "vec_id", "embedding", "label").select(F.col("label").alias("token"), F.col("vec_id").alias("ord"), F.posexplode(F.slice("embedding", 1, 4)).alias("coord", "x"))
    w = W.partitionBy("token", "coord").orderBy("ord").rowsBetween(W.unboundedPreceding, 0)
    return e.select("token", "ord", "coord", r6(F.sum(F.col("x").cast("double")).over(w)).alias("value"))


def _views(spark, d, *names):
    for n in names:
        table(spark, d, n).createOrReplaceTempView(f"tokenmesh_{n}")


@query("SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM orders)")
def subq_scalar(spark, d):
    _views(spark, d, "orders")
    return spark.sql("SELECT o_orderkey FROM tokenmesh_orders WHERE o_totalprice > (SELECT 1.5D * avg(o_totalprice) FROM tokenmesh_orders)")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")
def subq_exists(spark, d):
    _views(spark, d, "orders", "customer")
    return spark.sql("SELECT c_custkey FROM tokenmesh_customer WHERE NOT EXISTS (SELECT 1 FROM tokenmesh_orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")


_cte = """WITH lines AS (SELECT l_orderkey, count(*) AS n, sum(l_quantity) AS qty FROM {lineitem} GROUP BY l_orderkey), big AS (SELECT * FROM lines WHERE qty > 100)
SELECT o_orderpriority, count(*) AS orders, max(n) AS most FROM big JOIN {orders} ON o_orderkey = l_orderkey GROUP BY o_orderpriority"""


@query(_cte.format(lineitem="lineitem", orders="orders"))
def cte_chain(spark, d):
    _views(spark, d, "lineitem", "orders")
    return spark.sql(_cte.format(lineitem="tokenmesh_lineitem", orders="tokenmesh_orders"))


@query("WITH w AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[^A-Za-z]+'), lambda x: x <> '') AS w FROM documents) SELECT doc_id, len(w)::INTEGER AS words, len(list_distinct(w))::INTEGER AS different FROM w")
def text_tokens(spark, d):
    w = F.filter(F.split(F.coalesce("text", F.lit("")), "[^A-Za-z]+"), lambda x: x != "")
    return table(spark, d, "documents", "doc_id", "text").select("doc_id", F.size(w).alias("words"), F.size(F.array_distinct(w)).alias("different"))


@query("SELECT doc_id, md5(trim(regexp_replace(translate(coalesce(text, ''), '0123456789', '##########'), '[^A-Za-z#]+', ' ', 'g'))) AS digest FROM documents")
def text_clean(spark, d):
    clean = F.trim(F.regexp_replace(F.translate(F.coalesce("text", F.lit("")), "0123456789", "##########"), "[^A-Za-z#]+", " "))
    return table(spark, d, "documents", "doc_id", "text").select("doc_id", F.md5(clean).alias("digest"))


@query("""WITH w AS (SELECT lang, string_split_regex(text, '[ \\t\\n\\r]+') AS w FROM documents), g AS (SELECT lang, unnest(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) AS gram FROM w)
SELECT lang, gram, count(*) AS n FROM g GROUP BY ALL HAVING count(*) >= 20""")
def text_ngrams(spark, d):
    """Pairs of neighbouring words that are frequent in a language."""
    w = table(spark, d, "documents", "lang", "text").select("lang", F.split("text", "[ \\t\\n\\r]+").alias("w"))
    pairs = F.zip_with(F.slice("w", 1, F.greatest(F.size("w") - 1, F.lit(0))), F.slice("w", 2, F.size("w")), lambda a, b: F.concat_ws(" ", a, b))
    return w.select("lang", F.explode(pairs).alias("gram")).groupBy("lang", "gram").agg(F.count(F.lit(1)).alias("n")).where("n >= 20")


@query("SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]*([^?#]*)', 1) AS path FROM pages")
def url_parts(spark, d):
    part = lambda p: F.coalesce(F.try_parse_url("url", F.lit(p)), F.lit("")).alias({"PROTOCOL": "scheme"}.get(p, p.lower()))
    return table(spark, d, "pages", "page_id", "url").select("page_id", part("PROTOCOL"), part("HOST"), part("PATH"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, date_diff('day', o_orderdate, l_shipdate)::INTEGER AS days FROM lineitem JOIN orders ON o_orderkey = l_orderkey")
def date_diff(spark, d):
    li = table(spark, d, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_shipdate").join(table(spark, d, "orders", "o_orderkey", "o_orderdate"), F.col("o_orderkey") == F.col("l_orderkey"))
    return li.select("l_orderkey", "l_linenumber", "l_partkey", F.datediff("l_shipdate", "o_orderdate").alias("days"))


@query("SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, count(*) AS orders FROM orders GROUP BY 1")
def date_trunc_month(spark, d):
    return table(spark, d, "orders", "o_orderdate").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count(F.lit(1)).alias("orders"))


@query("SELECT event_id, (user_id % 8)::INTEGER AS node, (floor(epoch(ts))::BIGINT - (SELECT min(floor(epoch(ts))::BIGINT) FROM events)) // 600 AS slot FROM events")
def slot_of_event(spark, d):
    """Node and slot of ten minutes of every event, counted from the first one."""
    e = table(spark, d, "events", "event_id", "user_id", "ts").withColumn("s", seconds("ts"))
    start = e.agg(F.min("s").alias("s0"))  # one row
    return e.crossJoin(F.broadcast(start)).select("event_id", F.pmod("user_id", F.lit(8)).cast("int").alias("node"), F.floor((F.col("s") - F.col("s0")) / 600).alias("slot"))


@query("SELECT vec_id, round(exp(embedding[1]::DOUBLE) / list_sum(list_transform(embedding[1:4], lambda x: exp(x::DOUBLE))), 6) AS share FROM embeddings")
def math_softmax(spark, d):
    e = F.transform(F.slice("embedding", 1, 4), lambda x: x.cast("double"))
    return table(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", r6(vec.softmax(e)[0]).alias("share"))


@query("SELECT c_custkey, round(ln(1 + abs(c_acctbal)), 6) AS log, round(sqrt(abs(c_acctbal)), 6) AS root, round(1 / (1 + exp(-c_acctbal / 1000)), 6) AS logistic, (((c_custkey - 50) % 7 + 7) % 7) AS m, sign(c_acctbal)::INTEGER AS sign FROM customer")
def math_funcs(spark, d):
    b = F.col("c_acctbal")
    return table(spark, d, "customer", "c_custkey", "c_acctbal").select("c_custkey", r6(F.log1p(F.abs(b))).alias("log"), r6(F.sqrt(F.abs(b))).alias("root"), r6(1 / (1 + F.exp(-b / 1000))).alias("logistic"), F.pmod(F.col("c_custkey") - 50, F.lit(7)).alias("m"), F.signum(b).cast("int").alias("sign"))


@query("""WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS x, label FROM embeddings), c AS (SELECT label AS c, list(m ORDER BY i) AS m FROM (SELECT label, i, avg(x[i]) AS m FROM e, range(1, 65) t(i) GROUP BY ALL) GROUP BY label)
SELECT vec_id, arg_max(c, (round(list_dot_product(x, m), 9), -c)) AS nearest, round(max(list_dot_product(x, m)), 6) AS score FROM e, c GROUP BY vec_id""")
def array_dot(spark, d):
    """The class centroid of largest inner product; there are as many centroids as labels, so all go to every task."""
    e = table(spark, d, "embeddings", "vec_id", "embedding", "label")
    means = e.select("label", F.posexplode("embedding").alias("k", "x")).groupBy("label", "k").agg(F.avg(F.col("x").cast("double")).alias("m"))
    centroids = means.groupBy("label").agg(F.transform(F.array_sort(F.collect_list(F.struct("k", "m"))), lambda s: s["m"]).alias("m"))
    listed = centroids.agg(F.array_sort(F.collect_list(F.struct("label", "m"))).alias("all"))  # one row
    scores = F.transform("all", lambda c: F.struct(F.round(vec.dot(F.col("embedding"), c["m"]), 9).alias("s"), (-c["label"]).alias("c"), vec.dot(F.col("embedding"), c["m"]).alias("exact")))
    best = e.crossJoin(F.broadcast(listed)).select("vec_id", F.array_max(scores).alias("b"))
    return best.select("vec_id", (-F.col("b.c")).alias("nearest"), r6(F.col("b.exact")).alias("score"))


@query("SELECT vec_id, round(list_sum(list_sort(embedding::DOUBLE[], 'DESC')[1:3]), 6) AS top3, (list_position(embedding, list_max(embedding)) - 1)::INTEGER AS place FROM embeddings")
def array_sort_slice(spark, d):
    e = F.transform("embedding", lambda x: x.cast("double"))
    top = F.slice(F.sort_array(e, asc=False), 1, 3)
    return table(spark, d, "embeddings", "vec_id", "embedding").select("vec_id", r6(vec.total(top)).alias("top3"), (F.array_position("embedding", F.array_max("embedding")) - 1).cast("int").alias("place"))


@query("""WITH s AS (SELECT p_partkey, list_distinct(string_split(p_name, ' ')) AS a, list_distinct(string_split(p_type, ' ')) AS b FROM part)
SELECT p_partkey, len(list_distinct(list_concat(a, b)))::INTEGER AS either, len(list_filter(a, lambda x: list_contains(b, x)))::INTEGER AS shared, len(list_filter(a, lambda x: NOT list_contains(b, x)))::INTEGER AS rest FROM s""")
def array_set(spark, d):
    a, b = F.split("p_name", " "), F.split("p_type", " ")
    return table(spark, d, "part", "p_partkey", "p_name", "p_type").select("p_partkey", F.size(F.array_union(a, b)).alias("either"), F.size(F.array_intersect(a, b)).alias("shared"), F.size(F.array_except(a, b)).alias("rest"))


@query("""WITH c AS (SELECT user_id, event_type, count(*) AS n, round(max(value), 6) AS high FROM events GROUP BY ALL)
SELECT user_id, count(*)::INTEGER AS kinds, round(sum(n * high), 4) AS total FROM c WHERE n > 1 GROUP BY 1""")
def map_merge(spark, d):
    """Two maps by event type, merged by key and filtered."""
    c = table(spark, d, "events", "user_id", "event_type", "value").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"), r6(F.max("value")).alias("high"))
    maps = c.groupBy("user_id").agg(*(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", k)))).alias(k) for k in ("n", "high")))
    both = F.map_zip_with(F.map_filter("n", lambda k, v: v > 1), "high", lambda k, n, h: n * h)
    values = F.filter(F.map_values(both), lambda v: v.isNotNull())
    return maps.select("user_id", F.size(values).alias("kinds"), F.round(vec.total(values), 4).alias("total")).where("kinds > 0")


@query("""SELECT event_id, '{"id":' || event_id || ',"kind":"' || event_type || '"}' AS built FROM events""")
def json_build(spark, d):
    return table(spark, d, "events", "event_id", "event_type").select("event_id", F.to_json(F.struct(F.col("event_id").alias("id"), F.col("event_type").alias("kind"))).alias("built"))


@query("SELECT p_partkey, coalesce(TRY_CAST(p_brand AS INTEGER), -1) AS brand, coalesce(TRY_CAST(regexp_extract(p_brand, '[0-9]+') AS INTEGER), -1) AS number, p_size::VARCHAR AS size FROM part")
def cast_try(spark, d):
    return table(spark, d, "part", "p_partkey", "p_brand", "p_size").select("p_partkey", F.expr("coalesce(try_cast(p_brand AS int), -1)").alias("brand"), F.expr("coalesce(try_cast(regexp_extract(p_brand, '[0-9]+', 0) AS int), -1)").alias("number"), F.col("p_size").cast("string").alias("size"))


_w = (0.5, -1.0, 0.25, 0.75)


@query(f"SELECT vec_id, round(1 / (1 + exp(-list_dot_product(embedding[1:4]::DOUBLE[], {list(_w)}::DOUBLE[]))), 6) AS p FROM embeddings")
def udf_scalar(spark, d):
    """Class probabilities by the Arrow function that SQL users call."""
    sqlapi.register(spark)
    zero = ", ".join(["0D"] * 4 + [f"{x}D" for x in _w])
    table(spark, d, "embeddings", "vec_id", "embedding").createOrReplaceTempView("tokenmesh_embeddings")
    return spark.sql(f"SELECT vec_id, round(predict_proba(slice(embedding, 1, 4), array({zero}))[1], 6) AS p FROM tokenmesh_embeddings")


@query("SELECT label, (i - 1)::INTEGER AS coord, round(sum(embedding[i]::DOUBLE), 4) + 0.0 AS value FROM embeddings, range(1, 5) t(i) GROUP BY ALL")
def udaf_vec(spark, d):
    """Vector sums by the Arrow aggregate over blocks of ten thousand ids, whose sums are added natively."""
    sqlapi.register(spark)
    e = table(spark, d, "embeddings", "vec_id", "embedding", "label").select("label", F.floor(F.col("vec_id") / 10_000).alias("block"), F.transform(F.slice("embedding", 1, 4), lambda x: x.cast("double")).alias("v"))
    parts = e.groupBy("label", "block").agg(F.call_function("vec_sum", "v").alias("v")).select("label", F.posexplode("v").alias("coord", "x"))
    return parts.groupBy("label", "coord").agg((F.round(F.sum("x"), 4) + 0.0).alias("value"))


@query(f"{net_sql} SELECT src, dst, round(mean_ms, 6) AS mean_ms FROM edges")
def udtf_edges(spark, d):
    sqlapi.register(spark)
    return spark.sql(f"SELECT src, dst, round(mean_ms, 6) AS mean_ms FROM erdos_renyi({NET.nodes}, {NET.link_prob}D, {NET.seed})")
