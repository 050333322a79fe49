"""Networks, shards, draws, routes and measures of the small configuration."""

from __future__ import annotations

import re
from functools import partial

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tokenmesh.catalog import recursive
from tokenmesh.catalog.training import SMALL, small_task
from tokenmesh.functions.portable import exponential_slots_col, u_col, u_sql
from tokenmesh.operators import bounds, loss, measures, replay
from tokenmesh.plans import draws, shards, tasks, topology, walk
from tokenmesh.plans.config import Cfg
from tokenmesh.sources.tables import saved, table

ROUTES = SMALL.but(slots=120, reps=3)
PAIRS = ROUTES.but(tokens=2)
NET = Cfg(nodes=12, seed=4, link_prob=0.3)
SEED = f"'{SMALL.seed}'"
r6 = lambda c: (F.round(c, 6) + 0.0)
QUERIES, ORACLES = {}, {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


net_sql = f"WITH RECURSIVE {recursive.network_sql(NET)}"


def net(spark: SparkSession) -> DataFrame:
    return topology.random_graph(spark, NET.nodes, NET.link_prob, NET.seed, NET.max_mean_ms)


@query(f"{net_sql} SELECT src, dst, round(mean_ms, 6) AS mean_ms FROM edges")
def topo_edges(spark, sf_dir):
    return net(spark).select("src", "dst", r6("mean_ms").alias("mean_ms"))


@query(f"{net_sql}, reach AS (SELECT v AS node, v AS root FROM nodes UNION SELECT e.dst, r.root FROM reach r JOIN edges e ON e.src = r.node) SELECT node, min(root) AS component FROM reach GROUP BY node")
def topo_components(spark, sf_dir):
    roots = topology.reachable(NET.nodes, [(r["src"], r["dst"]) for r in net(spark).collect()])  # a network of nodes
    return spark.createDataFrame(list(enumerate(roots)), "node int, component int")


@query(f"{net_sql} SELECT a.src, b.dst, count(*) AS paths FROM edges a JOIN edges b ON a.dst = b.src AND a.src <> b.dst WHERE NOT EXISTS (SELECT 1 FROM edges e WHERE e.src = a.src AND e.dst = b.dst) GROUP BY ALL")
def topo_two_hop(spark, sf_dir):
    e = net(spark).select("src", "dst")
    two = e.select("src", F.col("dst").alias("mid")).join(e.select(F.col("src").alias("mid"), "dst"), "mid").where("src <> dst")
    return two.join(e, ["src", "dst"], "left_anti").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("paths"))


@query("""WITH flows AS (SELECT c_nationkey AS src, s_nationkey AS dst, sum(round(l_extendedprice * (1 - l_discount), 2)::DECIMAL(18,2)) AS revenue
  FROM lineitem JOIN supplier ON s_suppkey = l_suppkey JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey WHERE c_nationkey <> s_nationkey GROUP BY ALL),
best AS (SELECT src, dst FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY revenue DESC, dst) AS k FROM flows) WHERE k <= 4)
SELECT DISTINCT src, dst FROM (SELECT src, dst FROM best UNION ALL SELECT dst, src FROM best)""")
def trade_graph(spark, sf_dir):
    return topology.trade_graph(spark, sf_dir)


trade_sql = f"WITH RECURSIVE edges AS MATERIALIZED ({ORACLES['trade_graph']})"


def trade(spark: SparkSession, sf_dir: str) -> tuple[list[int], topology.Edges]:
    """Nations that trade, in order, and the links between their places there; delays are zero."""
    pairs = sorted((r["src"], r["dst"]) for r in topology.trade_graph(spark, sf_dir).collect())  # nations
    nations = sorted({a for a, _ in pairs})
    place = {v: k for k, v in enumerate(nations)}
    return nations, [(place[a], place[b], 0.0) for a, b in pairs]


@query(f"{trade_sql}, bfs AS (SELECT min(src) AS node, 0 AS depth FROM edges UNION SELECT e.dst, depth + 1 FROM bfs JOIN edges e ON e.src = bfs.node WHERE depth < (SELECT count(*) FROM nation)) SELECT node, min(depth) AS depth FROM bfs GROUP BY node")
def bfs_depth(spark, sf_dir):
    """Hops of the trade graph from its first nation."""
    nations, edges = trade(spark, sf_dir)
    return spark.createDataFrame([(nations[v], d) for v, d in enumerate(walk._hops(topology.adjacency(edges, len(nations)), [0])) if d >= 0], "node int, depth int")


@query(f"{trade_sql} SELECT n_nationkey AS node, count(dst) AS degree FROM nation LEFT JOIN edges ON src = n_nationkey GROUP BY 1")
def degree(spark, sf_dir):
    """Trade partners of every nation."""
    nodes = table(spark, sf_dir, "nation", F.col("n_nationkey").alias("node"))
    return nodes.join(topology.trade_graph(spark, sf_dir).withColumnRenamed("src", "node"), "node", "left").groupBy("node").agg(F.count("dst").alias("degree"))


@query(f"""{trade_sql}, reach AS (SELECT src AS node, src AS root FROM edges UNION SELECT e.dst, r.root FROM reach r JOIN edges e ON e.src = r.node), hit AS (SELECT 0 AS k, node AS a, root AS b, 0.0::DOUBLE AS h FROM reach
  UNION ALL SELECT k + 1, src, hit.b, CASE WHEN src = hit.b THEN 0.0 ELSE 1 + avg(h) END FROM hit JOIN edges ON dst = hit.a WHERE k < 3000 GROUP BY k, src, hit.b)
SELECT a AS src, b AS dst, round(h, 6) AS steps FROM hit WHERE k = 3000""")
def hitting_times(spark, sf_dir):
    """Expected steps of a random walk on the trade graph between all nations that it connects; SQL iterates what the engine solves."""
    nations, edges = trade(spark, sf_dir)
    roots, rows = topology.reachable(len(nations), [(a, b) for a, b, _ in edges]), []
    for root in sorted(set(roots)):
        own = [v for v, r in enumerate(roots) if r == root]
        place = {v: k for k, v in enumerate(own)}
        h = measures.hitting_times([(place[a], place[b], m) for a, b, m in edges if a in place], len(own))
        rows += [(nations[a], nations[b], round(float(h[place[a], place[b]]), 6) + 0.0) for a in own for b in own]
    return spark.createDataFrame(rows, "src int, dst int, steps double")


@query(f"{net_sql}, {recursive.shards_sql(NET)}, share AS (SELECT list(w ORDER BY node) AS w FROM sizes), {recursive.metropolis_sql(NET)} SELECT src, dst, round(q, 6) AS q FROM full_mix WHERE q > 0")
def mixing_weights(spark, sf_dir):
    m = topology.mixing_matrix([(r["src"], r["dst"], 0.0) for r in net(spark).collect()], NET.nodes)
    return spark.createDataFrame([(a, b, round(float(m[a, b]), 6)) for a in range(NET.nodes) for b in range(NET.nodes) if m[a, b] > 0], "src int, dst int, q double")


@query(f"WITH nodes AS (SELECT unnest(range(40))::INTEGER AS v) SELECT a.v AS src, b.v AS dst, round({u_sql(SEED, chr(39) + 'mean' + chr(39), 'a.v', 'b.v')} * 10.0::DOUBLE, 6) AS mean_ms FROM nodes a JOIN nodes b ON a.v < b.v")
def link_means(spark, sf_dir):
    ids = spark.range(40).select(F.col("id").cast("int").alias("src"))
    links = ids.join(ids.select(F.col("src").alias("dst")), F.col("src") < F.col("dst"))
    return topology.with_means(links, SMALL.seed).withColumn("mean_ms", r6("mean_ms"))


shard_sql = f"WITH {recursive.shards_sql(SMALL)}"


@query(f"{shard_sql} SELECT row_id, node, idx FROM shards")
def shard_iid(spark, sf_dir):
    return shards.iid_balanced(tasks.two_class(spark, sf_dir, 3), SMALL.nodes, SMALL.seed).select("row_id", "node", "idx")


@query(f"""WITH {recursive.shards_sql(SMALL).split('ranked AS')[0].rstrip().rstrip(',')},
ranked AS (SELECT *, row_number() OVER (ORDER BY y, md5(concat_ws('|', {SEED}, 'shard', row_id)), row_id) - 1 AS rank FROM samples),
raw AS (SELECT v, (1 + floor(((SELECT count(*) FROM samples) - 4) * 0.5::DOUBLE ** v / (SELECT sum(0.5::DOUBLE ** z) FROM range(4) t(z))))::BIGINT AS n FROM range(4) t(v)),
sized AS (SELECT v, CASE WHEN v = 0 THEN n + (SELECT count(*) FROM samples) - (SELECT sum(n) FROM raw) ELSE n END AS n FROM raw),
bounds AS (SELECT v, sum(n) OVER (ORDER BY v) - n AS first, sum(n) OVER (ORDER BY v) AS stop FROM sized)
SELECT row_id, v::INTEGER AS node, (rank - first)::BIGINT AS idx FROM ranked JOIN bounds ON rank >= first AND rank < stop""")
def shard_geometric(spark, sf_dir):
    return shards.label_sorted_geometric(tasks.two_class(spark, sf_dir, 3), 4, 0.5, SMALL.seed).select("row_id", "node", "idx")


@query(f"{shard_sql} SELECT node, n, round(w, 6) AS w FROM sizes")
def shard_sizes(spark, sf_dir):
    return shards.stats(shards.iid_balanced(tasks.two_class(spark, sf_dir, 3), SMALL.nodes, SMALL.seed)).withColumn("w", r6("w"))


@query(f"""SELECT row_id, node, row_number() OVER (PARTITION BY node ORDER BY row_id) - 1 AS idx FROM (SELECT vec_id::VARCHAR AS row_id, floor({u_sql(SEED, "'hash'", "vec_id")} * 8)::INTEGER AS node FROM embeddings)""")
def shard_hash(spark, sf_dir):
    return shards.hash_balanced(tasks.two_class(spark, sf_dir, 3), 8, SMALL.seed).select("row_id", "node", "idx")


@query("""WITH rows AS (SELECT md5(concat_ws('|', l_orderkey, l_linenumber, l_partkey, l_suppkey)) AS row_id, s_nationkey AS nation FROM lineitem JOIN supplier ON s_suppkey = l_suppkey),
owners AS (SELECT nation, (row_number() OVER (ORDER BY nation) - 1)::INTEGER AS node FROM (SELECT DISTINCT nation FROM rows)) SELECT node, count(*) AS n FROM rows JOIN owners USING (nation) GROUP BY node""")
def shard_by_nation(spark, sf_dir):
    rows = spark.read.parquet(f"{sf_dir}/lineitem.parquet").join(F.broadcast(spark.read.parquet(f"{sf_dir}/supplier.parquet").select("s_suppkey", "s_nationkey")), F.col("l_suppkey") == F.col("s_suppkey"))
    samples = rows.select(F.md5(F.concat_ws("|", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")).alias("row_id"), F.array(F.lit(1.0)).alias("features"), F.lit(0).alias("label"), F.col("s_nationkey").alias("nation"))
    return shards.by_column(samples, "nation").groupBy("node").agg(F.count(F.lit(1)).alias("n"))


@query(f"{shard_sql} SELECT round(sum(w * w), 6) AS rho FROM sizes")
def rho(spark, sf_dir):
    return measures.rho(shards.stats(shards.iid_balanced(tasks.two_class(spark, sf_dir, 3), SMALL.nodes, SMALL.seed))).select(r6("rho").alias("rho"))


@query(f"WITH {recursive.shards_sql(SMALL)}, {recursive.draws_sql(SMALL)} SELECT 0 AS rep, node, slot, idx FROM drawn")
def draw_plan(spark, sf_dir):
    return draws.plan(shards.stats(shards.iid_balanced(tasks.two_class(spark, sf_dir, 3), SMALL.nodes, SMALL.seed)), SMALL)


@query(f"WITH {recursive.shards_sql(SMALL)}, {recursive.draws_sql(SMALL)} SELECT 0 AS rep, node, slot, row_id FROM drawn JOIN shards USING (node, idx)")
def draw_rows(spark, sf_dir):
    rows = shards.iid_balanced(tasks.two_class(spark, sf_dir, 3), SMALL.nodes, SMALL.seed)
    return draws.plan(shards.stats(rows), SMALL).join(rows, ["node", "idx"]).select("rep", "node", "slot", "row_id")


_lagged = SMALL.but(lag="uniform", max_lag=4)


@query(f"WITH {recursive.shards_sql(_lagged)}, {recursive.draws_sql(_lagged)} SELECT 0 AS rep, node, slot, land::INTEGER AS land_slot FROM drawn")
def lag_plan(spark, sf_dir):
    return draws.lag_plan(shards.stats(shards.iid_balanced(tasks.two_class(spark, sf_dir, 3), SMALL.nodes, SMALL.seed)), _lagged)


@query(f"WITH {recursive.shards_sql(_lagged)}, {recursive.draws_sql(_lagged)} SELECT 0 AS rep, max(land - slot)::INTEGER AS max_lag FROM drawn")
def max_lag(spark, sf_dir):
    return measures.max_lag(lag_plan(spark, sf_dir))


_delay = u_sql(SEED, "'gossip'", "src", "dst")


@query(f"{net_sql} SELECT src, dst, greatest(1, ceil(-mean_ms * ln(1 - {_delay})))::INTEGER AS slots FROM edges")
def link_delays(spark, sf_dir):
    return net(spark).select("src", "dst", exponential_slots_col(F.col("mean_ms"), u_col(SMALL.seed, "gossip", F.col("src"), F.col("dst"))).alias("slots"))


#: Events with the minutes since the first one as slots.
slot_sql = "WITH minutes AS (SELECT *, epoch_us(ts) // 60000000 AS minute FROM events), slotted AS (SELECT event_id, user_id, event_type, minute - (SELECT min(minute) FROM minutes) AS slot FROM minutes)"


def slotted(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events", "event_id", "user_id", "event_type", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 60_000_000).alias("minute"))
    return e.crossJoin(F.broadcast(e.agg(F.min("minute").alias("first")))).select("event_id", "user_id", "event_type", (F.col("minute") - F.col("first")).alias("slot"))  # one row


@query(f"{slot_sql} SELECT event_id, slot, round(1 / (10 + slot / 1000.0::DOUBLE), 9) AS experiment, round(4 / (0.5::DOUBLE * (100 + slot)), 9) AS theory FROM slotted")
def eta_schedule(spark, sf_dir):
    """The step sizes of every event's slot."""
    from tokenmesh.functions.eta import experiment_col, schedule

    t = F.col("slot")
    return slotted(spark, sf_dir).select("event_id", "slot", F.round(experiment_col(t), 9).alias("experiment"), F.round(schedule("theory", mu=0.5, a=100.0)(t.cast("double")), 9).alias("theory"))


def itinerary(spark: SparkSession, cfg: Cfg) -> DataFrame:
    return walk.plan_itinerary(spark, cfg, topology.network(cfg)[0])


#: Parked tokens have neither a next node nor a delay: -1 in the results.
_COLS = "rep, token, hop, round, kind, node, prev, slot, slot_end, coalesce(next_node, -1) AS next_node, coalesce(delay_slots, -1) AS delay_slots, n_visited, ord"
one_sql, two_sql = (f"WITH RECURSIVE {recursive.itinerary_sql(c)}" for c in (ROUTES, PAIRS))


@query(f"{one_sql} SELECT {_COLS} FROM itinerary")
def itinerary_single(spark, sf_dir):
    return itinerary(spark, ROUTES).selectExpr(*re.split(r", (?![^(]*\))", _COLS))


@query(f"{two_sql} SELECT {_COLS} FROM itinerary")
def itinerary_multi(spark, sf_dir):
    return itinerary(spark, PAIRS).selectExpr(*re.split(r", (?![^(]*\))", _COLS))


@query(f"""{two_sql}, r AS (SELECT rep, token, round, count(*) AS hops, min(slot) AS first_slot, max(slot_end) AS end_slot, count(DISTINCT node) AS nodes FROM itinerary WHERE kind <> 'hold' GROUP BY ALL)
SELECT *, coalesce(lead(first_slot) OVER (PARTITION BY rep, token ORDER BY round) - end_slot, -1) AS pause FROM r""")
def round_hops(spark, sf_dir):
    return walk.rounds(itinerary(spark, PAIRS)).fillna(-1, ["pause"])


@query(f"""{two_sql}, m AS (SELECT DISTINCT rep, node, slot FROM itinerary), g AS (SELECT *, slot - coalesce(lag(slot) OVER (PARTITION BY rep, node ORDER BY slot), -1) - 1 AS run FROM m)
SELECT rep, node, greatest(max(run), {PAIRS.slots} - 1 - max(slot))::INTEGER AS gap FROM g GROUP BY rep, node""")
def merge_gap(spark, sf_dir):
    return measures.gap(itinerary(spark, PAIRS), PAIRS.slots)


@query(f"""{slot_sql}, m AS (SELECT DISTINCT user_id % 3 AS rep, event_type AS node, slot FROM slotted), g AS (SELECT *, slot - coalesce(lag(slot) OVER (PARTITION BY rep, node ORDER BY slot), -1) - 1 AS run FROM m)
SELECT rep, round(max(gap) - 30::DOUBLE, 6) AS delta FROM (SELECT rep, node, greatest(max(run), (SELECT max(slot) FROM m) - max(slot)) AS gap FROM g GROUP BY rep, node) GROUP BY rep""")
def gap_excess(spark, sf_dir):
    """Longest stretch of minutes without an event of some type, over an hour's share of each of two tokens; three groups of users."""
    visits = slotted(spark, sf_dir).select((F.col("user_id") % 3).alias("rep"), F.col("event_type").alias("node"), "slot")
    slots = visits.agg(F.max("slot")).first()[0] + 1
    return measures.excess(visits, slots, 60, 2).withColumn("delta", r6("delta"))


@query(f"""{two_sql}, {recursive.shards_sql(PAIRS)}, parts AS (
  SELECT i.rep, i.ord, (SELECT sum(s.w * s.w) FROM itinerary j JOIN sizes s ON s.node = j.node WHERE j.rep = i.rep AND j.token = i.token AND j.ord <= i.ord
    AND j.ord > coalesce((SELECT max(k.ord) FROM itinerary k WHERE k.rep = i.rep AND k.token = i.token AND k.node = i.node AND k.ord < i.ord), -1)) AS part FROM itinerary i)
SELECT rep, round(avg(part) / (SELECT sum(w * w) FROM sizes), 6) AS covering FROM parts GROUP BY rep""")
def covering(spark, sf_dir):
    stats = shards.stats(shards.iid_balanced(tasks.two_class(spark, sf_dir, 3), PAIRS.nodes, PAIRS.seed))
    return measures.covering(itinerary(spark, PAIRS), stats).withColumn("covering", r6("covering"))


@query(f"{two_sql} SELECT rep, token, count(*) AS messages, sum(8 * 8 + 8 + 4 * n_visited)::BIGINT AS bytes FROM itinerary WHERE next_node IS NOT NULL GROUP BY ALL")
def traffic_total(spark, sf_dir):
    return measures.traffic(itinerary(spark, PAIRS), 8)


@query(f"{two_sql}, b AS (SELECT rep, slot, count(*) AS messages FROM itinerary WHERE next_node IS NOT NULL GROUP BY ALL) SELECT *, sum(messages) OVER (PARTITION BY rep ORDER BY slot)::BIGINT AS cumulative FROM b")
def traffic_running(spark, sf_dir):
    return measures.running_traffic(itinerary(spark, PAIRS))


for _kind, _spark, _sql in (("rollup", "rollup", "ROLLUP (round, node)"), ("cube", "cube", "CUBE (round, node)")):

    def _traffic(spark, sf_dir, how=_spark):
        sent = itinerary(spark, PAIRS).where("next_node IS NOT NULL")
        return getattr(sent, how)("round", "node").agg(F.grouping_id().cast("int").alias("level"), F.count(F.lit(1)).alias("messages")).fillna(-1, ["round", "node"])

    QUERIES[f"traffic_{_kind}"] = _traffic
    ORACLES[f"traffic_{_kind}"] = f"{two_sql} SELECT coalesce(round, -1) AS round, coalesce(node, -1) AS node, grouping(round, node)::INTEGER AS level, count(*) AS messages FROM itinerary WHERE next_node IS NOT NULL GROUP BY {_sql}"


@query(f"{two_sql} SELECT coalesce(round, -1) AS round, coalesce(node, -1) AS node, coalesce(token, -1) AS token, count(*) AS messages FROM itinerary WHERE next_node IS NOT NULL GROUP BY GROUPING SETS ((round, node), (token), ())")
def traffic_gsets(spark, sf_dir):
    itinerary(spark, PAIRS).createOrReplaceTempView("tokenmesh_itinerary")
    return spark.sql("SELECT coalesce(round, -1) AS round, coalesce(node, -1) AS node, coalesce(token, -1) AS token, count(*) AS messages FROM tokenmesh_itinerary WHERE next_node IS NOT NULL GROUP BY GROUPING SETS ((round, node), (token), ())")


@query(f"""{two_sql} SELECT rep, token, sum(CASE WHEN kind <> 'hold' THEN least(slot_end, {PAIRS.slots}) - slot ELSE 0 END)::BIGINT AS moving, sum(CASE WHEN kind = 'hold' THEN least(slot_end, {PAIRS.slots}) - slot ELSE 0 END)::BIGINT AS held FROM itinerary GROUP BY ALL""")
def idle_time(spark, sf_dir):
    return measures.idle(itinerary(spark, PAIRS), PAIRS.slots)


def _models() -> np.ndarray:
    """Three fixed models of the small task, for scans whose results SQL recomputes."""
    return np.array([[[(i + 1) * (j - 1.5) * (1 - 2 * k) / 4 for j in range(4)] for k in range(2)] for i in range(3)])


def _loss_sql(group: str) -> str:
    lists = ", ".join("(%d, %s::DOUBLE[], %s::DOUBLE[], %r::DOUBLE)" % (i, m[0].tolist(), m[1].tolist(), float((m**2).sum())) for i, m in enumerate(_models()))
    key = f", {group}" if group else ""
    return f"""{shard_sql}, models(model_id, a, b, sq) AS (VALUES {lists}), z AS (SELECT model_id::BIGINT AS model_id, node, y, sq, list_dot_product(a, x) AS z0, list_dot_product(b, x) AS z1 FROM shards, models)
SELECT model_id{key}, round(avg(ln(exp(z0) + exp(z1)) - CASE WHEN y = 0 THEN z0 ELSE z1 END) + any_value(sq) / 2 / (SELECT count(*) FROM shards), 6) AS loss"""


@query(_loss_sql("") + ", round(avg((CASE WHEN z1 > z0 THEN 1 ELSE 0 END = y)::INTEGER), 6) AS accuracy FROM z GROUP BY model_id")
def global_loss(spark, sf_dir):
    t = small_task(spark, sf_dir, SMALL)
    return loss.global_loss(t.shards, _models(), t.lam(SMALL)).select("model_id", r6("loss").alias("loss"), r6("accuracy").alias("accuracy"))


@query(_loss_sql("node") + " FROM z GROUP BY model_id, node")
def node_loss(spark, sf_dir):
    t = small_task(spark, sf_dir, SMALL)
    return loss.node_loss(t.shards, _models(), t.lam(SMALL)).select("model_id", "node", r6("loss").alias("loss"))


_h = "sqrt(l / (SELECT count(*) FROM shards))"


@query(_loss_sql("").split("SELECT model_id, round(avg(ln")[0].replace("z AS (SELECT model_id::BIGINT AS model_id, node, y, sq,", "z AS (SELECT model_id::BIGINT AS model_id, node, y, x, a, b, sq,") + """, p AS (SELECT *, 1 / (1 + exp(z0 - z1)) - (y = 1)::INTEGER AS e FROM z)
SELECT model_id, node, round(avg(2 * e * e * list_dot_product(x, x) + 2 * (1.0::DOUBLE / (SELECT count(*) FROM shards)) * (e * z1 - e * z0) + sq / (SELECT count(*) FROM shards) ** 2), 6) AS second_moment FROM p GROUP BY model_id, node""")
def grad_noise(spark, sf_dir):
    t = small_task(spark, sf_dir, SMALL)
    return measures.grad_noise(t.shards, _models(), t.lam(SMALL)).select("model_id", "node", r6("second_moment").alias("second_moment"))


@query(f"{shard_sql} SELECT node, round(avg(list_dot_product(x, x)) / 2 + 1.0::DOUBLE / (SELECT count(*) FROM shards), 6) AS smooth FROM shards GROUP BY node")
def smoothness(spark, sf_dir):
    t = small_task(spark, sf_dir, SMALL)
    return measures.smoothness(t.shards, t.lam(SMALL)).withColumn("smooth", r6("smooth"))


@query("""SELECT slots::INTEGER AS slots, nodes::INTEGER AS nodes, greatest(1, floor(sqrt(slots / nodes::DOUBLE)))::INTEGER AS single, greatest(1, floor(sqrt(slots * 16 / (nodes + 4 * 2.0 * nodes)) - 4.0))::INTEGER AS multi
FROM (VALUES (1000, 10), (10000, 10), (10000, 100), (1000000, 100)) t(slots, nodes)""")
def suggest_period(spark, sf_dir):
    rows = [(t, v, bounds.suggest_period(t, v), bounds.suggest_period(t, v, tokens=4, cover=1.0, hitting=2.0 * v, excess=1.0)) for t, v in ((1000, 10), (10_000, 10), (10_000, 100), (1_000_000, 100))]
    return spark.createDataFrame(rows, "slots int, nodes int, single int, multi int")


_owned_sql = """owned AS (SELECT 'supplier' AS owner, count(*) AS n FROM lineitem GROUP BY l_suppkey UNION ALL SELECT 'nation', count(*) FROM lineitem JOIN supplier ON s_suppkey = l_suppkey GROUP BY s_nationkey
  UNION ALL SELECT 'returnflag', count(*) FROM lineitem GROUP BY l_returnflag),
share AS (SELECT owner, count(*)::DOUBLE AS v, sum(n * n)::DOUBLE / sum(n)::DOUBLE ** 2 AS r FROM owned GROUP BY owner)"""


def owned(spark: SparkSession, sf_dir: str) -> dict[str, tuple[int, float]]:
    """Nodes and concentration where line items are owned by suppliers, by suppliers' nations or by return flags."""
    by = lambda t, *c: t.groupBy(*c).agg(F.sum("n").alias("n"))
    li = saved(table(spark, sf_dir, "lineitem", "l_suppkey", "l_returnflag").groupBy("l_suppkey", "l_returnflag").agg(F.count(F.lit(1)).alias("n")))
    supplier = by(li, "l_suppkey")
    nation = by(supplier.join(table(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey")), "s_nationkey")
    out = {}
    for name, sizes in (("supplier", supplier), ("nation", nation), ("returnflag", by(li, "l_returnflag"))):
        one = sizes.agg(F.count(F.lit(1)).alias("v"), (F.sum(F.col("n") * F.col("n")).cast("double") / F.pow(F.sum("n").cast("double"), 2)).alias("r")).first()
        out[name] = one["v"], one["r"]
    return out


@query(f"WITH {_owned_sql} SELECT owner, round(64 * v * r * 0.01::DOUBLE * (h + 5) ** 2 * 2.0::DOUBLE, 6) AS bound, h::INTEGER AS period, round(r, 9) AS rho FROM share, (SELECT unnest([1, 10, 200]) AS h)")
def deviation_bound(spark, sf_dir):
    """The bound for line items owned in three ways and three periods."""
    rows = [(name, round(bounds.deviation(v, r, 0.1, h, 5, 2.0), 6), h, round(r, 9)) for name, (v, r) in owned(spark, sf_dir).items() for h in (1, 10, 200)]
    return spark.createDataFrame(rows, "owner string, bound double, period int, rho double")


_RATE = {"smooth": 2.0, "mu": 0.5, "moment": 3.0, "sigma2": 1.0, "start": 4.0}


@query(f"""WITH {_owned_sql} SELECT t::INTEGER AS slots, round(0.5::DOUBLE * greatest(64, 15, 2) ** 3 * 4 / t ** 3, 9) AS start, round(r / (0.5 * t), 9) AS noise, round(2.0::DOUBLE * v * r * 15 ** 2 * 3 / (0.25 * t ** 2), 9) AS deviation
FROM share, (SELECT unnest([1000, 10000, 100000])::DOUBLE AS t) WHERE owner = 'nation'""")
def bound_single(spark, sf_dir):
    """The rate where nations own their suppliers' line items."""
    v, r = owned(spark, sf_dir)["nation"]
    return spark.createDataFrame([(t, *(round(x, 9) for x in bounds.single_rate(t, v, r, 10, 5, **_RATE).values())) for t in (1000, 10_000, 100_000)], "slots int, start double, noise double, deviation double")


@query(f"""WITH {_owned_sql} SELECT t::INTEGER AS slots, k::INTEGER AS tokens, round(0.5::DOUBLE * greatest(64, 10 + k * 6, 2) ** 3 * 4 / t ** 3, 9) AS start, round(r / (0.5 * t), 9) AS noise,
round(2.0::DOUBLE * (v + k * 20) * r * (10 + k * 6) ** 2 * 3 / (0.25 * (k * t) ** 2), 9) AS deviation FROM share, (SELECT unnest([1000, 100000])::DOUBLE AS t), (SELECT unnest([1, 4, 8])::DOUBLE AS k) WHERE owner = 'nation'""")
def bound_multi(spark, sf_dir):
    """The rate of several tokens where nations own their suppliers' line items."""
    v, r = owned(spark, sf_dir)["nation"]
    rows = [(t, k, *(round(x, 9) for x in bounds.multi_rate(t, v, k, r, 10, 5, 1.0, 1.0, 20.0, **_RATE).values())) for t in (1000, 100_000) for k in (1, 4, 8)]
    return spark.createDataFrame(rows, "slots int, tokens int, start double, noise double, deviation double")


def _gaps(which: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest breach of an identity that must hold, to nine places."""
    cfg = SMALL.but(tokens=2, lag="uniform", max_lag=3)
    rows = replay.train(small_task(spark, sf_dir, cfg), cfg).where(F.col("which") == which)
    return rows.select((F.round(F.element_at("model", 1), 9) + 0.0).alias("breach"))


QUERIES |= {"inv_closed_form": partial(_gaps, "closed_form_gap"), "inv_memory_sum": partial(_gaps, "memory_gap")}
ORACLES |= dict.fromkeys(("inv_closed_form", "inv_memory_sum"), "SELECT 0.0::DOUBLE AS breach")


@query(f"SELECT 0.0::DOUBLE AS breach FROM range(1)")
def inv_parked_modes(spark, sf_dir):
    """Both readings of a parked token keep the closed form."""
    rows = [replay.train(small_task(spark, sf_dir, c), c).where("which = 'closed_form_gap'") for c in (SMALL, SMALL.but(parked="fold_on_release"))]
    return rows[0].union(rows[1]).select(F.element_at("model", 1).alias("x")).agg((F.round(F.max("x"), 9) + 0.0).alias("breach"))
