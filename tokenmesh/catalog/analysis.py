"""Measures over whole runs of the small configuration: curves, averages, times, spread, optimum and bounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from tokenmesh.catalog import recursive
from tokenmesh.catalog.measures import _models, itinerary, r6, shard_sql, slot_sql, slotted
from tokenmesh.catalog.training import CONFIGS, SMALL, small_task
from tokenmesh.estimator import compare
from tokenmesh.functions.portable import u_sql
from tokenmesh.operators import bounds, central, loss, measures, replay
from tokenmesh.plans import tasks, timeline, topology
from tokenmesh.sources.tables import saved

QUERIES, ORACLES = {}, {}
#: Methods whose small curves are compared, with checkpoints every eight slots.
CURVES = {"single token": SMALL.but(every=8), "two tokens": SMALL.but(every=8, tokens=2), "local only": SMALL.but(every=8, method="local_only")}
LEVEL, PENALTY = 0.693, 0.1


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


_z = lambda k: " + ".join(f"model[{k * recursive.WIDTH + j}] * x[{j}]" for j in range(1, recursive.WIDTH + 1))
_LOSS = f"avg(ln(exp(z0) + exp(z1)) - CASE WHEN y = 0 THEN z0 ELSE z1 END) + any_value(sq) / 2 / count(*)"
_SCORED = f"(SELECT which, y, list_dot_product(model, model) AS sq, {_z(0)} AS z0, {_z(1)} AS z1 FROM models, shards WHERE which <> 'token')"


def _at(name: str, slots: int) -> str:
    """Losses of a run's averages at a horizon; a token run's first slots don't depend on what follows."""
    return "(" + recursive.trained(CURVES[name].but(slots=slots), f"SELECT '{name}' AS method, {slots} AS slot, which, {_LOSS} AS loss FROM {_SCORED} GROUP BY which") + ")"


_points = " UNION ALL ".join(f"SELECT * FROM {_at(name, k)}" for name in CURVES for k in range(8, SMALL.slots + 1, 8))
_curve = f"SELECT method, slot, slot::DOUBLE AS ms, min(loss) AS loss FROM ({_points}) GROUP BY ALL"


def small_curve(spark, sf_dir) -> DataFrame:
    return compare(small_task(spark, sf_dir, SMALL), CURVES)


@query(f"SELECT method, slot, ms, round(loss, 6) AS loss FROM ({_curve})")
def loss_curve_w1(spark, sf_dir):
    """Loss over simulated time, the least of the four averages at each point; shuffled equal shards."""
    return small_curve(spark, sf_dir).select("method", "slot", "ms", r6("loss").alias("loss"))


@query(f"SELECT method, coalesce(min(CASE WHEN loss <= {LEVEL} THEN ms END), -1) AS ms FROM ({_curve}) GROUP BY 1")
def time_to_eps(spark, sf_dir):
    """First checkpoint in milliseconds at which the loss is low enough, or -1."""
    return measures.time_to(small_curve(spark, sf_dir), LEVEL).select("method", F.coalesce("ms", F.lit(-1.0)).alias("ms"))


@query(recursive.trained(SMALL, f"SELECT which, round({_LOSS}, 6) AS loss, round(avg((CASE WHEN z1 > z0 THEN 1 ELSE 0 END = y)::INTEGER), 6) AS accuracy FROM {_SCORED} GROUP BY which"))
def avg_variants(spark, sf_dir):
    """Loss and accuracy of the last model and of each average."""
    t = small_task(spark, sf_dir, SMALL)
    rows = replay.models_of(replay.train(t, SMALL)).where("which <> 'token'")
    numbered = saved(rows.withColumn("model_id", F.row_number().over(W.orderBy("which")).cast("long") - 1))  # four models
    found = loss.global_loss(t.shards, loss.model_table(numbered, SMALL.classes), t.lam(SMALL))
    return numbered.join(found, "model_id").select("which", r6("loss").alias("loss"), r6("accuracy").alias("accuracy"))


def _spread_sql(cfg) -> str:
    n, size = cfg.nodes, 2 * recursive.WIDTH
    virtual = f"list_transform(range(1, {size + 1}), lambda j: list_sum(list_transform(g, lambda q: q[j])) + list_sum(list_transform(range(1, {n + 1}), lambda i: w[i] * (m[i][j] - anc[i][j]))))"
    far = f"list_sum(list_transform(range(1, {n + 1}), lambda i: w[i] * list_sum(list_transform(range(1, {size + 1}), lambda j: (m[i][j] - virtual[j]) ** 2))))"
    return recursive.trained(cfg, f"SELECT 0 AS rep, slot, round({far}, 6) AS distance, round(list_dot_product(virtual, virtual), 6) AS travelled FROM (SELECT slot, m, w, {virtual} AS virtual FROM run JOIN steps USING (n), share WHERE kind = 'count')")


_two = SMALL.but(tokens=2, lag="uniform", max_lag=3)
for _name, _cfg in (("spread_single", SMALL), ("spread_multi", _two)):

    def _spread(spark, sf_dir, cfg=_cfg):
        """Weighted squared distance of node models from the virtual mean, slot by slot."""
        found = measures.spread(small_task(spark, sf_dir, cfg), cfg)
        return found.select("rep", "slot", r6("distance").alias("distance"), r6("travelled").alias("travelled"))

    QUERIES[_name], ORACLES[_name] = _spread, _spread_sql(_cfg)


@query("SELECT true AS within")
def spread_bound(spark, sf_dir):
    """Whether the measured distance stays below its bound, with the measured largest squared gradient and realised period."""
    t = small_task(spark, sf_dir, SMALL)
    rho = sum(w * w for w in t.weights)
    longest = measures.gap(itinerary(spark, SMALL), SMALL.slots).agg(F.max("gap")).first()[0] + 1
    square = F.aggregate("features", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    moment = 2 * t.shards.agg(F.max(square)).first()[0] + 1  # of one sample: |p - y|^2 is at most 2; one for the penalty
    limit = bounds.deviation(SMALL.nodes, rho, SMALL.step(0.0), longest, 0, moment)
    return measures.spread(t, SMALL).agg((F.max("distance") <= limit).alias("within"))


@query(f"""{slot_sql}, r AS (SELECT event_type AS method, slot // 1440 AS slot, user_id % 10 AS rep, count(*) AS hops, max(slotted.slot)::DOUBLE AS ms FROM slotted GROUP BY event_type, slotted.slot // 1440, user_id % 10)
SELECT method, slot, round(avg(ms), 6) AS ms, round(avg(hops), 6) AS mean, round(coalesce(stddev_samp(hops), -1), 6) AS sd, count(*) AS n, round(coalesce(3 * stddev_samp(hops), -1), 6) AS bar FROM r GROUP BY ALL""")
def error_bars(spark, sf_dir):
    """Mean and three-deviation bar over ten groups of users, here of the events of each type and day; -1 where one group had any."""
    by = slotted(spark, sf_dir).groupBy(F.col("event_type").alias("method"), F.floor(F.col("slot") / 1440).alias("day"), (F.col("user_id") % 10).alias("rep"))
    found = measures.error_bars(by.agg(F.count(F.lit(1)).cast("double").alias("loss"), F.max("slot").cast("double").alias("ms")).withColumnRenamed("day", "slot"))
    return found.select("method", "slot", r6("ms").alias("ms"), r6("mean").alias("mean"), r6(F.coalesce("sd", F.lit(-1.0))).alias("sd"), "n", r6(F.coalesce("bar", F.lit(-1.0))).alias("bar"))


@query(recursive.trained(CONFIGS["walk_uniform_train"], "SELECT slot, node, nxt AS next_node FROM legs"))
def walk_uniform_path(spark, sf_dir):
    """Who holds the model in each step of the uniform walk, and whom it is passed to."""
    cfg = CONFIGS["walk_uniform_train"]
    plan = timeline.program(cfg, topology.network(cfg)[0], small_task(spark, sf_dir, cfg).weights, 0)
    return spark.createDataFrame([(t, v, next(o[2] for o in plan.ops[t] if o[0] == "pass")) for t, v in enumerate(plan.active)], "slot int, node int, next_node int")


def _optimum_sql(steps: int = 150, rate: float = 1.0) -> str:
    """Plain descent with a fixed rate, whose end a strongly convex task determines."""
    w, each = recursive.WIDTH, range(1, recursive.WIDTH + 1)
    dots = " - ".join("(" + " + ".join(f"m[{k * w + j}] * x[{j}]" for j in each) + ")" for k in (0, 1))
    slope = lambda k, j: f"avg(({'1 - p1 - (1 - y)' if k == 0 else 'p1 - y'}) * x[{j}]) + {PENALTY}::DOUBLE * any_value(m[{k * w + j}])"
    new = ", ".join(f"any_value(m[{k * w + j}]) - {rate}::DOUBLE * ({slope(k, j)})" for k in (0, 1) for j in each)
    zero = "[" + ", ".join(["0.0"] * 2 * w) + "]::DOUBLE[]"
    return f"""WITH RECURSIVE {recursive.shards_sql(SMALL)}, descent AS (
  SELECT 0 AS k, {zero} AS m UNION ALL SELECT k + 1, [{new}] FROM (SELECT k, m, x, y, 1 / (1 + exp({dots})) AS p1 FROM descent, shards WHERE k < {steps}) GROUP BY k)
SELECT unnest(range({2 * w}))::INTEGER AS coord, round(unnest(m), 5) + 0.0 AS value FROM descent WHERE k = {steps}"""


@query(_optimum_sql())
def optimum(spark, sf_dir):
    """The minimiser of the two-class task with a penalty that makes it well conditioned."""
    rows = tasks.two_class(spark, sf_dir, recursive.WIDTH - 1)
    model, _, _ = central.optimum(saved(rows), 2, recursive.WIDTH, PENALTY, tol=1e-8)
    return spark.createDataFrame([(k, round(float(v), 5) + 0.0) for k, v in enumerate(model.ravel())], "coord int, value double")


_some = f"{u_sql(f"'{SMALL.seed}'", "'sample'", 'row_id')} < 0.3"
_one = _models()[1]
_logit = lambda k: f"list_dot_product({_one[k].tolist()}::DOUBLE[], x)"


@query(f"""{shard_sql}, l AS (SELECT ln(exp({_logit(0)}) + exp({_logit(1)})) - CASE WHEN y = 0 THEN {_logit(0)} ELSE {_logit(1)} END AS l FROM shards WHERE {_some})
SELECT count(*) AS n, round(avg(l) + {float((_one**2).sum())}::DOUBLE / 2 / (SELECT count(*) FROM shards), 6) AS loss, round(stddev_samp(l) / sqrt(count(*)), 6) AS se FROM l""")
def loss_sampled(spark, sf_dir):
    """Loss on a portable sample with its standard error."""
    t = small_task(spark, sf_dir, SMALL)
    return loss.sampled_loss(t.shards, _one, t.lam(SMALL), 0.3, SMALL.seed).select("n", r6("loss").alias("loss"), r6("se").alias("se"))


@query("SELECT 0.0::DOUBLE AS breach")
def inv_multi_equals_single(spark, sf_dir):
    """With one token, a node that merges takes over the token's model: the rule of several tokens is then that of one."""
    rows = replay.train(small_task(spark, sf_dir, SMALL), SMALL.but(tokens=1, lag="uniform", max_lag=3)).where("which = 'memory_gap'")
    return rows.select((F.round(F.element_at("model", 1), 9) + 0.0).alias("breach"))


@query("SELECT r AS rho, round(r * 2.5, 6) AS bound FROM (SELECT unnest([0.1::DOUBLE, 0.5::DOUBLE, 1.0::DOUBLE]) AS r)")
def variance_bound(spark, sf_dir):
    return spark.createDataFrame([(r, round(bounds.variance(r, 2.5), 6)) for r in (0.1, 0.5, 1.0)], "rho double, bound double")


@query("SELECT e AS eta, round((1 - e * 0.5) * 4 + e * e * 2 - e / 2 * 0.3 + 2 * e * 1.5 * 0.01, 9) AS bound FROM (SELECT unnest([0.01::DOUBLE, 0.05::DOUBLE, 0.1::DOUBLE]) AS e)")
def one_step_bound(spark, sf_dir):
    """Bound of the next squared distance from the optimum after one step."""
    return spark.createDataFrame([(e, round(bounds.one_step(4.0, 0.3, e, 0.5, 1.5, 0.01, 2.0), 9)) for e in (0.01, 0.05, 0.1)], "eta double, bound double")
