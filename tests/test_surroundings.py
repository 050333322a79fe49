import json

import duckdb
import numpy as np
import pytest

from pyspark.sql import functions as F

from tests.conftest import SF
from tokenmesh import catalog, estimator, sqlapi
from tokenmesh.plans import tasks
from tokenmesh.plans.config import Cfg
from tokenmesh.sources import tables
from tokenmesh.streaming import online
from tokenmesh.streaming.token_source import TokenSource

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = {n for n in catalog.queries() if n.endswith("_waves")}


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF['0.001']}/{t}.parquet')")
    return c


@pytest.mark.parametrize("name", sorted(set(catalog.oracles()) - SLOW))
def test_equal_to_sql(spark, db, name):
    want = db.execute(catalog.oracles()[name])
    names = [c[0] for c in want.description]
    got = catalog.queries()[name](spark, SF["0.001"]).select(*names).collect()
    assert sorted(map(repr, map(tuple, got))) == sorted(map(repr, want.fetchall()))


MOVED = ["deviation_bound", "bound_single", "bound_multi", "eta_schedule", "error_bars", "gap_excess", "first_last", "bfs_depth", "degree", "hitting_times", "exp_timelines"]


@pytest.mark.parametrize("name", MOVED)
def test_no_result_without_the_given_tables(spark, tmp_path, name):
    """These queries once made their data up, and so ran on an empty folder."""
    from pyspark.errors import AnalysisException

    with pytest.raises(AnalysisException):
        catalog.queries()[name](spark, str(tmp_path)).collect()


def test_sql_functions(spark):
    sqlapi.register(spark)
    assert spark.sql("SELECT * FROM erdos_renyi(6, 0.5D, 3)").count() > 0
    assert spark.sql("SELECT max(slot) FROM plan_itinerary(4, 40, 8, 2, 11)").first()[0] < 40
    assert spark.sql("SELECT token_eta(1000D)").first()[0] == 1 / 11
    p = spark.sql("SELECT predict_proba(array(1F, 2F), array(0D, 0D, 1D, 1D)) p").first()["p"]
    assert abs(sum(p) - 1) < 1e-12 and p[1] > p[0]
    assert spark.sql("SELECT vec_sum(v) s FROM VALUES (array(1D, 2D)), (array(3D, 4D)) t(v)").first()["s"] == [4.0, 6.0]


def test_loss_curve_function(spark):
    sqlapi.register(spark)
    spark.createDataFrame([([1.0, 2.0], 0, 0), ([0.5, -1.0], 1, 0), ([0.0, 1.0], 1, 1)], "features array<double>, label int, node int").createOrReplaceTempView("curve_samples")
    call = "SELECT model_id, rows, loss FROM loss_curve(TABLE(curve_samples) {}, array(array(0D, 0D, 0D, 0D), array(1D, 0D, 0D, 1D)))"
    got = sorted(spark.sql(call.format("WITH SINGLE PARTITION")).collect())
    z = np.array([[1.0, 2.0], [0.5, -1.0], [0.0, 1.0]])
    want = np.mean([np.log(np.exp(a).sum()) - a[y] for a, y in zip(z, (0, 1, 1), strict=True)])
    assert [r["rows"] for r in got] == [3, 3] and abs(got[0]["loss"] - np.log(2)) < 1e-12 and abs(got[1]["loss"] - want) < 1e-12
    assert spark.sql(call.format("PARTITION BY (node)")).count() == 4


def test_a_run_has_models_itinerary_curve_and_traffic(spark):
    rows = tasks.planted(spark, SF["0.001"])
    cfg = Cfg(nodes=4, slots=100, period=20, seed=11, link_prob=0.5, every=50)
    run = estimator.train(rows, cfg)
    assert run.curve.count() == 2 and run.itinerary.where("kind = 'start'").count() == 1
    sent = run.itinerary.where("next_node IS NOT NULL").count()
    assert run.traffic.orderBy("slot").collect()[-1]["messages"] == sent and run.traffic.orderBy("slot").collect()[-1]["bytes"] == sent * 80
    one, two = (estimator.TokenEstimator(cfg.but(parked="fold_on_release", slots=40), one_task=n).fit(rows).weights for n in (1, 10**9))
    assert np.allclose(one, two)


def test_estimator_and_plan(spark):
    rows = tasks.planted(spark, SF["0.001"])
    cfg = Cfg(nodes=4, slots=150, period=20, seed=11, link_prob=0.5)
    scored = estimator.TokenEstimator(cfg).fit(rows).transform(rows).selectExpr("avg(int(prediction = label)) a").first()["a"]
    assert scored > 0.6
    assert "waves" in estimator.explain_plan(cfg, 10)


def test_curves_fall_and_tokens_send_less(spark):
    from tokenmesh import experiments

    cfg = Cfg(nodes=6, slots=200, period=25, seed=3, every=100, link_prob=0.5)
    t, cfg = experiments.sharded(spark, SF["0.001"], "planted", cfg, False)
    got = {(r["method"], r["slot"]): r for r in estimator.compare(t, {"token": cfg, "gossip": cfg.but(method="gossip_async")}).collect()}
    assert got["token", 200]["loss"] < got["token", 100]["loss"] < np.log(2) + 0.05
    assert got["token", 200]["messages"] < got["gossip", 200]["messages"] / 5


def test_runs_are_replaced_not_doubled(spark, tmp_path):
    rows = spark.range(10)
    for run in ("a", "b", "a"):
        tables.write_run(rows, str(tmp_path / "runs"), run)
    assert spark.read.parquet(str(tmp_path / "runs")).groupBy("run_id").count().orderBy("run_id").collect() == [("a", 10), ("b", 10)]


def test_stream_equals_batch(spark, tmp_path):
    events = spark.read.parquet(f"{SF['0.001']}/events.parquet")
    events.repartitionByRange(3, "event_id").write.parquet(str(tmp_path / "in"))
    cfg = Cfg(nodes=3, slots=1, lam=0.01)
    rows = online.samples(online.source(spark, str(tmp_path / "in"), 1), 3)
    online.slot_counts(rows, late="60 days").writeStream.format("memory").queryName("counts").outputMode("complete").trigger(availableNow=True).start().awaitTermination()
    assert spark.sql("SELECT sum(steps) FROM counts").first()[0] == 1000
    online.local_training(rows, cfg, late="60 days").writeStream.format("memory").queryName("models").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    assert spark.sql("SELECT sum(s) FROM (SELECT node, max(steps) s FROM models GROUP BY node)").first()[0] == 1000


def test_token_rounds_survive_a_repeated_batch(spark, tmp_path):
    rows = online.samples(spark.read.parquet(f"{SF['0.001']}/events.parquet"), 3)
    for tokens in (1, 2):
        sink = online.TokenRounds(str(tmp_path / f"state{tokens}"), {0: 0.5, 1: 0.3, 2: 0.2}, Cfg(nodes=3, slots=1, lam=0.01, tokens=tokens, graph="complete"))
        read = lambda k: sorted(map(tuple, sink._read(spark, k).collect()))  # noqa: B023, E731
        sink(rows.where("event_id < 100"), 0)
        sink(rows.where("event_id BETWEEN 100 AND 200"), 1)
        once = read(1)
        sink(rows.where("event_id BETWEEN 100 AND 200"), 1)
        assert read(1) == once
        state = {r[0]: r for r in once}
        assert sum(state[v][1] for v in range(3)) == rows.where("event_id <= 200").count()  # steps go on over batches
        for v in range(3):  # a node's model is the start model and the progress of all tokens it has seen
            assert np.allclose(np.array(state[v][4]).reshape(tokens, -1).sum(axis=0), state[v][3])


def test_a_round_on_a_stream_is_that_of_the_method(spark, tmp_path):
    """One token, one batch: the round's merges by hand."""
    from tokenmesh.operators.replay import gradients
    from tokenmesh.plans.topology import adjacency
    from tokenmesh.plans.walk import route, starts

    rows = online.samples(spark.read.parquet(f"{SF['0.001']}/events.parquet"), 3).where("event_id < 40")
    cfg, w = Cfg(nodes=3, slots=1, lam=0.01, graph="path"), {0: 0.5, 1: 0.3, 2: 0.2}
    sink = online.TokenRounds(str(tmp_path / "state"), w, cfg)
    sink(rows, 0)
    m = {}
    for v in w:
        m[v] = np.zeros((2, 3))
        for t, r in enumerate(rows.where(f"node = {v}").orderBy("ts", "event_id").collect()):
            m[v] = m[v] - cfg.step(float(t)) * gradients(m[v][None], np.array([[r["x0"], r["x1"], 1.0]]), np.array([r["label"]]), 0.01)[0]
    near, anchor, token = adjacency(sink.edges, 3), {v: np.zeros((2, 3)) for v in w}, np.zeros((2, 3))
    for hop in route(cfg, near, {(a, b): x for a, b, x in sink.edges}, starts(cfg, near, 0)[0], 0, 0, once=True):
        token = token + w[hop.node] * (m[hop.node] - anchor[hop.node])
        m[hop.node] = anchor[hop.node] = token
    got = {r["node"]: r["model"] for r in sink._read(spark, 0).collect()}
    assert np.allclose(got[-1], token.ravel()) and all(np.allclose(got[v], m[v].ravel()) for v in w)


def test_stream_static_and_stream_stream_joins(spark, tmp_path):
    spark.read.parquet(f"{SF['0.001']}/events.parquet").repartitionByRange(2, "event_id").write.parquet(str(tmp_path / "in"))
    rows = online.samples(online.source(spark, str(tmp_path / "in")), 3)
    weights = spark.createDataFrame([(0, 0.5), (1, 0.3), (2, 0.2)], "node int, w double")
    online.weighted(rows, weights).writeStream.format("memory").queryName("weighted").trigger(availableNow=True).start().awaitTermination()
    assert spark.sql("SELECT count(*), count(w) FROM weighted").first()[:] == (1000, 1000)
    merges = online.samples(online.source(spark, str(tmp_path / "in")), 3).where("label = 1").selectExpr("node", "ts + INTERVAL 10 MINUTES AS merged_at")
    online.near_merges(rows, merges).writeStream.format("memory").queryName("near").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    batch = online.samples(spark.read.parquet(f"{SF['0.001']}/events.parquet"), 3)
    want = batch.alias("a").join(batch.where("label = 1").selectExpr("node AS n2", "ts + INTERVAL 10 MINUTES AS merged_at"), F.expr("node = n2 AND merged_at >= ts AND merged_at <= ts + INTERVAL 1 HOUR")).count()
    assert spark.table("near").count() == want > 0


def test_shards_are_written_by_node(spark, tmp_path):
    rows = spark.createDataFrame([(str(k), [1.0], 0, k % 3, k // 3) for k in range(30)], "row_id string, features array<double>, label int, node int, idx long")
    tables.write_shards(rows, path=str(tmp_path / "shards"))
    assert spark.read.parquet(str(tmp_path / "shards")).where("node = 1").count() == 10
    tables.write_shards(rows, name="shards_by_bucket", buckets=4)
    assert spark.table("shards_by_bucket").count() == 30
    spark.sql("DROP TABLE shards_by_bucket")
    for fmt in ("csv", "json", "orc"):
        rows.select("row_id", "label", "node").write.format(fmt).save(str(tmp_path / fmt))
        assert tables.read(spark, fmt, str(tmp_path / fmt), "row_id string, label int, node int").where("node = 2").count() == 10


def test_curves_of_many_models_take_several_scans(spark):
    from tokenmesh.operators import loss
    from tokenmesh.sources.tables import saved

    samples = spark.createDataFrame([([1.0, 2.0], 0), ([0.5, -1.0], 1), ([0.0, 1.0], 1)], "features array<double>, label int")
    rng = np.random.default_rng(2)
    models = [(k, rng.normal(size=4).tolist()) for k in range(7)]
    numbered = saved(spark.createDataFrame(models, "model_id long, model array<double>"))
    one, many = ({r["model_id"]: r["loss"] for r in loss.losses_of(numbered, samples, 0.1, 2, most).collect()} for most in (1000, 8))
    assert one.keys() == many.keys() == set(range(7)) and all(abs(one[k] - many[k]) < 1e-12 for k in one)


def test_hundred_nodes_compare_all_methods(monkeypatch):
    from tokenmesh import experiments

    asked = {}
    monkeypatch.setattr(experiments, "sharded", lambda spark, sf_dir, name, cfg, *_: (None, cfg))
    monkeypatch.setattr(experiments, "compare", lambda t, cfgs: asked.update(cfgs))
    monkeypatch.setattr(experiments, "bars", lambda curves, cfg: curves)
    experiments.hundred(None, "")
    assert asked.keys() == experiments.METHODS.keys() and {c.nodes for c in asked.values()} == {100}


def test_clocks_that_differ_keep_the_identities():
    from tokenmesh.plans import topology
    from tokenmesh.plans.walk import routes

    cfg = Cfg(nodes=6, slots=300, period=20, clock="offset", link_prob=0.5)
    edges, _ = topology.network(cfg)
    (own,), (aligned,) = routes(cfg, edges, 0), routes(cfg.but(clock="aligned"), edges, 0)
    assert [m.node for m in own][:6] == [m.node for m in aligned][:6] and [m.slot for m in own] != [m.slot for m in aligned]
    assert all(m.slot_end > m.slot for m in own)


def test_token_traffic_source(spark):
    spark.dataSource.register(TokenSource)
    cfg = json.dumps({"nodes": 4, "slots": 40, "period": 8, "seed": 11, "link_prob": 0.5})
    batch = spark.read.format("token_traffic").option("cfg", cfg).load()
    assert batch.where("kind = 'start'").count() == 1 and batch.agg({"slot": "max"}).first()[0] < 40


def test_entry_imports_without_the_llm_folders(tmp_path):
    import os
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copytree(f"{root}/tokenmesh", tmp_path / "tokenmesh", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{root}/__spark_entry__.py", tmp_path)
    code = "import re, __spark_entry__ as e; q = e.queries(); assert q.keys() >= e.oracle_sql().keys() and not any(re.match('op[0-9]+_', k) for k in q); print(len(q))"
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env={k: v for k, v in os.environ.items() if k != "PYTHONPATH"}, capture_output=True, text=True)
    assert done.returncode == 0, done.stderr
