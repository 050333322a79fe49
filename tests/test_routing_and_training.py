import random

import numpy as np
import pytest

from tests.conftest import SF
from tokenmesh.catalog import training
from tokenmesh.functions import eta
from tokenmesh.functions.portable import u, u_col
from tokenmesh.operators import bounds, central, measures, replay
from tokenmesh.plans import shards, tasks, topology
from tokenmesh.plans.config import METHODS, Cfg
from tokenmesh.plans.timeline import program
from tokenmesh.plans.walk import route, routes


def visits(near, nodes, start=0, slots=60, period=1000, **more):
    cfg = Cfg(nodes=nodes, slots=slots, period=period, **more)
    return [(m.node, m.kind) for m in route(cfg, near, {}, start, 0, 0)]


def test_hand_routes():
    path = visits([[1], [0, 2], [1]], 3)
    assert [v for v, k in path if k != "hold"] == [0, 1, 2] and path[3] == (1, "hold")  # three hops, parks at 1
    star = visits([[1, 2, 3], [0], [0], [0]], 4)
    hops = [v for v, k in star if k != "hold"]
    assert len(hops) == 6 and hops[::2] == [0, 0, 0] and sorted(hops[1::2]) == [1, 2, 3] and star[6] == (0, "hold")
    full = visits([[o for o in range(5) if o != v] for v in range(5)], 5)
    assert len([1 for _, k in full if k != "hold"]) == 5
    assert [v for v, k in visits([[1], [0]], 2) if k != "hold"] == [0, 1]


def test_rounds_cover_all_nodes():
    for seed in range(20):
        cfg = Cfg(nodes=9, slots=400, period=37, seed=seed, tokens=2, link_prob=0.4)
        edges, _ = topology.network(cfg)
        for merges in routes(cfg, edges, 0):
            by = {}
            for m in merges:
                if m.kind != "hold":
                    by.setdefault(m.round, []).append(m)
            for k in list(by)[:-1]:
                assert {m.node for m in by[k]} == set(range(9)) and 9 <= len(by[k]) <= 16
                assert by[k + 1][0].slot % 37 == 0


def numbers(cfg, width=3, seed=0):
    rng = np.random.default_rng(seed)
    x = rng.normal(size=(cfg.slots, cfg.nodes, width))
    return x, (x[:, :, 0] + 0.3 * rng.normal(size=x.shape[:2]) > 0).astype(int)


def last(cfg, weights, lam=0.01, which="last", at_slot=None):
    edges, _ = topology.network(cfg)
    x, y = numbers(cfg)
    mixing = topology.mixing_matrix(edges, cfg.nodes)
    rows = replay.replay(cfg, program(cfg, edges, weights, 0), weights, lam, x, y, 0, mixing, at_slot)
    return {r[4]: np.array(r[5]) for r in rows if r[1] == rows[-1][1]}


W5 = np.array([0.4, 0.3, 0.1, 0.1, 0.1])


@pytest.mark.parametrize("parked", ["fold_each_slot", "fold_on_release"])
@pytest.mark.parametrize("lag", ["none", "uniform", "constant", "straggler"])
@pytest.mark.parametrize("tokens", [1, 3])
def test_identities_hold_after_every_merge(parked, lag, tokens):
    out = last(Cfg(nodes=5, slots=200, period=15, tokens=tokens, lag=lag, max_lag=4, parked=parked), W5)
    assert out["closed_form_gap"][0] < 1e-12 and out["memory_gap"][0] < 1e-12


def test_single_node_is_plain_descent():
    cfg = Cfg(nodes=1, slots=50, period=7)
    out, (x, y) = last(cfg, np.ones(1)), numbers(cfg)
    m = np.zeros((1, 2, 3))
    for t in range(50):
        m = m - cfg.step(float(t)) * replay.gradients(m, x[t], y[t], 0.01)
    assert np.allclose(out["last"], m.ravel())
    assert np.allclose(last(cfg.but(method="single_node"), np.ones(1))["last"], m.ravel())


def test_gradient_by_finite_differences():
    rng = np.random.default_rng(3)
    m, x, lam = rng.normal(size=(3, 4)), rng.normal(size=4), 0.1
    f = lambda w: float(np.log(np.exp(w @ x).sum()) - (w @ x)[1] + lam / 2 * (w**2).sum())
    g = replay.gradients(m[None], x[None], np.array([1]), lam)[0]
    for i in range(3):
        for j in range(4):
            e = np.zeros_like(m)
            e[i, j] = 1e-6
            assert abs((f(m + e) - f(m - e)) / 2e-6 - g[i, j]) < 1e-6


def test_every_method_runs_and_keeps_its_horizon():
    for method in METHODS:
        cfg = Cfg(method=method, nodes=1 if method == "single_node" else 5, slots=120, period=9)
        edges, _ = topology.network(cfg)
        plan = program(cfg, edges, W5[: cfg.nodes], 0)
        assert all(a < b for a, b in zip(plan.clock, plan.clock[1:], strict=False)) and plan.clock[len(plan.clock) - 2] <= 120
        assert np.isfinite(last(cfg, W5[: cfg.nodes] / W5[: cfg.nodes].sum())["last"]).all()


def test_averaging_reaches_the_mean():
    cfg = Cfg(method="gossip_exact_avg", nodes=5, slots=60, period=1000, average_period=20)
    seen = {}
    last(cfg, W5, at_slot=lambda t, run: seen.setdefault(t, run.m.copy()))
    assert np.allclose(seen[19], seen[19][0]) and not np.allclose(seen[18], seen[18][0])
    spread = []
    for mixes in (1, 4, 40):
        last(cfg.but(method="gossip_repeated_mix", mixes=mixes), W5, at_slot=lambda t, run: spread.append(np.abs(run.m - run.m.mean(axis=0)).max()) if t == 19 else None)
    assert spread[0] > spread[1] > spread[2] and spread[2] < 1e-3


def test_async_gossip_by_hand():
    """Two nodes, one-slot delays: each mix takes the neighbour's model of the slot before."""
    cfg = Cfg(method="gossip_async", nodes=2, slots=12, max_mean_ms=0.0, graph="path")
    x, y = numbers(cfg)
    edges, _ = topology.network(cfg)
    got = replay.replay(cfg, program(cfg, edges, np.full(2, 0.5), 0), np.full(2, 0.5), 0.0, x, y, 0, topology.mixing_matrix(edges, 2))
    m, sent = np.zeros((2, 2, 3)), None
    for t in range(12):
        m = m - cfg.step(float(t)) * replay.gradients(m, x[t], y[t], 0.0)
        if sent is not None:
            m = 0.5 * m + 0.5 * sent[::-1]
        sent = m.copy()
    assert np.allclose(next(r[5] for r in got if r[4] == "last"), m.mean(axis=0).ravel())


def test_networks():
    w = topology.mixing_matrix([(0, 1, 1.0), (1, 0, 1.0), (1, 2, 1.0), (2, 1, 1.0)], 3)
    assert np.allclose(w.sum(axis=0), 1) and np.allclose(w.sum(axis=1), 1) and np.allclose(w, w.T)
    for graph in ("ring", "path", "star", "complete", "grid", "random"):
        for nodes in (1, 2, 7):
            edges, _ = topology.network(Cfg(nodes=nodes, graph=graph, connect="repair"))
            assert len(set(topology.reachable(nodes, [(a, b) for a, b, _ in edges]))) == 1
    h = measures.hitting_times([(0, 1, 0.0), (1, 0, 0.0), (1, 2, 0.0), (2, 1, 0.0)], 3)
    assert abs(h[0, 2] - 4) < 1e-9 and abs(h[1, 2] - 3) < 1e-9
    mean, se = measures.sampled_hitting_time([(0, 1, 0.0), (1, 0, 0.0), (1, 2, 0.0), (2, 1, 0.0)], 3, 0, 2, 3000, 1)
    assert abs(mean - 4) < 5 * se
    with pytest.raises(ValueError, match="not connected"):
        raise_disconnected()


def raise_disconnected():
    from pyspark.sql import SparkSession

    topology.checked(SparkSession.getActiveSession().createDataFrame([(0, 1, 1.0), (1, 0, 1.0), (2, 3, 1.0), (3, 2, 1.0)], topology.SCHEMA), 4)


@pytest.fixture(autouse=True)
def _session(spark):
    return spark


def test_schedules_and_bounds():
    assert eta.schedule("experiment")(1000.0) == 1 / 11 and eta.ratio_ok(eta.schedule("theory", mu=0.5, a=100.0), 500, 40, 10)
    assert eta.theory_offset(1.0, 0.5, 10, 3) == 33 and eta.small_from(eta.schedule("theory", mu=1.0, a=2.0), 1.0, 100) == 14
    assert bounds.suggest_period(10_000, 100) == 10 and bounds.suggest_period(10, 100) == 1
    assert bounds.suggest_period(10_000, 100, tokens=4, cover=1, hitting=10) > bounds.suggest_period(10_000, 100, tokens=2, cover=1, hitting=10)


def test_draws_agree(spark):
    from pyspark.sql import functions as F

    rows = spark.range(50).select("id", u_col(3, "x", F.col("id")).alias("u")).collect()
    assert all(r["u"] == u(3, "x", r["id"]) for r in rows)


@pytest.mark.parametrize("parts", [1, 3, 8])
def test_exact_rank_whatever_the_partitions(spark, parts):
    values = list(range(200))
    random.Random(1).shuffle(values)
    rows = spark.createDataFrame([(str(v), v % 7) for v in values], "row_id string, label int").repartition(parts)
    got = [r["row_id"] for r in shards.exact_rank(rows, "label", "row_id").orderBy("rank").collect()]
    assert got == [str(v) for v in sorted(values, key=lambda v: (v % 7, str(v)))]
    assert {r["rank"] for r in shards.exact_rank(rows, "row_id").collect()} == set(range(200))


def test_shard_sizes():
    for total, nodes, ratio in ((500, 10, 0.5), (500, 10, 0.97), (12, 10, 0.5), (10, 10, 0.5)):
        sizes = shards.geometric_sizes(total, nodes, ratio)
        assert sum(sizes) == total and min(sizes) >= 1 and sizes == sorted(sizes, reverse=True)
    with pytest.raises(ValueError, match="fewer rows"):
        shards.geometric_sizes(3, 10, 0.5)


def test_shards_partition_the_rows(spark):
    rows = tasks.two_class(spark, SF["0.001"], 3)
    for dealt in (shards.hash_balanced(rows, 5, 1), shards.dirichlet(rows, 4, 0.5, 1), shards.label_sorted_geometric(rows, 6, 0.7, 1)):
        got = dealt.select("row_id", "node", "idx").collect()
        assert len({r["row_id"] for r in got}) == 500
        by = {}
        for r in got:
            by.setdefault(r["node"], []).append(r["idx"])
        assert all(sorted(x) == list(range(len(x))) for x in by.values())


def test_waves_equal_replicates(spark):
    from tokenmesh.operators import waves

    cfg = training.SMALL.but(slots=16, tokens=2, parked="fold_on_release", lag="uniform", max_lag=2)
    t = training.small_task(spark, SF["0.001"], cfg)
    one = {r["which"]: np.array(r["model"]) for r in replay.models_of(replay.train(t, cfg)).collect()}
    two = {r["which"]: np.array(r["model"]) for r in waves.train(t, cfg).collect()}
    assert one.keys() == two.keys() and all(np.allclose(one[k], two[k], atol=1e-9) for k in one)


def test_optimum(spark):
    rows = tasks.two_class(spark, SF["0.001"], 3)
    w, loss, norm = central.optimum(rows, 2, 4, 1 / 500, tol=1e-5, most=30)
    assert norm < 1e-5 and loss < np.log(2)
    assert central.full_gradient(rows, w + 0.05, 1 / 500)[0] > loss


def test_the_planners_guess_does_not_grow_with_the_waves(spark):
    """Guessed sizes of joins of joins doubled their digits from wave to wave, until they filled the driver."""
    from tokenmesh.operators import waves

    cfg = training.CONFIGS["train_multi_token_release_lag"].but(slots=12)
    t = training.small_task(spark, SF["0.001"], cfg)
    found = waves.train(t, cfg)
    assert found._jdf.queryExecution().optimizedPlan().stats().sizeInBytes() < 10**100
    want = {r["which"]: r["model"] for r in replay.models_of(replay.train(t, cfg)).collect()}
    got = {r["which"]: r["model"] for r in found.collect()}
    assert got.keys() == want.keys() and all(np.allclose(got[k], want[k]) for k in want)


def test_places_of_an_order_are_looked_up_without_sorting_it(spark, monkeypatch):
    """Blocks of several sizes of one shuffled order, of drawn rows alone, are those of the whole sorted table; no row is saved but drawn ones."""
    import pyspark.sql.functions as F

    from tokenmesh import experiments

    rows = tasks.planted(spark, SF["0.001"]).withColumn("label", F.lit(0))
    keyed = rows.withColumn("_key", F.md5(F.concat_ws("|", F.lit("3"), F.lit("shard"), "row_id")))
    counts = shards.bucket_sizes(keyed.select(shards.digest_bucket("_key").alias("bucket")))
    ranks = np.array([0, 1, 1, 17, 2500, int(counts.sum()) - 1])
    found = shards.at_ranks(keyed, "_key", "row_id", ranks, counts)
    sizes = shards.geometric_sizes(int(counts.sum()), 4, 0.5)
    got = sorted((r["row_id"], r["node"], r["idx"]) for r in shards.in_blocks(found, sizes).collect())
    whole = {r["row_id"]: (r["node"], r["idx"]) for r in shards.label_sorted_geometric(rows, 4, 0.5, 3).collect()}
    assert len(got) == 5 and all(whole[k] == (v, i) for k, v, i in got)
    kind, saved = type(rows), []
    checkpoint = kind.checkpoint
    monkeypatch.setattr(kind, "checkpoint", lambda self, *a, **k: saved.append(out := checkpoint(self, *a, **k)) or out)
    cfg = experiments.BASE.but(slots=20, every=20, period=10, reps=1)
    curve = experiments.concentration(spark, SF["0.001"], (1.0, 0.5), cfg).collect()
    assert len(curve) == 2 and all(one.count() <= 400 for one in saved)
