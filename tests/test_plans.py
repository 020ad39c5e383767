"""The distributed plans: equal results, where data moves, and what faults do."""

import os
import re
import subprocess
import sys
from dataclasses import replace

import numpy as np
import pytest
from pyspark import StorageLevel, cloudpickle
from pyspark.sql import functions as F

from featshard import cost, evaluate, resilience, sampling
from featshard.layout import dispatch, store
from featshard.models.specs import FactorizationMachine, FullyConnected, Hinge, Logistic, ModelSpec, Multinomial
from featshard.plans import feature_sharded as col
from featshard.plans import dense_rows, kernels, row_sharded, sequential
from featshard.session import loop_conf
from featshard.sources import fixtures as fx
from featshard.updaters import AdaGrad, Adam, Sgd, TrainConfig


def as_dict(model, units):
    return {r["feature_id"]: [r[f"w{u}"] for u in range(units)] for r in model.collect()}


def same(model, spec, features, weights):
    got = as_dict(model, spec.units)
    assert set(got) == set(features.tolist())
    assert np.allclose([got[int(f)] for f in features], weights, atol=1e-9)


@pytest.mark.parametrize(
    "spec,updater,shards",
    [(Logistic(), Sgd(10.0), 3), (Hinge(), AdaGrad(0.5), 1), (FactorizationMachine(2), Adam(0.05), 7), (Multinomial(4), Sgd(5.0), 2)],
    ids=lambda x: getattr(x, "name", str(x)),
)
def test_one_algorithm_everywhere(spark, sf_dir, spec, updater, shards):
    f = fx.docs(spark, sf_dir, 64, target="lang" if isinstance(spec, Multinomial) else "en")
    cfg = TrainConfig(iterations=3, batch=40, updater=updater, shards=shards)
    features, weights, losses = sequential.train(spark, f, spec, cfg)
    same(col.train(spark, f, spec, cfg), spec, features, weights)
    model, history = kernels.train(spark, f, spec, cfg)
    same(model, spec, features, weights)
    assert np.allclose(history.loss, losses) and history.sent == [2 * shards * 40 * spec.width] * 3
    for exchange in row_sharded.EXCHANGES[: 3 if shards == 3 else 1]:
        same(row_sharded.train(spark, f, spec, cfg, exchange), spec, features, weights)


def test_only_statistics_are_exchanged(spark, sf_dir):
    """From the third iteration on, too: one exchange for the statistics, none for the model."""
    f, spec, cfg = fx.docs(spark, sf_dir, 64), Logistic(), TrainConfig(iterations=3, batch=40)
    with loop_conf(spark):
        slices = col.batch_slices(spark, f, cfg).persist()
        model = col.checkpointed(col.initial_model(slices, spec, cfg))
        for t in (1, 2, 3):
            batch = slices.where(F.col("t") == t)
            stats = col.statistics(batch, model, spec)
            plan = stats._jdf.queryExecution().executedPlan().toString()
            own = plan.split("InMemoryRelation")[0]
            assert len(re.findall(r"\bExchange\b", own)) == 1 and "hashpartitioning(point_no" in own, own
            stats = spark.createDataFrame(stats.collect(), stats.schema)
            new = col.updated(model, batch, stats, spec, cfg, t, 40)
            own = new._jdf.queryExecution().executedPlan().toString().split("InMemoryRelation")[0]
            assert not re.findall(r"(?<!Broadcast)Exchange hash", own), own
            model = col.checkpointed(new)
        slices.unpersist()


def test_loop_settings_are_put_back(spark):
    before = spark.conf.get("spark.sql.adaptive.enabled")
    with pytest.raises(ValueError), loop_conf(spark):
        assert spark.conf.get("spark.sql.adaptive.enabled") == "false"
        raise ValueError
    assert spark.conf.get("spark.sql.adaptive.enabled") == before


def test_loss_falls_and_lost_shard_recovers(spark, sf_dir):
    f, spec = fx.docs(spark, sf_dir, 256), Logistic()
    cfg = TrainConfig(iterations=12, batch=100)
    _, plain = kernels.train(spark, f, spec, cfg)
    assert plain.loss[-1] < 0.5 * plain.loss[0]
    hurt = [x for _, x in [(t, float(s.agg(F.expr(f"avg({spec.loss})")).first()[0])) for t, _, s in col.iterate(spark, f, spec, TrainConfig(iterations=10, batch=100, checkpoint_every=2), lost={3: 1})]]
    assert hurt[-1] < 0.6 * hurt[0]


def test_stops_when_the_loss_settles(spark, sf_dir):
    cfg = TrainConfig(iterations=30, batch=50, updater=Sgd(0.0), tol=0.01, check_every=2)
    _, history = kernels.train(spark, fx.docs(spark, sf_dir, 64), Logistic(), cfg)
    assert len(history.loss) == 4


def test_traffic_does_not_depend_on_width(spark, sf_dir):
    cfg = TrainConfig(iterations=2, batch=50)
    sent = {m: kernels.train(spark, fx.width(spark, sf_dir, m), Logistic(), cfg)[1].sent for m in (10, 1_000_000_000)}
    assert sent[10] == sent[1_000_000_000]


def test_dispatch_keeps_every_cell(spark, sf_dir):
    f = fx.docs(spark, sf_dir, 64)
    work = dispatch.block_dispatch(f, 4)
    key = lambda r: (r["block_id"], r["offset"], r["feature_id"], round(r["x"], 12))
    assert sorted(map(key, dispatch.decode(work).collect())) == sorted(map(key, f.cells.collect()))
    labels = {r["block_id"]: r["labels"] for r in work.collect()}
    assert sum(map(len, labels.values())) == f.rows.count() and work.count() == 16 * 4
    assert dispatch.naive_dispatch(f, 4).count() == 4 * f.rows.count()


def test_large_blocks_are_cut_into_pieces(spark, sf_dir, monkeypatch):
    """Pieces of at most so many rows or cells, no row twice or lost, and a store of pieces trains and scores alike."""
    f, cfg = fx.docs(spark, sf_dir, 64), TrainConfig(iterations=2, batch=40)
    key = lambda r: (r["block_id"], r["offset"], r["feature_id"], round(r["x"], 12))
    work = dispatch.block_dispatch(f, 4, piece_rows=5, piece_cells=100)
    pieces = work.where("part_id = 0").select("block_id", "first", "n_rows").orderBy("block_id", "first").collect()
    assert max(r["n_rows"] for r in pieces) <= 5 and len(pieces) > 3 * 16 and sum(r["n_rows"] for r in pieces) == f.rows.count()
    assert all(a["block_id"] != b["block_id"] or a["first"] + a["n_rows"] == b["first"] for a, b in zip(pieces, pieces[1:]))
    assert work.select(F.max(F.size("indices"))).first()[0] <= 100 + 64
    assert sorted(map(key, dispatch.decode(work).collect())) == sorted(map(key, f.cells.collect()))
    want = [{s: as_dict(col.train(spark, f, Logistic(), replace(cfg, sampler=s)), 1) for s in ("two_phase", "full")}, col.objective(f, col.train(spark, f, Logistic(), cfg), Logistic(), cfg).first()]
    monkeypatch.setattr(store, "block_dispatch", lambda *a: dispatch.block_dispatch(*a, piece_rows=5, piece_cells=100))
    cut = store.write_store(spark, f, cfg.shards)
    assert cut.worksets.count() == 4 * len(pieces) and cut.rows().exceptAll(f.rows).isEmpty() and cut.rows().count() == f.rows.count()
    for s, w in want[0].items():
        got = as_dict(col.train(spark, cut, Logistic(), replace(cfg, sampler=s)), 1)
        assert got.keys() == w.keys() and max(abs(got[k][0] - w[k][0]) for k in w) < 1e-9
    assert col.objective(cut, col.train(spark, cut, Logistic(), cfg), Logistic(), cfg).first() == want[1]


def test_backup(spark):
    stats = spark.createDataFrame([(p, i, float(10 * p + i)) for p in range(4) for i in range(3)], "part_id int, point_no int, s0 double")
    plan = resilience.plan_backup(spark, 4, 1)
    replies = resilience.worker_stats(stats, plan)
    want = {i: sum(10.0 * p + i for p in range(4)) for i in range(3)}
    for dead in range(4):
        alive = spark.createDataFrame([(w, float(w)) for w in range(4) if w != dead], "worker_id int, finish_time double")
        assert {r["point_no"]: r["s0"] for r in resilience.recover_stats(replies, alive, 2).collect()} == want
    with pytest.raises(RuntimeError):
        resilience.recover_stats(replies, spark.createDataFrame([(2, 1.0), (3, 1.0)], "worker_id int, finish_time double"), 2)
    with pytest.raises(ValueError):
        resilience.plan_backup(spark, 4, 2)
    times = {r["level"]: (r["without_backup"], r["with_backup"]) for r in resilience.simulate_stragglers(spark, 8, 10).collect()}
    assert times == {0: (1.0, 1.0), 1: (2.0, 1.0), 5: (6.0, 1.0)}


def test_cost_examples(spark):
    got = {(r["k"], r["b"], r["m"]): r for r in spark.sql(cost.table_sql()).collect()}
    assert got[(4.0, 1000.0, 65536.0)]["row_worker_traffic"] == 80659.01 and got[(4.0, 1000.0, 65536.0)]["col_worker_traffic"] == 2000.0
    assert got[(4.0, 1000.0, 1024.0)]["row_worker_traffic"] == 1822.65  # the row scheme sends less here
    assert cost.choose_plan(65536, 1 - 250 / 65536, 1000, 4) == "column" and cost.choose_plan(1024, 1 - 9 / 1024, 1000, 4) == "row"
    assert cost.time_to_loss([(1, 0.7), (2, 0.5), (3, 0.4)], 0.5) == 2


def test_clustered_draws_touch_few_blocks(spark, sf_dir):
    f = fx.docs(spark, sf_dir, 64)
    d = sampling.clustered(spark, sampling.manifest(f.rows), 1, 60, 7, 16, 3)
    assert d.count() == 60 and d.select("block_id").distinct().count() <= 3


def test_task_failure_changes_nothing():
    """In a session of its own, whose master allows retries."""
    code = """
import sys; sys.path.insert(0, %r)
from pyspark.sql import SparkSession
from featshard import resilience
from featshard.session import ship_package
s = SparkSession.builder.master("local[2, 3]").config("spark.ui.enabled", "false").getOrCreate()
ship_package(s)
df = s.range(100)
assert resilience.fail_first_attempts(df).groupBy().sum().first() == df.groupBy().sum().first()
print("same")
""" % os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    assert "same" in subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, timeout=200).stdout


cloudpickle.register_pickle_by_value(sys.modules[__name__])  # workers cannot import a test module


class Poisson(ModelSpec):
    """A user's model: counts with an exponential mean."""

    def __init__(self):
        super().__init__("poisson", 1, ["sum(w0 * x)"], ["exp(s0) - y"], ["sum(c0 * x)"], ["g0"], "exp(s0) - y * s0", init_sql=["0e0"])

    def coefficients(self, s, y):
        return np.exp(s) - y[:, None]

    def losses(self, s, y):
        return np.exp(s[:, 0]) - y * s[:, 0]


def test_users_own_model(spark, sf_dir):
    f = fx.docs(spark, sf_dir, 64, target="lang")
    cfg = TrainConfig(iterations=3, batch=40, updater=Sgd(0.5))
    features, weights, losses = sequential.train(spark, f, Poisson(), cfg)
    same(col.train(spark, f, Poisson(), cfg), Poisson(), features, weights)
    same(kernels.train(spark, f, Poisson(), cfg)[0], Poisson(), features, weights)
    assert all(map(np.isfinite, losses))


def test_hidden_layer_trains(spark, sf_dir):
    f = fx.docs(spark, sf_dir, 128)
    _, history = kernels.train(spark, f, FullyConnected(4), TrainConfig(iterations=25, batch=100, updater=Sgd(2.0)))
    assert history.loss[-1] < 0.7 * history.loss[0] and history.sent[0] == 2 * 4 * 100 * 4


def test_goes_on_from_a_saved_model(spark, sf_dir):
    f, spec = fx.docs(spark, sf_dir, 64), Logistic()
    whole = as_dict(col.train(spark, f, spec, TrainConfig(iterations=4, batch=40, updater=AdaGrad(0.5))), 1)
    half = col.train(spark, f, spec, TrainConfig(iterations=2, batch=40, updater=AdaGrad(0.5)))
    rest = None
    for _, rest, _ in col.iterate(spark, f, spec, TrainConfig(iterations=4, batch=40, updater=AdaGrad(0.5)), start=(2, half)):
        pass
    got = as_dict(rest, 1)
    assert set(got) == set(whole) and all(abs(got[k][0] - whole[k][0]) < 1e-9 for k in whole)


def test_estimator(spark, sf_dir):
    f = fx.docs(spark, sf_dir, 256)
    est = col.FeatureShard(Logistic(), TrainConfig(iterations=8, batch=100)).fit(spark, f)
    assert evaluate.accuracy(est.transform(f)).first()[0] > 0.8


def test_noise_falls_with_the_batch(spark, sf_dir):
    f = fx.docs(spark, sf_dir, 256)
    noise = [cost.gradient_noise(f, sampling.two_phase(spark, sampling.manifest(f.rows), 8, b, 7, 16), b, 8).first()["noise"] for b in (10, 100, 1000)]
    assert noise[0] > 4 * noise[1] > 16 * noise[2] > 0


def test_skewed_features_touch_fewer_dimensions_than_uniform_ones(spark, sf_dir):
    f, cfg = fx.docs(spark, sf_dir, 4096), TrainConfig(iterations=2, batch=100)
    for r in cost.measured_sparsity(f, col.draws_for(spark, f, cfg), 4, 4096, 100).collect():
        assert r["distinct_batch"] < r["expected_m2"] and r["distinct_worker"] < r["expected_m1"]


def test_weighted_draws_are_uniform_over_rows(spark):
    rows = spark.createDataFrame([(b, o, 1.0) for b, n in ((0, 90), (1, 10)) for o in range(n)], "block_id int, offset int, y double")
    hit = sampling.weighted(spark, sampling.manifest(rows), 20, 100, 3).groupBy("block_id").count().collect()
    assert abs({r[0]: r[1] for r in hit}[1] / 2000 - 0.1) < 0.03


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_a_fit_reads_the_store_alone(spark, sf_dir):
    """Whole windows of batches come from the worksets, where they lie: no row table, no exchange of cells."""
    f, cfg = fx.docs(spark, sf_dir, 64), TrainConfig(iterations=3, batch=40)
    held = store.store_of(spark, f, cfg.shards)
    assert held is store.store_of(spark, f, cfg.shards)
    with loop_conf(spark):
        plan = plan_of(col.store_slices(spark, held, cfg))
    assert "documents.parquet" not in plan and "worksets_" in plan
    assert not re.findall(r"Exchange hashpartitioning\((part_id|feature_id)", plan), plan
    again = store.read_store(spark, held.worksets.inputFiles()[0].split("/")[-2], 4, f.blocks)
    assert again.sizes.agg(F.sum("n_rows")).first()[0] == f.rows.count()


def test_scoring_exchanges_statistics_alone(spark, sf_dir):
    f, spec, cfg = fx.docs(spark, sf_dir, 64), Logistic(), TrainConfig(iterations=2, batch=40)
    model = col.train(spark, f, spec, cfg)
    with loop_conf(spark, cfg.shards):
        plan = plan_of(col.shard_sums(store.store_of(spark, f, cfg.shards), model, spec, run=False))
    assert "hashpartitioning(feature_id" not in plan
    moved = re.findall(r"(?<!Broadcast)Exchange hashpartitioning\((\w+)", plan)
    assert moved.count("block_id") == 1 and moved.count("part_id") <= 1, plan


def test_scoring_sorts_no_cells(spark, sf_dir, monkeypatch):
    """A small model is a hash table in each shard; a large one is met by sorting, with the same sums."""
    f, spec, cfg = fx.docs(spark, sf_dir, 64), Logistic(), TrainConfig(iterations=2, batch=40)
    model, held = col.train(spark, f, spec, cfg), store.store_of(spark, f, cfg.shards)
    sums = lambda: {(r["block_id"], r["offset"]): round(r["s0"], 9) for r in col.shard_sums(held, model, spec).collect()}
    with loop_conf(spark, cfg.shards):
        plan = plan_of(col.shard_sums(held, model, spec, run=False))
    assert "ShuffledHashJoin" in plan and "SortMergeJoin" not in plan, plan
    small = sums()
    monkeypatch.setattr(col, "HASHED_ROWS", 0)
    with loop_conf(spark, cfg.shards):
        assert "SortMergeJoin" in plan_of(col.shard_sums(held, model, spec, run=False))
    assert sums() == small


def test_texts_are_not_sorted_by_block(spark, sf_dir):
    """Only keys are; repeated and missing keys get every place of their block once."""
    plan = fx.docs(spark, sf_dir, 64).cells._jdf.queryExecution().optimizedPlan().toString()
    assert "row_number() windowspecdefinition(block_id" not in plan, plan
    keys = spark.createDataFrame([(k, "wide") for k in (5, 21, 5, -11, 37, None, None, 4, 20, 5)], "k bigint, text string")
    place = lambda df: sorted(map(str, df.select("k", "block_id", "offset").collect()))
    assert place(fx.key_rows_narrow(keys, "k")) == place(fx.key_rows(keys, "k", ["k"]))


@pytest.mark.parametrize("scheme", ["hash", "range", "balanced"])
def test_every_scheme_trains_alike(spark, sf_dir, scheme):
    f, spec, cfg = fx.docs(spark, sf_dir, 64), Logistic(), TrainConfig(iterations=2, batch=40)
    features, weights, _ = sequential.train(spark, f, spec, cfg)
    same(col.train(spark, f, spec, cfg, scheme), spec, features, weights)


@pytest.mark.parametrize("sampler", ["bernoulli", "sequential", "per_worker", "clustered", "weighted", "full"])
def test_samplers_train_alike_in_both_backends(spark, sf_dir, sampler):
    f, spec, cfg = fx.docs(spark, sf_dir, 64), Logistic(), TrainConfig(iterations=2, batch=48, sampler=sampler)
    a, b = as_dict(col.train(spark, f, spec, cfg), 1), as_dict(kernels.train(spark, f, spec, cfg)[0], 1)
    assert a.keys() == b.keys() and max(abs(a[k][0] - b[k][0]) for k in a) < 1e-9


def test_full_batches_are_kept_on_disk(spark, sf_dir, monkeypatch):
    f, levels, kind = fx.docs(spark, sf_dir, 64), [], type(spark.range(1))
    monkeypatch.setattr(kind, "persist", lambda self, *a, old=kind.persist: levels.append(a) or old(self, *a))
    col.train(spark, f, Logistic(), TrainConfig(iterations=1, sampler="full"))
    assert (StorageLevel.DISK_ONLY,) in levels


def test_unknown_names_are_refused(spark, sf_dir):
    f = fx.docs(spark, sf_dir, 64)
    for bad in (lambda: col.train(spark, f, Logistic(), TrainConfig(sampler="nonsense")), lambda: col.train(spark, f, FullyConnected(2), TrainConfig()), lambda: col.train(spark, f, Logistic(), TrainConfig(), "nonsense")):
        with pytest.raises(ValueError):
            bad()


def test_windows_do_not_change_the_model(spark, sf_dir):
    f = fx.docs(spark, sf_dir, 64)
    whole, cut = (as_dict(col.train(spark, f, Logistic(), TrainConfig(iterations=5, batch=40, window=w, updater=Adam(0.05))), 1) for w in (64, 2))
    assert whole.keys() == cut.keys() and max(abs(whole[k][0] - cut[k][0]) for k in whole) < 1e-9


def test_first_set_of_replicas_counts(spark, sf_dir):
    """One worker of the first set sleeps in every iteration; with a second set nobody waits, and the model is the same."""
    f, spec, cfg = fx.docs(spark, sf_dir, 64), Logistic(), TrainConfig(iterations=3, batch=40)
    slow = lambda replica, part, t: 3.0 if (replica, part) == (0, t % 4) else 0.0
    plain, without = kernels.train(spark, f, spec, cfg, delay=slow)
    backed, having = kernels.train(spark, f, spec, cfg, delay=slow, backups=1)
    assert min(without.seconds) > 3.0 and having.seconds[-1] < without.seconds[-1]
    a, b = as_dict(plain, 1), as_dict(backed, 1)
    assert a.keys() == b.keys() and max(abs(a[k][0] - b[k][0]) for k in a) < 1e-9


def test_two_hidden_layers(spark, sf_dir):
    rng = np.random.default_rng(3)
    spec = FullyConnected((5, 3))
    s, y = rng.normal(0, 1, (7, 5)), np.where(rng.random(7) < 0.5, 1.0, -1.0)
    delta, grads = spec._backward(s, y)
    for i, j in ((0, 0), (3, 4)):
        up, down = s.copy(), s.copy()
        up[i, j] += 1e-5
        down[i, j] -= 1e-5
        assert abs((spec.losses(up, y).sum() - spec.losses(down, y).sum()) / 2e-5 - delta[i, j]) < 1e-6
    for layer, at in ((0, (2, 1)), (1, (0, 0))):
        keep, both = [w.copy() for w in spec.upper], []
        for e in (1e-5, -1e-5):
            spec.upper = [w.copy() for w in keep]
            spec.upper[layer][at] += e
            both.append(spec.losses(s, y).sum())
        spec.upper = keep
        assert abs((both[0] - both[1]) / 2e-5 - grads[layer][at]) < 1e-6
    f, cfg = fx.docs(spark, sf_dir, 128), TrainConfig(iterations=80, batch=100, updater=Sgd(4.0))
    first, again = (kernels.train(spark, f, spec, cfg)[1] for _ in range(2))
    assert first.loss[-1] < 0.7 * first.loss[0] and first.loss[:5] == again.loss[:5]  # a fit leaves nothing on the spec


def test_dense_baselines_move_the_whole_model(spark, sf_dir):
    f, spec, cfg = fx.docs(spark, sf_dir, 4096), Logistic(), TrainConfig(iterations=2, batch=40, sampler="bernoulli")
    want = as_dict(col.train(spark, f, spec, cfg), 1)
    for exchange in ("master", "dense_pull"):
        w, history = dense_rows.train(spark, f, spec, cfg, exchange)
        assert history.sent == [2 * 4 * 4096] * 2
        assert max(abs(w[k, 0] - v[0]) for k, v in want.items()) < 1e-9


def test_lost_shard_can_restart_at_random(spark):
    model = spark.createDataFrame([(p, i, 1.0) for p in range(2) for i in range(5)], "part_id int, feature_id bigint, w0 double")
    got = {(r["part_id"], r["feature_id"]): r["w0"] for r in resilience.lose_shard(model, 1, "random").collect()}
    assert all(got[(0, i)] == 1.0 and 0 < abs(got[(1, i)]) <= 0.01 for i in range(5))


def test_blocks_grow_with_the_table(spark):
    assert fx.blocks_of(spark.range(100), None) == 16 and fx.blocks_of(spark.range(3_000_000), None) == 46 and fx.blocks_of(spark.range(10), 3) == 3


def test_balanced_shards_and_keys_by_partition(spark, sf_dir):
    from featshard.workloads import registry

    queries, _ = registry()
    parts = {r["part_id"]: r["nnz"] for r in queries["shard_balanced"](spark, sf_dir).collect()}
    assert max(parts.values()) < 1.2 * sum(parts.values()) / 4
    rows = queries["rowkey_partition"](spark, sf_dir)
    assert rows.count() == rows.select("part", "row_offset").distinct().count()
