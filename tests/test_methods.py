"""Derivations, equivalences, degenerate inputs and refusals of the methods."""

from __future__ import annotations

import math
from decimal import Decimal

import numpy as np
import pytest
from pyspark.sql import functions as F

from perturblearn.functions import keyed
from perturblearn.functions import vectors as V
from perturblearn.operators import audit, gossip, gradient, losses, metrics, noise, prep, privacy, publish, sgd
from perturblearn.plans import experiments, whole
from perturblearn.sources.gaussians import TwoGaussians


def frame(spark, z, name="z"):
    return spark.createDataFrame([(f"r{i:04d}", [float(x) for x in v]) for i, v in enumerate(z)], f"rec_id string, {name} array<double>")


def unit_rows(n, d, seed=1):
    z = np.random.default_rng(seed).normal(size=(n, d))
    return z / np.abs(z).sum(1, keepdims=True)


@pytest.mark.parametrize("loss", losses.LOSSES)
def test_pull_is_minus_the_gradient_of_the_objective(spark, loss):
    z, w, lam, h = unit_rows(40, 3), np.array([0.7, -2.1, 0.4]), 0.01, 1e-6
    rows = frame(spark, z)

    def objective(v):
        return metrics.objective(V.literal(v), rows, loss, lam).first().objective

    slope = np.array([(objective(w + h * e) - objective(w - h * e)) / (2 * h) for e in np.eye(3)])
    pull = (losses.array_coefficient(loss, z @ w)[:, None] * z).mean(0)
    assert np.allclose(slope, lam * w - pull, atol=1e-4)


def test_unit_products_differ_by_two_at_most(spark):
    z = np.array([r.u for r in frame(spark, np.random.default_rng(2).normal(size=(60, 4)) * 9, "x").select(prep.unit(F.col("x")).alias("u")).collect()])
    assert np.allclose(np.abs(z).sum(1), 1)
    assert max(np.abs(a - s * b).sum() for a in z for b in z for s in (-1, 1)) <= privacy.sensitivity("data") + 1e-9


def test_mean_of_a_batch_moves_by_two_over_k():
    z = unit_rows(10, 3)
    w = np.zeros(3)
    for i in range(10):
        other = z.copy()
        other[i] = -other[i]
        moved = (losses.array_coefficient("hinge", z @ w)[:, None] * z).mean(0) - (losses.array_coefficient("hinge", other @ w)[:, None] * other).mean(0)
        assert np.abs(moved).sum() <= privacy.sensitivity("gradient", batch=10) + 1e-9
    assert privacy.sensitivity("gradient", batch=10, unit="node") == 2


@pytest.mark.parametrize("kind,visits", [("once", 1), ("equal", 5), ("equal", 7), ("halving", 20)])
def test_shares_never_exceed_the_budget(kind, visits):
    shares = privacy.BudgetPolicy(kind, visits).shares(50.0)
    assert len(shares) == visits and sum(Decimal(str(s)) for s in shares) <= 50
    with pytest.raises(ValueError):
        privacy.BudgetPolicy("halving", 60).shares(1.0)


def test_noise_has_the_stated_law(spark):
    rows = spark.range(40_000).select(noise.laplace_vector(1, 2.0, "k", F.col("id")).alias("n")).select(F.col("n")[0].alias("n"))
    got = rows.agg(F.avg("n"), F.avg(F.abs("n")), F.expr("percentile(n, 0.9)")).first()
    assert abs(got[0]) < 0.06 and abs(got[1] - 2) < 0.05 and abs(got[2] - 2 * math.log(5)) < 0.12
    for norm in ("l2", "linf"):
        size = spark.range(20_000).select(V.norm(noise.norm_ball(V.literal([0.0] * 4), 0.5, "k", F.col("id"), norm=norm), norm).alias("r")).agg(F.avg("r")).first()[0]
        assert abs(size - 4 * 0.5) < 0.05


def test_audit_passes_and_fails_with_halved_noise(spark):
    slack = 0.25
    assert audit.privacy_loss(spark, (1.0, -1.0), 2.0, 100_000).first().loss <= 1 + slack
    assert audit.privacy_loss(spark, (1.0, -1.0), 1.0, 100_000).first().loss > 1 + slack


def test_noisy_product_is_noisy_features_times_y(spark):
    rows = spark.createDataFrame([(f"r{i}", [0.6, 0.4], 1 if i % 2 else -1) for i in range(4000)], "rec_id string, x array<double>, label int")
    a = publish.release(rows, 5.0, "a", "s").select(F.col("z_noisy")[0].alias("v"), F.col("rec_id")).join(rows, "rec_id").select((F.col("v") * F.col("label")).alias("v"))
    b = publish.release(rows, 5.0, "b", "s", view="features").select(F.col("z_noisy")[0].alias("v"))
    (ma, sa), (mb, sb) = (tuple(df.agg(F.avg("v"), F.stddev("v")).first()) for df in (a, b))
    assert abs(ma - mb) < 0.05 and abs(sa - sb) < 0.05


def test_release_draws_the_same_noise_again_and_other_noise_for_another_release(spark):
    rows = spark.createDataFrame([("a", [1.0, 3.0], 1), ("b", [0.0, 0.0], -1)], "rec_id string, x array<double>, label int")
    one, again, other = (sorted(map(str, publish.release(rows, 5.0, p, "s").select("rec_id", "z_noisy").collect())) for p in ("p", "p", "q"))
    assert one == again and one != other


def test_published_once_and_learners_read_it_only(spark, tmp_path):
    rows = spark.createDataFrame([("a", [1.0, 3.0], 1), ("b", [2.0, 1.0], -1)], "rec_id string, x array<double>, label int")
    back = publish.publish(rows, str(tmp_path), 5.0, "p", "s")
    assert privacy.assert_public_only(back, [str(tmp_path)]).count() == 2
    with pytest.raises(Exception, match="exists"):
        publish.publish(rows, str(tmp_path), 5.0, "p", "s")
    rows.write.parquet(str(tmp_path / "raw"))
    with pytest.raises(privacy.NotPublic):
        privacy.assert_public_only(spark.read.parquet(str(tmp_path / "raw")), [str(tmp_path / "pub_id=p")])
    with pytest.raises(privacy.NotPublic):
        privacy.assert_public_only(rows, [str(tmp_path)])


def test_ledger_refuses_worn_records(spark):
    rows = frame(spark, unit_rows(40, 3))
    policy = privacy.BudgetPolicy.once()
    first, ledger = gradient.fit(rows, 10.0, policy, 3)
    assert first.first().t == 40
    assert float(ledger.total().first().eps_total) == 10.0
    second, ledger = gradient.fit(rows, 10.0, policy, 3, pub_id="again", ledger=ledger)
    assert second.first().t == 0 and float(ledger.total().first().eps_total) == 10.0


def in_order(rows, n, seed=0):
    """Numbers of records in walking order."""
    return [int(r.rec_id[1:]) for r in sgd.first_steps(sgd.visits(rows, seed), n).collect()]


def by_hand(z, loss="hinge", lam=sgd.LAMBDA, batch=1, noise=None, rate=None, radius=None):
    """All iterates of a walk, as the update rule has them."""
    w, out = np.zeros(z.shape[1]), []
    for t, at in enumerate(range(0, len(z), batch), 1):
        part = z[at : at + batch]
        pull = (losses.array_coefficient(loss, part @ w)[:, None] * part).mean(0) - (noise[t - 1] if noise is not None else 0)
        eta = rate(t) if rate else 1 / (lam * t)
        w = (1 - eta * lam) * w + eta * pull
        if radius:
            w = w * min(1.0, radius / max(np.sqrt(w @ w), 1e-300))
        out.append(w)
    return out


@pytest.mark.parametrize("loss", losses.LOSSES)
@pytest.mark.parametrize(("batch", "d"), [(1, 3), (7, 3), (1, 20)])
def test_walk_equals_the_update_rule(spark, loss, batch, d):
    z = unit_rows(60, d)
    rows = frame(spark, z)
    want = by_hand(z[in_order(rows, 60)], loss, batch=batch)
    got = sgd.fit(rows, d, loss, batch=batch).first()
    assert got.t == len(want) and np.allclose(got.w, want[-1], rtol=1e-9)
    mean = sgd.fit(rows, d, loss, batch=batch, average="suffix").first()
    assert np.allclose(mean.w, np.mean(want[len(want) // 2 :], 0), rtol=1e-9)
    if batch == 1 and d == 3:
        kept = sgd.visits(rows, 0)
        assert np.allclose(sgd.fold(kept.withColumn("b", F.array("z")).withColumn("n", V.literal([0.0] * 3)), [], 3, loss).first().w, want[-1])
        both = sgd.walk(kept.withColumn("half", F.col("rec_id") < "r0030"), 3, loss, by=["half"]).collect()
        assert {r.half: r.t for r in both} == {True: 30, False: 30}


@pytest.mark.parametrize(("schedule", "rate"), [("inv_t", lambda t: 1 / t), ("power", lambda t: t**-0.6)])
def test_other_schedules_and_projection(spark, schedule, rate):
    z = unit_rows(50, 3)
    rows = frame(spark, z)
    order = in_order(rows, 50)
    assert np.allclose(sgd.fit(rows, 3, schedule=schedule).first().w, by_hand(z[order], rate=rate)[-1])
    assert np.allclose(sgd.fit(rows, 3, lam=0.01, project=True).first().w, by_hand(z[order], lam=0.01, radius=10.0)[-1])


@pytest.mark.parametrize(("policy", "batch"), [(privacy.BudgetPolicy.once(), 1), (privacy.BudgetPolicy.halving(2.0, 6), 1), (privacy.BudgetPolicy.equal(3), 4)])
def test_gradient_perturbation_equals_the_update_rule(spark, policy, batch):
    """Over all records, the last node of a bucket short; noise is taken from the plan that draws it."""
    z = unit_rows(45, 3)
    rows = frame(spark, z)
    nodes = gradient.nodes_of(rows, batch, 2)
    assert sorted(i for r in nodes.collect() for i in r.rec_ids) == [f"r{i:04d}" for i in range(45)]
    plan = sorted(gradient.elements(nodes, 2.0, policy, batch, 3, 0, "s", "p").collect(), key=lambda r: r.ord)
    w, t = np.zeros(3), 1
    for e in plan:
        part = np.array(e.b)
        pull = (losses.array_coefficient("hinge", part @ w)[:, None] * part).mean(0) - np.array(e.n)
        w, t = (1 - 1 / t) * w + pull / (sgd.LAMBDA * t), t + 1
    got = gradient.fit(rows, 2.0, policy, 3, batch=batch, buckets=2, secret="s", pub_id="p")[0].first()
    assert got.t == len(plan) and np.allclose(got.w, w, rtol=1e-8)


def test_halving_goes_on_while_a_share_is_something():
    shares = privacy.BudgetPolicy.halving(50.0).shares(50.0)
    assert len(shares) == 35 and shares[0] == 25.0 and 0 < shares[-1] < 1e-8 and sum(Decimal(str(s)) for s in shares) <= 50


def test_a_release_can_be_read_until_the_objective_settles(spark):
    z = np.abs(unit_rows(80, 3))
    model, epochs = sgd.fit_until(frame(spark, z), 3, tol=0.05, most_epochs=6, lam=0.1)
    assert 2 <= epochs <= 6 and model.first().t == 80 * epochs


def test_blocks_walk_all_their_records(spark):
    got = sgd.block_average(frame(spark, unit_rows(90, 3)), 4, 3).first()
    assert got.t == 90


@pytest.mark.parametrize("method", ["gradient_once", "gradient_visits", "data", "noiseless"])
def test_cells_use_every_record(method):
    z = unit_rows(23, 3)
    done, seen = experiments.one_model(z, np.arange(23), ("x", method, "hinge", "none", 5.0, 5, 0), np.inf if method == "noiseless" else 5.0, 0, 0, 1e-2, ())
    assert np.isfinite(seen[0]).all()
    assert done == {"gradient_once": 5, "gradient_visits": 25, "noiseless": 5}.get(method, done) and done % (5 if method != "data" else 23) == 0


@pytest.mark.parametrize("scale", [None, 0.04, 1.0])
def test_guessed_walk_equals_single_steps(scale, monkeypatch):
    z = unit_rows(9000, 4)
    noise_ = None if scale is None else np.random.default_rng(4).laplace(0, scale, z.shape)
    one, other = (sgd.Walker(4, snapshots=(1, 500, 9000)) for _ in range(2))
    other._singly(z, noise_)
    calls = []
    monkeypatch.setattr(sgd.Walker, "_singly", lambda self, rows, drawn, plain=sgd.Walker._singly: (calls.append(len(rows)), plain(self, rows, drawn)))
    for at in range(0, 9000, 1234):
        one.feed(z[at : at + 1234], None if noise_ is None else noise_[at : at + 1234])
    assert one.done == other.done and (one.w == other.w).all() and sum(calls) < 9000
    assert one.seen.keys() == other.seen.keys() and all((one.seen[t] == other.seen[t]).all() for t in one.seen)


def test_a_value_is_worked_out_once_for_all_elements(spark):
    drawn = spark.range(5).select(V.let(F.rand(), lambda r: F.transform(F.array(F.lit(1), F.lit(2), F.lit(3)), lambda x: r)).alias("v")).collect()
    assert all(len(set(row.v)) == 1 for row in drawn) and len({row.v[0] for row in drawn}) == 5


@pytest.mark.parametrize("kind", [("gradient_once", 1, "none", ()), ("gradient_visits", 5, "suffix", ()), ("noiseless", 7, "none", ()), ("noiseless", 1, "none", ()), ("data", 1, "none", ()), ("gradient_halving", 1, "none", (1, 64, 1024)), ("data", 1, "none", (1, 16, 64))])
@pytest.mark.parametrize("loss", ["hinge", "logistic"])
def test_models_side_by_side_equal_single_walks(kind, loss, monkeypatch):
    method, batch, average, wanted = kind
    x, labels = unit_rows(73, 3), np.arange(73) % 3
    signs = [np.where(labels == k, 1.0, -1.0) for k in range(3)]
    monkeypatch.setattr(experiments, "AHEAD", 4000)
    monkeypatch.setattr(experiments, "HELD", 4000)
    jobs = [(("x", method, loss, average, e, batch, run), e, k) for run in range(2) for e in ((np.inf,) if method == "noiseless" else (50.0,) if wanted else (5.0, 50.0)) for k in range(3)]
    found = {j: (done, seen) for j, done, seen in experiments.many_models(x, signs, jobs, experiments.kind_of(*jobs[0][:2], wanted), 2, 1e-2, wanted)}
    assert sorted(found) == list(range(len(jobs)))
    for j, (cell, eps, k) in enumerate(jobs):
        done, seen = experiments.one_model(x * signs[k][:, None], np.arange(73), cell, eps, 2, k, 1e-2, wanted)
        assert done == found[j][0] and seen.keys() == found[j][1].keys()
        assert all(np.allclose(seen[at], found[j][1][at]) for at in seen)


def test_simulated_gossip_equals_the_plan(spark):
    """One cycle in arrays against the same arrivals folded one by one."""
    z = unit_rows(30, 3)
    seen = experiments.gossip(z, "hinge", 1e-2, 2, np.random.default_rng(3), (1, 2))
    random = np.random.default_rng(3)
    w, t = np.zeros((30, 3)), np.ones(30, int)
    for c in (1, 2):
        to = (np.arange(30) + 1 + random.integers(0, 29, 30)) % 30
        new, age = w.copy(), t.copy()
        for sender, at in enumerate(to):
            m, a = w[sender], t[sender]
            moved = (1 - 1 / a) * m + (1.0 if m @ z[at] < 1 else 0.0) * z[at] / (1e-2 * a)
            new[at], age[at] = (moved + new[at]) / 2, max(a + 1, age[at])
        w, t = new, age
        assert np.allclose(np.sort(seen[c], 0), np.sort(w[random.permutation(30)[:100]], 0))


def test_gossip_of_one_arrival_is_a_step_and_a_mean(spark):
    z = unit_rows(2, 3)
    nodes = spark.createDataFrame([(i, [v.tolist()]) for i, v in enumerate(z)], "node_id long, zs array<array<double>>")
    got = {r.node_id: r for r in gossip.run(nodes, 1, 3, n=2).collect()}
    for i in range(2):
        assert np.allclose(got[i].w, (z[i] / sgd.LAMBDA + 0) / 2) and got[i].t == 2
    # without averaging the models of two nodes walk over both records
    walk = {r.node_id: r for r in gossip.run(nodes, 2, 3, n=2, merge="replace").collect()}
    w, _, _ = sgd.numpy_walk(z[[1, 0]], "hinge", sgd.LAMBDA)
    assert np.allclose(walk[0].w, w)


def test_peers_are_never_oneself_and_permutations_hit_each_node_once(spark):
    ids = spark.range(37).select(F.col("id"))
    assert ids.where(gossip.peer(F.col("id"), 3, 37, 0) == F.col("id")).count() == 0
    for cycle in range(4):
        hit = ids.select(gossip.peer(F.col("id"), cycle, 37, 0, "permutation").alias("p"))
        assert hit.distinct().count() == 37 and hit.count() == 37
    assert gossip.cost(10, 4, 3) == {"messages": 30, "bytes": 1200}


def test_degenerate_inputs(spark):
    rows = spark.createDataFrame([("a", [1.0, 5.0]), ("b", [3.0, 5.0])], "rec_id string, x array<double>")
    low, high = prep.fit_bounds(rows, 2)
    assert [r.s for r in rows.select(prep.scale(F.col("x"), low, high).alias("s")).collect()] == [[0.0, 0.0], [1.0, 0.0]]
    assert spark.range(1).select(prep.unit(V.literal([0.0, 0.0])).alias("u")).first().u == [0.0, 0.0]
    assert spark.range(1).select(prep.scale(V.literal([9.0]), [0.0], [1.0], clip=True).alias("s")).first().s == [1.0]
    with pytest.raises(ValueError):
        prep.one_vs_rest(rows, [1])
    twins = spark.createDataFrame([(1, 2), (1, 2), (3, 4)], "a int, b int")
    assert prep.keyed_rows(twins, [F.col("a"), F.col("b")]).select("rec_id").distinct().count() == 3
    nodes = prep.assign_nodes(frame(spark, unit_rows(7, 2)), 3)
    assert sorted(r["count"] for r in nodes.groupBy("node_id").count().collect()) == [1, 3, 3]
    assert sgd.fit(frame(spark, unit_rows(2, 3)).where("false"), 3).first().t == 0


def test_models_on_mirrored_classes_keep_their_plane(spark):
    rows = experiments.plane_angles(spark, eps=(10, 100), rows=1000, runs=3).collect()
    assert all(r.mean_radians < 0.25 for r in rows if r.eps == 100)


def test_accuracy_rises_with_the_budget(spark, small):
    found = experiments.experiment(spark, small, "gauss", "once", runs=3, losses=("hinge",), grid=(1, 10, 100), averages=("suffix",))
    got = {(r.method, r.eps, r.batch): r.a for r in found.groupBy("method", "eps", "batch").agg(F.avg("accuracy").alias("a")).collect()}
    for batch in (1, 10):
        assert got["gradient_once", 100.0, batch] >= got["gradient_once", 1.0, batch] - 0.1
    assert got["data", 100.0, 1] > 0.97 and got["noiseless", float("inf"), 1] > 0.97


def test_blocks_of_a_large_table_agree_with_one_walk(spark, small):
    one, many = (experiments.experiment(spark, small, "line_value", "once", runs=2, losses=("hinge",), grid=(100,), block_rows=n) for n in (100_000, 1000))
    means = [df.where("method = 'noiseless'").agg(F.avg("accuracy")).first()[0] for df in (one, many)]
    assert abs(means[0] - means[1]) < 0.08 and means[1] > 0.9


def test_negative_control_stays_at_chance(spark, small):
    found = experiments.experiment(spark, small, "line_flag", "once", runs=2, losses=("hinge",), grid=(1, 100))
    assert all(r.accuracy < 0.8 for r in found.collect())


def test_faulty_records(spark):
    rows = spark.createDataFrame([("a", [1.0, 2.0], 1), (None, [1.0, 2.0], 1), ("b", [1.0, None], -1), ("c", [1.0, float("nan")], 1), ("d", None, 1), ("e", [1.0, 2.0], None)], "rec_id string, x array<double>, label int")
    assert {r.reason: r.records for r in prep.refused(rows).collect()} == {"no_id": 1, "no_feature": 2, "no_vector": 1, "no_label": 1}
    assert [r.rec_id for r in prep.usable(rows).collect()] == ["a"]
    assert [r.v for r in rows.where("rec_id in ('b', 'c')").select(prep.filled(F.col("x"), [0.0, 0.0], [4.0, 6.0]).alias("v")).collect()] == [[1.0, 3.0], [1.0, 3.0]]
    whole = rows.where("x is not null and size(filter(x, v -> v is null)) = 0")
    with pytest.raises(Exception, match="without id"):
        publish.release(whole, 5.0, "p", "s").collect()
    named = whole.where("rec_id is not null")
    assert {r.rec_id for r in publish.release(named, 5.0, "p", "s").collect()} == {"a", "c"}  # no label: nothing is published
    with pytest.raises(Exception, match="none of the classes"):
        publish.release(named, 5.0, "p", "s", classes=(-1, 7)).collect()


def test_keys_that_read_alike_draw_apart(spark):
    draw = lambda *parts: spark.range(1).select(keyed.uniform(*parts).alias("u")).first().u
    assert len({draw("a|b", "c"), draw("a", "b|c"), draw("a", F.lit(None).cast("string")), draw("a", ""), draw("a")}) == 5
    both = spark.range(1).select(keyed.uniforms(F.lit(9), "k").alias("v"), keyed.uniforms(F.lit(4), "k").alias("w")).first()
    assert len(set(both.v)) == 9 and both.v[:4] == both.w and all(0 < u < 1 for u in both.v)


def test_a_durable_ledger_refuses_a_second_release(spark, tmp_path):
    rows = spark.createDataFrame([(f"r{i}", [1.0, float(i)], 1 if i % 2 else -1) for i in range(10)], "rec_id string, x array<double>, label int")
    ledger = privacy.DurableLedger(spark, str(tmp_path / "ledger"))
    first = publish.publish(rows, str(tmp_path / "out"), 30.0, "p", "s", ledger, 50.0)
    assert first.count() == 10 and float(ledger.total().first().eps_total) == 30.0
    again = privacy.DurableLedger(spark, str(tmp_path / "ledger"))  # another job
    assert publish.publish(rows, str(tmp_path / "out"), 30.0, "q", "s", again, 50.0).count() == 0
    assert publish.publish(rows, str(tmp_path / "out"), 20.0, "r", "s", again, 50.0).count() == 10
    assert {float(r.spent) for r in again.spent().collect()} == {50.0}
    # A job that failed between charge and release runs again: charged once, the same noise.
    again.charge(publish.charges(rows.limit(0), 1.0, "t"), 50.0, "t")
    assert publish.publish(rows, str(tmp_path / "out"), 1.0, "t", "s", again, 99.0).count() == 0
    model, _ = gradient.fit(rows.select("rec_id", F.col("x").alias("z")), 10.0, privacy.BudgetPolicy.once(), 2, ledger=again, pub_id="worn")
    assert model.first().t == 0
    with pytest.raises(ValueError):
        again.charge(publish.charges(rows, 1.0, "u"), 50.0)


def test_sinks_and_node_unit(spark, tmp_path):
    rows = spark.createDataFrame([(f"r{i}", [1.0, float(i)], 1, i // 3) for i in range(12)], "rec_id string, x array<double>, label int, node_id long")
    here = publish.publish(rows, str(tmp_path / "a"), 5.0, "p", "s", sink="local", buckets=4)
    there = publish.publish(rows, str(tmp_path / "b"), 5.0, "p", "s")
    assert sorted(map(str, here.select("rec_id", "z_noisy").collect())) == sorted(map(str, there.select("rec_id", "z_noisy").collect()))
    owners = here.join(rows.select("rec_id", "node_id"), "rec_id").groupBy("node_id").agg(F.count_distinct("owner_bucket").alias("n"))
    assert {r.n for r in owners.collect()} == {1}
    noise_of = lambda **o: spark.createDataFrame([(f"k{i}", [0.0], 1) for i in range(3000)], "rec_id string, x array<double>, label int").transform(lambda df: publish.release(df, 5.0, "p", "s", **o)).agg(F.avg(F.abs(F.col("z_noisy")[0]))).first()[0]
    assert abs(noise_of(unit="node", per_node=4) / noise_of() - 4) < 1e-9
    with pytest.raises(ValueError):
        publish.release(rows, 5.0, "p", "s", per_node=4)


def test_gaussian_source(spark):
    spark.dataSource.register(TwoGaussians)
    rows = spark.read.format("two_gaussians").option("rows", 401).load()
    got = rows.groupBy("label").agg(F.avg(F.col("x")[0]).alias("a"), F.count("*").alias("n")).collect()
    assert sum(r.n for r in got) == 401 and {r.label: round(r.a / 10) for r in got} == {-1: 0, 1: 1}


def test_secret_file_noise_is_stable_and_hidden(spark, tmp_path):
    (tmp_path / "secret").write_text("hush")
    rows = frame(spark, unit_rows(10, 3))
    a, b = (noise.from_secret_file(rows, "z", 0.1, str(tmp_path / "secret"), ["rec_id"], "p") for _ in range(2))
    assert a.collect() == b.collect() and "hush" not in a._jdf.queryExecution().toString()


def test_stretches_of_a_walk_fold_to_where_it_goes_on(spark):
    """Two visits in stretches: numbered as they are walked, each told with what it begins and ends with."""
    rows = frame(spark, unit_rows(200, 3))
    kept = sgd.stretches(sgd.visits(rows, 0, 2), 5)
    assert [r.block for r in kept.orderBy("ord").collect()] == sorted(r.block for r in kept.collect())
    told = sgd.walk(kept, 3, mark="block").orderBy("block").collect()
    assert len(told) == 10 and told[0].t0 == 0 and told[-1].t == 400
    assert all(a.t == b.t0 and a.w == b.w0 for a, b in zip(told, told[1:], strict=False))
    assert told[-1].w == sgd.fit(rows, 3, epochs=2).first().w
    elements = kept.withColumn("b", F.array("z")).withColumn("n", V.literal([0.0] * 3))
    folded = {r.block: r for r in sgd.fold(elements, ["block"], 3, start=spark.createDataFrame(told)).collect()}
    assert all(folded[r.block].t == r.t and np.allclose(folded[r.block].w, r.w) for r in told)
    assert not sgd.walk(kept.limit(0), 3, mark="block").collect()
    with pytest.raises(ValueError, match="marks"):
        sgd.walk(kept, 3, batch=2, mark="block")


def test_walk_tells_marks_of_each_group(spark):
    kept = sgd.stretches(sgd.visits(frame(spark, unit_rows(120, 3)), 0), 4).withColumn("half", F.col("rec_id") < "r0060")
    told = sgd.walk(kept, 3, by=["half"], mark="block").collect()
    ends = {r.half: (r.t, r.w) for r in sgd.walk(kept, 3, by=["half"]).collect()}
    for half in (True, False):
        own = sorted((r for r in told if r.half == half), key=lambda r: r.block)
        assert len(own) == 4 and own[0].t0 == 0 and (own[-1].t, own[-1].w) == ends[half]


def test_q80_gathers_one_stretch_at_a_time(spark, small, monkeypatch):
    """An array of all records is too much for an executor; all are folded even so, and a fold that errs is told."""
    from perturblearn.plans import extended

    sizes = []

    def watched(elements, by, *args, plain=sgd.fold, **more):
        sizes.extend(r["count"] for r in elements.groupBy(*by).count().collect())
        return plain(elements, by, *args, **more)

    monkeypatch.setattr(sgd, "STRETCH", 500, raising=False)
    monkeypatch.setattr(sgd, "fold", watched)
    got = extended.udf_equals_fold(spark, small).first()
    assert got.same and sum(sizes) == got.t > 5000 and max(sizes) < 750
    monkeypatch.setattr(sgd, "fold", lambda *args, **more: watched(*args, **more, lam=2e-4))
    assert not extended.udf_equals_fold(spark, small).first().same


def test_walks_ahead_equal_single_steps():
    """All kinds of walk over the whole part, in an order and with noise of their own, against one step after the other."""
    x, lam, wanted = np.abs(unit_rows(700, 3)), 1e-2, [1, 64, 512, 1024]
    sign = np.where(np.arange(700) % 3 == 0, 1.0, -1.0)
    for n in (1, 2, 3, 1000):
        assert sorted(whole.Order(n, 1, 2)[0:n]) == list(range(n))
    for loss in ("hinge", "logistic"):
        z, noise_ = np.stack([unit_rows(700, 3), x], 2), np.random.default_rng(1).laplace(0, 0.2, (700, 3, 2))
        walk = whole.Ahead(3, 2, loss, lam, wanted)
        walk.feed(z[:311], noise_[:311])
        walk.feed(z[311:], noise_[311:])
        for m in range(2):
            one = sgd.Walker(3, loss, lam, snapshots=wanted)
            one._singly(z[:, :, m], noise_[:, :, m])
            assert one.seen.keys() == walk.seen.keys() and all(np.allclose(one.seen[t], walk.seen[t][:, m]) for t in one.seen)
        for method, eps, shares in (("noiseless", np.inf, None), ("data", 50.0, None), ("gradient_equal5", 50.0, [10.0] * 5)):
            cells = [("x", method, loss, "none", eps, 1, run) for run in range(2)]
            found = {j: (done, seen) for j, done, seen in whole.walks(x, [sign], [(c, eps, 0) for c in cells], shares, lam, wanted)}
            assert all(done == (3500 if shares else 1024) and sorted(seen) == wanted for done, seen in found.values())
            if shares is None:
                order = np.concatenate([whole.Order(700, 1, 0, ("hinge", "logistic").index(loss), v, 3)[0:700] for v in (0, 1)])
                drawn = whole.release_noise(whole.key_of(1, 0, 1)[0], np.arange(700), 3) * (2 / eps) if method == "data" else 0.0
                one = sgd.Walker(3, loss, lam, snapshots=wanted)
                one._singly((x * sign[:, None] + drawn)[order], None)
                assert all(np.allclose(one.seen[t], found[1][1][t][0]) for t in wanted)


def test_curves_are_of_one_walk_however_many_blocks(spark, small):
    """Before, a table of more than a block had the mean of walks that ended with a block."""
    found = experiments.experiment(spark, small, "line_value", "policies", runs=1, losses=("hinge",), block_rows=1000)
    last = {r.method: r.t for r in found.groupBy("method").agg(F.max("updates").alias("t")).collect()}
    n = 5451
    assert last["gradient_once"] <= n < 2 * last["gradient_once"] and last["gradient_halving"] > 16 * n


def test_networks_have_all_records_however_many_blocks(spark, small, monkeypatch):
    """Before, a node's partners were those of its block."""
    seen = []
    monkeypatch.setattr(experiments, "judged", lambda models, *more: seen.append(models) or spark.createDataFrame([], experiments.RESULT))
    experiments.gossip_curve(spark, small, cycles=2, losses=("hinge",), runs=1, block_rows=1000)
    assert {r.updates for r in seen[0].collect()} == {2 * 5451} and max(r["at"] for r in seen[1].collect()) == 4096
    members = seen[0].groupBy("cell", "at").agg(F.count("*").alias("c")).collect()
    assert len(members) == 4 and all(r.c == 100 for r in members)


@pytest.mark.parametrize("loss", ["hinge", "logistic"])
def test_iterates_side_by_side_are_summed_as_they_come(loss):
    """The mean of the second half's iterates, of which a step keeps nothing, however the rows are fed."""
    z, noise_ = unit_rows(90, 3)[:, :, None], np.random.default_rng(5).laplace(0, 0.1, (90, 3, 1))
    for drawn in (None, noise_):
        walk, one = experiments.SideBySide((3, 1), loss, 1e-2, 45), sgd.Walker(3, loss, 1e-2, average="suffix", half=45)
        for at in range(0, 90, 40):
            walk.singly(z[at : at + 40], None if drawn is None else drawn[at : at + 40])
        one.feed(z[:, :, 0], None if drawn is None else drawn[:, :, 0])
        assert walk.kept == 45 and np.allclose(walk.model()[:, 0], one.model())


def test_budgets_of_a_run_draw_once(monkeypatch):
    """Before, each budget drew the order, the release and the noise of its run anew."""
    x, seeded = unit_rows(60, 3), []
    signs, plain = [np.ones(60)], np.random.default_rng
    monkeypatch.setattr(np.random, "default_rng", lambda seed: (seeded.append(tuple(seed)), plain(seed))[1])
    for method, batch in (("gradient_once", 5), ("data", 1)):
        jobs = [(("x", method, "hinge", "none", e, batch, run), e, 0) for e in (1.0, 5.0, 10.0) for run in range(2)]
        seeded.clear()
        assert len(list(experiments.many_models(x, signs, jobs, experiments.kind_of(*jobs[0][:2], ()), 0, 1e-2, ()))) == 6
        assert len(seeded) == (2 if method == "gradient_once" else 4)


@pytest.mark.parametrize("loss", ["hinge", "logistic"])
def test_groups_side_by_side_equal_single_walks(loss, monkeypatch):
    """Before, each run walked its nodes alone; nodes of 1 to 12 records, some steps and some models at once."""
    x, labels = unit_rows(90, 3), np.arange(90) % 3
    signs = [np.where(labels == k, 1.0, -1.0) for k in range(3)]
    groups = np.unique(np.floor(np.sqrt(np.arange(90) * 4)).astype(int) % 17, return_inverse=True)[1]
    monkeypatch.setattr(experiments, "AHEAD", 6000)
    monkeypatch.setattr(experiments, "HELD", 2000)
    jobs = [(("x", "gradient_groups", loss, "none", 5.0, 1, run), 5.0, k) for run in range(2) for k in range(3)]
    found = {j: (done, seen) for j, done, seen in experiments.groups_side_by_side(x, signs, groups, jobs, 2, 1e-2)}
    assert sorted(found) == list(range(6))
    for j, (cell, eps, k) in enumerate(jobs):
        done, seen = experiments.one_model(x * signs[k][:, None], groups, cell, eps, 2, k, 1e-2, ())
        assert done == found[j][0] and np.allclose(seen[0], found[j][1][0])
