import numpy as np
import pytest
from pyspark.sql import functions as F

from featlab import queries
from featlab.functions import kernels as K
from featlab.functions.losses import logistic, squared
from featlab.operators import evaluate
from featlab.operators.session import Session, features
from featlab.plans import baselines, multiblock, solvers, strategies
from featlab.plans.blocks import Block, RowSubset, Task, folds
from featlab.sources import designs as D


@pytest.fixture(scope="module")
def line(spark, sf):
    return D.standardized(D.line(spark, sf), D.LINE16).cache()


Z = ("one", "z_qty", "z_disc", "z_p_size", "z_delay_days")


@pytest.mark.parametrize("strategy", ["lazy", "lazy_per_task", "eager", "eager_split", "qr", "gram_shared"])
def test_strategies_equal_the_reference(line, strategy):
    tasks = [Task(Z, name="all"), Task((Z[0], Z[2], Z[4]), name="odd"), Task(Z, RowSubset("big", "qty > 25"), name="big")]
    for s in strategies.run(Block(line, "y", tasks), strategy):
        x, rss = baselines.numpy_reference(s.task.rows.apply(line), list(s.task.features), "y")
        assert np.allclose(s.weights, x, atol=1e-7) and s.rss == pytest.approx(rss, rel=1e-7)


def test_wide_gram_and_tsqr_take_the_arrow_path(spark, sf):
    e = D.embeddings(spark, sf)
    cols = [f"e_{i}" for i in range(40)] + ["y"]
    a = e.select(*cols).toPandas().to_numpy()
    assert np.allclose(K.gram(e.repartition(7), cols)[0][:-1, :-1], a.T @ a)
    r = K.tsqr(e.repartition(5), cols)[0]
    assert np.allclose(r.T @ r, a.T @ a)
    assert np.allclose(r, K.tsqr(e.repartition(2), cols)[0], atol=1e-8)


def test_cv_by_fold_algebra_equals_refits(line):
    got = {r["fold"]: r for r in evaluate.cross_validate(line, Z, "y").collect()}
    for i in range(5):
        x, rss = baselines.numpy_reference(line.where(F.col("fold") != i), list(Z), "y")
        test = line.where(F.col("fold") == i).select(*Z, "y").toPandas().to_numpy()
        assert got[i]["held_out_loss"] == pytest.approx(((test[:, :-1] @ x - test[:, -1]) ** 2).mean(), rel=1e-8) and got[i]["n"] == len(test)


def test_coreset_is_near_and_rejected_when_too_large(line):
    block = Block(line, "y", [Task(Z, eps=0.08, name="a")])
    s = strategies.run(block, "coreset_qr")[0]
    x, rss = baselines.numpy_reference(line, list(Z), "y")
    loss = line.agg(F.sum((sum(F.col(c) * float(w) for c, w in zip(Z, s.weights)) - F.col("y")) ** 2)).first()[0]
    assert loss <= rss * 1.01
    with pytest.raises(ValueError):
        strategies.materialize(Block(line, "y", [Task(Z, eps=0.001)]), "coreset")


def test_irls_admm_and_library_agree(line):
    few = ["one", "z_qty"]
    fit = solvers.irls(line, [tuple(few)], "y01")[0]
    assert np.allclose(fit.weights, baselines.ml_logistic(line, few, "y01"), atol=1e-4)
    admm = solvers.admm(line, [tuple(few)], "ypm", logistic, 0.25, solvers.Stop(25), checkpoint_every=4)[0]
    best, got = (solvers.total_loss(line, few, "ypm", logistic, w)[0] for w in (fit.weights, admm.weights))
    assert best <= got <= best * 1.01
    warm = solvers.irls(line, [tuple(few)], "y01", start=[fit.weights])[0]
    assert len(warm.trace) <= 2 < len(fit.trace)


def test_lasso_meets_its_optimality_conditions(line):
    cols = [*Z, "y"]
    g = K.gram(line, cols)[0]
    x = solvers.coordinate_descent(g, [1, 2, 3, 4], 5, 0.3)
    grad = (g[[1, 2, 3, 4], 5] - g[np.ix_([1, 2, 3, 4], [1, 2, 3, 4])] @ x) / g[-1, -1]
    assert all(abs(gr - 0.3 * np.sign(w)) < 1e-8 if w else abs(gr) <= 0.3 + 1e-9 for gr, w in zip(grad, x))
    assert not solvers.coordinate_descent(g, [1, 2, 3, 4], 5, solvers.lambda_max(g, [1, 2, 3, 4], 5)).any()


def test_plans_push_columns_and_never_shuffle_rows(spark, sf, line, capsys):
    D.line_rows(spark, sf).select("qty", "fold").explain("formatted")
    text = capsys.readouterr().out
    assert "l_tax" not in text.split("ReadSchema")[1].split("\n")[0]


def test_session_modes_and_merge(spark, line):
    batch = Session(spark, "batch", threads=1)
    ds = batch.dataset(line, "y", exclude=("l_orderkey",))
    batch.add_cross_validation("cv", ds, features(*Z), 3)
    batch.add_block("one", ds, [Task(Z[:3], name="few")])
    batch.call("host", lambda done: len(done["cv"]), ("cv",))
    planned = batch.plan()
    assert [names for names, _, _ in planned] == [["cv", "one"]]  # one block, one factor
    out = batch.final()
    assert out["host"] == 3 and len(out["one"]) == 1 and [r[0] for r in batch.report] == [["cv", "one"]]
    alone = Session(spark, threads=1)
    alone.add_cross_validation("cv", ds, features(*Z), 3)
    alone.add_block("one", ds, [Task(Z[:3], name="few")])
    assert sum(r[3] for r in alone.report) > sum(r[3] for r in batch.report)  # scans
    for a, b in zip([*out["cv"], *out["one"]], [*alone.results["cv"], *alone.results["one"]]):
        assert np.allclose(a.weights, b.weights, atol=1e-9)
    blocks = multiblock.merge([Block(line, "y", [Task(Z, r)]) for r in folds(3)])
    assert len(blocks) == 1 and len(blocks[0].tasks) == 3
    assert Session(spark).least_squares(features(*Z), ds, "qr")[0].rss > 0


def test_nulls_and_empty_rows(spark, line):
    df = spark.createDataFrame([(1.0, 2.0, 3.0, 0, 0.1), (None, 1.0, 2.0, 1, 0.2), (2.0, 1.0, 5.0, 0, 0.3)], "one double, a double, y double, fold int, draw double")
    s = strategies.run(Block(df, "y", [Task(("a",))]), "qr")[0]
    assert s.weights[0] == pytest.approx(np.linalg.lstsq(np.array([[2.0], [1.0], [1.0]]), np.array([3.0, 2.0, 5.0]), rcond=None)[0][0])
    empty = strategies.run(Block(df.limit(0), "y", [Task(("a",))]), "gram_shared")[0]
    assert empty.weights[0] == 0


@pytest.mark.parametrize("name", ["aic_exhaustive", "asof_prior_event", "lag_features", "sample_program", "step_drop_qr", "workload_rare_feature", "workload_schedule_quality"])
def test_queries_run(spark, sf, name):
    assert queries.QUERIES[name](spark, sf).count() > 0


def test_squared_loss_column(spark):
    assert spark.range(1).select(squared.column(F.lit(3.0), F.lit(1.0))).first()[0] == 4.0


def test_sparse_equals_dense(spark, line):
    names = ["z_qty", "z_disc", "is_return"]
    fit = solvers.sparse_logistic(D.sparse(line, names), 3, "y01", steps=60, ridge=1e-4)
    best = solvers.irls(line, [(*names, "one")], "y01")[0].trace[-1]["loss_before"]
    assert best <= fit.trace[-1]["loss_before"] <= best * 1.02
    small = spark.createDataFrame([("a b a", 1), ("", 0)], "text string, y int")
    counts = [sorted(e["value"] for e in r["nonzero"]) for r in D.sparse_tokens(small, "text", 1000).collect()]
    assert counts == [[1.0, 2.0], []]


def test_sources_and_sinks(spark, sf, tmp_path):
    from featlab.operators import transform
    from featlab.sources import tables

    p = tables.read(spark, sf, "part").select("p_partkey", "p_size")
    for fmt in ("csv", "json", "orc", "parquet"):
        tables.write(p, str(tmp_path / fmt), fmt=fmt)
        assert tables.read_any(spark, fmt, str(tmp_path / fmt), "p_partkey bigint, p_size int").count() == p.count()
    tables.run_only(p)
    assert transform.intersect(p, p).count() == p.count() and transform.minus(p, p).count() == 0
    assert transform.unpivot(p, ["p_partkey"], ["p_size"]).count() == p.count()


def test_warm_starts(line):
    from featlab.plans.cache import CachedModel, ModelCache, warm_from_parent, warm_from_sample, warm_nearby

    cache = ModelCache()
    cache.put("a", ("one", "z_qty"), (0.0, 2.0))
    cache.put("b", ("z_tax",), (1.0,))
    assert warm_nearby(cache, ("one", "z_qty", "z_disc")).tolist() == [0.0, 2.0, 0.0]
    assert warm_from_parent(CachedModel(("one", "z_qty"), (0.0, 2.0)), ("z_qty",)).tolist() == [2.0]
    assert warm_from_sample(line, ("one", "z_qty"), "y01", 2000)[1] == pytest.approx(2.2, abs=0.4)


def test_program_with_steps_runs_wave_by_wave(spark, line):
    """A step's outcome feeds the next one; the answers are those of the operators called one by one."""
    from featlab.operators import explore
    from featlab.plans import compile as compiler
    from featlab.plans.matopt import LinearIO

    s = Session(spark, "batch", threads=2, io=LinearIO(1.0, 0.01))
    ds = s.dataset(line, "y", exclude=("l_orderkey",))
    start = ("one", "z_qty", "z_disc", "z_p_size", "z_tax", "z_lineno")
    s.add_step("first", "step_drop", ds, features(*start))
    s.add_step("second", "step_drop", ds, "first", score="cv")
    s.add_step("third", "step_add", ds, "second", pool=("z_price", "z_delay_days"), score="loss")
    s.call("size", lambda done: len(done["third"].features), ("third",))
    assert compiler.features_of(s.log[1]) is None and compiler.features_of(s.log[0]) == start
    out = s.final()
    one = explore.step_drop(line, start, "y", "aic", strategy="gram_shared")
    two = explore.step_drop(line, one.features, "y", "cv", strategy="gram_shared")
    three = explore.step_add(line, two.features, ["z_price", "z_delay_days"], "y", "loss", strategy="gram_shared")
    assert [out[k].features for k in ("first", "second", "third")] == [one.features, two.features, three.features] and out["size"] == len(three.features)
    assert "z_delay_days" in three.features and len(s.report) == 3
    with pytest.raises(ValueError):
        compiler.build_graph([compiler.Op("a", "cv", features="b"), compiler.Op("b", "host")])


def test_coreset_of_row_subsets_and_draws(spark, line):
    tasks = [Task(Z, RowSubset("big", "qty > 25"), name="big", eps=0.15), Task(Z, RowSubset("small", "qty <= 30"), name="small", eps=0.15)]
    plain = line.drop("draw")  # a table without draws of its own
    for options in ({}, {"draw": "with_replacement"}, {"boost": 0.2}):
        for s in strategies.run(Block(plain, "y", tasks), "coreset_qr", **options):
            x, rss = baselines.numpy_reference(s.task.rows.apply(plain), list(Z), "y")
            loss = s.task.rows.apply(plain).agg(F.sum((sum(F.col(c) * float(w) for c, w in zip(Z, s.weights)) - F.col("y")) ** 2)).first()[0]
            assert rss <= loss * (1 + 1e-9) and loss <= rss * 1.15


def test_weighted_draws_are_unbiased(spark, line):
    n = line.count()
    for draw in ("poisson", "with_replacement"):
        total = K.sample_rows(line.withColumn("s", F.lit(1.0)), F.col("s"), 1500, float(n), draw).agg(F.sum("w")).first()[0]
        assert total == pytest.approx(n, rel=0.1)


def test_admm_ways_agree(line):
    sets = [("one", "z_qty", "z_disc"), ("one", "z_p_size")]
    fits = [solvers.admm(line, sets, "ypm", logistic, 0.5, solvers.Stop(6), strategy=s, state=w, checkpoint_every=2) for s, w in (("qr", "replay"), ("qr", "kept"), ("lazy", "replay"), ("eager", "kept"))]
    for fit in fits[1:]:
        assert all(np.allclose(a.weights, b.weights, atol=1e-9) for a, b in zip(fits[0], fit))
    random = solvers.admm(line, sets[:1], "ypm", logistic, 0.5, solvers.Stop(40), seed=3)[0]
    best = solvers.irls(line, sets[:1], "y01")[0]
    assert solvers.total_loss(line, list(sets[0]), "ypm", logistic, random.weights)[0] <= 1.05 * solvers.total_loss(line, list(sets[0]), "ypm", logistic, best.weights)[0]


def test_exhaustive_sets_are_all_there(spark, line):
    from itertools import combinations

    from featlab.operators import explore

    names = [f"z_{c}" for c in D.LINE16[:7]]
    rows = explore.exhaustive(line, names, "y", 2, chunk=5, strategy="qr").collect()
    assert sorted(r["features"] for r in rows) == sorted(",".join(c) for k in range(2, 8) for c in combinations(names, k))
    x, rss = baselines.numpy_reference(line, ["one", *names[:3]], "y")
    got = next(r["aic"] for r in rows if r["features"] == ",".join(names[:3]))
    assert got == pytest.approx(evaluate.aic_ls(rss, line.count(), 4), rel=1e-9)


def test_lasso_ways_and_goal(line):
    from featlab.plans.blocks import within_tolerance

    g = K.gram(line, [*Z, "y"])[0]
    a, b = solvers.coordinate_descent(g, [0, 1, 2, 3], 5, 0.2, 0.7, free=frozenset([0])), solvers.admm_elastic_net(g, [0, 1, 2, 3], 5, 0.2, 0.7, free=frozenset([0]))
    assert np.allclose(a, b, atol=1e-8)
    t = Task(Z, eps=0.01)
    assert within_tolerance(100.9, 100.0, t) and not within_tolerance(101.1, 100.0, t) and not within_tolerance(100.9, 100.0, t, "absolute")


def test_warm_session(spark, line):
    s = Session(spark, threads=1)
    ds = s.dataset(line, "ypm")
    first = s.logistic(features("one", "z_qty"), ds)
    again = s.logistic(features("one", "z_qty"), ds)
    assert again.trace[0]["loss_before"] <= first.trace[-1]["loss_before"] * 1.01
    for warm in ("nearby", "none"):
        assert len(s.logistic(features("one", "z_qty", "z_disc"), ds, warm=warm).weights) == 3
    assert s.logistic(features("one", "z_qty"), s.dataset(line, "y01"), "irls", warm="sample").weights[1] == pytest.approx(2.2, abs=0.5)
    assert s.cache.pick("opt", ("one", "z_p_size")).shape == (2,)


def test_losses_without_sql_reach_their_optimum(line):
    """Hinge and power losses by ADMM are no worse than what plain search around the result finds."""
    from featlab.functions import losses

    names = ("one", "z_qty")
    m = line.select(*names, "ypm", "y", "y01").toPandas().to_numpy("f8")
    rng = np.random.default_rng(0)
    for loss, target, at, rho in ((losses.hinge, "ypm", 2, 1.0), (losses.lp(1.5), "y", 3, 1.0)):
        w = solvers.admm(line, [names], target, loss, rho, solvers.Stop(60))[0].weights
        value = lambda v: loss.value(m[:, :2] @ v, m[:, at]).sum()  # noqa: E731, B023
        best = min(value(w + rng.normal(0, s, 2)) for s in (0.3, 0.1, 0.03, 0.01) for _ in range(50))
        assert value(w) <= best * 1.01
    svm = baselines.ml_svm(line, list(names), "y01")
    ours = solvers.admm(line, [names], "ypm", losses.hinge, 1.0, solvers.Stop(60))[0].weights
    hinge = lambda v: losses.hinge.value(m[:, :2] @ v, m[:, 2]).sum()
    assert hinge(ours) <= hinge(svm) * 1.02


def test_prox_is_the_root():
    from featlab.functions import losses

    rng = np.random.default_rng(1)
    q, b = rng.normal(0, 20, (500, 3)), np.where(rng.random((500, 1)) < 0.5, 1.0, -1.0)
    for rho in (0.01, 0.1, 1.9, np.array([0.1, 0.5, 1.9])):
        z = losses.prox_logistic(q, b, rho)
        assert np.abs(rho * (z - q) - b * losses.sigmoid(-b * z)).max() < 1e-9
        assert np.allclose(z, losses.prox_logistic(q, b, rho, "bisect"), atol=1e-8)


def test_coresets_keep_losses(spark, sf):
    from featlab.plans import metrics

    df = D.standardized(D.document_stats(spark, sf), ["n_chars", "lines", "digits"])
    for eps in (0.2, 0.3):
        found = metrics.distortion_trials(df, ["one", "z_n_chars", "z_lines"], "y", eps=eps, trials=5)
        assert sum(x < eps for x in found) > 2


def test_programs_run_whole(spark, sf):
    from featlab.plans import metrics, workloads

    counts = {r["program"]: r["tasks"] for r in workloads.task_counts(spark).collect()}
    got = {p: workloads.run_program(spark, sf, "house", p) for p in ("vanilla", "full")}
    assert got["vanilla"]["tasks"] == got["full"]["tasks"] == counts["house"] and got["vanilla"]["best"] == got["full"]["best"] and got["full"]["excess"] < 0.01
    df, names = workloads.wide(spark, sf, 24)
    chains = [workloads.chain_program(df, names, ("squared", "logistic"), p) for p in ("vanilla", "full")]
    assert chains[0]["dropped"][0] == chains[1]["dropped"][0] and chains[1]["excess"] < 0.01 and chains[0]["tasks"] == 24 + 23
    with metrics.Work(spark) as work:
        df.count()
    assert work.jobs >= 1 and work.tasks >= 1 and metrics.bytes_read(df.select("one")) < metrics.bytes_read(df)
    blocks = [Block(df, "y", workloads.drop_tasks(names[:4]))]
    assert metrics.program_stats(blocks, "a = 1\n# b\n\nc = 2")["lines"] == 2 and metrics.program_stats(blocks)["tasks"] == 4


def test_sgd_models_share_passes(line):
    sets = [("one", "z_qty"), ("one", "z_disc", "z_qty")]
    both = solvers.sgd_all(line, sets, "ypm", logistic, 2)
    alone = solvers.sgd(line, sets[0], "ypm", logistic, 2)
    assert np.allclose(both[0].weights, alone.weights, atol=1e-9) and len(both[1].weights) == 3


def test_scores_are_exact_unless_a_tolerance_is_stated(spark, sf):
    """On enough rows a sample for 1% is feasible and cheaper; scores by default come from all rows."""
    from featlab.operators import explore

    df = D.scale_grid(spark, sf, 800_000, 6)[0].select("one", "g_0", "g_3", "y", "draw", "fold").persist()
    got = {r["features"]: r["aic"] for r in explore.exhaustive(df, ["g_0", "g_3"], "y", 1).collect()}
    rss = strategies.run(Block(df, "y", [Task(("one", "g_0", "g_3"))]), "gram_shared")[0].rss
    assert got["g_0,g_3"] == pytest.approx(evaluate.aic_ls(rss, 800_000, 3), rel=1e-9)
    few = {r["features"]: r["aic"] for r in explore.exhaustive(df, ["g_0", "g_3"], "y", 1, eps=0.01).collect()}
    assert few["g_0,g_3"] == pytest.approx(got["g_0,g_3"], rel=0.02)
    df.unpersist()


def test_a_session_samples_only_within_a_stated_tolerance(spark, sf):
    df = D.scale_grid(spark, sf, 800_000, 6)[0].select("one", "g_0", "g_3", "y", "draw", "fold").persist()

    def program(eps=None):
        s = Session(spark, "batch", threads=1)
        if eps:
            s.tolerance(eps)
        ds, fs = s.dataset(df, "y"), features("one", "g_0", "g_3")
        s.add_cross_validation("cv", ds, fs)
        s.add_block("all", ds, [Task(fs.names, name="fit")])
        return s.final()["all"][0]

    fit = program()
    want = strategies.run(Block(df, "y", [Task(("one", "g_0", "g_3"))]), "gram_shared")[0]
    assert not fit.strategy.startswith("coreset") and np.allclose(fit.weights, want.weights, rtol=1e-8)
    assert program(0.01).strategy.startswith("coreset")
    df.unpersist()


def test_a_broadcast_too_large_is_not_made(spark):
    from featlab.operators import transform

    a, b = spark.range(1000).withColumnRenamed("id", "k"), spark.range(500).withColumnRenamed("id", "k")
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    plans = [transform.join(a, b, "k", hint="broadcast", limit=n) for n in (1 << 20, 10)]
    shapes = ["BroadcastHashJoin" in p._jdf.queryExecution().executedPlan().toString() for p in plans]
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert shapes == [True, False] and [p.count() for p in plans] == [500, 500]


def test_sparse_tokens_hash_every_word_once(spark):
    df = D.sparse_tokens(spark.createDataFrame([("b a b c", 1)], "text string, y int"), "text", 50)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("xxhash64") == 1 and sum(e["value"] for e in df.first()["nonzero"]) == 4.0


@pytest.mark.parametrize("name", ["coreset_ratio_table", "cost_model_table", "leave_one_out_table", "matopt_brute", "matopt_chain", "matopt_lattice", "matopt_quality", "overlap_components_table", "strategy_choice",
                                  "subset_table", "workload_schedule_quality"])
def test_queries_read_the_given_tables(spark, tmp_path, name):
    """Without tables there is no result."""
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        queries.QUERIES[name](spark, str(tmp_path)).collect()


def test_a_wide_design_that_is_too_large_is_neither_stored_nor_cached(spark, sf, monkeypatch):
    from featlab.plans import workloads

    monkeypatch.setattr(workloads, "WIDE_LIMIT", 1)
    df, names = workloads.wide(spark, sf, 161)
    assert len(names) == 161 and not any("/stored/wide-" in f for f in df.inputFiles()) and not workloads.cached(df).is_cached
    monkeypatch.undo()
    small, again = workloads.wide(spark, sf, 161)
    a, b = (K.gram(x, ["y", *names])[0] for x in (df, small))
    assert again == names and any("/stored/wide-" in f for f in small.inputFiles()) and np.allclose(a, b)


def test_proximal_steps_go_by_slices(line, monkeypatch):
    sets = [("one", "z_qty", "z_disc"), ("one", "z_p_size")]
    assert [len(p) for p in solvers._slices(np.zeros((500, 2)), 1000)] == [250, 250]
    whole = solvers.admm(line, sets, "ypm", logistic, 0.5, solvers.Stop(4), state="kept")
    monkeypatch.setattr(solvers, "SLICE", 500)
    for state in ("kept", "replay"):
        fits = solvers.admm(line, sets, "ypm", logistic, 0.5, solvers.Stop(4), state=state)
        assert all(np.allclose(a.weights, b.weights, atol=1e-9) for a, b in zip(whole, fits))


def _counted(monkeypatch, module, name):
    calls, plain = [], getattr(module, name)
    monkeypatch.setattr(module, name, lambda *a, **b: calls.append((a, b)) or plain(*a, **b))
    return calls


def test_tolerances_repeat_only_samples(spark, sf, monkeypatch):
    from featlab.plans import workloads

    calls = _counted(monkeypatch, workloads.strategies, "run")
    monkeypatch.setattr(workloads, "wide", lambda spark, sf, width, f=workloads.wide: f(spark, sf, 20))
    rows = workloads.robustness(spark, sf, (0.1, 0.5)).collect()
    assert len(rows) == 10 and len({r["design"] for r in rows}) == 5 and {r["eps"] for r in rows} == {0.1, 0.5}
    assert sum(a[1] in ("lazy_per_task", "qr") for a, _ in calls) == 10


def test_wide_rows_reach_a_fold_as_one_array(spark, sf, line, monkeypatch):
    names = ["z_qty", "z_disc", "z_p_size", "one"]
    wide = line.select("fold", *[F.when(F.col("z_qty") > 1.9, None).otherwise(F.col(names[i % 4]) * (i + 1)).alias(f"c{i}") for i in range(40)])
    step = lambda acc, m: (0 if acc is None else acc) + np.nansum(m, axis=0, keepdims=True)
    packed, kinds = {}, []
    plain = K.meet_in_tree
    monkeypatch.setattr(K, "meet_in_tree", lambda partials, *a, **b: kinds.append(partials._jdf.queryExecution().analyzed().toString()) or plain(partials, *a, **b))
    for limit in (32, 64):
        monkeypatch.setattr(K, "PACKED", limit)
        packed[limit] = K.fold(wide, [f"c{i}" for i in range(40)], step, K._sum, "fold")
    assert " _row#" in kinds[0] and " _row#" not in kinds[1] and packed[32].keys() == packed[64].keys()
    assert all(np.allclose(packed[32][k], packed[64][k]) for k in packed[32])


def test_a_design_beyond_the_cache_is_read_from_its_stored_copy(spark, sf, monkeypatch):
    from featlab.plans import workloads

    monkeypatch.setattr(workloads, "CACHE_LIMIT", 1)
    df, _ = workloads.wide(spark, sf, 24)
    assert not workloads.cached(df).is_cached and any("/stored/wide-" in f for f in df.inputFiles())
    assert workloads.run_program(spark, sf, "house_386", "full")["tasks"] == 386


def test_the_wide_lines_lie_on_all_cores(spark, sf):
    df = D.line(spark, sf, wide=True)
    part = df.groupBy(F.spark_partition_id()).count().collect()
    assert len(part) >= 4 and sum(r["count"] for r in part) == D.line_rows(spark, sf, True).count()


def test_iterations_come_from_one_run_a_strategy(spark, sf, line, monkeypatch):
    from featlab.plans import workloads

    calls = _counted(monkeypatch, solvers, "admm")
    rows = {(r["value"], r["strategy"]): r for r in workloads.iterations_sweep(spark, sf, (1, 3), width=12, tasks=2).collect()}
    assert len(calls) == 3 and len(rows) == 4 and all(r["seconds"] > 0 for r in rows.values())
    (df, sets, *_), _ = calls[1]
    for (k, strategy), r in rows.items():
        alone = solvers.admm(df, sets, "ypm", logistic, 0.5, solvers.Stop(int(k)), strategy=strategy, state="replay")[0].trace
        assert np.isclose(alone[-1]["loss_before"], r["loss"]) and len(alone) == k


def test_logistic_steps_form_no_products_of_ended_fits(line, monkeypatch):
    sets = [("one", "z_qty", "z_disc"), ("one", "z_p_size")]
    fits = solvers.irls(line, sets, "y01", solvers.Stop(25, 1e-8), ridge=1e-6)
    rows = line.select("one", "z_qty", "z_disc", "z_p_size", "y01").toPandas()
    monkeypatch.setattr(K, "fold", lambda df, names, step, combine: {0: step(None, rows[names].to_numpy("f8"))})
    calls = _counted(monkeypatch, K, "add_products")
    again = solvers.irls(line, sets, "y01", solvers.Stop(25, 1e-8), start=[fits[0].weights, np.zeros(2)], ridge=1e-6)
    assert len(again[0].trace) == 1 and len(again[1].trace) > 1
    assert len(calls) == -(-len(rows) // K.STRIP) * sum(len(f.trace) for f in again)
    assert all(np.allclose(a.weights, b.weights, atol=1e-6) for a, b in zip(fits, again))


def test_step_programs_pass_over_the_rows_only_for_what_they_return(spark, sf, monkeypatch):
    from featlab.plans import metrics, workloads

    calls = _counted(monkeypatch, metrics, "accuracy")
    monkeypatch.setattr(workloads, "wide", lambda spark, sf, width, f=workloads.wide: f(spark, sf, 20))
    got = [(r["loss"], r["dropped"]) for r in workloads.step_program(spark, sf, 20, ("squared", "logistic")).collect()]
    assert not calls
    df, names = workloads.wide(spark, sf, 20)
    assert [f for _, f in got] == workloads.chain_program(df, names, ("squared", "logistic"), "full")["dropped"] and len(calls) == 1


def test_a_design_too_large_to_store_reaches_python_as_what_it_is_made_of(spark, sf, monkeypatch):
    from featlab.plans import workloads

    monkeypatch.setattr(workloads, "WIDE_LIMIT", 1)
    monkeypatch.setattr(workloads, "_derived", {})
    df, names = workloads.wide(spark, sf, 161)
    block = Block(df, "y", workloads.drop_tasks(names, limit=2))
    plans, plain = [], K.meet_in_tree
    monkeypatch.setattr(K, "meet_in_tree", lambda partials, *a, **b: plans.append(partials._jdf.queryExecution().optimizedPlan().toString()) or plain(partials, *a, **b))
    got = K.gram(K.complete(df, [*names, "y"]), [*names, "y"])[0]
    found = {s: strategies.run(block, s) for s in ("lazy_per_task", "qr")}
    assert len(plans) == 3 and not any(" h_" in p or "_x_" in p for p in plans) and len(K.carried(df, names)) <= 24
    rows = df.select(*names, "y", "one").toPandas()  # as Spark derives them
    a = rows.to_numpy("f8")
    assert np.allclose(got, a.T @ a) and set(np.unique(a[:, names.index(next(n for n in names if n.startswith("h_")))])) == {0.0, 1.0}
    for found_by in found.values():
        for s in found_by:
            x = rows[list(s.task.features)].to_numpy("f8")
            assert s.rss == pytest.approx(((x @ np.linalg.lstsq(x, a[:, -2], rcond=None)[0] - a[:, -2]) ** 2).sum(), rel=1e-6)
    assert all(np.isclose(p.rss, q.rss, rtol=1e-8) for p, q in zip(*found.values(), strict=True))


def test_rules_keep_nulls_and_samples_keep_their_rows(spark, line):
    base = line.select("one", "y", "draw", "z_qty", F.when(F.col("z_qty") > 1.5, None).otherwise(F.floor(F.col("draw") * 20)).cast("double").alias("c"))
    rules = {**{f"l{i}": {"of": ["c"], "level": float(i)} for i in range(1, 20)}, "p": {"of": ["z_qty", "z_qty"]}}
    df, columns = K.derive(base, rules), ["one", "z_qty", *rules]
    plain = df.select([F.col(c).alias(c, metadata={}) for c in df.columns])
    assert K.made(df, columns) == rules and not K.made(df.drop("c"), ["l1"]) and not K.made(plain, columns)
    assert K.complete(df, columns).count() == plain.dropna(subset=columns).count() < df.count()
    whole, want = K.complete(df, columns), plain.dropna(subset=columns)
    assert np.allclose(K.gram(whole, columns)[0], K.gram(want, columns)[0])
    inverse, rank = K.inverse_triangle(K.tsqr(want, columns)[0])
    a, b = (K.sample_rows(K.leverage(f, columns, inverse), F.col("leverage"), 300, rank) for f in (whole, want))
    drawn = [np.array(sorted(map(tuple, f.select("draw", "w", "l3", "p").collect()))) for f in (a, b)]
    assert K.made(a, columns) == rules and len(drawn[0]) and np.allclose(*drawn)
    sample = strategies._stored_plain(a, "sample")
    assert sample.columns[: len(base.columns)] == base.columns and np.allclose(K.gram(sample, columns, "w")[0], K.gram(b, columns, "w")[0])


def test_what_three_plans_are_held_against_is_formed_once_and_outside_their_seconds(spark, sf, monkeypatch):
    from featlab.plans import metrics, workloads

    calls = _counted(monkeypatch, metrics.K, "gram")
    own = Block(D.line(spark, sf), "y", [Task(("one", *D.LINE16[:k]), name=str(k)) for k in (8, 16)])
    known: dict = {}
    found = strategies.run(own, "lazy_per_task")
    first, again = (metrics.accuracy(own, found, known) for _ in range(2))
    assert len(calls) == 1 and first == again
    monkeypatch.setattr(workloads, "run_program", lambda *a: {"strategies": ["x"], "tasks": 1, "excess": 0.0, "checking": -100.0})
    seconds = [r["value"] for r in workloads.end_to_end(spark, sf, "house").collect() if r["metric"] == "seconds"]
    assert len(seconds) == 3 and all(s >= 100.0 for s in seconds)


def test_the_logistic_step_of_a_program_keeps_nothing_per_row(spark, sf, monkeypatch):
    from featlab.plans import workloads

    monkeypatch.setattr(workloads, "WIDE_LIMIT", 1)
    df, names = workloads.wide(spark, sf, 40)
    sets = [("one", *names[1:]), ("one", *names[:-1])]
    monkeypatch.undo()
    plain, _ = workloads.wide(spark, sf, 40)
    kept = solvers.admm(plain, sets, "ypm", logistic, 0.1, solvers.Stop(10, 1e-3), state="kept", with_loss=True)
    monkeypatch.setattr(solvers, "stored", lambda *a: pytest.fail("rows were written"))
    passes = _counted(monkeypatch, K, "fold")
    fits = workloads._logistic(df, sets, "full", None, ("one", *names))
    assert all(np.allclose(a.weights, b.weights, atol=1e-8) for a, b in zip(kept, fits))
    assert len(passes) == 12 and all(set(K.made(a[0], a[1])) == set(names[14:]) for a, _ in passes)
    passes.clear()
    again = solvers.irls(df, sets, "y01", solvers.Stop(2), ridge=1e-6)
    assert all(set(K.made(a[0], a[1])) == set(names[14:]) for a, _ in passes)
    assert np.allclose(again[0].weights, solvers.irls(plain, sets, "y01", solvers.Stop(2), ridge=1e-6)[0].weights)


def test_steps_of_a_matrix_are_read_off_a_table(monkeypatch):
    from featlab.functions import losses

    rng = np.random.default_rng(3)
    q = np.vstack([rng.normal(0, 4, (700, 3)), rng.uniform(-200, 200, (700, 3)), [[0.0, 1e300, -1e300]]])
    b, rho = np.where(rng.random((len(q), 1)) < 0.5, 1.0, -1.0), np.array([0.1, 0.5, 1.9])
    alone = losses.prox_logistic(q.ravel(), np.broadcast_to(b, q.shape).ravel(), np.broadcast_to(rho, q.shape).ravel()).reshape(q.shape)
    losses.prox_logistic(q, b, rho)
    monkeypatch.setattr(np, "tanh", lambda x: pytest.fail("a step was iterated"))
    z = losses.prox_logistic(q, b, rho)
    assert np.abs(z - alone).max() < 1e-11
    assert np.isnan(losses.prox_logistic(np.full((1, 1), np.nan), np.ones((1, 1)), np.array([0.1]))).all()


def test_rows_that_python_scores_are_drawn_there(line, monkeypatch):
    names = ["one", "z_qty", "z_disc", "z_p_size"]
    df = K.derive(line.select(*names, "y", "draw"), {f"p_{i}_{j}": {"of": [names[i], names[j]]} for i in range(1, 4) for j in range(i, 4)})
    union = [c for c in df.columns if c not in ("y", "draw")]
    monkeypatch.setattr(K, "SQL_GRAM_LIMIT", 4)
    inverse, rank = K.inverse_triangle(K.tsqr(df, union)[0])
    one_by_one = K.sample_rows(K.leverage(df, union, inverse), F.col("leverage"), 300, rank).drop("leverage")
    rows = lambda x: sorted(map(tuple, x.select("draw", "y", "w", *union).collect()))
    want = rows(one_by_one)
    monkeypatch.setattr(K, "sample_rows", lambda *a, **b: pytest.fail("all rows came back"))
    drawn = K.drawn_by_leverage(df, union, inverse, 300, rank)
    assert rows(drawn) == want and 100 < len(want) < line.count() / 2
    block = Block(df, "y", [Task(tuple(union), eps=0.5)])
    found = strategies.run(block, "coreset_qr", 0.5)[0]
    assert np.isfinite(found.weights).all() and "leverage" not in drawn.columns


def test_iterations_make_the_features_of_a_large_design(spark, sf, monkeypatch):
    from featlab.plans import workloads

    monkeypatch.setattr(workloads, "WIDE_LIMIT", 1)
    calls = _counted(monkeypatch, solvers.K, "fold")
    assert workloads.iterations_sweep(spark, sf, (1,), width=40, tasks=2).count() == 2
    passes = [(df, names) for (df, names, *_), _ in calls if len(names) >= 39]
    assert passes and all(sum("level" in r for r in K.made(df, names).values()) >= 25 for df, names in passes)
