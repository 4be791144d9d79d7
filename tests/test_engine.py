"""Tree engine: the worked example, invariants, variants that must agree, restart, ensembles, surfaces."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from grove.functions import sqlsurface
from grove.functions.fingerprints import collisions, fingerprint, fingerprint_of
from grove.functions.moments import gain
from grove.functions.sampling import in_sample, poisson_weight, split_of
from grove.operators import features as X
from grove.operators import local, metrics
from grove.operators.evaluate import error_curve, gain_regret, holdout
from grove.operators.predict import classify, score
from grove.operators.quantize import bin_by_halving, bin_of, equidepth_cuts, prepare, rank_error
from grove.operators.route import leaf_regions
from grove.operators.scanpass import node_stats
from grove.operators.splits import best_splits, scored, search
from grove.plans import baselines, checkpoint, coordinator, costmodel, ensemble, monitor
from grove.plans.model import LEAF, SPLIT, TODO_LOCAL, TODO_SCAN, Model, Node
from grove.plans.queues import Queues, classify as classify_node
from grove.plans.schema import PRESET_EXAMPLE, AttributeSpec, GrowParams, TrainSpec, infer_spec
from grove.sources import tables

SF = "/root/testdata/sf0.01"
BASE = GrowParams(max_depth=3, buckets=32, cuts="exact", local_finish=False)


@pytest.fixture(scope="module")
def labelled(spark):
    return X.document_quality(spark, SF).cache()


@pytest.fixture(scope="module")
def prepared(labelled):
    p = prepare(labelled, X.DOC_SPEC, BASE)
    p.binned = p.binned.cache()
    return p


@pytest.fixture(scope="module")
def model(prepared):
    return coordinator.fit_tree(prepared)


def key(m: Model, tree: int = 1, cuts: bool = True) -> set:
    return {(i, n.n, n.name, n.cut if cuts else None, tuple(n.left_codes or ()), round(n.prediction, 9)) for i, n in m.tree(tree).items()}


def test_worked_example(spark):
    frame = X.worked_example(spark)
    m = coordinator.fit_tree(prepare(frame, X.EXAMPLE_SPEC, PRESET_EXAMPLE))
    scans = [e["nodes"] for e in m.log if e["kind"] == "scan"]
    finishes = [e["nodes"] for e in m.log if e["kind"] == "local"]
    assert scans == [[(1, 1)], [(1, 3)], [(1, 6), (1, 7)], [(1, 15)]] and finishes == [[(1, 12), (1, 13), (1, 14)]]
    gains = {i: round(n.gain, 4) for i, n in m.tree(1).items() if n.gain is not None}
    assert gains == {1: 66667.24, 3: 10671.1111, 6: 278.672, 7: 426.8444, 12: 5.5, 13: 5.7391, 14: 3.7333, 15: 30.0}
    assert sum(n.state == LEAF for n in m.nodes.values()) == 9
    assert key(m) == key(baselines.local_exact_tree(frame.toPandas(), X.EXAMPLE_SPEC, PRESET_EXAMPLE))


VARIANTS = [dict(frontier_cap=1), dict(frontier_cap=4, max_jobs=1), dict(route_style="walk"), dict(route_style="step"), dict(route_style="case"), dict(prewarm=1), dict(prewarm=2, frontier_cap=2), dict(data_policy="stored_node", frontier_cap=1), dict(data_policy="stored_node", local_finish=True, local_rows=100), dict(stats_variant="union"), dict(stats_variant="grouping_sets"), dict(stats_variant="arrow"), dict(data_policy="stored_node"), dict(order="depth_first"), dict(local_finish=True, local_rows=100), dict(local_finish=True, local_rows=10_000)]


@pytest.mark.parametrize("change", VARIANTS, ids=str)
def test_variants_give_the_same_tree(prepared, model, change):
    assert key(coordinator.fit_tree(prepared, BASE.with_(**change))) == key(model)


def test_moments_add_up_and_gains_telescope(spark, labelled, model):
    t = model.tree(1)
    for i, n in t.items():
        if n.state == SPLIT:
            assert t[2 * i].n + t[2 * i + 1].n == n.n
            assert math.isclose(t[2 * i].n * t[2 * i].prediction + t[2 * i + 1].n * t[2 * i + 1].prediction, n.n * n.prediction, rel_tol=1e-9)
            assert n.gain > 0
    s = score(labelled, model)
    left = metrics.net_loss(s, "score", "y").first()["loss"]
    root = baselines.constant(labelled, "y").first()["sse"]
    assert math.isclose(left + sum(n.gain for n in t.values() if n.gain), root, rel_tol=1e-6)
    regions = {r["leaf"]: r["n"] for r in leaf_regions(labelled, model).collect()}
    assert regions == {i: n.n for i, n in t.items() if n.state == LEAF}


def test_strictly_less_and_nulls_go_right(spark):
    frame = spark.createDataFrame([(i, x, int(x is not None and x < 2)) for i, x in enumerate([1.0, 1.0, 2.0, 2.0, 3.0, None] * 4)], "record_id long, x double, y int")
    spec = TrainSpec("record_id", "y", (AttributeSpec("x"),), "binary")
    m = coordinator.fit_tree(prepare(frame, spec, BASE.with_(max_depth=1)))
    root = m.tree(1)[1]
    assert (root.cut, m.tree(1)[2].n, m.tree(1)[3].n) == (2.0, 8, 16)
    assert {r["score"] for r in score(frame.where("x is null"), m).collect()} == {0.0}


def test_degenerate_inputs(spark):
    spec = TrainSpec("record_id", "y", (AttributeSpec("x"), AttributeSpec("c", "unordered")), "regression")
    rows = lambda data: spark.createDataFrame(data, "record_id long, x double, c string, y long")
    for data in ([(1, 1.0, "a", 5)], [(i, 1.0, "a", i) for i in range(30)], [(i, float(i), "b", 7) for i in range(30)], [(i, None, None, i) for i in range(30)]):
        m = coordinator.fit_tree(prepare(rows(data), spec, BASE))
        assert len(m.nodes) == 1 and m.tree(1)[1].state == LEAF
    tie = spark.createDataFrame([(i, float(i % 2), float(i % 2), i % 2) for i in range(40)], "record_id long, a double, b double, y int")
    m = coordinator.fit_tree(prepare(tie, TrainSpec("record_id", "y", (AttributeSpec("a"), AttributeSpec("b")), "binary"), BASE))
    assert m.tree(1)[1].name == "a"


def test_unseen_values_go_right(spark):
    spec = TrainSpec("record_id", "y", (AttributeSpec("c", "unordered"),), "binary")
    frame = spark.createDataFrame([(i, "ab"[i % 2], i % 2) for i in range(40)], "record_id long, c string, y int")
    m = coordinator.fit_tree(prepare(frame, spec, BASE))
    new = spark.createDataFrame([(1, "zz", 0), (2, None, 0)], "record_id long, c string, y int")
    for style in ("case", "arrow"):
        assert {r["score"] for r in score(new, m, style).collect()} == {m.tree(1)[3].prediction}


def test_thresholds():
    p = GrowParams(min_records=10, local_rows=25, max_depth=9)
    assert [classify_node(n, 1, p) for n in (9, 10, 25, 26)] == [LEAF, TODO_LOCAL, TODO_LOCAL, TODO_SCAN]
    strict = p.with_(stop_inclusive=True, local_inclusive=False)
    assert [classify_node(n, 1, strict) for n in (10, 11, 24, 25)] == [LEAF, TODO_LOCAL, TODO_LOCAL, TODO_SCAN]
    assert classify_node(99, 9, p) == LEAF and classify_node(99, 1, p, pure=True) == LEAF
    assert classify_node(12, 0, p.with_(root_always_scans=True), root=True) == TODO_SCAN


def test_cuts(spark, labelled):
    exact = equidepth_cuts(labelled, ["n_chars", "n_lines"], 8, "exact")
    for name, cuts in exact.items():
        values = sorted(r[0] for r in labelled.select(name).collect())
        want = sorted({next(v for v in sorted(set(values)) if sum(x < v for x in values) >= math.ceil(j * len(values) / 8)) for j in range(1, 8) if any(sum(x < v for x in values) >= math.ceil(j * len(values) / 8) for v in set(values))} - {values[0]})
        assert cuts == want
    approx = equidepth_cuts(labelled, ["n_chars"], 8)["n_chars"]
    assert len(approx) == 7 and rank_error(labelled, "n_chars", approx) < 0.02
    assert equidepth_cuts(spark.range(5).selectExpr("cast(id as double) x"), ["x"], 8)["x"] == [1.0, 2.0, 3.0, 4.0]
    got = spark.createDataFrame([(x,) for x in (0.0, 1.0, 1.5, 9.0, None)], "x double").select(bin_of(F.col("x"), [1.0, 2.0, 3.0]).alias("b")).collect()
    assert [r["b"] for r in got] == [0, 1, 1, 3, 3]
    assert 0 <= gain_regret(labelled, "n_chars", "y", approx) < 1


def test_prefix_equals_power_set(spark):
    rng = np.random.default_rng(3)
    for _ in range(3):
        stats = spark.createDataFrame([(1, 1, 0, c, int(rng.integers(1, 9)), int(rng.integers(0, 50)), 0) for c in range(7)], "tree_id int, node_id long, attr int, bin int, n long, s long, q long")
        best = scored(stats, ["unordered"]).agg(F.max("gain")).first()[0]
        power = baselines.best_subset(stats.select(F.col("bin").alias("code"), "n", "s")).agg(F.max("gain")).first()[0]
        assert best == pytest.approx(power)


def test_exact_cuts_of_local_finish(spark):
    frame = spark.range(60).selectExpr("id record_id", "cast(id * 7 % 60 as double) x", "cast(id * 7 % 60 < 17 as int) y")
    spec = TrainSpec("record_id", "y", (AttributeSpec("x"),), "binary")
    p = GrowParams(buckets=4, max_depth=2, local_finish=True, local_cuts="exact")
    m = coordinator.fit_tree(prepare(frame, spec, p))
    assert m.tree(1)[1].cut == 17.0 and m.tree(1)[1].cut_bin is None
    coarse = coordinator.fit_tree(prepare(frame, spec, p.with_(local_cuts="binned", max_depth=1)))
    assert coarse.tree(1)[1].cut in (14.0, 15.0)  # the nearest quarter


def test_restart_and_retry(spark, prepared, model, tmp_path):
    p = BASE.with_(checkpoint_dir=str(tmp_path / "a"))
    for stop in (1, 2):
        g = coordinator.Grower(prepared, p.with_(checkpoint_dir=str(tmp_path / f"s{stop}")))
        g.start([1])
        g.run(stop_after=stop)
        done = checkpoint.committed(spark, str(tmp_path / f"s{stop}"))
        assert done == list(range(1, stop + 1))
        assert key(coordinator.resume(prepared, p.with_(checkpoint_dir=str(tmp_path / f"s{stop}")))) == key(model)
    g = coordinator.Grower(prepared, BASE, fail={1: 2, 2: 1})
    g.start([1])
    assert key(g.run()) == key(model)
    with pytest.raises(RuntimeError):
        g = coordinator.Grower(prepared, BASE, fail={1: 3})
        g.start([1])
        g.run()


def test_queue_order():
    q = Queues()
    for i in (2, 3, 4):
        q.put(Node(1, i, 50, 0.0, TODO_SCAN))
    q.put(Node(1, 5, 5, 0.0, TODO_LOCAL))
    assert [n.node_id for n in q.take(2)] == [2, 3] and len(q) == 2 and [n.node_id for n in q.take_local()] == [5]
    deep = Queues("depth_first")
    for i in (2, 3):
        deep.put(Node(1, i, 50, 0.0, TODO_SCAN))
    assert [n.node_id for n in deep.take(9)] == [3]


def test_samples(spark):
    ids = spark.range(10_000)
    n = {t: ids.where(in_sample(F.col("id"), F.lit(t), 0.5)).count() for t in (1, 2, 3)}
    assert all(abs(v - 5000) < 5 * 50 for v in n.values())
    both = ids.where(in_sample(F.col("id"), F.lit(1), 0.5) & in_sample(F.col("id"), F.lit(2), 0.5)).count()
    assert abs(both - 2500) < 5 * 44
    w = ids.select(poisson_weight(F.col("id"), F.lit(1)).alias("w")).agg(F.avg("w"), F.var_pop("w")).first()
    assert abs(w[0] - 1) < 0.05 and abs(w[1] - 1) < 0.1
    assert ids.where(split_of(F.col("id")) == "train").count() == pytest.approx(9000, abs=150)


def test_boosting(spark, labelled):
    rows = holdout(labelled)
    p = prepare(rows.withColumn("held", F.col("split") == "valid"), X.DOC_SPEC, BASE, keep=("held",))
    deep = ensemble.boost(p, 4, 3, BASE, valid="held")
    flat = ensemble.boost(p, 4, 1, BASE, valid="held")
    for m in (deep, flat):
        errors = [e["train_sse"] for e in m.log if "trees" in e]
        assert all(a > b for a, b in zip(errors, errors[1:]))
    last = lambda m: [e["train_sse"] for e in m.log if "trees" in e][-1]
    assert last(deep) < last(flat)
    curve = {(r["n_trees"], r["split"]): r["sse"] for r in error_curve(deep, rows).collect()}
    for e in (e for e in deep.log if "trees" in e):
        assert curve[e["trees"], "train"] == pytest.approx(e["train_sse"], rel=1e-6)
    again = ensemble.boost(p, 2, 2, BASE.with_(residual="recompute"))
    kept = ensemble.boost(p, 2, 2, BASE.with_(residual="stored", refresh=1))
    assert key(again, 2) == key(kept, 2)
    assert ensemble.StopRule(2).stop([5, 4, 3, 3, 3]) and not ensemble.StopRule(2).stop([5, 4, 3])
    plain = [e["train_sse"] for e in ensemble.boost(p, 3, 2, BASE.with_(fraction=0.5), stop=ensemble.StopRule(9)).log if "trees" in e]
    assert plain[-1] < plain[0]


def test_bagging(spark, labelled, prepared, model):
    one = ensemble.bag(prepared, 1, 1.0, BASE)
    assert key(one) == key(model)
    many = ensemble.bag(prepared, 3, 0.5, BASE)
    assert many.trees == [1, 2, 3] and len({many.tree(t)[1].n for t in many.trees}) > 1
    assert max(len({t for t, _ in e["nodes"]}) for e in many.log) == 3
    each = [score(labelled, Model(many.spec, {k: n for k, n in many.nodes.items() if k[0] == t}, values=many.values), name=f"s{t}").select("record_id", f"s{t}") for t in many.trees]
    joined = score(labelled, many).select("record_id", "score")
    for e in each:
        joined = joined.join(e, "record_id")
    assert joined.where("abs(score - (s1 + s2 + s3) / 3) > 1e-9").count() == 0
    drawn = ensemble.bag(prepared, 2, 1.0, BASE.with_(replacement=True))
    assert drawn.trees == [1, 2]
    assert ensemble.forest(prepared, 2, 1.0, 0.3, BASE).trees == [1, 2]


def test_scores_agree(spark, labelled, model):
    a = score(labelled, model).select("record_id", "score")
    for other in (score(labelled, model, "arrow", name="other"), score(labelled, model, member="fp", name="other")):
        assert a.join(other.select("record_id", "other"), "record_id").where("abs(score - other) > 1e-12").count() == 0
    sqlsurface.register(spark, model, "t")
    args = ", ".join(a.name for a in X.DOC_SPEC.attributes)
    assert score(labelled, model).where(F.expr(f"abs(score - score_t({args})) > 1e-12")).count() == 0
    c = classify(labelled, model)
    assert c.where("(score >= 0.5) <> (predicted = 1)").count() == 0
    assert metrics.pr_auc(metrics.pr_curve(c, "score", "y")) > 0.95


def test_saved_models(spark, model, tmp_path):
    model.save(spark, str(tmp_path / "m"))
    loaded = Model.load(spark, str(tmp_path / "m"))
    assert key(loaded) == key(model) and key(Model.from_json(model.to_json())) == key(model)
    assert sum(r[4] for r in model.rules()) == model.tree(1)[1].n
    monitor.publish(spark, model, "m", str(tmp_path / "p"))
    assert monitor.snapshot(spark, str(tmp_path / "p")).first()["passes"] == len(model.log)


def test_gain_forms(spark):
    rows = spark.createDataFrame([(10, 4.0, 3, 1.0), (10, 4.0, 0, 0.0), (10, 4.0, 10, 4.0)], "n long, s double, ln long, ls double")
    got = [r[0] for r in rows.select(gain(*[F.col(c) for c in ("n", "s", "ln", "ls")])).collect()]
    assert got[0] == pytest.approx(1 / 3 + 9 / 7 - 1.6) and got[1] is None and got[2] is None


def test_pass_counts():
    assert [costmodel.passes(h, 4) for h in range(1, 11)] == [1, 2, 3, 5, 9, 17, 33, 65, 129, 257]
    assert [costmodel.passes(h) for h in range(1, 4)] == [1, 2, 3] and costmodel.passes(5, 1) == 31
    assert costmodel.local_depth(314_000_000, 10_000_000) == 5 and costmodel.passes(10, 4, 5) == 9


def test_passes_of_a_run(prepared):
    m = coordinator.fit_tree(prepared, BASE.with_(frontier_cap=1))
    splits = sum(n.state == SPLIT for n in m.nodes.values())
    assert sum(e["kind"] == "scan" for e in m.log) >= splits
    assert all(len(e["nodes"]) == 1 for e in m.log)


def test_sampled_baseline(spark, labelled):
    r = baselines.sampled_local(labelled, X.DOC_SPEC, 0.5, range(1, 3), 2).collect()
    assert [x["depth"] for x in r] == [1, 2] and r[1]["sse"] <= r[0]["sse"] and all(x["peak_mb"] > 0 for x in r)


def test_library_reference(labelled, model):
    s = baselines.mllib_reference(labelled, X.DOC_SPEC, 3)
    theirs = metrics.net_loss(s, "prediction", "y").first()["loss"]
    ours = metrics.net_loss(score(labelled, model), "score", "y").first()["loss"]
    assert ours < 1.5 * theirs + 2


def test_sources(spark, tmp_path):
    tables.register(spark)
    rows = spark.read.format("grove_synth").option("rows", 1000).load()
    assert rows.count() == 1000 and infer_spec(rows, "record_id", "y", "binary").kinds == ["ordered", "ordered", "unordered", "unordered"]
    rows.write.json(str(tmp_path / "j"))
    assert tables.read(spark, str(tmp_path / "j"), "json", "record_id long, y int").where("y = 1").count() == rows.where("y = 1").count()


def test_plan_shuffles_statistics_only(spark, prepared):
    rows = prepared.binned.withColumns({"tree_id": F.lit(1), "node_id": F.lit(1).cast("long")})
    plan = node_stats(rows, 9, binary=True)._jdf.queryExecution().executedPlan().toString()
    before = plan.index("Exchange")
    assert plan.index("HashAggregate", before) > before and "functions=[partial_count(1)" in plan[before:]


def regression(spark, data, **changes):
    frame = spark.createDataFrame(data, "record_id long, x double, y double")
    p = GrowParams(buckets=64, cuts="exact", max_depth=4, min_records=1, local_finish=False).with_(**changes)
    return coordinator.fit_tree(prepare(frame, TrainSpec("record_id", "y", (AttributeSpec("x"),)), p))


@pytest.mark.parametrize("change", [{}, {"local_finish": True}, {"stats_variant": "arrow"}, {"prewarm": 1}, {"data_policy": "stored_node"}], ids=str)
def test_a_small_spread_on_a_large_mean(spark, change):
    for offset in (0.0, 1e6, 1e9):
        m = regression(spark, [(i, float(i), offset + i) for i in range(8)], **change)
        assert len(m.nodes) == 15 and sorted(n.prediction - offset for n in m.nodes.values() if n.state == LEAF) == list(range(8)), offset


@pytest.mark.parametrize("change", [{}, {"local_finish": True}, {"stats_variant": "arrow"}, {"prewarm": 1}, {"data_policy": "stored_node"}], ids=str)
def test_missing_targets_and_attributes(spark, change):
    data = [(i, float(i % 10), float(i % 10 >= 5)) for i in range(40)]
    odd = [(100 + i, float(i % 10), None) for i in range(40)] + [(200 + i, float(i % 10), float("nan")) for i in range(5)]
    clean = regression(spark, data, **change)
    assert key(clean) == key(regression(spark, data + odd, **change))
    assert clean.tree(1)[1].n == 40 and clean.tree(1)[1].cut == 5.0
    hollow = regression(spark, [(i, float("nan") if i % 4 == 0 else float(i % 10), y) for i, x, y in data], **change)
    root = hollow.tree(1)[1]
    assert root.n == 40 and root.cut == 5.0 and hollow.tree(1)[2].n == sum(i % 4 != 0 and x < 5 for i, x, _ in data)
    frame = spark.createDataFrame([(1, float("nan"), 0.0), (2, None, 0.0)], "record_id long, x double, y double")
    assert {r["score"] for s in ("case", "arrow") for r in score(frame, hollow, s).collect()} == {next(n.prediction for i, n in sorted(hollow.tree(1).items()) if n.state == LEAF and i & (i + 1) == 0)}


def test_sums_beyond_longs(spark):
    top = 9_000_000_000_000_000_000
    frame = spark.createDataFrame([(i, float(i), top - (i >= 5)) for i in range(10)], "record_id long, x double, y long")
    m = coordinator.fit_tree(prepare(frame, TrainSpec("record_id", "y", (AttributeSpec("x"),)), BASE.with_(min_records=1, max_depth=1)))
    assert m.tree(1)[1].prediction == pytest.approx(top)
    exact = frame.selectExpr("record_id", "x", "cast(y as decimal(25,3)) y")
    assert coordinator.fit_tree(prepare(exact, TrainSpec("record_id", "y", (AttributeSpec("x"),)), BASE.with_(min_records=1, max_depth=1))).tree(1)[1].n == 10


def test_search_on_the_driver_equals_windows(spark, prepared):
    rows = prepared.binned.withColumns({"tree_id": F.lit(1), "node_id": (F.col("record_id") % 3).cast("long")})
    for impurity in ("variance", "gini", "entropy"):
        stats = node_stats(rows, 9, "explode", "int", binary=True, squares=False, ranges=True).cache()
        near = {r["node_id"]: r for r in search(stats.toArrow(), prepared.spec.kinds, impurity)}
        far = {r["node_id"]: r for r in best_splits(stats, prepared.spec.kinds, impurity).collect()}
        assert set(near) == set(far) == {0, 1, 2}
        for i, a in near.items():
            b = far[i]
            assert all(a[c] == b[c] for c in ("attr", "bin", "l_n", "l_s", "n", "s", "l_lo", "l_hi", "r_lo", "r_hi")) and a["gain"] == pytest.approx(b["gain"]) and a["left_codes"] == list(b["left_codes"])


def test_statistics_by_flat_index_are_exact(spark):
    rng = np.random.default_rng(4)
    data = [(1, int(rng.integers(1, 4)), int(rng.integers(-(1 << 40), 1 << 40)), int(rng.integers(-1, 5)), int(rng.integers(0, 1 << 62))) for _ in range(2000)]
    rows = spark.createDataFrame(data, "tree_id int, node_id long, y long, b0 int, b1 long").repartition(3)
    a, b = ({tuple(r) for r in node_stats(rows, 2, v, "bigint", squares=False, ranges=True).selectExpr("node_id", "attr", "bin", "n", "cast(s as long) s", "lo", "hi").collect()} for v in ("arrow", "explode"))
    assert a == b


def test_stored_nodes_honour_every_parameter(prepared):
    p = BASE.with_(fraction=0.5, frontier_cap=1, attr_fraction=0.6, min_records=2)
    for change in ({}, {"replacement": True, "fraction": 1.0}, {"local_finish": True, "local_rows": 60, "attr_fraction": 1.0}):
        a, b = (coordinator.fit_tree(prepared, p.with_(**change, data_policy=d)) for d in ("rescan", "stored_node"))
        assert key(a) == key(b) and len(a.nodes) > 3
        n = {i: x.n for i, x in b.tree(1).items()}
        assert all(n[2 * i] + n[2 * i + 1] == n[i] for i in n if 2 * i in n)


def test_stored_nodes_go_on_after_a_crash(spark, prepared, model, tmp_path):
    p = BASE.with_(data_policy="stored_node", frontier_cap=1, checkpoint_dir=str(tmp_path / "c"))
    g = coordinator.Grower(prepared, p)
    g.start([1])
    g.run(stop_after=2)
    assert key(coordinator.resume(prepared, p)) == key(model)


def test_failed_local_jobs_are_tried_again(prepared, model):
    p = BASE.with_(local_finish=True, local_rows=100)
    plain = coordinator.fit_tree(prepared, p)
    number = next(e["pass_id"] for e in plain.log if e["kind"] == "local")
    g = coordinator.Grower(prepared, p, fail={number: 2})
    g.start([1])
    assert key(g.run()) == key(model)
    g = coordinator.Grower(prepared, p, fail={number: 3})
    g.start([1])
    with pytest.raises(RuntimeError):
        g.run()


def test_ensembles_go_on_after_a_crash(spark, prepared, tmp_path):
    p = BASE.with_(checkpoint_dir=str(tmp_path / "bag"), frontier_cap=2, max_jobs=1)
    want = ensemble.bag(prepared, 3, 0.5, BASE)
    g = coordinator.Grower(prepared, p.with_(fraction=0.5), Model(prepared.spec, kind="bag", values=prepared.values))
    g.start([1, 2, 3])
    g.run(stop_after=2)
    again = ensemble.bag(prepared, 3, 0.5, p, resume=True)
    assert again.kind == "bag" and [key(again, t) for t in (1, 2, 3)] == [key(want, t) for t in (1, 2, 3)]
    b = BASE.with_(checkpoint_dir=str(tmp_path / "boost"), refresh=1)
    want = ensemble.boost(prepared, 3, 2, BASE)
    ensemble.boost(prepared, 2, 2, b)
    again = ensemble.boost(prepared, 3, 2, b, resume=True)
    assert [key(again, t) for t in (1, 2, 3)] == [key(want, t) for t in (1, 2, 3)]


def test_boosting_keeps_one_copy_of_the_scores(spark, prepared, monkeypatch):
    made, gone = [], []
    paths, remove = checkpoint.scratch, checkpoint.remove
    monkeypatch.setattr(checkpoint, "scratch", lambda s, name="scores": made.append(paths(s, name)) or made[-1])
    monkeypatch.setattr(checkpoint, "remove", lambda s, path: gone.append(path) or remove(s, path))
    ensemble.boost(prepared, 4, 1, BASE.with_(refresh=1))
    assert len(made) == 4 and gone == made and not any(checkpoint.exists(spark, p) for p in made)


def test_passes_set_up_ahead(prepared, model):
    m = coordinator.fit_tree(prepared, BASE.with_(prewarm=2, frontier_cap=1, max_jobs=1))
    assert key(m) == key(model) and monitor.set_up_share(m)["prepared"] == monitor.set_up_share(m)["passes"] > 2
    assert monitor.set_up_share(model)["prepared"] == 0 and monitor.set_up_share(model)["set_up_ms"] > 0
    many, plain = (ensemble.bag(prepared, 3, 0.5, BASE.with_(prewarm=w, replacement=r)) for w, r in ((1, False), (0, False)))
    assert [key(many, t) for t in (1, 2, 3)] == [key(plain, t) for t in (1, 2, 3)]


def test_live_progress_and_stop_file(spark, prepared, labelled, model, tmp_path):
    where = str(tmp_path / "live")
    p = BASE.with_(monitor_dir=where, max_jobs=1)
    assert key(coordinator.fit_tree(prepared, p)) == key(model)
    events = monitor.live(spark, where).orderBy("seq").collect()
    assert [e["what"] for e in events] == ["started", "committed"] * len(model.log) and events[0]["running"] == 1
    last = monitor.now(spark, where).first()
    assert (last["passes"], last["todo_scan"], last["todo_local"], last["nodes"]) == (len(model.log), 0, 0, len(model.nodes))
    curve = monitor.precision_recall(labelled, model).collect()
    assert max(r["recall"] for r in curve) == 1.0
    there = str(tmp_path / "boost")
    m = ensemble.boost(prepared, 2, 1, BASE.with_(monitor_dir=there))
    plot = {r["trees"]: r["train_sse"] for r in monitor.error_plot(spark, there).collect()}
    assert sorted(plot) == [0, 1, 2] and plot[2] < plot[0] and m.trees == [1, 2]
    monitor.request_stop(spark, there)
    assert ensemble.boost(prepared, 5, 1, BASE.with_(monitor_dir=there)).trees == []


def test_values_beyond_a_dictionary(spark):
    frame = spark.createDataFrame([(i, f"https://example.org/{i % 40}", float(i % 40 < 13)) for i in range(400)], "record_id long, u string, y double")
    spec = TrainSpec("record_id", "y", (AttributeSpec("u", "unordered"),))
    trees = {}
    for most in (5, 100):
        for change in ({}, {"local_finish": True}, {"stats_variant": "arrow"}, {"prewarm": 1}, {"route_style": "step"}, {"data_policy": "stored_node"}):
            p = BASE.with_(max_values=most, max_depth=2, **change)
            prep = prepare(frame, spec, p)
            assert bool(prep.hashed) == (most == 5)
            m = coordinator.fit_tree(prep, p)
            trees[most, str(change)] = [(i, n.n, n.prediction) for i, n in sorted(m.tree(1).items())]
            for style in ("case", "arrow"):
                assert score(frame, m, style).where("abs(score - y) > 1e-9").count() == 0
            again = Model.from_json(m.to_json())
            assert again.tree(1)[1].left_codes == m.tree(1)[1].left_codes
    assert len(set(map(str, trees.values()))) == 1


def test_fingerprints_are_the_same_in_python(spark):
    values = ["", "a", "日本", "x" * 100, "https://example.org/?q=1"]
    rows = spark.createDataFrame([(v,) for v in [*values, None]], "v string")
    got = {r["v"]: r["f"] for r in rows.select("v", fingerprint(F.col("v")).alias("f")).collect()}
    assert got == {v: fingerprint_of(v) for v in values} | {None: None}
    assert collisions(rows, "v").count() == 0


def test_cuts_by_ranges_and_middles(spark):
    frame = spark.createDataFrame([(float(x * x % 97) if x % 9 else None, float(x % 3)) for x in range(500)], "a double, b double")
    exact = equidepth_cuts(frame, ["a", "b"], 16, "exact")
    values = sorted(r["a"] for r in frame.where("a is not null").collect())
    want = sorted({min(v for v in set(values) if sum(x < v for x in values) >= math.ceil(j * len(values) / 16)) for j in range(1, 16)} - {values[0]})
    assert exact == {"a": want, "b": [1.0, 2.0]}
    middles = equidepth_cuts(frame, ["a", "b"], 16, "exact", cut_point="mid")
    edges = [values[0], *want, values[-1]]
    assert middles["b"] == [0.5, 1.5] and middles["a"] == [(x + y) / 2 for x, y in zip(edges, edges[1:]) if x != y]


def test_unknown_choices_are_refused():
    for bad in ({"route_style": "teleport"}, {"data_policy": "none"}, {"stats_variant": "x"}, {"residual": "both"}):
        with pytest.raises(ValueError):
            GrowParams(**bad)


def test_local_bytes_bound_local_finishes(prepared):
    m = coordinator.fit_tree(prepared, BASE.with_(local_finish=True, local_rows=10_000, local_bytes=100 * 8 * 12))
    assert all(n <= 100 for e in m.log if e["kind"] == "local" for n in [m.nodes[tuple(k)].n for k in e["nodes"]]) and any(e["kind"] == "scan" for e in m.log)


def test_in_memory_baseline_refuses_large_tables(labelled):
    with pytest.raises(ValueError):
        baselines.in_memory_tree(labelled, X.DOC_SPEC, BASE, most=10)


def test_one_tree_against_the_rest(spark):
    frame = spark.createDataFrame([(i, float(i % 30), "abc"[i % 30 // 10]) for i in range(300)], "record_id long, x double, label string").withColumn("y", F.lit(0))
    spec = TrainSpec("record_id", "y", (AttributeSpec("x"),), "binary")
    models = ensemble.one_vs_rest(prepare(frame, spec, BASE, keep=("label",)), "label", ["a", "b", "c"], BASE)
    assert ensemble.vote(frame, models).where("predicted <> label").count() == 0


def test_refreshed_counts_and_means(spark, labelled, model):
    new = ensemble.refreshed(model, ensemble.leaf_sums(labelled, model))
    for i, n in model.tree(1).items():
        assert new.tree(1)[i].n == 2 * n.n and new.tree(1)[i].prediction == pytest.approx(n.prediction)
    assert ensemble.refreshed(model, ensemble.leaf_sums(labelled.limit(0), model)).tree(1)[1].n == model.tree(1)[1].n


def test_bins_by_halving(spark):
    rng = np.random.default_rng(8)
    data = [(float(x),) for x in rng.normal(size=300)] + [(float("inf"),), (float("-inf"),), (None,), (0.5,), (-0.5,)]
    frame = spark.createDataFrame(data, "x double")
    for n in (0, 1, 2, 3, 7, 8, 31, 64):
        cuts = sorted({0.5, *rng.normal(size=max(0, n - 1)).tolist()}) if n else []
        assert frame.select(bin_of(F.col("x"), cuts).alias("a"), bin_by_halving(F.col("x"), cuts).alias("b")).where("a <> b or b is null").count() == 0
