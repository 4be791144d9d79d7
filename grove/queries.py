"""Registered queries of the tree engine.  Each runs over its whole tables; oracles.py has independent SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grove.functions.fingerprints import collisions, fingerprint
from grove.functions.moments import IMPURITIES, gain, minus, moments
from grove.functions.sampling import in_sample, split_of
from grove.functions.sqlsurface import SplitCandidates, TreePaths, register, register_gain, variance_gain
from grove.operators import features as X
from grove.operators import metrics as M
from grove.operators.evaluate import error_curve, holdout, smoothed
from grove.operators.predict import score, tree_column
from grove.operators.quantize import bin_of, dictionary, equidepth_cuts, exact_cut_table, prepare
from grove.operators.route import leaf_regions, node_column
from grove.operators.scanpass import node_stats
from grove.operators.splits import best_splits, exact_ordered, scored, topk
from grove.plans import baselines as B
from grove.plans import coordinator as C
from grove.plans import costmodel, ensemble
from grove.plans.model import Model
from grove.plans.schema import AttributeSpec, GrowParams, PRESET_EXAMPLE, PRESET_SCALING, TrainSpec
from grove.sources.tables import table
from grove.streaming import stream as S

#: Trees of the registered queries: exact cuts, so that SQL can follow them.
SMALL = GrowParams(max_depth=3, buckets=32, cuts="exact", local_finish=False)

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    QUERIES[f.__name__] = f
    return f


def r6(c, name: str):
    return F.round(c, 6).alias(name)


def quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return X.document_quality(spark, sf_dir)


def one_node(df: DataFrame) -> DataFrame:
    return df.withColumns({"tree_id": F.lit(1), "node_id": F.lit(1).cast("long")})


# -- criterion


@query
def moments_by_flag(spark, sf_dir):
    line = table(spark, sf_dir, "lineitem").withColumn("y", F.round(F.col("l_quantity") * 100).cast("long"))
    return line.groupBy("l_returnflag").agg(*[m for m in moments(F.col("y"))])


@query
def variance_identity(spark, sf_dir):
    line = table(spark, sf_dir, "lineitem").withColumn("y", F.col("l_quantity"))
    return line.groupBy("l_returnflag", "l_linestatus").agg(r6(F.var_pop("y") * F.count("y"), "by_variance"), r6(F.sum(F.col("y") * F.col("y")) - F.sum("y") * F.sum("y") / F.count("y"), "by_moments"))


@query
def gain_all_cuts_quality(spark, sf_dir):
    rows = one_node(quality(spark, sf_dir))
    out = exact_ordered(rows, ["tree_id"], "n_words", "y")
    return out.select(F.col("cut").cast("long").alias("cut"), "l_n", "l_s", minus(F.col("n"), F.col("l_n")).alias("r_n"), minus(F.col("s"), F.col("l_s")).alias("r_s"), r6(F.col("gain"), "gain"))


@query
def gini_equals_twice_variance(spark, sf_dir):
    out = exact_ordered(one_node(quality(spark, sf_dir)), ["tree_id"], "n_chars", "y")
    cells = [F.col(c) for c in ("n", "s", "l_n", "l_s")]
    return out.select("cut", r6(IMPURITIES["gini"](*cells), "gini"), r6(2 * gain(*cells), "twice_variance"))


@query
def entropy_gain(spark, sf_dir):
    out = exact_ordered(one_node(quality(spark, sf_dir)), ["tree_id"], "n_lines", "y")
    return out.select(F.col("cut"), r6(IMPURITIES["entropy"](*[F.col(c) for c in ("n", "s", "l_n", "l_s")]), "gain"))


@query
def split_guards(spark, sf_dir):
    """A side without records gives no gain; any other split of the parts by size does."""
    p = table(spark, sf_dir, "part").groupBy("p_size").agg(F.count("*").alias("n"), F.sum("p_partkey").alias("s"))
    total = p.agg(F.sum("n").alias("tn"), F.sum("s").alias("ts"))
    return p.crossJoin(F.broadcast(total)).select("p_size", gain(F.col("n"), F.col("s"), F.col("n"), F.col("s")).alias("no_right"), gain(F.col("n"), F.col("s"), F.lit(0), F.lit(0)).alias("no_left"), F.round(gain(F.col("tn"), F.col("ts"), F.col("n"), F.col("s")) / 1e3, 3).alias("gain"))


# -- cuts


@query
def cuts_exact_equidepth(spark, sf_dir):
    return exact_cut_table(table(spark, sf_dir, "lineitem"), ["l_extendedprice", "l_quantity"], 32).select("attr", F.col("j").cast("long").alias("j"), "cut")


@query
def cuts_degenerate_small_domain(spark, sf_dir):
    return exact_cut_table(table(spark, sf_dir, "lineitem"), ["l_discount"], 32).select("cut")


@query
def cuts_rank_error(spark, sf_dir):
    """Sixteenths of the records below each approximate cut, to the nearest whole one."""
    line = table(spark, sf_dir, "lineitem")
    cuts = equidepth_cuts(line, ["l_extendedprice"], 16)["l_extendedprice"]
    x = F.col("l_extendedprice")
    row = line.agg(F.count("*").alias("n"), *[F.sum(F.when(x < c, 1).otherwise(0)).alias(f"c{i}") for i, c in enumerate(cuts)])
    return row.select("n", F.posexplode(F.array(*[F.round(16 * F.col(f"c{i}") / F.col("n")) for i in range(len(cuts))])).alias("j", "sixteenths")).select((F.col("j") + 1).cast("long").alias("j"), F.col("sixteenths").cast("long").alias("sixteenths"), "n")


@query
def cuts_midpoint(spark, sf_dir):
    cuts = equidepth_cuts(table(spark, sf_dir, "orders"), ["o_totalprice"], 16, "exact", cut_point="mid")["o_totalprice"]
    return spark.createDataFrame([(j, c) for j, c in enumerate(cuts, 1)], "j long, middle double").select("j", r6(F.col("middle"), "middle"))


@query
def bin_codes(spark, sf_dir):
    line = table(spark, sf_dir, "lineitem")
    cuts = equidepth_cuts(line, ["l_extendedprice"], 16, "exact")["l_extendedprice"]
    return line.select(bin_of(F.col("l_extendedprice"), cuts).cast("long").alias("bin")).groupBy("bin").agg(F.count("*").alias("n"))


@query
def bin_range_join(spark, sf_dir):
    line = table(spark, sf_dir, "lineitem")
    cuts = exact_cut_table(line, ["l_extendedprice"], 16).select("cut")
    edges = cuts.unionAll(spark.range(1).select(F.lit(float("-inf")).alias("cut"))).select("cut", F.lead("cut").over(Window.orderBy("cut")).alias("next"), (F.row_number().over(Window.orderBy("cut")) - 1).cast("long").alias("bin"))
    # 16 rows whatever the data
    joined = line.select(F.col("l_extendedprice").alias("x")).join(F.broadcast(edges), (F.col("x") >= F.col("cut")) & (F.col("next").isNull() | (F.col("x") < F.col("next"))))
    return joined.groupBy("bin").agg(F.count("*").alias("n"))


@query
def attribute_cardinality(spark, sf_dir):
    star = X.star_clicks(spark, sf_dir)
    return star.agg(*[F.count_distinct(c).alias(c) for c in X.STAR_UNORDERED], F.count("*").alias("rows"), F.sum("y").alias("ones"))


@query
def value_dictionary(spark, sf_dir):
    return dictionary(table(spark, sf_dir, "part"), "p_type").select(F.col("code").cast("long").alias("code"), "value")


@query
def ntile_buckets(spark, sf_dir):
    c = table(spark, sf_dir, "customer")
    return c.select("c_mktsegment", "c_acctbal", F.ntile(8).over(Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")).alias("b")).groupBy("c_mktsegment", F.col("b").cast("long").alias("b")).agg(F.count("*").alias("n"), F.min("c_acctbal").alias("lo"))


# -- splits


@query
def split_exact_ordered(spark, sf_dir):
    out = exact_ordered(one_node(quality(spark, sf_dir)), ["tree_id"], "non_letter", "y")
    return out.orderBy(F.desc("gain"), "cut").limit(1).select(r6(F.col("cut"), "cut"), "l_n", "n", r6(F.col("gain"), "gain"))


@query
def split_two_values(spark, sf_dir):
    """Four records, two values: one cut."""
    rows = spark.createDataFrame([(1, 1.0, 0), (2, 1.0, 0), (3, 2.0, 1), (4, 2.0, 1)], "record_id long, x double, y int")
    return exact_ordered(one_node(rows), ["tree_id"], "x", "y").select("cut", "l_n", "l_s", "n", r6(F.col("gain"), "gain"))


@query
def split_theta_bruteforce(spark, sf_dir):
    """All cuts of part sizes by a self join: the method without sorting, for few distinct values."""
    p = table(spark, sf_dir, "part").select(F.col("p_size").alias("x"), F.round(F.col("p_retailprice") * 100).cast("long").alias("y"))
    v = p.groupBy("x").agg(F.count("*").alias("k"), F.sum("y").alias("t"))
    a, b = v.select(F.col("x").alias("cut")), v
    out = a.join(b, F.col("x") < F.col("cut")).groupBy("cut").agg(F.sum("k").alias("l_n"), F.sum("t").alias("l_s")).crossJoin(F.broadcast(v.agg(F.sum("k").alias("n"), F.sum("t").alias("s"))))
    return out.select("cut", "l_n", "l_s", F.round(gain(F.col("n"), F.col("s"), F.col("l_n"), F.col("l_s")) / 1e6, 3).alias("gain"))


def doc_stats(spark, sf_dir, names, buckets=32):
    d = quality(spark, sf_dir)
    spec = TrainSpec("record_id", "y", tuple(AttributeSpec(n) for n in names), "binary")
    prep = prepare(d, spec, SMALL.with_(buckets=buckets))
    return prep, node_stats(one_node(prep.binned), len(names), binary=True)


@query
def split_bucketed_ordered(spark, sf_dir):
    prep, stats = doc_stats(spark, sf_dir, ["n_chars"])
    return scored(stats, prep.spec.kinds).select(F.col("bin").cast("long").alias("bin"), "l_n", "l_s", r6(F.col("gain"), "gain"))


@query
def split_topk_candidates(spark, sf_dir):
    prep, stats = doc_stats(spark, sf_dir, ["n_chars", "n_words", "n_lines"])
    return topk(scored(stats, prep.spec.kinds), 5).select(F.col("rank").cast("long").alias("rank"), F.col("attr").cast("long").alias("attr"), F.col("bin").cast("long").alias("bin"), r6(F.col("gain"), "gain"))


@query
def top_gain_attributes(spark, sf_dir):
    prep, stats = doc_stats(spark, sf_dir, ["n_chars", "n_words", "n_lines"])
    return scored(stats, prep.spec.kinds).groupBy(F.col("attr").cast("long").alias("attr")).agg(r6(F.max("gain"), "gain"))


@query
def split_regret(spark, sf_dir):
    prep, stats = doc_stats(spark, sf_dir, ["n_words"], 8)
    best = scored(stats, prep.spec.kinds).agg(F.max("gain").alias("b"))
    exact = exact_ordered(one_node(quality(spark, sf_dir)), ["tree_id"], "n_words", "y").agg(F.max("gain").alias("e"))
    return best.crossJoin(exact).select(r6(1 - F.col("b") / F.col("e"), "regret"))


def part_stats(spark, sf_dir, names):
    spec = TrainSpec("record_id", "y", tuple(AttributeSpec(n, "unordered") for n in names), "regression")
    prep = prepare(X.part_prices(spark, sf_dir), spec, SMALL)
    return prep, node_stats(one_node(prep.binned), len(names), kind="bigint")


@query
def split_unordered_prefix(spark, sf_dir):
    prep, stats = part_stats(spark, sf_dir, ["p_brand"])
    return scored(stats, prep.spec.kinds).select(F.col("pos").cast("long").alias("pos"), F.col("bin").cast("long").alias("code"), "l_n", "l_s", F.round(F.col("gain") / 1e6, 3).alias("gain"))


@query
def split_unordered_500(spark, sf_dir):
    prep, stats = part_stats(spark, sf_dir, ["cluster"])
    return best_splits(stats, prep.spec.kinds).select("l_n", "n", F.round(F.col("gain") / 1e6, 3).alias("gain"), F.size("left_codes").cast("long").alias("left_values"))


@query
def split_unordered_bruteforce(spark, sf_dir):
    """The whole power set of part types against the mean-ordered prefix: gains and whether the best agree."""
    prep, stats = part_stats(spark, sf_dir, ["p_type"])
    subsets = B.best_subset(stats.select(F.col("bin").alias("code"), "n", "s"))
    prefix = scored(stats, prep.spec.kinds).agg(F.max("gain").alias("prefix"))
    return subsets.agg(F.count("*").alias("subsets"), F.max("gain").alias("power")).crossJoin(prefix).select("subsets", F.round(F.col("power") / 1e6, 3).alias("power"), F.round(F.col("prefix") / 1e6, 3).alias("prefix"))


@query
def left_sets(spark, sf_dir):
    prep, stats = part_stats(spark, sf_dir, ["p_type", "p_brand"])
    best = best_splits(stats, prep.spec.kinds)
    return best.select(F.col("attr").cast("long").alias("attr"), F.explode("left_codes").alias("c")).select("attr", F.col("c").cast("long").alias("code"))


# -- passes and trees


def star_prepared(spark, sf_dir):
    return prepare(X.star_clicks(spark, sf_dir), X.STAR_SPEC, SMALL, ensemble.scratch(spark.range(1)))


@query
def root_split_star(spark, sf_dir):
    prep = star_prepared(spark, sf_dir)
    stats = node_stats(one_node(prep.binned), len(prep.spec.attributes), binary=True)
    return best_splits(stats, prep.spec.kinds).select(F.col("attr").cast("long").alias("attr"), F.col("bin").cast("long").alias("bin"), "l_n", "l_s", "n", "s", r6(F.col("gain"), "gain"))


@query
def frontier_two_nodes(spark, sf_dir):
    """One pass for two nodes: the halves of the lines by return flag."""
    prep = star_prepared(spark, sf_dir)
    node = F.when(F.col("b5") < 1, 2).otherwise(3).cast("long")
    stats = node_stats(prep.binned.withColumns({"tree_id": F.lit(1), "node_id": node}), len(prep.spec.attributes), binary=True)
    return best_splits(stats, prep.spec.kinds).select("node_id", F.col("attr").cast("long").alias("attr"), F.col("bin").cast("long").alias("bin"), "l_n", "n", r6(F.col("gain"), "gain"))


@query
def grouping_sets_stats(spark, sf_dir):
    prep = star_prepared(spark, sf_dir)
    return node_stats(one_node(prep.binned), 10, "grouping_sets", binary=True).groupBy(F.col("attr").cast("long").alias("attr")).agg(F.count("*").alias("bins"), F.sum("n").alias("n"), F.sum("s").alias("s"))


@query
def arrow_stats_equal_explode(spark, sf_dir):
    """The statistics that NumPy counts."""
    prep = prepare(quality(spark, sf_dir), X.DOC_SPEC, SMALL)
    return node_stats(one_node(prep.binned), 9, "arrow", "int", binary=True).select(F.col("attr").cast("long").alias("attr"), F.col("bin").cast("long").alias("bin"), "n", F.col("s").cast("long").alias("s"))


def doc_tree(spark, sf_dir, **changes):
    d = quality(spark, sf_dir)
    prep = prepare(d, X.DOC_SPEC, SMALL)
    return d, prep, C.fit_tree(prep, SMALL.with_(**changes))


def model_rows(spark, model, unit: float = 1.0, digits: int = 6):
    """What SQL can say of every node: place, split, records, prediction, gain (in units of `unit`)."""
    return model.frame(spark).select("node_id", F.col("depth").cast("long").alias("depth"), F.coalesce("name", F.lit("")).alias("name"), r6(F.coalesce("cut", F.lit(0.0)), "cut"), lefts(), "n", r6(F.col("prediction"), "prediction"), F.round(F.coalesce("gain", F.lit(0.0)) / unit, digits).alias("gain"))


def lefts():
    return F.coalesce(F.array_join("left_values", "|"), F.lit("")).alias("lefts")


@query
def tree_depth3_binary(spark, sf_dir):
    return model_rows(spark, doc_tree(spark, sf_dir)[2])


COUNT_SPEC = TrainSpec("record_id", "y", tuple(AttributeSpec(n) for n in ("n_chars", "n_words", "n_lines")), "binary")


def count_tree(spark, sf_dir, **changes):
    """A tree on the three counts only, shallow enough for SQL to follow."""
    d = quality(spark, sf_dir)
    prep = prepare(d, COUNT_SPEC, SMALL)
    return d, prep, C.fit_tree(prep, SMALL.with_(**({"max_depth": 2} | changes)))


@query
def tree_depth2_binary(spark, sf_dir):
    return model_rows(spark, count_tree(spark, sf_dir)[2]).drop("lefts")


@query
def tree_depth2_regression(spark, sf_dir):
    spec = TrainSpec("record_id", "y", (AttributeSpec("p_size"), AttributeSpec("p_type", "unordered")), "regression")
    prep = prepare(X.part_prices(spark, sf_dir), spec, SMALL)
    return model_rows(spark, C.fit_tree(prep, SMALL.with_(max_depth=2)), 1e6, 3)


@query
def tree_offset_target(spark, sf_dir):
    """A target whose spread is small beside its mean."""
    d = quality(spark, sf_dir).withColumn("y", F.lit(1_000_000) + F.col("n_words"))
    spec = TrainSpec("record_id", "y", (AttributeSpec("n_chars"), AttributeSpec("n_lines"), AttributeSpec("lang", "unordered")), "regression")
    return model_rows(spark, C.fit_tree(prepare(d, spec, SMALL), SMALL.with_(max_depth=4)), 1.0, 3)


@query
def tree_null_targets(spark, sf_dir):
    """Records without a target are left out."""
    d = quality(spark, sf_dir).withColumn("y", F.when(F.col("record_id") % 2 == 0, F.col("y")))
    return model_rows(spark, C.fit_tree(prepare(d, COUNT_SPEC, SMALL)))


@query
def tree_local_finish(spark, sf_dir):
    """Regression with all nodes finished locally, the root too."""
    p = SMALL.with_(local_finish=True)
    return model_rows(spark, C.fit_tree(prepare(X.part_prices(spark, sf_dir), X.PART_SPEC, p), p), 1e6, 3)


@query
def tree_urls(spark, sf_dir):
    """Long strings of many values without a dictionary: fingerprints at the nodes."""
    p = SMALL.with_(max_values=100, max_depth=2)
    m = C.fit_tree(prepare(X.page_urls(spark, sf_dir), X.URL_SPEC, p), p)
    return m.frame(spark).select("node_id", F.coalesce("name", F.lit("")).alias("name"), "n", r6(F.col("prediction"), "prediction"), F.round(F.coalesce("gain", F.lit(0.0)) / 1e3, 2).alias("gain"))


@query
def tree_embeddings(spark, sf_dir):
    """64 ordered attributes: counted in NumPy."""
    return model_rows(spark, C.fit_tree(prepare(X.embedding_dims(spark, sf_dir), X.EMBEDDING_SPEC, SMALL), SMALL.with_(max_depth=2)))


@query
def tree_turns(spark, sf_dir):
    return model_rows(spark, C.fit_tree(prepare(X.turn_features(spark, sf_dir), X.TURN_SPEC, SMALL)))


@query
def tree_bounce(spark, sf_dir):
    return model_rows(spark, C.fit_tree(prepare(X.bounce_events(spark, sf_dir), X.BOUNCE_SPEC, SMALL), SMALL.with_(max_depth=2)))


@query
def tree_stop_min_records(spark, sf_dir):
    return count_tree(spark, sf_dir, min_records=100)[2].frame(spark).select("node_id", "n", "state")


@query
def tree_stop_depth(spark, sf_dir):
    return count_tree(spark, sf_dir, max_depth=1)[2].frame(spark).select("node_id", "n", "state")


@query
def tree_stop_pure(spark, sf_dir):
    m = doc_tree(spark, sf_dir, max_depth=7, min_records=1)[2]
    return m.frame(spark).where("state = 'leaf'").agg(F.count("*").alias("leaves"), F.sum("n").alias("n"), F.count_if((F.col("prediction") > 0) & (F.col("prediction") < 1)).alias("impure"))


def variant(name: str, **changes) -> None:
    """The depth-3 tree of document quality, grown another way: the same rows as tree_depth3_binary."""

    def run(spark, sf_dir):
        return model_rows(spark, doc_tree(spark, sf_dir, **changes)[2])

    run.__name__ = name
    query(run)


variant("tree_local_equals_scan", local_finish=True, local_rows=100)
variant("tree_cap_invariance", frontier_cap=1, max_jobs=1)
variant("tree_stored_node", data_policy="stored_node", frontier_cap=2)
variant("tree_depth_first", order="depth_first")
variant("route_walk_equals_case", route_style="walk")
variant("tree_route_step", route_style="step")
variant("tree_forward_scheduled", prewarm=2)
variant("tree_serial_baseline", max_jobs=1, prewarm=0, frontier_cap=4)
variant("tree_arrow_statistics", stats_variant="arrow")
variant("tree_union_statistics", stats_variant="union")


@query
def tree_distributed_search(spark, sf_dir):
    """The search by windows, as for statistics too many for the driver."""
    prep = prepare(quality(spark, sf_dir), X.DOC_SPEC, SMALL)
    g = C.Grower(prep, SMALL)
    g.start([1])
    while len(g.queues):
        nodes = g.queues.take(None)
        g.pass_id += 1
        stats = node_stats(g.routed(nodes), 9, "explode", g.kind, binary=True, squares=False, ranges=True)
        g.apply_splits(nodes, best_splits(stats, g.kinds).collect(), g.pass_id)
    return model_rows(spark, g.model)


@query
def resume_equivalence(spark, sf_dir):
    """A run that stops after one pass and goes on from its checkpoint."""
    prep = prepare(quality(spark, sf_dir), X.DOC_SPEC, SMALL)
    p = SMALL.with_(checkpoint_dir=ensemble.scratch(prep.binned), frontier_cap=1)
    g = C.Grower(prep, p)
    g.start([1])
    g.run(stop_after=2)
    return model_rows(spark, C.resume(prep, p))


@query
def model_saved_and_loaded(spark, sf_dir):
    m = doc_tree(spark, sf_dir)[2]
    path = ensemble.scratch(spark.range(1))
    m.save(spark, path)
    return model_rows(spark, Model.load(spark, path))


@query
def tree_in_memory_baseline(spark, sf_dir):
    """The in-memory learner over all labelled records (cuts may lie elsewhere in a gap between values)."""
    spec = TrainSpec("record_id", "y", tuple(AttributeSpec(n) for n in ("n_lines", "n_words")), "binary")
    m = B.in_memory_tree(quality(spark, sf_dir), spec, SMALL.with_(buckets=32_000))
    return m.frame(spark).select("node_id", F.coalesce("name", F.lit("")).alias("name"), "n", r6(F.col("prediction"), "prediction"))


@query
def scaling_preset_tree(spark, sf_dir):
    return model_rows(spark, C.fit_tree(prepare(X.star_clicks(spark, sf_dir), X.STAR_SPEC, PRESET_SCALING.with_(cuts="exact", buckets=32))))


@query
def route_records(spark, sf_dir):
    d, _, m = count_tree(spark, sf_dir)
    return leaf_regions(d, m).select("leaf", "n", "s")


@query
def route_membership_variants(spark, sf_dir):
    """Records by leaf, routed by text sets, by fingerprints and by codes."""
    p = X.part_prices(spark, sf_dir)
    prep = prepare(p, X.PART_SPEC, SMALL)
    tree = C.fit_tree(prep, SMALL.with_(max_depth=2)).tree(1)
    ways = [(p, node_column(tree, "string", p), "string"), (p, node_column(tree, "fp", p), "fingerprint"), (prep.binned, node_column(tree), "code")]
    out = None
    for rows, leaf, way in ways:
        one = rows.select(leaf.alias("leaf")).groupBy("leaf").agg(F.count("*").alias("n")).select("leaf", F.lit(way).alias("way"), "n")
        out = one if out is None else out.unionAll(one)
    return out


@query
def null_routing(spark, sf_dir):
    """Nulls fail every test, so they go right at every node."""
    d, _, m = doc_tree(spark, sf_dir)
    blank = d.withColumns({a.name: F.lit(None).cast(d.schema[a.name].dataType) for a in X.DOC_SPEC.attributes})
    return blank.select(node_column(m.tree(1), "string", blank).alias("node_id")).groupBy("node_id").agg(F.count("*").alias("n"))


@query
def predict_tree(spark, sf_dir):
    d, _, m = count_tree(spark, sf_dir)
    return score(d, m).groupBy(r6(F.col("score"), "score")).agg(F.count("*").alias("n"), F.sum("y").alias("ones"))


@query
def wasted_input(spark, sf_dir):
    """Records that reach the frontier of each level against records read."""
    d, _, m = count_tree(spark, sf_dir)
    used = m.frame(spark).where("state = 'split'").groupBy(F.col("depth").cast("long").alias("depth")).agg(F.sum("n").alias("used"))
    return used.crossJoin(d.agg(F.count("*").alias("read")))


@query
def semi_frontier(spark, sf_dir):
    d, _, m = count_tree(spark, sf_dir, max_depth=3)
    frontier = m.frame(spark).where("depth = 2 and state = 'split'").select("node_id")
    at = d.select("record_id", node_column({i: n for i, n in m.tree(1).items() if i < 8}, "string", d).alias("node_id"))
    return at.join(F.broadcast(frontier), "node_id", "left_semi").groupBy("node_id").agg(F.count("*").alias("n"))


@query
def worked_example(spark, sf_dir):
    prep = prepare(X.worked_example(spark), X.EXAMPLE_SPEC, PRESET_EXAMPLE)
    m = C.fit_tree(prep)
    return m.frame(spark).select("node_id", "n", F.coalesce("cut", F.lit(0.0)).alias("cut"), F.round(F.coalesce("gain", F.lit(0.0)), 4).alias("gain"))


# -- ensembles


@query
def sample_sizes(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    trees = F.explode(F.array(*[F.lit(t) for t in (1, 2, 3)])).alias("tree_id")
    return e.select("event_id", trees).where(in_sample(F.col("event_id"), F.col("tree_id"), 0.5, 42, "md5")).groupBy(F.col("tree_id").cast("long").alias("tree_id")).agg(F.count("*").alias("n"))


@query
def sample_overlap(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    inside = [in_sample(F.col("event_id"), F.lit(t), 0.5, 42, "md5") for t in (1, 2)]
    return e.groupBy(inside[0].alias("in_1"), inside[1].alias("in_2")).agg(F.count("*").alias("n"))


@query
def setop_sample_intersect(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_id")
    a, b = (e.where(in_sample(F.col("event_id"), F.lit(t), 0.3, 42, "md5")) for t in (1, 2))
    return a.intersect(b)


@query
def setop_except(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_type", "user_id")
    even = e.where(F.pmod(F.col("user_id"), F.lit(2)) == 0)
    return e.exceptAll(even).groupBy("event_type").agg(F.count("*").alias("n"), F.sum("user_id").alias("users"))


@query
def setop_union_model(spark, sf_dir):
    _, _, m = doc_tree(spark, sf_dir)
    f = m.frame(spark)
    return f.where("depth < 2").unionByName(f.where("depth >= 2")).agg(F.count("*").alias("nodes"), F.sum(F.when(F.col("state") == "leaf", F.col("n"))).alias("n"))


@query
def f0_logodds(spark, sf_dir):
    d = quality(spark, sf_dir)
    return spark.range(1).select(r6(F.lit(ensemble.f0(d, "y", "binary")), "log_odds"), r6(F.lit(ensemble.f0(d, "y", "regression")), "mean"))


@query
def residuals_round1(spark, sf_dir):
    d = quality(spark, sf_dir)
    start = ensemble.f0(d, "y", "binary")
    return d.select("y", ensemble.residual(F.col("y"), F.lit(start), "binary").alias("z")).groupBy("y").agg(F.count("*").alias("n"), r6(F.avg("z"), "z"))


STUMP_SPEC = TrainSpec("record_id", "y", (AttributeSpec("n_words"), AttributeSpec("n_lines")), "regression")


@query
def boost_stumps_regression(spark, sf_dir):
    """Three stumps on residuals: squared error before each."""
    prep = prepare(quality(spark, sf_dir), STUMP_SPEC, SMALL)
    m = ensemble.boost(prep, 3, 1, SMALL, stop=ensemble.StopRule(99))
    return spark.createDataFrame([(e["trees"], round(e["train_sse"], 4)) for e in m.log if "trees" in e], "trees long, sse double")


@query
def boost_stumps_binary(spark, sf_dir):
    prep = prepare(quality(spark, sf_dir), TrainSpec("record_id", "y", STUMP_SPEC.attributes, "binary"), SMALL)
    m = ensemble.boost(prep, 2, 1, SMALL, stop=ensemble.StopRule(99))
    return spark.createDataFrame([(e["trees"], round(e["train_sse"], 4)) for e in m.log if "trees" in e], "trees long, sse double")


def boosted_rows(spark, model):
    return model.frame(spark).select(F.col("tree_id").cast("long").alias("tree_id"), "node_id", F.coalesce("name", F.lit("")).alias("name"), r6(F.coalesce("cut", F.lit(0.0)), "cut"), lefts(), "n", F.round("prediction", 5).alias("prediction"), F.round(F.coalesce("gain", F.lit(0.0)), 4).alias("gain"))


@query
def boost_depth3(spark, sf_dir):
    prep = prepare(quality(spark, sf_dir), X.DOC_SPEC, SMALL)
    return boosted_rows(spark, ensemble.boost(prep, 2, 3, SMALL))


@query
def boost_stumps_nodes(spark, sf_dir):
    prep = prepare(quality(spark, sf_dir), STUMP_SPEC, SMALL)
    return boosted_rows(spark, ensemble.boost(prep, 3, 1, SMALL))


@query
def boost_resumed(spark, sf_dir):
    """Boosting that stops within its second tree and goes on from the last pass."""
    prep = prepare(quality(spark, sf_dir), STUMP_SPEC, SMALL)
    p = SMALL.with_(checkpoint_dir=ensemble.scratch(prep.binned))
    half = ensemble.boost(prep, 1, 2, p)
    g = C.Grower(prep, p.with_(max_depth=2), half, target="z", scaled=True, rows=prep.binned.withColumn("z", F.col("y") - (F.lit(half.f0) + tree_column(half, 1))))
    g.start([2])
    g.run(stop_after=1)
    return boosted_rows(spark, ensemble.boost(prep, 3, 2, p, resume=True))


@query
def boost_recompute_equals_stored(spark, sf_dir):
    """Residuals from the whole model in each pass: the trees that stored scores give."""
    prep = prepare(quality(spark, sf_dir), STUMP_SPEC, SMALL)
    return boosted_rows(spark, ensemble.boost(prep, 2, 1, SMALL.with_(residual="recompute")))


def bag_rows(spark, model):
    return model.frame(spark).select(F.col("tree_id").cast("long").alias("tree_id"), "node_id", F.coalesce("name", F.lit("")).alias("name"), r6(F.coalesce("cut", F.lit(0.0)), "cut"), lefts(), "n", r6(F.col("prediction"), "prediction"))


@query
def bag_stumps_mean(spark, sf_dir):
    """Three stumps on md5 samples: splits, records and means."""
    prep = prepare(quality(spark, sf_dir), STUMP_SPEC, SMALL)
    return bag_rows(spark, ensemble.bag(prep, 3, 0.5, SMALL.with_(max_depth=1, hash="md5")))


@query
def bag_replacement_roots(spark, sf_dir):
    """Two samples drawn with replacement: draws and mean of each."""
    prep = prepare(quality(spark, sf_dir), STUMP_SPEC, SMALL)
    m = ensemble.bag(prep, 2, 1.0, SMALL.with_(max_depth=1, hash="md5", replacement=True))
    return m.frame(spark).where("node_id = 1").select(F.col("tree_id").cast("long").alias("tree_id"), "n", r6(F.col("prediction"), "prediction"))


@query
def forest_nodes(spark, sf_dir):
    prep = prepare(quality(spark, sf_dir), X.DOC_SPEC, SMALL)
    return bag_rows(spark, ensemble.forest(prep, 3, 0.5, 0.4, SMALL.with_(hash="md5")))


@query
def multiclass_trees(spark, sf_dir):
    """One tree against the rest for each of the ten labels of the vectors: root splits."""
    e = X.embedding_dims(spark, sf_dir).join(table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("record_id"), "label"), "record_id")
    prep = prepare(e, X.EMBEDDING_SPEC, SMALL, keep=("label",))
    models = ensemble.one_vs_rest(prep, "label", list(range(10)), SMALL.with_(max_depth=1))
    out = None
    for c, m in models.items():
        one = m.frame(spark).where("node_id = 1").select(F.lit(c).cast("long").alias("label"), F.coalesce("name", F.lit("")).alias("name"), r6(F.coalesce("cut", F.lit(0.0)), "cut"), "n", r6(F.coalesce("gain", F.lit(0.0)), "gain"))
        out = one if out is None else out.unionAll(one)
    return out


@query
def refreshed_leaves(spark, sf_dir):
    """A tree of the even records, its counts and means refreshed by a stream of the odd ones."""
    d = quality(spark, sf_dir)
    m = C.fit_tree(prepare(d.where("record_id % 2 = 0"), COUNT_SPEC, SMALL), SMALL.with_(max_depth=2))
    base = ensemble.scratch(spark.range(1))
    odd = d.where("record_id % 2 = 1").select("record_id", "y", "n_chars", "n_words", "n_lines")
    odd.write.parquet(f"{base}/odd")
    stream = spark.readStream.schema(odd.schema).option("maxFilesPerTrigger", 1).parquet(f"{base}/odd")
    new = ensemble.refreshed(m, S.refresh_sums(stream, m, f"{base}/sums", f"{base}/offsets"))
    return new.frame(spark).select("node_id", "n", r6(F.col("prediction"), "prediction"))


# -- evaluation


@query
def holdout_split(spark, sf_dir):
    d = quality(spark, sf_dir).withColumn("split", split_of(F.col("record_id"), 0.9, 7, "md5"))
    return d.groupBy("split").agg(F.count("*").alias("n"), F.sum("y").alias("ones"))


def length_scores(spark, sf_dir):
    return quality(spark, sf_dir).withColumn("score", F.col("n_words") / (F.col("n_words") + 100))


@query
def net_loss(spark, sf_dir):
    d = length_scores(spark, sf_dir)
    out = None
    for loss in ("squared", "absolute", "logistic", "zero_one"):
        one = M.net_loss(d, "score", "y", loss).select(F.lit(loss).alias("loss"), "n", F.round("loss", 4).alias("value"))
        out = one if out is None else out.unionAll(one)
    return out


@query
def confusion(spark, sf_dir):
    d = length_scores(spark, sf_dir).withColumn("predicted", F.when(F.col("score") >= 0.5, 1).otherwise(0))
    return M.confusion(d, "predicted", "y")


@query
def pr_curve(spark, sf_dir):
    d = quality(spark, sf_dir).withColumn("score", F.round(F.col("n_words") / (F.col("n_words") + 100), 2))
    c = M.pr_curve(d, "score", "y")
    return c.select("threshold", "tp", "fp", r6(F.col("precision"), "precision"), r6(F.col("recall"), "recall"))


def held_curve(spark, sf_dir, spec, trees, depth):
    """Cuts and dictionaries from the training records alone; errors of both parts before and after each tree."""
    d = holdout(quality(spark, sf_dir), fn="md5").withColumn("held", F.col("split") == "valid")
    prep = prepare(d, spec, SMALL, keep=("held",), fit_on=~F.col("held"))
    m = ensemble.boost(prep, trees, depth, SMALL, valid="held")
    return smoothed(error_curve(m, d)).select(F.col("n_trees").cast("long").alias("n_trees"), "split", r6(F.col("sse"), "sse"), r6(F.col("reduction"), "reduction"), r6(F.col("smooth"), "smooth"))


@query
def error_curve_boost(spark, sf_dir):
    return held_curve(spark, sf_dir, STUMP_SPEC, 3, 1)


@query
def error_curve_depth3(spark, sf_dir):
    return held_curve(spark, sf_dir, X.DOC_SPEC, 2, 3)


@query
def curve_smoothing(spark, sf_dir):
    return held_curve(spark, sf_dir, STUMP_SPEC, 4, 1)


@query
def pivot_error(spark, sf_dir):
    d = length_scores(spark, sf_dir).withColumn("split", split_of(F.col("record_id"), 0.9, 7, "md5"))
    out = d.groupBy("lang").pivot("split", ["train", "valid"]).agg(F.sum((F.col("y") - F.col("score")) * (F.col("y") - F.col("score"))))
    return out.select("lang", F.round("train", 4).alias("train"), F.round("valid", 4).alias("valid"))


@query
def constant_baseline(spark, sf_dir):
    out = B.constant(quality(spark, sf_dir), "y")
    return out.select("n", r6(F.col("prediction"), "prediction"), r6(F.col("sse"), "sse"))


@query
def sampled_local_baseline(spark, sf_dir):
    """The in-memory package on a sample: ten trees of each depth from 1 to 10."""
    return B.sampled_local(X.star_clicks(spark, sf_dir), X.STAR_SPEC).select("depth", "records", "seconds", "sse", "peak_mb")


# -- state and cost


@query
def queue_rebuild(spark, sf_dir):
    from grove.plans.queues import Queues

    prep = prepare(quality(spark, sf_dir), COUNT_SPEC, SMALL)
    g = C.Grower(prep, SMALL)
    g.start([1])
    m = g.run(stop_after=1)
    q = Queues.rebuild(m)
    return spark.createDataFrame([(len(q.scan), len(q.local), sum(n.n for n in q.scan))], "scan long, local long, n long")


@query
def model_diff(spark, sf_dir):
    """A tree of depth 3 against one of depth 2, by full outer join of their nodes."""
    _, prep, m = doc_tree(spark, sf_dir)
    a = m.frame(spark).select("node_id", F.col("n").alias("n_a"))
    b = C.fit_tree(prep, SMALL.with_(max_depth=2)).frame(spark).select("node_id", F.col("n").alias("n_b"))
    return a.join(b, "node_id", "full").agg(F.count_if(F.col("n_b").isNull()).alias("only_deep"), F.count_if(F.col("n_a").isNull()).alias("only_shallow"), F.count_if(F.col("n_a") == F.col("n_b")).alias("both"), F.sum(F.when(F.col("n_a") == F.col("n_b"), F.col("n_a"))).alias("n"))


@query
def pass_counts(spark, sf_dir):
    rows = [(h, costmodel.passes(h, 4), costmodel.passes(h), costmodel.passes(h, 1), costmodel.passes(h, 4, 5)) for h in range(1, 11)]
    return spark.createDataFrame(rows, "depth long, cap4 long, uncapped long, cap1 long, local5 long")


@query
def emitted_pairs(spark, sf_dir):
    rows = []
    for f in (1, 4, 64):
        e = costmodel.emitted_pairs(f, 255, 4, [2, 3, 5, 6, 25, 500], 20)
        rows.append((f, e["totals"], e["cuts"], e["values"], e["ours"]))
    return spark.createDataFrame(rows, "frontier long, totals long, cuts long, values long, ours long")


@query
def rollup_model(spark, sf_dir):
    f = doc_tree(spark, sf_dir)[2].frame(spark)
    sums = f.rollup("state", F.col("depth").cast("long").alias("depth")).agg(F.count("*").alias("nodes"), F.sum("n").alias("n"))
    return sums.select(F.coalesce("state", F.lit("all")).alias("state"), F.coalesce("depth", F.lit(-1)).alias("depth"), "nodes", "n")


@query
def model_json(spark, sf_dir):
    m = doc_tree(spark, sf_dir)[2]
    root = lambda c: F.get_json_object("model", f"$.nodes[0].{c}")
    return spark.createDataFrame([(m.to_json(),)], "model string").select(F.get_json_object("model", "$.kind").alias("kind"), F.json_array_length(F.get_json_object("model", "$.nodes")).cast("long").alias("nodes"), root("n").cast("long").alias("root_n"), root("name").alias("root_name"))


@query
def model_map(spark, sf_dir):
    """The model as one map from node to record count and state."""
    f = doc_tree(spark, sf_dir)[2].frame(spark)
    whole = f.agg(F.map_from_entries(F.collect_list(F.struct("node_id", F.struct("n", F.when(F.col("state") == "split", 1).otherwise(0).alias("split"))))).alias("m"))
    return whole.select(F.explode("m").alias("node_id", "v")).select("node_id", "v.n", "v.split")


@query
def leaf_regions_query(spark, sf_dir):
    d, _, m = doc_tree(spark, sf_dir)
    return leaf_regions(d, m).select("leaf", "n", "s")


QUERIES["leaf_regions"] = QUERIES.pop("leaf_regions_query")


@query
def udtf_paths(spark, sf_dir):
    m = doc_tree(spark, sf_dir)[2]
    spark.udtf.register("tree_paths", TreePaths)
    frame = spark.createDataFrame([(m.to_json(),)], "model string")
    return frame.lateralJoin(TreePaths(F.col("model").outer())).select("leaf", "n", r6(F.col("prediction"), "prediction"))


@query
def sql_score_function(spark, sf_dir):
    """The model as score_doc() in SQL."""
    d, _, m = doc_tree(spark, sf_dir)
    register(spark, m, "doc")
    args = ", ".join(a.name for a in X.DOC_SPEC.attributes)
    return d.selectExpr(f"round(score_doc({args}), 6) AS by_sql").groupBy("by_sql").agg(F.count("*").alias("n"))


@query
def arrow_scores(spark, sf_dir):
    """The model in NumPy, batch by batch."""
    d, _, m = doc_tree(spark, sf_dir)
    return score(d, m, "arrow").groupBy(r6(F.col("score"), "score")).agg(F.count("*").alias("n"))


@query
def sql_gain_function(spark, sf_dir):
    register_gain(spark)
    p = table(spark, sf_dir, "part").groupBy("p_type").agg(F.count("*").alias("n"), F.sum("p_size").alias("s"))
    total = p.agg(F.sum("n").alias("tn"), F.sum("s").alias("ts"))
    return p.crossJoin(F.broadcast(total)).selectExpr("p_type", "round(split_gain(double(tn), double(ts), double(n), double(s)), 6) AS gain")


@query
def udtf_candidates(spark, sf_dir):
    """Every cut of the part sizes, by a table function over arrays of statistics."""
    p = table(spark, sf_dir, "part").groupBy("p_brand", "p_size").agg(F.count("*").alias("k"), F.sum("p_partkey").alias("t"))
    cells = p.groupBy("p_brand").agg(F.array_sort(F.collect_list(F.struct("p_size", "k", "t"))).alias("c")).select("p_brand", F.col("c.k").alias("ks"), F.col("c.t").alias("ts"))
    return cells.lateralJoin(SplitCandidates(F.col("ks").outer(), F.col("ts").outer())).select("p_brand", "pos", "l_n", F.round(F.col("gain") / 1e3, 3).alias("gain"))


@query
def udaf_variance_gain(spark, sf_dir):
    d = table(spark, sf_dir, "part")
    return d.groupBy("p_brand").agg(F.round(variance_gain(F.col("p_size").cast("double"), F.col("p_type") < "M"), 6).alias("gain"))


# -- workload preparation


@query
def star_features(spark, sf_dir):
    s = X.star_clicks(spark, sf_dir)
    return s.groupBy("o_orderpriority", "p_type").agg(F.count("*").alias("n"), F.sum("y").alias("ones"))


@query
def star_features_merge(spark, sf_dir):
    s = X.star_clicks(spark, sf_dir, merge=True)
    return s.groupBy("n_name").agg(F.count("*").alias("n"), F.sum("y").alias("ones"))


@query
def star_price_cents(spark, sf_dir):
    return X.star_price(spark, sf_dir).groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("y").alias("cents"))


@query
def noise_labels(spark, sf_dir):
    return X.star_noise(spark, sf_dir).groupBy("l_linestatus").agg(F.count("*").alias("n"), F.sum("y").alias("ones"))


@query
def bounce_label(spark, sf_dir):
    return X.bounce_events(spark, sf_dir).select("record_id", "y", F.col("hour").cast("long").alias("hour"), F.col("weekday").cast("long").alias("weekday"), F.col("k").cast("long").alias("k"), "previous_type")


@query
def document_features(spark, sf_dir):
    d = quality(spark, sf_dir)
    return d.select("record_id", "n_words", "n_lines", r6(F.col("non_letter"), "non_letter"), r6(F.col("digits"), "digits"))


@query
def part_cluster_features(spark, sf_dir):
    return X.cluster_stats(X.part_prices(spark, sf_dir), "cluster", "y").select("cluster", "cluster_n", F.round("cluster_mean", 4).alias("cluster_mean"))


@query
def url_fingerprints(spark, sf_dir):
    """Distinct urls and fingerprints, and how many fingerprints several urls share."""
    p = table(spark, sf_dir, "pages")
    shared = collisions(p, "url").agg(F.count("*").alias("collisions"))
    return p.agg(F.count_distinct("url").alias("urls"), F.count_distinct(fingerprint(F.col("url"))).alias("fingerprints")).crossJoin(shared)


@query
def url_parts(spark, sf_dir):
    return X.page_urls(spark, sf_dir).select("record_id", F.col("url_length").cast("long").alias("url_length"), "host", "language")


@query
def embedding_long(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings").select("label", F.posexplode("embedding").alias("dim", "v"))
    return e.groupBy(F.col("dim").cast("long").alias("dim")).agg(F.count("*").alias("n"), F.round(F.sum(F.col("v").cast("double")), 3).alias("total"))


@query
def conversation_features(spark, sf_dir):
    return X.turn_features(spark, sf_dir).groupBy("y").agg(F.count("*").alias("n"), F.sum("n_chars").cast("long").alias("chars"), F.sum("questions").cast("long").alias("questions"))


@query
def time_attributes(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.groupBy(F.hour("ts").cast("long").alias("hour"), (F.dayofweek("ts") - 1).cast("long").alias("weekday")).agg(F.count("*").alias("n"), F.min(F.unix_micros(F.col("ts").cast("timestamp"))).alias("first_micros"))


@query
def json_props(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count("*").alias("n"))


@query
def anti_holdout(spark, sf_dir):
    return X.clean_documents(spark, sf_dir).select("doc_id")


# -- relational surface


@query
def outer_unlabelled(spark, sf_dir):
    d, l = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    return d.join(l, "doc_id", "left").groupBy("lang").agg(F.count("*").alias("n"), F.count("quality").alias("labelled"))


@query
def scores_join(spark, sf_dir):
    d = length_scores(spark, sf_dir)
    scores = d.select("record_id", F.round("score", 6).alias("score"))
    return d.select("record_id", "y").hint("shuffle_hash").join(scores, "record_id").groupBy("y").agg(F.count("*").alias("n"), F.round(F.sum("score"), 3).alias("score"))


@query
def asof_prev_event(spark, sf_dir):
    """Each purchase with the user's last click before it."""
    e = table(spark, sf_dir, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("click_id", last).where("event_type = 'purchase'").select("event_id", F.coalesce("click_id", F.lit(-1)).alias("click_id"))


@query
def interval_click_pairs(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    c = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("t"))
    v = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), "ts")
    return c.join(v, "user_id").where((F.col("ts") >= F.col("t")) & (F.col("ts") <= F.col("t") + F.expr("interval 12 hours"))).select("user_id", "click_id", "view_id")


@query
def cube_flags(spark, sf_dir):
    line = table(spark, sf_dir, "lineitem")
    return line.cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query
def window_frames(spark, sf_dir):
    o = table(spark, sf_dir, "orders")
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return o.select("o_orderkey", F.row_number().over(w).cast("long").alias("nth"), F.round(F.sum("o_totalprice").over(w.rowsBetween(-2, 0)), 2).alias("last3"), F.coalesce(F.lag("o_orderkey").over(w), F.lit(-1)).alias("previous"), F.first("o_orderkey").over(w).alias("first_key"))


@query
def unpivot_numeric(spark, sf_dir):
    line = table(spark, sf_dir, "lineitem")
    return line.unpivot(["l_orderkey"], ["l_quantity", "l_discount", "l_tax"], "attr", "v").groupBy("attr").agg(F.count("*").alias("n"), F.round(F.sum("v"), 2).alias("total"))


# -- streams


@query
def stream_tumbling_clicks(spark, sf_dir):
    out = S.drain(S.tumbling_clicks(S.replayed(spark, sf_dir)), "grove_tumbling", "complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "clicks", "n")


@query
def stream_sliding_value(spark, sf_dir):
    out = S.drain(S.sliding_value(S.replayed(spark, sf_dir)), "grove_sliding", "complete")
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "n", F.round("total", 2).alias("total"))


@query
def stream_session_users(spark, sf_dir):
    """Sessions grow with the events: each leaves the state, for files, once it is closed.  Events without a time are sessions of their own."""
    with S.state_store(spark, S.ON_DISK):
        out = S.drain(S.user_sessions(S.replayed(spark, sf_dir, closing="1 day")), "grove_sessions")
    click = F.coalesce(F.col("event_type") == "click", F.lit(False)).cast("long")
    lone = table(spark, sf_dir, "events").where("ts IS NULL").select("user_id", F.lit(1).cast("long").alias("n"), click.alias("clicks"))
    return out.drop("start").unionByName(lone).groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("n"), F.sum("clicks").alias("clicks"))


@query
def stream_dedupe(spark, sf_dir):
    e = S.replayed(spark, sf_dir)
    twice = e.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))
    return S.drain(S.deduplicated(twice).groupBy("event_type").agg(F.count("*").alias("n")), "grove_dedupe", "complete")


@query
def stream_click_return(spark, sf_dir):
    return S.drain(S.click_returns(S.replayed(spark, sf_dir), "12 hours"), "grove_returns")


@query
def stream_bounce_state(spark, sf_dir):
    return S.drain(S.bounce_state(S.replayed(spark, sf_dir), 24 * 3650), "grove_bounce", "update").groupBy("user_id").agg(F.max("clicks").alias("clicks"), F.max("bounced").alias("bounced"))


@query
def stream_late_rows(spark, sf_dir):
    """Days counted batch by batch; the oldest third of the events comes once more at the end, behind the watermark, and is dropped."""
    out = S.drain(S.tumbling_clicks(S.replayed(spark, sf_dir, late=True)), "grove_late", "update")
    return out.groupBy(F.col("start").cast("timestamp_ntz").alias("start")).agg(F.max("clicks").alias("clicks"), F.max("n").alias("n"))


@query
def stream_incremental_moments(spark, sf_dir):
    base = ensemble.scratch(spark.range(1))
    return S.incremental_moments(S.events(spark, sf_dir), f"{base}/moments", f"{base}/offsets")


@query
def stream_scores(spark, sf_dir):
    prep = prepare(X.bounce_events(spark, sf_dir).select("record_id", "y", "value"), TrainSpec("record_id", "y", (AttributeSpec("value"),), "binary"), SMALL)
    m = C.fit_tree(prep, SMALL.with_(max_depth=1))
    e = S.replayed(spark, sf_dir)
    return S.drain(score(e, m).select("event_id", r6(F.col("score"), "score")), "grove_scores")


@query
def stream_progress(spark, sf_dir):
    from grove.plans import monitor

    m = doc_tree(spark, sf_dir)[2]
    path = f"{ensemble.scratch(spark.range(1))}/progress"
    monitor.publish(spark, m, "doc", path)
    return S.drain(monitor.feed(spark, path).select("model_id", F.col("pass_id").cast("long").alias("pass_id"), "kind", F.col("frontier").cast("long").alias("frontier")), "grove_progress")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A depth-3 tree of document quality, and what each leaf holds."""
    d, _, m = doc_tree(spark, sf_dir)
    return leaf_regions(d, m)
