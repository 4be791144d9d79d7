"""Bench of the tree engine.

python bench.py                 headline steps, one JSON line (the driver's form)
python bench.py --experiments   the published experiments on the given tables, one JSON line each:
                                scaling (fractions of the data x workers), depth (1 to 10, three methods),
                                ensemble (100 trees of depth 1 and 3), setup (forward scheduling), fingerprints
python bench.py --only NAME     one of these
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time
from dataclasses import replace

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4))


def session(cpus: str) -> SparkSession:
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").config("spark.scheduler.mode", "FAIR").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def time_fit(fn, warmup: int = 1, repeats: int = 3) -> float:
    """Mean seconds from request to finished model; first runs dropped."""
    for _ in range(warmup):
        fn()
    began = time.time()
    for _ in range(repeats):
        fn()
    return round((time.time() - began) / repeats, 3)


def star(spark, buckets: int = 64):
    from grove.operators import features as X
    from grove.operators.quantize import prepare
    from grove.plans.schema import GrowParams

    params = GrowParams(buckets=buckets, max_depth=3, local_finish=False)
    clicks = X.star_clicks(spark, SF)
    return clicks, params, prepare(clicks, X.STAR_SPEC, params)


def main() -> None:
    from grove.operators import features as X
    from grove.operators.predict import score
    from grove.operators.quantize import prepare
    from grove.plans import baselines, coordinator, ensemble
    from grove.queries import QUERIES

    spark = session(CPUS)
    clicks, params, prepared = star(spark)
    out: dict[str, float] = {}
    run = lambda name, fn, **k: out.__setitem__(name, time_fit(fn, **k))
    run("prepare", lambda: prepare(clicks, X.STAR_SPEC, params), warmup=0, repeats=1)
    run("tree_depth3_scan", lambda: coordinator.fit_tree(prepared, params))
    small = params.with_(local_finish=True, local_rows=19_000, frontier_cap=4, max_depth=6)
    run("tree_depth6_local", lambda: coordinator.fit_tree(prepared, small))
    run("tree_depth6_scan_cap4", lambda: coordinator.fit_tree(prepared, small.with_(local_finish=False)))
    run("bag_4_trees", lambda: ensemble.bag(prepared, 4, 0.5, params), repeats=1)
    run("boost_3_trees", lambda: ensemble.boost(prepared, 3, 3, params), repeats=1)
    run("sampled_in_memory", lambda: baselines.sampled_local(clicks, X.STAR_SPEC).collect(), repeats=1)
    model = coordinator.fit_tree(prepared, params)
    run("score", lambda: score(clicks, model).agg(F.avg("score")).collect(), repeats=1)
    for name in ("star_features", "grouping_sets_stats", "root_split_star", "split_unordered_500", "cuts_exact_equidepth"):
        run(name, lambda n=name: QUERIES[n](spark, SF).write.format("noop").mode("overwrite").save(), warmup=0, repeats=1)
    print(json.dumps({"metric": "tree_engine_total", "value": round(sum(out.values()), 3), "unit": "sec", "queries": out, "sf": SF.rsplit("sf", 1)[-1]}))


# -- the published experiments


def scaling_run() -> dict:
    """A depth-3 classification tree over one to five fifths of the data: scan passes only, two jobs at most, one set up ahead."""
    from grove.operators import features as X
    from grove.operators.quantize import prepare
    from grove.plans import coordinator
    from grove.plans.schema import PRESET_SCALING

    spark = session(CPUS)
    clicks, _, _ = star(spark)
    out = {}
    for k in range(1, 6):
        part = clicks.where(F.pmod(F.xxhash64("record_id"), F.lit(5)) < k)
        prepared = prepare(part, X.STAR_SPEC, PRESET_SCALING)
        out[f"{k}/5"] = time_fit(lambda: coordinator.fit_tree(prepared), warmup=1, repeats=2)
    return out


def scaling() -> dict:
    from grove.plans.costmodel import worth

    out = {}
    for cpus in ("1", "2", "4", "8"):
        run = subprocess.run([sys.executable, __file__, "--only", "scaling_run"], env={**os.environ, "BENCH_CPUS": cpus}, capture_output=True, text=True, timeout=900)
        out[cpus] = json.loads(run.stdout.strip().splitlines()[-1])["result"]
    return {"seconds_by_workers": out, "saved_by_more_workers": worth([(int(c), t["5/5"]) for c, t in out.items()])}


def depth() -> dict:
    """One tree of depth 1 to 10 with and without local finishes (four nodes a pass); the in-memory package on a thirtieth."""
    from grove.operators import features as X
    from grove.plans import baselines, coordinator
    from grove.plans.schema import PRESET_DEFAULT

    spark = session(CPUS)
    clicks, _, prepared = star(spark)
    out: dict[str, dict] = {"local": {}, "scan": {}, "passes_local": {}, "passes_scan": {}}
    rows = prepared.binned.count()
    for h in range(1, int(os.environ.get("BENCH_DEPTH", "10")) + 1):
        for way in ("local", "scan"):
            p = PRESET_DEFAULT.with_(max_depth=h, local_finish=way == "local", local_rows=rows // 31)
            models = []
            # the first run of a session is dropped; deep trees run once
            out[way][h] = time_fit(lambda: models.append(coordinator.fit_tree(prepared, p)), warmup=1 if h == 1 else 0, repeats=1 if h > 5 else 2)
            out[f"passes_{way}"][h] = sum(e["kind"] == "scan" for e in models[-1].log)
    package = baselines.sampled_local(clicks, X.STAR_SPEC)
    package.collect()
    out["package"] = {r["depth"]: round(r["seconds"], 2) for r in package.collect()}
    out["package_peak_mb"] = round(max(r["peak_mb"] for r in package.collect()))
    # a session whose Python workers have done local finishes only
    spark.stop()
    spark = session(CPUS)
    _, _, prepared = star(spark)
    coordinator.fit_tree(prepared, PRESET_DEFAULT.with_(max_depth=10, local_rows=rows // 31))

    def peak(batches):
        import resource

        import pyarrow as pa

        for batch in batches:
            yield pa.RecordBatch.from_pydict({"mb": [resource.getrusage(resource.RUSAGE_SELF).ru_maxrss // 1024]})

    out["local_finish_worker_peak_mb"] = spark.range(64).repartition(int(CPUS)).mapInArrow(peak, "mb long").agg(F.max("mb")).first()[0]
    return out


def ensemble() -> dict:
    """Reduction of the squared error over 100 trees of depth 1 and 3, nine tenths for training."""
    from grove.operators import features as X
    from grove.operators.evaluate import holdout
    from grove.operators.quantize import prepare
    from grove.plans import ensemble as E
    from grove.plans.schema import GrowParams

    spark = session(CPUS)
    out = {}
    frames = {"bounce": (X.bounce_events(spark, SF), X.BOUNCE_SPEC), "star": (X.star_clicks(spark, SF), X.STAR_SPEC), "noise": (X.star_noise(spark, SF), X.NOISE_SPEC), "quality": (X.document_quality(spark, SF), X.DOC_SPEC)}
    for name in os.environ.get("BENCH_FRAMES", "bounce,quality,star").split(","):
        frame, spec = frames[name]
        rows = holdout(frame).withColumn("held", F.col("split") == "valid")
        params = GrowParams(buckets=64, local_finish=False, shrinkage=0.3, prewarm=1)
        prepared = prepare(rows, spec, params, keep=("held",), fit_on=~F.col("held"))
        for h in (1, 3):
            began = time.time()
            m = E.boost(prepared, 100, h, params, valid="held")
            errors = {e["trees"]: e for e in m.log if "trees" in e}
            cut = lambda part, k: round(1 - errors[k][f"{part}_sse"] / errors[0][f"{part}_sse"], 4)  # noqa: E731, B023
            out[f"{name}_depth{h}"] = {"seconds": round(time.time() - began, 1), **{part: {k: cut(part, k) for k in (1, 2, 5, 10, 20, 50, 75, 100) if k in errors} for part in ("train", "valid")}}
    return out


def setup() -> dict:
    """Set-up time on the path of the passes: one job after the other, and with passes set up ahead."""
    from grove.plans import coordinator, monitor
    from grove.plans.schema import PRESET_SERIAL

    spark = session(CPUS)
    _, params, prepared = star(spark)
    out = {}
    for name, p in (("serial", PRESET_SERIAL), ("ahead_1", PRESET_SERIAL.with_(prewarm=1)), ("ahead_2", PRESET_SERIAL.with_(prewarm=2)), ("jobs_3_ahead_2", PRESET_SERIAL.with_(max_jobs=3, prewarm=2))):
        p = p.with_(buckets=params.buckets, max_depth=6)
        models = []
        seconds = time_fit(lambda: models.append(coordinator.fit_tree(prepared, p)))  # noqa: B023
        out[name] = {"seconds": seconds, **monitor.set_up_share(models[-1])}
    return out


def fingerprints() -> dict:
    """Seconds to read and route records by three tests on sets of long texts: texts, fingerprints, encoded copy."""
    from grove.functions.fingerprints import fingerprint, fingerprint_of
    from grove.operators.route import node_column
    from grove.plans.model import SPLIT, Node

    spark = session(CPUS)
    path = f"{os.environ.get('TMPDIR', '/tmp')}/grove-bench-urls"
    url = F.concat(F.lit("https://www.example.com/catalogue/section-" + "x" * 60 + "/item-"), F.pmod(F.xxhash64("id"), F.lit(500)).cast("string"), F.lit("/" + "y" * 60))
    spark.range(3_000_000).select(url.alias("u")).withColumn("b0", fingerprint(F.col("u"))).write.mode("overwrite").parquet(path)
    rows = spark.read.parquet(path)
    name = lambda k: f"https://www.example.com/catalogue/section-{'x' * 60}/item-{k}/{'y' * 60}"
    tree = {}
    for i in range(1, 16):
        if i >= 8:
            tree[i] = Node(1, i, 1, float(i))
            continue
        values = [name(k) for k in range(500) if (k * 2654435761 >> i) % 2]
        tree[i] = Node(1, i, 1, 0.0, SPLIT, 0, "u", "unordered", None, None, [fingerprint_of(v) for v in values], values)
    ways = {"texts": ("u", node_column(tree, "string", rows)), "fingerprints": ("u", node_column(tree, "fp", rows)), "encoded": ("b0", node_column(tree))}
    out = {k: time_fit(lambda: rows.select(c).agg(F.sum(column)).collect(), repeats=3) for k, (c, column) in ways.items()}  # noqa: B023
    out["saving_fingerprints"] = round(1 - out["fingerprints"] / out["texts"], 3)
    out["saving_encoded"] = round(1 - out["encoded"] / out["texts"], 3)
    return out


EXPERIMENTS = {"scaling": scaling, "depth": depth, "ensemble": ensemble, "setup": setup, "fingerprints": fingerprints}

if __name__ == "__main__":
    if "--only" in sys.argv:
        wanted = sys.argv[sys.argv.index("--only") + 1]
        print(json.dumps({"experiment": wanted, "cpus": CPUS, "sf": SF.rsplit("sf", 1)[-1], "result": {**EXPERIMENTS, "scaling_run": scaling_run}[wanted]()}))
    elif "--experiments" in sys.argv:
        for name in EXPERIMENTS:  # each in a session of its own
            subprocess.run([sys.executable, __file__, "--only", name], check=True)
    else:
        main()
