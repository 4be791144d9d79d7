"""Grows trees: takes open nodes in batches, runs scan passes and local finishes as concurrent jobs, commits each."""

from __future__ import annotations

import time
from collections import deque
from collections.abc import Callable
from concurrent.futures import FIRST_COMPLETED, Future, ThreadPoolExecutor, wait

from pyspark import inheritable_thread_target
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.functions.sampling import in_sample, poisson_weight
from grove.operators import local, scanpass
from grove.operators.quantize import Prepared
from grove.operators.route import is_large, node_column, step_rows, stepped, walk_column
from grove.plans import checkpoint
from grove.plans.model import LEAF, SPLIT, TODO_LOCAL, TODO_SCAN, Model, Node
from grove.plans.monitor import Live
from grove.plans.queues import Queues, classify
from grove.plans.schema import ORDERED, GrowParams

#: Residuals are doubles; they are summed as whole millionths, so that partition order cannot matter.
SCALE = 1_000_000
#: Rows of statistics that may come to the driver: it scores them faster than another exchange would.
FEW = 50_000


class Grower:
    """One run: a prepared table, a model that grows, queues and running jobs.

    fail, for tests: {job number: how often that job fails}.
    """

    def __init__(self, prepared: Prepared, params: GrowParams | None = None, model: Model | None = None, target: str = "y", scaled: bool = False, rows: DataFrame | None = None, fail: dict | None = None):
        self.prepared, self.params = prepared, params or prepared.params
        self.model = model or Model(prepared.spec, values=prepared.values)
        self.target, self.scaled = target, scaled
        self.rows = rows if rows is not None else prepared.binned
        self.spark = self.rows.sparkSession
        self.kinds = prepared.spec.kinds
        self.cuts = [prepared.cuts.get(a.name, []) for a in prepared.spec.attributes]
        self.queues = Queues.rebuild(self.model, self.params.order)
        self.trees = sorted({t for (t, _), n in self.model.nodes.items() if n.state in (TODO_SCAN, TODO_LOCAL)})
        self.pass_id = max((n.pass_id for n in self.model.nodes.values()), default=0)
        self.kind = "bigint" if scaled else dict(self.rows.dtypes)[target]
        self.binary = prepared.spec.task == "binary" and not scaled
        self.shift = 0  # taken from every target where its mean is large beside its spread: gains are the same, but not lost in rounding
        self.fail = dict(fail or {})
        self.ready: deque[Future] = deque()
        self.live = Live(self.spark, self.params.monitor_dir) if self.params.monitor_dir else None
        self.store = None
        if self.params.data_policy == "stored_node":
            self.store = f"{self.params.checkpoint_dir}/rows" if self.params.checkpoint_dir else checkpoint.scratch(self.spark, "rows")

    # -- rows of a set of nodes

    def cap(self) -> int | None:
        by_budget = max(1, self.params.stat_budget // max(1, sum(self.prepared.sizes)))
        return by_budget if self.params.frontier_cap is None else min(self.params.frontier_cap, by_budget)

    def y(self) -> Column:
        y = F.round(F.col(self.target) * SCALE).cast("long") if self.scaled else F.col(self.target)
        return (y - F.lit(self.shift)).cast(self.kind if self.kind != "wide" else "bigint") if self.shift else y

    def center(self, sizes: dict[int, tuple]) -> None:
        n, mean, lo, hi = max(sizes.values(), default=(0, 0.0, 0.0, 0.0))
        if n and not self.binary and max(abs(lo), abs(hi)) > 1000 * (hi - lo):
            near = float(f"{mean * self.unit():.6g}")
            self.shift = int(near) if self.whole() else near
            if self.kind in scanpass.EXACT:
                self.kind = "bigint"

    def unit(self) -> float:
        return SCALE if self.scaled else 1.0

    def sampled(self, trees: list[int]) -> DataFrame:
        """tree_id beside every record of each tree's sample."""
        p = self.params
        if p.replacement:
            draws = F.array(*[F.struct(F.lit(t).alias("tree_id"), poisson_weight(F.col("record_id"), F.lit(t), p.salt, fn=p.hash).alias("w")) for t in trees])
            return self.rows.withColumn("__t", F.explode(draws)).where("__t.w > 0").withColumn("__k", F.explode(F.sequence(F.lit(1), F.col("__t.w")))).withColumn("tree_id", F.col("__t.tree_id")).drop("__t", "__k")
        if p.fraction >= 1.0 and len(trees) == 1:
            return self.rows.withColumn("tree_id", F.lit(trees[0]))
        if len(trees) == 1:
            return self.rows.where(in_sample(F.col("record_id"), F.lit(trees[0]), p.fraction, p.salt, p.hash)).withColumn("tree_id", F.lit(trees[0]))
        chosen = F.filter(F.array(*[F.lit(t) for t in trees]), lambda t: in_sample(F.col("record_id"), t, p.fraction, p.salt, p.hash)) if p.fraction < 1.0 else F.array(*[F.lit(t) for t in trees])
        return self.rows.withColumn("tree_id", F.explode(chosen))

    def routed(self, nodes: list[Node]) -> DataFrame:
        """Records that reach one of the nodes, with tree_id, node_id and y; a pass starts from the whole table, or from the nodes' own."""
        if self.store:
            return self.held(nodes)
        ids = sorted({n.tree_id for n in nodes})
        trees = {t: self.model.tree(t) for t in ids}
        style = self.params.route_style
        if style == "step" or style == "auto" and is_large(trees):
            placed = stepped(self.sampled(ids), trees, len(self.kinds))
        else:
            column = None
            for t, tree in trees.items():
                here = walk_column(tree, len(self.kinds)) if style == "walk" else node_column(tree)
                column = here if column is None else F.when(F.col("tree_id") == t, here).otherwise(column)
            placed = self.sampled(ids).withColumn("node_id", column.cast("long"))
        return placed.withColumn("y", self.y()).where(among(nodes))

    # -- records stored by node

    def born(self, node: Node) -> int:
        """The pass that wrote a node's records: the one that split its parent."""
        return 0 if node.node_id == 1 else self.model.nodes[node.tree_id, node.node_id // 2].pass_id

    def held(self, nodes: list[Node]) -> DataFrame:
        out = None
        for born in sorted({self.born(n) for n in nodes}):
            part = self.spark.read.schema(self.layout()).parquet(f"{self.store}/pass-{born:06d}").where(among([n for n in nodes if self.born(n) == born]))
            out = part if out is None else out.unionByName(part)
        return out

    def layout(self) -> str:
        kinds = dict(self.rows.dtypes)
        codes = [c for c in self.rows.columns if c[0] in "bx" and c[1:].isdigit()]
        return ", ".join(["record_id " + kinds["record_id"], f"y {self.kind}", *(f"{c} {kinds[c]}" for c in codes), "tree_id int", "node_id long"])

    def keep(self, rows: DataFrame, pass_id: int) -> None:
        """Writes records by tree and node; a pass that is done again replaces its folder."""
        names = [f.strip().split(" ")[0] for f in self.layout().split(", ") if f.strip()]
        rows.select(*names).write.mode("overwrite").partitionBy("tree_id", "node_id").parquet(f"{self.store}/pass-{pass_id:06d}")

    def keep_children(self, nodes: list[Node], pass_id: int) -> None:
        splits = [n for n in nodes if n.state == SPLIT]
        children = [c for n in splits for c in (self.model.nodes[n.tree_id, 2 * n.node_id], self.model.nodes[n.tree_id, 2 * n.node_id + 1]) if c.state in (TODO_SCAN, TODO_LOCAL)]
        if not children:
            return
        before = {(n.tree_id, n.node_id): self.born(n) for n in splits}
        part = None
        for born in sorted(set(before.values())):
            own = [n for n in splits if before[n.tree_id, n.node_id] == born]
            rows = step_rows(self.spark.read.schema(self.layout()).parquet(f"{self.store}/pass-{born:06d}").where(among(own)), own, len(self.kinds))
            part = rows if part is None else part.unionByName(rows)
        self.keep(part.where(among(children)), pass_id)

    # -- jobs

    def whole(self) -> bool:
        return self.binary or self.kind in scanpass.EXACT or self.kind == "wide"

    def set_up(self) -> DataFrame:
        """A pass planned ahead of its work: which nodes it expands is told to its tasks when it starts."""
        frame = scanpass.waiting_pass(self.sampled(self.trees).withColumn("y", self.y()), len(self.kinds), self.whole())
        frame = scanpass.share_of(frame, self.params.attr_fraction, self.params.salt, self.params.hash)
        frame._jdf.queryExecution().executedPlan()
        return frame

    def prewarm(self, pool: ThreadPoolExecutor) -> None:
        """Sets up so many passes ahead in the background."""
        while len(self.ready) < self.params.prewarm:
            self.ready.append(pool.submit(inheritable_thread_target(self.spark)(self.set_up)))

    def scan(self, nodes: list[Node], pass_id: int, prepared: Future | None, times: dict) -> list:
        p, began = self.params, time.time()
        few = len(nodes) * sum(self.prepared.sizes) <= FEW
        if prepared is not None:
            frame = prepared.result()
            order = scanpass.order_of({t: {i: n for i, n in self.model.tree(t).items() if n.state == SPLIT} for t in {n.tree_id for n in nodes}}, [(n.tree_id, n.node_id) for n in nodes])
            if len(order) <= scanpass.ORDER_BYTES:
                times["set_up_ms"], times["prepared"] = int(1000 * (time.time() - began)), True
                context = self.spark.sparkContext
                context.setLocalProperty(scanpass.ORDER, order)
                try:
                    return scanpass.winners(frame, self.kinds, p.impurity, few)
                finally:
                    context.setLocalProperty(scanpass.ORDER, None)
        stats = scanpass.node_stats(self.routed(nodes), len(self.kinds), p.stats_variant, self.kind, binary=self.binary, squares=False, ranges=True)
        stats = scanpass.share_of(stats, p.attr_fraction, p.salt, p.hash)
        stats._jdf.queryExecution().executedPlan()
        times["set_up_ms"] = int(1000 * (time.time() - began))
        return scanpass.winners(stats, self.kinds, p.impurity, few)

    def finish(self, nodes: list[Node], times: dict) -> list:
        began = time.time()
        frame = local.finish(self.routed(nodes), self.kinds, self.cuts, self.params, self.unit())
        frame._jdf.queryExecution().executedPlan()
        times["set_up_ms"] = int(1000 * (time.time() - began))
        return frame.collect()

    def tried(self, job: Callable[[], list], number: int) -> list:
        """An expansion is atomic: a job that fails is run again, `attempts` times in all."""
        for attempt in range(self.params.attempts):
            try:
                if self.fail.get(number, 0) > attempt:
                    raise RuntimeError("planned failure")
                return job()
            except Exception:
                if attempt + 1 == self.params.attempts:
                    raise
        return []

    # -- results

    def name(self, node: Node) -> None:
        a = self.prepared.spec.attributes[node.attr]
        node.name, node.kind = a.name, a.kind
        if a.kind != ORDERED and a.name not in self.prepared.hashed:
            node.left_values = [self.prepared.values[a.name][c] for c in node.left_codes]

    def apply_splits(self, nodes: list[Node], found: list, pass_id: int) -> None:
        by_node = {(r["tree_id"], r["node_id"]): r for r in found}
        u = self.unit()
        for node in nodes:
            r = by_node.get((node.tree_id, node.node_id))
            node.pass_id = pass_id
            if r is None or r["gain"] / (u * u) <= self.params.min_gain or (self.kinds[r["attr"]] == ORDERED and r["bin"] >= len(self.cuts[r["attr"]])):
                node.state = LEAF
                continue
            node.state, node.attr, node.gain = SPLIT, r["attr"], r["gain"] / (u * u)
            if self.kinds[node.attr] == ORDERED:
                node.cut_bin = r["bin"] + 1
                node.cut = self.cuts[node.attr][r["bin"]]
            else:
                node.left_codes = [int(c) for c in r["left_codes"]]
            self.name(node)
            sides = ((int(r["l_n"]), r["l_s"], r["l_lo"], r["l_hi"]), (int(r["n"]) - int(r["l_n"]), r["s"] - r["l_s"], r["r_lo"], r["r_hi"]))
            for i, (n, s, lo, hi) in enumerate(sides):
                child = 2 * node.node_id + i
                new = Node(node.tree_id, child, n, (float(s) / n + self.shift) / u, classify(n, child.bit_length() - 1, self.limits(), bool(lo == hi)), pass_id=pass_id)
                self.model.add(new)
                self.queues.put(new)

    def limits(self) -> GrowParams:
        """local_rows lowered to what local_bytes hold."""
        p = self.params
        if p.local_bytes is None:
            return p
        width = 8 * (3 + len(self.kinds) * (2 if p.local_cuts == "exact" else 1))
        return p.with_(local_rows=min(p.local_rows, p.local_bytes // width))

    def apply_subtrees(self, found: list, pass_id: int) -> None:
        for r in found:
            codes = [int(c) for c in r["left_codes"]] if r["left_codes"] is not None else None
            node = Node(r["tree_id"], r["node_id"], r["n"], r["prediction"] + self.shift / self.unit(), r["state"], r["attr"], None, None, r["cut"], r["cut_bin"], codes, None, r["gain"], pass_id)
            if node.state == SPLIT:
                self.name(node)
                if node.kind != ORDERED:
                    node.cut = node.cut_bin = None
            else:
                node.attr = node.cut = node.cut_bin = None
            self.model.add(node)

    def start(self, trees: list[int], sizes: dict[int, tuple] | None = None) -> None:
        """Queues the roots of new trees.  sizes: what root_sizes would give, if it is known."""
        sizes = sizes or self.root_sizes(trees)
        self.trees = sorted({*self.trees, *trees})
        self.center(sizes)
        if self.kind in scanpass.EXACT and any(n * max(abs(lo), abs(hi)) * self.unit() >= 1 << 62 for n, _, lo, hi in sizes.values() if n):
            self.kind = "wide"
        for t in trees:
            n, mean, lo, hi = sizes.get(t, (0, 0.0, 0, 0))
            root = Node(t, 1, n, mean, classify(n, 0, self.limits(), lo == hi, root=True))
            self.model.add(root)
            self.queues.put(root)
        if self.store and len(self.queues):
            self.keep(self.sampled(trees).withColumns({"y": self.y(), "node_id": F.lit(1).cast("long")}), 0)
        if self.params.checkpoint_dir:
            checkpoint.save_pass(self.spark, self.model, self.params.checkpoint_dir, self.pass_id)

    def root_sizes(self, trees: list[int]) -> dict[int, tuple]:
        """Records, mean, least and greatest target of every tree's sample, in one pass."""
        return {r["tree_id"]: size_of(r, self.unit()) for r in self.sampled(trees).withColumn("y", self.y()).where("y is not null").groupBy("tree_id").agg(*size_columns(F.col("y"), self.whole())).collect()}

    def dispatch(self, pool: ThreadPoolExecutor, ahead: ThreadPoolExecutor) -> tuple[Future, tuple]:
        self.pass_id += 1
        number, times = self.pass_id, {"set_up_ms": 0, "prepared": False}
        # both kinds of work may run at once: local finishes first, as they free no new nodes
        if self.queues.local and (not self.queues.scan or not self.finishing):
            kind, nodes = "local", self.queues.take_local()
            job = lambda: self.tried(lambda: self.finish(nodes, times), number)
        else:
            kind, nodes = "scan", self.queues.take(self.cap())
            first = [self.ready.popleft()] if self.ready and not self.store else []
            # a pass that was set up ahead is good for one try
            job = lambda: self.tried(lambda: self.scan(nodes, number, first.pop() if first else None, times), number)
            if not self.store:
                self.prewarm(ahead)
        return pool.submit(inheritable_thread_target(self.spark)(job)), (kind, nodes, number, time.time(), times)

    def run(self, stop_after: int | None = None) -> Model:
        """Until both queues are empty and no job runs.  stop_after: leave after so many passes (as a crash would)."""
        running: dict[Future, tuple] = {}
        passes, halted = 0, False
        with ThreadPoolExecutor(self.params.max_jobs) as pool, ThreadPoolExecutor(1) as ahead:
            if not self.store and len(self.queues):
                self.prewarm(ahead)
            while len(self.queues) or running:
                halted = halted or self.live is not None and self.live.stop_requested()
                while len(self.queues) and len(running) < self.params.max_jobs and not halted and (stop_after is None or passes < stop_after):
                    passes += 1
                    self.finishing = any(w[0] == "local" for w in running.values())
                    job, work = self.dispatch(pool, ahead)
                    running[job] = work
                    self.tell("started", work, running)
                if not running:
                    break
                done, _ = wait(running, return_when=FIRST_COMPLETED)
                for job in done:
                    work = running.pop(job)
                    kind, nodes, number, began, times = work
                    found = job.result()
                    if kind == "scan":
                        self.apply_splits(nodes, found, number)
                        if self.store:
                            self.keep_children(nodes, number)
                    else:
                        self.apply_subtrees(found, number)
                    self.model.log.append({"pass_id": number, "kind": kind, "nodes": sorted((n.tree_id, n.node_id) for n in nodes), "rows_used": sum(n.n for n in nodes), "todo_scan": len(self.queues.scan), "todo_local": len(self.queues.local), "wall_ms": int(1000 * (time.time() - began)), **times})
                    if self.params.checkpoint_dir:
                        checkpoint.save_pass(self.spark, self.model, self.params.checkpoint_dir, number)
                    self.tell("committed", work, running)
            while self.ready:  # set up for nothing
                self.ready.popleft().cancel()
        if self.store and not len(self.queues):
            checkpoint.remove(self.spark, self.store)
        return self.model

    def tell(self, what: str, work: tuple, running: dict) -> None:
        if self.live is not None:
            kind, nodes, number, began, times = work
            self.live.event(what=what, pass_id=number, kind=kind, frontier=len(nodes), rows_used=sum(n.n for n in nodes), running=len(running), todo_scan=len(self.queues.scan), todo_local=len(self.queues.local), nodes=len(self.model.nodes), wall_ms=int(1000 * (time.time() - began)), set_up_ms=times["set_up_ms"])


def among(nodes: list[Node]) -> Column:
    """Records of these nodes; folders of others are not read."""
    out = None
    for t in sorted({n.tree_id for n in nodes}):
        test = (F.col("tree_id") == t) & F.col("node_id").isin([n.node_id for n in nodes if n.tree_id == t])
        out = test if out is None else out | test
    return out


def size_columns(y: Column, whole: bool) -> list[Column]:
    return [F.count(y).alias("n"), F.sum(y.cast("decimal(38,0)") if whole else y).alias("s"), F.min(y).alias("lo"), F.max(y).alias("hi")]


def size_of(r, unit: float = 1.0) -> tuple:
    """(records, mean, least, greatest) in the target's own unit."""
    return (r["n"], float(r["s"]) / r["n"] / unit, float(r["lo"]) / unit, float(r["hi"]) / unit) if r["n"] else (0, 0.0, 0.0, 0.0)


def fit_tree(prepared: Prepared, params: GrowParams | None = None) -> Model:
    """One regression or binary tree (leaf mean; for 0/1 targets a probability)."""
    grower = Grower(prepared, params)
    grower.start([1])
    return grower.run()


def resume(prepared: Prepared, params: GrowParams, trees: list[int] | None = None) -> Model:
    """Goes on from the last committed pass: the queues come from the states in the node table.  Serves single trees and bags."""
    model = checkpoint.resume(prepared.binned.sparkSession, params.checkpoint_dir)
    grower = Grower(prepared, params, model)
    if model is None:
        grower.start(trees or [1])
    elif grower.trees:
        grower.center(grower.root_sizes(grower.trees))
    return grower.run()
