"""Trees as a flat table of nodes: heap numbers, so the children of i are 2i and 2i + 1."""

from __future__ import annotations

import json
import math
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession

from grove.plans.schema import AttributeSpec, TrainSpec

LEAF, SPLIT, TODO_SCAN, TODO_LOCAL = "leaf", "split", "todo_scan", "todo_local"
SCHEMA = "tree_id int, node_id long, depth int, attr int, name string, kind string, cut double, cut_bin int, left_codes array<long>, left_values array<string>, gain double, n long, prediction double, state string, pass_id int"


@dataclass
class Node:
    tree_id: int
    node_id: int
    n: int
    prediction: float
    state: str = LEAF
    attr: int | None = None
    name: str | None = None
    kind: str | None = None
    cut: float | None = None
    cut_bin: int | None = None  # left: bin < cut_bin; None if the cut is not one of the table's
    left_codes: list[int] | None = None
    left_values: list[str] | None = None
    gain: float | None = None
    pass_id: int = 0

    @property
    def depth(self) -> int:
        return self.node_id.bit_length() - 1

    def row(self) -> tuple:
        return (self.tree_id, self.node_id, self.depth, self.attr, self.name, self.kind, self.cut, self.cut_bin, self.left_codes, self.left_values, self.gain, self.n, self.prediction, self.state, self.pass_id)


@dataclass
class Model:
    """One tree or many, with how to add them up."""

    spec: TrainSpec
    nodes: dict[tuple[int, int], Node] = field(default_factory=dict)
    kind: str = "single"  # or boost, bag
    f0: float = 0.0
    shrinkage: float = 1.0
    values: dict[str, list[str]] = field(default_factory=dict)
    log: list[dict] = field(default_factory=list)

    @property
    def trees(self) -> list[int]:
        return sorted({t for t, _ in self.nodes})

    def tree(self, tree_id: int) -> dict[int, Node]:
        return {i: n for (t, i), n in self.nodes.items() if t == tree_id}

    def add(self, node: Node) -> None:
        self.nodes[node.tree_id, node.node_id] = node

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([n.row() for _, n in sorted(self.nodes.items())], SCHEMA)

    def rules(self, tree_id: int | None = None) -> list[tuple[int, int, str, float, int]]:
        """(tree, leaf, path condition, prediction, records) of every leaf."""
        out = []
        for t in [tree_id] if tree_id is not None else self.trees:
            tree = self.tree(t)

            def walk(i: int, path: list[str]) -> None:
                node = tree[i]
                if node.state != SPLIT:
                    out.append((t, i, " and ".join(path) or "true", node.prediction, node.n))
                    return
                if node.kind == "ordered":
                    yes, no = f"{node.name} < {node.cut:g}", f"not ({node.name} < {node.cut:g})"
                else:
                    # an attribute without a dictionary is known by its values' fingerprints
                    names = ", ".join(repr(v) for v in (node.left_codes if node.left_values is None else node.left_values))
                    yes, no = f"{node.name} in ({names})", f"not ({node.name} in ({names}))"
                walk(2 * i, [*path, yes])
                walk(2 * i + 1, [*path, no])

            walk(1, [])
        return out

    def to_json(self) -> str:
        head = {"kind": self.kind, "f0": self.f0, "shrinkage": self.shrinkage, "task": self.spec.task, "record_id": self.spec.record_id, "target": self.spec.target, "attributes": [asdict(a) for a in self.spec.attributes], "values": self.values, "log": self.log}
        return json.dumps(head | {"nodes": [asdict(n) for _, n in sorted(self.nodes.items())]})

    @classmethod
    def from_json(cls, text: str) -> "Model":
        d = json.loads(text)
        spec = TrainSpec(d["record_id"], d["target"], tuple(AttributeSpec(**a) for a in d["attributes"]), d["task"])
        model = cls(spec, {}, d["kind"], d["f0"], d["shrinkage"], d["values"], d.get("log", []))
        for n in d["nodes"]:
            model.add(Node(**n))
        return model

    def save(self, spark: SparkSession, path: str) -> None:
        """The node table by tree, and the head as one JSON line."""
        self.frame(spark).write.mode("overwrite").partitionBy("tree_id").parquet(f"{path}/nodes")
        head = json.loads(self.to_json()) | {"nodes": []}
        spark.createDataFrame([(json.dumps(head),)], "head string").coalesce(1).write.mode("overwrite").text(f"{path}/head")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> "Model":
        model = cls.from_json(spark.read.text(f"{path}/head").first()[0])
        for r in spark.read.parquet(f"{path}/nodes").collect():
            model.add(Node(r["tree_id"], r["node_id"], r["n"], r["prediction"], r["state"], r["attr"], r["name"], r["kind"], r["cut"], r["cut_bin"], r["left_codes"], r["left_values"], r["gain"], r["pass_id"]))
        return model


def sigmoid(x: float) -> float:
    return 1 / (1 + math.exp(-x))
