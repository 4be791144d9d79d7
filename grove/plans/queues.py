"""Open work of a growing model: nodes to scan and nodes to finish locally, rebuilt from the node table at any time."""

from __future__ import annotations

from collections import deque

from grove.operators.local import stops
from grove.plans.model import LEAF, TODO_LOCAL, TODO_SCAN, Model, Node
from grove.plans.schema import GrowParams


def classify(n: int, depth: int, params: GrowParams, pure: bool = False, root: bool = False) -> str:
    """State of a new node, from the record count that its parent's split reported."""
    if stops(n, depth, params) or (pure and params.stop_pure):
        return LEAF
    if root and params.root_always_scans:
        return TODO_SCAN
    fits = n <= params.local_rows if params.local_inclusive else n < params.local_rows
    return TODO_LOCAL if params.local_finish and fits else TODO_SCAN


class Queues:
    def __init__(self, order: str = "breadth_first"):
        self.order = order
        self.scan: deque[Node] = deque()
        self.local: deque[Node] = deque()

    def put(self, node: Node) -> None:
        if node.state == TODO_SCAN:
            self.scan.append(node)
        elif node.state == TODO_LOCAL:
            self.local.append(node)

    def take(self, cap: int | None) -> list[Node]:
        """Breadth first: the oldest nodes, as many as a pass may hold; depth first: the newest alone."""
        if self.order == "depth_first":
            return [self.scan.pop()] if self.scan else []
        out = []
        while self.scan and (cap is None or len(out) < cap):
            out.append(self.scan.popleft())
        return out

    def take_local(self) -> list[Node]:
        out, self.local = list(self.local), deque()
        return out

    @classmethod
    def rebuild(cls, model: Model, order: str = "breadth_first") -> "Queues":
        q = cls(order)
        for _, node in sorted(model.nodes.items(), key=lambda kv: (kv[0][0], kv[0][1])):
            q.put(node)
        return q

    def __len__(self) -> int:
        return len(self.scan) + len(self.local)
