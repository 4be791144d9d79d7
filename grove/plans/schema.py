"""What is learned (TrainSpec) and how trees grow (GrowParams)."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import types as T

ORDERED, UNORDERED = "ordered", "unordered"


@dataclass(frozen=True)
class AttributeSpec:
    name: str
    kind: str = ORDERED


@dataclass(frozen=True)
class TrainSpec:
    """record_id: any column that tells records apart (sampling hashes it); target: numeric, 0/1 for task 'binary'.

    Records without a target (null or NaN) are left out when the table is prepared; a
    missing attribute (null or NaN) fails every test, so its record goes right.
    """

    record_id: str
    target: str
    attributes: tuple[AttributeSpec, ...]
    task: str = "regression"

    def __post_init__(self) -> None:
        if self.task not in ("regression", "binary"):
            raise ValueError(f"unknown task {self.task!r}")
        if len({a.name for a in self.attributes}) != len(self.attributes):
            raise ValueError("attribute names repeat")

    @property
    def kinds(self) -> list[str]:
        return [a.kind for a in self.attributes]


def infer_spec(df: DataFrame, record_id: str, target: str, task: str = "regression") -> TrainSpec:
    """Numbers and times are ordered, strings and booleans unordered; other types are left out."""
    out = []
    for f in df.schema:
        if f.name in (record_id, target):
            continue
        if isinstance(f.dataType, (T.NumericType, T.DateType, T.TimestampType, T.TimestampNTZType)):
            out.append(AttributeSpec(f.name, ORDERED))
        elif isinstance(f.dataType, (T.StringType, T.BooleanType)):
            out.append(AttributeSpec(f.name, UNORDERED))
    return TrainSpec(record_id, target, tuple(out), task)


CHOICES = {
    "cuts": ("approx", "exact"),
    "cut_point": ("boundary", "mid"),
    "local_cuts": ("binned", "exact"),
    "order": ("breadth_first", "depth_first"),
    "data_policy": ("rescan", "stored_node"),
    "route_style": ("auto", "case", "walk", "step"),
    "stats_variant": ("auto", "explode", "union", "grouping_sets", "arrow"),
    "hash": ("xxhash64", "md5"),
    "residual": ("stored", "recompute"),
}


@dataclass(frozen=True)
class GrowParams:
    impurity: str = "variance"
    buckets: int = 64
    cuts: str = "approx"  # or exact
    accuracy: int = 10_000
    cut_point: str = "boundary"  # or mid
    max_depth: int = 5
    min_records: int = 10
    stop_inclusive: bool = False  # a node of exactly min_records stops
    stop_pure: bool = True
    min_gain: float = 0.0
    local_finish: bool = True
    local_rows: int = 100_000
    local_bytes: int | None = None  # memory of a local finish; bounds local_rows by the coded width of a record
    local_inclusive: bool = True
    local_cuts: str = "binned"  # or exact: adjacent values of the node's own records
    root_always_scans: bool = False
    frontier_cap: int | None = None
    stat_budget: int = 2_000_000  # rows of statistics of one pass
    max_jobs: int = 3
    order: str = "breadth_first"
    data_policy: str = "rescan"  # or stored_node
    route_style: str = "auto"  # case (step for large models); or case, walk, step
    stats_variant: str = "auto"  # explode (arrow for wide specs); or explode, union, grouping_sets, arrow
    max_values: int = 100_000  # an unordered attribute of more values is coded by fingerprints, without a dictionary
    prewarm: int = 0  # passes that are set up ahead, while others run
    attr_fraction: float = 1.0  # share of attributes a node may use (forests)
    fraction: float = 1.0
    salt: int = 42
    hash: str = "xxhash64"
    replacement: bool = False
    shrinkage: float = 1.0
    residual: str = "stored"  # or recompute
    refresh: int = 5
    attempts: int = 3
    checkpoint_dir: str | None = None
    monitor_dir: str | None = None  # live progress; a file named STOP there ends the run after the work in hand

    def __post_init__(self) -> None:
        for name, allowed in CHOICES.items():
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} must be one of {', '.join(allowed)}, not {getattr(self, name)!r}")

    def with_(self, **changes) -> "GrowParams":
        return replace(self, **changes)


PRESET_DEFAULT = GrowParams(frontier_cap=4, max_jobs=3)
PRESET_SCALING = GrowParams(frontier_cap=4, max_jobs=2, local_finish=False, max_depth=3, prewarm=1)
#: One job after the other, each set up when the one before has ended.
PRESET_SERIAL = GrowParams(frontier_cap=4, max_jobs=1, local_finish=False, prewarm=0)
PRESET_EXAMPLE = GrowParams(buckets=100, cuts="exact", max_depth=62, min_records=10, stop_inclusive=True, local_rows=25, root_always_scans=True)
PRESET_WIDE = GrowParams(frontier_cap=None)
