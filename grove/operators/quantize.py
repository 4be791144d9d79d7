"""Equi-depth cuts, value dictionaries and the coded copy of the records."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grove.functions.fingerprints import fingerprint
from grove.operators.splits import range_edges, range_of, shares
from grove.plans.checkpoint import scratch
from grove.plans.schema import ORDERED, UNORDERED, GrowParams, TrainSpec


def numeric(df: DataFrame, name: str) -> Column:
    """An ordered attribute as a double; times count microseconds, NaN counts as missing."""
    kind = df.schema[name].dataType.simpleString()
    c = df[name]
    if kind in ("timestamp", "timestamp_ntz"):
        return F.unix_micros(c.cast("timestamp")).cast("double")
    if kind == "date":
        return F.datediff(c, F.lit("1970-01-01").cast("date")).cast("double")
    if kind in ("double", "float"):
        return F.nanvl(c.cast("double"), F.lit(None).cast("double"))
    return c.cast("double")


def exact_cut_table(df: DataFrame, names: list[str], buckets: int) -> DataFrame:
    """attr, j, cut: the least value with at least ceil(j R / buckets) records below it, repeats dropped."""
    long = df.select(F.explode(F.array(*[F.struct(F.lit(i).alias("attr"), numeric(df, n).alias("v")) for i, n in enumerate(names)])).alias("c")).select("c.*").where("v is not null")
    # values fall into RANGES parts of about equal weight, so that no task ranks all values of an attribute
    part = range_of(F.col("v"), range_edges(df, [numeric(df, n) for n in names]), F.col("attr"))
    values = long.groupBy("attr", "v").agg(F.count("*").alias("k")).withColumn("part", part)
    sums = values.groupBy("attr", "part").agg(F.sum("k").alias("held"), F.count("*").alias("kinds"), F.max_by("k", "v").alias("last"))
    along, whole = Window.partitionBy("attr").orderBy("part"), Window.partitionBy("attr")
    parts = sums.select("attr", "part", (F.sum("held").over(along) - F.col("held")).alias("start"), (F.sum("held").over(along) - F.col("held") - F.lag("last").over(along)).alias("start_before"), F.sum("held").over(whole).alias("rows"), F.sum("kinds").over(whole).alias("distinct"))
    by_value = Window.partitionBy("attr", "part").orderBy("v")
    # RANGES rows an attribute, whatever the data
    ranked = values.join(F.broadcast(parts), ["attr", "part"]).withColumn("below", F.col("start") + F.sum("k").over(by_value) - F.col("k"))
    ranked = ranked.withColumn("before", F.coalesce(F.lag("below").over(by_value), "start_before"))
    # a value is a cut if some j lies between the records below its predecessor and those below it
    step_of = lambda c: F.least(F.expr(f"({c} * {buckets}) div rows"), F.lit(buckets - 1))
    few = F.col("distinct") <= buckets
    return ranked.where("before is not null").where(few | (step_of("below") > step_of("before"))).select("attr", F.col("v").alias("cut")).withColumn("j", F.row_number().over(Window.partitionBy("attr").orderBy("cut")))


def equidepth_cuts(df: DataFrame, names: list[str], buckets: int = 64, method: str = "approx", accuracy: int = 10_000, cut_point: str = "boundary") -> dict[str, list[float]]:
    """Cuts of every ordered attribute; at most buckets - 1 numbers each come to the driver.

    approx: one pass of mergeable quantile sketches for all attributes at once; an
    attribute of few values gets them all but the least.  cut_point mid: instead of the
    bounds of the buckets the middle of each, from the least value to the greatest.
    """
    if not names:
        return {}
    if method == "exact":
        cuts: dict[str, list[float]] = {n: [] for n in names}
        for row in exact_cut_table(df, names, buckets).orderBy("attr", "cut").collect():
            cuts[names[row["attr"]]].append(row["cut"])
    else:
        share = shares(buckets)
        aggs = []
        for i, n in enumerate(names):
            v = numeric(df, n)
            aggs += [F.percentile_approx(v, share, accuracy).alias(f"p{i}"), F.min(v).alias(f"lo{i}"), F.approx_count_distinct(v).alias(f"d{i}")]
        row = df.agg(*aggs).first()
        few = [n for i, n in enumerate(names) if row[f"d{i}"] <= buckets]
        values = df.agg(*[F.sort_array(F.collect_set(numeric(df, n))).alias(n) for n in few]).first() if few else None
        cuts = {}
        for i, n in enumerate(names):
            if n in few and len(values[n]) <= 2 * buckets:
                cuts[n] = list(values[n][1:])
            else:
                cuts[n] = [c for c in sorted(set(row[f"p{i}"] or [])) if c > row[f"lo{i}"]]
    if cut_point == "mid":
        ends = df.agg(*[f(numeric(df, n)).alias(f"{k}{i}") for i, n in enumerate(names) for k, f in (("lo", F.min), ("hi", F.max))]).first()
        for i, n in enumerate(names):
            edges = sorted({*cuts[n], *(x for x in (ends[f"lo{i}"], ends[f"hi{i}"]) if x is not None)})
            cuts[n] = [(a + b) / 2 for a, b in zip(edges, edges[1:])]
    return cuts


def bin_of(x: Column, cuts: list[float]) -> Column:
    """How many cuts are not above x, by a balanced tree of comparisons (stays in generated code); nulls get the last bin."""

    def tree(lo: int, hi: int) -> Column:
        if lo == hi:
            return F.lit(lo)
        mid = (lo + hi) // 2
        return F.when(x < F.lit(float(cuts[mid])), tree(lo, mid)).otherwise(tree(mid + 1, hi))

    return tree(0, len(cuts)).cast("int") if cuts else F.lit(0)


#: Cuts of all attributes from which on bins are found by halving steps over arrays: that many comparisons fit no generated method.
MANY_CUTS = 1_000


def bin_by_halving(x: Column, cuts: list[float]) -> Column:
    """The same number as bin_of, by steps over an array literal."""
    if not cuts:
        return F.lit(0)
    bits = len(cuts).bit_length()
    own = F.expr("array(" + ", ".join([f"double('{float(c)!r}')" for c in cuts] + ["double('Infinity')"] * ((1 << bits) - 1 - len(cuts))) + ")")
    halves = F.expr("array(" + ", ".join(str(1 << k) for k in reversed(range(bits))) + ")")
    found = F.aggregate(halves, F.lit(0), lambda at, step: F.when(F.element_at(own, at + step) <= x, at + step).otherwise(at))
    return F.when(x.isNull(), F.lit(len(cuts))).otherwise(F.least(found, F.lit(len(cuts))))


def dictionary(df: DataFrame, name: str) -> DataFrame:
    """code, value, fp of an unordered attribute, values in order (a dictionary is for checked cardinalities: one task numbers it)."""
    values = df.select(df[name].cast("string").alias("value")).where("value is not null").distinct()
    return values.withColumn("code", F.row_number().over(Window.orderBy("value")) - 1).withColumn("fp", fingerprint(F.col("value")))


@dataclass
class Prepared:
    """Coded records with what is needed to read the codes."""

    spec: TrainSpec
    params: GrowParams
    binned: DataFrame  # record_id, y, b0.., x0.. (raw ordered values) when local cuts are exact
    cuts: dict[str, list[float]]
    values: dict[str, list[str]]
    exact: bool = False
    hashed: dict[str, int] = field(default_factory=dict)  # attributes coded by fingerprints: about how many values each has

    @property
    def sizes(self) -> list[int]:
        """Rows of statistics that a node has of each attribute, at most (about, for hashed ones)."""
        return [self.hashed[a.name] + 1 if a.name in self.hashed else len((self.cuts if a.kind == ORDERED else self.values)[a.name]) + 1 for a in self.spec.attributes]


def encode(df: DataFrame, spec: TrainSpec, cuts: dict[str, list[float]], values: dict[str, list[str]], raw: bool = False, keep: tuple[str, ...] = (), hashed: Iterable[str] = ()) -> DataFrame:
    """record_id, y and one small code for each attribute.

    Dictionaries are joined by broadcast: they hold the checked cardinalities.  A code is
    -1 where the value is null or unknown; a hashed attribute's code is its fingerprint.
    """
    spark = df.sparkSession
    y = df[spec.target].cast("int") if dict(df.dtypes)[spec.target] == "boolean" else df[spec.target]
    out = df.withColumn("__y", y)
    binning = bin_by_halving if sum(len(c) for c in cuts.values()) > MANY_CUTS else bin_of
    columns = [F.col(spec.record_id).alias("record_id"), F.col("__y").alias("y")]
    for i, a in enumerate(spec.attributes):
        if a.kind == ORDERED:
            columns.append(binning(numeric(df, a.name), cuts[a.name]).alias(f"b{i}"))
            if raw:
                columns.append(numeric(df, a.name).alias(f"x{i}"))
        elif a.name in hashed:
            columns.append(F.coalesce(fingerprint(df[a.name]), F.lit(-1).cast("long")).alias(f"b{i}"))
        else:
            table = spark.createDataFrame([(v, c) for c, v in enumerate(values[a.name])], f"__v{i} string, __c{i} int")
            out = out.join(F.broadcast(table), out[a.name].cast("string") == table[f"__v{i}"], "left")
            columns.append(F.coalesce(F.col(f"__c{i}"), F.lit(-1)).alias(f"b{i}"))
    return out.select(*columns, *[F.col(c) for c in keep])


def dictionaries(df: DataFrame, names: list[str], most: int = 100_000) -> tuple[dict[str, list[str]], dict[str, int]]:
    """(values by attribute, size by attribute of those with more than `most` values, which get none).

    Sizes are estimated before any set is gathered.
    """
    if not names:
        return {}, {}
    text = {n: df[n].cast("string") for n in names}
    row = df.agg(*[F.approx_count_distinct(text[n]).alias(f"d{i}") for i, n in enumerate(names)]).first()
    large = {n: int(row[f"d{i}"]) for i, n in enumerate(names) if row[f"d{i}"] > most}
    few = [n for n in names if n not in large]
    found = df.agg(*[F.collect_set(text[n]).alias(f"v{i}") for i, n in enumerate(few)]).first() if few else None
    return {n: sorted(found[f"v{i}"]) for i, n in enumerate(few)}, large


def prepare(df: DataFrame, spec: TrainSpec, params: GrowParams = GrowParams(), path: str | None = None, keep: tuple[str, ...] = (), fit_on: Column | None = None, lazy: bool = False) -> Prepared:
    """Cuts and dictionaries from all records that have a target (or those of them where fit_on holds), then the coded copy, from which passes read 1-2 bytes an attribute.

    The copy is written to path, or to the shared scratch folder; lazy: not written at
    all, so every pass derives the codes anew.
    """
    spark = df.sparkSession
    df = df.where(df[spec.target].isNotNull() & ~F.isnan(df[spec.target]) if dict(df.dtypes)[spec.target] in ("double", "float") else df[spec.target].isNotNull())
    cores, held = spark.sparkContext.defaultParallelism, None
    if not lazy and len(df.inputFiles()) < cores:  # little input: deal it out, and do not derive it anew for each step
        df = held = df.repartition(cores).persist()
    fit = df if fit_on is None else df.where(fit_on)
    ordered = [a.name for a in spec.attributes if a.kind == ORDERED]
    cuts = equidepth_cuts(fit, ordered, params.buckets, params.cuts, params.accuracy, params.cut_point)
    values, hashed = dictionaries(fit, [a.name for a in spec.attributes if a.kind == UNORDERED], params.max_values)
    exact = params.local_cuts == "exact"
    binned = encode(df, spec, cuts, values, exact, keep, hashed)
    if not lazy:
        path = path or scratch(spark, "coded")
        binned.write.mode("overwrite").parquet(path)
        binned = spark.read.schema(binned.schema).parquet(path)
    if held is not None:
        held.unpersist()
    return Prepared(spec, params, binned, cuts, values, exact, hashed)


def rank_error(df: DataFrame, name: str, cuts: list[float]) -> float:
    """Greatest gap between the share of records below a cut and the nearest step of equal depth."""
    if not cuts:
        return 0.0
    x = numeric(df, name)
    row = df.agg(F.count(x).alias("n"), *[F.sum(F.when(x < F.lit(c), 1).otherwise(0)).alias(f"c{i}") for i, c in enumerate(cuts)]).first()
    buckets = len(cuts) + 1
    return max(abs(row[f"c{i}"] / row["n"] - (i + 1) / buckets) for i in range(len(cuts)))
