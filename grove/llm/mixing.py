"""Mixing sources to target weights: hierarchical token budgets, filled from seeded epochs.  DataFrame functions only.

The tree is domain, language, source.  A node's capacity is what its documents hold,
times the epochs allowed.  From the root down, a node's budget is shared among its
children by weight; a child that cannot use its share is filled and the rest goes to
its siblings (water filling by the order of capacity over weight, in exact integers).
As capacities are sums over subtrees, a shortage reaches an ancestor's other children
only when all siblings are full.  A leaf reads whole epochs, then a prefix of one more
epoch in the order of a seeded hash, cut to the exact token.

The prefix needs no sort of a whole leaf: token sums of 64 hash ranges find the one range
where the budget ends, those of 64 ranges inside it a narrower one, and so on, as many
times as the number of documents asks for; only the documents of the last are ordered.

Defined results: null languages and sources are '' ; a null or empty text has no tokens
and is never taken; repeated rows are taken each by itself; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grove.llm.common import WORD, as_text, small, stored, table

DOMAIN_WEIGHTS = {"d0": 4, "d1": 3, "d2": 2, "d3": 1}
LANG_WEIGHTS = {"en": 4, "de": 2, "fr": 2, "es": 2}
BUDGET_PERCENT, MAX_EPOCHS, SEED = 60, 2, 17
#: Bits of one narrowing step, and documents that the last range holds on average, at most.
STEP_BITS, LAST_ROWS = 6, 256
HASH_BITS = 60
LEVELS = ("domain", "lang", "source")


def domain_of(source: Column) -> Column:
    """Domain by the number that ends a source's name, modulo 4; d0 without one."""
    digits = F.regexp_extract(source, "([0-9]{1,9})$", 1)
    return F.concat(F.lit("d"), (F.when(digits == "", F.lit(0)).otherwise(F.expr("try_cast(regexp_extract(source, '([0-9]{1,9})$', 1) as int)")) % 4).cast("string"))


def weight_of(column: Column, weights: dict[str, int]) -> Column:
    out = F.lit(1)
    for name, w in weights.items():
        out = F.when(column == name, F.lit(w)).otherwise(out)
    return out.cast("long")


def supply(docs: DataFrame, *extra: str) -> DataFrame:
    """doc_id, domain, lang, source, n_tokens of every row."""
    base = docs.select(docs["doc_id"], F.coalesce(docs["lang"].cast("string"), F.lit("")).alias("lang"), F.coalesce(docs["source"].cast("string"), F.lit("")).alias("source"), F.regexp_count(as_text(docs), F.lit(WORD)).cast("long").alias("n_tokens"), *extra)
    return base.select("doc_id", domain_of(F.col("source")).alias("domain"), "lang", "source", "n_tokens", *extra)


def shared(children: DataFrame, parent: list[str], child: str) -> DataFrame:
    """children: parent keys, child, cap, w, budget (the parent's).  Replaces budget by each child's own, in exact integers."""
    among = Window.partitionBy(*parent) if parent else Window.partitionBy(F.lit(0))
    rising = among.orderBy(F.col("cap") / F.col("w"), F.col(child))
    big = lambda c: F.col(c).cast("decimal(19,0)")
    ranked = children.withColumn("before", F.coalesce(F.sum("cap").over(rising.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).withColumn("open", F.sum("w").over(rising.rowsBetween(0, Window.unboundedFollowing)))
    ranked = ranked.withColumn("left", F.col("budget") - F.col("before")).withColumn("full", big("left") * big("w") >= big("cap") * big("open"))
    held = ranked.withColumn("rest", F.col("budget") - F.coalesce(F.sum(F.when(F.col("full"), F.col("cap"))).over(among), F.lit(0))).withColumn("weights", F.sum(F.when(~F.col("full"), F.col("w"))).over(among))
    held = held.withColumn("own", F.when(F.col("full"), F.col("cap")).otherwise(F.expr("(cast(rest as decimal(19,0)) * cast(w as decimal(19,0))) div cast(weights as decimal(19,0))")))
    held = held.withColumn("odd", F.col("budget") - F.sum("own").over(among)).withColumn("place", F.row_number().over(among.orderBy("full", child)))
    return held.select(*parent, child, "cap", "w", (F.col("own") + F.when(~F.col("full") & (F.col("place") <= F.col("odd")), 1).otherwise(0)).alias("budget"))


def leaf_budgets(leaves: DataFrame, percent: int = BUDGET_PERCENT, epochs: int = MAX_EPOCHS) -> DataFrame:
    """leaves: domain, lang, source, tokens.  Adds cap and budget."""
    leaves = leaves.withColumn("cap", F.col("tokens") * epochs)
    weights = {"domain": weight_of(F.col("domain"), DOMAIN_WEIGHTS), "lang": weight_of(F.col("lang"), LANG_WEIGHTS), "source": F.lit(1).cast("long")}
    total = leaves.agg(F.least(F.floor(F.sum("tokens") * percent / 100).cast("long"), F.sum("cap")).alias("budget"))
    above, parent = total, []
    for level in LEVELS:
        nodes = leaves.groupBy(*parent, level).agg(F.sum("cap").alias("cap")).withColumn("w", weights[level])
        nodes = nodes.join(above, parent) if parent else nodes.crossJoin(F.broadcast(above))  # one row at the root
        shares = shared(nodes, parent, level)
        parent = [*parent, level]
        above = shares.select(*parent, "budget")
    return leaves.join(above, list(LEVELS))


def epoch_hash(epoch: Column, seed: int) -> Column:
    """60 bits that order the documents of an epoch."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", F.lit(str(seed)), epoch.cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))), 1, 15), 16, 10).cast("long")


def mixed(docs: DataFrame, percent: int = BUDGET_PERCENT, epochs: int = MAX_EPOCHS, seed: int = SEED) -> DataFrame:
    """Per row: doc_id, domain, lang, source, n_tokens, full_epochs, partial_tokens, take_tokens."""
    return taken(stored(supply(docs)), percent, epochs, seed)


def steps_for(rows: int) -> int:
    """Narrowing steps after which a range holds LAST_ROWS documents or fewer, on average."""
    steps = 1
    while rows > LAST_ROWS << (STEP_BITS * steps) and STEP_BITS * (steps + 1) <= HASH_BITS:
        steps += 1
    return steps


def taken(rows: DataFrame, percent: int, epochs: int, seed: int) -> DataFrame:
    """rows: doc_id, LEVELS, n_tokens and any others; adds full_epochs, partial_tokens and take_tokens to each."""
    leaf = list(LEVELS)
    columns = rows.columns
    totals = stored(rows.groupBy(*leaf).agg(F.sum("n_tokens").alias("tokens"), F.count("*").alias("docs")))
    steps = steps_for(totals.agg(F.max("docs")).first()[0] or 0)
    plan = leaf_budgets(totals.select(*leaf, "tokens"), percent, epochs).withColumn("full_epochs", F.when(F.col("tokens") > 0, F.expr("budget div tokens")).otherwise(F.lit(0)).cast("long")).withColumn("rest", F.col("budget") - F.col("full_epochs") * F.col("tokens"))
    # the range where a leaf's budget ends: all its documents at first; `passed` tokens lie before it
    ends = stored(plan.select(*leaf, "full_epochs", "rest", F.lit(0).cast("long").alias("last"), F.lit(0).cast("long").alias("passed")))
    light = rows.select("doc_id", *leaf, "n_tokens")
    for step in range(1, steps + 1):
        bits = HASH_BITS - STEP_BITS * step
        marked = light.join(small(ends), leaf).withColumn("range", F.shiftright(epoch_hash(F.col("full_epochs"), seed), bits)).where(F.shiftright("range", STEP_BITS) == F.col("last"))
        ranges = marked.groupBy(*leaf, "full_epochs", "rest", "passed", "range").agg(F.sum("n_tokens").alias("held"))
        up_to = Window.partitionBy(*leaf).orderBy("range")
        until = ranges.withColumn("passed", F.col("passed") + F.sum("held").over(up_to) - F.col("held"))
        # a leaf without rest ends before its first range: -1 keeps it out of every later one
        found = until.where((F.col("passed") < F.col("rest")) & (F.col("passed") + F.col("held") >= F.col("rest"))).select(*leaf, F.col("range").alias("new_last"), F.col("passed").alias("new_passed"))
        ends = stored(ends.join(found, leaf, "left").select(*leaf, "full_epochs", "rest", F.coalesce("new_last", F.lit(-1).cast("long")).alias("last"), F.coalesce("new_passed", "passed").alias("passed")))
    placed = rows.join(small(ends), leaf).withColumn("h", epoch_hash(F.col("full_epochs"), seed)).withColumn("range", F.shiftright("h", HASH_BITS - STEP_BITS * steps))
    inside = F.col("range") == F.col("last")
    # only the documents of the last range are ordered; all others stay with their own row
    within = Window.partitionBy(*leaf).orderBy("h", "doc_id", "n_tokens").rowsBetween(Window.unboundedPreceding, -1)
    at_end = placed.where(inside).withColumn("seen", F.col("passed") + F.coalesce(F.sum("n_tokens").over(within), F.lit(0))).withColumn("partial_tokens", F.greatest(F.lit(0), F.least(F.col("n_tokens"), F.col("rest") - F.col("seen"))).cast("long"))
    others = placed.where(~inside).withColumn("partial_tokens", F.when(F.col("range") < F.col("last"), F.col("n_tokens")).otherwise(F.lit(0)).cast("long"))
    out = [*columns, "full_epochs", "partial_tokens"]
    return at_end.select(*out).unionAll(others.select(*out)).withColumn("take_tokens", F.col("full_epochs") * F.col("n_tokens") + F.col("partial_tokens"))


def op10_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixed(table(spark, sf_dir, "documents"))


#: Share and epochs of the pipeline's stage: nothing is read twice there.
STAGE_PERCENT, STAGE_EPOCHS = 90, 1


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents of which the mix takes a token stay, whole.  The document cut by a budget's end stays too."""
    # each row's own columns ride along in a struct, so equal rows are chosen one by one and no name can clash
    carried = docs.select("doc_id", "lang", "source", "text", F.struct(*[docs[c] for c in docs.columns]).alias("carry"))
    kept = taken(stored(supply(carried, "carry")), STAGE_PERCENT, STAGE_EPOCHS, SEED).where("take_tokens > 0")
    return kept.select(*[F.col("carry").getField(c).alias(c) for c in docs.columns])


def _level(name: str, source: str, above: str, parent: list[str], child: str, weight: str) -> str:
    keys = ", ".join([*parent, child])
    by = f"PARTITION BY {', '.join(parent)}" if parent else ""
    join = f"JOIN {above} USING ({', '.join(parent)})" if parent else f"CROSS JOIN {above}"
    return f"""
{name}0 AS (SELECT {keys}, sum(cap)::BIGINT AS cap, any_value({weight})::BIGINT AS w FROM leaves GROUP BY {keys}),
{name}1 AS (SELECT n.*, budget, coalesce(sum(cap) OVER (r ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::HUGEINT AS passed, sum(w) OVER (r ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)::HUGEINT AS open
  FROM {name}0 n {join} WINDOW r AS ({by} ORDER BY cap::DOUBLE / w, {child})),
{name}2 AS (SELECT *, (budget - passed) * w >= cap::HUGEINT * open AS filled FROM {name}1),
{name}3 AS (SELECT *, (budget - coalesce(sum(CASE WHEN filled THEN cap END) OVER ({by}), 0))::HUGEINT AS rest, sum(CASE WHEN NOT filled THEN w END) OVER ({by})::HUGEINT AS ws FROM {name}2),
{name}4 AS (SELECT *, CASE WHEN filled THEN cap::HUGEINT ELSE (rest * w) // ws END AS own FROM {name}3),
{name} AS (SELECT {keys}, (own + CASE WHEN NOT filled AND place <= odd THEN 1 ELSE 0 END)::BIGINT AS budget FROM
  (SELECT *, budget - sum(own) OVER ({by}) AS odd, row_number() OVER ({by} ORDER BY filled, {child}) AS place FROM {name}4)),"""


def _weights(column: str, weights: dict[str, int]) -> str:
    return f"CASE {column} " + " ".join(f"WHEN '{k}' THEN {v}" for k, v in weights.items()) + " ELSE 1 END"


ORACLE_SQL = f"""
WITH d AS (SELECT doc_id, 'd' || (coalesce(try_cast(regexp_extract(coalesce(source, ''), '([0-9]{{1,9}})$', 1) AS INT), 0) % 4)::VARCHAR AS domain, coalesce(lang, '') AS lang, coalesce(source, '') AS source,
                  len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::BIGINT AS n_tokens FROM documents),
leaves AS (SELECT domain, lang, source, sum(n_tokens)::BIGINT AS tokens, sum(n_tokens)::BIGINT * {MAX_EPOCHS} AS cap FROM d GROUP BY ALL),
total AS (SELECT least(sum(tokens) * {BUDGET_PERCENT} // 100, sum(cap))::BIGINT AS budget FROM leaves),
{_level("a", "leaves", "total", [], "domain", _weights("domain", DOMAIN_WEIGHTS))}
{_level("b", "leaves", "a", ["domain"], "lang", _weights("lang", LANG_WEIGHTS))}
{_level("c", "leaves", "b", ["domain", "lang"], "source", "1")}
plan AS (SELECT domain, lang, source, CASE WHEN tokens > 0 THEN budget // tokens ELSE 0 END AS full_epochs, CASE WHEN tokens > 0 THEN budget % tokens ELSE 0 END AS rest FROM leaves JOIN c USING (domain, lang, source)),
o AS (SELECT d.*, full_epochs, rest, coalesce(sum(n_tokens) OVER (PARTITION BY d.domain, d.lang, d.source ORDER BY ('0x' || substr(md5('{SEED}:' || full_epochs || ':' || doc_id), 1, 15))::BIGINT, doc_id, n_tokens ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS seen FROM d JOIN plan USING (domain, lang, source))
SELECT doc_id, domain, lang, source, n_tokens, full_epochs::BIGINT AS full_epochs, greatest(0, least(n_tokens, rest - seen))::BIGINT AS partial_tokens,
       (full_epochs * n_tokens + greatest(0, least(n_tokens, rest - seen)))::BIGINT AS take_tokens FROM o
"""
