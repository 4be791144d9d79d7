"""Training frames from the given tables: record_id, y, attributes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grove.plans.schema import ORDERED, UNORDERED, AttributeSpec, TrainSpec
from grove.sources.tables import table


def spec(y_task: str, ordered: list[str], unordered: list[str]) -> TrainSpec:
    return TrainSpec("record_id", "y", tuple([AttributeSpec(n, ORDERED) for n in ordered] + [AttributeSpec(n, UNORDERED) for n in unordered]), y_task)


def cluster_id(column: Column, clusters: int = 500) -> Column:
    """Folds a key of high cardinality to so many clusters."""
    return F.concat(F.lit("k"), F.pmod(column, F.lit(clusters)).cast("string"))


def cluster_stats(df: DataFrame, cluster: str, y: str) -> DataFrame:
    """Properties of each cluster, to be joined back as attributes."""
    return df.groupBy(cluster).agg(F.count("*").alias("cluster_n"), F.avg(y).alias("cluster_mean"))


def line_id(lineitem: DataFrame) -> Column:
    """Order and line number repeat; the whole row does not."""
    return F.xxhash64(*lineitem.columns)


STAR_ORDERED = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]
STAR_UNORDERED = ["l_linestatus", "l_returnflag", "o_orderpriority", "p_type", "n_name", "part_cluster"]
STAR_SPEC = spec("binary", STAR_ORDERED, STAR_UNORDERED)
NOISE_SPEC = spec("binary", STAR_ORDERED, [c for c in STAR_UNORDERED if c != "l_returnflag"])
PRICE_SPEC = spec("regression", STAR_ORDERED, STAR_UNORDERED)


def star(spark: SparkSession, sf_dir: str, merge: bool = False) -> DataFrame:
    """Lines joined to orders (by key, the large side) and to the dimensions."""
    line, orders, customer, nation, part = (table(spark, sf_dir, t) for t in ("lineitem", "orders", "customer", "nation", "part"))
    line = line.withColumn("record_id", line_id(line))
    orders = orders.select("o_orderkey", "o_custkey", "o_orderpriority")
    out = line.join(orders.hint("merge") if merge else orders, line["l_orderkey"] == orders["o_orderkey"])
    out = out.join(customer.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(nation.select("n_nationkey", "n_name")), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 nations
    out = out.join(part.select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    return out.withColumn("part_cluster", cluster_id(F.col("l_partkey")))


def star_clicks(spark: SparkSession, sf_dir: str, merge: bool = False) -> DataFrame:
    """0/1 label: net price of 50,000 or more."""
    return star(spark, sf_dir, merge).select("record_id", (F.col("l_extendedprice") * (1 - F.col("l_discount")) >= 50000).cast("int").alias("y"), *STAR_ORDERED, *STAR_UNORDERED)


def star_noise(spark: SparkSession, sf_dir: str) -> DataFrame:
    return star(spark, sf_dir).select("record_id", (F.col("l_returnflag") == "R").cast("int").alias("y"), *STAR_ORDERED, *[c for c in STAR_UNORDERED if c != "l_returnflag"])


def star_price(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Net price with tax in whole cents."""
    cents = F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")) * (1 + F.col("l_tax")) * 100).cast("long")
    return star(spark, sf_dir).select("record_id", cents.alias("y"), *STAR_ORDERED, *STAR_UNORDERED)


def bounce_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clicks; y = 1 if the user's next event is a view."""
    e = table(spark, sf_dir, "events")
    by_user = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = e.select("event_id", "event_type", "value", F.hour("ts").alias("hour"), (F.dayofweek("ts") - 1).alias("weekday"), F.get_json_object("props", "$.k").cast("int").alias("k"), F.lead("event_type").over(by_user).alias("next_type"), F.coalesce(F.lag("event_type").over(by_user), F.lit("none")).alias("previous_type"), ((F.unix_micros(F.col("ts").cast("timestamp")) - F.lag(F.unix_micros(F.col("ts").cast("timestamp"))).over(by_user)) / 1e6).alias("gap"))
    return e.where("event_type = 'click' and next_type is not null").select(F.col("event_id").alias("record_id"), (F.col("next_type") == "view").cast("int").alias("y"), "hour", "weekday", "value", "k", "gap", "previous_type")


BOUNCE_SPEC = spec("binary", ["hour", "weekday", "value", "k", "gap"], ["previous_type"])


def text_features(df: DataFrame, column: str = "text") -> DataFrame:
    """Surface shares of a text; all from built-in functions."""
    t = F.coalesce(df[column], F.lit(""))
    n = F.greatest(F.length(t), F.lit(1))
    words = F.filter(F.split(t, "[ \n]+"), lambda w: w != "")
    count = F.greatest(F.size(words), F.lit(1))
    return df.withColumns({
        "n_words": F.size(words).cast("long"),
        "n_lines": (F.size(F.split(t, "\n"))).cast("long"),
        "non_letter": F.regexp_count(t, F.lit(r"[^\p{L}\s]")) / n,
        "digits": F.regexp_count(t, F.lit("[0-9]")) / n,
        "distinct_words": F.size(F.array_distinct(words)) / count,
        "word_length": F.length(F.concat_ws("", words)) / count,
    })


DOC_ORDERED = ["n_chars", "n_words", "n_lines", "non_letter", "digits", "distinct_words", "word_length"]
DOC_SPEC = spec("binary", DOC_ORDERED, ["lang", "source"])


def document_quality(spark: SparkSession, sf_dir: str, label: str = "quality") -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    joined = text_features(docs.join(labels, "doc_id"))
    return joined.select(F.col("doc_id").alias("record_id"), F.col(label).alias("y"), *DOC_ORDERED, "lang", "source")


PART_SPEC = spec("regression", ["p_size"], ["cluster", "p_brand", "p_type", "p_name"])


def part_prices(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "part")
    return p.select(F.col("p_partkey").alias("record_id"), F.round(F.col("p_retailprice") * 100).cast("long").alias("y"), "p_size", cluster_id(F.col("p_partkey")).alias("cluster"), "p_brand", "p_type", "p_name")


URL_SPEC = spec("regression", ["url_length"], ["url", "host", "language"])


def page_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "pages")
    return p.select(F.col("page_id").alias("record_id"), F.length("html").cast("long").alias("y"), F.length("url").alias("url_length"), "url", F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), F.regexp_extract("url", "://[^/]*/([a-z]+)/", 1).alias("language"))


def embedding_dims(spark: SparkSession, sf_dir: str, label: int = 0) -> DataFrame:
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").alias("record_id"), (F.col("label") == label).cast("int").alias("y"), *[F.element_at("embedding", i + 1).cast("double").alias(f"e{i}") for i in range(64)])


EMBEDDING_SPEC = spec("binary", [f"e{i}" for i in range(64)], [])


def turn_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "conversations")
    return c.select(F.xxhash64("conv_id", "turn").alias("record_id"), (F.col("role") == "user").cast("int").alias("y"), "turn", F.length("text").alias("n_chars"), F.regexp_count("text", F.lit(r"\?")).alias("questions"))


TURN_SPEC = spec("binary", ["turn", "n_chars", "questions"], [])


def word_grams(df: DataFrame, key: str, column: str, n: int = 8) -> DataFrame:
    """key and hash of every n words in a row."""
    words = F.filter(F.split(F.lower(F.coalesce(df[column], F.lit(""))), "[ \n]+"), lambda w: w != "")
    return df.select(df[key], words.alias("w")).where(F.size("w") >= n).select(key, F.explode(F.transform(F.sequence(F.lit(1), F.size("w") - (n - 1)), lambda i: F.xxhash64(F.array_join(F.slice(F.col("w"), i, n), " ")))).alias("h"))


def clean_documents(spark: SparkSession, sf_dir: str, n: int = 8) -> DataFrame:
    """Documents that share no n words in a row with the evaluation set."""
    docs, bench = table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")
    hit = word_grams(docs, "doc_id", "text", n).join(word_grams(bench, "item_id", "text", n).select("h").distinct(), "h", "left_semi").select("doc_id").distinct()
    return docs.join(hit, "doc_id", "left_anti")


EXAMPLE = [(0, 10, 100), (10, 21, 0), (21, 32, 1), (32, 44, 5), (44, 55, 6), (55, 63, 20), (63, 70, 21), (70, 85, 26), (85, 100, 28)]
EXAMPLE_SPEC = spec("regression", ["x"], [])


def worked_example(spark: SparkSession) -> DataFrame:
    """100 records whose tree has branches of 10 / 90, 45 / 45, 22 / 23 and 15 / 30 records."""
    y = F.lit(0)
    for lo, hi, value in EXAMPLE:
        y = F.when((F.col("id") >= lo) & (F.col("id") < hi), value).otherwise(y)
    return spark.range(100).select(F.col("id").alias("record_id"), y.cast("long").alias("y"), F.col("id").cast("double").alias("x"))
