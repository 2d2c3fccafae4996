"""The lake: given tables, tables derived from them, and a catalogue of loaders."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_text(spark: SparkSession, path: str, fmt: str = "csv", header: bool = True) -> DataFrame:
    """A CSV or JSON table with inferred types."""
    if fmt == "csv":
        return spark.read.option("header", header).option("inferSchema", True).csv(path)
    return spark.read.json(path)


def jitter(key: Column) -> Column:
    """Arithmetic pseudo-noise in [-.5, .5) from an integer key; SQL engines agree on it."""
    return F.pmod(key * 7919 + 13, F.lit(1000)) / 1000.0 - 0.5


# ---- derived tables


def doc_stats(documents: DataFrame) -> DataFrame:
    """Numbers about texts: words, lines, marks, and how much repeats."""
    words, lines = F.split("text", r"\s+"), F.split("text", "\n")
    n = F.greatest(F.length("text"), F.lit(1))
    share = lambda pattern: F.length(F.regexp_replace("text", pattern, "")) / n
    return documents.select(
        "doc_id", F.size(words).cast("long").alias("n_words"), F.size(lines).cast("long").alias("n_lines"),
        (F.length("text") - F.length(F.regexp_replace("text", "!", ""))).cast("long").alias("excl"),
        F.round(1 - share(r"\|"), 6).alias("pipe_share"), F.round(1 - share("[0-9]"), 6).alias("digit_share"),
        F.round(1 - share("[A-Z]"), 6).alias("upper_share"),
        F.round(F.size(F.array_distinct(words)) / F.size(words), 6).alias("uniq_word_ratio"),
        F.round(F.size(F.array_distinct(lines)) / F.size(lines), 6).alias("uniq_line_ratio"))


def page_stats(pages: DataFrame) -> DataFrame:
    count = lambda needle: (F.length("html") - F.length(F.replace(F.col("html"), F.lit(needle), F.lit("")))) / len(needle)
    return pages.select("page_id", F.length("html").cast("long").alias("html_len"), count("<").cast("long").alias("n_tags"), count("href").cast("long").alias("n_links"))


def conv_stats(conversations: DataFrame) -> DataFrame:
    return conversations.groupBy("conv_id").agg(F.count(F.lit(1)).alias("turns"), F.sum(F.length("text")).alias("chars"))


def embed_wide(embeddings: DataFrame, width: int = 64) -> DataFrame:
    """A vector-valued operator gives one scalar candidate per coordinate."""
    return embeddings.select("vec_id", *[F.col("embedding")[i].cast("double").alias(f"e{i}") for i in range(width)])


def event_k(events: DataFrame) -> DataFrame:
    return events.select("user_id", "event_type", "value", F.get_json_object("props", "$.k").cast("long").alias("k"), F.hour("ts").cast("long").alias("hour"),
                         F.dayofweek("ts").cast("long").alias("dow"))


def noise_table(keys: DataFrame, key: str) -> DataFrame:
    k = F.col(key).cast("long")
    return keys.select(key, *[(F.pmod(k * m + a, F.lit(1000)) / 1000.0).alias(f"noise{i}") for i, (m, a) in enumerate(((6029, 29), (104729, 7), (15485863, 3)))])


def redundant_lineitem(lineitem: DataFrame) -> DataFrame:
    """The same facts under other names: an affine copy of the price and a jittered one."""
    return lineitem.select(F.col("l_orderkey").alias("ref"), (F.col("l_extendedprice") * 2 + 1).alias("amount"),
                           (F.col("l_extendedprice") + jitter(F.col("l_partkey"))).alias("amount_jittered"), F.col("l_returnflag").alias("state"))


# ---- query tables


def q_revenue(orders: DataFrame, lineitem: DataFrame) -> DataFrame:
    """Order -> revenue of its lines in exact hundredths of a cent; orders without lines are left out."""
    cents = F.round(F.col("l_extendedprice") * 100).cast("long") * (100 - F.round(F.col("l_discount") * 100).cast("long"))
    y = lineitem.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg((F.sum(cents).cast("double") / 10000).alias("y"))
    return orders.select("o_orderkey").join(y, "o_orderkey")


def q_spend(customer: DataFrame, orders: DataFrame) -> DataFrame:
    y = orders.groupBy(F.col("o_custkey").alias("c_custkey")).agg((F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).cast("double") / 100).alias("y"))
    return customer.select("c_custkey").join(y, "c_custkey")


def q_sale(lineitem: DataFrame, part: DataFrame) -> DataFrame:
    p = part.select(F.col("p_partkey").alias("k"), "p_retailprice")
    return lineitem.join(p, F.col("l_partkey") == F.col("k")).select("l_partkey", "l_quantity", "l_discount", "l_tax", (F.col("l_quantity") * F.col("p_retailprice")).alias("y"))


def q_big(orders: DataFrame, lineitem: DataFrame) -> DataFrame:
    """1 where the order's revenue is above the median (approximate at scale: the quantile is a mergeable sketch)."""
    q = q_revenue(orders, lineitem)
    mid = q.agg(F.percentile_approx("y", 0.5, 10000).alias("m")).first()["m"]
    return q.select("o_orderkey", (F.col("y") > F.lit(mid)).cast("int").alias("y"))


# ---- catalogue


@dataclass
class Entry:
    table_id: int
    name: str
    loader: Callable[[], DataFrame]


@dataclass
class LakeCatalog:
    """Names and loaders; tables are read when they are asked for."""

    entries: list[Entry] = field(default_factory=list)

    def add(self, name: str, loader: Callable[[], DataFrame]) -> Entry:
        if self.is_indexed(name):
            raise ValueError(f"{name} is in the catalogue")
        e = Entry(max((e.table_id for e in self.entries), default=-1) + 1, name, loader)
        self.entries.append(e)
        return e

    def is_indexed(self, name: str) -> bool:
        return any(e.name == name for e in self.entries)

    def drop(self, name: str) -> None:
        self.entries = [e for e in self.entries if e.name != name]

    def id_of(self, name: str) -> int:
        return next(e.table_id for e in self.entries if e.name == name)

    def table(self, name: str) -> DataFrame:
        return next(e.loader() for e in self.entries if e.name == name)


def base(spark: SparkSession, sf_dir: str, derived: bool = True, noise: bool = True, redundant: bool = False, shards: bool = False) -> LakeCatalog:
    """The given tables as a lake, with tables derived from them."""
    lake, t = LakeCatalog(), lambda n: load(spark, sf_dir, n)
    for name in ("nation", "customer", "supplier", "part", "orders", "lineitem"):
        lake.add(name, lambda name=name: t(name))
    if derived:
        lake.add("event_k", lambda: event_k(t("events")))
        lake.add("doc_stats", lambda: doc_stats(t("documents")))
        lake.add("page_stats", lambda: page_stats(t("pages")))
        lake.add("conv_stats", lambda: conv_stats(t("conversations")))
    if noise:
        lake.add("order_noise", lambda: noise_table(t("orders"), "o_orderkey"))
        lake.add("customer_noise", lambda: noise_table(t("customer"), "c_custkey"))
        lake.add("doc_noise", lambda: noise_table(t("documents"), "doc_id"))
    if redundant:
        lake.add("lines_copy", lambda: redundant_lineitem(t("lineitem")))
    if shards:
        for year in range(1995, 2002):
            lake.add(f"orders_{year}", lambda year=year: t("orders").where(F.year("o_orderdate") == year))
            lake.add(f"lineitem_{year}", lambda year=year: t("lineitem").where(F.year("l_shipdate") == year))
        lake.add("part_price", lambda: t("part").select("p_partkey", "p_retailprice"))
        lake.add("part_shape", lambda: t("part").select("p_partkey", "p_size", "p_type"))
    return lake


def web_like(spark: SparkSession, sf_dir: str, n_tables: int = 100, rows: int = 67) -> LakeCatalog:
    """Many small tables: slices of the orders of about ``rows`` rows each."""
    lake = LakeCatalog()
    for i in range(n_tables):
        lake.add(f"slice_{i}", lambda i=i: load(spark, sf_dir, "orders").where(F.col("o_orderkey").between(i * rows, (i + 1) * rows - 1)))
    return lake
