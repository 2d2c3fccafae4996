"""The whole system on the given tables: an index on disk, retrieval from it, and discovery through both."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lakegram.operators import retrieve
from lakegram.operators.index import IndexOptions, SketchIndex, build_index
from lakegram.plans import discover
from lakegram.queries.core import DOC_COLS, REVENUE_SQL, fisher_trace_sql, revenue, sweep_rounds
from lakegram.queries.registry import query
from lakegram.sources.lake import LakeCatalog, doc_stats, load
from lakegram.workloads import _root

NUMERIC = ("l_extendedprice", "l_quantity", "l_discount")
STEM = "lines.l_orderkey."
NAMES = [f"{a}_{c}" for c in NUMERIC for a in ("max", "min", "mean", "median")] + ["max_l_returnflag", "nonzero_l_returnflag"]
FEATS = "num AS (SELECT l_orderkey AS k, count(*) AS n, " + ", ".join(
    f"CAST({'avg' if a == 'mean' else a}({c}) AS DOUBLE) AS {a}_{c}" for c in NUMERIC for a in ("max", "min", "mean", "median")) + """ FROM lineitem GROUP BY 1),
cat AS (SELECT k, max(c) / sum(c)::DOUBLE AS max_l_returnflag, CAST(count(*) AS DOUBLE) AS nonzero_l_returnflag
        FROM (SELECT l_orderkey AS k, l_returnflag, count(*) AS c FROM lineitem GROUP BY 1, 2) GROUP BY k),
feats AS (SELECT num.*, max_l_returnflag, nonzero_l_returnflag FROM num JOIN cat USING (k))"""
LONG = f"{FEATS}, long AS (UNPIVOT (SELECT k, n, {', '.join(NAMES)} FROM feats) ON {', '.join(NAMES)} INTO NAME cand_id VALUE x)"


def _index(spark: SparkSession, lake: LakeCatalog, **kw) -> SketchIndex:
    return build_index(spark, lake, f"{_root(spark)}/system-{uuid.uuid4().hex}", IndexOptions(median="exact", **kw))


def _lines(spark: SparkSession, sf_dir: str) -> SketchIndex:
    """An index of the order lines alone; a key column needs a distinct value for every fifth row."""
    lake = LakeCatalog()
    lake.add("lines", lambda: load(spark, sf_dir, "lineitem").select("l_orderkey", *NUMERIC, "l_returnflag"))
    return _index(spark, lake, min_card=0.2)


def _bare(c: str):
    return F.expr(f"substring({c}, {len(STEM) + 1})")


@query("index_rows_orders", f"WITH {LONG} SELECT CAST(k AS VARCHAR) AS token, n, cand_id, round(x, 5) AS x FROM long")
def index_rows_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every value that the index holds for the orders' lines, named by its catalogue."""
    ix = _lines(spark, sf_dir)
    cat = ix.catalogue().where(F.col("key") == "l_orderkey").select(F.col("table_id").alias("t"), F.col("key_col_id").alias("k"), F.col("pos").alias("p"), "cand_id")
    rows = ix.entries.select("token", "n", "table_id", "key_col_id", F.posexplode("feat").alias("pos", "x"))
    return rows.join(cat, (F.col("t") == F.col("table_id")) & (F.col("k") == F.col("key_col_id")) & (F.col("p") == F.col("pos"))).select("token", "n", _bare("cand_id").alias("cand_id"), F.round("x", 5).alias("x"))


LAKE = {"lines": ("lineitem", ("l_orderkey", "l_quantity")), "orders": ("orders", ("o_orderkey", "o_custkey", "o_orderpriority")), "customer": ("customer", ("c_custkey", "c_nationkey", "c_mktsegment"))}


@query("index_retrieval_topk", "WITH post AS (" + " UNION ALL ".join(
    f"SELECT DISTINCT '{n}' AS table_name, '{c}' AS key, CAST({c} AS VARCHAR) AS token, {i} AS t, {j} AS j FROM {src} WHERE (SELECT count(DISTINCT {c}) FROM {src}) >= 0.01 * (SELECT count(*) FROM {src})"
    for i, (n, (src, cols)) in enumerate(LAKE.items()) for j, c in enumerate(cols)) + """), tok AS (SELECT DISTINCT CAST(c_custkey AS VARCHAR) AS token FROM customer)
SELECT table_name, key, count(*) AS overlap, round(count(*) / (SELECT count(*) FROM tok)::DOUBLE, 6) AS coverage FROM post JOIN tok USING (token)
GROUP BY table_name, key, t, j ORDER BY overlap DESC, t, j LIMIT 3""")
def index_retrieval_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three key columns, by the index's own verdicts, that hold most customer keys."""
    lake = LakeCatalog()
    for n, (src, cols) in LAKE.items():
        lake.add(n, lambda src=src, cols=cols: load(spark, sf_dir, src).select(*cols))
    ix = _index(spark, lake)
    hits = retrieve.overlap_topk(ix.postings(), retrieve.query_tokens(load(spark, sf_dir, "customer"), "c_custkey"), 3)
    names = ix.catalogue().select(F.col("table_id").alias("t"), F.col("key_col_id").alias("k"), F.col("table").alias("table_name"), "key").distinct()
    return hits.join(names, (F.col("t") == F.col("table_id")) & (F.col("k") == F.col("key_col_id"))).select("table_name", "key", "overlap", F.round("coverage", 6).alias("coverage"))


def _found(spark: SparkSession, sf_dir: str) -> discover.DiscoveryResult:
    """From the index through retrieval, pruning, sketches and selection: three features for the orders' revenue."""
    cfg = discover.DiscoveryConfig(k=1, tau_reg=0.0, guard=1.0, budget=3)
    return discover.discover(revenue(spark, sf_dir), discover.QuerySpec("o_orderkey", "y"), _lines(spark, sf_dir), cfg)


Z = f"""WITH {LONG}, {REVENUE_SQL}, q AS (SELECT k FROM rev), m AS (SELECT cand_id, avg(x) AS mx, stddev_pop(x) AS sx FROM long JOIN q USING (k) GROUP BY 1),
z AS (SELECT cand_id, k, (x - mx) / sx AS z FROM long JOIN q USING (k) JOIN m USING (cand_id) WHERE sx > 0)"""


@query("discover_orders", sweep_rounds(Z, 3) + " " + " UNION ALL ".join(f"SELECT {r} AS round, p AS cand_id, round(loss, 5) AS loss FROM b{r}" for r in (1, 2, 3)))
def discover_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(r[0], r[1], float(r[2])) for r in _found(spark, sf_dir).trace.rows]
    return spark.createDataFrame(rows, "round int, cand_id string, loss double").select("round", _bare("cand_id").alias("cand_id"), F.round("loss", 5).alias("loss"))


@query("discover_augmented", sweep_rounds(Z, 3) + " SELECT CAST(rev.k AS BIGINT) AS o_orderkey, " + ", ".join(f"round(f{r}.x, 5) AS x{r}" for r in (1, 2, 3)) + " FROM rev " + " ".join(
    f"LEFT JOIN (SELECT k, x FROM long JOIN b{r} ON cand_id = p) f{r} ON f{r}.k = rev.k" for r in (1, 2, 3)))
def discover_augmented(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The query table with the selected features beside it: every row, in the order of the picks."""
    r = _found(spark, sf_dir)
    return r.augmented.select(F.col("o_orderkey").cast("long").alias("o_orderkey"), *[F.round(F.col(f"`{f.cand_id}`"), 5).alias(f"x{i}") for i, f in enumerate(r.selected, 1)])


@query("discover_quality", fisher_trace_sql(3, "'docs.doc_id.mean_' || p"))
def discover_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Discovery for a class target: numbers about the documents, indexed by document, that tell the quality labels apart."""
    lake = LakeCatalog()
    lake.add("docs", lambda: doc_stats(load(spark, sf_dir, "documents")).select("doc_id", *DOC_COLS))
    labels = load(spark, sf_dir, "labels").select("doc_id", "quality")
    cfg = discover.DiscoveryConfig(k=1, tau_cls=0.0, budget=3)
    found = discover.discover(labels, discover.QuerySpec("doc_id", "quality", "classification"), _index(spark, lake, min_card=0.9, aggs=("mean",)), cfg)
    rows = [(r[0], r[1], float(r[2])) for r in found.trace.rows]
    return spark.createDataFrame(rows, "round int, cand_id string, loss double").select("round", "cand_id", F.round("loss", 5).alias("loss"))


@query("index_concordance_orders", f"""WITH {LONG}, {REVENUE_SQL}, t AS (SELECT cand_id, md5(CAST(k AS VARCHAR)) AS h, x >= avg(x) OVER (PARTITION BY cand_id) AS up FROM long
  QUALIFY row_number() OVER (PARTITION BY cand_id ORDER BY md5(CAST(k AS VARCHAR))) <= 512),
o AS (SELECT md5(CAST(k AS VARCHAR)) AS h, y >= (SELECT avg(y) FROM rev) AS up FROM rev)
SELECT cand_id, round(sin(pi() / 2 * sum(CASE WHEN t.up = o.up THEN 1 ELSE -1 END) / count(*)), 6) AS score FROM t JOIN o USING (h) GROUP BY 1""")
def index_concordance_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every indexed feature's association with the orders' revenue, from the hashes that the index holds."""
    lake = LakeCatalog()
    lake.add("lines", lambda: load(spark, sf_dir, "lineitem").select("l_orderkey", *NUMERIC, "l_returnflag"))
    ix = _index(spark, lake, min_card=0.2, concordance=512)
    keys = sorted({(f.table_id, f.key_col_id) for f in ix.features if f.key == "l_orderkey"})
    got = discover.hashed_scores(ix, keys, revenue(spark, sf_dir), discover.QuerySpec("o_orderkey", "y"))
    return got.select(_bare("cand_id").alias("cand_id"), F.round("score", 6).alias("score"))
