"""Graphs derived from the given tables: name -> DataFrame (src, dst), and the same rule in SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .words import next_word_pairs

TOKEN = r"([\p{L}]+)"


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def _next_words(df: DataFrame) -> DataFrame:
    words = df.select(F.regexp_extract_all(F.lower("text"), F.lit(TOKEN), F.lit(1)).alias("w")).filter(F.size("w") > 1)
    pairs = words.select(F.explode(F.arrays_zip(F.slice("w", F.lit(1), F.size("w") - 1).alias("src"), F.slice("w", F.lit(2), F.size("w") - 1).alias("dst"))).alias("p"))
    return pairs.select("p.src", "p.dst")


def word_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _next_words(load(spark, sf_dir, "documents", "text"))


def word_next_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return next_word_pairs(load(spark, sf_dir, "documents", "text"))


def conv_next_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return next_word_pairs(load(spark, sf_dir, "conversations", "text"))


def conv_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _next_words(load(spark, sf_dir, "conversations", "text"))


def doc_word(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = load(spark, sf_dir, "documents", "doc_id", "text").select("doc_id", F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(TOKEN), F.lit(1)))).alias("w"))
    return words.select(F.concat(F.lit("d"), "doc_id").alias("src"), F.concat(F.lit("w"), "w").alias("dst"))


def page_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    links = load(spark, sf_dir, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("dst"))
    return links.select(F.concat(F.lit("p"), "page_id").alias("src"), "dst")


def part_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    rows = load(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey").select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(order).alias("dst"))
    return rows.filter("dst is not null and src <> dst")


def part_supp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "lineitem", "l_partkey", "l_suppkey").select(F.concat(F.lit("p"), "l_partkey").alias("src"), F.concat(F.lit("s"), "l_suppkey").alias("dst"))


def user_next(spark: SparkSession, sf_dir: str) -> DataFrame:
    """User -> next user within a day, so no window holds all events."""
    order = Window.partitionBy(F.to_date("ts")).orderBy("ts", "event_id")
    return load(spark, sf_dir, "events", "event_id", "ts", "user_id").select(F.col("user_id").alias("src"), F.lead("user_id").over(order).alias("dst")).filter("dst is not null")


def cust_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    both = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey").join(load(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    return both.select(F.concat(F.lit("c"), "o_custkey").alias("src"), F.concat(F.lit("p"), "l_partkey").alias("dst"))


def hierarchy(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "customer").select(F.concat(F.lit("c"), "c_custkey").alias("src"), F.concat(F.lit("n"), "c_nationkey").alias("dst"))
    s = load(spark, sf_dir, "supplier").select(F.concat(F.lit("s"), "s_suppkey").alias("src"), F.concat(F.lit("n"), "s_nationkey").alias("dst"))
    n = load(spark, sf_dir, "nation").select(F.concat(F.lit("n"), "n_nationkey").alias("src"), F.concat(F.lit("r"), "n_regionkey").alias("dst"))
    return c.unionByName(s).unionByName(n)


def doc_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents that share a trimmed line of 20 characters or more, as a star around the smallest id: no pairs of a group."""
    lines = load(spark, sf_dir, "documents", "doc_id", "text").select("doc_id", F.explode(F.split(F.lower("text"), "\n")).alias("x")).select("doc_id", F.trim("x").alias("x")).filter(F.length("x") >= 20)
    least = lines.groupBy("x").agg(F.min("doc_id").alias("src"), F.max("doc_id").alias("top")).filter("src < top")
    return lines.join(least.select("x", "src"), "x").filter("doc_id > src").select("src", F.col("doc_id").alias("dst"))


def bench_doc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Benchmark item -> documents that share eight consecutive words with it."""

    def grams(name: str, key: str, prefix: str) -> DataFrame:
        words = F.regexp_extract_all(F.lower("text"), F.lit(TOKEN), F.lit(1))
        # words as a lambda variable: else the optimizer puts the expression into the inner lambda, once for each gram
        gram = F.transform(F.array(words), lambda w: F.when(F.size(w) >= 8, F.transform(F.sequence(F.lit(1), F.size(w) - 7), lambda i: F.concat_ws(" ", F.slice(w, i, 8)))))[0]
        return load(spark, sf_dir, name, key, "text").select(F.concat(F.lit(prefix), key).alias(key), F.explode(F.array_distinct(gram)).alias("gram"))

    items = grams("benchmark", "item_id", "b").withColumnRenamed("item_id", "src")
    return grams("documents", "doc_id", "d").withColumnRenamed("doc_id", "dst").join(items, "gram").select("src", "dst")


GRAPHS = {f.__name__: f for f in (word_next, conv_next, doc_word, page_link, part_next, part_supp, user_next, cust_part, hierarchy, doc_dup, bench_doc)}

_GRAMS = r"SELECT DISTINCT '{2}' || id AS id, list_aggregate(w[i:i + 7], 'string_agg', ' ') AS gram FROM (SELECT {1} AS id, regexp_extract_all(lower(text), '[\p{{L}}]+') AS w FROM {0}), unnest(range(1, len(w) - 6)) AS u(i)"
_NEXT = r"SELECT w[i] AS src, w[i + 1] AS dst FROM (SELECT regexp_extract_all(lower(text), '[\p{{L}}]+') AS w FROM {0}), unnest(range(1, len(w))) AS u(i)"
SQL = {
    "word_next": _NEXT.format("documents"),
    "conv_next": _NEXT.format("conversations"),
    "doc_word": r"SELECT 'd' || doc_id AS src, 'w' || unnest(list_distinct(regexp_extract_all(lower(text), '[\p{L}]+'))) AS dst FROM documents",
    "page_link": "SELECT 'p' || page_id AS src, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS dst FROM pages",
    "part_next": "SELECT src, dst FROM (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem) WHERE dst IS NOT NULL AND src <> dst",
    "part_supp": "SELECT 'p' || l_partkey AS src, 's' || l_suppkey AS dst FROM lineitem",
    "user_next": "SELECT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL",
    "cust_part": "SELECT 'c' || o_custkey AS src, 'p' || l_partkey AS dst FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "hierarchy": "SELECT 'c' || c_custkey AS src, 'n' || c_nationkey AS dst FROM customer UNION ALL SELECT 's' || s_suppkey, 'n' || s_nationkey FROM supplier UNION ALL SELECT 'n' || n_nationkey, 'r' || n_regionkey FROM nation",
    "doc_dup": "WITH l AS (SELECT doc_id, trim(x) AS x FROM (SELECT doc_id, unnest(string_split(lower(text), chr(10))) AS x FROM documents) WHERE length(trim(x)) >= 20), g AS (SELECT x, min(doc_id) AS src FROM l GROUP BY x) SELECT src, doc_id AS dst FROM l JOIN g USING (x) WHERE doc_id > src",
    "bench_doc": f"SELECT a.id AS src, b.id AS dst FROM ({_GRAMS.format('benchmark', 'item_id', 'b')}) a JOIN ({_GRAMS.format('documents', 'doc_id', 'd')}) b USING (gram)",
}


def edges(spark: SparkSession, sf_dir: str, graph: str) -> DataFrame:
    return GRAPHS[graph](spark, sf_dir)


#: Undirected edges of some graphs as 64-bit numbers, made without their rows (src, dst).
PAIRS = {"word_next": word_next_pairs, "conv_next": conv_next_pairs}


def pairs(spark: SparkSession, sf_dir: str, graph: str) -> DataFrame | None:
    """(pairs): the graph's undirected edges between different vertices, each once, in stored bytes of 64-bit numbers; None where only (src, dst) are made."""
    return PAIRS[graph](spark, sf_dir) if graph in PAIRS else None


def edges_sql(graph: str) -> str:
    return f"SELECT DISTINCT src, dst FROM ({SQL[graph]})"
