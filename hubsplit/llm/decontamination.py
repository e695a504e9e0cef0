r"""Benchmark decontamination by winnowing, with DataFrame functions only.

A document keeps, of every run of w consecutive k-gram hashes, the least one. With w + k - 1 equal to the window
length of 13 words, every shared span of 13 words holds a kept k-gram, so nothing that long is missed. Kept hashes are joined
with the k-gram hashes of the benchmark; each survivor is extended to the windows around it, which are compared as
text. Items shorter than a window are windows of their own length and get their own pass, of the same guarantee.

Defined results: null or word-less texts have no words and are never contaminated; word-less items never
occur; repeated rows of one document get the same values; repeated items of one id count once; an empty table gives
an empty result, an empty benchmark no hits; other columns are ignored.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import as_row, ascii_lower, let, table

WINDOW = 13
GRAM = 4
#: Rows of benchmark fingerprints or windows up to which they are broadcast (some 50 MB); beyond, the join shuffles.
BROADCAST_ROWS = 500_000
NOT_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


#: A mark packs the upper bits of a hash above the word's number, so the least mark of a run names its leftmost place.
PLACE_BITS = 30


def words(text: Column) -> Column:
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), NOT_WORD), "")


def _shift(a: Column, by: int) -> Column:
    return F.slice(a, by + 1, F.greatest(F.size(a) - by, F.lit(0)))


def gram_hashes(hashes: Column, k: int) -> Column:
    """Hash of the k words from each position, empty if there are fewer words; built by doubling, a pass for each bit of k."""

    def grow(built: Column | None, size: int, power: Column, bit: int) -> Column:
        if k >> bit & 1:
            if built is None:
                built, size = power, 1 << bit
            else:
                built, size = F.zip_with(power, _shift(built, 1 << bit), lambda a, b: F.xxhash64(a, b)), size + (1 << bit)
        if size == k:
            return F.slice(built, F.lit(1), F.greatest(F.size(hashes) - k + 1, F.lit(0)))
        double = F.zip_with(power, _shift(power, 1 << bit), lambda a, b: F.xxhash64(a, b))
        if built is None:
            return let(double, lambda d: grow(None, 0, d, bit + 1))
        return let(built, lambda g: let(double, lambda d: grow(g, size, d, bit + 1)))

    return grow(None, 0, hashes, 0)


def gram_key(h: Column) -> Column:
    return F.shiftrightunsigned(h, PLACE_BITS + 1)


def kept_marks(grams: Column, w: int) -> Column:
    """The least mark of each run of w grams, once: sliding minima by doubling."""

    def least_of(marks: Column, size: int) -> Column:
        step = min(size, w - size)
        if step == 0:
            return F.array_distinct(F.slice(marks, F.lit(1), F.greatest(F.size(grams) - w + 1, F.lit(0))))
        return let(F.zip_with(marks, _shift(marks, step), lambda a, b: F.least(a, b)), lambda m: least_of(m, size + step))

    return let(F.transform(grams, lambda h, i: F.shiftleft(gram_key(h), PLACE_BITS).bitwiseOR(i.cast("long"))), lambda m: least_of(m, 1))


def winnowed(docs: DataFrame, length: int, k: int) -> DataFrame:
    """Kept k-grams of every document: (doc_id, text_hash, h, p, around); around: the words of all windows with the gram at p, null beyond the text."""
    reach = length - k

    def mark(ws: Column, m: Column) -> Column:
        return let(
            m.bitwiseAND(F.lit((1 << PLACE_BITS) - 1)).cast("int"),
            lambda p: F.struct(F.shiftright(m, PLACE_BITS).alias("h"), p.alias("p"), F.array(*[F.get(ws, p + j) for j in range(-reach, length)]).alias("around")),
        )

    def marks(ws: Column) -> Column:
        return let(
            F.transform(ws, lambda x: F.xxhash64(x)),
            lambda hw: let(gram_hashes(hw, k), lambda g: let(kept_marks(g, reach + 1), lambda kept: F.transform(kept, lambda m: mark(ws, m)))),
        )

    found = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), let(words(F.col("text")), marks).alias("marks"))
    # The outer explode: before a plain one the optimizer filters by the array's size and evaluates the whole array anew for that.
    return found.select("doc_id", "text_hash", F.explode_outer("marks").alias("m")).filter("m is not null").select("doc_id", "text_hash", "m.h", "m.p", "m.around")


def _sized(df: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def occurrences(docs: DataFrame, items: DataFrame, length: int, k: int) -> DataFrame:
    """(doc_id, text_hash, s, n, items): windows of ``length`` words of the items that occur in the document at word s."""
    reach = length - k
    windows = items.select("item_id", F.explode(F.transform(F.sequence(F.lit(0), F.size("ws") - length), lambda i: F.array_join(F.slice(F.col("ws"), i + 1, length), " "))).alias("window"))
    windows = windows.groupBy("window").agg(F.collect_set("item_id").alias("items"))
    grams = items.select(F.explode(let(F.transform("ws", lambda x: F.xxhash64(x)), lambda hw: F.transform(gram_hashes(hw, k), gram_key))).alias("h")).distinct()
    n, n_windows = grams.count(), windows.count()
    near = winnowed(docs, length, k).join(_sized(grams, n), "h", "left_semi")
    inside = F.filter(F.sequence(F.lit(0), F.lit(reach)), lambda j: F.get("around", j).isNotNull() & F.get("around", j + length - 1).isNotNull())
    near = near.select(
        "doc_id", "text_hash", F.explode(F.transform(inside, lambda j: F.struct((F.col("p") - reach + j).alias("s"), F.array_join(F.slice("around", j + 1, length), " ").alias("window")))).alias("x")
    )
    hits = near.select("doc_id", "text_hash", "x.s", "x.window").join(_sized(windows, n_windows), "window")
    return hits.select("doc_id", "text_hash", "s", F.lit(length).alias("n"), "items").dropDuplicates(["doc_id", "text_hash", "s", "n"])


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, gram: int = GRAM) -> DataFrame:
    """One row per document: n_words, n_hit, n_items, item_ids, contaminated."""
    items = benchmark.select("item_id", words(F.col("text")).alias("ws")).filter(F.size("ws") > 0)
    short = [r[0] for r in items.filter(F.size("ws") < window).select(F.size("ws")).distinct().collect()]  # fewer than ``window`` numbers
    parts = [occurrences(docs, items.filter(F.size("ws") >= window), window, min(gram, window))]
    parts += [occurrences(docs, items.filter(F.size("ws") == n), n, min(gram, n)) for n in sorted(short)]
    per_doc = (
        reduce(DataFrame.unionByName, parts)
        .groupBy("doc_id", "text_hash")
        .agg(F.collect_set(F.struct("s", "n")).alias("hits"), F.array_distinct(F.flatten(F.collect_set("items"))).alias("item_ids"))
        .select(
            F.col("doc_id").alias("_doc_id"),
            F.col("text_hash").alias("_text_hash"),
            F.size(F.array_distinct(F.flatten(F.transform("hits", lambda x: F.sequence(x["s"], x["s"] + x["n"] - 1))))).cast("long").alias("n_hit"),
            "item_ids",
        )
    )
    counted = docs.select("doc_id", F.xxhash64("text").alias("text_hash"), F.size(words(F.col("text"))).cast("long").alias("n_words"))
    out = counted.join(per_doc, F.col("doc_id").eqNullSafe(F.col("_doc_id")) & (F.col("text_hash") == F.col("_text_hash")), "left")
    n_hit = F.coalesce("n_hit", F.lit(0).cast("long"))
    item_ids = F.coalesce("item_ids", F.array().cast(per_doc.schema["item_ids"].dataType))
    out = out.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size(item_ids).cast("long").alias("n_items"), item_ids.alias("item_ids"), "text_hash")
    return out.withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents that aren't contaminated, with all their columns."""
    bad = contamination(docs.select("doc_id", "text"), benchmark).filter("contaminated").select(F.col("doc_id").alias("_doc_id"), F.col("text_hash").alias("_text_hash")).distinct()
    keyed = docs.select(as_row(docs), F.col("doc_id").alias("_id"), F.xxhash64("text").alias("_hash"))
    return keyed.join(bad, F.col("_id").eqNullSafe(F.col("_doc_id")) & (F.col("_hash") == F.col("_text_hash")), "left_anti").select("row.*")


def op7_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = contamination(table(spark, sf_dir, "documents", "doc_id", "text"), table(spark, sf_dir, "benchmark", "item_id", "text"))
    listed = F.array_join(F.array_sort(F.transform("item_ids", lambda x: x.cast("string"))), ",")
    return found.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(listed, 256).alias("items_sha256"), "contaminated")


SQL = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM documents
), b AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM benchmark
), bw AS (
  SELECT DISTINCT item_id, least(13, len(ws)) AS n, array_to_string(ws[i : i + least(13, len(ws)) - 1], ' ') AS w
  FROM b, unnest(range(1, greatest(len(ws) - 13, 0) + 2)) AS u(i) WHERE len(ws) > 0
), sizes AS (SELECT DISTINCT n FROM bw
), dw AS (
  SELECT doc_id, s, n, array_to_string(ws[s : s + n - 1], ' ') AS w
  FROM (SELECT doc_id, ws, n, unnest(range(1, len(ws) - n + 2)) AS s FROM d, sizes)
), hit AS (SELECT doc_id, s, dw.n AS n, item_id FROM dw JOIN bw ON dw.w = bw.w AND dw.n = bw.n
), pos AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + n)) AS p FROM (SELECT DISTINCT doc_id, s, n FROM hit)) GROUP BY doc_id
), its AS (SELECT doc_id, count(*) AS n_items, string_agg(i, ',' ORDER BY i) AS l FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS i FROM hit) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(l, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(ws) AS contaminated
FROM d LEFT JOIN pos USING (doc_id) LEFT JOIN its USING (doc_id)
"""
