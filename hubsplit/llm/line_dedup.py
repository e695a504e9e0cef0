r"""Line-level deduplication over content-defined chunks of lines, with DataFrame functions only.

A chunk ends after a line where a rolling hash over the hashes of the last ``reach`` lines hits a residue, so boundaries
move with the content and an inserted line shifts only the chunk around it. Chunks of two lines or more that occur
again anywhere are removed but for their first occurrence (smallest doc_id, then place), after their
bytes are compared with it. Shorter chunks always stay.

Lines are what stands between '\n'; a chunk's text is its lines joined by '\n', and so is the kept text of its kept chunks.
Defined results: null text is empty, one empty line; runs of empty lines are lines like others; a document that repeats a
chunk keeps its first one; rows with one doc_id and one text are the same document and share their fate; a
null doc_id comes last; an empty table gives an empty result; other columns are ignored.

``drop_runs`` uses no boundaries: every two neighbouring lines, and every line of more than ``LONG_WORDS`` words (runs of
characters other than space and tab), are a unit; all lines of a unit that stood at an earlier place go. So a repeated run of two lines or more goes whatever
stands around it, and overlapping units carry the removal to the run's ends. Every different line stays at its first place.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import let, table

REACH = 3
DIVISOR = 4
LEAST_LINES = 2
LONG_WORDS = 50


def _line_hash(line: Column) -> Column:
    return F.conv(F.substring(F.md5(line), 1, 6), 16, 10).cast("long")


def chunks(text: Column, reach: int = REACH, divisor: int = DIVISOR) -> Column:
    """array<struct<first int, n int, body string>> of the text's chunks, in order."""

    def ends(lines: Column) -> Column:
        def rolled(h: Column) -> Column:
            def at_end(i: Column) -> Column:
                value = F.get(h, i)
                for back in range(1, reach):
                    value = value + F.when(i >= back, F.get(h, i - back)).otherwise(F.lit(0)) * (31**back)
                return (value % divisor == 0) | (i == F.size(h) - 1)

            return F.filter(F.sequence(F.lit(0), F.size(h) - 1), at_end)

        return let(F.transform(lines, _line_hash), rolled)

    def build(lines: Column) -> Column:
        def piece(e: Column, end: Column, k: Column) -> Column:
            first = F.when(k == 0, F.lit(0)).otherwise(F.get(e, k - 1) + 1)
            return F.struct(first.alias("first"), (end - first + 1).alias("n"), F.array_join(F.slice(lines, first + 1, end - first + 1), "\n").alias("body"))

        return let(ends(lines), lambda e: F.transform(e, lambda end, k: piece(e, end, k)))

    return let(F.split(F.coalesce(text, F.lit("")), "\n"), build)


def dedup_lines(docs: DataFrame, least_lines: int = LEAST_LINES, reach: int = REACH, divisor: int = DIVISOR) -> DataFrame:
    """One row per document: what stays and what goes, with the kept text."""
    text = F.coalesce("text", F.lit(""))
    keyed = docs.select("doc_id", F.xxhash64(text).alias("text_hash"), text.alias("text"))
    multi = F.filter(chunks(F.col("text"), reach, divisor), lambda c: c["n"] >= least_lines)
    place = F.struct(F.col("doc_id").isNull().alias("absent"), F.col("doc_id").alias("d"), F.col("text_hash").alias("t"), F.col("first").alias("f"))
    # Digests travel first; only chunks whose digest occurs again are cut out of their documents for the comparison of bytes.
    digests = keyed.select("doc_id", "text_hash", F.explode_outer(F.transform(multi, lambda c: F.struct(c["first"].alias("first"), F.unhex(F.md5(c["body"])).alias("digest")))).alias("c"))
    digests = digests.filter("c is not null").select("doc_id", "text_hash", "c.first", "c.digest")
    shared = digests.groupBy("digest").agg(F.count(F.lit(1)).alias("times"), F.min(place).alias("home")).filter("times > 1")
    again = digests.join(shared.select("digest", "home"), "digest").select("doc_id", "text_hash", "first", (place == F.col("home")).alias("at_home"))
    again = again.groupBy("doc_id", "text_hash").agg(F.collect_set(F.struct("first", "at_home")).alias("marks")).select(F.col("doc_id").alias("_d"), F.col("text_hash").alias("_t"), "marks")
    marked = keyed.join(again, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("text_hash") == F.col("_t"))).dropDuplicates(["doc_id", "text_hash"])

    def bodies(at_home: bool) -> DataFrame:
        wanted = F.transform(F.filter("marks", lambda m: m["at_home"] == at_home), lambda m: m["first"])
        found = let(wanted, lambda w: F.filter(multi, lambda c: F.array_contains(w, c["first"])))
        rows = marked.filter(F.exists("marks", lambda m: m["at_home"] == at_home)).select("doc_id", "text_hash", F.explode_outer(found).alias("c"))
        return rows.select("doc_id", "text_hash", F.col("c.first").alias("first"), F.col("c.body").alias("body"), F.unhex(F.md5("c.body")).alias("digest"))

    homes = bodies(True).select("digest", F.col("body").alias("home_body"))
    gone = bodies(False).join(homes, "digest").filter("body = home_body")
    gone = gone.groupBy("doc_id", "text_hash").agg(F.collect_set("first").alias("gone")).select(F.col("doc_id").alias("_d"), F.col("text_hash").alias("_t"), "gone")
    out = keyed.join(gone, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("text_hash") == F.col("_t")), "left")
    # Only documents that lose something are cut again.
    pieces = F.filter(chunks(F.col("text"), reach, divisor), lambda c: ~F.array_contains("gone", c["first"]))
    left = F.when(F.col("gone").isNull(), F.struct(F.size(F.split("text", "\n")).alias("n"), F.col("text").alias("kept"))).otherwise(
        let(pieces, lambda p: F.struct(F.aggregate(p, F.lit(0), lambda s, c: s + c["n"]).alias("n"), F.array_join(F.transform(p, lambda c: c["body"]), "\n").alias("kept")))
    )
    out = out.select("doc_id", F.size(F.split("text", "\n")).cast("long").alias("n_lines"), F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("n_chunks_removed"), F.length("text").cast("long").alias("n_chars"), left.alias("x"))
    return out.select("doc_id", "n_lines", "n_chunks_removed", "n_chars", F.col("x.n").cast("long").alias("n_lines_kept"), F.col("x.kept").alias("kept"))


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = dedup_lines(table(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select("doc_id", "n_lines", "n_lines_kept", "n_chunks_removed", "n_chars", F.length("kept").cast("long").alias("n_chars_kept"), F.sha2("kept", 256).alias("kept_sha256"))


def drop_runs(docs: DataFrame, long_words: int = LONG_WORDS) -> DataFrame:
    """One row per document as from dedup_lines, with n_lines_removed: lines of units of two lines, or of one long line, that stood before."""
    text = F.coalesce("text", F.lit(""))
    keyed = docs.select("doc_id", F.xxhash64(text).alias("text_hash"), text.alias("text"))
    place = F.struct(F.col("doc_id").isNull().alias("absent"), F.col("doc_id").alias("d"), F.col("text_hash").alias("t"), F.col("first").alias("f"), F.col("n").alias("n"))

    def body(lines: Column, first: Column, n: Column) -> Column:
        return F.when(n == 1, F.get(lines, first)).otherwise(F.concat_ws("\n", F.get(lines, first), F.get(lines, first + 1)))

    def units(lines: Column) -> Column:
        pairs = F.transform(F.slice(lines, 2, F.size(lines)), lambda x, i: F.struct(i.alias("first"), F.lit(2).alias("n"), F.unhex(F.md5(F.concat_ws("\n", F.get(lines, i), x))).alias("digest")))
        long = F.transform(lines, lambda x, i: F.struct(i.alias("first"), F.lit(1).alias("n"), F.when((F.length(x) > 2 * long_words) & (F.regexp_count(x, F.lit("[^ \t]+")) > long_words), F.unhex(F.md5(x))).alias("digest")))
        return F.concat(pairs, F.filter(long, lambda u: u["digest"].isNotNull()))

    # Digests travel first, as in dedup_lines; only units whose digest occurs again are cut out for the comparison of bytes.
    digests = keyed.select("doc_id", "text_hash", F.explode_outer(let(F.split("text", "\n"), units)).alias("u")).filter("u is not null").select("doc_id", "text_hash", "u.*")
    shared = digests.groupBy("digest").agg(F.count(F.lit(1)).alias("times"), F.min(place).alias("home")).filter("times > 1")
    again = digests.join(shared.select("digest", "home"), "digest").select("doc_id", "text_hash", "first", "n", (place == F.col("home")).alias("at_home"))
    again = again.groupBy("doc_id", "text_hash").agg(F.collect_set(F.struct("first", "n", "at_home")).alias("marks")).select(F.col("doc_id").alias("_d"), F.col("text_hash").alias("_t"), "marks")
    marked = keyed.join(again, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("text_hash") == F.col("_t"))).dropDuplicates(["doc_id", "text_hash"])

    def bodies(at_home: bool) -> DataFrame:
        wanted = F.filter("marks", lambda m: m["at_home"] == at_home)
        found = let(F.split("text", "\n"), lambda lines: F.transform(wanted, lambda m: F.struct(m["first"].alias("first"), m["n"].alias("n"), body(lines, m["first"], m["n"]).alias("body"))))
        rows = marked.filter(F.exists("marks", lambda m: m["at_home"] == at_home)).select("doc_id", "text_hash", F.explode_outer(found).alias("u"))
        return rows.select("doc_id", "text_hash", "u.*", F.unhex(F.md5("u.body")).alias("digest"))

    homes = bodies(True).select("digest", F.col("body").alias("home_body"))
    gone = bodies(False).join(homes, "digest").filter("body = home_body")
    gone = gone.groupBy("doc_id", "text_hash").agg(F.flatten(F.collect_set(F.when(F.col("n") == 1, F.array("first")).otherwise(F.array(F.col("first"), F.col("first") + 1)))).alias("gone"))
    gone = gone.select(F.col("doc_id").alias("_d"), F.col("text_hash").alias("_t"), F.array_distinct("gone").alias("gone"))
    out = keyed.join(gone, F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("text_hash") == F.col("_t")), "left")
    kept = let(F.split("text", "\n"), lambda lines: F.array_join(F.transform(F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.col("gone")), lambda i: F.get(lines, i)), "\n"))
    out = out.select("doc_id", F.size(F.split("text", "\n")).cast("long").alias("n_lines"), F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("n_lines_removed"), F.length("text").cast("long").alias("n_chars"), F.when(F.col("gone").isNull(), F.col("text")).otherwise(kept).alias("kept"))
    return out.withColumn("n_lines_kept", F.col("n_lines") - F.col("n_lines_removed"))


def op3_line_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = drop_runs(table(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select("doc_id", "n_lines", "n_lines_kept", "n_lines_removed", "n_chars", F.length("kept").cast("long").alias("n_chars_kept"), F.sha2("kept", 256).alias("kept_sha256"))


SQL = r"""
WITH l AS (
  SELECT doc_id, i, x, CAST('0x' || substr(md5(x), 1, 6) AS BIGINT) AS h, n_lines, n_chars
  FROM (SELECT doc_id, length(coalesce(text, '')) AS n_chars, len(string_split(coalesce(text, ''), chr(10))) AS n_lines, unnest(string_split(coalesce(text, ''), chr(10))) AS x, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS i FROM documents)
), e AS (
  SELECT *, (h + 31 * coalesce(lag(h, 1) OVER w, 0) + 961 * coalesce(lag(h, 2) OVER w, 0)) % 4 = 0 OR i = n_lines AS ends FROM l WINDOW w AS (PARTITION BY doc_id ORDER BY i)
), k AS (
  SELECT *, coalesce(sum(CAST(ends AS INT)) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS k FROM e
), c AS (
  SELECT doc_id, k, min(i) AS first, count(*) AS n, string_agg(x, chr(10) ORDER BY i) AS body FROM k GROUP BY doc_id, k
), r AS (
  SELECT *, n >= 2 AND row_number() OVER (PARTITION BY body, n >= 2 ORDER BY doc_id, first) > 1 AS gone FROM c
), s AS (
  SELECT doc_id, coalesce(sum(n) FILTER (NOT gone), 0) AS n_lines_kept, count(*) FILTER (gone) AS n_chunks_removed, coalesce(string_agg(body, chr(10) ORDER BY first) FILTER (NOT gone), '') AS kept FROM r GROUP BY doc_id
)
SELECT DISTINCT s.doc_id, CAST(n_lines AS BIGINT) AS n_lines, CAST(n_lines_kept AS BIGINT) AS n_lines_kept, n_chunks_removed, CAST(n_chars AS BIGINT) AS n_chars, CAST(length(kept) AS BIGINT) AS n_chars_kept, sha256(kept) AS kept_sha256
FROM s JOIN l ON s.doc_id = l.doc_id
"""

RUNS_SQL = r"""
WITH d AS (
  SELECT DISTINCT doc_id, coalesce(text, '') AS text FROM documents
), l AS (
  SELECT doc_id, text, unnest(string_split(text, chr(10))) AS x, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM d
), u AS (
  SELECT doc_id, text, i, 2 AS n, x || chr(10) || lead(x) OVER (PARTITION BY doc_id, text ORDER BY i) AS body FROM l
  UNION ALL
  SELECT doc_id, text, i, 1, x FROM l WHERE length(x) > 100 AND len(regexp_extract_all(x, '[^ \t]+')) > 50
), r AS (
  SELECT doc_id, text, i, n, row_number() OVER (PARTITION BY n, body ORDER BY doc_id NULLS LAST, i) > 1 AS gone FROM u WHERE body IS NOT NULL
), g AS (
  SELECT DISTINCT doc_id, text, unnest(range(i, i + n)) AS i FROM r WHERE gone
)
SELECT l.doc_id, count(*) AS n_lines, count(*) - count(g.i) AS n_lines_kept, count(g.i) AS n_lines_removed, CAST(length(l.text) AS BIGINT) AS n_chars,
       CAST(length(coalesce(string_agg(x, chr(10) ORDER BY l.i) FILTER (g.i IS NULL), '')) AS BIGINT) AS n_chars_kept,
       sha256(coalesce(string_agg(x, chr(10) ORDER BY l.i) FILTER (g.i IS NULL), '')) AS kept_sha256
FROM l LEFT JOIN g ON l.doc_id IS NOT DISTINCT FROM g.doc_id AND l.text = g.text AND l.i = g.i
GROUP BY l.doc_id, l.text
"""
