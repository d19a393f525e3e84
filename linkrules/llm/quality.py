"""Quality rules on documents, with cross-document line frequency per host.

A line is normalised (lower case, digits as 0, runs of white space as one space) and hashed together with its host.
For every host the number of distinct documents that hold the line is counted; a line in more documents than the limit
is boilerplate, whatever the size of its host, and goes, except from its home, the least document that holds it, so that
no line is lost from the corpus. A document of which too little is left is depleted and rejected.

Everything is built from DataFrame functions: one pass over the texts leaves a few numbers and the line hashes, and
only those are shuffled.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrules.functions.binding import let
from linkrules.plans.scratch import Scratch

SPACES = r"[\x20\x09-\x0D]+"
_SPACE_CHARS = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, SPACES), lambda w: w != "")


def lines_of(text: Column) -> Column:
    """The \\n-split lines that hold a word."""
    return F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))


def normal_line(line: Column) -> Column:
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(line), SPACES, " "), r"\d", "0"))


def repeated_words(words: Column, window: int = 5) -> Column:
    """How many words lie in windows of so many words that the text holds twice or more.

    `words` must be a bound value, not an expression to compute anew.
    """
    n = F.size(words)
    hashes = F.transform(
        F.slice(words, 1, F.greatest(n - (window - 1), F.lit(0))),
        lambda w, i: F.xxhash64(w, *(F.get(words, i + j) for j in range(1, window))),
    )

    def again(placed: Column) -> Column:
        same = lambda p, i, d: F.coalesce(F.get(placed, i + d)["h"] == p["h"], F.lit(False))
        return F.array_sort(F.transform(F.filter(placed, lambda p, i: same(p, i, -1) | same(p, i, 1)), lambda p: p["i"]))

    def covered(at: Column) -> Column:
        return F.aggregate(
            at,
            F.struct(F.lit(0).alias("n"), F.lit(0).alias("upto")),
            lambda a, p: F.struct((a["n"] + p + window - F.greatest(p, a["upto"])).alias("n"), (p + window).alias("upto")),
            lambda a: a["n"],
        )

    def count(h: Column) -> Column:
        placed = F.array_sort(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(let(let(placed, again), covered))

    return let(hashes, count)


def measures(docs: DataFrame, host: str = "source", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """One row per document: the kept columns, host, two keys of the row, the base counts and its lines' hashes."""
    text = F.coalesce("text", F.lit(""))
    inner = docs.select(*keep, F.col(host).alias("host"), F.coalesce("doc_id", F.lit(-(1 << 63))).alias("k1"), text.alias("text"))
    inner = inner.withColumn("k2", F.xxhash64("text", "host")).withColumn("words", words_of(F.col("text"))).withColumn("lines", lines_of(F.col("text")))
    return inner.select(
        *keep,
        "host",
        "k1",
        "k2",
        F.xxhash64("text").alias("text_hash"),
        F.size("words").cast("long").alias("n_words"),
        F.length(F.translate("text", _SPACE_CHARS, "")).cast("long").alias("word_chars"),
        (F.length("text") - F.length(F.translate("text", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        let(F.col("words"), lambda w: repeated_words(w)).cast("long").alias("n_repeat_words"),
        F.transform("lines", lambda x: F.struct(F.xxhash64(normal_line(x)).alias("h"), F.size(words_of(x)).alias("w"))).alias("lines"),
    )


def frequent_lines(once: DataFrame, least: int) -> DataFrame:
    """(host, h, home): lines in more than `least` documents of a host; `once` has a row for each document.

    Equal texts of a host are counted together before their lines are dealt out, so a line that very many copies
    share costs one row for each different text.
    """
    texts = once.groupBy("host", "text_hash").agg(F.count("*").alias("n"), F.min("k1").alias("k1"), F.first(F.transform("lines", lambda x: x["h"])).alias("hs"))
    counts = texts.select("host", "k1", "n", F.explode(F.array_distinct("hs")).alias("h")).groupBy("host", "h").agg(F.sum("n").alias("n"), F.min("k1").alias("home"))
    return counts.where(F.col("n") > least).select("host", "h", "home")


def quality_rules(
    spark: SparkSession,
    docs: DataFrame,
    host: str = "source",
    least: int = 20,
    depleted: float = 0.5,
    min_words: int = 10,
    max_repeat_percent: int = 20,
    scratch: Scratch | None = None,
) -> tuple[DataFrame, DataFrame]:
    """(verdicts, removed lines).

    verdicts has a row for every row of docs: doc_id, the counts, base_failed, n_removed_words, kept and the keys k1
    and k2 of the row. removed has (k1, k2, h): the hash of each normalised line to remove from that row.

    A null or empty text has no words and fails the base rules. Null hosts are one host. A row that repeats a doc_id and
    its text is no further document, and all such rows are judged alike; rows without a doc_id count as one document for
    each different text. Of documents that hold a line, the least doc_id is its home. Equal lines within a document count
    once. Texts of any length are read whole. An empty table gives no rows. Columns of docs other than doc_id, text and the
    host are not read.
    """
    scratch = scratch or Scratch(spark, "quality")
    rows = scratch.keep(measures(docs, host), "measures")
    once = scratch.keep(rows.select("host", "k1", "k2", "text_hash", "lines").dropDuplicates(["k1", "k2"]), "once")
    lines = frequent_lines(once, least)
    held = once.select("host", "k1", "k2", F.explode("lines").alias("line")).select("host", "k1", "k2", "line.h", "line.w")
    hits = held.join(lines.withColumnRenamed("host", "at"), (F.col("host").eqNullSafe(F.col("at"))) & (held["h"] == lines["h"])).where(F.col("k1") != F.col("home"))
    hits = scratch.keep(hits.select("k1", "k2", held["h"], "w"), "hits")
    removed = hits.groupBy("k1", "k2").agg(F.sum("w").alias("n_removed_words"))
    all_rows = rows.drop("lines", "text_hash", "host").join(removed, ["k1", "k2"], "left").withColumn("n_removed_words", F.coalesce("n_removed_words", F.lit(0)).cast("long"))
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > max_repeat_percent * F.col("n_words"))
    left = F.col("n_words") - F.col("n_removed_words")
    kept = ~failed & ~((left < min_words) | (F.col("n_removed_words") > depleted * F.col("n_words")))
    return all_rows.withColumn("base_failed", failed).withColumn("kept", kept), hits.select("k1", "k2", "h").distinct()


def apply(spark: SparkSession, docs: DataFrame, scratch: Scratch | None = None, **options) -> DataFrame:
    """The documents that are kept, with their own columns and without the removed lines."""
    verdicts, removed = quality_rules(spark, docs, scratch=scratch, **options)
    good = verdicts.where("kept").select("k1", "k2").distinct()
    gone = removed.join(good, ["k1", "k2"]).groupBy("k1", "k2").agg(F.collect_set("h").alias("gone__"))
    marks = good.join(gone, ["k1", "k2"], "left").select(F.col("k1").alias("k1__"), F.col("k2").alias("k2__"), "gone__")
    host = options.get("host", "source")
    keyed = docs.withColumn("k1__", F.coalesce("doc_id", F.lit(-(1 << 63)))).withColumn("k2__", F.xxhash64(F.coalesce("text", F.lit("")), F.col(host)))
    pruned = F.array_join(F.filter(F.split("text", "\n"), lambda x: ~F.array_contains("gone__", F.xxhash64(normal_line(x)))), "\n")
    out = keyed.join(marks, ["k1__", "k2__"]).withColumn("text", F.when(F.col("gone__").isNull(), F.col("text")).otherwise(pruned))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    verdicts, _ = quality_rules(spark, docs)
    return verdicts.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_removed_words")


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source AS host, coalesce(text, '') AS text,
    list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS ws,
    list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls,
    row_number() OVER () AS r
  FROM documents),
win AS (
  SELECT r, i, ws[i:i + 4] AS g FROM (SELECT r, ws, unnest(range(1, len(ws) - 3)) AS i FROM d WHERE len(ws) >= 5)),
rep AS (SELECT r, i, count(*) OVER (PARTITION BY r, g) AS n FROM win),
cov AS (SELECT r, count(DISTINCT p) AS n_repeat_words FROM (SELECT r, unnest(range(i, i + 5)) AS p FROM rep WHERE n > 1) GROUP BY r),
ln AS (
  SELECT r, doc_id, host, text, trim(regexp_replace(regexp_replace(lower(x), '[\x20\x09-\x0D]+', ' ', 'g'), '[0-9]', '0', 'g'), ' ') AS line,
    len(list_filter(string_split_regex(x, '[\x20\x09-\x0D]+'), lambda w: w <> '')) AS w
  FROM (SELECT r, doc_id, host, text, unnest(ls) AS x FROM d)),
freq AS (SELECT host, line, min(doc_id) AS home FROM ln GROUP BY host, line HAVING count(DISTINCT (doc_id, text)) > 20),
gone AS (
  SELECT l.r, sum(l.w) AS n FROM ln l JOIN freq f ON l.host IS NOT DISTINCT FROM f.host AND l.line = f.line
  WHERE l.doc_id <> f.home GROUP BY l.r),
m AS (
  SELECT d.doc_id, len(ws)::BIGINT AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
    (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
    (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines, coalesce(c.n_repeat_words, 0)::BIGINT AS n_repeat_words,
    coalesce(g.n, 0)::BIGINT AS n_removed_words
  FROM d LEFT JOIN cov c USING (r) LEFT JOIN gone g USING (r))
SELECT *, (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed,
  NOT (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AND NOT (n_words - n_removed_words < 10 OR n_removed_words > 0.5 * n_words) AS kept
FROM m
"""
