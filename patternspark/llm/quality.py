"""Quality rules: counts of each text, then cross-document line frequency.

Only DataFrame functions are used.  A light pass over the texts finds the lines that
too many distinct documents of a host share; they form one short array per host.  A
second pass joins that array to the documents, counts, and judges in place, so
texts are never stored or moved for the verdict.  Without its frequent lines a
document must still hold enough words, in number and in share, or it is rejected
as depleted.

A word is a maximal run of characters other than space, tab, LF, VT, FF and CR.
Repeated words are found inside the row: words are hashed once, the hashes of all
windows of eight of those are sorted with their places, places of equal neighbours
are put in order again, and each adds the words up to the next such place, 8 at most.

Defined results: a null text has no words and fails the base rules; a null host
is a host of its own; equal texts of a host are one document for line counts and
get one verdict; repeated rows and null ids stay rows; empty tables give empty
results; other columns are ignored, or passed on by ``keep_quality``, whatever their
names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .site_lines import frequent_lines, frequent_sql, is_filled, line_key, lines_of, pages_of
from .tables import BLANKS, table, text_of

WINDOW = 8
SYMBOLS = "#*$%&|<>"
MIN_WORDS, MAX_REPEAT_PERCENT = 20, 30
#: A line in more than this share of a host's documents is removed ...
LINE_RATIO = 0.05
#: ... and a document must keep so many words, and this share of its words.
KEEP_WORDS, KEEP_SHARE = 20, 0.3


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(text, BLANKS), "")


def symbol_count(text: Column) -> Column:
    bare = text
    for symbol in SYMBOLS:
        bare = F.replace(bare, F.lit(symbol), F.lit(""))
    return F.octet_length(text) - F.octet_length(bare)


def host_of(column: str) -> Column:
    return F.coalesce(F.concat(F.lit("="), F.col(column).cast("string")), F.lit(""))


def measured(rows: DataFrame) -> DataFrame:
    """``rows`` (with ``_text``) with the counts, and with ``_line_keys`` and ``_line_words`` of the filled lines."""
    own = [F.col(c) for c in rows.columns]
    full = rows.withColumn("_words", words_of(F.col("_text"))).withColumn("_lines", F.filter(lines_of(F.col("_text")), is_filled))
    counted = full.select(
        *own,
        F.size("_words").cast("long").alias("_n_words"),
        F.char_length(F.array_join("_words", "")).cast("long").alias("_word_chars"),
        symbol_count(F.col("_text")).cast("long").alias("_n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("_n_dup_lines"),
        F.transform("_lines", line_key).alias("_line_keys"),
        F.transform("_lines", lambda x: F.size(words_of(x))).alias("_line_words"),
        F.transform("_words", lambda x: F.xxhash64(x)).alias("_hashes"),
    )
    window = ", ".join(f"_hashes[i + {k}]" for k in range(WINDOW))
    counted = counted.withColumn("_windows", F.expr(f"CASE WHEN size(_hashes) >= {WINDOW} THEN transform(sequence(0, size(_hashes) - {WINDOW}), i -> xxhash64({window})) END"))
    repeats = counted.withColumn(
        "_sorted",
        F.expr("CASE WHEN size(array_distinct(_windows)) < size(_windows) THEN array_sort(transform(_windows, (h, i) -> struct(h, i))) END"),
    ).withColumn(
        "_places",
        F.expr(
            "array_sort(transform(filter(_sorted, (x, k) -> (k > 0 AND _sorted[greatest(k - 1, 0)].h = x.h)"
            " OR (k + 1 < size(_sorted) AND _sorted[least(k + 1, size(_sorted) - 1)].h = x.h)), x -> x.i))"
        ),
    )
    covered = F.expr(
        f"aggregate(zip_with(_places, slice(_places, 2, greatest(size(_places), 1)), (p, q) -> least({WINDOW}, coalesce(q - p, {WINDOW}))), 0L, (s, x) -> s + x)"
    )
    return repeats.withColumn("_n_repeat_words", F.coalesce(covered, F.lit(0)).cast("long")).drop("_hashes", "_windows", "_sorted", "_places")


def judged(docs: DataFrame, text_col: str = "text", host_col: str = "source", ratio: float = LINE_RATIO) -> DataFrame:
    """Per row the counts, ``_base_failed``, ``_kept_words`` and ``_kept``; the row itself is the struct ``_doc``."""
    host = host_of(f"`{host_col}`")
    frequent = frequent_lines(pages_of(docs, host, text_of(f"`{text_col}`"), "quality-lines"), ratio, True)
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_doc"), host.alias("_host"))
    joined = whole.join(frequent.select(F.col("host").alias("_host"), F.col("frequent").alias("_frequent")), "_host", "left")
    rows = measured(joined.withColumn("_text", F.coalesce(F.col("_doc")[text_col], F.lit(""))))
    lost = F.expr(
        "aggregate(zip_with(_line_keys, _line_words, (k, n) -> CASE WHEN array_contains(_frequent, k) THEN n ELSE 0 END), 0L, (s, n) -> s + n)"
    )
    failed = (F.col("_n_words") < MIN_WORDS) | (100 * F.col("_n_repeat_words") > MAX_REPEAT_PERCENT * F.col("_n_words"))
    enough = (F.col("_kept_words") >= KEEP_WORDS) & (F.col("_kept_words") >= F.col("_n_words") * F.lit(KEEP_SHARE))
    return (
        rows.withColumn("_kept_words", F.col("_n_words") - F.when(F.col("_frequent").isNotNull(), lost).otherwise(F.lit(0)))
        .withColumn("_base_failed", failed)
        .withColumn("_kept", ~F.col("_base_failed") & enough)
        .drop("_line_keys", "_line_words", "_frequent", "_host", "_text")
    )


def keep_quality(docs: DataFrame, text_col: str = "text", host_col: str = "source") -> DataFrame:
    """The rows of ``docs`` that the rules keep, with all their columns.

    A column that Spark must not evaluate twice stands between the counts and the
    filter; pushed below them, the filter would hold every count's expression many
    times over.
    """
    rows = judged(docs, text_col, host_col).withColumn("_barrier", F.spark_partition_id())
    return rows.where(F.col("_kept") & (F.col("_barrier") >= 0)).select(*[F.col("_doc")[c].alias(c) for c in docs.columns])


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = judged(table(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "kept_words"]
    return rows.select(F.col("_doc.doc_id").alias("doc_id"), *[F.col(f"_{n}").alias(n) for n in names])


OP4_SQL = f"""
WITH d AS (SELECT doc_id, coalesce('=' || source, '') AS host, coalesce(text, '') AS t,
           list_filter(regexp_split_to_array(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS ws FROM documents),
l AS (SELECT doc_id, host, t, unnest(string_split(t, chr(10))) AS line FROM d),
k AS (SELECT *, trim(line, ' ' || chr(9) || chr(11) || chr(12) || chr(13)) AS bare FROM l),
c AS (SELECT *, lower(bare) AS key, len(list_filter(regexp_split_to_array(line, '[\\x20\\x09-\\x0D]+'), lambda x: x <> '')) AS n FROM k WHERE bare <> ''),
dup AS (SELECT doc_id, count(*) - count(DISTINCT line) AS n_dup_lines FROM c GROUP BY doc_id),
totals AS (SELECT host, CAST(count(DISTINCT t) AS DOUBLE) AS total FROM d GROUP BY host),
met AS (SELECT host, key, count(DISTINCT t) AS n_met FROM c GROUP BY host, key),
bad AS (SELECT host, key FROM met JOIN totals USING (host) WHERE {frequent_sql("n_met", "total", LINE_RATIO)}),
lost AS (SELECT c.doc_id, sum(n) AS lost FROM c JOIN bad ON c.host = bad.host AND c.key = bad.key GROUP BY c.doc_id),
g AS (SELECT doc_id, ws, unnest(range(1, len(ws) - {WINDOW - 2})) AS i FROM d WHERE len(ws) >= {WINDOW}),
h AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, ws[i:i + {WINDOW - 1}]) AS times FROM g),
r AS (SELECT doc_id, count(DISTINCT j) AS n_repeat_words FROM (SELECT doc_id, unnest(range(i, i + {WINDOW})) AS j FROM h WHERE times > 1) GROUP BY doc_id),
m AS (SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words, CAST(length(array_to_string(ws, '')) AS BIGINT) AS word_chars,
      CAST(length(regexp_replace(t, '[^#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols, coalesce(n_dup_lines, 0) AS n_dup_lines,
      coalesce(n_repeat_words, 0) AS n_repeat_words, CAST(len(ws) - coalesce(lost, 0) AS BIGINT) AS kept_words
      FROM d LEFT JOIN dup USING (doc_id) LEFT JOIN lost USING (doc_id) LEFT JOIN r USING (doc_id)),
f AS (SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT_PERCENT} * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept_words,
       NOT base_failed AND kept_words >= {KEEP_WORDS} AND kept_words >= n_words * CAST({KEEP_SHARE} AS DOUBLE) AS kept FROM f
"""

QUERIES = {"op4_quality_rules": op4_quality_rules}
ORACLES = {"op4_quality_rules": OP4_SQL}
