"""Line dedup by site-relative frequency.

Documents are grouped by host (the ``source`` column).  The pages of a host that
contain a line are divided by the host's pages; lines above the boilerplate ratio,
beyond what chance explains, are dropped from every page of the host.  Only
DataFrame functions are used.  ``distinct_texts`` counts equal texts of a host as one
page, so that a large group of copies keeps its body.

The frequent lines of a host travel to its pages as one short array, so the text
is read twice and moved at most once: Spark broadcasts the table of arrays when
its written size is under the session's threshold and otherwise joins by host,
splitting a hot host's pages.

Defined results: a null host is a host of its own; a null text stays null and
counts as a page without lines; blank lines stay; a document whose lines all go
keeps its row with an empty text.  Rows are neither lost nor merged; empty tables
give empty tables; other columns pass, but for one named ``_dropped``, which the
result replaces; other names that begin with ``_site`` are not touched.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .site_lines import frequent_lines, frequent_sql, is_filled, line_key, lines_of, pages_of
from .tables import spare_name, table, text_of

RATIO = 0.05


def drop_site_lines(docs: DataFrame, host_col: str = "source", text_col: str = "text", ratio: float = RATIO, distinct_texts: bool = False) -> DataFrame:
    """``docs`` with site boilerplate cut from the text, and its number of lines in ``_dropped``."""
    host = F.coalesce(F.concat(F.lit("="), F.col(host_col).cast("string")), F.lit(""))
    frequent = frequent_lines(pages_of(docs, host, text_of(text_col), "site-pages"), ratio, distinct_texts)
    at, often, kept = (spare_name(docs, n) for n in ("_site_host", "_site_lines", "_site_kept"))
    joined = docs.withColumn(at, host).join(frequent.select(F.col("host").alias(at), F.col("frequent").alias(often)), at, "left")
    template = lambda x: is_filled(x) & F.array_contains(F.col(often), line_key(x))
    cut = joined.withColumn(kept, F.when(F.col(often).isNotNull(), F.filter(lines_of(F.col(text_col)), lambda x: ~template(x))))
    dropped = F.coalesce(F.size(lines_of(F.col(text_col))) - F.size(kept), F.lit(0))
    text = F.when(dropped > 0, F.array_join(kept, "\n")).otherwise(F.col(text_col))
    own = [text.alias(c) if c == text_col else F.col(f"`{c}`") for c in docs.columns if c != "_dropped"]
    return cut.select(*own, dropped.alias("_dropped"))


def op2_site_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    cut = drop_site_lines(docs.withColumn("n_lines", F.size(lines_of(text_of("text")))))
    return cut.select(
        "doc_id",
        "source",
        F.col("n_lines").cast("long").alias("n_lines"),
        F.col("_dropped").cast("long").alias("n_dropped"),
        F.char_length("text").cast("long").alias("kept_chars"),
        F.md5(F.col("text").cast("binary")).alias("kept_md5"),
    )


OP2_SQL = f"""
WITH d AS (SELECT doc_id, source, text, coalesce('=' || source, '') AS host, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT doc_id, host, text, unnest(ls) AS line, generate_subscripts(ls, 1) AS i FROM d),
k AS (SELECT *, trim(line, ' ' || chr(9) || chr(11) || chr(12) || chr(13)) AS t FROM l),
c AS (SELECT *, CASE WHEN t <> '' THEN lower(t) END AS key FROM k),
totals AS (SELECT host, CAST(count(*) AS DOUBLE) AS total FROM d GROUP BY host),
met AS (SELECT host, key, count(DISTINCT doc_id) AS n FROM c WHERE key IS NOT NULL GROUP BY host, key),
bad AS (SELECT host, key FROM met JOIN totals USING (host) WHERE {frequent_sql("n", "total", RATIO)}),
kept AS (SELECT c.doc_id, count(*) AS n_lines, count(bad.key) AS n_dropped,
         coalesce(string_agg(CASE WHEN bad.key IS NULL THEN line END, chr(10) ORDER BY i), '') AS body
         FROM c LEFT JOIN bad ON c.host = bad.host AND c.key = bad.key GROUP BY c.doc_id)
SELECT doc_id, d.source, n_lines, n_dropped, length(CASE WHEN text IS NOT NULL THEN body END) AS kept_chars,
       md5(CASE WHEN text IS NOT NULL THEN body END) AS kept_md5
FROM kept JOIN d USING (doc_id)
"""

QUERIES = {"op2_site_line_dedup": op2_site_line_dedup}
ORACLES = {"op2_site_line_dedup": OP2_SQL}
