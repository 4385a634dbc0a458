"""N-Triples text: lines to triples, and triples to lines, by regular expressions in the JVM."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

IRI, BLANK = r"<[^<>\"{}|^`\\\x00-\x20]*>", r"_:[A-Za-z0-9][A-Za-z0-9_.-]*"
LITERAL = r'"(?:[^"\\\n\r]|\\.)*"(?:\^\^<[^<>\s]*>|@[a-zA-Z]+(?:-[a-zA-Z0-9]+)*)?'
ESCAPES = {"t": "\t", "b": "\b", "n": "\n", "r": "\r", "f": "\f", '"': '"', "'": "'", "\\": "\\"}
LINE = rf"^\s*({IRI}|{BLANK})\s*({IRI})\s*({IRI}|{BLANK}|{LITERAL})\s*\.\s*(?:#.*)?$"


def parse_lines(lines: DataFrame, column: str = "value") -> tuple[DataFrame, DataFrame]:
    """Triples of strings and the lines that could not be read; blank and comment lines go."""
    text = F.col(column)
    real = lines.where((F.btrim(text) != "") & ~F.startswith(F.btrim(text), F.lit("#")))
    good = real.where(F.regexp_like(text, F.lit(LINE)))
    part = lambda i: F.regexp_extract(text, LINE, i)
    triples = good.select(part(1).alias("s"), part(2).alias("p"), part(3).alias("o"))
    return triples, real.where(~F.regexp_like(text, F.lit(LINE))).select(text.alias("line"))


def read(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    return parse_lines(spark.read.text(path))


def unescaped(column):
    """A literal's text without its escapes, read once from left to right.

    ``\\t \\b \\n \\r \\f \\" \\' \\\\`` and the code points ``\\uXXXX`` and ``\\UXXXXXXXX``; another escaped character stays as it is.
    """
    body = F.regexp_extract(column, r'^"((?:[^"\\]|\\.)*)"', 1)
    runs = F.regexp_extract_all(body, F.lit(r"\\u[0-9A-Fa-f]{4}|\\U[0-9A-Fa-f]{8}|\\.|[^\\]+"), F.lit(0))
    plain = F.create_map(*[F.lit(x) for pair in ESCAPES.items() for x in pair])

    def read_run(run):
        code = F.decode(F.unhex(F.lpad(F.substring(run, 3, 8), 8, "0")), "UTF-32")
        one = F.coalesce(F.try_element_at(plain, F.substring(run, 2, 1)), F.substring(run, 2, 1))
        number = F.regexp_like(run, F.lit(r"^\\(?:u[0-9A-Fa-f]{4}|U[0-9A-Fa-f]{8})$"))
        return F.when(number, code).when(F.startswith(run, F.lit("\\")), one).otherwise(run)

    return F.array_join(F.transform(runs, read_run), "")


def typed_terms(triples: DataFrame) -> DataFrame:
    """Distinct terms of text triples with ``kind``, ``lex``, ``datatype``, ``lang`` and ``num``."""
    terms = triples.select(F.explode(F.array("s", "p", "o")).alias("term")).distinct()
    t = F.col("term")
    kind = F.when(F.startswith(t, F.lit("<")), "iri").when(F.startswith(t, F.lit("_:")), "blank").otherwise("literal")
    lex = F.when(kind == "literal", unescaped(t)).when(kind == "iri", F.regexp_extract(t, "^<(.*)>$", 1)).otherwise(t)
    datatype = F.nullif(F.regexp_extract(t, r'"\^\^<([^<>]*)>$', 1), F.lit(""))
    lang = F.regexp_extract(t, r'"@([a-zA-Z-]+)$', 1)
    return terms.select("term", kind.alias("kind"), lex.alias("lex"), datatype.alias("datatype"), lang.alias("lang")).withColumn("num", F.when(F.col("datatype").isNotNull(), F.expr("try_cast(lex AS double)")))


def read_edges_csv(spark: SparkSession, path: str, sep: str = "\t") -> DataFrame:
    return spark.read.schema("s long, p long, o long").option("sep", sep).csv(path)


def write(triples: DataFrame, path: str) -> None:
    """Text triples as N-Triples lines."""
    triples.select(F.concat_ws(" ", "s", "p", "o", F.lit("."))).write.text(path)


def write_bindings_json(rows: DataFrame, path: str) -> None:
    """Results as JSON lines, one object per solution; unbound variables are left out."""
    rows.write.json(path)


def write_bindings_csv(rows: DataFrame, path: str, sep: str = ",") -> None:
    """Results as delimited text with a header line; unbound variables are empty.  A tab as ``sep`` gives TSV."""
    rows.write.option("header", True).option("sep", sep).option("quoteAll", False).option("escape", '"').option("emptyValue", "").csv(path)
