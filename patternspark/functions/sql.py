"""SQL entry points: views over a graph, and functions the built-ins lack."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Row, SparkSession
from pyspark.sql import functions as F

from ..model import SPAN, Graph
from ..sources.ntriples import LINE

_NUMBER = re.compile(r"[+-]?(\d+(\.\d*)?|\.\d+)([eE][+-]?\d+)?")
_TRIPLE = re.compile(LINE)


@F.pandas_udf("string")
def canonical_literal(lex: pd.Series) -> pd.Series:
    """One spelling for numbers and truth values; other texts only lose outer blanks."""

    def one(x: str | None) -> str | None:
        if x is None:
            return None
        x = x.strip()
        if x.lower() in ("true", "false"):
            return x.lower()
        if _NUMBER.fullmatch(x):
            number = float(x)
            return str(int(number)) if number.is_integer() and abs(number) < 1e15 else repr(number)
        return x

    return lex.map(one)


@F.udtf(returnType="s string, p string, o string")
class NTriples:
    """Lateral parse of a line with N-Triples; a line that is none gives no row."""

    def eval(self, line: str) -> Iterator[Row]:
        found = _TRIPLE.match(line or "")
        if found:
            yield Row(*found.groups())


def register(spark: SparkSession, g: Graph) -> None:
    """Temporary views ``edges``, ``degrees``, ``labels`` and ``terms``, and the functions."""
    g.edges.createOrReplaceTempView("edges")
    g.degrees.createOrReplaceTempView("degrees")
    g.labels.createOrReplaceTempView("labels")
    if g.terms is not None:
        g.terms.createOrReplaceTempView("terms")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION vertex_key(id BIGINT) RETURNS BIGINT RETURN id % {SPAN}")
    spark.udf.register("canonical_literal", canonical_literal)
    spark.udtf.register("ntriples", NTriples)
