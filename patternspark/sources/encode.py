"""Terms to 64-bit ids and back."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import SPAN, TAGS
from ..storage import durable

TERMS = "id long, kind string, lex string, datatype string, lang string, num double, ts timestamp"


def numbered(rows: DataFrame, order: list[str], out: str = "number") -> DataFrame:
    """Rows numbered from 0 in the given order, without a window over all of them.

    Rows are range-partitioned and sorted; each partition's rows are shifted by the
    sizes of the partitions before it, of which there is one number each.
    """
    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = durable(rows.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id()), "numbered")
    part, within = F.shiftright("_at", 33), F.col("_at").bitwiseAND((1 << 33) - 1)
    sizes = sorted(placed.groupBy(part.alias("part")).count().collect())
    shift, shifts = 0, []
    for number, size in sizes:
        shifts.append((number, shift))
        shift += size
    offsets = rows.sparkSession.createDataFrame(shifts or [(0, 0)], "_part long, _shift long")
    return placed.join(F.broadcast(offsets), part == F.col("_part")).withColumn(out, within + F.col("_shift")).drop("_at", "_part", "_shift")


def dictionary(literals: DataFrame) -> DataFrame:
    """Terms of distinct (``datatype``, ``lang``, ``lex``) with dense literal ids, in sorted order."""
    distinct = literals.groupBy("datatype", "lang", "lex").agg(F.any_value("num").alias("num"), F.any_value("ts").alias("ts"))
    dense = numbered(distinct, ["datatype", "lang", "lex"])
    return dense.select((F.lit(TAGS["literal"] * SPAN) + F.col("number")).alias("id"), F.lit("literal").alias("kind"), "lex", "datatype", "lang", "num", "ts")


def text_terms(triples: DataFrame) -> DataFrame:
    """Dense ids for the distinct strings of text triples ``s``, ``p``, ``o``."""
    words = triples.select(F.explode(F.array("s", "p", "o")).alias("lex")).distinct()
    return numbered(words, ["lex"], "id").select("id", "lex")


def encode(triples: DataFrame, terms: DataFrame) -> DataFrame:
    """Text triples as id triples."""
    for pos in "spo":
        triples = triples.join(terms.select(F.col("lex").alias(pos), F.col("id").alias(f"_{pos}")), pos).drop(pos)
    return triples.select(F.col("_s").alias("s"), F.col("_p").alias("p"), F.col("_o").alias("o"))


def decode(rows: DataFrame, terms: DataFrame, columns: list[str] | None = None, value: str = "lex") -> DataFrame:
    """Rows with the ids of ``columns`` replaced by a column of their terms; strangers become null."""
    for c in columns or rows.columns:
        rows = rows.withColumnRenamed(c, "_id").join(terms.select(F.col("id").alias("_id"), F.col(value).alias(c)), "_id", "left").drop("_id")
    return rows


def key_of(column: str):
    """The table key inside an id."""
    return F.col(column) % F.lit(SPAN)
