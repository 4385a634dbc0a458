"""Materialising subclass, subproperty, domain and range triples in one pass.

The schema's closure is built first, by doubling joins until it stops growing, so
that one pass over the data is complete as long as the data do not extend the
schema: subproperties give triples, their domains and ranges give types, and the
types' superclasses give more types.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import durable

SCHEMA_PREDICATES = ("subClassOf", "subPropertyOf", "domain", "range")
#: Schema tables up to this many rows are broadcast.
SCHEMA_ROWS = 100_000


def closure(pairs: DataFrame) -> DataFrame:
    """Transitive closure of ``a``, ``b``; every round doubles the covered path length."""
    now, size = durable(pairs.select("a", "b").distinct(), "closure"), -1
    while (grown := now.count()) != size:
        size = grown
        step = now.alias("x").join(now.alias("y"), F.col("x.b") == F.col("y.a")).select(F.col("x.a"), F.col("y.b"))
        now = durable(now.union(step).distinct(), "closure")
    return now


def consequences(schema: DataFrame, ids: dict[str, int]) -> tuple[DataFrame, DataFrame]:
    """What follows from a label, and what from a class.

    The first table has, per label ``p``, the array ``follows`` of (what, id): wider
    labels ('p'), types of the subject ('s') and of the object ('o'), superclasses
    included.  The second has, per class ``o``, the array ``supers``.
    """
    pairs = lambda name: schema.where(F.col("p") == ids[name]).select(F.col("s").alias("a"), F.col("o").alias("b"))
    wider, higher = closure(pairs("subPropertyOf")), closure(pairs("subClassOf"))
    rules = wider.select(F.col("a").alias("p"), F.lit("p").alias("what"), F.col("b").alias("id"))
    for name, end in (("domain", "s"), ("range", "o")):
        direct = pairs(name)
        inherited = direct.unionAll(wider.select(F.col("a").alias("sub"), F.col("b").alias("a")).join(direct, "a").select(F.col("sub").alias("a"), "b"))
        lifted = inherited.unionAll(inherited.select("a", F.col("b").alias("c")).join(higher.select(F.col("a").alias("c"), F.col("b")), "c").select("a", "b"))
        rules = rules.unionAll(lifted.select(F.col("a").alias("p"), F.lit(end).alias("what"), F.col("b").alias("id")))
    follows = durable(rules.distinct().groupBy("p").agg(F.collect_list(F.struct("what", "id")).alias("follows")), "rules")
    supers = durable(higher.groupBy(F.col("a").alias("o")).agg(F.collect_list("b").alias("supers")), "supers")
    return follows, supers


def materialize(triples: DataFrame, schema: DataFrame, ids: dict[str, int]) -> DataFrame:
    """``triples`` and what follows from ``schema`` (triples over the four schema predicates).

    ``ids`` names the ids of the schema predicates and of ``a``, the type predicate.
    The triples are read once: each is widened by two small tables and unfolded.
    """
    follows, supers = (F.broadcast(t) if t.count() <= SCHEMA_ROWS else t for t in consequences(schema, ids))
    a = F.lit(ids["a"])
    typed = F.when(F.col("p") == a, F.col("o"))
    wide = triples.select("s", "p", "o", typed.alias("_class")).join(follows, "p", "left").join(supers.withColumnRenamed("o", "_class"), "_class", "left")
    triple = lambda s, p, o: F.struct(s.alias("s"), p.alias("p"), o.alias("o"))
    of_label = F.transform(
        F.coalesce("follows", F.array().cast("array<struct<what:string,id:bigint>>")),
        lambda f: F.when(f["what"] == "p", triple(F.col("s"), f["id"], F.col("o"))).when(f["what"] == "s", triple(F.col("s"), a, f["id"])).otherwise(triple(F.col("o"), a, f["id"])),
    )
    of_class = F.transform(F.coalesce("supers", F.array().cast("array<bigint>")), lambda c: triple(F.col("s"), a, c))
    every = F.concat(F.array(triple(F.col("s"), F.col("p"), F.col("o"))), of_label, of_class)
    return wide.select(F.inline(every)).dropDuplicates()
