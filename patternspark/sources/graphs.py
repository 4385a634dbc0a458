"""Graphs over the given tables."""

from __future__ import annotations

from functools import reduce as fold

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import SPAN, TAGS, Graph, term
from ..plans import layout
from ..storage import durable
from . import encode, rdfs

CLASSES = ["Region", "Nation", "Customer", "Supplier", "Part", "Order", "Party"]
PREDICATES = [
    "a", "inNation", "inRegion", "placedBy", "contains", "shippedFrom", "supplies", "bought", "boughtFrom", "name", "segment", "acctbal",
    "brand", "ptype", "size", "price", "status", "priority", "orderDate", "totalPrice", "subClassOf", "subPropertyOf", "domain", "range",
]
NAMES = {c: term("class", i) for i, c in enumerate(CLASSES)} | {p: term("predicate", i) for i, p in enumerate(PREDICATES)}
EVENT_TYPES = ["click", "view", "purchase", "error", "signup"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def entity(kind: str, column: str | Column) -> Column:
    column = F.col(column) if isinstance(column, str) else column
    return F.lit(TAGS[kind] * SPAN) + column.cast("long")


def links(df: DataFrame, s: tuple[str, str], name: str | int, o: tuple[str, str]) -> DataFrame:
    """Triples of two key columns; a null key makes none."""
    p = NAMES[name] if isinstance(name, str) else name
    return df.where(F.col(s[1]).isNotNull() & F.col(o[1]).isNotNull()).select(entity(*s).alias("s"), F.lit(p).alias("p"), entity(*o).alias("o"))


def literals(df: DataFrame, s: tuple[str, str], name: str, column: str) -> DataFrame:
    """Literal triples before they get ids; a null value makes none."""
    kind = dict(df.dtypes)[column]
    num = F.col(column).cast("double") if kind in ("int", "bigint", "double", "float") or kind.startswith("decimal") else F.lit(None).cast("double")
    ts = F.col(column).cast("timestamp") if kind.startswith("timestamp") else F.lit(None).cast("timestamp")
    datatype = "double" if kind == "float" else kind
    return df.where(F.col(column).isNotNull()).select(
        entity(*s).alias("s"), F.lit(NAMES[name]).alias("p"), F.lit(datatype).alias("datatype"), F.lit("").alias("lang"), F.col(column).cast("string").alias("lex"), num.alias("num"), ts.alias("ts")
    )


def union(parts: list[DataFrame]) -> DataFrame:
    return fold(DataFrame.unionByName, parts)


def schema_triples(spark: SparkSession) -> DataFrame:
    """The class hierarchy, kept apart from the data: it would add to class degrees."""
    rows = [("Customer", "subClassOf", "Party"), ("Supplier", "subClassOf", "Party"), ("inNation", "domain", "Party"), ("inNation", "range", "Nation"), ("inRegion", "domain", "Nation"), ("inRegion", "range", "Region"),
            ("placedBy", "domain", "Order"), ("placedBy", "range", "Customer"), ("contains", "range", "Part"), ("supplies", "domain", "Supplier"), ("bought", "domain", "Customer"), ("boughtFrom", "range", "Supplier")]
    return spark.createDataFrame([tuple(NAMES[x] for x in r) for r in rows], "s long, p long, o long")


def star_triples(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Entity triples (not yet a set, without inference) and literal triples."""
    t = {n: table(spark, sf_dir, n) for n in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")}
    classes = [("region", "r_regionkey", "region", "Region"), ("nation", "n_nationkey", "nation", "Nation"), ("customer", "c_custkey", "customer", "Customer"),
               ("supplier", "s_suppkey", "supplier", "Supplier"), ("part", "p_partkey", "part", "Part"), ("orders", "o_orderkey", "order", "Order")]
    types = [t[name].select(entity(kind, key).alias("s"), F.lit(NAMES["a"]).alias("p"), F.lit(NAMES[c]).alias("o")) for name, key, kind, c in classes]
    lines = t["lineitem"].select("l_orderkey", "l_partkey", "l_suppkey").distinct()
    sold = lines.join(t["orders"].select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    order, part, supp, cust = ("order", "l_orderkey"), ("part", "l_partkey"), ("supplier", "l_suppkey"), ("customer", "o_custkey")
    parts = [
        *types,
        links(t["customer"], ("customer", "c_custkey"), "inNation", ("nation", "c_nationkey")),
        links(t["supplier"], ("supplier", "s_suppkey"), "inNation", ("nation", "s_nationkey")),
        links(t["nation"], ("nation", "n_nationkey"), "inRegion", ("region", "n_regionkey")),
        links(t["orders"], ("order", "o_orderkey"), "placedBy", ("customer", "o_custkey")),
        links(lines, order, "contains", part).distinct(),
        links(lines, order, "shippedFrom", supp).distinct(),
        links(lines, supp, "supplies", part).distinct(),
        links(sold, cust, "bought", part).distinct(),
        links(sold, cust, "boughtFrom", supp).distinct(),
    ]
    columns = [("customer", "c_custkey", "customer", {"name": "c_name", "segment": "c_mktsegment", "acctbal": "c_acctbal"}), ("supplier", "s_suppkey", "supplier", {"name": "s_name", "acctbal": "s_acctbal"}),
               ("part", "p_partkey", "part", {"brand": "p_brand", "ptype": "p_type", "size": "p_size", "price": "p_retailprice"}),
               ("orders", "o_orderkey", "order", {"status": "o_orderstatus", "priority": "o_orderpriority", "orderDate": "o_orderdate", "totalPrice": "o_totalprice"})]
    facts = [literals(t[name], (kind, key), p, c) for name, key, kind, own in columns for p, c in own.items()]
    return union(parts), union(facts)


def build_star(spark: SparkSession, sf_dir: str, infer: bool = True) -> Graph:
    entities, facts = star_triples(spark, sf_dir)
    facts = durable(facts, "literals")
    terms = durable(encode.dictionary(facts), "terms")
    named = facts.join(terms.select("id", "datatype", "lang", "lex"), ["datatype", "lang", "lex"]).select("s", "p", F.col("id").alias("o"))
    if infer:
        ids = {n: NAMES[n] for n in ("a", *rdfs.SCHEMA_PREDICATES)}
        entities = rdfs.materialize(entities, schema_triples(spark), ids)
    return layout.stored(entities.unionByName(named), terms, NAMES)


def build_events(spark: SparkSession, sf_dir: str, label: str = "type") -> Graph:
    """From the user of each event to the user of the next; labelled by event type or by ``$.k``.

    The order is over all events, so events are numbered by range partitions and
    joined to their successor by number rather than by one window.
    """
    events = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", F.get_json_object("props", "$.k").cast("int").alias("k"))
    rows = durable(encode.numbered(events, ["ts", "event_id"]), "events")
    before = rows.select((F.col("number") + 1).alias("number"), F.col("user_id").alias("previous"))
    p = F.array_position(F.array(*map(F.lit, EVENT_TYPES)), F.col("event_type")) - 1 if label == "type" else F.lit(1000) + F.col("k")
    joined = rows.join(before, "number").withColumn("p", (F.lit(TAGS["predicate"] * SPAN) + 100 + p).cast("long"))
    edges = joined.select(entity("user", "previous").alias("s"), "p", entity("user", "user_id").alias("o")).where("p IS NOT NULL")
    names = {e: event_label(e) for e in EVENT_TYPES} if label == "type" else {}
    return layout.stored(edges, None, names)


def event_label(value: str | int) -> int:
    """The predicate id of an event type or of a ``$.k`` number."""
    return term("predicate", 100 + (EVENT_TYPES.index(value) if isinstance(value, str) else 1000 + value))


def build_part_supplier(spark: SparkSession, sf_dir: str, n_labels: int) -> Graph:
    """Dense bipartite-like graph of line items with arithmetic labels."""
    lines, suppliers = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "supplier").count()
    label = F.pmod(F.col("l_orderkey") * 31 + F.col("l_linenumber") * 17 + F.col("l_partkey"), F.lit(n_labels))
    edges = lines.select(entity("supplier", F.col("l_partkey") % suppliers).alias("s"), (F.lit(term("predicate", 3000)) + label).alias("p"), entity("supplier", "l_suppkey").alias("o"))
    return layout.stored(edges)


def build_documents(spark: SparkSession, sf_dir: str) -> Graph:
    """Documents with language, source and label facts as literals."""
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    pred = {n: term("predicate", 200 + i) for i, n in enumerate(("lang", "source", "quality", "toxic"))}
    facts = []
    for df, column in ((docs, "lang"), (docs, "source"), (labels, "quality"), (labels, "toxic")):
        num = F.col(column).cast("double") if df is labels else F.lit(None).cast("double")
        facts.append(df.where(F.col(column).isNotNull()).select(entity("document", "doc_id").alias("s"), F.lit(pred[column]).alias("p"), F.lit("literal").alias("datatype"), F.lit("").alias("lang"), F.col(column).cast("string").alias("lex"), num.alias("num"), F.lit(None).cast("timestamp").alias("ts")))
    facts = durable(union(facts), "literals")
    terms = durable(encode.dictionary(facts), "terms")
    edges = facts.join(terms.select("id", "datatype", "lang", "lex"), ["datatype", "lang", "lex"]).select("s", "p", F.col("id").alias("o"))
    return layout.stored(edges, terms, pred)


def build_vectors(spark: SparkSession, sf_dir: str) -> Graph:
    """Vectors and the class of their label."""
    names = {"label": term("predicate", 400)}
    rows = table(spark, sf_dir, "embeddings").where("label IS NOT NULL")
    edges = rows.select(entity("vector", "vec_id").alias("s"), F.lit(names["label"]).alias("p"), (F.lit(term("class", 1000)) + F.col("label")).alias("o"))
    return layout.stored(edges, None, names)


def build_chain(spark: SparkSession, sf_dir: str) -> Graph:
    """From each nation to the nation of the next key: one path through all of them."""
    names = {"next": term("predicate", 600)}
    nations = table(spark, sf_dir, "nation").select("n_nationkey")
    after = nations.select(F.col("n_nationkey").alias("k"))
    edges = nations.join(after, F.col("k") == F.col("n_nationkey") + 1)
    return layout.stored(edges.select(entity("nation", "n_nationkey").alias("s"), F.lit(names["next"]).alias("p"), entity("nation", "k").alias("o")), None, names)


def build_items(spark: SparkSession, sf_dir: str) -> Graph:
    """Benchmark items and their whole texts as literals: long, odd characters and all."""
    names = {"text": term("predicate", 500)}
    rows = table(spark, sf_dir, "benchmark").where("text IS NOT NULL")
    null = lambda kind: F.lit(None).cast(kind)
    facts = durable(rows.select(entity("item", "item_id").alias("s"), F.lit(names["text"]).alias("p"), F.lit("string").alias("datatype"), F.lit("").alias("lang"), F.col("text").alias("lex"), null("double").alias("num"), null("timestamp").alias("ts")), "literals")
    terms = durable(encode.dictionary(facts), "terms")
    return layout.stored(facts.join(terms.select("id", "datatype", "lang", "lex"), ["datatype", "lang", "lex"]).select("s", "p", F.col("id").alias("o")), terms, names)


#: Turns that a conversation may have: 2^20, which leaves 2^28 conversations; larger numbers are an error.
TURNS = 1 << 20


def build_turns(spark: SparkSession, sf_dir: str) -> Graph:
    """From each turn of a conversation to its next turn, labelled by the next turn's role."""
    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role")
    w = Window.partitionBy("conv_id").orderBy("turn")
    roles = {r: term("predicate", 300 + i) for i, r in enumerate(("system", "user", "assistant"))}
    label = F.create_map(*[x for r, i in roles.items() for x in (F.lit(r), F.lit(i))])
    fits = (F.col("conv_id") < SPAN // TURNS) & (F.col("turn") < TURNS)
    vertex = lambda t: F.when(fits, F.lit(TAGS["conversation"] * SPAN) + F.col("conv_id") * TURNS + t).otherwise(F.raise_error(F.lit("a turn's number is too large")))
    pairs = turns.withColumn("before", F.lag("turn").over(w)).where("before IS NOT NULL")
    edges = pairs.select(vertex(F.col("before")).alias("s"), label[F.col("role")].alias("p"), vertex(F.col("turn")).alias("o")).where("p IS NOT NULL")
    return layout.stored(edges, None, roles)


_KEPT: dict[tuple, Graph] = {}


def kept(build, spark: SparkSession, sf_dir: str, *args) -> Graph:
    """The graph of a folder, built once per application: its tables lie in the shared folder."""
    key = (spark.sparkContext.applicationId, build.__name__, sf_dir, args)
    if key not in _KEPT:
        _KEPT[key] = build(spark, sf_dir, *args)
    return _KEPT[key]
