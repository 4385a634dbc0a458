from __future__ import annotations

import math

import brute
import pytest
from pyspark.sql import functions as F

from patternspark import driver, workloads
from patternspark.functions import measures, pathmodel
from patternspark.model import Graph
from patternspark.operators import sets, temporal
from patternspark.plans import engine, layout, stats
from patternspark.query.algebra import query
from patternspark.query.parser import parse
from patternspark.sources import encode, graphs, ntriples, rdfs, rmat
from patternspark.streaming import ingest


@pytest.fixture(scope="module")
def star(spark, sf) -> Graph:
    return workloads.star_graph(spark, sf)


def test_identities(spark, sf):
    g = workloads.events_graph(spark, sf)
    n = g.edges.count()
    sums = g.degrees.agg(F.sum("d_in"), F.sum("d_out")).first()
    assert g.size == n == sums[0] == sums[1]
    parts = layout.adjacency(g, block=8)
    assert parts.agg(F.max("part")).first()[0] > 0 and parts.agg(F.max(F.size("ends"))).first()[0] < 40
    back = parts.where("side = 'out'").select(F.col("v").alias("s"), F.inline("ends")).select("s", "p", F.col("nbr").alias("o"))
    assert back.exceptAll(g.edges).isEmpty() and back.count() == n
    for other in (g.by_p, g.by_o):
        assert other.exceptAll(g.edges).isEmpty() and other.count() == n
    v = g.edges.select("s").first()[0]
    assert layout.out_edges(g, v).count() == g.edges.where(F.col("s") == v).count()
    assert layout.in_edges(g, g.edges.select("o").limit(3)).count() > 0


def test_list_and_set_degrees(spark):
    g = brute.graph(spark, [(1, 9, 2), (1, 9, 3), (2, 9, 3)])
    values = spark.createDataFrame([(1,), (1,), (2,), (77,)], "v long")
    assert stats.delta(values, "v", g, "out").first().total == 5
    assert stats.delta(values.distinct(), "v", g, "out").first().total == 3


def test_plans_push_filters_and_use_no_python(spark, sf, star):
    from patternspark.plans import naive

    text = naive.evaluate(star, workloads.STAR["w02"], (2, 4, 1, 3, 0, 5))._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(" in text or "PartitionFilters: [isnotnull(p" in text
    assert "CartesianProduct" not in text and "Python" not in text
    walk = layout.out_edges(star, graphs.term("customer", 7))._jdf.queryExecution().toString()
    assert "EqualTo(s," in walk or "In(s," in walk


def test_rdfs(spark):
    ids = {n: i for i, n in enumerate(["a", *rdfs.SCHEMA_PREDICATES])}
    sub, prop, dom, ran = (ids[n] for n in rdfs.SCHEMA_PREDICATES)
    schema = spark.createDataFrame([(100 + i, sub, 101 + i) for i in range(5)] + [(50, prop, 51), (51, prop, 52), (52, dom, 100), (50, ran, 103)], "s long, p long, o long")
    data = spark.createDataFrame([(1, 50, 2), (1, 50, 2), (3, ids["a"], 104)], "s long, p long, o long")
    once = rdfs.materialize(data, schema, ids)
    want = {(1, 50, 2), (1, 51, 2), (1, 52, 2), (3, 0, 104), (3, 0, 105)} | {(1, 0, 100 + i) for i in range(6)} | {(2, 0, 103 + i) for i in range(3)}
    assert {tuple(r) for r in once.collect()} == want and once.count() == len(want)
    assert {tuple(r) for r in rdfs.materialize(once, schema, ids).collect()} == want


def test_rmat(spark):
    e = rmat.edges(spark, 8, 16)
    n = e.count()
    share = e.where("src < 128 AND dst < 128").count() / n
    assert n == 4096 and abs(share - rmat.A) < 3 * math.sqrt(rmat.A * (1 - rmat.A) / n)
    counts = [r[1] for r in rmat.with_labels(e, 16).groupBy("label").count().collect()]
    chi = sum((c - n / 16) ** 2 / (n / 16) for c in counts)
    assert len(counts) == 16 and chi < 40


def test_path_model(spark):
    g = rmat.graph(spark, 7, 8, mean_degree=8)
    edges = [tuple(r) for r in g.edges.collect()]
    out = {}
    for s, _, _ in edges:
        out[s] = out.get(s, 0) + 1
    per_label = [sum(out.get(o, 0) for s, p, o in edges if p == rmat.label_id(t)) for t in range(8)]
    assert pathmodel.e1(g, 8) == pytest.approx(sum(per_label) / 8)
    assert pathmodel.inflection(g) == pytest.approx(sum(per_label) / len(edges))
    assert sum(pathmodel.binomial(9, 4, n) for n in range(10)) == pytest.approx(1)
    assert math.exp(pathmodel.multinomial_log([1, 1], 2)) == pytest.approx(0.5)
    assert pathmodel.missing_label_prob(10, 1000) < 1e-40 and pathmodel.nbar(16, 8) == 2
    labels = [rmat.label_id(t) for t in (0, 1, 2)]
    rows = pathmodel.frontier(g, labels).collect()
    assert [r.v_size for r in rows] == [engine.answer(g, workloads.path(labels[:k])).count() for k in (1, 2, 3)]
    assert sum(r[1] for r in pathmodel.endpoint_prob(g).collect()) == pytest.approx(1)
    shapes = {r.shape: r.expected for r in pathmodel.expected_matches(stats.profile(g)).collect()}
    found = {r.shape: r.measured for r in pathmodel.measured_matches(g, 60).collect()}
    assert shapes.keys() == found.keys() and shapes["?s p ?o"] == pytest.approx(found["?s p ?o"], rel=0.5)
    assert max(shapes, key=shapes.get) == "?s p ?o"
    assert measures.csr_words(10, 3) == 81 and measures.multimap_words(10, 2) == 90


def test_growth_and_inflection(spark):
    sizes = spark.createDataFrame([(t, k, (50 / t) ** k * 1000.0) for t in (10, 40, 60) for k in (1, 2, 3)], "n_labels int, k int, rows double")
    assert measures.empirical_inflection(sizes).first()[0] == pytest.approx(40 + 20 * 0.25 / (1.25 - 50 / 60), rel=1e-6)


def test_encoding_round_trip(spark):
    text = spark.createDataFrame([("a", "p", "b"), ("b", "p", "c"), ("é", "q", "a")], "s string, p string, o string")
    terms = encode.text_terms(text)
    assert sorted(r.id for r in terms.collect()) == list(range(6))
    assert sorted(map(tuple, encode.decode(encode.encode(text, terms), terms, ["s", "p", "o"]).select("s", "p", "o").collect())) == sorted(map(tuple, text.collect()))


def test_ntriples(spark, tmp_path):
    lines = ['<http://a> <http://p> "x \\"y\\""@en .', "<http://a> <http://q> _:b1 . # c", '_:b1 <http://p> "3"^^<http://int> .', "", "# note", "broken line", "<http://a> <http://p> ."]
    triples, bad = ntriples.parse_lines(spark.createDataFrame([(x,) for x in lines], "value string"))
    assert triples.count() == 3 and bad.count() == 2
    terms = {r.term: r for r in ntriples.typed_terms(triples).collect()}
    assert terms['"3"^^<http://int>'].num == 3.0 and terms['"x \\"y\\""@en'].lex == 'x "y"' and terms['"x \\"y\\""@en'].lang == "en"
    ntriples.write(triples, str(tmp_path / "nt"))
    again, rejected = ntriples.read(spark, str(tmp_path / "nt"))
    assert rejected.isEmpty() and again.exceptAll(triples).isEmpty() and again.count() == 3


def test_query_language(spark, sf, star):
    c = query(star, "SELECT (COUNT(*) AS ?n) { ?x a Party FILTER(?x = customer:7 || ?x = supplier:3) }").first().n
    assert c == 2
    rows = query(star, 'SELECT ?c ?d { ?c segment "BUILDING" . ?c acctbal ?b BIND(?b * 2 AS ?d) FILTER(?d < 0) } ORDER BY ?d')
    want = spark.read.parquet(f"{sf}/customer.parquet").where("c_mktsegment = 'BUILDING' AND c_acctbal < 0").select(F.col("c_acctbal") * 2)
    assert [r.d for r in rows.collect()] == sorted(r[0] for r in want.collect())
    assert query(star, "ASK { customer:1 a Supplier }").first().answer is False
    sub = query(star, "SELECT ?n ?k { { SELECT ?n (COUNT(*) AS ?k) { ?c a Customer . ?c inNation ?n } GROUP BY ?n } FILTER(?k > 5) }")
    assert all(r.k > 5 for r in sub.collect()) and sub.count() > 0
    two = query(star, "SELECT ?o ?n { ?o placedBy/inNation ?n } LIMIT 4 OFFSET 2")
    assert two.count() == 4 and two.columns == ["o", "n"]
    text = query(star, 'SELECT ?n { ?c name ?n FILTER REGEX(?n, "1$") }')
    assert text.count() > 0
    assert query(star, "SELECT ?s { ?s a Supplier FILTER NOT EXISTS { ?s supplies ?p } }").count() == 0
    with pytest.raises(SyntaxError):
        parse("SELECT ?x { ?x a }")


@pytest.fixture(scope="module")
def sized(spark):
    """Two things with a size, a number and a limit; 5 is spelled twice, as a whole number and as a double."""
    terms = spark.createDataFrame(
        [(1000, "int", "", "5", 5.0, None), (1001, "double", "", "5.0", 5.0, None), (1002, "int", "", "7", 7.0, None), (1003, "int", "", "8", 8.0, None)],
        "id long, datatype string, lang string, lex string, num double, ts timestamp",
    )
    names = {"size": 1, "limit": 2, "like": 3}
    edges = [(10, 1, 1000), (11, 1, 1001), (12, 1, 1003), (10, 2, 1002), (11, 2, 1003), (12, 2, 1002), (10, 3, 11), (11, 3, 12), (10, 3, 12)]
    return Graph(spark.createDataFrame(edges, "s long, p long, o long"), terms=terms, names=names)


def values(df):
    return sorted(tuple(r) for r in df.collect())


def test_numbers_match_in_every_spelling(sized):
    assert values(query(sized, "SELECT ?x { ?x size 5 }")) == [(10,), (11,)]
    assert values(query(sized, "SELECT ?x ?v { VALUES ?v { 5 8 } ?x size ?v }")) == [(10, 1000), (11, 1001), (12, 1003)]
    assert values(query(sized, "SELECT ?x { ?x size 6 }")) == [] and values(query(sized, "SELECT ?x { ?x like/size 8 }")) == [(10,), (11,)]


def test_filters_over_outer_variables(sized):
    """A filter inside OPTIONAL or EXISTS may read variables of the group around it."""
    optional = query(sized, "SELECT ?x ?b { ?x size ?z OPTIONAL { ?x limit ?b FILTER(?b > ?z) } }")
    assert values(optional.fillna(0)) == [(10, 1002), (11, 1003), (12, 0)]
    bigger = "{ ?y size ?w . ?x like ?y FILTER(?w > ?z) }"
    assert values(query(sized, f"SELECT ?x {{ ?x size ?z FILTER EXISTS {bigger} }}")) == [(10,), (11,)]
    assert values(query(sized, f"SELECT ?x {{ ?x size ?z FILTER NOT EXISTS {bigger} }}")) == [(12,)]
    assert values(query(sized, "SELECT ?x { ?x size ?z FILTER NOT EXISTS { ?y size ?w FILTER(?w > ?z) } }")) == [(12,)]


def test_distinct_aggregates(sized):
    row = query(sized, "SELECT (AVG(DISTINCT ?n) AS ?a) (AVG(?n) AS ?b) (SUM(DISTINCT ?n) AS ?c) { ?x size ?z BIND(?z + 0 AS ?n) }").first()
    assert row.a == 6.5 and row.b == 6.0 and row.c == 13.0
    text = query(sized, "SELECT (GROUP_CONCAT(DISTINCT ?z) AS ?a) (GROUP_CONCAT(?z) AS ?b) { ?x limit ?z }").first()
    assert text.a == "7 8" and text.b == "7 7 8"


def test_long_repeated_paths(spark):
    g = Graph(spark.createDataFrame([(i, 1, i + 1) for i in range(40)], "s long, p long, o long"), names={"nx": 1, "n0": 0})
    assert query(g, "SELECT ?y { n0 nx+ ?y }").count() == 40
    with pytest.raises(OverflowError):
        query(g, "SELECT ?y { n0 nx+ ?y }", max_path=20)
    ring = Graph(spark.createDataFrame([(i, 1, (i + 1) % 3) for i in range(3)] + [(7, 1, 0)], "s long, p long, o long"), names={"nx": 1})
    assert values(query(ring, "SELECT ?x { ?x nx+ ?x }")) == [(0,), (1,), (2,)]


def test_escapes_are_read_once(spark):
    cases = {r'"a\\tb"': r"a\tb", r'"a\tb"': "a\tb", r'"\u00e9\U0001F642"@en': "é\U0001f642", r'"\\u0041"': r"\u0041", r'"\"q\" \'x\' \\"': "\"q\" 'x' \\", '""': "", r'"x"^^<http://t>': "x"}
    rows = spark.createDataFrame([(k, v) for k, v in cases.items()], "t string, want string").withColumn("got", ntriples.unescaped(F.col("t")))
    for r in rows.collect():
        assert r.got == r.want, r.t


def test_bindings_as_delimited_text(spark, tmp_path):
    rows = spark.createDataFrame([("a,b", 'say "x"', None), ("c", "", 2)], "x string, y string, z long")
    for sep in (",", "\t"):
        ntriples.write_bindings_csv(rows, str(tmp_path / f"r{ord(sep)}"), sep)
        back = spark.read.option("header", True).option("sep", sep).option("escape", '"').csv(str(tmp_path / f"r{ord(sep)}"))
        assert sorted(r.x for r in back.collect()) == ["a,b", "c"] and back.where("z = 2").count() == 1 and back.where("y = 'say \"x\"'").count() == 1


def test_label_model_against_counts(spark):
    """The binomial over all degrees and the share of labels that survive, beside what a graph with random labels has."""
    g = rmat.graph(spark, 8, 16)
    rows = pathmodel.label_hits(g, rmat.label_id(3)).orderBy("hits").collect()
    vertices, edges = g.degrees.count(), g.edges.where(F.col("p") == rmat.label_id(3)).count()
    assert sum(r.measured for r in rows) == vertices and sum(r.hits * r.measured for r in rows) == edges
    assert sum(r.predicted for r in rows) == pytest.approx(vertices, rel=0.02) and rows[0].predicted == pytest.approx(rows[0].measured, rel=0.15)
    kept = pathmodel.label_survival(g, [rmat.label_id(x) for x in (1, 2)]).collect()
    assert all(abs(r.measured - r.predicted) <= 1 for r in kept if r.edges > 500)


def test_filter_seeds_a_binding(spark, star):
    from patternspark.query.algebra import Evaluator

    q = parse("SELECT ?c { ?c acctbal ?b FILTER(?b > 9000) FILTER(?c != customer:1) }")
    e = Evaluator(star)
    seeds, left = e.seeds(q.where, [graphs_pattern(star)])
    assert set(seeds) == {"b"} and len(left) == 1


def graphs_pattern(g):
    from patternspark.model import TriplePattern

    return TriplePattern("c", g.names["acctbal"], "b")


def test_sql_functions(spark, star):
    from patternspark.functions import sql

    sql.register(spark, star)
    rows = spark.sql("SELECT canonical_literal(x) AS y FROM VALUES ('1.50'), ('+2.0'), (' TRUE '), ('a b '), (NULL) AS t(x)").collect()
    assert [r.y for r in rows] == ["1.5", "2", "true", "a b", None]
    parsed = spark.sql("""SELECT n.* FROM VALUES ('<a> <b> "c d"@en .'), ('bad') AS t(x), LATERAL ntriples(x) AS n""").collect()
    assert [tuple(r) for r in parsed] == [("<a>", "<b>", '"c d"@en')]
    layout.save_bucketed(brute.graph(spark, [(1, 2, 3), (3, 2, 1)]), "tiny", 2)
    joined = spark.table("tiny_by_s").join(spark.table("tiny_degrees"), F.col("s") == F.col("v"))
    assert joined.count() == 2
    for t in ("tiny_by_s", "tiny_by_o", "tiny_degrees"):
        spark.sql(f"DROP TABLE {t}")


def test_temporal(spark):
    rows = spark.createDataFrame([(1, 1, 0), (2, 1, 100), (3, 1, 900), (4, 2, 50), (5, 1, 100)], "event_id long, user_id long, t long").withColumn("ts", F.timestamp_seconds("t"))
    pairs = {(r.a, r.b) for r in temporal.interval_pairs(rows, "user_id", "ts", "event_id", 600).collect()}
    assert pairs == {(1, 2), (1, 5), (2, 5)}
    last = temporal.latest_before(rows, "user_id", ["ts", "event_id"], F.col("event_id") != 2, "event_id", "prev")
    assert {r.event_id: r.prev for r in last.collect()} == {1: None, 2: 1, 5: 1, 3: 5, 4: None}
    assert sets.hubs(spark.createDataFrame([(1, 1, 2), (1, 1, 3), (2, 1, 3)], "s long, p long, o long"), 1).first().s == 1


def test_streams_equal_batches(spark, sf, tmp_path):
    folder = str(tmp_path / "in")
    spark.read.parquet(f"{sf}/events.parquet").repartition(3).write.parquet(folder)
    batch = ingest.prepared(spark.read.schema(ingest.EVENTS).parquet(folder))
    stream = lambda: spark.readStream.schema(ingest.EVENTS).parquet(folder)
    live = stream().withColumn("ts", F.col("ts").cast("timestamp"))
    got = ingest.run_to_memory(spark, ingest.label_counts(live), "counts", str(tmp_path / "c1"), "complete")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, ingest.label_counts(batch).collect()))
    got = ingest.run_to_memory(spark, ingest.succession(live), "succ", str(tmp_path / "c2"), "append")
    assert got.count() == ingest.succession(batch).count()
    ingest.append_triples(stream(), str(tmp_path / "out"), str(tmp_path / "c3")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == batch.count()
    kept = ingest.keep_statistics(stream(), str(tmp_path / "stats"), str(tmp_path / "c4"))
    kept.awaitTermination()
    counts = {(r.kind, r.term): r.n for r in ingest.statistics(spark, str(tmp_path / "stats")).collect()}
    assert {t: n for (kind, t), n in counts.items() if kind == "label"} == {r.event_type: r.n for r in ingest.label_counts(batch).collect()}
    assert sum(n for (kind, _), n in counts.items() if kind == "out") == batch.count() and ingest.late_rows(kept) == 0
    bound = batch.select(F.col("user_id").alias("id")).distinct().limit(3)
    assert ingest.standing_pattern(batch, bound).count() > 0 and ingest.two_steps(batch, "click", "view").count() >= 0
    assert ingest.windowed_counts(batch).agg(F.sum("n")).first()[0] == batch.count()
    assert ingest.session_counts(batch).agg(F.sum("n")).first()[0] == batch.count()


def test_entry_and_registry(spark, sf):
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries()) and set(driver.QUERIES) <= set(e.queries())
    assert e.entry(spark).count() > 0


def test_rmat_queries_read_events(spark, sf):
    """One edge for each event, drawn from its number as from any other."""
    ids = {r[0] for r in spark.read.parquet(f"{sf}/events.parquet").select("event_id").collect()}
    found = {tuple(r) for r in driver.QUERIES["rmat_edges_s10"](spark, sf).collect()}
    assert {r[0] for r in found} == ids
    few = {tuple(r) for r in rmat.edges(spark, 10).where("id < 500").collect()}
    assert {r for r in found if r[0] < 500} == {r for r in few if r[0] in ids}
    assert sum(r["n"] for r in driver.QUERIES["rmat_labels_s10"](spark, sf).collect()) == len(ids)
