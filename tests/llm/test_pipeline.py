"""The pipeline against the stages' brute-force meaning, and its contract."""

from __future__ import annotations

import math
import re
from collections import defaultdict
from pathlib import Path

import corpus_pipeline
from pyspark.sql import functions as F

from patternspark.llm import registry, simhash, toxicity


def test_stages_keep_the_columns_and_only_drop_rows(spark, sf):
    docs = start = spark.read.parquet(f"{sf}/documents.parquet")
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    seen = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = corpus_pipeline.durable(stage(spark, docs, sf), name)
        assert after.columns == start.columns
        assert after.join(docs, "doc_id", "left_anti").isEmpty() and after.groupBy("doc_id").count().where("count > 1").isEmpty()
        seen[name] = {r.doc_id: r.text for r in after.collect()}
        docs = after
    toxic = lambda name: sum(labels.get(i) == 1 for i in seen[name])
    # Eleven marked texts are few to learn from; the next test has enough of them.
    assert toxic("toxicity") <= 0.4 * toxic("quality_rules")
    assert set(seen["line_dedup"]) == set(seen["toxicity"])
    assert len(set(seen["simhash_near_dedup"].values())) == len(seen["simhash_near_dedup"])
    texts = list(seen["line_dedup"].values())
    assert {t for t in texts} >= set(seen["simhash_near_dedup"].values())
    packed = corpus_pipeline.run(spark, sf)
    assert {r.doc_id for r in packed.select("doc_id").collect()} == set(seen["simhash_near_dedup"])
    assert packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 1024").isEmpty()


def test_few_marked_texts_survive(spark):
    """With 449 marked texts to learn from, at most one in twenty of those that the stage sees stays."""
    sf = "/root/testdata/sf0.1"
    kept = corpus_pipeline.durable(corpus_pipeline.quality_rules(spark, spark.read.parquet(f"{sf}/documents.parquet"), sf), "kept")
    marked = spark.read.parquet(f"{sf}/labels.parquet").where("toxic = 1").select("doc_id").distinct()
    before = kept.join(marked, "doc_id", "left_semi").count()
    after = corpus_pipeline.toxicity_filter(spark, kept, sf).join(marked, "doc_id", "left_semi").count()
    assert after <= 0.05 * before and before > 300


# Every stage again in plain Python, without Spark.
def slow_words(text):
    return [w for w in re.split("[\x20\x09-\x0d]+", text or "") if w]


def slow_lines(docs, copies_count):
    """Per host the lines in more than 5 % of its pages, at 99 %."""
    pages, met = defaultdict(set), defaultdict(lambda: defaultdict(set))
    for d in docs:
        pages[d.source].add(d.doc_id if copies_count else d.text or "")
        for line in (d.text or "").split("\n"):
            if bare := line.strip(" \t\x0b\x0c\r"):
                met[d.source][bare.lower()].add(d.doc_id if copies_count else d.text or "")
    frequent = lambda k, n: k > 1 and k > 0.05 * n and (k - 0.05 * n) ** 2 > 5.41 * 0.05 * 0.95 * n
    return {h: {x for x, ids in own.items() if frequent(len(ids), len(pages[h]))} for h, own in met.items()}


def slow_quality(docs):
    bad, kept = slow_lines(docs, False), []
    for d in docs:
        words = slow_words(d.text)
        grams = defaultdict(list)
        for i in range(len(words) - 7):
            grams[tuple(words[i : i + 8])].append(i)
        repeated = len({j for at in grams.values() if len(at) > 1 for i in at for j in range(i, i + 8)})
        lost = sum(len(slow_words(x)) for x in (d.text or "").split("\n") if x.strip(" \t\x0b\x0c\r").lower() in bad.get(d.source, ()))
        left = len(words) - lost
        if len(words) >= 20 and 100 * repeated <= 30 * len(words) and left >= 20 and left >= 0.3 * len(words):
            kept.append(d)
    return kept


def slow_severity(model, text):
    """P(toxic) from the model's weights, feature by feature."""
    marks = str.maketrans({chr(c): " " for c in range(128) if not chr(c).isalnum()})
    lower = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = set(lower.translate(marks).split(" ")) - {""}
    features = {f for w in words for f in [w, *(w[:n] + "~" for n in (4, 5, 6, 7, 8) if len(w) >= n)]}
    score = sum(model.weights.get(f, 0.0) for f in features)
    return 1 / (1 + math.exp(model.thresholds[0] - score))


def slow_classes(docs):
    """Roots by all pairs: fingerprints within two bits, or sets of five-word shingles at 0.8."""
    words = [(d.text or "").encode().lower().split() for d in docs]
    sets = [{tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set() for w in words]
    prints = [simhash.fingerprint((d.text or "").encode()) for d in docs]
    root = list(range(len(docs)))
    for i in range(len(docs)):
        for j in range(i):
            near = (prints[i] ^ prints[j]).bit_count() <= 2 or (sets[i] and 10 * len(sets[i] & sets[j]) >= 8 * len(sets[i] | sets[j]))
            if near and root[i] != root[j]:
                old, new = root[i], root[j]
                root = [new if r == old else r for r in root]
    return root


def test_every_stage_against_plain_python(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").collect()
    stages = dict(corpus_pipeline.STAGES)
    kind = spark.read.parquet(f"{sf}/documents.parquet").schema
    run = lambda name, rows: sorted(stages[name](spark, spark.createDataFrame(rows, kind), sf).collect(), key=lambda r: r.doc_id)
    kept = run("quality_rules", docs)
    assert [r.doc_id for r in kept] == sorted(d.doc_id for d in slow_quality(docs))
    model = toxicity.train(spark.createDataFrame(kept, kind), spark.read.parquet(f"{sf}/labels.parquet"))
    clean = run("toxicity", kept)
    chances = {d.doc_id: slow_severity(model, d.text) for d in kept}
    assert [r.doc_id for r in clean] == [d.doc_id for d in kept if chances[d.doc_id] < 0.5] and len(clean) < len(kept)
    scored = toxicity.score(spark.createDataFrame(kept, kind), model).collect()
    assert all(abs(r.p_toxic - chances[r.doc_id]) < 1e-9 for r in scored)
    cut = run("line_dedup", clean)
    bad = slow_lines(clean, False)
    for before, after in zip(clean, cut, strict=True):
        lines = (before.text or "").split("\n")
        assert after.text == "\n".join(x for x in lines if x.strip(" \t\x0b\x0c\r").lower() not in bad.get(before.source, ()))
        assert after.n_chars == len(after.text)
    single = run("simhash_near_dedup", cut)
    least: dict[int, int] = {}
    for r, d in zip(slow_classes(cut), cut, strict=True):
        least[r] = min(least.get(r, d.doc_id), d.doc_id)
    assert [r.doc_id for r in single] == sorted(least.values()) and len(single) < len(cut)


DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def test_lines_of_a_small_host_are_cut(spark, sf):
    """The share of a host's texts decides, also with fewer than thirty texts."""
    rows = [(i, f"Menu | Home\nbody {i}", "en", "small", 0) for i in range(12)] + [(50, "Menu | Home\nalone", "en", "one", 0)]
    cut = {r.doc_id: r.text for r in corpus_pipeline.site_lines(spark, spark.createDataFrame(rows, DOCS), sf).collect()}
    assert cut == {**{i: f"body {i}" for i in range(12)}, 50: "Menu | Home\nalone"}


def test_depleted_pages_of_a_small_host_go(spark, sf):
    """Pages made of lines that stand on every page of a host are rejected at any size of the host."""
    menu = "\n".join(f"shared line number {k} of the site" for k in range(8))
    own = lambda i: " ".join(f"word{i}x{k}" for k in range(90))
    rows = [(i, f"{menu}\nown {i}", "en", "small", 0) for i in range(8)] + [(20 + i, f"{menu}\n{own(i)}", "en", "small", 0) for i in range(3)]
    kept = corpus_pipeline.quality_rules(spark, spark.createDataFrame(rows, DOCS), sf)
    assert sorted(r.doc_id for r in kept.collect()) == [20, 21, 22]


def test_long_lines_are_judged(spark, sf):
    """A notice of more than 200 characters goes like any line, and counts towards depletion."""
    notice = " ".join(f"notice{k}" for k in range(80))
    rows = [(i, f"{notice}\nbody {i}", "en", "big", 0) for i in range(40)]
    docs = spark.createDataFrame(rows, DOCS)
    assert {r.doc_id: r.text for r in corpus_pipeline.site_lines(spark, docs, sf).collect()} == {i: f"body {i}" for i in range(40)}
    assert corpus_pipeline.quality_rules(spark, docs, sf).isEmpty()


def test_native_operators_use_no_python():
    """The modules of the native operators hold no Python function that runs on executors."""
    folder = Path(corpus_pipeline.__file__).parent / "patternspark" / "llm"
    for name in ("site_lines", "line_dedup", "quality"):
        text = (folder / f"{name}.py").read_text()
        assert not any(word in text for word in ("mapIn", "pandas", "applyIn", "udf", ".rdd", "pyarrow"))


def test_registry():
    assert {q.split("_")[0] for q in registry.QUERIES if q.startswith("op")} == {f"op{i}" for i in range(1, 11)}
    assert set(registry.ORACLES) <= set(registry.QUERIES) and [n for n, _ in corpus_pipeline.STAGES][-1] == "best_fit_packing"
