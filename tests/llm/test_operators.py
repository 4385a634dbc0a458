"""Each corpus operator against brute force on small fixtures, edge cases included."""

from __future__ import annotations

import hashlib
import io
import itertools
import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
from patternspark import _tokenizer_assets
import pytest
import sentencepiece
import xxhash
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from patternspark.llm import bottomk, line_dedup, packing, piece_encoding, quality, registry, sharding, simhash, toxicity, url_rules, warc
from patternspark.storage import durable

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


def prose(seed: int, n: int) -> str:
    rng = random.Random(seed)
    return " ".join(rng.choice(WORDS) + str(rng.randrange(50)) for _ in range(n))


def table(spark, texts, source="s", extra: bool = False):
    rows = [(i, t, "en", source, None if t is None else len(t)) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, DOCS)
    if extra:
        for c in ("fp", "key", "host", "slot", "shard", "text_id", "frequent", "_kept", "id", "sequence_id", "n", "ids"):
            df = df.withColumn(c, F.lit("clash"))
    return df


EDGES = [None, "", "   \n\t ", "one", "one two", "Same text here again.", "Same text here again.", "x" * 50_000, "word " * 30_000, "\U0001f642 né 漢字", prose(1, 300), prose(1, 300) + " end"]


@pytest.fixture(scope="module")
def edges(spark):
    return table(spark, EDGES, extra=True)


# SimHash.
def slow_fingerprint(text: str | None, n: int = 3) -> int:
    words = [w for w in (text or "").encode().lower().split()]
    if not words:
        return 0
    hashes = [xxhash.xxh64_intdigest(b" ".join(words[i : i + n]), 42) for i in range(max(1, len(words) - n + 1))]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def slow_classes(fps: dict[int, int]) -> dict[int, int]:
    parent = {i: i for i in fps}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(fps)
    for i in ids:
        for j in ids:
            if i < j and (fps[i] ^ fps[j]).bit_count() <= 2:
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}


def near_texts() -> list[str | None]:
    texts: list[str | None] = [prose(i, 200) for i in range(6)]
    for i in range(4):
        for cut in range(8):
            words = texts[i].split()
            words[5 + cut * 3] = f"edit{cut}"
            texts.append(" ".join(words))
    return texts + [texts[0]] * 5 + [None, "", "a", "a b"]


@pytest.mark.parametrize("bucket", [16, 2, 0])
def test_simhash_classes(spark, bucket):
    texts = near_texts()
    want_fp = {i: slow_fingerprint(t) for i, t in enumerate(texts)}
    want = slow_classes(want_fp)
    got = simhash.near_duplicate_classes(table(spark, texts), bucket=bucket).collect()
    assert {r.doc_id: r.fp % 2**64 for r in got} == want_fp
    assert {r.doc_id: r.component_id for r in got} == want and len(set(want.values())) < len(texts) - 10


def test_simhash_links_random_words(spark):
    """All links of fingerprints around a few centres, by pairs and by common neighbours."""
    rng = random.Random(3)
    fps = set()
    for _ in range(3):
        centre = rng.getrandbits(64)
        for _ in range(60):
            x = centre
            for b in rng.sample(range(64), rng.choice([0, 1, 2, 2, 3])):
                x ^= 1 << b
            fps.add(x)
    want = slow_classes({x: x for x in fps})
    df = spark.createDataFrame([(x - 2**64 if x >= 2**63 else x,) for x in fps], "fp long")
    for bucket in (4, 1000):
        star = {r.node % 2**64: r.root % 2**64 for r in simhash.components(simhash.links(df, bucket)).collect()}
        groups = defaultdict(set)
        for x in fps:
            groups[star.get(x, x)].add(x)
        classes = defaultdict(set)
        for x, root in want.items():
            classes[root].add(x)
        assert sorted(map(sorted, groups.values())) == sorted(map(sorted, classes.values()))


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(500, 501), (501, 500), (7, 7)], "a long, b long")
    star = {r.node: r.root for r in simhash.components(edges).collect()}
    assert star == {**{i: 0 for i in range(1, 201)}, 501: 500}


def test_simhash_keeps_one(spark, edges):
    kept = simhash.keep_one_per_class(edges)
    assert kept.columns == edges.columns
    ids = sorted(r.doc_id for r in kept.select("doc_id").collect())
    assert 5 in ids and 6 not in ids and 0 in ids and 1 not in ids and 2 not in ids
    nulls = spark.createDataFrame([(None, "a b c", "en", "s", 5), (3, "a b c", "en", "s", 5), (3, "a b c", "en", "s", 5)], DOCS)
    assert sorted(map(str, (r.doc_id for r in simhash.keep_one_per_class(nulls).collect()))) == ["3", "None"]


def test_near_copies_go(spark):
    """Pairs at five-word similarity 0.8 or more end in one class, however many bits differ; others stay apart."""
    rng, texts = random.Random(9), []
    for i in range(30):
        words = prose(100 + i, 400).split()
        texts.append(" ".join(words))
        for _ in range(2):
            copy = list(words)
            for at in rng.sample(range(400), 4 if i < 20 else 60):
                copy[at] = f"new{rng.randrange(10**6)}"
            texts.append(" ".join(copy))
    sets = [set(zip(*(t.split()[k:] for k in range(5)), strict=False)) for t in texts]
    parent = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i + 1, len(texts)):
            if 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                parent = [parent[i] if p == parent[j] else p for p in parent]
    assert len(set(parent)) == 20 + 3 * 10
    kept = simhash.keep_one_per_class(table(spark, texts)).collect()
    assert sorted(r.doc_id for r in kept) == sorted(set(parent))


def test_near_copies_of_a_chain(spark):
    """A band's texts that are far from its smallest one are still compared with each other."""
    words, texts = prose(7, 400).split(), []
    for i in range(12):
        texts.append(" ".join(words))
        for at in range(i * 32, i * 32 + 32, 4):
            words[at] = f"step{at}"
    assert [r.doc_id for r in simhash.keep_one_per_class(table(spark, texts)).collect()] == [0]


def test_classes_that_share_an_id(spark):
    """Each class keeps exactly one row, also when its only row bears an id of another class."""
    texts = [prose(31, 100), prose(32, 100), prose(33, 100)]
    rows = [(1, texts[0], "en", "s", 0), (1, texts[1], "en", "s", 0), (1, texts[1], "en", "s", 0), (2, texts[2], "en", "s", 0), (3, texts[0], "en", "s", 0)]
    kept = simhash.keep_one_per_class(spark.createDataFrame(rows, DOCS)).collect()
    assert sorted((r.doc_id, r.text) for r in kept) == sorted([(1, texts[0]), (1, texts[1]), (2, texts[2])])


# Lines and quality.
def test_line_dedup(spark):
    rows = [(i, f"Menu | Home\nbody {i} {prose(i, 8)}\n  menu | home \t\n\nFooter", "en", "a", 0) for i in range(40)]
    rows += [(100 + i, f"Menu | Home\nother {i}", "en", "b", 0) for i in range(3)]
    rows += [(200, None, "en", "a", None), (201, "", None, None, 0), (202, "Footer", "en", "a", 6), (203, "L" * 500, "en", "a", 500)] + [(300 + i, "copied line\nsecond copy", "en", "a", 0) for i in range(20)]
    docs = spark.createDataFrame(rows, DOCS)
    cut = {r.doc_id: (r.text, r["_dropped"]) for r in line_dedup.drop_site_lines(docs, distinct_texts=True).collect()}
    assert len(cut) == len(rows)
    assert cut[3] == (f"body 3 {prose(3, 8)}\n", 3)
    assert cut[100] == ("other 0", 1) and cut[200] == (None, 0) and cut[201] == ("", 0)
    assert cut[202] == ("", 1) and cut[300] == ("copied line\nsecond copy", 0) and cut[203][1] == 0
    pages = {r.doc_id: (r.text, r["_dropped"]) for r in line_dedup.drop_site_lines(docs).collect()}
    assert pages.pop(300) == ("", 2) and all(pages[i] == cut[i] for i in pages if i < 300)


def slow_frequent(pages: list[list[str]], ratio: float = 0.05) -> set[str]:
    """Lines of a host's pages whose share is above the ratio at 99 %."""
    n, met = len(pages), Counter(x for p in pages for x in set(p))
    return {x for x, k in met.items() if k > 1 and k > n * ratio and (k - n * ratio) ** 2 > 5.41 * ratio * (1 - ratio) * n}


@pytest.mark.parametrize("n", [1, 2, 3, 5, 9, 10, 50, 200])
def test_frequent_lines_at_every_size(spark, n):
    """The rule fires on hosts of any size and never on the lines of a single page."""
    pages = [["menu", f"own {i}", *[f"one in {k}" for k in (2, 7, 12, 19, 25) if i % k == 0]] for i in range(n)]
    docs = spark.createDataFrame([(i, "\n".join(p), "en", "h", 0) for i, p in enumerate(pages)], DOCS)
    bad = slow_frequent(pages)
    assert ("menu" in bad) == (n > 1)
    for r in line_dedup.drop_site_lines(docs).collect():
        assert r.text == "\n".join(x for x in pages[r.doc_id] if x not in bad)


def test_lines_with_clashing_columns_and_empty_tables(spark):
    names = ["_site_host", "_site_lines", "_site_kept", "_dropped", "_n_words", "_text", "_doc", "_host", "_frequent", "_kept", "_barrier", "_words"]
    docs = table(spark, [f"menu\nbody {i} " + prose(i, 40) for i in range(9)]).withColumns({c: F.lit(c) for c in names})
    cut = line_dedup.drop_site_lines(docs)
    assert cut.columns == [c for c in docs.columns if c != "_dropped"] + ["_dropped"]
    for r in cut.collect():
        assert r["_dropped"] == 1 and not r.text.startswith("menu") and r["_site_host"] == "_site_host" and r["_kept"] == "_kept"
    kept = quality.keep_quality(docs)
    assert kept.columns == docs.columns and kept.count() == 9 and {r["_text"] for r in kept.collect()} == {"_text"}
    for rows in (line_dedup.drop_site_lines(docs.limit(0)), quality.keep_quality(docs.limit(0)), quality.judged(docs.limit(0))):
        assert rows.count() == 0


def test_registered_line_rules_act_on_the_given_tables(spark):
    """At 1,000 documents the registered queries drop lines, and the line rule takes words away."""
    dropped = registry.QUERIES["op2_site_line_dedup"](spark, "/root/testdata/sf0.01").agg(F.sum("n_dropped")).first()[0]
    rows = registry.QUERIES["op4_quality_rules"](spark, "/root/testdata/sf0.01")
    cut = rows.where("kept_words < n_words")
    assert dropped > 0 and cut.count() > 0


def slow_repeats(words: list[str]) -> int:
    grams = defaultdict(list)
    for i in range(len(words) - 7):
        grams[tuple(words[i : i + 8])].append(i)
    return len({j for places in grams.values() if len(places) > 1 for i in places for j in range(i, i + 8)})


def test_quality_counts(spark):
    texts = [*EDGES, prose(4, 60) + " " + prose(4, 20) + "\nx\nx\n \nx", "a b c d e f g h " * 2, "# * $ % & | < > é#\n\x0b\x0cq", "w " * 25]
    got = {r["_doc"].doc_id: r for r in quality.judged(table(spark, texts)).collect()}
    for i, text in enumerate(texts):
        t = text or ""
        words = [w for w in t.replace("\x0b", " ").replace("\x0c", " ").replace("\t", " ").replace("\n", " ").replace("\r", " ").split(" ") if w]
        lines = [x for x in t.split("\n") if x.strip(" \t\x0b\x0c\r")]
        want = (len(words), sum(map(len, words)), sum(t.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), slow_repeats(words))
        assert tuple(got[i][f"_{c}"] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")) == want, i


def test_quality_verdicts(spark):
    shared = [f"shared line number {k} of the site" for k in range(8)]
    rows = [(i, "\n".join(shared) + f"\nown {i} words", "en", "a", 0) for i in range(30)]
    rows += [(100 + i, prose(i, 40), "en", "a", 0) for i in range(30)] + [(200 + i, prose(999, 40), "en", "a", 0) for i in range(20)] + [(300, None, None, None, None), (301, "few words", "en", "b", 1)]
    docs = spark.createDataFrame(rows, DOCS)
    kept = {r["_doc"].doc_id for r in quality.judged(docs).where("_kept").collect()}
    assert kept == set(range(100, 130)) | set(range(200, 220))
    through = quality.keep_quality(docs.withColumn("host", F.lit("x")))
    assert {r.doc_id for r in through.collect()} == kept and through.columns[-1] == "host"


# URLs.
def slow_verdict(url):
    if url is None or "://" not in url:
        return "", "", None, None
    rest = url.split("://", 1)[1]
    host = rest
    for c in "/?#":
        host = host.split(c, 1)[0]
    path = rest[len(host) :].split("?", 1)[0].split("#", 1)[0]
    host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host)
    fits = [r for r in url_rules.RULES if (host == r[0] or host.endswith("." + r[0])) and path.startswith(r[1])]
    best = max(fits, key=lambda r: len(r[0] + r[1]), default=None)
    return host, path, best and best[0] + best[1], best and best[2]


def test_url_rules(spark):
    urls = [None, "", "no scheme", "http://A.Example.ORG/es/1", "http://example.org/en/12?x#y", "https://notexample.org/es/", "http://x.com/fr/1", "http://x.com/de/", "http://com", "http://x.net/a://b/c", "http://é.org?q", "ftp://h.com/de/?a=b&c", "http://h/" + "p/" * 5000]
    pages = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string").withColumn("host", F.lit(1)).withColumn("tokens", F.lit(2))
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_rules.judge(pages.select("page_id", "url"), []).collect()}
    for i, u in enumerate(urls):
        host, path, rule, verdict = slow_verdict(u)
        assert got[i] == (host, path, rule, verdict or "allow"), u


def test_mined_rules(spark):
    urls = [(f"http://bad.casino.net/en/{i}", True) for i in range(30)] + [(f"http://good.site.net/en/{i}", i % 9 == 0) for i in range(60)] + [(f"http://good.site.net/promo/{i}?ref=x", True) for i in range(20)]
    df = spark.createDataFrame(urls, "url string, blocked boolean")
    u = F.col("url")
    labelled = df.select(url_rules.tokens_of(u, url_rules.host_of(u), url_rules.path_of(u)).alias("tokens"), "blocked")
    rules = url_rules.mine(labelled, min_pages=5)
    rows = [(set(r.tokens), r.blocked) for r in labelled.collect()]
    for items, confidence in rules:
        inside = [b for t, b in rows if set(items) <= t]
        assert sum(inside) >= 5 and confidence == pytest.approx(sum(inside) / len(inside)) and confidence >= 0.5
    assert not any(set(a) < set(b) and ca >= cb for a, ca in rules for b, cb in rules)
    pages = spark.createDataFrame([(1, "http://www.casino.net/en/7"), (2, "http://good.site.net/en/7"), (3, "http://good.site.net/promo/7?ref=x"), (4, None)], "page_id long, url string")
    got = {r.page_id: (r.verdict, r.mined_rule) for r in url_rules.judge(pages, rules).collect()}
    for i, url in ((1, "http://www.casino.net/en/7"), (2, "http://good.site.net/en/7"), (3, "http://good.site.net/promo/7?ref=x")):
        tokens = set(spark.createDataFrame([(url,)], "url string").select(url_rules.tokens_of(u, url_rules.host_of(u), url_rules.path_of(u))).first()[0])
        assert got[i][0] == ("block" if any(set(r) <= tokens for r, _ in rules) else "allow")
    assert got[3][0] == "block" and got[4] == ("allow", None)
    assert url_rules.mine(labelled.limit(0)) == []


def slow_mine(rows: list[tuple[set, bool]], min_pages: int, min_confidence: float) -> dict[tuple, float]:
    """Every block rule by trying all combinations of tokens, without pruning."""
    met = defaultdict(lambda: [0, 0])
    for tokens, blocked in rows:
        for n in range(1, len(tokens) + 1):
            for combination in itertools.combinations(sorted(tokens), n):
                met[combination][0] += 1
                met[combination][1] += blocked
    return {c: bad / n for c, (n, bad) in met.items() if bad >= min_pages and bad >= min_confidence * n}


def test_mining_finds_every_rule(spark):
    """Against all combinations: no qualifying rule is missed but those that a shorter, no less sure rule covers."""
    rng = random.Random(5)
    urls = []
    for i in range(300):
        bad = rng.random() < 0.3
        words = [w for w in ("win", "cash", "free", "news") if rng.random() < (0.5 if bad else 0.2)]
        urls.append((f"http://{rng.choice('ab')}.net/{'/'.join(words)}" + ("?ref=x" if rng.random() < (0.6 if bad else 0.1) else ""), bad))
    u = F.col("url")
    labelled = spark.createDataFrame(urls, "url string, blocked boolean").select(url_rules.tokens_of(u, url_rules.host_of(u), url_rules.path_of(u)).alias("tokens"), "blocked")
    every = slow_mine([(set(r.tokens), r.blocked) for r in labelled.collect()], 10, 0.5)
    want = {c: p for c, p in every.items() if not any(set(d) < set(c) and q >= p for d, q in every.items())}
    got = dict(url_rules.mine(labelled))
    assert len(got) > 5 and got.keys() == want.keys() and all(got[c] == pytest.approx(want[c]) for c in want)


def test_rules_of_long_urls(spark):
    """Query keys behind many path words are mined, and confidence counts the urls that fire."""
    slug = lambda i: "/".join(f"w{i}x{k}" for k in range(12))
    urls = [(f"http://site.net/{slug(i)}?ref=x", True) for i in range(20)] + [(f"http://site.net/{slug(100 + i)}", False) for i in range(40)]
    urls += [(f"http://site.net/p?ref=x&n{i}=1", False) for i in range(5)]
    u = F.col("url")
    labelled = spark.createDataFrame(urls, "url string, blocked boolean").select(url_rules.tokens_of(u, url_rules.host_of(u), url_rules.path_of(u)).alias("tokens"), "blocked")
    assert dict(url_rules.mine(labelled, min_pages=5)) == {("key=ref",): 0.8}


# Bottom-k.
def shingles(text: str) -> set:
    w = text.encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def test_next_pairs(spark):
    texts = [t or "" for t in EDGES]
    got = {r.doc_id: r for r in bottomk.next_pairs(table(spark, EDGES, extra=True)).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        n = texts[(i + 1) % len(texts)]
        q = len(t) // 4
        edited = t[: len(t) - q] + n[:q]
        assert got[i].n_chars == len(t) and got[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest(), i
        for value, other in ((got[i].near_edited, edited), (got[i].near_next, n)):
            a, b = shingles(t), shingles(other)
            assert value == pytest.approx(len(a & b) / len(a | b) if a | b else 1.0, abs=0.16)
    assert got[5].fingerprint == got[6].fingerprint and got[5].near_next == 1.0
    many = {r.doc_id: r.edited_sha256 for r in bottomk.next_pairs(table(spark, [f"{i} " * 8 for i in range(997)])).collect()}
    assert all(many[i] == hashlib.sha256(((f"{i} " * 8)[: len(f"{i} " * 8) - len(f"{i} " * 8) // 4] + (f"{(i + 1) % 997} " * 8)[: len(f"{i} " * 8) // 4]).encode()).hexdigest() for i in range(997))
    odd = spark.createDataFrame([(None, "abcd"), (2, "abcd"), (2, "abcd"), (None, None)], "doc_id long, text string")
    assert bottomk.next_pairs(odd).count() == 4
    assert bottomk.next_pairs(table(spark, [])).count() == 0


def test_sketches():
    s = bottomk.Sketcher()
    a, b = prose(1, 2000), prose(1, 1000) + " " + prose(2, 1000)
    sa, sb = s.sketch(a), s.sketch(b)
    A, B = shingles(a), shingles(b)
    assert bottomk.resemblance(sa, sb) == pytest.approx(len(A & B) / len(A | B), abs=0.15)
    assert bottomk.containment(sa, sb) == pytest.approx(len(A & B) / len(A), abs=0.2)
    assert bottomk.distinct_shingles(sa) == pytest.approx(len(A), rel=0.3)
    halves = [s.sketch(prose(1, 1000)), s.sketch(" ".join(prose(1, 2000).split()[996:]))]
    assert np.array_equal(bottomk.merge(halves), bottomk.merge([sa]))
    assert bottomk.from_text(bottomk.to_text(sa)).tolist() == sa.tolist()


def test_merged_fingerprints(spark):
    docs = table(spark, [prose(i % 3, 100 + i) for i in range(12)])
    prints = bottomk.fingerprint_documents(docs).withColumn("g", F.col("doc_id") % 2)
    merged = {r.g: r.fingerprint for r in bottomk.merge_by(prints, "g").collect()}
    s = bottomk.Sketcher()
    for g in (0, 1):
        want = bottomk.merge([s.sketch(prose(i % 3, 100 + i)) for i in range(12) if i % 2 == g])
        assert merged[g] == bottomk.to_text(want)


# WARC.
def test_warc_round_trip(spark):
    big, other = "<p>" + "x\r\n\r\nWARC/1.1\r\n" * 100, "y" * 1000
    rows = [(1, "http://a/1", big), (2, "http://a/2 b", big), (3, None, "small"), (4, "http://a/4", "small"), (5, "u", other), (6, "u", None), (7, "u", big), (None, "u", big), (8, "u", ""), (9, "u", "é" * 400 + "\x00" * 300)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("_n", F.lit(1))
    path = warc.fresh_path(spark, "warc-test")
    archives = warc.write_archives(warc.resolve(pages.repartition(3)), path)
    assert archives.agg(F.sum("records")).first()[0] == len(rows)
    got = warc.resolve_revisits(warc.read_headers(archives, path)).collect()
    assert len(got) == len(rows) and all(r.intact for r in got)
    by = {r.page_id: r for r in got}
    for i, _, html in rows:
        payload = (html or "").encode()
        assert (by[i].payload_bytes, by[i].payload_digest) == (len(payload), hashlib.sha1(payload).hexdigest())
    assert {i: (by[i].record_type, by[i].refers_to) for i in by if html_of(rows, i) == big} == {1: ("revisit", 7), 2: ("revisit", 7), 7: ("response", None), None: ("revisit", 7)}
    assert all(by[i].record_type == "response" for i in (3, 4, 5, 6, 8, 9))
    empty = warc.write_archives(warc.resolve(pages.limit(0)), warc.fresh_path(spark, "warc-none"))
    assert empty.count() == 0 and warc.read_headers(empty, path).count() == 0


def html_of(rows, i):
    return next(h for j, _, h in rows if j == i)


def test_warc_blocks_come_back():
    import gzip

    members = [warc.build_record(1, "u", b"a\r\n\r\nb", "d", None), warc.build_record(2, "u", b"", "d", 1)]
    records = list(warc.read_records(io.BytesIO(b"".join(map(gzip.compress, members)))))
    assert [b for _, b in records] == [b"a\r\n\r\nb", b""] and records[1][0]["warc-refers-to"] == records[0][0]["warc-record-id"]
    with pytest.raises(ValueError):
        list(warc.read_records(io.BytesIO(gzip.compress(b"junk\r\n"))))


# Pieces.
def model_path() -> str:
    return _tokenizer_assets.path(piece_encoding.MODEL)


def best_score(pieces, word):
    """The largest sum of piece scores over all cuts of a word, by recursion."""
    if not word:
        return 0.0
    cuts = [pieces.score[pieces.id[word[:n]]] + best_score(pieces, word[n:]) for n in range(1, len(word) + 1) if word[:n] in pieces.id]
    if word[0] not in pieces.id:
        cuts.append(min(pieces.score.values()) - 10.0 + best_score(pieces, word[1:]))
    return max(cuts)


def ids_of(codec, text):
    return list(memoryview(next(codec.encode_batch([text]))).cast("I"))


def test_pieces_equal_the_library():
    library, codec = sentencepiece.SentencePieceProcessor(model_file=model_path()), piece_encoding.PieceCodec()
    rng, alphabet = random.Random(5), ["a", " ", "  ", "\n", "é", "漢", "the", "ing", "tion", "▁", "1", "!", "\t", "b c", "\U0001f642", "ſ", "er", "s"]
    texts = [t or "" for t in EDGES if not t or len(t) < 40_000] + ["".join(rng.choice(alphabet) for _ in range(rng.randrange(14))) for _ in range(1500)]
    for text, packed in zip(texts, codec.encode_batch(texts), strict=True):
        ids = list(memoryview(packed).cast("I"))
        assert ids == library.encode(text), text
        assert codec.decode(ids) == text.replace("▁", " ")


def test_unigram_viterbi_is_best(tmp_path):
    from sentencepiece import sentencepiece_model_pb2 as pb

    proto = pb.ModelProto()
    proto.ParseFromString(open(model_path(), "rb").read())
    proto.trainer_spec.model_type = pb.TrainerSpec.UNIGRAM
    for i, p in enumerate(proto.pieces):
        p.score = -math.log(2 + i) if p.type == 1 else p.score
    (tmp_path / "u.model").write_bytes(proto.SerializeToString())
    library, codec = sentencepiece.SentencePieceProcessor(model_file=str(tmp_path / "u.model")), piece_encoding.PieceCodec(str(tmp_path / "u.model"), unigram=True)
    for text in ["international standardisation", "the thermometers", "aaaaaaab", "onhalyti thinting"]:
        score = lambda ids: sum(codec.pieces.score[i] for i in ids)
        assert score(ids_of(codec, text)) == pytest.approx(score(library.encode(text)), abs=1e-3)


def test_prefixes_share_states():
    codec = piece_encoding.PieceCodec()
    words = sorted({"▁inter", "▁international", "▁internal", "▁int", "▁zebra"})
    shared = {w: ids for w, ids, *_ in piece_encoding.encode_words(words, codec.states)}
    assert all(shared[w] == next(piece_encoding.encode_words([w], codec.states))[1] for w in words)
    viterbi = piece_encoding.ViterbiStates(codec.pieces)
    for states in (codec.states, viterbi):
        for word, ids, count, score in piece_encoding.encode_words([*words, "▁漢字", "▁xX\U0001f642yé"], states):
            assert score == pytest.approx(best_score(codec.pieces, word))
            if states is viterbi:
                assert count == len(ids)


def test_documents_round_trip(spark, edges):
    encoded = piece_encoding.encode_documents(edges)
    back = {r.doc_id: r.text for r in piece_encoding.decode_documents(encoded).collect()}
    assert back == {i: t or "" for i, t in enumerate(EDGES)}


# Toxicity.
def test_toxicity_on_held_out_rows(spark, sf):
    docs, labels = spark.read.parquet("/root/testdata/sf0.1/documents.parquet"), spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    half = labels.where(F.xxhash64("doc_id") % 2 == 0)
    model = toxicity.train(docs, half)
    assert model.thresholds == sorted(model.thresholds)
    held = toxicity.score(docs, model).join(labels.where(F.xxhash64("doc_id") % 2 != 0).withColumnRenamed("toxic", "truth"), "doc_id").collect()
    hit = Counter((r.truth, r.toxic) for r in held)
    assert hit[1, True] / (hit[1, True] + hit[1, False]) > 0.9 and hit[0, False] / (hit[0, False] + hit[0, True]) > 0.99
    assert all(0 <= r.expected_severity <= 3 for r in held)


def test_toxicity_gradient():
    rng = np.random.default_rng(0)
    rows = [np.flatnonzero(rng.random(6) < 0.4) for _ in range(400)]
    weight = np.array([3, 2, 0, 0, -2, 0.0])
    eta = np.array([weight[r].sum() for r in rows]) + rng.logistic(size=400)
    grades = np.searchsorted([1.0, 2.5, 4.0], eta)
    w, cuts = toxicity.fit_ordinal(rows, grades, 6, l2=0)
    assert np.all(np.diff(cuts) > 0) and np.corrcoef(w, weight)[0, 1] > 0.95

    def loss(w, cuts):
        e = np.array([w[r].sum() for r in rows])
        p = np.diff(np.concatenate([np.zeros((400, 1)), 1 / (1 + np.exp(-(cuts[None, :] - e[:, None]))), np.ones((400, 1))], axis=1), axis=1)
        return -np.log(p[np.arange(400), grades]).mean()

    best = loss(w, cuts)
    for i in range(6):
        for d in (-0.05, 0.05):
            assert loss(w + d * np.eye(6)[i], cuts) >= best - 1e-4


def test_toxicity_edges(spark, edges):
    labels = spark.createDataFrame([(3, 1, 0), (4, 0, 0), (4, 0, 0), (None, 1, 1), (5, 1, None)], "doc_id long, quality int, toxic int")
    model = toxicity.train(edges, labels)
    assert toxicity.score(edges, model).where("toxic").count() == 0
    assert toxicity.drop_toxic(edges, model).count() == edges.count()
    assert toxicity.score(edges.limit(0), model).count() == 0


# Packing.
def test_packing(spark):
    texts = [*EDGES, "a <|endoftext|> b", "trailing ", "two  blanks \n x"]
    rows = packing.pack_documents(table(spark, texts, extra=True), with_ids=True).collect()
    tokenizer = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    by, room = defaultdict(list), defaultdict(list)
    for r in rows:
        by[r.doc_id].append(r)
        room[r.sequence_id].append((r.offset, r.length))
    for i, t in enumerate(texts):
        ids = tokenizer.encode(t or "", add_special_tokens=False).ids + [2]
        own = sorted(by[i], key=lambda r: r.piece)
        assert [r.piece for r in own] == list(range(len(own)))
        assert [x for r in own for x in np.frombuffer(r.ids, "<u4").tolist()] == ids
        assert all(r.ids_crc32 == zlib.crc32(r.ids) and r.length == len(r.ids) // 4 for r in own)
        assert all(r.length == 1024 for r in own[1:]) and (len(ids) > 1024 or len(own) == 1)
    for parts in room.values():
        end = 0
        for offset, length in sorted(parts):
            assert offset == end
            end += length
        assert end <= 1024
    joined = packing.sequences(spark.createDataFrame(rows))
    assert all(len(r.ids) == 4 * r.length for r in joined.collect())
    assert packing.pack_documents(table(spark, [])).count() == 0


def slow_best_fit(lengths, capacity, most):
    bins, made, out = {}, 0, []
    for n in lengths:
        fits = [free for free in bins.values() if free >= n]
        if fits:
            chosen = max(b for b, free in bins.items() if free == min(fits))
            out.append(min(fits))
            bins[chosen] -= n
        else:
            if len(bins) >= most:
                tight = min(bins.values())
                del bins[max(b for b, free in bins.items() if free == tight)]
            chosen, made = made, made + 1
            out.append(capacity)
            bins[chosen] = capacity - n
        if not bins[chosen]:
            del bins[chosen]
    return out, made


@pytest.mark.parametrize("most", [1, 3, 50, 10_000])
def test_best_fit_equals_a_slow_search(most):
    rng = random.Random(most)
    lengths = [rng.randint(1, 100) for _ in range(800)]
    bins = packing.OpenBins(100, most)
    got = [100 - bins.place(n)[1] for n in lengths]
    want, made = slow_best_fit(lengths, 100, most)
    assert got == want and bins.made == made and bins.open <= most


# Sharding.
def test_sharding(spark):
    texts = [*EDGES, *[prose(i, 20 + i) for i in range(60)], *[prose(5, 25)] * 9]
    rows = sharding.shard_documents(table(spark, texts, extra=True), 5).collect()
    assert len(rows) == len(texts)
    groups, loads = defaultdict(set), defaultdict(int)
    for r in rows:
        text = (texts[r.doc_id] or "").encode()
        assert r["size"] == len(text) + 1 and r.text_crc32 == zlib.crc32(text)
        groups[text].add(r.shard)
        loads[r.shard] += r["size"]
    assert all(len(s) == 1 for s in groups.values())
    for shard in loads:
        slots = sorted(r.slot for r in rows if r.shard == shard)
        assert slots == list(range(len(slots)))
    totals = Counter()
    for r in rows:
        totals[(texts[r.doc_id] or "")] += r["size"]
    heap = [0] * 5
    for size in sorted(totals.values(), reverse=True):
        heap[heap.index(min(heap))] += size
    assert sorted(loads.values()) == sorted(x for x in heap if x)
    assert sharding.shard_documents(table(spark, [])).count() == 0


def test_schedule_equals_one_at_a_time():
    rng = random.Random(0)
    for trial in range(60):
        classes = [(s, rng.choice([1, 3, 90, 900])) for s in sorted({rng.randint(1, 80) for _ in range(9)}, reverse=True)]
        classes = [(50_000, 1), *classes] if trial % 2 else classes
        loads = [0] * 16
        for size, count in classes:
            for _ in range(count):
                loads[loads.index(min(loads))] += size
        got = Counter()
        seen = Counter()
        for size, shard, first, past in sharding.schedule(classes, 16):
            got[shard] += size * (past - first)
            seen[size] += past - first
        assert sorted(loads) == sorted([*got.values(), *[0] * (16 - len(got))]) and seen == dict(classes)


def test_long_runs_of_blanks_equal_the_library():
    library, codec = sentencepiece.SentencePieceProcessor(model_file=model_path()), piece_encoding.PieceCodec()
    for text in (" " * 40_000, "a" + " " * 33_333 + "b", "x" * 20_000):
        assert ids_of(codec, text) == library.encode(text)


def test_bytes_that_are_not_text(spark):
    """A string column may hold any bytes; what is not UTF-8 reads as U+FFFD, and no operator fails."""
    docs = spark.sql("SELECT id AS doc_id, cast(x AS string) AS text, 's' AS source, cast(0 AS long) AS n_chars FROM VALUES (1L, X'ff616263'), (2L, X'61c3'), (3L, X'') AS t(id, x)")
    assert bottomk.next_pairs(docs).count() == 3 and bottomk.fingerprint_documents(docs).count() == 3
    assert packing.pack_documents(docs).count() == 3 and piece_encoding.encode_documents(docs).count() == 3
    model = toxicity.OrdinalModel({"abc": 9.0}, [1.0, 2.0, 3.0])
    assert toxicity.score(docs, model).count() == 3 and toxicity.drop_toxic(docs, model).count() == 3
    assert simhash.near_duplicate_classes(docs, near_copies=True).count() == 3


def test_unmeasured_tables_are_not_broadcast(spark):
    """Rows made from small files are many: none may pass through the driver, whatever Spark estimates."""
    fps = durable(spark.createDataFrame([(i * 2**20,) for i in range(200)], "fp long"), "few-files")
    assert "Broadcast" not in simhash.links(fps)._jdf.queryExecution().sparkPlan().toString()
    docs = spark.createDataFrame([(1, "a b c d"), (2, "e f g h")], "doc_id long, text string")
    assert "Broadcast" not in simhash.near_duplicate_classes(docs)._jdf.queryExecution().sparkPlan().toString()
    assert "Broadcast" not in simhash.keep_one_per_class(docs)._jdf.queryExecution().sparkPlan().toString()


def test_many_candidates_are_not_broadcast(spark, monkeypatch):
    """Above the limit of counted rows no table of the near-copy stage passes through the driver, and the result is the same."""
    words = [f"w{i}" for i in range(60)]
    rows = [(i, " ".join([*words[:-1], f"end{i}"])) for i in range(3)] + [(9, "e f g h")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    plans = []

    def recorded(df, name="table"):
        plans.append(df._jdf.queryExecution().sparkPlan().toString())
        return durable(df, name)

    monkeypatch.setattr(simhash, "durable", recorded)
    monkeypatch.setattr(simhash, "BROADCAST_ROWS", 2, raising=False)
    assert sorted(r.doc_id for r in simhash.keep_one_per_class(docs).collect()) == [0, 9]
    assert len(plans) > 10 and not any("Broadcast" in p for p in plans)
