"""URL filters: explicit host and path rules, then association rules mined from labels.

An explicit rule fits its host and every subdomain when the url's path starts with
the rule's path; the longest fitting rule decides.  Other urls are judged by rules
that Spark's FP-growth mines from labelled urls: combinations of url tokens (host
and its suffixes, path words, query keys, scheme) that imply a block label.  Rules
below the support or confidence bounds go, and so does a rule that a shorter rule
covers with no less confidence.  Urls are mined with all their tokens; those below
the support bound are dropped first, which changes no frequent combination.  At
support share s and m frequent tokens a url there are at most 2^m / s rules; they travel to the tasks as an inverted index from token to
rules, and a url fires a rule when as many of its tokens name the rule as it has.

Defined results: a null url, or one without ``://``, has an empty host and path,
no tokens and the verdict allow; repeated rows and null ids are rows of their
own; without labels no rule is mined; an empty table gives an empty result; other
columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator

import pyarrow as pa
from pyspark.ml.fpm import FPGrowth
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import durable
from .batches import map_texts
from .tables import table

#: (host, path, verdict) of the explicit rules. Fixed values of the query's contract.
RULES = [
    ("org", "/", "allow"),
    ("example.org", "/es/", "block"),
    ("example.org", "/en/1", "block"),
    ("com", "/fr/", "allow"),
    ("com", "/de/", "block"),
]
MIN_SUPPORT, MIN_PAGES, MIN_CONFIDENCE = 0.001, 10, 0.5
BLOCK = "=block"
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(url, "://([^/?#]*)([^?#]*)", 1), _UPPER, _LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, "://([^/?#]*)([^?#]*)", 2), F.lit(""))


def explicit(host: Column, path: Column, rules: list[tuple[str, str, str]] = RULES) -> tuple[Column, Column]:
    """The text and the verdict of the longest fitting rule, or nulls."""
    name = verdict = F.lit(None).cast("string")
    for rule_host, rule_path, decision in sorted(rules, key=lambda r: len(r[0] + r[1])):
        fits = ((host == rule_host) | F.endswith(host, F.lit("." + rule_host))) & F.startswith(path, F.lit(rule_path))
        name, verdict = F.when(fits, F.lit(rule_host + rule_path)).otherwise(name), F.when(fits, F.lit(decision)).otherwise(verdict)
    return name, verdict


def tokens_of(url: Column, host: Column, path: Column) -> Column:
    """Distinct tokens of a url; numbers are left out."""
    words = F.filter(F.split(path, "[/._-]+"), lambda x: (x != "") & ~x.rlike("^[0-9]+$"))
    keys = F.regexp_extract_all(F.regexp_extract(url, r"\?([^#]*)", 1), F.lit(r"(?:^|&)([^=&]+)"), F.lit(1))
    tagged = [
        F.array(F.concat(F.lit("host="), host)),
        F.array(F.concat(F.lit("site="), F.regexp_extract(host, r"([^.]*)\.[^.]*\.?$", 1))),
        F.array(F.concat(F.lit("top="), F.regexp_extract(host, r"([^.]*)\.?$", 1))),
        F.array(F.concat(F.lit("scheme="), F.regexp_extract(url, "^([^:]*)://", 1))),
        F.transform(words, lambda x: F.concat(F.lit("path="), x)),
        F.transform(keys, lambda x: F.concat(F.lit("key="), x)),
    ]
    return F.when(host != "", F.array_distinct(F.concat(*tagged))).otherwise(F.array().cast("array<string>"))


def mine(labelled: DataFrame, min_support: float = MIN_SUPPORT, min_confidence: float = MIN_CONFIDENCE, min_pages: int = MIN_PAGES) -> list[tuple[tuple[str, ...], float]]:
    """Block rules (tokens, confidence) from ``tokens`` and the boolean ``blocked``.

    A rule's tokens and the block label must meet in ``min_support`` of the labelled
    urls and in ``min_pages`` of them.
    """
    tokens = F.col("tokens")
    whole = durable(labelled.select(F.when(F.col("blocked"), F.concat(tokens, F.array(F.lit(BLOCK)))).otherwise(tokens).alias("items")), "whole-baskets")
    n = whole.count()
    if n < min_pages:
        return []
    # One less than the bound asks: pruning must not drop what FP-growth, which draws the line, would keep.
    least = math.ceil(max(min_support * n, min_pages)) - 1
    often = whole.select(F.explode("items").alias("item")).groupBy("item").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)
    frequent = {r["item"] for r in often.select("item").collect()}
    baskets = durable(whole.select(F.array_intersect("items", F.lit(sorted(frequent)).cast("array<string>")).alias("items")), "baskets")
    found = FPGrowth(itemsCol="items", minSupport=max(min_support, min_pages / n), minConfidence=min_confidence).fit(baskets).associationRules
    rules = found.where(F.col("consequent") == F.array(F.lit(BLOCK))).select("antecedent", "confidence").collect()
    return prune([(tuple(sorted(r["antecedent"])), float(r["confidence"])) for r in rules])


def prune(rules: list[tuple[tuple[str, ...], float]]) -> list[tuple[tuple[str, ...], float]]:
    """Drop rules that a kept rule over some of their tokens covers with no less confidence."""
    kept: list[tuple[tuple[str, ...], float]] = []
    by_token: dict[str, list[int]] = defaultdict(list)
    for items, confidence in sorted(rules, key=lambda r: (len(r[0]), r[0])):
        hits = Counter(i for x in items for i in by_token[x])
        if any(n == len(kept[i][0]) and kept[i][1] >= confidence for i, n in hits.items()):
            continue
        for x in items:
            by_token[x].append(len(kept))
        kept.append((items, confidence))
    return kept


def fire(urls: DataFrame, rules: list[tuple[tuple[str, ...], float]]) -> DataFrame:
    """``urls`` (with ``tokens`` last) with ``mined_rule``, the surest fired rule, in its place."""
    index: dict[str, list[int]] = defaultdict(list)
    for i, (items, _) in enumerate(rules):
        for x in items:
            index[x].append(i)
    index = dict(index)
    kept = [f.name for f in urls.schema.fields if f.name != "tokens"]

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            fired = []
            for tokens in part.column(part.schema.get_field_index("tokens")).to_pylist():
                hits = Counter(i for t in tokens or () for i in index.get(t, ()))
                full = [i for i, n in hits.items() if n == len(rules[i][0])]
                best = max(full, key=lambda i: (rules[i][1], -i), default=None)
                fired.append(None if best is None else " & ".join(rules[best][0]))
            columns = [part.column(part.schema.get_field_index(c)) for c in kept]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(fired, pa.string())], [*kept, "mined_rule"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in urls.schema.fields if f.name != "tokens")
    return map_texts(urls, batches, schema + ", mined_rule string")


def labelled_urls(pages: DataFrame, labels: DataFrame, url_col: str = "url") -> DataFrame:
    """``tokens`` and ``blocked`` of pages whose path names a labelled document.

    A document of low quality or a toxic one makes the page that shows it a bad one.
    """
    url, host, path = F.col(url_col), host_of(F.col(url_col)), path_of(F.col(url_col))
    number = F.expr("try_cast(_number AS long)")
    shown = pages.select(tokens_of(url, host, path).alias("tokens"), F.regexp_extract(path, "/([0-9]+)", 1).alias("_number")).select("tokens", number.alias("doc_id"))
    bad = F.coalesce(F.col("quality") == 0, F.lit(False)) | F.coalesce(F.col("toxic") == 1, F.lit(False))
    verdicts = labels.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.max(bad).alias("blocked"))
    return shown.join(verdicts, "doc_id").select("tokens", "blocked")


def judge(pages: DataFrame, mined: list[tuple[tuple[str, ...], float]], rules: list[tuple[str, str, str]] = RULES, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """``id_col``, ``host``, ``path``, ``rule``, ``mined_rule`` and ``verdict`` of every url."""
    url = F.col(url_col)
    parts = pages.select(F.col(id_col), url.alias("_url"), host_of(url).alias("host"), path_of(url).alias("path"))
    name, verdict = explicit(F.col("host"), F.col("path"), rules)
    ruled = parts.select(id_col, "host", "path", name.alias("rule"), verdict.alias("_verdict"), tokens_of(F.col("_url"), F.col("host"), F.col("path")).alias("tokens"))
    method = F.when(F.col("mined_rule").isNotNull(), F.lit("block")).otherwise(F.lit("allow"))
    return fire(ruled, mined).select(id_col, "host", "path", "rule", F.coalesce("_verdict", method).alias("verdict"), "mined_rule")


def op3_mined_url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    return judge(pages, mine(labelled_urls(pages, table(spark, sf_dir, "labels"))))


def url_explicit_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of the judgement that SQL can say: host, path and the explicit rule with its verdict."""
    url = F.col("url")
    parts = table(spark, sf_dir, "pages").select("page_id", host_of(url).alias("host"), path_of(url).alias("path"))
    name, verdict = explicit(F.col("host"), F.col("path"))
    return parts.select("page_id", "host", "path", name.alias("rule"), verdict.alias("explicit_verdict"))


def _explicit_sql(column: int) -> str:
    longest_first = sorted(RULES, key=lambda r: -len(r[0] + r[1]))
    value = lambda r: r[0] + r[1] if column == 0 else r[2]
    cases = [f"WHEN (host = '{r[0]}' OR ends_with(host, '.{r[0]}')) AND starts_with(path, '{r[1]}') THEN '{value(r)}'" for r in longest_first]
    return f"CASE {' '.join(cases)} END"


EXPLICIT_SQL = f"""
WITH p AS (SELECT page_id, coalesce(translate(regexp_extract(url, '://([^/?#]*)([^?#]*)', 1), '{_UPPER}', '{_LOWER}'), '') AS host,
           coalesce(regexp_extract(url, '://([^/?#]*)([^?#]*)', 2), '') AS path FROM pages)
SELECT *, {_explicit_sql(0)} AS rule, {_explicit_sql(1)} AS explicit_verdict FROM p
"""

QUERIES = {"op3_mined_url_rules": op3_mined_url_rules, "url_explicit_rules": url_explicit_rules}
ORACLES: dict[str, str] = {"url_explicit_rules": EXPLICIT_SQL}
