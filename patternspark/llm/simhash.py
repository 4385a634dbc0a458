"""SimHash near-duplicate classes through deletion-variant signatures.

A document's 64-bit fingerprint is the bitwise majority of the XXH64 hashes of
its word shingles.  Two fingerprints are linked when they differ in at most two
bits.  The signature is cut into two halves, fewer than the three that exact
block matching would need: two differing bits leave one half with at most one of
them.  Every half is indexed with one position left out (64 variants in all), so
linked fingerprints meet in an equality join on a variant and are then verified.

A variant that more than ``BUCKET`` fingerprints share is not paired up.  Its
members are linked exactly by another equality: two fingerprints differ in at
most two bits if and only if the sets "the fingerprint and its 64 one-bit
neighbours" meet.  All members of such a meeting point are linked to each other,
so joining each to the smallest loses no link; there are at most 65 of them, and
a fingerprint makes 65 rows however large its group is.

Classes are connected components, found by alternating star contractions whose
tables go to the shared folder each round.

``keep_one_per_class`` also links texts whose sets of five-word shingles have a
Jaccard similarity of 0.8 or more, however many bits their fingerprints differ in.
Candidates share a band: eight of the minima of 256 permutations of the shingle
hashes, 32 bands in all, so a pair at exactly 0.8 is missed with probability
(1 - 0.8^8)^32 = 0.003 and one at 0.85 with 0.00002.  Two exact bounds and the
minima's bits then spare most false candidates: shingles that no other candidate
has are common to no pair, so a text with more than a fifth of them is near none.
Every pair left is verified on its full shingle sets.  A band's texts are first
compared with the one that shares most bands with others, mostly the text that
the copies were made from; then each pair of the band that still lies in two
classes is compared, so a large group of near copies makes few pairs and no
candidate that could join two classes is left out.

Defined results: a text without words (empty, null or blank) has fingerprint 0
and is linked like any other; a text with fewer words than a shingle is one
shingle.  Exact copies and repeated rows share a fingerprint and so a class.  A
null id belongs to its class but never names it.  Empty tables give empty
results; other columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.step import BROADCAST_ROWS, merged
from ..storage import discard, durable
from .batches import map_texts
from .shingles import shingle_hashes, word_hashes
from .tables import table

BITS, HALF, MAX_BITS = 64, 32, 2
SEED = 42
#: Above so many fingerprints a variant's members are linked by common neighbours.
BUCKET = 16
#: Shingles whose bits are counted at once; 255 rows of bytes sum without overflow.
BLOCK = 255 * 256
#: Shingle words and least Jaccard similarity, in per cent, of near copies.
NEAR_WORDS, NEAR_PERCENT = 5, 80
BANDS, BAND_ROWS = 32, 8
#: A near copy has at most so many of the 256 minima's bits different, but for one pair at 0.8 in ten million.
MAX_UNLIKE = 51
#: Pairs of one text that are joined to the same copy of it.
PIECE = 64
_FACTORS = np.random.default_rng(SEED).integers(0, 2**64, BANDS * BAND_ROWS, np.uint64) | np.uint64(1)


def fingerprint(raw: bytes | None, words: int = 3) -> int:
    """Unsigned SimHash of UTF-8 text over shingles of ``words`` words, A-Z lower-cased."""
    tokens = (raw or b"").lower().split()
    if not tokens:
        return 0
    if len(tokens) <= words:
        return xxhash.xxh64_intdigest(b" ".join(tokens), SEED)
    digest, shingles = xxhash.xxh64_digest, zip(*(tokens[i:] for i in range(words)), strict=False)
    hashes = b"".join([digest(b" ".join(s), SEED) for s in shingles])
    n, ones = len(hashes) // 8, np.zeros(BITS, np.int64)
    for start in range(0, n, BLOCK):
        bits = np.unpackbits(np.frombuffer(hashes[start * 8 : (start + BLOCK) * 8], np.uint8)).reshape(-1, BITS)
        bits = np.concatenate([bits, np.zeros((-len(bits) % 255, BITS), np.uint8)])
        ones += bits.reshape(-1, 255, BITS).sum(axis=1, dtype=np.uint8).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > n).tobytes(), "big")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3) -> DataFrame:
    """Columns ``id_col`` and ``fp``, the fingerprint as a signed long."""
    kind = docs.schema[id_col].dataType.simpleString()

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in parts:
            fps = np.fromiter((fingerprint(x.as_py(), words) for x in part.column(1)), np.uint64, part.num_rows)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array(fps.view(np.int64))], ["id", "fp"])

    raw = docs.select(F.col(id_col).alias("id"), F.col(text_col).cast("binary").alias("raw"))
    return map_texts(raw, batches, f"id {kind}, fp long").withColumnRenamed("id", id_col)


def variants(fps: DataFrame) -> DataFrame:
    """The 64 one-wildcard variants of the halves of every ``fp``: ``key`` and ``fp``."""
    slot, half = F.col("slot"), F.expr("shiftrightunsigned(fp, slot div 32 * 32) & 4294967295")
    rest = half.bitwiseAND(F.expr("~(1L << (slot % 32))"))
    wide = fps.select("fp", F.explode(F.sequence(F.lit(0), F.lit(BITS - 1))).alias("slot"))
    return wide.select(F.expr("cast(slot as long) << 32").bitwiseOR(rest).alias("key"), "fp", slot)


def links(fps: DataFrame, bucket: int = BUCKET) -> DataFrame:
    """Pairs ``a`` < ``b`` that connect exactly the classes of the distinct ``fp``."""
    keyed = variants(fps).select("key", "fp")
    counts = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    members = merged(keyed).join(counts, "key")
    # A pair shares up to 32 variants of a half: it is taken where the wildcard is the differing
    # bit, or bit 0 if the half is equal, and in the second half only if the first did not do.
    taken = """
        b > a AND bit_count(a ^ b) <= 2 AND
        CASE WHEN key >> 37 = 0
             THEN ((a ^ b) & 4294967295) = (1L << cast(key >> 32 as int)) OR (((a ^ b) & 4294967295) = 0 AND key >> 32 = 0)
             ELSE bit_count((a ^ b) & 4294967295) > 1 AND
                  (shiftrightunsigned(a ^ b, 32) = (1L << cast((key >> 32) % 32 as int))
                   OR (shiftrightunsigned(a ^ b, 32) = 0 AND (key >> 32) % 32 = 0))
        END"""
    small = members.where(F.col("n") <= bucket).groupBy("key").agg(F.collect_list("fp").alias("fs"))
    pairs = small.select(
        F.explode(F.expr(f"flatten(transform(fs, a -> transform(filter(fs, b -> {taken}), b -> struct(a, b))))")).alias("p")
    ).select("p.a", "p.b")
    crowded = members.where(F.col("n") > bucket).select("fp").distinct()
    around = F.concat(F.array("fp"), F.expr("transform(sequence(0, 63), i -> fp ^ (1L << i))"))
    meet = crowded.select("fp", F.explode(around).alias("at")).groupBy("at").agg(F.collect_list("fp").alias("fs"))
    stars = meet.where(F.size("fs") > 1).select(F.array_min("fs").alias("a"), F.explode("fs").alias("b")).where("a < b")
    return pairs.union(stars).distinct()


def minima(hashes: np.ndarray) -> np.ndarray:
    """The least value of the hashes under each permutation."""
    least = np.full(BANDS * BAND_ROWS, 2**64 - 1, np.uint64)
    for start in range(0, len(hashes), 1024):
        least = np.minimum(least, (hashes[start : start + 1024, None] * _FACTORS).min(axis=0))
    return least


def sketches(docs: DataFrame, id_col: str, text_col: str, words: int) -> DataFrame:
    """Columns ``id_col``, ``fp``, ``tid`` (a hash of the text), ``n`` shingles, ``bands`` and ``bits``.

    ``bands`` has a key for each band of minima and ``bits`` one bit of each minimum
    as four longs; a text without words has neither.
    """
    kind = docs.schema[id_col].dataType.simpleString()

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = word_hashes()
        for part in parts:
            fps, sizes, bands, bits = [], [], [], []
            for raw in part.column(2):
                text = raw.as_py()
                fps.append(fingerprint(text, words))
                own = shingle_hashes((text or b"").lower().split(), NEAR_WORDS, hashes)
                least = minima(own)
                keys = [xxhash.xxh64_intdigest(row.tobytes(), i) for i, row in enumerate(least.reshape(BANDS, BAND_ROWS))]
                sizes.append(len(own))
                bands.append(np.array(keys, np.uint64).view(np.int64).tolist() if len(own) else [])
                bits.append(np.packbits(((least >> np.uint64(20)) & np.uint64(1)).astype(np.uint8)).view(np.int64).tolist() if len(own) else [])
            columns = [part.column(0), pa.array(np.array(fps, np.uint64).view(np.int64)), part.column(1), pa.array(sizes, pa.int64())]
            columns += [pa.array(x, pa.list_(pa.int64())) for x in (bands, bits)]
            yield pa.RecordBatch.from_arrays(columns, ["id", "fp", "tid", "n", "bands", "bits"])

    raw = docs.select(F.col(id_col).alias("id"), F.xxhash64(text_col).alias("tid"), F.col(text_col).cast("binary").alias("raw"))
    return map_texts(raw, batches, f"id {kind}, fp long, tid long, n long, bands array<long>, bits array<long>").withColumnRenamed("id", id_col)


def lone_shingles(bodies: DataFrame) -> DataFrame:
    """Per ``tid`` the number ``lone`` of its shingles that no other text of ``bodies`` has."""

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = word_hashes()
        for part in parts:
            tids, found, held = [], [], 0
            for tid, raw in zip(part.column(0).to_pylist(), part.column(1), strict=True):
                own = shingle_hashes((raw.as_py() or b"").lower().split(), NEAR_WORDS, hashes)
                tids.append(np.full(len(own), tid, np.int64))
                found.append(own.view(np.int64))
                held += len(own)
                if held > 100_000:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(tids)), pa.array(np.concatenate(found))], ["tid", "h"])
                    tids, found, held = [], [], 0
            if held:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(tids)), pa.array(np.concatenate(found))], ["tid", "h"])

    seen = map_texts(bodies.select("tid", "raw"), batches, "tid long, h long")
    once = seen.groupBy("h").agg(F.count(F.lit(1)).alias("n"), F.min("tid").alias("tid")).where("n = 1")
    return once.groupBy("tid").agg(F.count(F.lit(1)).alias("lone"))


def verified(pairs: DataFrame, bodies: DataFrame) -> DataFrame:
    """The rows of ``pairs`` (``a``, ``b``, ``fa``, ``fb``) whose texts are near copies.

    ``bodies`` has ``tid`` and ``raw``.  A text in many pairs is joined as several
    copies, one for about ``PIECE`` of them, so that no task gets all its pairs.
    """
    pairs = durable(pairs, "candidates")
    wide = pairs
    for side in ("a", "b"):
        copies = F.expr(f"cast(ceil(count(*) / {PIECE}) as int)").alias("_copies")
        used = durable(pairs.groupBy(side).agg(copies), "texts-of-pairs")
        own = merged(bodies.select(F.col("tid").alias(side), F.col("raw").alias("r" + side))).join(used, side)
        own = own.select(side, "r" + side, F.explode(F.sequence(F.lit(0), F.col("_copies") - 1)).alias("_slot"))
        slot = F.pmod(F.xxhash64("a", "b"), F.coalesce("_copies", F.lit(1))).cast("int")
        wide = merged(merged(wide).join(used.where("_copies > 1"), side, "left").withColumn("_slot", slot).drop("_copies")).join(own, [side, "_slot"]).drop("_slot")

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = word_hashes()
        of = lambda raw: shingle_hashes((raw.as_py() or b"").lower().split(), NEAR_WORDS, hashes)
        for part in parts:
            near, known = [], (None, None)
            for b, ra, rb in zip(part.column(1).to_pylist(), part.column(4), part.column(5), strict=True):
                if known[0] != b:
                    known = (b, of(rb))
                x, y = of(ra), known[1]
                both = len(np.intersect1d(x, y, assume_unique=True))
                near.append(100 * both >= NEAR_PERCENT * (len(x) + len(y) - both))
            yield part.select(["a", "b", "fa", "fb"]).filter(pa.array(near, pa.bool_()))

    return map_texts(wide.select("a", "b", "fa", "fb", "ra", "rb"), batches, "a long, b long, fa long, fb long")


def near_copy_links(rows: DataFrame, docs: DataFrame, text_col: str) -> DataFrame:
    """Fingerprint pairs ``a``, ``b`` that connect all verified near copies, from the sketched ``rows``."""
    texts = durable(rows.where(F.size("bands") > 0).dropDuplicates(["tid"]).select("tid", "fp", "n", "bands", "bits"), "sketched-texts")
    keyed = texts.select("tid", F.explode("bands").alias("key"))
    shared = keyed.groupBy("key").agg(F.count(F.lit(1)).alias("met")).where("met > 1")
    members = durable(merged(keyed).join(shared, "key"), "band-members")
    own = durable(merged(members.groupBy("tid").agg(F.sum(F.col("met") - 1).alias("known"))).join(texts, "tid"), "candidate-sketches")
    # The text moves for candidates alone; their ids are broadcast only if their counted rows are few.
    ids = F.broadcast(own.select("tid")) if own.count() <= BROADCAST_ROWS else merged(own.select("tid"))
    bodies = docs.select(F.xxhash64(text_col).alias("tid"), F.col(text_col).cast("binary").alias("raw"))
    bodies = durable(bodies.join(ids, "tid", "left_semi").dropDuplicates(["tid"]), "candidate-texts")
    common = merged(own).join(lone_shingles(bodies), "tid", "left").withColumn("c", F.col("n") - F.coalesce("lone", F.lit(0)))
    alive = durable(common.where(f"100 * c >= {NEAR_PERCENT} * n").drop("lone"), "near-candidates")
    placed = merged(members.select("key", "tid")).join(alive, "tid")
    head = placed.groupBy("key").agg(F.max_by(F.struct("tid", "fp", "n", "c", "bits"), F.struct("known", "tid")).alias("y"))
    met = placed.select("key", F.struct("tid", "fp", "n", "c", "bits").alias("x"))
    met = merged(met).join(head, "key")
    stars = met.where("x.tid != y.tid").where(could_be_near()).select(*ends()).distinct()
    near = durable(verified(stars, bodies), "near-copies")
    root = components(near)
    rooted = durable(merged(placed).join(root.withColumnRenamed("node", "tid"), "tid", "left").withColumn("root", F.coalesce("root", "tid")), "rooted-members")
    heads = rooted.groupBy("key").agg(F.max_by("root", F.struct("known", "tid")).alias("head"), F.min("root").alias("low"), F.max("root").alias("high"))
    mixed = durable(merged(rooted).join(heads.where("low != high").select("key", "head"), "key"), "mixed-bands")
    side = mixed.select("key", "root", "head", F.struct("tid", "fp", "n", "c", "bits", "bands").alias("own"))
    left, right = side.where("root != head").withColumnRenamed("own", "x"), side.withColumnRenamed("own", "y")
    # A pair is taken in the first band that its texts share.
    apart = "l.key = r.key AND l.root != r.root AND (r.root = r.head OR x.tid < y.tid)"
    met = merged(left).alias("l").join(right.alias("r"), F.expr(f"{apart} AND {could_be_near()} AND array_intersect(x.bands, y.bands)[0] = l.key"))
    rest = met.select(*ends())
    return near.union(verified(rest, bodies)).select(F.col("fa").alias("a"), F.col("fb").alias("b")).where("a != b")


def could_be_near() -> str:
    """What near copies ``x`` and ``y`` must fulfil: enough common shingles at best, and like bits.

    No shingle is common but those that more than one candidate has (``c`` of ``n``).
    """
    unlike = " + ".join(f"bit_count(x.bits[{i}] ^ y.bits[{i}])" for i in range(BANDS * BAND_ROWS // 64))
    return f"100 * least(x.c, y.c) >= {NEAR_PERCENT} * (x.n + y.n - least(x.c, y.c)) AND {unlike} <= {MAX_UNLIKE}"


def ends() -> list:
    """A pair's text and fingerprint keys, the smaller text key first."""
    return [F.expr(e) for e in ("least(x.tid, y.tid) a", "greatest(x.tid, y.tid) b", "if(x.tid < y.tid, x.fp, y.fp) fa", "if(x.tid < y.tid, y.fp, x.fp) fb")]


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """Connected components of edges ``a``, ``b``: a row ``node``, ``root`` for each node but the roots.

    Each round joins every node's larger neighbours to its smallest one and then
    every node's smaller neighbours to the smallest.  Minima are pre-aggregated
    before they are shuffled and joined back, so a hub is never one task's list.
    """
    now = durable(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a > b").distinct(), "edges")
    mark = _mark(now)
    for _ in range(max_rounds):
        both = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = merged(both).join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        lowest = large.groupBy("a").agg(F.min("b").alias("m"))
        down = merged(large).join(lowest, "a").where("b > m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        then = durable(down.union(lowest.select("a", F.col("m").alias("b"))).distinct(), "edges")
        discard(now)
        now, before, mark = then, mark, _mark(then)
        if mark == before:
            break
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root"))


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.expr("bit_xor(xxhash64(a, b))")).first())


def near_duplicate_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3, bucket: int = BUCKET, near_copies: bool = False) -> DataFrame:
    """``id_col``, ``fp`` and ``component_id``, the smallest id of the document's class.

    With ``near_copies``, texts with similar shingle sets are linked as well.
    """
    rows, rooted = _rooted(docs, id_col, text_col, words, bucket, near_copies)
    smallest = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    return merged(rows).join(merged(rooted).join(smallest, "root").select("fp", "component_id"), "fp").select(id_col, "fp", "component_id")


def _rooted(docs: DataFrame, id_col: str, text_col: str, words: int, bucket: int, near_copies: bool) -> tuple[DataFrame, DataFrame]:
    """The sketched rows, and of each ``fp`` its smallest id ``first`` and its class ``root``."""
    rows = durable((sketches if near_copies else fingerprints)(docs, id_col, text_col, words), "fingerprints")
    fps = durable(rows.groupBy("fp").agg(F.min(id_col).alias("first")), "distinct-fingerprints")
    linked = links(fps.select("fp"), bucket)
    if near_copies:
        linked = linked.union(near_copy_links(rows, docs, text_col))
    star = components(linked)
    return rows, merged(fps).join(star, fps["fp"] == star["node"], "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))


def keep_one_per_class(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with one row of each near-duplicate class; rows without an id stay.

    The smallest id stays, and of several texts under it the one with the smallest
    fingerprint and text hash, so an id that two classes share loses neither.
    """
    rows, rooted = _rooted(docs, id_col, text_col, 3, BUCKET, True)
    named = merged(rows).join(rooted.select("fp", "root"), "fp").where(F.col(id_col).isNotNull())
    least = named.groupBy("root").agg(F.min(F.struct(F.col(id_col).alias("id"), "fp", "tid")).alias("least"))
    kept = durable(least.select(F.col("least.id").alias("_kept"), F.col("least.tid").alias("_kept_tid")), "kept-rows")
    own = [F.col(f"`{c}`") for c in docs.columns]
    tagged = docs.withColumns({"_kept": F.col(id_col), "_kept_tid": F.xxhash64(text_col)})
    with_id = merged(tagged).join(kept, ["_kept", "_kept_tid"], "left_semi").dropDuplicates(["_kept", "_kept_tid"]).select(*own)
    return with_id.unionByName(docs.where(F.col(id_col).isNull()))


def op1_simhash_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    classes = near_duplicate_classes(table(spark, sf_dir, "documents"))
    return classes.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


QUERIES = {"op1_simhash_classes": op1_simhash_classes}
ORACLES: dict[str, str] = {}
