"""WARC archives with revisit resolution.

Writing: every record is its own gzip member, so archives can be cut and joined at
record ends.  A task writes one archive below a name of its own and renames it at
the end, so a task that runs again replaces what it wrote.  Paths are opened by
URI, as the shared folder of the session names it.

Reading: the list of archives is a table; each is streamed member by member, and
only headers, payload lengths and recomputed payload digests leave the task.

Revisits: headers alone are gathered by payload digest to find the
original of each group of equal payloads, the record with the largest id; small
payloads are not resolved.  Counting is pre-aggregated, and the join that marks
revisits lets Spark split a hot digest.  When archives are read back, revisit
records, which have no payload, are joined by digest to the original responses for
their length and their original's id.

Defined results: a null payload counts as empty; payloads under ``MIN_BYTES`` are
responses; records with the same id and payload are all responses or all
revisits, as their id says; null ids never name an original; empty tables give
empty results; columns other than id, url and html are ignored.
"""

from __future__ import annotations

import datetime
import gzip
import hashlib
import io
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.step import small
from ..storage import durable, fresh_path
from .batches import map_texts
from .tables import table

MIN_BYTES = 1000
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Fresh headers carry a fixed date, so that a task run again writes the same bytes.
DATE = datetime.datetime(2024, 1, 1, tzinfo=datetime.UTC).strftime("%Y-%m-%dT%H:%M:%SZ")
_NAMESPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")
HEADER_SCHEMA = "page_id long, record_type string, payload_bytes long, payload_digest string, target_uri string, intact boolean"


def record_id(page_id: int | None) -> str:
    return f"<urn:uuid:{uuid.uuid5(_NAMESPACE, f'page:{page_id}')}>"


def build_record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """A response or revisit record, not compressed."""
    block = payload if refers_to is None else b""
    # A header line ends at CR LF; blanks in a url would break it.
    target = "".join(c if c > " " else f"%{ord(c):02X}" for c in url or "urn:none")
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: {record_id(page_id)}",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {target}",
        f"WARC-Payload-Digest: sha1:{digest}",
        f"X-Page-ID: {'' if page_id is None else page_id}",
    ]
    if refers_to is not None:
        head += [f"WARC-Refers-To: {record_id(refers_to)}", f"WARC-Profile: {PROFILE}"]
    head += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(head).encode() + block + b"\r\n\r\n"


def read_records(stream: io.BufferedIOBase) -> Iterator[tuple[dict[str, str], bytes]]:
    """Headers and block of each record of an archive of gzip members."""
    lines = io.BufferedReader(gzip.GzipFile(fileobj=stream), 1 << 20)
    while line := lines.readline():
        if not line.strip():
            continue
        if not line.startswith(b"WARC/"):
            raise ValueError(f"not a WARC record: {line[:40]!r}")
        head: dict[str, str] = {}
        while (line := lines.readline().rstrip(b"\r\n")) != b"":
            name, _, value = line.partition(b":")
            head[name.decode().lower()] = value.strip().decode("utf-8", "replace")
        yield head, lines.read(int(head["content-length"]))


def resolve(pages: DataFrame, id_col: str = "page_id", payload_col: str = "html", min_bytes: int = MIN_BYTES) -> DataFrame:
    """``pages`` with ``_payload``, ``_digest`` and ``_original`` (null for a response)."""
    payload = F.coalesce(F.col(payload_col).cast("binary"), F.lit(b""))
    hashed = pages.withColumn("_payload", payload).withColumn("_digest", F.sha1("_payload"))
    heads = pages.select(F.col(id_col).alias("_id"), payload.alias("p")).select("_id", F.sha1("p").alias("_digest"), F.octet_length("p").alias("n"))
    groups = heads.where(F.col("n") >= min_bytes).groupBy("_digest").agg(F.max("_id").alias("_last"), F.count(F.lit(1)).alias("_n"))
    copied = durable(groups.where("_n > 1").select("_digest", "_last"), "copied-digests")
    marked = hashed.join(small(copied, copied.count()), "_digest", "left")
    original = F.when(F.coalesce(F.col(id_col) != F.col("_last"), F.col("_last").isNotNull()), F.col("_last"))
    return marked.withColumn("_original", original).drop("_last")


def write_archives(resolved: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """Write resolved pages as archives below ``path``; lists ``file``, ``records`` and ``bytes``."""

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        context = TaskContext.get()
        system, root = pyarrow.fs.FileSystem.from_uri(path)
        name, scratch = f"{root}/part-{context.partitionId():06d}.warc.gz", f"{root}/.part-{context.taskAttemptId()}.tmp"
        records, size, out = 0, 0, None
        for part in parts:
            for page_id, url, payload, digest, original in zip(*(part.column(i).to_pylist() for i in range(5)), strict=True):
                if out is None:
                    system.create_dir(root, recursive=True)
                    out = system.open_output_stream(scratch)
                member = gzip.compress(build_record(page_id, url, payload, digest, original), 3, mtime=0)
                out.write(member)
                records, size = records + 1, size + len(member)
        if out is not None:
            out.close()
            if system.get_file_info(name).type != pyarrow.fs.FileType.NotFound:
                system.delete_file(name)  # of an earlier run of this task
            system.move(scratch, name)
            yield pa.RecordBatch.from_pydict({"file": [name], "records": [records], "bytes": [size]})

    rows = resolved.select(F.col(id_col).cast("long"), F.make_valid_utf8(url_col), "_payload", "_digest", F.col("_original").cast("long"))
    listed = map_texts(rows, batches, "file string, records long, bytes long").collect()  # one row for each archive
    return resolved.sparkSession.createDataFrame(listed, "file string, records long, bytes long")


def read_headers(archives: DataFrame, path: str) -> DataFrame:
    """One row per record of the ``archives`` (column ``file``) that lie in the store of ``path``."""

    def batches(parts: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, _ = pyarrow.fs.FileSystem.from_uri(path)
        names = ["page_id", "record_type", "payload_bytes", "payload_digest", "target_uri", "intact"]
        types = [pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.bool_()]
        emit = lambda rows: pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)
        for part in parts:
            for name in part.column(0).to_pylist():
                rows = []
                with system.open_input_stream(name, compression=None) as stream:
                    for head, block in read_records(stream):
                        digest = head["warc-payload-digest"].removeprefix("sha1:")
                        response = head["warc-type"] == "response"
                        intact = not response or hashlib.sha1(block).hexdigest() == digest
                        page = head["x-page-id"]
                        rows.append((int(page) if page else None, head["warc-type"], len(block) if response else None, digest, head["warc-target-uri"], intact))
                        if len(rows) == 10_000:
                            yield emit(rows)
                            rows = []
                if rows:
                    yield emit(rows)

    return archives.select("file").repartition(max(1, archives.count())).mapInArrow(batches, HEADER_SCHEMA)


def resolve_revisits(headers: DataFrame, min_bytes: int = MIN_BYTES) -> DataFrame:
    """Headers with the length and id of the original response filled in for revisits.

    The headers are written first: each archive is then read once, and Spark plans
    the join by their true size instead of that of the list of archives.
    """
    headers = durable(headers, "warc-headers")
    responses = headers.where("record_type = 'response'").withColumn("refers_to", F.lit(None).cast("long"))
    originals = headers.where((F.col("record_type") == "response") & (F.col("payload_bytes") >= min_bytes))
    originals = originals.groupBy("payload_digest").agg(F.max("page_id").alias("refers_to"), F.max("payload_bytes").alias("payload_bytes"))
    revisits = headers.where("record_type = 'revisit'").drop("payload_bytes").join(originals, "payload_digest", "left")
    return responses.unionByName(revisits)


def op6_warc_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = fresh_path(spark, "warc")
    archives = write_archives(resolve(table(spark, sf_dir, "pages").select("page_id", "url", "html")), path)
    return resolve_revisits(read_headers(archives, path)).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "intact")


OP6_SQL = f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
s AS (SELECT page_id, strlen(h) AS n, sha1(h) AS d FROM p),
m AS (SELECT *, max(page_id) OVER (PARTITION BY d) AS last FROM s)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, d AS payload_digest,
       CASE WHEN n >= {MIN_BYTES} AND page_id <> last THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN n >= {MIN_BYTES} AND page_id <> last THEN last END AS refers_to, true AS intact
FROM m
"""

QUERIES = {"op6_warc_revisits": op6_warc_revisits}
ORACLES = {"op6_warc_revisits": OP6_SQL}
