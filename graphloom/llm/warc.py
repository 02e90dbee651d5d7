"""WARC archives: writing and reading back, with revisits, segments and chunked transfer.

Writing: each page becomes an HTTP response in a `response` record; of pages with equal payloads one is the
response and the others `revisit` it. A record longer than the segment size is cut into a first record and
`continuation` records that name its id, their number and, in the last, the total length. Pages may come by
chunked transfer. Archives are files of whole records of bounded size, written by Spark's own writer (so a lost
task leaves nothing half done): a row is a record, and the line separator is the blank line's end.

Reading: every file is parsed record by record by its Content-Length. Records with an origin id (their own, if
first) are grouped by it, put in order of their numbers and joined; their total length is verified. Chunked
transfer is decoded, and payloads are held against their digest. Whatever does not add up is reported in `problem`
and never guessed.

A null html is an empty payload; a null url becomes an empty target. A null id stays null and makes a record of its own.
Repeated rows revisit each other. Empty tables make an empty archive. Extra columns are left out.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, fresh_path

CRLF = b"\r\n"
#: Fixed values of the format.
VERSION = b"WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
DATE = "2024-01-01T00:00:00Z"


def digest(payload: bytes) -> str:
    """Bare upper-case base32 of the SHA-1."""
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


# ---- records ------------------------------------------------------------------------------------


def record_id(number: str, segment: int = 1) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{number}/{segment}')}>"


def chunked(payload: bytes, size: int) -> bytes:
    parts = [payload[i : i + size] for i in range(0, len(payload), size)]
    return b"".join(b"%x\r\n%b\r\n" % (len(p), p) for p in parts) + b"0\r\n\r\n"


def unchunked(body: bytes) -> bytes:
    """The payload of a chunked body; extensions and trailers are skipped. Broken framing raises ValueError."""
    out, at = [], 0
    while True:
        end = body.index(CRLF, at)
        size = int(body[at:end].split(b";")[0].strip(), 16)
        if size < 0:
            raise ValueError("negative chunk")
        at = end + 2
        if size == 0:
            if body[at : at + 2] != CRLF and body.find(b"\r\n\r\n", at) < 0:
                raise ValueError("no end after the last chunk")
            return b"".join(out)
        if body[at + size : at + size + 2] != CRLF:
            raise ValueError("a chunk that does not end where it should")
        out.append(body[at : at + size])
        at += size + 2


def http_response(payload: bytes, chunk: int | None) -> bytes:
    framing = b"Transfer-Encoding: chunked" if chunk else b"Content-Length: %d" % len(payload)
    head = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n" + framing + CRLF + CRLF
    return head + (chunked(payload, chunk) if chunk else payload)


def http_payload(block: bytes) -> bytes:
    """The payload of an HTTP message. Broken framing raises ValueError."""
    head, blank, body = block.partition(b"\r\n\r\n")
    if not blank:
        raise ValueError("no blank line after the HTTP head")
    fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(b":") for x in head.split(CRLF)[1:])}
    return unchunked(body) if fields.get(b"transfer-encoding", b"").lower() == b"chunked" else body


def record(fields: list[tuple[str, str]], block: bytes) -> bytes:
    """One record but for the CRLF at its end."""
    head = b"".join(f"{k}: {v}\r\n".encode() for k, v in fields)
    return VERSION + CRLF + head + b"Content-Length: %d\r\n\r\n" % len(block) + block + CRLF


def records(number: str, uri: str, kind: str, payload: bytes, payload_digest: str, refers_to: str | None, chunk: int | None, segment: int) -> Iterator[bytes]:
    """The records of one page: a revisit, or a response with its continuations."""
    uri = uri.replace("\r", "").replace("\n", "")
    common = [("WARC-Date", DATE), ("WARC-Target-URI", uri), ("X-Page", number)]
    if kind == "revisit":
        block = b"HTTP/1.1 200 OK\r\n\r\n"
        more = [("WARC-Refers-To", record_id(refers_to)), ("WARC-Profile", PROFILE), ("WARC-Payload-Digest", f"sha1:{payload_digest}")]
        yield record([("WARC-Type", "revisit"), ("WARC-Record-ID", record_id(number)), *common, *more], block)
        return
    block = http_response(payload, chunk)
    first = [("WARC-Type", "response"), ("WARC-Record-ID", record_id(number)), *common, ("Content-Type", "application/http; msgtype=response"), ("WARC-Payload-Digest", f"sha1:{payload_digest}")]
    if len(block) <= segment:
        yield record(first, block)
        return
    parts = [block[i : i + segment] for i in range(0, len(block), segment)]
    yield record([*first, ("WARC-Segment-Number", "1")], parts[0])
    for n, part in enumerate(parts[1:], 2):
        fields = [("WARC-Type", "continuation"), ("WARC-Record-ID", record_id(number, n)), *common]
        fields += [("WARC-Segment-Origin-ID", record_id(number)), ("WARC-Segment-Number", str(n))]
        if n == len(parts):
            fields.append(("WARC-Segment-Total-Length", str(len(block))))
        yield record(fields, part)


def parse(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Header fields (names in lower case) and block of every record of an archive."""
    at = 0
    while at < len(data):
        if data[at : at + 2] == CRLF:  # the blank lines after a record
            at += 2
            continue
        end = data.find(b"\r\n\r\n", at)
        if data[at : at + 5] != b"WARC/" or end < 0:
            raise ValueError(f"no record at byte {at}")
        lines = data[at:end].decode("utf-8", "replace").split("\r\n")[1:]
        fields = {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in lines)}
        size = int(fields["content-length"])
        block = data[end + 4 : end + 4 + size]
        yield fields, block
        at = end + 4 + size


# ---- writing ------------------------------------------------------------------------------------


def _written(chunk: int | None, segment: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[bytes] = []
            for number, url, html, refers_to, kind, sha in zip(*(b.column(c) for c in ("number", "url", "html", "refers_to", "kind", "sha"))):
                payload = html.cast(pa.binary()).as_py() or b""
                own = base64.b32encode(bytes.fromhex(sha.as_py())).decode()  # of the full payload, for revisits too
                out += records(number.as_py(), url.as_py(), kind.as_py(), payload, own, refers_to.as_py(), chunk, segment)
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["record"])

    return run


def write(
    pages: DataFrame, path: str, key: str = "page_id", url: str = "url", html: str = "html", least_bytes: int = 0, chunk: int | None = 4096, segment: int = 1 << 15, archive_bytes: int = 1 << 25
) -> None:
    """Archives of pages under `path`, of about archive_bytes bytes at most. Payloads of at least `least_bytes` bytes that are equal share one response."""
    text = F.coalesce(F.col(html).cast("string"), F.lit(""))
    rows = pages.select(F.col(key).cast("long").alias("page"), F.coalesce(F.col(url).cast("string"), F.lit("")).alias("url"), text.alias("html"))
    marked = rows.withColumns({"sha": F.sha1(F.col("html").cast("binary")), "size": F.octet_length(F.col("html").cast("binary"))})
    # the largest id of each payload that several pages have; groups of copies are summed before they meet
    groups = marked.where(F.col("size") >= least_bytes).groupBy("sha", "size").agg(F.max("page").alias("last"), F.count(F.lit(1)).alias("n"))
    shared = cut(groups.where("n > 1").select("sha", "last"), "shared")
    big = F.col("size") >= least_bytes
    kind = F.when(big & (F.col("page") < F.col("last")), F.lit("revisit")).otherwise(F.lit("response"))
    narrow = marked.select("page", "sha", "size").join(shared, "sha", "left").where(kind == "revisit").select("page", F.col("last").cast("string").alias("refers_to")).distinct()
    narrow = cut(narrow, "revisits")
    mean = marked.agg(F.avg("size")).first()[0] or 0.0
    records_a_file = max(1, int(archive_bytes / (mean + 1000)))
    told = rows.join(narrow, "page", "left").select(
        F.coalesce(F.col("page").cast("string"), F.lit("null")).alias("number"),
        "url",
        F.when(F.col("refers_to").isNull(), F.col("html")).otherwise(F.lit("")).alias("html"),
        "refers_to",
        F.when(F.col("refers_to").isNull(), F.lit("response")).otherwise(F.lit("revisit")).alias("kind"),
        F.sha1(F.col("html").cast("binary")).alias("sha"),
    )
    told.mapInArrow(_written(chunk, segment), "record binary").select(F.col("record").cast("string").alias("value")).write.option("lineSep", "\r\n").option("maxRecordsPerFile", records_a_file).text(path)


# ---- reading ------------------------------------------------------------------------------------


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ["record_id", "origin", "number", "total", "segmented", "type", "page", "refers_to", "stated_digest", "block", "broken"]
    kinds = [pa.string(), pa.string(), pa.int32(), pa.int64(), pa.bool_(), pa.string(), pa.string(), pa.string(), pa.string(), pa.binary(), pa.string()]

    def batch(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows), kinds)], names=names)

    for b in batches:
        for content in b.column("content"):
            rows, size = [], 0
            try:
                for f, block in parse(content.as_py()):
                    number = f.get("warc-segment-number")
                    own = f.get("warc-record-id")
                    total = f.get("warc-segment-total-length")
                    stated = f.get("warc-payload-digest", "").removeprefix("sha1:") or None
                    origin = f.get("warc-segment-origin-id") or own
                    broken = None if len(block) == int(f["content-length"]) else "the file ends inside the record"
                    rows.append((own, origin, int(number) if number else 1, int(total) if total else None, number is not None, f.get("warc-type"), f.get("x-page"), f.get("warc-refers-to"), stated, block, broken))
                    size += len(block)
                    if size > 1 << 22:
                        yield batch(rows)
                        rows, size = [], 0
            except ValueError as e:
                rows.append((None, None, 1, None, False, "broken", None, None, None, b"", str(e)))
            if rows:
                yield batch(rows)


def read_records(spark: SparkSession, path: str) -> DataFrame:
    """A row for each record in the archives under `path`."""
    files = spark.read.format("binaryFile").load(path).where(F.col("length") > 0).select("content")
    schema = "record_id string, origin string, number int, total long, segmented boolean, type string, page string, refers_to string, stated_digest string, block binary, broken string"
    return files.mapInArrow(_read, schema)


def _payloads(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        sizes, digests, problems, payloads = [], [], [], []
        for kind, block, stated, problem in zip(b.column("type").to_pylist(), b.column("block"), b.column("stated_digest").to_pylist(), b.column("problem").to_pylist()):
            size = own = payload = None
            if kind == "response" and problem is None:
                try:
                    payload = http_payload(block.as_py())
                    size, own = len(payload), digest(payload)
                    if stated is not None and stated != own:
                        problem = "the payload's digest is another"
                except ValueError as e:
                    problem = f"HTTP framing: {e}"
            sizes.append(size)
            digests.append(own if own is not None else stated)
            problems.append(problem)
            payloads.append(payload)
        rest = b.select(["record_id", "type", "page", "refers_to"])
        for name, x in (("payload_bytes", pa.array(sizes, pa.int64())), ("payload_digest", pa.array(digests, pa.string())), ("problem", pa.array(problems, pa.string())), ("payload", pa.array(payloads, pa.binary()))):
            rest = rest.append_column(name, x)
        yield rest


def read(spark: SparkSession, path: str) -> DataFrame:
    """record_id, type, page, refers_to (a record id), payload_bytes, payload_digest, problem, payload for each record
    but continuations, which are joined to their first. Revisits have no payload of their own."""
    found = read_records(spark, path)
    whole = found.where("number = 1 and type <> 'continuation' and broken is null")
    # single records need no shuffle; only the pieces of segmented ones meet
    single = whole.where("not segmented").select("record_id", "type", "page", "refers_to", "stated_digest", "block", F.lit(None).cast("string").alias("problem"))
    parts = (
        found.where("type = 'continuation'")
        .groupBy("origin")
        .agg(
            F.sort_array(F.collect_list(F.struct("number", "block"))).alias("parts"),
            F.max("total").alias("total"),
            F.max("broken").alias("broken"),
            F.count(F.lit(1)).alias("n"),
            F.max("number").alias("last"),
            F.countDistinct("number").alias("different"),
        )
    )
    firsts = whole.where("segmented").drop("total", "broken", "origin", "number").join(parts, F.col("record_id") == F.col("origin"), "left")
    block = F.when(F.col("parts").isNull(), F.col("block")).otherwise(F.aggregate("parts", F.col("block"), lambda a, p: F.concat(a, p["block"])))
    problem = (
        F.when(F.col("parts").isNull(), F.lit("its continuations are missing"))
        .when(F.col("broken").isNotNull(), F.col("broken"))
        .when((F.col("n") != F.col("different")) | (F.col("last") != F.col("n") + 1), F.lit("segments are missing or doubled"))
        .when(F.col("total").isNull(), F.lit("no segment states the total length"))
        .when(F.octet_length(block) != F.col("total"), F.lit("the total length is another"))
    )
    joined = single.unionByName(firsts.select("record_id", "type", "page", "refers_to", "stated_digest", block.alias("block"), problem.alias("problem")))
    schema = "record_id string, type string, page string, refers_to string, payload_bytes long, payload_digest string, problem string, payload binary"
    out = joined.mapInArrow(_payloads, schema)
    orphans = found.where("broken is not null and type <> 'continuation'").select(
        "record_id", "type", "page", "refers_to", F.lit(None).cast("long").alias("payload_bytes"), F.col("stated_digest").alias("payload_digest"), F.col("broken").alias("problem"), F.lit(None).cast("binary").alias("payload")
    )
    return out.unionByName(orphans)


def round_trip(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html", least_bytes: int = 0, path: str | None = None, **options) -> DataFrame:
    """Write pages, read them back: key, payload_bytes, payload_digest, record_type, refers_to, problem for each."""
    spark = pages.sparkSession
    path = path or fresh_path(spark, "warc")
    write(pages, path, key, url, html, least_bytes, **options)
    found = cut(read(spark, path).drop("payload"), "read")
    # a revisit's length is that of the response it names
    revisits = cut(found.where("type = 'revisit'"), "revisits")
    asked = revisits.select(F.col("refers_to").alias("record_id")).distinct()
    named = found.where("type = 'response'").join(asked, "record_id", "left_semi").groupBy("record_id")
    answers = cut(named.agg(F.min("page").alias("answer"), F.max("payload_bytes").alias("bytes"), F.min("payload_digest").alias("sha")).withColumnRenamed("record_id", "to"), "answers")
    both = revisits.join(answers, F.col("refers_to") == F.col("to"), "left")
    problem = F.coalesce(
        F.col("problem"),
        F.when(F.col("to").isNull(), F.lit("no response has the id it refers to")),
        F.when(F.col("payload_digest") != F.col("sha"), F.lit("the response has another digest")),
    )
    page = F.when(F.col("page") != "null", F.col("page").cast("long")).alias(key)
    told = both.select(page, F.col("bytes").alias("payload_bytes"), "payload_digest", F.col("type").alias("record_type"), F.col("answer").cast("long").alias("refers_to"), problem.alias("problem"))
    rest = found.where("type <> 'revisit'").select(page, "payload_bytes", "payload_digest", F.col("type").alias("record_type"), F.lit(None).cast("long").alias("refers_to"), "problem")
    return rest.unionByName(told)
