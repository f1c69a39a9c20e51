"""WARC archives: write one transaction for each page, read archives back, assemble transactions.

A capture is three records: the main one (``response``, or ``revisit`` where an equal payload is archived already), the
``request`` and the ``metadata``; the latter two name the main record in ``WARC-Concurrent-To``. Every record is a gzip
member of its own, and members fill files up to a number of bytes. Spark's own writer writes them: output is committed
by task, goes to any file system, and a lost executor's files are written again. Reading streams through an archive
file and follows each record's Content-Length.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import io
import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.llm.common import materialize, scratch_root

BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
END = "\r\n\r\n"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Compressed bytes after which an archive file is closed; it ends with the record that reaches them.
FILE_BYTES = 16 << 20
#: A member's last byte is zero below this many plain bytes; longer records take several members.
MEMBER_BYTES = (1 << 24) - 1
#: Records and payload bytes that the reader hands on at once, at most (a record more where one alone is larger).
SLICE_RECORDS, SLICE_BYTES = 2000, 8 << 20
DATE = "2000-01-01T00:00:00Z"


def base32_of_hex(digest: Column) -> Column:
    """A hexadecimal SHA-1 as base32: every five hexadecimal digits are four base32 digits."""
    parts = []
    for g in range(8):
        value = F.conv(F.substring(digest, 5 * g + 1, 5), 16, 10).cast("int")
        parts += [F.substring(F.lit(BASE32), F.shiftright(value, s).bitwiseAND(31) + 1, F.lit(1)) for s in (15, 10, 5, 0)]
    return F.concat(*parts)


def _urn(*key: Column) -> Column:
    h = F.md5(F.concat_ws("|", *key))
    cuts = [(1, 8), (9, 4), (13, 4), (17, 4), (21, 12)]
    return F.concat(F.lit("<urn:uuid:"), F.concat_ws("-", *[F.substring(h, a, n) for a, n in cuts]), F.lit(">"))


def _record(kind: str | Column, record_id: Column, block: Column, headers: list[tuple[str, Column]]) -> Column:
    """A whole record but for the blank lines after it; headers that are null are left out."""
    lines = [F.lit("WARC/1.1"), F.concat(F.lit("WARC-Type: "), F.lit(kind) if isinstance(kind, str) else kind), F.concat(F.lit("WARC-Record-ID: "), record_id), F.lit(f"WARC-Date: {DATE}")]
    lines += [F.concat(F.lit(f"{k}: "), v) for k, v in headers]
    lines.append(F.concat(F.lit("Content-Length: "), F.octet_length(block).cast("string")))
    return F.concat(F.concat_ws("\r\n", *lines), F.lit(END), block)


def _target(url: Column) -> Column:
    return F.regexp_replace(url, r"[\x00-\x20\x7F]", "%20")


def _main_id(page: Column, sha: Column, url: Column) -> Column:
    return _urn(F.lit("main"), F.coalesce(page.cast("string"), F.lit("null")), sha, F.coalesce(url, F.lit("")))


def revisits_of(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", least_bytes: int = 0) -> DataFrame:
    """``(id, sha, first)``, first a struct of id and url, of the pages whose payload equals that of a page with a smaller id.

    Digests and ids only; the smallest id of each digest is a grouped minimum, so a group of copies of any size is
    partial sums. Payloads under ``least_bytes`` are never revisits; nor are pages with a null id, which no id is smaller
    than, and they are no page's first.
    """
    payload = F.coalesce(F.col(payload_col), F.lit(""))
    keys = materialize(pages.filter(F.col(id_col).isNotNull() & (F.octet_length(payload) >= least_bytes)).select(F.col(id_col).alias("id"), _target(F.col(url_col)).alias("url"), F.sha1(payload.cast("binary")).alias("sha")), "digests")
    firsts = keys.groupBy("sha").agg(F.min(F.struct("id", "url")).alias("first"), F.max("id").alias("last_id")).filter("last_id > first.id")
    return materialize(keys.join(firsts, "sha").filter("id > first.id").select("id", "sha", "first").distinct(), "revisits")


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", least_bytes: int = 0, file_bytes: int = FILE_BYTES) -> None:
    """Write gzip WARC files under ``path``: a main, a request and a metadata record for each row.

    A record is one gzip member (several where it has 16 MiB or more), and a file is closed when it has ``file_bytes``.

    Null payloads are empty; null URLs leave out the target. Control characters and blanks in a URL are written as %20,
    since a header is one line. Rows with equal id, URL and payload get equal record ids, as often as they occur. An
    empty table writes no record. Further columns are not read.
    """
    repeats = revisits_of(pages, id_col, url_col, payload_col, least_bytes)
    payload = F.coalesce(F.col(payload_col), F.lit(""))
    rows = pages.select(F.col(id_col).alias("id"), _target(F.col(url_col)).alias("url"), payload.alias("body"), F.sha1(payload.cast("binary")).alias("sha"))
    rows = rows.join(repeats, ["id", "sha"], "left")
    rows = rows.select("*", base32_of_hex(F.col("sha")).alias("digest"), _main_id(F.col("id"), F.col("sha"), F.col("url")).alias("main"), F.col("first").isNotNull().alias("again"))
    http = F.concat(F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.octet_length("body").cast("string"), F.lit(END))
    block = F.when(F.col("again"), http).otherwise(F.concat(http, F.col("body")))
    main = _record(
        F.when(F.col("again"), "revisit").otherwise("response"), F.col("main"), block,
        [("WARC-Target-URI", F.col("url")), ("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("digest"))), ("WARC-Profile", F.when(F.col("again"), PROFILE)), ("WARC-Refers-To", F.when(F.col("again"), _main_id(F.col("first.id"), F.col("sha"), F.col("first.url")))), ("Content-Type", F.lit("application/http; msgtype=response"))],
    )
    target = F.coalesce(F.regexp_extract("url", r"^[^:]*://[^/?#]*([^#]*)", 1), F.lit(""))
    host = F.coalesce(F.regexp_extract("url", r"^[^:]*://([^/?#]*)", 1), F.lit(""))
    ask = F.concat(F.lit("GET "), F.when(target == "", "/").otherwise(target), F.lit(" HTTP/1.1\r\nHost: "), host, F.lit(END))
    about = [("WARC-Concurrent-To", F.col("main")), ("WARC-Target-URI", F.col("url"))]
    request = _record("request", _urn(F.lit("request"), F.col("main")), ask, [*about, ("Content-Type", F.lit("application/http; msgtype=request"))])
    fields = F.concat(F.lit("page-id: "), F.coalesce(F.col("id").cast("string"), F.lit("")))
    metadata = _record("metadata", _urn(F.lit("metadata"), F.col("main")), fields, [*about, ("Content-Type", F.lit("application/warc-fields"))])
    records = rows.select(F.explode(F.array(*[r.cast("binary") for r in (main, request, metadata)])).alias("record"))
    # a member's last byte is a zero, the high byte of its size; it is left off here and written as the line separator
    files = records.mapInPandas(lambda batches: _files(batches, file_bytes), "file binary").select(F.col("file").cast("string").alias("value"))
    files.write.option("lineSep", "\0").option("maxRecordsPerFile", 1).text(path)


def _member(plain: bytes) -> bytes:
    """``plain`` as gzip; every member it takes ends in a zero byte."""
    if len(plain) <= MEMBER_BYTES:
        return gzip.compress(plain, 6, mtime=0)
    return b"".join(gzip.compress(plain[i : i + MEMBER_BYTES], 6, mtime=0) for i in range(0, len(plain), MEMBER_BYTES))


def _files(batches: Iterator[pd.DataFrame], file_bytes: int) -> Iterator[pd.DataFrame]:
    """One row for each archive file: the members of its records without the last zero byte."""
    parts, size = [], 0
    for batch in batches:
        for record in batch["record"]:
            parts.append(_member(bytes(record) + END.encode()))
            size += len(parts[-1])
            if size >= file_bytes:
                yield pd.DataFrame({"file": [b"".join(parts)[:-1]]})
                parts, size = [], 0
    if parts:
        yield pd.DataFrame({"file": [b"".join(parts)[:-1]]})


def parse_records(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Header fields (names in lower case) and block of every record of one archive file, gzip members or plain.

    Members are unpacked as they are read, so the work is linear in the file and one block is held at a time. A record
    that ends before its Content-Length, or has none, is an error.
    """
    raw = io.BytesIO(data)
    stream = io.BufferedReader(gzip.GzipFile(fileobj=raw)) if data[:2] == b"\x1f\x8b" else raw
    while line := stream.readline():
        if not line.startswith(b"WARC/"):
            continue
        lines = []
        while (line := stream.readline()) not in (b"\r\n", b"\n", b""):
            lines.append(line.decode("utf-8", "replace").rstrip("\r\n"))
        head = {k.lower(): v for k, v in (x.split(": ", 1) for x in lines if ": " in x)}
        size = int(head["content-length"])
        block = stream.read(size)
        if len(block) < size:
            raise EOFError(f"record {head.get('warc-record-id')} ends early")
        yield head, block


RECORD = "kind string, record_id string, concurrent_to string, target_uri string, refers_to string, payload_digest string, block_bytes long, payload_bytes long, payload_sha1 string, fields map<string,string>, payload binary"


def read_records(spark: SparkSession, path: str, with_payload: bool = True) -> DataFrame:
    """Every record of the archives under ``path``; ``payload`` (the block after its HTTP header) is null unless asked for."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [x.split()[0] for x in RECORD.split(", ")]
        for batch in batches:
            for data in batch["content"]:
                out, held = [], 0
                for head, block in parse_records(data):
                    kind, fields, payload, size = head["warc-type"], None, block, len(block)
                    if kind == "metadata":
                        fields = dict(x.split(": ", 1) for x in block.decode("utf-8", "replace").split("\r\n") if ": " in x)
                    elif "http" in head.get("content-type", ""):
                        top, _, payload = block.partition(b"\r\n\r\n")
                        size = len(payload)
                        if kind == "revisit":  # the length is that of the payload it stands for
                            size = next((int(x[15:]) for x in top.lower().split(b"\r\n") if x.startswith(b"content-length:")), 0)
                    sha = base64.b32encode(hashlib.sha1(payload).digest()).decode() if kind == "response" else None
                    out.append((kind, head["warc-record-id"], head.get("warc-concurrent-to"), head.get("warc-target-uri"), head.get("warc-refers-to"), head.get("warc-payload-digest"), len(block), size, sha, fields, payload if with_payload else None))
                    held += len(block) if with_payload else 0
                    if len(out) >= SLICE_RECORDS or held >= SLICE_BYTES:
                        yield pd.DataFrame(out, columns=names)
                        out, held = [], 0
                yield pd.DataFrame(out, columns=names)

    return spark.read.format("binaryFile").load(path).select("content").mapInPandas(run, RECORD)


def assemble(records: DataFrame) -> DataFrame:
    """One nested row for each capture: ``(record_id, copies, main, request, metadata)``.

    Records meet by the id of the main record: its own, or what a request or metadata record names in
    WARC-Concurrent-To. Captures written more than once under one id (repeated rows) count in ``copies``. A capture
    without a main record has a null ``main``; one without request or metadata has null there. Groups are one
    transaction each, so no group grows with the data.
    """
    part = F.struct("kind", "target_uri", "refers_to", "payload_digest", "payload_bytes", "payload_sha1", "fields", "payload")
    one = lambda *kinds: F.first(F.when(F.col("kind").isin(*kinds), F.col("part")), ignorenulls=True)
    slim = records.select(F.coalesce("concurrent_to", "record_id").alias("record_id"), "kind", part.alias("part"))
    main = F.count(F.when(F.col("kind").isin("response", "revisit"), 1))
    return slim.groupBy("record_id").agg(main.alias("copies"), one("response", "revisit").alias("main"), one("request").alias("request"), one("metadata").alias("metadata"))


def op8_warc(spark, sf_dir: str) -> DataFrame:
    """Archive ``pages``, read the archives back, and give each page's main record.

    Digests of responses are taken from the payload that was read; a revisit has its header's. ``refers_to`` follows the
    revisit's WARC-Refers-To to the capture it names.
    """
    path = f"{scratch_root(spark)}/grove/warc-{uuid.uuid4().hex}"
    write_archives(spark.read.parquet(f"{sf_dir}/pages.parquet"), path)
    found = materialize(
        assemble(read_records(spark, path, with_payload=False)).select(
            F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("copy"), "record_id",
            F.expr("try_cast(metadata.fields['page-id'] AS bigint)").alias("page_id"),
            F.col("main.payload_bytes").alias("payload_bytes"), F.coalesce("main.payload_sha1", F.regexp_replace("main.payload_digest", "^sha1:", "")).alias("payload_digest"),
            F.col("main.kind").alias("record_type"), F.col("main.refers_to").alias("first_record"),
        ), "captures",
    )
    again = found.filter("first_record IS NOT NULL")
    wanted = again.select(F.col("first_record").alias("record_id")).distinct()
    firsts = found.join(wanted, "record_id", "left_semi").groupBy(F.col("record_id").alias("first_record")).agg(F.min("page_id").alias("refers_to"))
    columns = ["page_id", "payload_bytes", "payload_digest", "record_type"]
    alone = found.filter("first_record IS NULL").select(*columns, F.lit(None).cast("long").alias("refers_to"))
    return alone.union(again.join(firsts, "first_record", "left").select(*columns, "refers_to"))
