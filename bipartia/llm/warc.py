"""WARC archives: writing with deduplicated payloads, and reading by boundary-chain verification.

Records are valid UTF-8, so Spark's text writer stores them on any file system it knows, with commits that survive lost
tasks. A reader finds every place that looks like a record and where that record would end; only places that a chain of
ends reaches from the start of the file are records, so a record's look-alike inside a payload is rejected.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.session import cut, ship_package, shared_dir

MAGIC = b"WARC/1."
#: Smallest payload that a revisit may stand for.
LEAST_BYTES = 100
#: Aimed-at bytes of an archive before compression of any kind; an archive is one task's unit of reading.
FILE_BYTES = 24 << 20

CANDIDATES = "path string, offset long, next long, record_type string, page_id long, refers_to long, payload_bytes long, payload_digest string, named_digest string"


def with_decisions(pages: DataFrame, *, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", least: int = LEAST_BYTES) -> DataFrame:
    """``page_id, url, html, digest, refers_to`` of every page; null html is empty, and ``refers_to`` null on responses."""
    html = F.coalesce(F.col(html_col).cast("string"), F.lit(""))
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.coalesce(F.col(url_col).cast("string"), F.lit("")).alias("url"), html.alias("html"))
    rows = rows.withColumn("digest", F.sha2(F.col("html").cast("binary"), 256)).withColumn("large", F.octet_length("html") >= least)
    again = rows.where("large and page_id is not null").groupBy("digest").agg(F.min("page_id").alias("first"), F.max("page_id").alias("last")).where("first < last")
    again = cut(again.select(F.col("digest").alias("d"), "first"), "first")  # its size decides the join below
    found = rows.join(again, (F.col("digest") == F.col("d")) & F.col("large"), "left")
    return found.select("page_id", "url", "html", "digest", F.when(F.col("first") < F.col("page_id"), F.col("first")).alias("refers_to"))


def record_text(date: str = "2024-01-01T00:00:00Z") -> F.Column:
    """A record without its closing two line ends. Line ends in addresses are removed, as headers can't hold them."""
    crlf = "\r\n"
    http = F.concat(F.lit(f"HTTP/1.1 200 OK{crlf}Content-Type: text/html; charset=utf-8{crlf}{crlf}"), F.when(F.col("refers_to").isNull(), F.col("html")).otherwise(F.lit("")))
    name = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(F.col(c).cast("string"), F.lit("none")), F.lit(">"))
    head = F.concat(
        F.lit(f"WARC/1.1{crlf}WARC-Type: "), F.when(F.col("refers_to").isNull(), "response").otherwise("revisit"),
        F.lit(f"{crlf}WARC-Record-ID: "), name("page_id"), F.lit(f"{crlf}WARC-Date: {date}{crlf}WARC-Target-URI: "), F.translate("url", "\r\n", ""),
        F.lit(f"{crlf}WARC-Payload-Digest: sha256:"), F.col("digest"),
        F.when(F.col("refers_to").isNotNull(), F.concat(F.lit(f"{crlf}WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest{crlf}WARC-Refers-To: "), name("refers_to"))).otherwise(F.lit("")),
        F.lit(f"{crlf}Content-Type: application/http; msgtype=response{crlf}Content-Length: "),
    )
    return F.concat(head, F.octet_length(http).cast("string"), F.lit(crlf + crlf), http)


def write_archives(pages: DataFrame, path: str, *, file_bytes: int = FILE_BYTES, **how) -> None:
    """Write a record per page below ``path``. A file's last record is the one that reaches ``file_bytes``.

    Each task deals its records to files by their running bytes, so no payload is shuffled.
    """
    ship_package(pages.sparkSession)

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = 0
        for b in batches:
            own = pc.binary_length(b.column(0)).to_numpy(zero_copy_only=False).astype(np.int64) + 4
            starts = at + np.cumsum(own) - own
            at += int(own.sum())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(starts // file_bytes, pa.int64())], names=["value", "file"])

    rows = with_decisions(pages, **how).select(record_text().alias("value"))
    rows.mapInArrow(deal, "value string, file long").write.option("lineSep", "\r\n\r\n").partitionBy("file").text(path)


def candidates_of(data: bytes, base: int = 0) -> list[tuple]:
    """(offset, successor, type, page, referred page, payload bytes, payload digest, header's digest) of every look-alike.

    The successor of a place whose headers don't parse, or whose record would pass the end, is -1.
    """
    out = []
    for m in re.finditer(re.escape(MAGIC), data):
        at = m.start()
        end = data.find(b"\r\n\r\n", at)
        head = {}
        for line in data[at:end].split(b"\r\n")[1:] if end >= 0 else ():
            k, _, v = line.partition(b":")
            head[k.strip().lower()] = v.strip()
        length = head.get(b"content-length", b"")
        stop = end + 4 + int(length) if length.isdigit() and len(length) < 16 else -1
        if stop < 0 or data[stop : stop + 4] != b"\r\n\r\n":
            out.append((at, -1, None, None, None, None, None, None))
            continue
        block = data[end + 4 : stop]
        payload = block.partition(b"\r\n\r\n")[2] if head.get(b"content-type", b"").startswith(b"application/http") else block
        page, refers = (re.fullmatch(rb"<urn:page:(-?\d+)>", head.get(k, b"")) for k in (b"warc-record-id", b"warc-refers-to"))
        named = head.get(b"warc-payload-digest", b"").removeprefix(b"sha256:").decode("utf-8", "replace")
        kind = head.get(b"warc-type", b"").decode("utf-8", "replace")
        out.append((at, stop + 4, kind, page and int(page[1]), refers and int(refers[1]), len(payload), hashlib.sha256(payload).hexdigest(), named))
    return out


def reachable(offsets: np.ndarray, successors: np.ndarray) -> np.ndarray:
    """Which offsets the chain from 0 reaches. Marks double along pointers that double: log2(records) rounds."""
    order = np.argsort(offsets)
    known = offsets[order]
    at = np.searchsorted(known, successors[order])
    ok = (at < len(known)) & (successors[order] > known)
    jump = np.where(ok & (known[np.minimum(at, len(known) - 1)] == successors[order]), at, len(known))
    jump = np.append(jump, len(known))  # the last one is the end
    mark = np.zeros(len(known) + 1, bool)
    mark[:-1] = known == 0
    while True:
        hit = mark.copy()
        hit[jump[mark]] = True
        jump = jump[jump]
        if (hit == mark).all() and (jump == len(known)).all():
            break
        mark = hit
    out = np.zeros(len(offsets), bool)
    out[order] = mark[:-1]
    return out


def read_archives(spark, path: str) -> DataFrame:
    """Verified records of all archives below ``path``: the columns of ``CANDIDATES``.

    Tasks emit candidates of one archive each; small columns alone are shuffled, by archive, and pointer jumping keeps
    what the file's start reaches. A file that doesn't start with a record has none.
    """
    ship_package(spark)
    names = [c.split()[0] for c in CANDIDATES.split(", ")]
    kinds = [pa.int64() if c.endswith("long") else pa.string() for c in CANDIDATES.split(", ")[1:]]

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for name, data in zip(b.column(0), b.column(1)):
                got = candidates_of(data.as_py())
                if got:
                    cols = [pa.array([name.as_py()] * len(got)), *(pa.array(c, k) for c, k in zip(zip(*got), kinds))]
                    yield pa.RecordBatch.from_arrays(cols, names=names)

    def verify(pdf: pd.DataFrame) -> pd.DataFrame:
        return pdf[reachable(pdf["offset"].to_numpy(np.int64), pdf["next"].to_numpy(np.int64))]

    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).select("path", "content")
    found = cut(files.mapInArrow(find, CANDIDATES), "candidates")
    chain = found.select("path", "offset", "next").groupBy("path").applyInPandas(verify, "path string, offset long, next long")
    return found.join(chain.select("path", "offset"), ["path", "offset"]).where("next >= 0")


def round_trip(pages: DataFrame, path: str | None = None) -> DataFrame:
    """Write all pages, read the archives back: ``page_id, payload_bytes, payload_digest, record_type, refers_to``.

    A revisit's payload is that of the response whose page and digest its headers name. Null html is empty. Of records with equal payloads of at
    least 100 bytes the one with the smallest page id is the response; rows that repeat that id are responses too.
    A page with a null id is always a response. An empty table gives an empty result; other columns are ignored.
    """
    import uuid

    spark = pages.sparkSession
    path = path or f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/warc-{uuid.uuid4().hex}"
    write_archives(pages, path)
    got = read_archives(spark, path)
    full = got.where("record_type = 'response'").groupBy(F.col("page_id").alias("refers_to"), F.col("payload_digest").alias("named_digest")).agg(F.max("payload_bytes").alias("b"))
    again = got.where("record_type = 'revisit'").select("page_id", "refers_to", "named_digest").join(full, ["refers_to", "named_digest"], "left")
    first = got.where("record_type = 'response'").select("page_id", "payload_bytes", "payload_digest", "record_type", F.lit(None).cast("long").alias("refers_to"))
    return first.unionByName(again.select("page_id", F.col("b").alias("payload_bytes"), F.when(F.col("b").isNotNull(), F.col("named_digest")).alias("payload_digest"), F.lit("revisit").alias("record_type"), "refers_to"))


ORACLE = r"""
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS b FROM pages),
d AS (SELECT page_id, octet_length(b) AS payload_bytes, sha256(b) AS payload_digest FROM p),
f AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first FROM d)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN payload_bytes >= 100 AND first < page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND first < page_id THEN first END AS refers_to
FROM f
"""
