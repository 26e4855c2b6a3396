"""Web archives: write records with an index first, then read selected records by coalesced byte ranges.

``write_archives`` writes each partition's records as gzip members of one or more archive files in the
shared folder and returns an index row per record: file, offset, length, URL, digest. Files carry a
name of their own for each attempt, and only the rows of attempts that Spark commits name them, so a
lost executor leaves nothing but an unlisted file. ``read_archives`` sorts the index rows it is given by
file and offset, joins neighbours into one range read and parses the records.

Payloads that occur before are written as revisit records without a body; of equal payloads the
one with the largest page_id is the response. Its digest is found by a map-side combined maximum,
and the join on digests is one that Spark splits where a digest is frequent.

Defined cases: null html is an empty payload, and a null url an empty target; rows that repeat the page_id and the payload of the
response are responses as well; rows with a null page_id are never preferred and refer to the response if there is one; an
empty table gives an empty index; further columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_path, materialize, parallelism, table

ROLL_BYTES = 256 << 20  # a new archive file is begun after so many bytes
GAP_BYTES = 64 << 10  # ranges nearer than this are read as one
RANGE_BYTES = 8 << 20  # and a range ends after so many bytes
READ_BYTES = 64 << 20  # of archives for each task that reads
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"  # fixed value (RFC 4648)
INDEX = "page_id long, url string, archive string, offset long, length long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def base32_of_hex(column):
    """Upper-case base32 of a 40-digit hexadecimal SHA-1: eight groups of 20 bits, four letters each."""
    letters = []
    for k in range(8):
        value = F.conv(F.substring(column, 5 * k + 1, 5), 16, 10).cast("int")
        letters += [F.substring(F.lit(BASE32), F.shiftright(value, s).bitwiseAND(31) + 1, F.lit(1)) for s in (15, 10, 5, 0)]
    return F.concat(*letters)


def with_roles(pages: DataFrame, least_bytes: int = 0) -> DataFrame:
    """page_id, url, html, payload_bytes, payload_digest, record_type, refers_to."""
    rows = pages.select(
        F.col("page_id").cast("long").alias("page_id"), F.coalesce("url", F.lit("")).alias("url"), F.coalesce("html", F.lit("")).alias("html")
    ).withColumns({"payload_bytes": F.octet_length("html").cast("long"), "sha": F.sha1("html")})
    last = rows.filter(F.col("payload_bytes") >= least_bytes).groupBy("sha").agg(F.max("page_id").alias("response"))
    joined = rows.join(last, "sha", "left")
    again = F.col("response").isNotNull() & ~F.col("response").eqNullSafe(F.col("page_id"))
    return joined.select("page_id", "url", "html", "payload_bytes", base32_of_hex(F.col("sha")).alias("payload_digest"), F.when(again, "revisit").otherwise("response").alias("record_type"), F.when(again, F.col("response")).alias("refers_to"))


def record_bytes(page_id, url: str, body: bytes | None, digest: str, size: int, refers_to) -> bytes:
    """One WARC 1.1 record; a revisit (body None) has the headers of its target instead of a payload."""
    kind = "response" if body is not None else "revisit"
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Target-URI: {url}".replace("\r", " ").replace("\n", " "), "WARC-Date: 1970-01-01T00:00:00Z", f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>", f"WARC-Payload-Digest: sha1:{digest}", f"X-Page-ID: {'' if page_id is None else page_id}", f"X-Payload-Length: {size}"]
    if body is None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{refers_to}')}>", f"X-Refers-To-Page: {refers_to}"]
    head += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {len(body or b'')}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + (body or b"") + b"\r\n\r\n"


def member(data: bytes) -> bytes:
    z = zlib.compressobj(1, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def parse(data: bytes) -> dict:
    raw = zlib.decompress(data, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in head.decode().split("\r\n")[1:])
    n = int(fields["Content-Length"])
    if rest[n:] != b"\r\n\r\n":
        raise ValueError("a record doesn't end where its length says")
    return {"fields": fields, "body": rest[:n]}


def _filesystem(path: str):
    from pyarrow import fs

    scheme, colon, rest = path.partition("://")
    return fs.FileSystem.from_uri("s3://" + rest if colon and scheme in ("s3a", "s3n") else path)


def write_archives(rows: DataFrame, folder: str, roll_bytes: int = ROLL_BYTES) -> DataFrame:
    """Writes records and returns their index (lazy: the files appear when the index is written)."""

    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        fs, base = _filesystem(folder)
        out, name, at = None, "", 0
        try:
            for pdf in batches:
                found = []
                for page_id, url, html, size, digest, kind, refers in zip(*(pdf[c] for c in ("page_id", "url", "html", "payload_bytes", "payload_digest", "record_type", "refers_to")), strict=True):
                    if out is None or at >= roll_bytes:
                        if out is not None:
                            out.close()
                        name, at = f"{uuid.uuid4().hex}.warc.gz", 0
                        fs.create_dir(base, recursive=True)
                        out = fs.open_output_stream(f"{base}/{name}", compression=None)
                    own, other = (None if pd.isna(v) else int(v) for v in (page_id, refers))
                    data = member(record_bytes(own, url, html.encode() if kind == "response" else None, digest, size, other))
                    out.write(data)
                    found.append((own, url, name, at, len(data), size, digest, kind, other))
                    at += len(data)
                frame = pd.DataFrame(found, columns=["page_id", "url", "archive", "offset", "length", "payload_bytes", "payload_digest", "record_type", "refers_to"])
                yield frame.astype({"page_id": "Int64", "refers_to": "Int64"})
        finally:
            if out is not None:
                out.close()

    return rows.select("page_id", "url", "html", "payload_bytes", "payload_digest", "record_type", "refers_to").mapInPandas(write, INDEX)


def read_archives(index: DataFrame, folder: str, gap: int = GAP_BYTES, range_bytes: int = RANGE_BYTES, bodies: bool = False) -> DataFrame:
    """The records that ``index`` names, read from the files; ``bodies`` adds the payload column html."""
    schema = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long" + ", html string" * bodies

    def ranges(pdf: pd.DataFrame) -> Iterator[tuple[str, int, int, list[tuple[int, int]]]]:
        now: list = []
        for name, at, n in pdf[["archive", "offset", "length"]].sort_values(["archive", "offset"]).itertuples(index=False):
            if now and (now[0] != name or at - now[2] > gap or now[2] - now[1] >= range_bytes):
                yield tuple(now)
                now = []
            if not now:
                now = [name, at, at + n, []]
            now[2] = max(now[2], at + n)
            now[3].append((at, n))
        if now:
            yield tuple(now)

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        fs, base = _filesystem(folder)
        for pdf in batches:
            opened, file, found = "", None, []
            for name, start, end, records in ranges(pdf):
                if opened != name:
                    if file is not None:
                        file.close()
                    opened, file = name, fs.open_input_file(f"{base}/{name}")
                block = file.read_at(end - start, start)
                for at, n in records:
                    r = parse(block[at - start : at - start + n])
                    f, body = r["fields"], r["body"]
                    if f["WARC-Type"] == "response":
                        digest = base64.b32encode(hashlib.sha1(body).digest()).decode()
                        if f"sha1:{digest}" != f["WARC-Payload-Digest"] or len(body) != int(f["X-Payload-Length"]):
                            raise ValueError(f"a record of {name} at {at} doesn't match its digest")
                    row = (int(f["X-Page-ID"]) if f["X-Page-ID"] else None, int(f["X-Payload-Length"]), f["WARC-Payload-Digest"].removeprefix("sha1:"), f["WARC-Type"], int(f["X-Refers-To-Page"]) if "X-Refers-To-Page" in f else None)
                    found.append((*row, body.decode() if f["WARC-Type"] == "response" else None) if bodies else row)
            if file is not None:
                file.close()
            names = [x.split()[0] for x in schema.split(", ")]
            yield pd.DataFrame(found, columns=names).astype({"page_id": "Int64", "refers_to": "Int64"})

    # as many tasks as the archives' bytes ask for: the index itself is small and says nothing about them
    total = index.agg(F.sum("length")).first()[0] or 0
    tasks = max(1, -(-total // READ_BYTES), min(parallelism(index.sparkSession), total >> 20))
    chosen = index.select("archive", "offset", "length").repartitionByRange(tasks, "archive", "offset").sortWithinPartitions("archive", "offset")
    return chosen.mapInPandas(read, schema)


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = fresh_path(spark, "op9-archives")
    index, _ = materialize(write_archives(with_roles(table(spark, sf_dir, "pages")), folder), "op9-index")
    return read_archives(index, folder)


_letters = " || ".join(f"substr('{BASE32}', 1 + ((CAST('0x' || substr(sha, {5 * k + 1}, 5) AS INT) >> {s}) & 31), 1)" for k in range(8) for s in (15, 10, 5, 0))
QUERIES = {"op9_warc": op9_warc}
ORACLES = {
    "op9_warc": f"""
WITH p AS (SELECT page_id, coalesce(html, '') AS html, sha1(coalesce(html, '')) AS sha FROM pages),
m AS (SELECT sha, max(page_id) AS response FROM p GROUP BY sha)
SELECT page_id, CAST(strlen(html) AS BIGINT) AS payload_bytes, {_letters} AS payload_digest,
  CASE WHEN response = page_id THEN 'response' ELSE 'revisit' END AS record_type,
  CASE WHEN response = page_id THEN NULL ELSE response END AS refers_to
FROM p JOIN m USING (sha)
"""
}
