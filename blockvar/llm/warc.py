"""WARC archives compressed with a Zstandard dictionary.

An archive starts with a skippable frame (magic ``5D 2A 4D 18``) that holds the dictionary; each record after it is one
Zstandard frame of its own, so a reader can seek to any record. The dictionary is built from records of the archive that
it heads: trained where their samples suffice, else the samples themselves; a reader tells the two apart by their magic. Records with equal payloads of a least size are written once as ``response`` (the largest id);
the others are ``revisit`` records that name it.

Defined cases: a null payload is empty; a null url is an empty target; a null id is the least and stays null; of rows with equal ids and payloads
the response is written once for each; an empty
table gives no archive and an empty result; columns other than those named are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import struct
import uuid
from collections.abc import Iterable, Iterator

import pandas as pd
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from blockvar.llm.common import freeing, id_in, id_out, materialise, utf8

SKIPPABLE_MAGIC = 0x184D2A5D
#: Bytes of payload in an archive, of the dictionary, and of the samples that it is trained on.
ARCHIVE_BYTES, DICT_BYTES, SAMPLE_BYTES, PIECE = 8 << 20, 32 << 10, 1 << 20, 2 << 10
LEVEL = 3
CRLF = b"\r\n"


def digest_of(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_bytes(page_id: int, url: str, payload: bytes, digest: str, refers_to: int | None, date: str = "2020-01-01T00:00:00Z") -> bytes:
    """One WARC/1.1 record. A revisit holds the HTTP header alone."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    body = http + payload if refers_to is None else http
    target = (url or "").replace("\r", "%0D").replace("\n", "%0A")
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}')}>",
        f"WARC-Date: {date}",
        f"WARC-Target-URI: {target}",
        f"WARC-Payload-Digest: sha1:{digest}",
        f"X-Page-ID: {page_id}",
        f"X-Payload-Length: {len(payload)}",
        "Content-Type: application/http; msgtype=response",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{refers_to}')}>", f"X-Refers-To-Page: {refers_to}"]
    head.append(f"Content-Length: {len(body)}")
    return "\r\n".join(head).encode() + CRLF * 2 + body + CRLF * 2


def dictionary_samples(records: list[bytes]) -> list[bytes]:
    """An even spread of the records' bytes, ``SAMPLE_BYTES`` at most: a piece of every record, or of as many as give ``PIECE`` bytes each."""
    share = max(1, len(records) * PIECE // SAMPLE_BYTES)
    some = records[::share]
    size = max(PIECE, SAMPLE_BYTES // max(1, len(some)))
    return [x[:size] for x in some]


def build_dictionary(records: list[bytes]) -> bytes:
    """The dictionary of an archive; never empty, since records have headers."""
    samples = dictionary_samples(records)
    if len(samples) >= 8 and sum(map(len, samples)) >= 4 * DICT_BYTES:
        try:
            return zstandard.train_dictionary(DICT_BYTES, samples, d=8, k=256).as_bytes()
        except zstandard.ZstdError:  # too much alike to train on
            pass
    return b"".join(x[: max(64, DICT_BYTES // len(samples))] for x in samples)[:DICT_BYTES]


def write_archive(records: list[tuple[bytes, bytes]], level: int = LEVEL) -> tuple[bytes, list[int]]:
    """The archive of (record, payload) pairs, and the offset of each record's frame."""
    raw = build_dictionary([r for r, _ in records])
    packer = zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(raw), write_content_size=True)
    out, offsets = bytearray(struct.pack("<II", SKIPPABLE_MAGIC, len(raw)) + raw), []
    for record, _ in records:
        offsets.append(len(out))
        out += packer.compress(record)
    return bytes(out), offsets


def archive_dictionary(archive: bytes) -> tuple[bytes, int]:
    """The dictionary of an archive and where its first record starts."""
    magic, size = struct.unpack_from("<II", archive)
    if magic != SKIPPABLE_MAGIC or 8 + size > len(archive):
        raise ValueError("not an archive with a leading dictionary frame")
    return archive[8 : 8 + size], 8 + size


def read_archive(archive: bytes) -> Iterator[dict]:
    """Every record in order: header fields (lower-case names), ``body`` and ``payload`` (None for a revisit)."""
    raw, at = archive_dictionary(archive)
    opener = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(raw))
    while at < len(archive):
        frame = opener.decompressobj()
        record = frame.decompress(archive[at : at + (1 << 20)])
        fed = at + (1 << 20)
        while not frame.eof:
            if fed >= len(archive):
                raise ValueError("the archive ends inside a record")
            record += frame.decompress(archive[fed : fed + (1 << 20)])
            fed += 1 << 20
        at = min(fed, len(archive)) - len(frame.unused_data)
        yield parse_record(record)


def parse_record(record: bytes) -> dict:
    head, split, rest = record.partition(CRLF * 2)
    lines = head.decode().split("\r\n")
    if not split or not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    fields = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
    size = int(fields["content-length"])
    if rest[size:] != CRLF * 2:
        raise ValueError("a record's length does not match its header")
    payload = rest[:size].partition(CRLF * 2)[2] if fields["warc-type"] == "response" else None
    if payload is not None and f"sha1:{digest_of(payload)}" != fields["warc-payload-digest"]:
        raise ValueError("a payload does not match its digest")
    return fields | {"body": rest[:size], "payload": payload}


def mark_revisits(pages: DataFrame, least: int = 0, page_id: str = "page_id", url: str = "url", payload: str = "html") -> DataFrame:
    """page_id, url, payload, keeper: the page whose response holds the same payload (the page itself if none else does).

    Only digests are grouped, with partial maxima in each task; the merge join back splits skewed digests.
    """
    rows = pages.select(id_in(page_id).alias("page_id"), F.coalesce(F.col(url), F.lit("")).alias("url"), F.encode(F.coalesce(F.col(payload), F.lit("")), "UTF-8").alias("payload"))
    rows = rows.withColumn("sha", F.unhex(F.sha1("payload")))
    keepers = materialise(rows.where(F.length("payload") >= least).groupBy("sha").agg(F.max("page_id").alias("keeper"), F.count("*").alias("n")).where("n > 1").drop("n"), "warc-keepers")
    return rows.join(keepers.withColumnRenamed("sha", "k"), F.col("sha") == F.col("k"), "left").select("page_id", "url", "payload", F.coalesce("keeper", "page_id").alias("keeper"))


def write_archives(pages: DataFrame, least: int = 0, archive_bytes: int = ARCHIVE_BYTES, **names: str) -> DataFrame:
    """A table of archives: archive_id, records, archive (bytes), offsets. Written to the shared folder before it returns."""

    def pack(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, size = [], 0

        def flush() -> pd.DataFrame:
            archive, offsets = write_archive(held)
            return pd.DataFrame({"archive_id": [hashlib.sha256(archive).hexdigest()[:24]], "records": [len(held)], "archive": [archive], "offsets": [offsets]})

        for frame in frames:
            for i, u, p, k in zip(frame["page_id"], frame["url"], frame["payload"], frame["keeper"], strict=True):
                payload = utf8(p)
                held.append((record_bytes(int(i), u, payload, digest_of(payload), None if k == i else int(k)), payload))
                size += len(payload)
                if size >= archive_bytes:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    return materialise(mark_revisits(pages, least, **names).mapInPandas(freeing(pack), "archive_id string, records long, archive binary, offsets array<long>"), "warc-archives")


def read_archives(archives: DataFrame) -> DataFrame:
    """One row per record of the archives, read frame by frame."""

    def unpack(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for archive in frame["archive"]:
                rows = []
                for r in read_archive(bytes(archive)):
                    payload = r["payload"]
                    refers = r.get("x-refers-to-page")
                    rows.append((int(r["x-page-id"]), int(r["x-payload-length"]) if payload is None else len(payload), r["warc-payload-digest"].removeprefix("sha1:"), r["warc-type"], None if refers is None else int(refers)))
                yield pd.DataFrame(rows, columns=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]).astype({"refers_to": "Int64"})

    found = archives.select("archive").mapInPandas(freeing(unpack), "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long")
    return id_out(found, "page_id")


def warc_table(pages: DataFrame) -> DataFrame:
    return read_archives(write_archives(pages))


def save_archives(archives: DataFrame, folder: str) -> int:
    """Copy archives as ``.warc.zst`` files into a folder that every executor mounts; returns how many there are."""

    def save(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pathlib import Path

        for frame in frames:
            for name, archive in zip(frame["archive_id"], frame["archive"], strict=True):
                Path(folder, f"{name}.warc.zst").write_bytes(bytes(archive))
            yield pd.DataFrame({"n": [len(frame)]})

    return archives.select("archive_id", "archive").mapInPandas(save, "n long").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]


#: The query's rows by SQL: digests, and the page with the largest id among equal payloads. SQL has no base32, so it is spelled from the digest's bits.
ORACLE_SQL = """
WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS body FROM pages),
d AS (SELECT page_id, CAST(octet_length(body) AS BIGINT) AS size, sha1(body) AS hex FROM p),
k AS (SELECT *, max(page_id) OVER (PARTITION BY hex) AS keeper FROM d),
b AS (SELECT *, list_reduce(list_transform(range(1, 41), lambda i: right('000' || bin(('0x' || substr(hex, CAST(i AS INT), 1))::INT), 4)), lambda x, y: x || y) AS bits FROM k)
SELECT page_id, size AS payload_bytes,
  list_reduce(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + list_sum(list_transform(range(0, 5), lambda j: CAST(substr(bits, CAST(5 * i + j + 1 AS INT), 1) AS INT) * CAST(pow(2, 4 - j) AS INT)))::INT, 1)), lambda x, y: x || y) AS payload_digest,
  CASE WHEN keeper = page_id THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN keeper <> page_id THEN keeper END AS refers_to
FROM b
"""
