"""WARC archives with a Zstandard dictionary.

Each task writes archives of its own: a dictionary is built from the first records of the task, stored in
a leading skippable frame (magic 0x184D2A5D), and every record is compressed as a frame of its own with
it, so records can be read one at a time.  A manifest lists the archives of tasks that succeeded; files of
lost attempts have other names and are never read.

Of records with equal payloads of at least ``least`` bytes the one with the largest page id is a response
and the others are revisit records that refer to it; all other records are responses.

Edge cases: null html is an empty payload; a null url is written as the record's own urn; a null page id
never leads a group and reads back as null; rows that repeat the leading id are all responses; an empty
table gives no archive and an empty result; further columns are ignored.
"""

from __future__ import annotations

import base64
import struct
from collections.abc import Iterator
from hashlib import sha1

import pandas as pd
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import broadcast_if_small, materialize, scratch_path
from . import files

SKIPPABLE = 0x184D2A5D
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_EMPTY = b"\r\n"


def record(page_id, url, payload: bytes, digest: str, refers_to=None, revisit: bool = False, date: str = "2024-01-01T00:00:00Z") -> bytes:
    """One WARC/1.1 record; a revisit keeps the response's HTTP head but no payload."""
    urn = f"urn:page:{'null' if page_id is None else page_id}"
    uri = urn if not url else url.replace("\r", "%0D").replace("\n", "%0A")
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: <{urn}>",
        f"WARC-Date: {date}",
        f"WARC-Target-URI: {uri}",
        f"WARC-Payload-Digest: sha1:{base64.b32encode(bytes.fromhex(digest)).decode()}",
        "Content-Type: application/http; msgtype=response",
    ]
    if revisit:
        head += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {REVISIT_PROFILE}"]
    head.append(f"Content-Length: {len(block)}")
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse(data: bytes) -> dict:
    """Headers, HTTP length and payload of one record; the payload of a response is checked against its digest."""
    end = data.index(b"\r\n\r\n")
    lines = data[:end].decode().split("\r\n")
    if not lines[0].startswith("WARC/"):
        raise ValueError("not a WARC record")
    head = dict(line.split(": ", 1) for line in lines[1:])
    block = data[end + 4 : end + 4 + int(head["Content-Length"])]
    if data[end + 4 + len(block) :] != b"\r\n\r\n":
        raise ValueError("record does not end as it should")
    http_end = block.index(b"\r\n\r\n")
    http = dict(line.split(": ", 1) for line in block[:http_end].decode().split("\r\n")[1:])
    payload = block[http_end + 4 :]
    digest = base64.b32decode(head["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
    revisit = head["WARC-Type"] == "revisit"
    if not revisit and (sha1(payload).hexdigest() != digest or len(payload) != int(http["Content-Length"])):
        raise ValueError("payload differs from its digest")
    number = lambda urn: None if urn == "<urn:page:null>" else int(urn[len("<urn:page:") : -1])
    return {
        "page_id": number(head["WARC-Record-ID"]), "url": head["WARC-Target-URI"], "payload": None if revisit else payload, "payload_bytes": int(http["Content-Length"]),
        "payload_digest": digest, "record_type": head["WARC-Type"], "refers_to": number(head["WARC-Refers-To"]) if revisit else None,
    }


def build_dictionary(samples: list[bytes], size: int) -> zstandard.ZstdCompressionDict:
    """A trained dictionary, or the raw last samples where there are too few to train on."""
    try:
        return zstandard.train_dictionary(size, samples, k=256, d=8)
    except zstandard.ZstdError:
        raw = b"".join(samples)[-size:]
        return zstandard.ZstdCompressionDict(raw.rjust(16, b" "), dict_type=zstandard.DICT_TYPE_RAWCONTENT)


class ArchiveWriter:
    """One ``.warc.zst`` file: the dictionary frame, then a frame for each record."""

    def __init__(self, uri: str, dictionary: zstandard.ZstdCompressionDict, level: int = 3):
        self.uri, self.out, self.records = uri, files.open_output(uri), 0
        raw = dictionary.as_bytes()
        self.out.write(struct.pack("<II", SKIPPABLE, len(raw)) + raw)
        self.bytes = 8 + len(raw)
        self.compressor = zstandard.ZstdCompressor(level=level, dict_data=dictionary, write_checksum=True)

    def add(self, data: bytes) -> None:
        frame = self.compressor.compress(data)
        self.out.write(frame)
        self.records += 1
        self.bytes += len(frame)

    def close(self) -> tuple[str, int, int]:
        self.out.close()
        return self.uri, self.records, self.bytes


def read_records(uri: str, chunk: int = 1 << 20) -> Iterator[bytes]:
    """Records of an archive in order; holds one record and one chunk of the file at a time."""
    with files.open_input(uri) as source:
        magic, size = struct.unpack("<II", source.read(8))
        if magic != SKIPPABLE:
            raise ValueError(f"{uri} does not begin with a dictionary frame")
        context = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(source.read(size)))
        rest = source.read(chunk)
        while rest:
            frame, parts = context.decompressobj(), []
            while True:
                parts.append(frame.decompress(rest))
                if frame.eof:
                    rest = frame.unused_data or source.read(chunk)
                    break
                rest = source.read(chunk)
                if not rest:
                    raise ValueError(f"{uri} ends inside a record")
            yield b"".join(parts)


def plan_records(pages: DataFrame, least: int = 1000) -> DataFrame:
    """page_id, url, html, digest, leads (page id of the response of a group of equal payloads, else null)."""
    html = F.coalesce(F.col("html"), F.lit(""))
    named = pages.select("page_id", "url", html.alias("html"), F.octet_length(html).cast("long").alias("n"), F.sha1(html.cast("binary")).alias("digest"))
    # equal payloads are pre-aggregated by digest and length; only groups of several are joined back
    groups = named.filter(F.col("n") >= least).groupBy("digest", "n").agg(F.max("page_id").alias("leads"), F.count(F.lit(1)).alias("copies")).filter("copies > 1 and leads is not null").drop("copies")
    return named.join(broadcast_if_small(materialize(groups, "warc-groups")), ["digest", "n"], "left").select("page_id", "url", "html", "digest", "leads")


def write_archives(planned: DataFrame, folder: str, dictionary_bytes: int = 1 << 16, sample_bytes: int = 2 << 20, archive_bytes: int = 1 << 30, level: int = 3) -> DataFrame:
    """Write the planned records below ``folder``; returns the manifest (archive, records, bytes), written once."""

    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, held_bytes, dictionary, writer, done = [], 0, None, None, []

        def put(data: bytes) -> None:
            nonlocal writer
            if writer is None:
                writer = ArchiveWriter(files.fresh_name(folder, "pages", ".warc.zst"), dictionary, level)
            writer.add(data)
            if writer.bytes >= archive_bytes:
                done.append(writer.close())
                writer = None

        def settle() -> None:  # the sample is complete: build the dictionary and write what was held back
            nonlocal dictionary
            dictionary = build_dictionary(held, dictionary_bytes)
            for x in held:
                put(x)
            held.clear()

        for batch in batches:
            for page_id, url, html, digest, leads in zip(*(batch[c].array for c in ("page_id", "url", "html", "digest", "leads"))):
                page_id = None if pd.isna(page_id) else int(page_id)
                leads = None if pd.isna(leads) else int(leads)
                data = record(page_id, None if pd.isna(url) else url, html.encode(), digest, leads, leads is not None and leads != page_id)
                if dictionary is not None:
                    put(data)
                    continue
                held.append(data)
                held_bytes += len(data)
                if held_bytes >= sample_bytes:
                    settle()
        if held:
            settle()
        if writer is not None:
            done.append(writer.close())
        yield pd.DataFrame(done, columns=["archive", "records", "bytes"])

    return materialize(planned.mapInPandas(write, "archive string, records long, bytes long"), "warc-manifest")


def read_archives(manifest: DataFrame, payload: bool = True) -> DataFrame:
    """Every record of the archives in ``manifest``: its headers and, if asked for, the payload of responses."""
    columns = ["page_id", "url"] + ["payload"] * payload + ["payload_bytes", "payload_digest", "record_type", "refers_to"]
    schema = "page_id long, url string, " + "payload binary, " * payload + "payload_bytes long, payload_digest string, record_type string, refers_to long"

    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for uri in batch["archive"]:
                rows, size = [], 0
                for data in read_records(uri):
                    rows.append(parse(data))
                    size += len(data)
                    if size >= 8 << 20:
                        yield _frame(rows, columns)
                        rows, size = [], 0
                if rows:
                    yield _frame(rows, columns)

    return manifest.select("archive").repartition(max(1, manifest.count()), "archive").mapInPandas(read, schema)


def _frame(rows: list[dict], columns: list[str]) -> pd.DataFrame:
    out = pd.DataFrame({c: [r[c] for r in rows] for c in columns})
    for c in ("page_id", "refers_to"):
        out[c] = pd.array([r[c] for r in rows], dtype="Int64")
    return out


def archive_pages(pages: DataFrame, folder: str | None = None, least: int = 1000) -> DataFrame:
    """Write all pages to archives in the shared folder, then return what reading them back gives."""
    folder = folder or scratch_path(pages.sparkSession, "warc")
    return read_archives(write_archives(plan_records(pages, least), folder), payload=False)
