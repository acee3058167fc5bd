"""WARC archives: writing, reading, and revisit resolution by payload digest."""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator
from typing import BinaryIO, NamedTuple

import pandas as pd
from pyarrow import fs
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import dropped, fresh_path, removed, written

#: A new archive file starts after so many records or bytes before compression.
FILE_RECORDS, FILE_BYTES, LEVEL = 4096, 96 << 20, 6
#: Payloads below this size are never made revisits.
LEAST_PAYLOAD = 0
#: Fixed values of the format.
VERSION = b"WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"

INDEX = "page_id long, url string, payload_digest string, payload_bytes long, file string, start long, size long"


class Record(NamedTuple):
    headers: dict[str, str]
    block: bytes

    @property
    def payload(self) -> bytes:
        """The block without its HTTP header."""
        return self.block.partition(b"\r\n\r\n")[2]


def payload_digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_id(page_id: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}:{digest}')}>"


def packed(headers: dict[str, str], block: bytes) -> bytes:
    """One record as a gzip member of its own."""
    lines = [VERSION, *(f"{k}: {v}".encode() for k, v in headers.items() if v is not None), b"Content-Length: %d" % len(block)]
    worker = zlib.compressobj(LEVEL, wbits=31)
    return worker.compress(b"\r\n".join(lines) + b"\r\n\r\n" + block + b"\r\n\r\n") + worker.flush()


def unpacked(raw: bytes) -> Record:
    """The record in the bytes of a decompressed member."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    first, *lines = head.split(b"\r\n")
    if not first.startswith(b"WARC/"):
        raise ValueError("not a WARC record")
    headers = {k.strip().decode(): v.strip().decode() for k, _, v in (line.partition(b":") for line in lines)}
    return Record(headers, rest[: int(headers["Content-Length"])])


def members(source: BinaryIO, chunk: int = 1 << 20) -> Iterator[bytes]:
    """The decompressed gzip members of a stream, one at a time."""
    worker, parts, raw = zlib.decompressobj(31), [], b""
    while raw or (raw := source.read(chunk)):
        parts.append(worker.decompress(raw))
        raw = b""
        if worker.eof:
            yield b"".join(parts)
            raw, worker, parts = worker.unused_data, zlib.decompressobj(31), []
    if any(parts):
        raise ValueError("the archive ends inside a record")


class Archive:
    """Writes archive files into a folder of any store that pyarrow knows, and rolls over to new ones.

    A file has a name of its own until it is whole, then takes its final one, which depends on the task
    alone: a task that runs again replaces what it wrote before.
    """

    def __init__(self, folder: str, name: str) -> None:
        self.store, self.root = fs.FileSystem.from_uri(folder)
        self.name, self.number, self.out = name, 0, None
        self.store.create_dir(self.root, recursive=True)

    def add(self, headers: dict[str, str], block: bytes) -> tuple[str, int, int]:
        if self.out is None:
            self.file = f"{self.name}-{self.number:05d}.warc.gz"
            self.part = f"{self.root}/.{self.file}.{uuid.uuid4().hex}"
            self.out, self.at, self.raw, self.records = self.store.open_output_stream(self.part, compression=None), 0, 0, 0
        data = packed(headers, block)
        self.out.write(data)
        start, self.at, self.raw, self.records, name = self.at, self.at + len(data), self.raw + len(block), self.records + 1, self.file
        if self.records >= FILE_RECORDS or self.raw >= FILE_BYTES:
            self.close()
        return name, start, len(data)

    def close(self) -> None:
        if self.out is not None:
            self.out.close()
            target = f"{self.root}/{self.file}"
            if self.store.get_file_info(target).type == fs.FileType.File:
                self.store.delete_file(target)
            self.store.move(self.part, target)
            self.out, self.number = None, self.number + 1


def written_archives(pages: DataFrame, folder: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """Write a response record per row and return the index of the records, one row each.

    The payload is the html in UTF-8, empty for null. A null url becomes ``about:blank``; a null id is
    left out of the record's headers. Nothing is shuffled: each task writes the rows it reads.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        archive = Archive(folder, f"pages-{TaskContext.get().partitionId():06d}")
        for batch in batches:
            rows = []
            for page, url, html in zip(batch["p"], batch["u"], batch["h"], strict=True):
                payload = (html or "").encode("utf-8", "surrogatepass")
                digest, page, url = payload_digest(payload), None if pd.isna(page) else int(page), (url or "about:blank").replace("\r", "%0D").replace("\n", "%0A")
                rows.append((page, url, digest, len(payload), *archive.add(response_headers(page, url, digest), HTTP + payload)))
            out = pd.DataFrame(rows, columns=[c.split(" ")[0] for c in INDEX.split(", ")])
            yield out.astype({"page_id": "Int64"})
        archive.close()

    source = pages.select(F.col(id_col).cast("long").alias("p"), F.col(url_col).alias("u"), F.col(html_col).alias("h"))
    return written(source.mapInPandas(run, INDEX), "warc-index")


def response_headers(page: int | None, url: str, digest: str) -> dict[str, str]:
    return {"WARC-Type": "response", "WARC-Record-ID": record_id(page, digest), "WARC-Date": "1970-01-01T00:00:00Z", "WARC-Target-URI": url, "WARC-Payload-Digest": f"sha1:{digest}", "Content-Type": "application/http;msgtype=response", "X-Page-Id": None if page is None else str(page)}


def resolved(index: DataFrame, least: int = LEAST_PAYLOAD) -> DataFrame:
    """``index`` with ``origin`` and ``origin_url``: of the records with equal payloads, the one of the greatest id, null where the record itself stays.

    Only headers are shuffled, by digest; the greatest id of a digest is found in part before the
    shuffle, and the join back splits a digest that very many records share.
    """
    groups = index.where(F.col("payload_bytes") >= least).groupBy("payload_digest", "payload_bytes").agg(F.max("page_id").alias("origin"), F.max_by("url", "page_id").alias("origin_url"), F.count("*").alias("n")).where("n > 1 and origin is not null")
    met = index.join(groups.drop("n"), ["payload_digest", "payload_bytes"], "left")
    stays = F.col("origin").isNull() | F.coalesce(F.col("page_id") == F.col("origin"), F.lit(False))
    return met.withColumn("origin", F.when(~stays, F.col("origin"))).withColumn("origin_url", F.when(~stays, F.col("origin_url")))


def deduplicated_archives(index: DataFrame, source: str, folder: str, least: int = LEAST_PAYLOAD) -> DataFrame:
    """Write the archives of ``source`` anew into ``folder`` with fresh headers, and return ``file, records``.

    A record whose payload an other one keeps becomes a revisit without payload that names it; all
    others stay responses. Each source file is rewritten by one task, in its order.
    """
    plan = resolved(index, least)
    n_files = index.select("file").distinct().count()

    def run(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("start")
        archive = Archive(folder, group["file"].iloc[0].removesuffix(".warc.gz"))
        store, root = fs.FileSystem.from_uri(source)
        files: dict[str, int] = {}
        with store.open_input_file(f"{root}/{group['file'].iloc[0]}") as raw:
            for r in group.itertuples():
                page = None if pd.isna(r.page_id) else int(r.page_id)
                if pd.isna(r.origin):
                    record = unpacked(zlib.decompress(raw.read_at(r.size, r.start), 31))
                    headers, block = response_headers(page, r.url, r.payload_digest), record.block
                else:
                    headers, block = response_headers(page, r.url, r.payload_digest), HTTP
                    headers |= {"WARC-Type": "revisit", "WARC-Profile": PROFILE, "WARC-Refers-To": record_id(int(r.origin), r.payload_digest), "WARC-Refers-To-Target-URI": r.origin_url, "WARC-Refers-To-Date": headers["WARC-Date"]}
                name, _, _ = archive.add(headers, block)
                files[name] = files.get(name, 0) + 1
        archive.close()
        return pd.DataFrame({"file": list(files), "records": list(files.values())}).astype({"records": "int64"})

    dealt = plan.repartition(max(1, n_files), "file")  # a count of its own: file names are too short for adaptive plans to judge by
    return written(dealt.groupBy("file").applyInPandas(run, "file string, records long"), "warc-files")


def read_archives(files: DataFrame, folder: str, payloads: bool = False) -> DataFrame:
    """A row per record of the archives named in ``files.file``: ids, type, digest, size, what it refers to.

    Digest and size are those of the payload as read; a revisit has the digest of its header and no size.
    With ``payloads`` the payload comes last. A file is streamed, never held whole.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        store, root = fs.FileSystem.from_uri(folder)
        for batch in batches:
            for name in batch["file"]:
                rows, held = [], 0
                with store.open_input_stream(f"{root}/{name}", compression=None) as source:
                    for raw in members(source):
                        h, block = unpacked(raw)
                        body, revisit = Record(h, block).payload, h["WARC-Type"] == "revisit"
                        digest = h["WARC-Payload-Digest"].removeprefix("sha1:") if revisit else payload_digest(body)
                        rows.append((int(h["X-Page-Id"]) if "X-Page-Id" in h else None, h["WARC-Record-ID"], h["WARC-Target-URI"], h["WARC-Type"], digest, None if revisit else len(body), h.get("WARC-Refers-To"), body if payloads else None))
                        held += len(body) * payloads
                        if len(rows) >= 2000 or held > 16 << 20:
                            yield _table(rows, payloads)
                            rows, held = [], 0
                if rows:
                    yield _table(rows, payloads)

    schema = "page_id long, record_id string, url string, record_type string, payload_digest string, payload_bytes long, refers_to_id string" + ", payload binary" * payloads
    return files.select("file").repartition(max(1, files.count()), "file").mapInPandas(run, schema)


def _table(rows: list[tuple], payloads: bool) -> pd.DataFrame:
    out = pd.DataFrame(rows, columns=["page_id", "record_id", "url", "record_type", "payload_digest", "payload_bytes", "refers_to_id", "payload"])
    out = out.astype({"page_id": "Int64", "payload_bytes": "Int64"})
    return out if payloads else out.drop(columns="payload")


def resolved_pages(pages: DataFrame, least: int = LEAST_PAYLOAD, folder: str | None = None) -> DataFrame:
    """Write ``pages`` as archives, deduplicate those, read them back, and join revisits to their originals.

    ``page_id, payload_bytes, payload_digest, record_type, refers_to`` per page. Of records with equal
    payloads of ``least`` bytes or more, the one of the greatest id is the response and the others revisit
    it. Rows without an id revisit like others but are never referred to; a group without any id stays
    as responses. Rows that repeat the greatest id of a group all stay responses. An empty table gives an
    empty table; columns besides ``page_id``, ``url`` and ``html`` are ignored. The deduplicated archives
    stay in ``folder`` if one is named, else they go once they have been read back; the first ones always go.
    """
    spark = pages.sparkSession
    raw, clean = fresh_path(spark, "warc-raw"), folder or fresh_path(spark, "warc")
    index = written_archives(pages, raw)
    files = deduplicated_archives(index, raw, clean, least)
    read = written(read_archives(files, clean), "warc-read")
    dropped(index, files)
    for path in (raw,) if folder else (raw, clean):
        removed(spark, path)
    origins = read.where("record_type = 'response'").groupBy("payload_digest", "record_id").agg(F.max("page_id").alias("refers_to"), F.max("payload_bytes").alias("full"))
    origins = origins.withColumnRenamed("record_id", "refers_to_id")
    met = read.join(origins, ["payload_digest", "refers_to_id"], "left")
    return met.select("page_id", F.coalesce("payload_bytes", "full").alias("payload_bytes"), "payload_digest", "record_type", "refers_to")
