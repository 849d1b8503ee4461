"""WARC archives: write, normalise, read.

Writing compresses a whole file as one gzip stream (monolithic). The normaliser inflates such a file once, in chunks,
rewrites every record as a gzip member of its own and writes a sidecar index of offsets beside it; the reader
fetches single members by that index. Files lie in the shared folder and are reached through pyarrow.fs, so any store it knows will do.
Each attempt of a task writes files of its own names; only files listed in the manifest of the attempts that succeeded are read, so a
lost executor leaves at worst an unlisted file. A task holds one record at a time; files roll at ROLL_BYTES.

Defined results: a null html is an empty payload; a null url leaves the target header out; records without page_id are identified as `none`; repeated
pages are records each, and equal payloads of at least REVISIT_BYTES point to the smallest page_id (rows that repeat that page_id too are
responses); an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.llm.common import delete, materialise, scratch_path

REVISIT_BYTES = 100
ROLL_BYTES = 64 << 20
CHUNK = 1 << 20
DATE = "2000-01-01T00:00:00Z"  # fixed, so that archives are reproducible; a crawl passes its own
MANIFEST = "path string, records bigint"
INDEX = "path string, offset bigint, length bigint, record_id string, record_type string"
RESULT = "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint"


def _urn(page_id: int | None) -> str:
    return f"<urn:page:{'none' if page_id is None else page_id}>"


def _page(urn: str | None) -> int | None:
    tail = (urn or "").strip("<>").rpartition(":")[2]
    return int(tail) if tail.lstrip("-").isdigit() else None


def record(page_id, url, payload: bytes, digest: str, n_bytes: int, first, date: str = DATE) -> bytes:
    """One WARC record; a revisit of page `first` if that is given, without payload."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % n_bytes
    body = http if first is not None else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'response' if first is None else 'revisit'}", f"WARC-Record-ID: {_urn(page_id)}", f"WARC-Date: {date}"]
    if url is not None:
        head.append("WARC-Target-URI: " + "".join(c if c > " " else "%%%02X" % ord(c) for c in url))
    if first is not None:
        head += [f"WARC-Refers-To: {_urn(first)}", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    head += [f"WARC-Payload-Digest: sha256:{digest}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(body)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + body + b"\r\n\r\n"


def headers(raw: bytes) -> dict[str, str]:
    return {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in raw.decode("utf-8", "replace").split("\r\n")[1:])}


def split_records(chunks: Iterator[bytes]) -> Iterator[tuple[bytes, dict[str, str]]]:
    """Whole records of an inflated stream, with their headers."""
    held = bytearray()
    need, head = None, None
    for chunk in chunks:
        held += chunk
        while True:
            if need is None:
                end = held.find(b"\r\n\r\n")
                if end < 0:
                    break
                head = headers(bytes(held[:end]))
                need = end + 4 + int(head["content-length"]) + 4
            if len(held) < need:
                break
            yield bytes(held[:need]), head
            del held[:need]
            need = None
    if held.strip():
        raise ValueError("the archive ends within a record")


def inflate(source, chunk: int = CHUNK) -> Iterator[bytes]:
    """The bytes of a gzip file, one member or many, in pieces of bounded size."""
    z = zlib.decompressobj(31)
    while data := source.read(chunk):
        while data:
            yield z.decompress(data, 4 * chunk)
            data = z.unconsumed_tail or z.unused_data
            if z.eof:
                z = zlib.decompressobj(31)
    yield z.flush()


def _store(path: str):
    from pyarrow.fs import FileSystem

    return FileSystem.from_uri(path)


def write_monolithic(records: DataFrame, folder: str, level: int = 1) -> DataFrame:
    """Manifest of whole-file gzip archives. records: page_id, url, html, digest, n_bytes, first_id."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = _store(folder)
        fs.create_dir(base, recursive=True)
        out, z, name, size, n = None, None, "", 0, 0
        listed: list[tuple[str, int]] = []

        def close():
            out.write(z.flush())
            out.close()
            listed.append((f"{folder}/{name}", n))

        for batch in batches:
            for row in zip(*(batch.column(c) for c in ("page_id", "url", "html", "digest", "n_bytes", "first_id")), strict=True):
                page, url, html, digest, n_bytes, first = (x.as_py() for x in row)
                if out is None:
                    name = f"{uuid.uuid4().hex}.warc.gz"
                    out, z, size, n = fs.open_output_stream(f"{base}/{name}", compression=None), zlib.compressobj(level, wbits=31), 0, 0
                raw = record(page, url, (html or "").encode(), digest, n_bytes, first)
                out.write(z.compress(raw))
                size, n = size + len(raw), n + 1
                if size >= ROLL_BYTES:
                    close()
                    out = None
        if out is not None:
            close()
        yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in listed], t) for i, t in ((0, pa.string()), (1, pa.int64()))], ["path", "records"])

    return records.mapInArrow(run, MANIFEST)


def normalise(manifest: DataFrame, folder: str, level: int = 6) -> DataFrame:
    """Rewrites each archive with a gzip member for each record and a sidecar index beside it; returns the manifest of the new archives."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = _store(folder)
        fs.create_dir(base, recursive=True)
        for batch in batches:
            for path in batch.column("path").to_pylist():
                source, inner = _store(path)
                name, at, n = f"{uuid.uuid4().hex}.warc.gz", 0, 0
                with source.open_input_stream(inner, compression=None) as f, fs.open_output_stream(f"{base}/{name}", compression=None) as out, fs.open_output_stream(f"{base}/{name}.idx", compression=None) as side:
                    for raw, head in split_records(inflate(f)):
                        z = zlib.compressobj(level, wbits=31)
                        member = z.compress(raw) + z.flush()
                        out.write(member)
                        side.write(f"{at} {len(member)} {head.get('warc-record-id', '')} {head.get('warc-type', '')}\n".encode())
                        at, n = at + len(member), n + 1
                yield pa.RecordBatch.from_arrays([pa.array([f"{folder}/{name}"]), pa.array([n], pa.int64())], ["path", "records"])

    return manifest.mapInArrow(run, MANIFEST)


def read_index(manifest: DataFrame) -> DataFrame:
    """(path, offset, length, record_id, record_type) of every record, from the sidecar of each archive. A sidecar that lists fewer or more records than its archive has is an error."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, n in zip(batch.column("path").to_pylist(), batch.column("records").to_pylist(), strict=True):
                fs, inner = _store(path)
                with fs.open_input_stream(f"{inner}.idx", compression=None) as f:
                    rows = [line.split(" ") for line in f.read().decode().splitlines()]
                if len(rows) != n:
                    raise ValueError(f"{path}.idx lists {len(rows)} records of {n}")
                columns = [pa.array([path] * n), *(pa.array([int(r[i]) for r in rows], pa.int64()) for i in (0, 1)), *(pa.array([r[i] for r in rows], pa.string()) for i in (2, 3))]
                yield pa.RecordBatch.from_arrays(columns, ["path", "offset", "length", "record_id", "record_type"])

    return manifest.mapInArrow(run, INDEX)


def read_records(index: DataFrame) -> DataFrame:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to), each record fetched by its offset."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        opened, f = None, None
        for batch in batches:
            rows = []
            for path, at, n in zip(*(batch.column(c).to_pylist() for c in ("path", "offset", "length")), strict=True):
                if path != opened:
                    fs, inner = _store(path)
                    opened, f = path, fs.open_input_file(inner)
                raw = zlib.decompress(f.read_at(n, at), 31)
                top, _, rest = raw.partition(b"\r\n\r\n")
                head = headers(top)
                http, _, payload = rest[:-4].partition(b"\r\n\r\n")
                revisit = head["warc-type"] == "revisit"
                size = int(headers(http)["content-length"]) if revisit else len(payload)
                digest = head["warc-payload-digest"].removeprefix("sha256:") if revisit else hashlib.sha256(payload).hexdigest()
                rows.append((_page(head["warc-record-id"]), size, digest, head["warc-type"], _page(head.get("warc-refers-to"))))
            kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kinds[k]) for k in range(5)], ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])

    return index.mapInArrow(run, RESULT)


def with_first(pages: DataFrame) -> DataFrame:
    """Pages with digest, n_bytes and first_id: the page of which a row is a revisit, else null."""
    payload = F.coalesce("html", F.lit(""))
    rows = pages.select("page_id", "url", payload.alias("html"), F.sha2(payload.cast("binary"), 256).alias("digest"), F.octet_length(payload).cast("bigint").alias("n_bytes"))
    large = rows.where(F.col("n_bytes") >= REVISIT_BYTES)
    firsts = large.groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).where("n > 1").drop("n")
    first = F.when((F.col("n_bytes") >= REVISIT_BYTES) & (F.col("first") != F.col("page_id")), F.col("first"))
    return rows.join(firsts, "digest", "left").select("page_id", "url", "html", "digest", "n_bytes", first.alias("first_id"))


def archive_round_trip(pages: DataFrame) -> DataFrame:
    """Write pages as monolithic archives, normalise them, and read every record back through the sidecar indexes."""
    folder = scratch_path(pages.sparkSession, "warc")
    manifest = materialise(write_monolithic(with_first(pages), f"{folder}/raw"), "warc-manifest")
    files = max(1, manifest.count())
    members = materialise(normalise(manifest.repartition(files, "path"), f"{folder}/members"), "warc-members")
    delete(pages.sparkSession, f"{folder}/raw")
    return read_records(read_index(members.repartition(files, "path")))
