"""WARC archives: a writer of one gzip member per record, and a reader that salvages damaged archives.

The reader checks every record: member checksum, version line, header block, lengths, block and payload digests.  After a
failed check it searches for the next member (or, in plain archives, the next version line) that starts a valid record, goes
on there, and logs the bytes between as a quarantined gap.  It reads by offset, so memory follows the longest record.

Archives are written below a shared folder under names of their own for every task attempt; only files that a finished
task lists in the manifest are read, so lost executors and repeated tasks leave nothing wrong behind.

Cases: NULL html is an empty payload; NULL, odd or very long urls become a urn; a NULL page_id ranks below all others and comes back
NULL; rows repeated with one page_id and payload are all responses where that page_id is the largest.  Payloads under
``REVISIT_BYTES`` are always responses.  An empty table writes no archive and gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import pyarrow as pa
from pyarrow import fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from readbins import runtime

REVISIT_BYTES = 1000
ROLL_BYTES = 64 << 20
#: In the query, the first of this many records of an archive is followed by a torn copy of itself.
TEAR = 1000
DATE = "2024-01-01T00:00:00Z"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
BLOCK = 256 << 10
HEADER_LIMIT = 1 << 20
#: Longer urls become a urn, so that no record is written that reading would reject.
URL_LIMIT = HEADER_LIMIT // 2
_ID_SPACE, _NULL_SPACE = 0x7265616462696E73, 0x7265616462696E00


def record_id(page_id: int | None) -> str:
    """A URI that holds the page id."""
    high, low = (_NULL_SPACE, 0) if page_id is None else (_ID_SPACE, page_id & (1 << 64) - 1)
    return f"<urn:uuid:{uuid.UUID(int=high << 64 | low)}>"


def page_of(uri: str) -> int | None:
    value = uuid.UUID(uri.strip("<>").removeprefix("urn:uuid:")).int
    low = value & (1 << 64) - 1
    return None if value >> 64 == _NULL_SPACE else low - (1 << 64) if low >> 63 else low


def sha1_label(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def hex_digest(label: str) -> str:
    return base64.b32decode(label.removeprefix("sha1:")).hex()


def make_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None = None, revisit: bool = False) -> bytes:
    """One uncompressed record: a response with its payload, or a revisit without."""
    uri = url if url and len(url.encode()) <= URL_LIMIT and not re.search(r"[\x00-\x20\x7f]", url) else f"urn:page:{page_id}"
    digest = sha1_label(payload)
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if revisit else http + payload
    head = [
        "WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {record_id(page_id)}", f"WARC-Date: {DATE}", f"WARC-Target-URI: {uri}",
        f"WARC-Payload-Digest: {digest}", f"WARC-Block-Digest: {sha1_label(block)}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}",
    ]
    if revisit:
        head += [f"WARC-Profile: {REVISIT_PROFILE}", f"WARC-Refers-To: {record_id(refers_to)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def gzip_member(data: bytes) -> bytes:
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    return packer.compress(data) + packer.flush()


def with_roles(pages: DataFrame, least: int = REVISIT_BYTES) -> DataFrame:
    """page_id, url, payload, revisit, refers_to: of equal payloads of ``least`` bytes the largest page_id responds."""
    held = pages.select("page_id", "url", F.coalesce(F.col("html").cast("binary"), F.lit(b"")).alias("payload"))
    held = held.withColumns({"digest": F.sha1("payload"), "bytes": F.octet_length("payload").cast("long")})
    heads = held.filter(F.col("bytes") >= least).groupBy("digest", "bytes").agg(F.max("page_id").alias("head"))
    joined = held.join(heads, ["digest", "bytes"], "left")
    again = F.col("head").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("head"))
    return joined.select("page_id", "url", "payload", again.alias("revisit"), F.when(again, F.col("head")).alias("refers_to"))


def write_archives(records: DataFrame, folder: str, roll_bytes: int = ROLL_BYTES, compress: bool = True, tear: int = 0) -> DataFrame:
    """Writes (page_id, url, payload, revisit, refers_to) as archives below ``folder``; the manifest (path, records, bytes, torn).

    With ``tear``, the first of every ``tear`` records of an archive is followed by half of itself, as a writer leaves it
    that was cut off and began again; ``torn`` counts them.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, path = pafs.FileSystem.from_uri(folder)
        out, name, count, size, torn, done = None, "", 0, 0, 0, []
        for batch in batches:
            for r in batch.to_pylist():
                data = make_record(r["page_id"], r["url"], r["payload"], r["refers_to"], r["revisit"])
                data = gzip_member(data) if compress else data
                if out is None:
                    store.create_dir(path, recursive=True)
                    name = f"part-{uuid.uuid4().hex}.warc" + ".gz" * compress
                    out, count, size = store.open_output_stream(f"{path}/{name}", compression=None), 0, 0
                    torn = 0
                out.write(data)
                count, size = count + 1, size + len(data)
                if tear and count % tear == 1 % tear:
                    out.write(data[: len(data) // 2])
                    torn, size = torn + 1, size + len(data) // 2
                if size >= roll_bytes:
                    out.close()
                    done.append((f"{folder}/{name}", count, size, torn))
                    out = None
        if out is not None:
            out.close()
            done.append((f"{folder}/{name}", count, size, torn))
        if done:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in map(list, zip(*done, strict=True))], ["path", "records", "bytes", "torn"])

    return runtime.cut(records.select("page_id", "url", "payload", "revisit", "refers_to").mapInArrow(run, "path string, records long, bytes long, torn long"), "manifest")


@dataclass
class Found:
    """A valid record, or a quarantined gap (``reason`` set)."""

    offset: int
    end: int
    headers: dict[str, str] = field(default_factory=dict)
    payload: bytes = b""
    reason: str | None = None


class BadRecord(ValueError):
    """A failed check."""


def parse_record(data: bytes) -> tuple[dict[str, str], bytes, int]:
    """(headers, payload, length) of the record at the start of ``data``; raises BadRecord."""
    if not data.startswith(b"WARC/1."):
        raise BadRecord("no version line")
    stop = data.find(b"\r\n\r\n")
    if stop < 0 or stop > HEADER_LIMIT:
        raise BadRecord("header block has no end")
    headers = {}
    for line in data[:stop].split(b"\r\n")[1:]:
        name, colon, value = line.partition(b":")
        if not colon:
            raise BadRecord("header line without a colon")
        headers[name.decode("latin-1").strip().lower()] = value.decode("utf-8", "replace").strip()
    size = headers.get("content-length", "")
    if not re.fullmatch(r"[0-9]{1,15}", size) or "warc-type" not in headers or "warc-record-id" not in headers:
        raise BadRecord("a named field is missing")
    block = data[stop + 4 : stop + 4 + int(size)]
    end = stop + 4 + int(size)
    if len(block) < int(size) or data[end : end + 4] != b"\r\n\r\n":
        raise BadRecord("block is shorter or longer than its length")
    if "warc-block-digest" in headers and headers["warc-block-digest"] != sha1_label(block):
        raise BadRecord("block digest differs")
    payload = block.partition(b"\r\n\r\n")[2] if headers.get("content-type", "").startswith("application/http") else block
    if headers["warc-type"] == "response" and "warc-payload-digest" in headers and headers["warc-payload-digest"] != sha1_label(payload):
        raise BadRecord("payload digest differs")
    return headers, payload, end + 4


class SalvageReader:
    """Valid records and gaps of one archive, in order."""

    def __init__(self, source, size: int):
        self.source, self.size = source, size

    def _read(self, at: int, n: int) -> bytes:
        self.source.seek(at)
        return self.source.read(max(0, min(n, self.size - at)))

    def _member(self, at: int, only_start: bool = False) -> tuple[bytes, int]:
        """(content, end) of the gzip member at ``at``."""
        unpacker, parts, place = zlib.decompressobj(31), [], at
        while not unpacker.eof:
            raw = self._read(place, BLOCK)
            if not raw:
                raise BadRecord("member is cut short")
            place += len(raw)
            try:
                parts.append(unpacker.decompress(raw, 64) if only_start else unpacker.decompress(raw))
            except zlib.error as e:
                raise BadRecord("member does not unpack") from e
            if only_start:
                return parts[0], place
        return b"".join(parts), place - len(unpacker.unused_data)

    def _plain(self, at: int) -> tuple[dict[str, str], bytes, int]:
        n = 64 << 10
        while True:
            head = self._read(at, n)
            stop = head.find(b"\r\n\r\n")
            if stop >= 0 or len(head) < n or n > HEADER_LIMIT:
                break
            n *= 4
        size = re.search(rb"(?im)^content-length:[ \t]*([0-9]{1,15})\r?$", head[: max(stop, 0)])
        return parse_record(self._read(at, stop + 8 + int(size[1])) if size else head)

    def _one(self, at: int) -> Found:
        start = self._read(at, 7)
        if start[:3] == b"\x1f\x8b\x08":
            data, end = self._member(at)
            headers, payload, used = parse_record(data)
            if used != len(data):
                raise BadRecord("member holds more than one record")
            return Found(at, end, headers, payload)
        if start == b"WARC/1.":
            headers, payload, used = self._plain(at)
            return Found(at, at + used, headers, payload)
        raise BadRecord("neither a member nor a version line")

    def _candidates(self, at: int) -> Iterator[int]:
        """Places from ``at`` on where a member or a version line may start."""
        pattern, keep = re.compile(rb"\x1f\x8b\x08|WARC/1\."), 8
        place = max(0, at - 1)
        while place < self.size:
            raw = self._read(place, (1 << 20) + keep)
            for m in pattern.finditer(raw):
                if m.start() < (1 << 20) and place + m.start() >= at:
                    yield place + m.start()
            place += 1 << 20
            place -= 1 if place < self.size else 0

    def _resume(self, at: int) -> Found | None:
        last = -1
        for place in self._candidates(at):
            if place <= last:
                continue
            last = place
            try:
                if self._read(place, 3) == b"\x1f\x8b\x08" and not self._member(place, only_start=True)[0].startswith(b"WARC/1."):
                    continue
                return self._one(place)
            except BadRecord:
                continue
        return None

    def __iter__(self) -> Iterator[Found]:
        at = 0
        while at < self.size:
            try:
                found = self._one(at)
            except BadRecord as e:
                found = self._resume(at + 1)
                yield Found(at, found.offset if found else self.size, reason=str(e))
                if found is None:
                    return
            yield found
            at = found.end


RECORDS = "path string, offset long, length long, reason string, type string, page_id long, url string, payload_bytes long, payload_digest string, header_digest string, refers_to long, payload binary"


def read_archives(manifest: DataFrame, keep_payload: bool = True) -> DataFrame:
    """RECORDS of every valid record and every gap (reason set) of the archives in ``manifest`` (path)."""

    def rows(path: str) -> Iterator[tuple]:
        store, inner = pafs.FileSystem.from_uri(path)
        with store.open_input_file(inner) as source:
            for f in SalvageReader(source, source.size()):
                if f.reason:
                    yield path, f.offset, f.end - f.offset, f.reason, None, None, None, None, None, None, None, None
                    continue
                h = f.headers
                try:
                    page, refers = page_of(h["warc-record-id"]), page_of(h["warc-refers-to"]) if "warc-refers-to" in h else None
                except ValueError:
                    page = refers = None
                label = h.get("warc-payload-digest")
                yield path, f.offset, f.end - f.offset, None, h["warc-type"], page, h.get("warc-target-uri"), len(f.payload), hashlib.sha1(f.payload).hexdigest(), hex_digest(label) if label else None, refers, f.payload if keep_payload else None

    kinds = [pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary()]
    names = [x.split()[0] for x in RECORDS.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def batch_of(held):
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*held, strict=True), kinds, strict=True)], names)

        for batch in batches:
            for path in batch["path"].to_pylist():
                held, size = [], 0
                for row in rows(path):
                    held.append(row)
                    size += row[7] or 0
                    if len(held) >= 2000 or size > 8 << 20:
                        yield batch_of(held)
                        held, size = [], 0
                if held:
                    yield batch_of(held)

    tasks = max(1, runtime.default_parallelism(manifest.sparkSession))
    return manifest.select("path").repartition(tasks).mapInArrow(run, RECORDS)


def gaps(records: DataFrame) -> DataFrame:
    """The quarantine log: path, offset, length, reason."""
    return records.filter("reason is not null").select("path", "offset", "length", "reason")


def accounts(manifest: DataFrame, records: DataFrame) -> DataFrame:
    """path, written, torn, recovered, lost, gaps, gap_bytes of every archive: what was written against what was read back."""
    read = records.groupBy("path").agg(F.sum(F.col("reason").isNull().cast("long")).alias("recovered"), F.sum(F.col("reason").isNotNull().cast("long")).alias("gaps"), F.sum(F.when(F.col("reason").isNotNull(), F.col("length")).otherwise(0)).alias("gap_bytes"))
    torn = F.col("torn") if "torn" in manifest.columns else F.lit(0)
    both = manifest.select("path", F.col("records").alias("written"), torn.alias("torn")).join(read, "path", "left").na.fill(0, ["recovered", "gaps", "gap_bytes"])
    return both.withColumn("lost", F.col("written") - F.col("recovered"))


def check_complete(manifest: DataFrame, records: DataFrame) -> None:
    """Raises, naming some archives, unless every record of the manifest was recovered and the gaps are its torn places."""
    short = accounts(manifest, records).filter("lost <> 0 or gaps <> torn").orderBy("path").limit(5).collect()
    if short:
        raise RuntimeError(f"archives with lost records: {[r.asDict() for r in short]}")


def op9_warc_salvage(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = runtime.table(spark, sf_dir, "pages").select("page_id", "url", "html")
    manifest = write_archives(with_roles(pages), runtime.scratch_path(spark, "warc"), tear=TEAR)
    records = runtime.cut(read_archives(manifest, keep_payload=False).drop("payload"), "warc-records")
    check_complete(manifest, records)
    records = records.filter("reason is null")
    full = records.filter("type = 'response'").select(F.col("page_id").alias("head"), F.col("payload_digest").alias("head_digest"), F.col("payload_bytes").alias("head_bytes")).filter(F.col("head_bytes") >= REVISIT_BYTES).distinct()
    revisit = F.col("type") == "revisit"
    joined = records.join(full, revisit & (F.col("refers_to") == F.col("head")) & (F.col("header_digest") == F.col("head_digest")), "left")
    return joined.select(
        "page_id",
        F.when(revisit, F.col("head_bytes")).otherwise(F.col("payload_bytes")).alias("payload_bytes"),
        F.when(revisit, F.col("header_digest")).otherwise(F.col("payload_digest")).alias("payload_digest"),
        F.col("type").alias("record_type"),
        F.when(revisit, F.col("refers_to")).alias("refers_to"),
    )


OP9_SQL = f"""
with p as (select page_id, coalesce(html, '') as html, strlen(coalesce(html, ''))::bigint as payload_bytes, sha1(coalesce(html, '')) as payload_digest from pages),
h as (select payload_digest, payload_bytes, max(page_id) as head from p where payload_bytes >= {REVISIT_BYTES} group by all)
select page_id, payload_bytes, payload_digest, case when head is not null and page_id is distinct from head then 'revisit' else 'response' end as record_type,
    case when head is not null and page_id is distinct from head then head end as refers_to
from p left join h using (payload_digest, payload_bytes)
"""
