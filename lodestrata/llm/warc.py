"""WARC archives: a writer with revisit records for equal payloads, and a reader that salvages damaged files.

Every page becomes one record, a gzip member of its own. Of pages with equal payloads of at least
`min_bytes` bytes the one with the smallest page_id is a response, the others revisit it. Null html is an
empty payload. Rows that repeat that page_id with that payload are responses too. A null page_id never
refers or is referred to. An empty table gives no files and an empty result.

The reader checks lengths and digests. After a failed check it looks for the next member (or version line
in plain files) that holds a valid record, goes on there, and reports the bytes between as a gap.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from itertools import islice

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bit_filter, frame_of_filter, get_blob, keep, put_blob, shared_path

VERSION, MEMBER = b"WARC/1.1", b"\x1f\x8b\x08"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
FILE_BYTES, CHUNK, ROWS = 16 << 20, 1 << 14, 512


def sha1_base32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def record_id(page_id: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'page:{page_id}:{digest}')}>"


def make_record(page_id, url, payload: bytes, refers_to=None, compress: bool = True) -> bytes:
    digest = sha1_base32(payload)
    block = HTTP + (payload if refers_to is None else b"")
    head = {
        "WARC-Type": "response" if refers_to is None else "revisit",
        "WARC-Record-ID": record_id(page_id, digest),
        "WARC-Date": "1970-01-01T00:00:00Z",
        "WARC-Target-URI": " ".join((url or "").split()),
        "WARC-Payload-Digest": f"sha1:{digest}",
        "WARC-Block-Digest": f"sha1:{sha1_base32(block)}",
        "WARC-Payload-Length": len(payload),
        "WARC-Page-Id": page_id,
        "WARC-Refers-To": None if refers_to is None else record_id(refers_to, digest),
        "WARC-Refers-To-Page-Id": refers_to,
        "WARC-Profile": None if refers_to is None else PROFILE,
        "Content-Type": "application/http; msgtype=response",
        "Content-Length": len(block),
    }
    data = VERSION + b"\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head.items() if v is not None).encode() + b"\r\n" + block + b"\r\n\r\n"
    if not compress:
        return data
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    return packer.compress(data) + packer.flush()


class Damaged(ValueError):
    pass


def parse_record(data: bytes, at: int = 0) -> tuple[dict, int]:
    """The checked record that begins at `at`, and where it ends."""
    end = data.find(b"\r\n\r\n", at)
    if not data.startswith(b"WARC/1.", at) or end < 0:
        raise Damaged("no version line")
    head = {}
    for line in data[at:end].split(b"\r\n")[1:]:
        name, colon, value = line.partition(b":")
        if not colon or any(c < 32 and c != 9 for c in line):
            raise Damaged("bad header line")
        head[name.strip().lower().decode("latin-1")] = value.strip().decode("utf-8", "replace")
    try:
        size = int(head["content-length"])
    except (KeyError, ValueError):
        raise Damaged("no length") from None
    block = data[end + 4 : end + 4 + size]
    if size < 0 or len(block) < size or data[end + 4 + size : end + 8 + size] != b"\r\n\r\n":
        raise Damaged("cut short")
    if "warc-block-digest" in head and head["warc-block-digest"] != f"sha1:{sha1_base32(block)}":
        raise Damaged("block digest differs")
    payload = block.partition(b"\r\n\r\n")[2] if "http" in head.get("content-type", "") else block
    if head.get("warc-type") == "response" and head.get("warc-payload-digest", "").startswith("sha1:") and head["warc-payload-digest"] != f"sha1:{sha1_base32(payload)}":
        raise Damaged("payload digest differs")
    return {"head": head, "payload": payload}, end + 8 + size


def member_at(data: bytes, at: int) -> tuple[dict, int]:
    if not data.startswith(MEMBER, at):
        raise Damaged("no member")
    unpacker, view, parts = zlib.decompressobj(31), memoryview(data), []
    try:
        while not unpacker.eof and at < len(data):
            parts.append(unpacker.decompress(view[at : at + CHUNK]))
            at = min(at + CHUNK, len(data))
    except zlib.error as error:
        raise Damaged(str(error)) from None
    if not unpacker.eof:
        raise Damaged("member cut short")
    raw = b"".join(parts)
    record, end = parse_record(raw)
    if end != len(raw):
        raise Damaged("more than one record in a member")
    return record, at - len(unpacker.unused_data)


def salvage(data: bytes):
    """Yields ('record', offset, end, record) and ('gap', offset, end, reason), covering every byte."""
    packed = data.startswith(b"\x1f\x8b") or MEMBER in data and not data.startswith(b"WARC/")
    mark, one = (MEMBER, member_at) if packed else (b"WARC/1.", parse_record)
    at = 0
    while at < len(data):
        try:
            record, end = one(data, at)
            yield "record", at, end, record
            at = end
            continue
        except Damaged as error:
            reason, begin = str(error), at
        while True:
            at = data.find(mark, at + 1)
            if at < 0:
                at = len(data)
                break
            try:
                one(data, at)
                break
            except Damaged:
                continue
        yield "gap", begin, at, reason


def link_revisits(pages: DataFrame, min_bytes: int = 0, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(page_id, url, payload, refers_to). Only pages whose digest may repeat are shuffled.

    Digests are counted with partial aggregation; those that repeat go into a bitmap of fixed size, and
    pages outside it are responses at once. The others meet the least id of their digest by a join.
    """
    light = pages.select(F.col(id_col).cast("bigint").alias("page_id"), F.coalesce(F.col(url_col).cast("string"), F.lit("")).alias("url"), F.coalesce(F.col(html_col).cast("string"), F.lit("")).alias("payload"))
    light = light.withColumn("sha", F.unhex(F.sha1(F.col("payload").cast("binary"))))
    firsts = light.where(F.octet_length("payload") >= min_bytes).groupBy("sha").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    firsts = keep(firsts, "first-pages")  # stored, so that the rows of a hot payload are split in the join
    packed = bit_filter(firsts, "sha")
    bits = len(packed) * 8
    slot = F.pmod(F.xxhash64("sha"), F.lit(bits))
    flagged = light.withColumn("slot", slot).withColumn("filter_no", F.floor(F.col("slot") / 32768)).join(F.broadcast(frame_of_filter(pages.sparkSession, packed)), "filter_no")
    at = F.pmod(F.col("slot"), F.lit(32768))
    byte = F.conv(F.hex(F.substring("filter_bits", (F.floor(at / 8) + 1).cast("int"), F.lit(1))), 16, 10).cast("int")
    flagged = flagged.withColumn("maybe", F.getbit(byte, F.pmod(at, F.lit(8)).cast("int")) == 1)
    alone = flagged.where(~F.col("maybe")).select("page_id", "url", "payload", F.lit(None).cast("bigint").alias("refers_to"))
    same = flagged.where("maybe").select("page_id", "url", "payload", "sha").join(firsts, "sha", "left")
    big = F.octet_length("payload") >= min_bytes
    refers = F.when(big & F.col("page_id").isNotNull() & (F.col("page_id") != F.col("first")), F.col("first"))
    return alone.unionByName(same.select("page_id", "url", "payload", refers.alias("refers_to")))


def write(pages: DataFrame, folder: str | None = None, min_bytes: int = 0, **columns) -> DataFrame:
    """Writes archives and returns their list: path, records, n_bytes. Only listed files count."""
    folder = folder or shared_path(pages.sparkSession, "warc")

    def work(batches):
        data, n, files = [], 0, []

        def close():
            nonlocal data, n
            if data:
                name = f"{folder}/pages-{uuid.uuid4().hex}.warc.gz"
                put_blob(name, b"".join(data))
                files.append((name, n, sum(map(len, data))))
            data, n = [], 0

        held = 0
        for b in batches:
            for page, url, html, refers in zip(*(b.column(k) for k in range(4))):
                record = make_record(page.as_py(), url.as_py(), html.as_py().encode(), refers.as_py())
                data.append(record)
                n, held = n + 1, held + len(record)
                if held > FILE_BYTES:
                    close()
                    held = 0
        close()
        for row in files:
            yield pa.RecordBatch.from_arrays([pa.array([v]) for v in row], ["path", "records", "n_bytes"])

    return keep(link_revisits(pages, min_bytes, **columns).mapInArrow(work, "path string, records bigint, n_bytes bigint"), "warc-list")


def _rows(listing: DataFrame, make, schema: str, names: list[str]) -> DataFrame:
    n = int(listing.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def work(batches):
        for b in batches:
            for path in b.column(0).to_pylist():
                found = filter(None, (make(path, x) for x in salvage(get_blob(path))))
                while rows := list(islice(found, ROWS)):
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows), types)], names)

    probe = listing.sparkSession.createDataFrame([], schema)
    kinds = {"bigint": pa.int64(), "string": pa.string(), "binary": pa.binary()}
    types = pa.schema([(f.name, kinds[f.dataType.simpleString()]) for f in probe.schema.fields])
    return listing.select("path").repartition(n, "path").mapInArrow(work, schema)


def _number(text: str | None) -> int | None:
    return int(text) if text is not None and text.lstrip("-").isdigit() else None


def read(listing: DataFrame, with_payload: bool = False) -> DataFrame:
    """Records of the listed archives: page_id, url, payload_bytes, payload_digest, record_type, refers_to."""

    def make(path, found):
        kind, at, end, record = found
        if kind != "record":
            return None
        head = record["head"]
        row = (_number(head.get("warc-page-id")), head.get("warc-target-uri"), _number(head.get("warc-payload-length")), head.get("warc-payload-digest", "")[5:], head.get("warc-type"), _number(head.get("warc-refers-to-page-id")), path, at)
        return row + ((record["payload"],) if with_payload else ())

    names = ["page_id", "url", "payload_bytes", "payload_digest", "record_type", "refers_to", "path", "record_offset"] + ["payload"] * with_payload
    schema = "page_id bigint, url string, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, path string, record_offset bigint" + ", payload binary" * with_payload
    return _rows(listing, make, schema, names)


def gaps(listing: DataFrame) -> DataFrame:
    """Quarantined byte ranges of the listed archives: path, gap_offset, gap_bytes, reason."""

    def make(path, found):
        kind, at, end, reason = found
        return (path, at, end - at, reason) if kind == "gap" else None

    return _rows(listing, make, "path string, gap_offset bigint, gap_bytes bigint, reason string", ["path", "gap_offset", "gap_bytes", "reason"])


def digest(pages: DataFrame) -> DataFrame:
    return read(write(pages)).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
