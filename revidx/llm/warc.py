"""WARC archives: a writer and a salvage reader.

The writer makes one record per row; of rows with equal payloads (of some size) the one with the
smallest key is a response and the others revisit it without a payload. Spark's own committed
text writer puts the records into files, each record a gzip member (an empty member parts them)
or, uncompressed, parted by the format's own two line ends: a lost executor leaves no half file.

The reader goes through a file's bytes member by member (or record by record). Where a check
fails (gzip's sum, the version line, the headers, the length, a payload digest) it searches for
the next member or version line that passes, goes on from there, and reports the bytes between as
a gap with the reason. Damage costs the records it touches and no others.

Null payloads are empty. Equal keys with equal payloads give equal records, one a response.
Tables without rows give archives without records. Extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from revidx.llm.common import Shelf, ship, spread_join

ship(__name__)

#: Fixed values of the formats: gzip's magic, an empty gzip member, WARC's version lines and line ends.
MAGIC = b"\x1f\x8b\x08"
EMPTY_MEMBER = b"\x1f\x8b\x08\x00\x00\x00\x00\x00\x00\xff\x03\x00\x00\x00\x00\x00\x00\x00\x00\x00"
VERSION = re.compile(rb"WARC/1\.[01]\r\n")
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"

RECORD = "kind string, record_key bigint, refers_to bigint, uri string, payload_bytes bigint, payload_digest string, payload binary, file string, start bigint, length bigint, inner_start bigint, inner_length bigint, reason string"


def classify(pages: DataFrame, least_bytes: int = 100, key: str = "page_id", body: str = "html", url: str = "url") -> DataFrame:
    """(record_key, uri, payload, refers_to): refers_to is set where the row revisits the first row of its payload.

    Payload groups are found on (digest, key) alone; rows with payloads shuffle once, by key.
    """
    payload = F.coalesce(F.col(body), F.lit("")).cast("binary")
    rows = pages.select(F.col(key).cast("bigint").alias("record_key"), F.coalesce(F.col(url), F.lit("")).alias("uri"), payload.alias("payload"))
    narrow = rows.where(F.octet_length("payload") >= least_bytes).select("record_key", F.unhex(F.sha2("payload", 256)).alias("digest"))
    narrow = Shelf(pages.sparkSession, "warc-digests").keep(narrow, "narrow")
    first = narrow.groupBy("digest").agg(F.min("record_key").alias("refers_to"), F.count("*").alias("n")).where("n > 1")
    again = spread_join(narrow, first.drop("n"), "digest", F.col("record_key")).where(F.col("record_key") > F.col("refers_to")).select("record_key", "digest", "refers_to").distinct()
    joined = rows.withColumn("digest", F.unhex(F.sha2("payload", 256))).join(again, ["record_key", "digest"], "left")
    return joined.select("record_key", "uri", "payload", "refers_to")


def build_record(key: int | None, uri: str, payload: bytes, refers_to: int | None) -> bytes:
    """One record, without the two line ends that follow it."""
    digest = hashlib.sha256(payload).hexdigest()
    body = b"" if refers_to is not None else payload
    lines = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <urn:page:{'' if key is None else key}>", "WARC-Date: 1970-01-01T00:00:00Z"]
    lines += ["WARC-Target-URI: " + re.sub(r"[\x00-\x1f\x7f]", lambda m: f"%{ord(m[0]):02X}", uri)]
    if refers_to is not None:
        lines += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {PROFILE}"]
    lines += [f"WARC-Payload-Digest: sha256:{digest}", f"X-Payload-Length: {len(payload)}", "Content-Type: application/octet-stream", f"Content-Length: {len(body)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + body


def gzip_member(data: bytes, level: int = 6) -> bytes:
    squeeze = zlib.compressobj(level, zlib.DEFLATED, 31)
    return squeeze.compress(data) + squeeze.flush()


def _build(gzip: bool):
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            keys, uris, bodies, firsts = (batch.column(i) for i in range(4))
            out = []
            for i in range(batch.num_rows):
                record = build_record(keys[i].as_py(), uris[i].as_py(), bodies[i].as_py(), firsts[i].as_py())
                out.append(gzip_member(record + b"\r\n\r\n") if gzip else record)
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], ["record"])

    return run


def write_warc(records: DataFrame, path: str, gzip: bool = True, records_per_file: int = 20_000) -> None:
    """Write the rows of classify() as archives at `path`."""
    made = records.select("record_key", "uri", "payload", "refers_to").mapInArrow(_build(gzip), "record binary")
    # a cast from binary keeps all bytes; this encoding makes the separator bytes, too, come out as they are
    separator = EMPTY_MEMBER.decode("latin-1") if gzip else "\r\n\r\n"
    options = {"lineSep": separator, "encoding": "ISO-8859-1", "compression": "none", "maxRecordsPerFile": records_per_file}
    made.select(F.col("record").cast("string").alias("value")).write.mode("overwrite").options(**options).text(path)


#: The reason of a record that is kept although its digest could not be checked.
UNCHECKED = "the digest is not checked"


def _digest_agrees(named: str, block: bytes, fields: dict) -> bool | None:
    """Whether algorithm:digest, in hex or base32, is that of the block's payload; None if that cannot be told.

    The payload of an HTTP message is its body; where that is sent in chunks or cut short, only agreement tells.
    """
    algorithm, colon, digest = named.partition(":")
    make = {"sha1": hashlib.sha1, "sha256": hashlib.sha256, "sha512": hashlib.sha512, "md5": hashlib.md5}.get(algorithm.strip().lower().replace("-", ""))
    if not colon or make is None:
        return None
    payload, sure = block, b"warc-truncated" not in fields
    if fields.get(b"content-type", b"").lower().startswith(b"application/http"):
        head, gap, payload = block.partition(b"\r\n\r\n")
        sure = sure and bool(gap) and b"transfer-encoding:" not in head.lower()
    own, digest = make(payload), digest.strip()
    size = own.digest_size
    if len(digest) == 2 * size:
        agrees = own.hexdigest() == digest.lower()
    elif len(digest.rstrip("=")) == -(-8 * size // 5):
        agrees = base64.b32encode(own.digest()).decode().rstrip("=") == digest.rstrip("=").upper()
    else:
        return None
    return True if agrees else False if sure else None


def _parse_record(data: bytes, at: int) -> tuple[dict, int] | str:
    """The record at `at` and where it ends, or why there is none."""
    head = VERSION.match(data, at)
    if not head:
        return "no version line"
    stop = data.find(b"\r\n\r\n", at)
    if stop < 0:
        return "headers do not end"
    fields = {}
    for line in data[head.end() : stop].split(b"\r\n"):
        name, colon, value = line.partition(b":")
        if not colon:
            return "a header line without a colon"
        fields[name.strip().lower()] = value.strip()
    length = fields.get(b"content-length", b"")
    if not length.isdigit():
        return "no content length"
    begin, end = stop + 4, stop + 4 + int(length)
    if data[end : end + 4] != b"\r\n\r\n":
        return "the length does not lead to the record's end"
    payload = data[begin:end]
    named = fields.get(b"warc-payload-digest", b"").decode("latin-1")
    digest = named.rpartition(":")[2].lower()
    kind = fields.get(b"warc-type", b"").decode("latin-1")
    checked = _digest_agrees(named, payload, fields) if kind == "response" and digest else True
    if checked is False:
        return "the payload has another digest"

    def key(name: bytes):
        found = re.fullmatch(rb"<urn:page:(-?\d+)>", fields.get(name, b""))
        return int(found[1]) if found else None

    size = fields.get(b"x-payload-length", b"")
    return {"kind": kind, "record_key": key(b"warc-record-id"), "refers_to": key(b"warc-refers-to"), "uri": fields.get(b"warc-target-uri", b"").decode("utf-8", "replace"), "payload_bytes": len(payload) if kind != "revisit" or not size.isdigit() else int(size), "payload_digest": digest or hashlib.sha256(payload).hexdigest(), "payload": payload} | ({} if checked else {"reason": UNCHECKED}), end + 4


def _inflate(data: bytes, at: int, step: int = 1 << 16) -> tuple[bytes, int] | str:
    """The gzip member at `at` and where it ends, or why there is none. Bytes are taken some at a time."""
    view, unpack, out, end = memoryview(data), zlib.decompressobj(31), [], at
    try:
        while not unpack.eof and end < len(data):
            out.append(unpack.decompress(view[end : end + step]))
            end = min(end + step, len(data))
    except zlib.error as e:
        return f"gzip: {e}"
    return (b"".join(out), end - len(unpack.unused_data)) if unpack.eof else "gzip: the member does not end"


def _salvage_plain(data: bytes, base: int = 0):
    """Records and gaps of uncompressed bytes."""
    at = gap = 0
    reason = ""
    while at < len(data):
        found = _parse_record(data, at)
        if isinstance(found, str):
            reason = reason or found
            following = VERSION.search(data, at + 1)
            at = following.start() if following else len(data)
            continue
        if gap < at:
            yield {"kind": "gap", "start": base + gap, "length": at - gap, "reason": reason}
        yield found[0] | {"start": base + at, "length": found[1] - at}
        at = gap = found[1]
        reason = ""
    if gap < len(data):
        yield {"kind": "gap", "start": base + gap, "length": len(data) - gap, "reason": reason}


def salvage(data: bytes):
    """Records and quarantined gaps of one archive's bytes, in order. Gzip members are tried where their magic stands.

    start and length are places in the file. Of a member that is not one record as a whole they are the member's, and
    inner_start and inner_length say where in its inflated bytes the record or the gap is.
    """
    if not data.startswith(MAGIC) and not (MAGIC in data and not VERSION.search(data)):
        yield from _salvage_plain(data)
        return
    at = gap = 0
    reason = ""
    while at < len(data):
        found = _inflate(data, at)
        if isinstance(found, str):
            reason = reason or found
            at = data.find(MAGIC, at + 1)
            at = len(data) if at < 0 else at
            continue
        if gap < at:
            yield {"kind": "gap", "start": gap, "length": at - gap, "reason": reason}
        reason = ""
        rows = list(_salvage_plain(found[0]))
        for x in rows:
            inner = {"inner_start": x["start"], "inner_length": x["length"]} if len(rows) > 1 or x["kind"] == "gap" else {}
            yield x | {"start": at, "length": found[1] - at} | inner | ({"reason": "in a member: " + x["reason"]} if x["kind"] == "gap" else {})
        at = gap = found[1]
    if gap < len(data):
        yield {"kind": "gap", "start": gap, "length": len(data) - gap, "reason": reason}


_NAMES = [x.split()[0] for x in RECORD.split(", ")]


def _salvage(with_payload: bool):
    def run(batches):
        import pyarrow as pa

        kinds = {"record_key": pa.int64(), "refers_to": pa.int64(), "payload_bytes": pa.int64(), "start": pa.int64(), "length": pa.int64(), "inner_start": pa.int64(), "inner_length": pa.int64(), "payload": pa.binary()}

        def batch_of(rows):
            return pa.RecordBatch.from_arrays([pa.array([x.get(n) for x in rows], kinds.get(n, pa.string())) for n in _NAMES], _NAMES)

        for batch in batches:
            for file, content in zip(batch.column("path"), batch.column("content"), strict=True):
                rows, held, name = [], 0, file.as_py()
                for x in salvage(content.as_py()):
                    if x["kind"] == "response":  # what is counted is what was read
                        x |= {"payload_bytes": len(x["payload"]), "payload_digest": hashlib.sha256(x["payload"]).hexdigest()}
                    held += len(x.get("payload") or b"")
                    rows.append(x | {"file": name} | ({} if with_payload else {"payload": None}))
                    if len(rows) >= 5_000 or held > 8_000_000:
                        yield batch_of(rows)
                        rows, held = [], 0
                if rows:
                    yield batch_of(rows)

    return run


def read_warc(spark: SparkSession, path: str, with_payload: bool = True) -> DataFrame:
    """Records and gaps of all archives at `path`: kind is the record's type, or gap. One file is read by one task."""
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path)
    return files.select("path", "content").mapInArrow(_salvage(with_payload), RECORD)


def gaps(records: DataFrame) -> DataFrame:
    """The quarantine log."""
    return records.where(F.col("kind") == "gap").select("file", "start", "length", "inner_start", "inner_length", "reason")


def is_record() -> Column:
    return F.col("kind") != "gap"
