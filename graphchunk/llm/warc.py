"""WARC archives compressed with Zstandard: one frame per record, the dictionary in a leading skippable frame.

Writing.  Which pages are revisits is decided on page ids and digests alone; payloads stay in their tasks, but for those that a bit
set marks as possible revisits, which are dealt out by page and digest, so that copies of one page do not meet.  Each task turns its
pages into archives: first the skippable frame with the dictionary, then a frame per record.  The frames leave through Spark's own text
writer, whose output committer makes the files safe against lost tasks and which reaches every store that Spark reaches.  Its line
separator is set to an empty skippable frame, so that every file is a valid Zstandard stream.  The writer begins a new file after
``ROWS`` lines; an archive whose frames have ``ARCHIVE_BYTES`` bytes before that is filled up with empty lines, so that no archive is
larger than that and one record.

Reading.  Each archive is one row of the ``binaryFile`` source.  The reader takes the dictionary from the leading skippable
frame, walks the frames by their own headers, decodes one record per frame, and checks version line, mandatory headers, record
type, Content-Length, block terminator, payload digest, and that revisits carry no payload.  A fault raises an error that names the
archive and the byte position.

Defined results.  A null html is an empty payload.  A null page_id is written as an empty URI part and read back as null.
A URL is read back as written, with CR, LF and % unescaped.  Repeated rows give repeated records; where several rows have the largest page_id of equal payloads, all of them are responses.
Empty tables give no archives and an empty result.  Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.skew import salted_join
from ..plans.storage import exists, materialise, new_path, remove, small_batches, tidy
from .substring_dedup import NO_ID, bitset, marked

#: Fixed values of the archive format: magic number of the dictionary's skippable frame, and of an empty one.
DICTIONARY_MAGIC = 0x184D2A5D
SEPARATOR = "P*M\x18\x00\x00\x00\x00"
VERSION = b"WARC/1.1"
FRAME_MAGIC = b"\x28\xb5\x2f\xfd"
DATE = "2024-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
ROWS, ARCHIVE_BYTES = 2048, 16 << 20
MANDATORY = ("WARC-Type", "WARC-Record-ID", "WARC-Date", "Content-Length")


class ArchiveError(ValueError):
    """An archive that does not keep to the format."""


def resolved(pages: DataFrame, least: int = 1000) -> DataFrame:
    """page_id, url, payload (bytes), payload_digest, record_type and refers_to of pages (page_id, url, html)."""
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    digest = F.sha1("payload").alias("payload_digest")
    rows = pages.select("page_id", "url", payload.alias("payload")).select("page_id", "url", "payload", digest)
    key = [F.coalesce(F.col("page_id"), F.lit(NO_ID)).cast("long").alias("doc"), F.xxhash64("payload_digest").alias("th")]
    narrow = pages.select("page_id", payload.alias("payload")).select("page_id", digest, F.octet_length("payload").alias("n")).where(F.col("n") >= least)
    narrow = materialise(narrow.select("page_id", "payload_digest"), "digests")
    chosen = materialise(narrow.groupBy("payload_digest").agg(F.max("page_id").alias("response_id"), F.count(F.lit(1)).alias("copies")).where("copies > 1"), "responses")
    known = salted_join(narrow, chosen, ["payload_digest"], "copies", ["page_id"])
    other = F.col("response_id").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("response_id"))
    revisits = materialise(known.where(other).select(*key, F.col("payload_digest").alias("_digest"), F.col("response_id").alias("refers_to")).distinct(), "revisits")
    bits = materialise(bitset(revisits), "revisit-bits")
    keyed = rows.select("*", *key)
    plain = marked(keyed, bits, False).withColumn("refers_to", F.lit(None).cast("long"))
    maybe = marked(keyed, bits, True).join(revisits, ["doc", "th"], "left")
    maybe = maybe.withColumn("refers_to", F.when(F.col("_digest") == F.col("payload_digest"), F.col("refers_to"))).drop("_digest")
    kind = F.when(F.col("refers_to").isNotNull(), "revisit").otherwise("response").alias("record_type")
    names = ["page_id", "url", "payload", "payload_digest", kind, "refers_to"]
    return plain.select(*names).unionByName(maybe.select(*names))


def dictionary(pages: DataFrame, samples: int = 256, sample_bytes: int = 16384, size: int = 65536) -> bytes:
    """A compression dictionary trained on ``samples`` pages chosen by hash; at most samples * sample_bytes reach the driver.

    It only affects the archives' size.  Tables too small to train on get the samples' own bytes as a raw dictionary.
    """
    # the ids are chosen first, so that no task sends texts that are not
    worded = pages.where("html <> ''").select("page_id", F.xxhash64("page_id").alias("h"))
    picked = [r["page_id"] for r in worded.orderBy("h", "page_id").limit(samples).collect() if r["page_id"] is not None]
    texts = [r["s"].encode() for r in pages.where(F.col("page_id").isin(picked)).select("page_id", F.substring("html", 1, sample_bytes).alias("s")).where("s <> ''").orderBy("page_id", "s").limit(samples).collect()] if picked else []
    try:
        return zstandard.train_dictionary(size, texts, threads=1).as_bytes()
    except zstandard.ZstdError:
        return b"".join(texts)[:size] or b"WARC/1.1\r\nWARC-Type: response\r\n"


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, kind: str, refers_to: int | None) -> bytes:
    """One WARC record.  Line breaks in a URL are percent-encoded so that they cannot end its header."""
    target = (url or "").replace("%", "%25").replace("\r", "%0D").replace("\n", "%0A")
    block = b"" if kind == "revisit" else payload
    head = [VERSION.decode(), f"WARC-Type: {kind}", f"WARC-Record-ID: <urn:page:{'' if page_id is None else page_id}>", f"WARC-Date: {DATE}", f"WARC-Target-URI: {target}", f"WARC-Payload-Digest: sha1:{digest}", f"X-Payload-Length: {len(payload)}"]
    if kind == "revisit":
        head += [f"WARC-Profile: {PROFILE}", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    head += ["Content-Type: text/html; charset=utf-8", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def skippable(magic: int, content: bytes) -> bytes:
    return struct.pack("<II", magic, len(content)) + content


def write_archives(pages: DataFrame, path: str, trained: bytes, level: int = 3, least: int = 1000) -> None:
    """Write archives of bounded size under ``path``; pages has page_id, url, html."""

    small_batches(pages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = zstandard.ZstdCompressor(level=level, dict_data=zstandard.ZstdCompressionDict(trained), write_content_size=True, write_checksum=True)
        lines = held = 0
        for batch in batches:
            out = []
            for row in zip(*(batch.column(c) for c in ("page_id", "url", "payload", "payload_digest", "record_type", "refers_to"))):
                frame = packer.compress(record(*(x.as_py() for x in row)))
                if held and held + len(frame) > ARCHIVE_BYTES:
                    out += [b""] * (ROWS - lines)
                    lines = held = 0
                if not lines:
                    out.append(skippable(DICTIONARY_MAGIC, trained))
                out.append(frame)
                lines, held = (lines or 1) + 1, held + len(frame)
                if lines == ROWS:
                    lines = held = 0
            yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], names=["frame"])

    frames = resolved(pages, least).mapInArrow(run, "frame binary")
    frames.select(F.col("frame").cast("string").alias("value")).write.option("lineSep", SEPARATOR).option("maxRecordsPerFile", ROWS).text(path)


def frames_of(data: bytes) -> Iterator[tuple[int, bytes, bytes | None]]:
    """(position, frame, dictionary) of each compressed frame; skippable frames are passed over."""
    at, trained = 0, None
    while at < len(data):
        magic = data[at : at + 4]
        if len(magic) == 4 and 0x184D2A50 <= struct.unpack("<I", magic)[0] <= 0x184D2A5F:
            if at + 8 > len(data):
                raise ArchiveError(f"byte {at}: cut skippable frame")
            n = struct.unpack_from("<I", data, at + 4)[0]
            content = data[at + 8 : at + 8 + n]
            if len(content) < n:
                raise ArchiveError(f"byte {at}: cut skippable frame")
            if at == 0 and struct.unpack("<I", magic)[0] == DICTIONARY_MAGIC:
                try:
                    trained = zstandard.ZstdDecompressor().decompress(content) if content[:4] == FRAME_MAGIC else content
                except zstandard.ZstdError as e:
                    raise ArchiveError(f"byte {at}: dictionary: {e}") from e
            at += 8 + n
            continue
        if magic != FRAME_MAGIC:
            raise ArchiveError(f"byte {at}: no Zstandard frame")
        end = at + frame_length(data, at)
        yield at, data[at:end], trained
        at = end


def frame_length(data: bytes, at: int) -> int:
    """Length of the frame at ``at``, from its header and the headers of its blocks."""
    try:
        head = zstandard.frame_header_size(data[at : at + 18])
    except zstandard.ZstdError as e:
        raise ArchiveError(f"byte {at}: {e}") from e
    pos = at + head
    while True:
        if pos + 3 > len(data):
            raise ArchiveError(f"byte {at}: cut frame")
        bits = int.from_bytes(data[pos : pos + 3], "little")
        last, kind, size = bits & 1, (bits >> 1) & 3, bits >> 3
        if kind == 3:
            raise ArchiveError(f"byte {pos}: reserved block type")
        pos += 3 + (1 if kind == 1 else size)
        if last:
            break
    pos += 4 * (data[at + 4] >> 2 & 1)  # content checksum
    if pos > len(data):
        raise ArchiveError(f"byte {at}: cut frame")
    return pos - at


def parse(raw: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and block of one decoded record, checked."""
    head, mark, rest = raw.partition(b"\r\n\r\n")
    lines = head.split(b"\r\n")
    if not mark or lines[0] != VERSION:
        raise ArchiveError("no WARC version line or header end")
    headers: dict[str, str] = {}
    for line in lines[1:]:
        try:
            name, colon, value = line.decode().partition(": ")
        except UnicodeDecodeError as e:
            raise ArchiveError("header is not UTF-8") from e
        if not colon or name in headers:
            raise ArchiveError(f"bad or repeated header {name!r}")
        headers[name] = value
    for name in MANDATORY:
        if name not in headers:
            raise ArchiveError(f"no {name}")
    n = _whole(headers["Content-Length"], "Content-Length")
    block = rest[:n]
    if len(block) != n or rest[n:] != b"\r\n\r\n":
        raise ArchiveError("Content-Length does not fit the record")
    kind = headers["WARC-Type"]
    if kind not in ("response", "revisit"):
        raise ArchiveError(f"record type {kind}")
    if kind == "revisit" and (n or "WARC-Refers-To" not in headers):
        raise ArchiveError("revisit with a payload or without its response")
    if "WARC-Payload-Digest" not in headers:
        raise ArchiveError("no WARC-Payload-Digest")
    if kind == "response" and headers["WARC-Payload-Digest"] != "sha1:" + hashlib.sha1(block).hexdigest():
        raise ArchiveError("payload digest does not fit the payload")
    return headers, block


def _whole(text: str, what: str) -> int:
    if not text.isascii() or not text.isdigit():
        raise ArchiveError(f"{what} {text!r} is no whole number")
    return int(text)


def _number(urn: str) -> int | None:
    if not (urn.startswith("<urn:page:") and urn.endswith(">")):
        raise ArchiveError(f"record id {urn!r}")
    body = urn[10:-1]
    sign = -1 if body.startswith("-") else 1
    return sign * _whole(body.removeprefix("-"), "page id") if body else None


def records_of(archive: str, data: bytes) -> Iterator[tuple[int, tuple, bytes]]:
    """(position, (page id, url, payload bytes, digest, type, refers to), block) of each record; any fault is an ArchiveError."""
    reader, at = None, 0
    try:
        for at, frame, trained in frames_of(data):
            if reader is None:
                reader = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(trained)) if trained else zstandard.ZstdDecompressor()
            h, block = parse(reader.decompress(frame))
            url = h.get("WARC-Target-URI", "").replace("%0A", "\n").replace("%0D", "\r").replace("%25", "%")
            refers = _number(h["WARC-Refers-To"]) if h["WARC-Type"] == "revisit" else None
            size = _whole(h["X-Payload-Length"], "X-Payload-Length") if "X-Payload-Length" in h else len(block)
            yield at, (_number(h["WARC-Record-ID"]), url, size, h["WARC-Payload-Digest"].removeprefix("sha1:"), h["WARC-Type"], refers), block
    except (ArchiveError, zstandard.ZstdError) as e:
        raise ArchiveError(f"{archive}, byte {at}: {e}") from e


READ_SCHEMA = "archive string, position long, page_id long, url string, payload binary, payload_bytes long, payload_digest string, record_type string, refers_to long"


def read_archives(spark: SparkSession, path: str, payloads: bool = True) -> DataFrame:
    """One row per record of all archives under ``path`` (``payloads``: whether to return the payload bytes too)."""
    if not exists(spark, path):
        return spark.createDataFrame([], READ_SCHEMA)
    small_batches(spark)
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("path", "content")
    names = [x.split(" ")[0] for x in READ_SCHEMA.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        schema = pa.schema([("archive", pa.string()), ("position", pa.int64()), ("page_id", pa.int64()), ("url", pa.string()), ("payload", pa.binary()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64())])
        for batch in batches:
            for i in range(batch.num_rows):
                archive, data = batch.column(0)[i].as_py(), batch.column(1)[i].as_py()
                rows, held = [], 0
                for at, row, block in records_of(archive, data):
                    rows.append((archive, at, *row[:2], block if payloads else None, *row[2:]))
                    held += len(block)
                    if len(rows) >= 4096 or held > 8 << 20:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), schema.types)], schema=schema)
                        rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), schema.types)], schema=schema)

    return files.mapInArrow(run, READ_SCHEMA).select(*names)


@tidy
def op5_warc_zstd(spark, sf_dir):
    """Query: write the pages' archives, then read them back."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    path = new_path(spark, "warc")
    write_archives(pages, path, dictionary(pages))
    out = materialise(read_archives(spark, path, payloads=False).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"), "warc-read")
    remove(spark, path)  # all of it has been read back
    return out
