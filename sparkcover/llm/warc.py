"""WARC archives compressed with Zstandard: writer and reader.

An archive is a skippable frame that holds the dictionary, then one Zstandard frame per record.
The dictionary is trained on a bounded sample of payloads (``DICTIONARY_SAMPLE``); it only affects size. Of records
with equal payloads of at least ``REVISIT_BYTES`` bytes, the one with the smallest id is written as response, the
others as revisits without a body. Rows are dealt to archives by a hash of their id, so an archive holds about
``ARCHIVE_ROWS`` rows whatever the input. Files are written under a temporary name and moved, so a task that runs
again writes the same file again. Reading goes through Spark's ``binaryFile`` source, one archive per row.

The reader checks the skippable frame, the frame's end, the WARC version line, the length of the block, the HTTP length and,
for responses, the digest of the payload; a fault raises ``ValueError`` that names the archive and the offset.

Edge cases: null payloads are empty; a null id is kept (it has no target line) and never is what others refer to unless
all are null; repeated rows and ids: of rows that tie as smallest, the one written first by hash order is the
response; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import struct
import uuid
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkcover.runtime import free_shuffles, materialize, scratch_path

REVISIT_BYTES = 100
ARCHIVE_ROWS = 1024
DICTIONARY_SAMPLE = 400
DICTIONARY_BYTES = 16384
LEVEL = 3
#: Groups of copies that may be broadcast, some 60 bytes each; more are joined by a shuffle.
BROADCAST_ROWS = 500_000

# Fixed values of the formats.
SKIPPABLE = 0x184D2A5D
ZSTD_MAGIC = b"\x28\xb5\x2f\xfd"
VERSION = b"WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"

SCHEMA = "page_id long, url string, record_type string, payload_bytes long, payload_digest string, refers_to long, payload binary, archive string"


def train_dictionary(samples: list[bytes]) -> bytes:
    """A dictionary of the samples, or none where they are too few to train on."""
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples).as_bytes() if len(samples) >= 16 else b""
    except zstandard.ZstdError:
        return b""


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None, response: bool) -> bytes:
    """The bytes of one record. A revisit keeps the digest and the length of the payload that it leaves out."""
    body = b"" if not response else payload
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http + body
    name = "null" if page_id is None else str(page_id)
    lines = [
        ("WARC-Type", "response" if response else "revisit"),
        ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, f'{name}:{digest}')}>"),
        ("WARC-Date", "1970-01-01T00:00:00Z"),
        ("WARC-Target-URI", f"urn:page:{name}"),
        ("WARC-Payload-Digest", f"sha256:{digest}"),
        ("Content-Type", "application/http;msgtype=response"),
        ("Content-Length", str(len(block))),
    ]
    if url is not None:
        lines.append(("WARC-Source-URI", url.encode("utf-8").hex()))
    if not response:
        lines += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To-Target-URI", f"urn:page:{'null' if refers_to is None else refers_to}")]
    head = VERSION + b"\r\n" + "".join(f"{k}: {v}\r\n" for k, v in lines).encode() + b"\r\n"
    return head + block + b"\r\n\r\n"


def archive(records: Iterator[bytes], dictionary: bytes) -> Iterator[bytes]:
    """The dictionary's frame, then a frame for each record."""
    yield struct.pack("<II", SKIPPABLE, len(dictionary)) + dictionary
    args = {"dict_data": zstandard.ZstdCompressionDict(dictionary)} if dictionary else {}
    packer = zstandard.ZstdCompressor(level=LEVEL, write_checksum=True, write_content_size=True, **args)
    for r in records:
        yield packer.compress(r)


def frames(content: bytes, where: str = "") -> Iterator[tuple[int, bytes]]:
    """(offset, record) of each frame of an archive."""
    if len(content) < 8:
        raise ValueError(f"{where}: no leading frame")
    magic, size = struct.unpack_from("<II", content)
    if magic != SKIPPABLE or len(content) < 8 + size:
        raise ValueError(f"{where}: the leading frame is no dictionary frame")
    held = content[8 : 8 + size]
    if held[:4] == ZSTD_MAGIC:
        held = zstandard.ZstdDecompressor().decompress(held)
    args = {"dict_data": zstandard.ZstdCompressionDict(held)} if held else {}
    unpacker, at = zstandard.ZstdDecompressor(**args), 8 + size
    view = memoryview(content)
    while at < len(content):
        one = unpacker.decompressobj()
        got, here = [], at
        try:
            while not one.eof and here < len(content):
                got.append(one.decompress(view[here : here + 65536]))
                here += min(65536, len(content) - here)
        except zstandard.ZstdError as e:
            raise ValueError(f"{where} at {at}: {e}") from e
        if not one.eof:
            raise ValueError(f"{where} at {at}: the frame has no end")
        yield at, b"".join(got)
        at = here - len(one.unused_data)


def _headers(head: bytes, where: str) -> dict[str, str]:
    out = {}
    for line in head.decode("utf-8").split("\r\n"):
        name, colon, value = line.partition(":")
        if not colon or not name.strip():
            raise ValueError(f"{where}: bad header line {line[:80]!r}")
        out[name.strip().lower()] = value.strip()
    return out


def parse(raw: bytes, where: str = "") -> dict:
    """The fields of one record, after its checks."""
    head, gap, rest = raw.partition(b"\r\n\r\n")
    version, _, lines = head.partition(b"\r\n")
    if version != VERSION or not gap:
        raise ValueError(f"{where}: bad version line or no end of headers")
    h = _headers(lines, where)
    missing = {"warc-type", "warc-record-id", "warc-date", "content-length", "warc-target-uri", "warc-payload-digest"} - h.keys()
    if missing or not h["content-length"].isdigit():
        raise ValueError(f"{where}: missing or bad headers {sorted(missing)}")
    size = int(h["content-length"])
    if len(rest) != size + 4 or rest[size:] != b"\r\n\r\n":
        raise ValueError(f"{where}: the block is not {size} bytes long")
    http, gap, payload = rest[:size].partition(b"\r\n\r\n")
    status, _, lines = http.partition(b"\r\n")
    if not status.startswith(b"HTTP/") or not gap:
        raise ValueError(f"{where}: no HTTP status line")
    length = _headers(lines, where).get("content-length", "")
    algorithm, _, digest = h["warc-payload-digest"].partition(":")
    if not length.isdigit() or algorithm != "sha256":
        raise ValueError(f"{where}: bad HTTP length or digest")
    kind = h["warc-type"]
    if kind == "response":
        if len(payload) != int(length) or hashlib.sha256(payload).hexdigest() != digest:
            raise ValueError(f"{where}: the payload is not what its headers say")
    elif kind != "revisit" or payload:
        raise ValueError(f"{where}: unexpected record")

    def page(uri: str) -> int | None:
        name = uri.rpartition(":")[2]
        return None if name == "null" else int(name)

    source = h.get("warc-source-uri")
    return {
        "page_id": page(h["warc-target-uri"]), "url": None if source is None else bytes.fromhex(source).decode("utf-8"), "record_type": kind, "payload_bytes": int(length), "payload_digest": digest,
        "refers_to": page(h["warc-refers-to-target-uri"]) if kind == "revisit" else None, "payload": payload if kind == "response" else None,
    }


def write(pages: DataFrame, folder: str, rows: int | None = None, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Write ``pages`` as archives below ``folder``, a URI that executors can write to; returns archive, records, bytes."""
    spark = pages.sparkSession
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).mkdirs(place)
    payload = F.coalesce(F.col(html).cast("string"), F.lit("")).cast("binary")
    own = pages.select(F.col(key).cast("long").alias("page_id"), F.col(url).cast("string").alias("url"), payload.alias("payload"))
    # narrow rows decide who is the response; only groups of several rows are kept
    narrow = own.select("page_id", F.unhex(F.sha2("payload", 256)).alias("digest"), F.length("payload").alias("n"))
    narrow = materialize(narrow, "warc-digests")
    rows = narrow.count() if rows is None else rows
    several = narrow.where(F.col("n") >= REVISIT_BYTES).groupBy("digest").agg(F.count(F.lit(1)).alias("copies"), F.min("page_id").alias("first")).where("copies > 1")
    several = materialize(several.withColumnRenamed("digest", "d"), "warc-copies")
    if several.count() <= BROADCAST_ROWS:
        several = F.broadcast(several)
    own = own.withColumn("digest", F.unhex(F.sha2("payload", 256)))
    marked = own.join(several, F.col("digest") == F.col("d"), "left").drop("d")
    archives = max(1, -(-rows // ARCHIVE_ROWS))
    dealt = marked.withColumn("a", F.pmod(F.xxhash64("page_id", "digest"), F.lit(archives)))
    dealt = dealt.repartition(max(1, min(archives, 4096)), "a").sortWithinPartitions("a", "page_id")
    # about as many whatever the input; repeated rows fall together, hence the limit
    drawn = F.pmod(F.xxhash64("page_id", F.sha2("payload", 256)), F.lit(max(1, rows))) < DICTIONARY_SAMPLE
    sample = own.where(drawn & (F.length("payload") <= 65536)).select("payload").limit(2 * DICTIONARY_SAMPLE).collect()
    dictionary = spark.sparkContext.broadcast(train_dictionary(sorted(bytes(r[0]) for r in sample)))
    # two equal rows with the smallest id: the first in order is the response, the next revisits it
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = fs.FileSystem.from_uri(folder)
        store.create_dir(base, recursive=True)

        def grouped() -> Iterator[tuple]:
            for b in batches:
                yield from zip(*[b.column(i).to_pylist() for i in range(b.num_columns)])

        def flush(number: int, group: Iterator[bytes]) -> pa.RecordBatch:
            name, spare = f"{base}/pages-{number:07d}.warc.zst", f"{base}/.{number:07d}-{uuid.uuid4().hex}"
            records = size = 0
            with store.open_output_stream(spare) as f:
                for part in archive(group, dictionary.value):
                    f.write(part)
                    records, size = records + 1, size + len(part)
            store.move(spare, name)
            return pa.RecordBatch.from_arrays([pa.array([name]), pa.array([records - 1], pa.int64()), pa.array([size], pa.int64())], names=["archive", "records", "bytes"])

        from itertools import groupby

        for number, group in groupby(grouped(), key=lambda x: x[6]):
            answered: set = set()

            def lines(group=group, answered=answered) -> Iterator[bytes]:
                for page_id, url, payload, digest, copies, first, _ in group:
                    response = copies is None or page_id == first and digest not in answered
                    if response and copies is not None:
                        answered.add(digest)
                    yield record(page_id, url, payload, digest.hex(), first, response)

            yield flush(number, lines())

    ordered = dealt.select("page_id", "url", "payload", "digest", "copies", "first", "a")
    written = materialize(ordered.mapInArrow(run, "archive string, records long, bytes long"), "warc-written")
    free_shuffles(spark)
    return written


def read(spark: SparkSession, folder: str, with_payload: bool = True) -> DataFrame:
    """All records of the archives below ``folder``."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.warc.zst").load(folder).select("path", "content")
    names = [f.split()[0] for f in SCHEMA.split(", ") if with_payload or not f.startswith("payload binary")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                path, rows, size = b.column(0)[i].as_py(), [], 0
                for at, raw in frames(b.column(1)[i].as_py(), path):
                    r = parse(raw, f"{path} at {at}") | {"archive": path}
                    rows.append({k: r[k] for k in names})
                    size += len(raw) if with_payload else 0
                    if len(rows) >= 2048 or size > 1 << 25:
                        yield pa.RecordBatch.from_pylist(rows, schema=schema)
                        rows, size = [], 0
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, schema=schema)

    kinds = {"long": pa.int64(), "string": pa.string(), "binary": pa.binary()}
    schema = pa.schema([(f.split()[0], kinds[f.split()[1]]) for f in SCHEMA.split(", ") if f.split()[0] in names])
    return files.mapInArrow(run, ", ".join(f for f in SCHEMA.split(", ") if f.split()[0] in names))


def archive_pages(pages: DataFrame, folder: str | None = None) -> DataFrame:
    """Write ``pages`` and read the archives back."""
    spark = pages.sparkSession
    folder = folder or scratch_path(spark, "warc") + "/archives"
    write(pages, folder if "://" in folder else "file://" + folder.removeprefix("file:"))
    return read(spark, folder, with_payload=False)
