"""WARC records in seekable Zstandard bundles.

A task packs its records into bundles of bounded size. Records are grouped into frames that can be
decompressed alone; a skippable frame at the end holds the seek table (compressed and plain size of every
frame, the published seekable format), and the manifest maps each record identifier to its bundle,
frame and offset within the plain frame. One record is read by one ranged read of one frame.

Bundles carry a name of their own for each attempt and count only when the task's manifest rows are committed
by Spark's writer, so a lost executor leaves unused files and never a wrong offset. Bundles are written
through Arrow's file systems to the shared folder (file, hdfs, s3 and gs locations).

Null payloads and locations are empty; a record without a key has no key field. Every row is a record with an
identifier of its own, made from its key, location, digest and number among equal rows. An empty table gives an
empty manifest; a payload of any length is one record, and a frame may hold just that. Other columns are not read. Payloads of ``least_bytes``
or more that are equal are stored once: the record with the largest key is the response and the others revisit it;
rows that tie for the largest key are all responses. Records of smaller payloads are all responses.
"""

from __future__ import annotations

import base64
import hashlib
import io
import struct
import uuid
from urllib.parse import quote

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from headmod.llm.common import filesystem, fresh_folder, hot_keys, read_table, split_join, written

#: Fixed numbers of the seekable format.
SKIPPABLE, SEEKABLE = 0x184D2A5E, 0x8F92EAB1
HTTP_HEAD = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
FRAME_BYTES, BUNDLE_BYTES = 1 << 20, 64 << 20
ENTRY = "key string, record_id string, bundle string, frame int, frame_offset long, frame_bytes long, plain_bytes long, start int, length int"


def payload_digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record_id(key: str | None, url: str | None, digest: str, copy: int) -> str:
    """Identifier of a record: the same in every run, and rows that repeat each other have one each by their number."""
    return f"<urn:uuid:{uuid.uuid5(uuid.NAMESPACE_URL, repr(('record', key, url, digest, copy)))}>"


def record(key: str | None, url: str | None, copy: int, payload: bytes | None, digest: str, size: int, refers_to: str | None, first_url: str | None, date: str) -> tuple[str, bytes]:
    """A record's identifier and bytes; without a payload it is a revisit of the first record with the key it refers to."""
    own = record_id(key, url, digest, copy)
    block = HTTP_HEAD + (payload or b"")
    head = [("WARC-Type", "revisit" if refers_to is not None else "response"), ("WARC-Record-ID", own), ("WARC-Date", date)]
    if url:
        head.append(("WARC-Target-URI", quote(url, safe="!#$%&'()*+,/:;=?@[]~")))
    if refers_to is not None:
        head += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", record_id(refers_to, first_url, digest, 0)), ("X-Refers-To-Key", refers_to)]
    if key is not None:
        head.append(("X-Record-Key", key))
    head += [("WARC-Payload-Digest", f"sha1:{digest}"), ("X-Payload-Bytes", str(size)), ("Content-Type", "application/http;msgtype=response"), ("Content-Length", str(len(block)))]
    text = "WARC/1.1\r\n" + "".join(f"{k}: {v}\r\n" for k, v in head) + "\r\n"
    return own, text.encode() + block + b"\r\n\r\n"


def parse(data: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and payload of one record."""
    head, _, rest = data.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if lines[0] != "WARC/1.1":
        raise ValueError("not a record")
    fields = dict(line.split(": ", 1) for line in lines[1:])
    block = rest[: int(fields["Content-Length"])]
    return fields, block.partition(b"\r\n\r\n")[2]


class Bundle:
    """Packs records into frames; ``close`` adds the seek table."""

    def __init__(self, frame_bytes: int, level: int = 3):
        self.out, self.frame_bytes, self.pack = io.BytesIO(), frame_bytes, zstandard.ZstdCompressor(level=level, write_checksum=True)
        self.plain, self.held, self.frames, self.entries = bytearray(), [], [], []

    def add(self, key: str | None, own: str, data: bytes) -> None:
        self.held.append((key, own, len(self.plain), len(data)))
        self.plain += data
        if len(self.plain) >= self.frame_bytes:
            self.end_frame()

    def end_frame(self) -> None:
        if not self.held:
            return
        packed, at = self.pack.compress(bytes(self.plain)), self.out.tell()
        self.out.write(packed)
        self.entries += [(k, own, len(self.frames), at, len(packed), len(self.plain), a, n) for k, own, a, n in self.held]
        self.frames.append((len(packed), len(self.plain)))
        self.plain, self.held = bytearray(), []

    def close(self) -> bytes:
        self.end_frame()
        table = b"".join(struct.pack("<II", *f) for f in self.frames) + struct.pack("<IBI", len(self.frames), 0, SEEKABLE)
        self.out.write(struct.pack("<II", SKIPPABLE, len(table)) + table)
        return self.out.getvalue()


def seek_table(handle, size: int) -> list[tuple[int, int, int]]:
    """(offset, compressed, plain) bytes of every frame, from a bundle's footer."""
    handle.seek(size - 9)
    n, flags, magic = struct.unpack("<IBI", handle.read(9))
    if magic != SEEKABLE:
        raise ValueError("no seek table")
    width = 12 if flags & 0x80 else 8
    handle.seek(size - 9 - n * width)
    raw, out, at = handle.read(n * width), [], 0
    for i in range(n):
        packed, plain = struct.unpack_from("<II", raw, i * width)
        out.append((at, packed, plain))
        at += packed
    return out


def mark_revisits(pages: DataFrame, key: str = "page_id", url: str = "url", payload: str = "html", least_bytes: int = 0) -> DataFrame:
    """k, url, copy (number of a row that repeats another), payload, digest (hex), bytes, refers (key of the response, null for
    responses) and first_url (the response's). Equal payloads of many rows are cut into parts before they meet."""
    data = F.encode(F.coalesce(F.col(payload), F.lit("")), "utf-8")
    rows = pages.select(F.col(key).alias("k"), F.col(url).alias("url"), F.col(payload).alias("payload"), F.sha1(data).alias("digest"), F.octet_length(data).cast("long").alias("bytes"))
    slim = rows.select("k", "url", "digest", "bytes")
    most = slim.where(F.col("bytes") >= least_bytes).groupBy("digest").agg(F.max(F.struct("k", "url")).alias("top"), F.count("*").alias("n")).where("n > 1")
    most = written(most.select("digest", F.col("top.k").alias("most"), F.col("top.url").alias("first_url"), "n"), "responses")
    again = written(slim.groupBy("k", "url", "digest").agg(F.count("*").alias("n")).where("n > 1").select(F.col("k").alias("rk"), F.col("url").alias("ru"), F.col("digest").alias("rd")), "repeats")
    if again.limit(1).count():
        same = F.col("k").eqNullSafe(F.col("rk")) & F.col("url").eqNullSafe(F.col("ru")) & (F.col("digest") == F.col("rd"))
        one = rows.join(again, same, "left_semi").groupBy("k", "url", "digest", "bytes").agg(F.first("payload").alias("payload"), F.count("*").alias("n"))
        copies = one.withColumn("copy", F.explode(F.sequence(F.lit(0).cast("long"), F.col("n") - 1))).drop("n")
        rows = rows.join(again, same, "left_anti").withColumn("copy", F.lit(0).cast("long")).unionByName(copies)
    else:
        rows = rows.withColumn("copy", F.lit(0).cast("long"))
    joined = split_join(rows, most.drop("n"), ["digest"], hot_keys(most, ["digest"]), "left")
    refers = ~F.col("k").eqNullSafe(F.col("most")) & (F.col("bytes") >= least_bytes)
    return joined.withColumn("refers", F.when(refers, F.col("most"))).drop("most")


def write_bundles(
    pages: DataFrame, folder: str, key: str = "page_id", url: str = "url", payload: str = "html", least_bytes: int = 0,
    frame_bytes: int = FRAME_BYTES, bundle_bytes: int = BUNDLE_BYTES, date: str = "2024-01-01T00:00:00Z",
) -> DataFrame:
    """Write one record for each row; returns the manifest, stored beside the bundles."""
    marked = mark_revisits(pages, key, url, payload, least_bytes)
    body = F.when(F.col("refers").isNull(), F.coalesce("payload", F.lit("")))  # revisits need no payload
    rows = marked.select(F.col("k").cast("string"), "url", "copy", body, "digest", "bytes", F.col("refers").cast("string"), "first_url")

    def run(batches):
        system, base = filesystem(folder)
        system.create_dir(f"{base}/bundles", recursive=True)
        bundle = Bundle(frame_bytes)

        def flush():
            name = f"{uuid.uuid4().hex}.warc.zst"
            with system.open_output_stream(f"{base}/bundles/{name}", compression=None) as out:
                out.write(bundle.close())
            c = list(zip(*[(k, own, name, *rest) for k, own, *rest in bundle.entries], strict=True))
            kinds = [pa.string()] * 3 + [pa.int32()] + [pa.int64()] * 3 + [pa.int32()] * 2
            return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(c, kinds, strict=True)], names=[f.split()[0] for f in ENTRY.split(", ")])

        for batch in batches:
            for k, u, c, p, d, n, r, f in zip(*(batch.column(i).to_pylist() for i in range(8)), strict=True):
                digest = base64.b32encode(bytes.fromhex(d)).decode()
                bundle.add(k, *record(k, u, c, p.encode("utf-8", "surrogatepass") if p is not None else None, digest, n, r, f, date))
                if bundle.out.tell() >= bundle_bytes:
                    yield flush()
                    bundle = Bundle(frame_bytes)
        bundle.end_frame()
        if bundle.entries:
            yield flush()

    rows.mapInArrow(run, ENTRY).write.parquet(f"{folder}/manifest")
    return pages.sparkSession.read.schema(ENTRY).parquet(f"{folder}/manifest")


def read_bundles(manifest: DataFrame, folder: str) -> DataFrame:
    """Every record of the manifest, parsed: key, url, record_type, record_id, payload_bytes, payload_digest, refers_to, payload."""
    frames = manifest.groupBy("bundle", "frame_offset", "frame_bytes", "plain_bytes").agg(F.collect_list(F.struct("start", "length")).alias("places"))  # a frame is bounded
    frames = frames.repartition(max(1, min(20_000, manifest.select("bundle", "frame").distinct().count())), "bundle", "frame_offset")

    def run(batches):
        system, base = filesystem(folder)
        unpack = zstandard.ZstdDecompressor()
        names = ["key", "url", "record_type", "record_id", "payload_bytes", "payload_digest", "refers_to", "payload"]
        kinds = [pa.string()] * 4 + [pa.int64()] + [pa.string()] * 2 + [pa.binary()]
        for batch in batches:
            for row in batch.to_pylist():
                with system.open_input_file(f"{base}/bundles/{row['bundle']}") as file:
                    file.seek(row["frame_offset"])
                    plain = unpack.decompress(file.read(row["frame_bytes"]), max_output_size=row["plain_bytes"])
                found = []
                for p in row["places"]:
                    h, body = parse(plain[p["start"] : p["start"] + p["length"]])
                    stored = h["WARC-Payload-Digest"].removeprefix("sha1:")
                    if h["WARC-Type"] == "response" and (payload_digest(body) != stored or len(body) != int(h["X-Payload-Bytes"])):
                        raise ValueError(f"record {h['WARC-Record-ID']} is damaged")
                    found.append((h.get("X-Record-Key"), h.get("WARC-Target-URI"), h["WARC-Type"], h["WARC-Record-ID"], int(h["X-Payload-Bytes"]), stored, h.get("X-Refers-To-Key"), body))
                yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(*[zip(*found, strict=True), kinds], strict=True)], names=names)

    return frames.mapInArrow(run, "key string, url string, record_type string, record_id string, payload_bytes long, payload_digest string, refers_to string, payload binary")


def read_record(folder: str, entry: dict) -> tuple[dict[str, str], bytes]:
    """One record by its manifest entry: a single ranged read."""
    system, base = filesystem(folder)
    with system.open_input_file(f"{base}/bundles/{entry['bundle']}") as file:
        file.seek(entry["frame_offset"])
        plain = zstandard.ZstdDecompressor().decompress(file.read(entry["frame_bytes"]), max_output_size=entry["plain_bytes"])
    return parse(plain[entry["start"] : entry["start"] + entry["length"]])


def op10_warc(spark, sf_dir: str) -> DataFrame:
    pages = read_table(spark, sf_dir, "pages")
    folder = fresh_folder(spark, "warc")
    found = read_bundles(write_bundles(pages, folder), folder)
    kind = pages.schema["page_id"].dataType.simpleString()
    return found.select(F.col("key").cast(kind).alias("page_id"), "payload_bytes", "payload_digest", "record_type", F.col("refers_to").cast(kind).alias("refers_to"))


ORACLE = """
with p as (select page_id, coalesce(html, '') as h, sha1(coalesce(html, '')) as s from pages),
t as (select *, max(page_id) over (partition by s) as most from p),
d as (select *, list_transform(range(8), lambda i: ('0x' || substr(s, (i * 5 + 1)::int, 5))::int) as g from t)
select page_id, octet_length(encode(h))::bigint as payload_bytes,
    array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', ((g[(i // 4 + 1)::int] >> (15 - 5 * (i % 4))::int) & 31) + 1, 1)), '') as payload_digest,
    case when page_id = most then 'response' else 'revisit' end as record_type, case when page_id = most then null else most end as refers_to from d
"""
QUERIES = {"op10_warc": op10_warc}
ORACLES = {"op10_warc": ORACLE}
