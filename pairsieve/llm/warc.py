"""Web archives with one zstandard frame a record and a dictionary in a leading skippable frame: writer and reader."""

from __future__ import annotations

import base64
import hashlib
import io

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .store import delete, get_stream, new_path, put, sampled, text_batches, written

#: Magic numbers of the dictionary frame and of a zstandard frame, version line, revisit profile.
DICT_MAGIC = 0x184D2A5D
FRAME_MAGIC = 0xFD2FB528
VERSION = b"WARC/1.1"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
#: Payloads of at least so many bytes may become revisits of an equal one.
REVISIT_FROM = 0
#: Pages that the dictionary is trained on, bytes of each, size of the dictionary; archives are closed at about ARCHIVE_BYTES.
SAMPLE_PAGES, SAMPLE_BYTES, DICT_BYTES = 512, 16384, 65536
ARCHIVE_BYTES = 64 << 20
ID = "urn:page:"
DATE = "2000-01-01T00:00:00Z"


class WarcError(ValueError):
    """An archive that is not well formed."""


def digest(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def train(samples: list[bytes]) -> bytes:
    """A dictionary from sample payloads; empty where there is too little to learn from."""
    try:
        return zstandard.train_dictionary(DICT_BYTES, samples).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b""


def record(kind: str, fields: list[tuple[str, str]], block: bytes) -> bytes:
    head = [VERSION, f"WARC-Type: {kind}".encode()]
    head += [f"{k}: {v}".encode() for k, v in fields]
    head += [f"WARC-Block-Digest: sha1:{digest(block)}".encode(), f"Content-Length: {len(block)}".encode()]
    return b"\r\n".join(head) + b"\r\n\r\n" + block + b"\r\n\r\n"


def page_record(page_id, url: str | None, payload: bytes, refers_to) -> bytes:
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    # a URI holds no blanks or controls; what a table has there is escaped
    target = "".join(c if "!" <= c <= "~" else "".join(f"%{b:02X}" for b in c.encode("utf-8", "surrogatepass")) for c in url or "urn:none")
    fields = [("WARC-Record-ID", f"<{ID}{'none' if page_id is None else page_id}>"), ("WARC-Date", DATE), ("WARC-Target-URI", target),
              ("WARC-Payload-Digest", f"sha1:{digest(payload)}"), ("Content-Type", "application/http; msgtype=response")]
    if refers_to is None:
        return record("response", fields, http + payload)
    return record("revisit", [*fields, ("WARC-Profile", PROFILE), ("WARC-Refers-To", f"<{ID}{refers_to}>")], http)


class Archive:
    """Frames of one archive in memory, up to about ARCHIVE_BYTES."""

    def __init__(self, dictionary: bytes):
        shared = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
        self.compressor = zstandard.ZstdCompressor(level=3, dict_data=shared)
        self.out = io.BytesIO()
        if dictionary:
            packed = zstandard.ZstdCompressor(level=3).compress(dictionary)
            self.out.write(DICT_MAGIC.to_bytes(4, "little") + len(packed).to_bytes(4, "little") + packed)
        self.add(record("warcinfo", [("WARC-Record-ID", "<urn:archive>"), ("WARC-Date", DATE), ("Content-Type", "application/warc-fields")], b"format: WARC File Format 1.1\r\n"))

    def add(self, raw: bytes) -> None:
        self.out.write(self.compressor.compress(raw))


def frames(stream, dictionary_from_head: bool = True):
    """The decompressed records of an archive, one frame each; reads the dictionary from the leading frame if there is one."""
    head = stream.read(4)
    shared = None
    if dictionary_from_head and len(head) == 4 and int.from_bytes(head, "little") == DICT_MAGIC:
        size = int.from_bytes(stream.read(4), "little")
        raw = stream.read(size)
        if len(raw) != size:
            raise WarcError("dictionary frame cut short")
        if raw[:4] == FRAME_MAGIC.to_bytes(4, "little"):
            raw = zstandard.ZstdDecompressor().decompress(raw)
        shared, head = zstandard.ZstdCompressionDict(raw), b""
    dctx = zstandard.ZstdDecompressor(dict_data=shared) if shared else zstandard.ZstdDecompressor()
    data = head
    while True:
        data = data or stream.read(1 << 20)
        if not data:
            return
        one, parts = dctx.decompressobj(), []
        try:
            while not one.eof:
                if not data and not (data := stream.read(1 << 20)):
                    raise WarcError("frame cut short")
                parts.append(one.decompress(data))
                data = one.unused_data if one.eof else b""
        except zstandard.ZstdError as e:
            raise WarcError(f"broken frame: {e}") from e
        yield b"".join(parts)


def parse(raw: bytes) -> tuple[dict[str, str], bytes]:
    """(headers with lower-case names, block) of the one record in a frame; checks version, fields, lengths and block digest."""
    top, sep, rest = raw.partition(b"\r\n\r\n")
    lines = top.split(b"\r\n")
    if not sep or lines[0] not in (b"WARC/1.0", VERSION):
        raise WarcError("no WARC version line or no end of headers")
    fields: dict[str, str] = {}
    for line in lines[1:]:
        name, colon, value = line.decode("utf-8", "replace").partition(":")
        if not colon or name != name.strip() or not name:
            raise WarcError(f"bad header line {line[:60]!r}")
        fields[name.lower()] = value.strip()
    for name in ("warc-type", "warc-record-id", "warc-date", "content-length"):
        if name not in fields:
            raise WarcError(f"no {name}")
    if not fields["content-length"].isdigit() or len(rest) != int(fields["content-length"]) + 4 or rest[-4:] != b"\r\n\r\n":
        raise WarcError("content length and frame differ")
    block = rest[:-4]
    if (want := fields.get("warc-block-digest")) and want != f"sha1:{digest(block)}":
        raise WarcError("block digest differs")
    return fields, block


def read_page(fields: dict[str, str], block: bytes) -> tuple:
    """(page_id, payload_bytes, payload_digest, record_type, refers_to, url, payload) of a response or revisit record."""
    kind = fields["warc-type"]
    top, sep, payload = block.partition(b"\r\n\r\n")
    if not sep or not top.startswith(b"HTTP/"):
        raise WarcError("no HTTP head")
    sizes = [int(x.split(b":")[1]) for x in top.split(b"\r\n")[1:] if x.lower().startswith(b"content-length:")]
    if not sizes or kind == "response" and sizes[0] != len(payload):
        raise WarcError("payload length differs")
    want = fields.get("warc-payload-digest", "").removeprefix("sha1:")
    if kind == "response" and want != digest(payload):
        raise WarcError("payload digest differs")
    if kind == "revisit" and (payload or "warc-refers-to" not in fields or fields.get("warc-profile") != PROFILE):
        raise WarcError("bad revisit")

    def number(uri):
        x = uri.strip("<>").removeprefix(ID)
        return None if x == "none" else int(x)

    refers = number(fields["warc-refers-to"]) if kind == "revisit" else None
    return number(fields["warc-record-id"]), sizes[0], want, kind, refers, fields.get("warc-target-uri"), payload if kind == "response" else None


def originals(pages: DataFrame, least: int = REVISIT_FROM) -> DataFrame:
    """(page_id, sha, refers_to): for every page and payload equal to that of a smaller page_id, the smallest such page.

    Null html is an empty payload; rows without page_id neither refer nor are referred to. Digests are grouped with
    partial aggregation, so one payload on a third of all pages reaches a task only as one row from each of the others.
    """
    html = F.coalesce("html", F.lit(""))
    small = pages.select(F.col("page_id").cast("long").alias("page_id"), F.sha1(html.cast("binary")).alias("sha"), F.octet_length(html).alias("n"))
    small = written(small.where((F.col("n") >= least) & F.col("page_id").isNotNull()).select("page_id", "sha").distinct(), "digests")
    first = written(small.groupBy("sha").agg(F.min("page_id").alias("refers_to"), F.count("*").alias("c")).where("c > 1").drop("c"), "first")
    return small.join(first, "sha").where("page_id > refers_to").select("page_id", "sha", "refers_to")


def write_archives(pages: DataFrame, folder: str, least: int = REVISIT_FROM) -> DataFrame:
    """Writes all of pages(page_id, url, html) as .warc.zst files under folder; returns (archive, records) of those written.

    Null html is an empty payload. A repeated page_id with another payload has a record of its own; rows of equal
    page_id and payload have equal records; rows without page_id are responses; an empty table writes nothing; other
    columns are not read. A repeated task writes the same names again, so nothing is there twice.
    """
    have_url = F.col("url").cast("string") if "url" in pages.columns else F.lit(None).cast("string")
    base = text_batches(pages).select(F.col("page_id").cast("long").alias("page_id"), have_url.alias("url"), "html")
    rows = sampled(base.where("html IS NOT NULL").select("page_id", F.substring("html", 1, SAMPLE_BYTES).alias("h")), "page_id", SAMPLE_PAGES)
    samples = [r[0].encode("utf-8", "surrogatepass") for r in rows.select("h").collect()]
    shared = train(samples)  # at most DICT_BYTES
    refers = written(originals(base, least).toDF("p", "s", "refers_to"), "revisits")
    sha = F.sha1(F.coalesce("html", F.lit("")).cast("binary"))
    todo = base.withColumn("sha", sha).join(refers, (F.col("page_id") == F.col("p")) & (F.col("sha") == F.col("s")), "left").withColumn("part", F.spark_partition_id())

    def run(batches):
        archive, n, k, part, done = None, 0, 0, None, []

        def close():
            name = f"{folder}/part-{part:06d}-{k:04d}.warc.zst"
            put(name, archive.out.getvalue())
            done.append((name, n))

        for b in batches:
            for page, url, html, refers_to, part in zip(*(b.column(i) for i in range(5)), strict=True):
                part = part.as_py()
                archive = archive or Archive(shared)
                payload = (html.as_py() or "").encode("utf-8", "surrogatepass")
                archive.add(page_record(page.as_py(), url.as_py(), payload, refers_to.as_py()))
                n += 1
                if archive.out.tell() >= ARCHIVE_BYTES:
                    close()
                    archive, n, k = None, 0, k + 1
        if archive:
            close()
        yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in done], pa.string()), pa.array([x for _, x in done], pa.int64())], ["archive", "records"])

    return written(todo.select("page_id", "url", "html", "refers_to", "part").mapInArrow(run, "archive string, records long"), "archives")


def read_archives(archives: DataFrame, payload: bool = True) -> DataFrame:
    """Every response and revisit record of archives(archive, ...): ids, lengths, digests, type, and the payload as text.

    A revisit's payload is null; a malformed archive raises WarcError; no archives give no rows.
    """
    schema = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string" + (", html string" if payload else "")
    names = [x.split()[0] for x in schema.split(", ")]
    types = {"long": pa.int64(), "string": pa.string()}
    types = [types[x.split()[1]] for x in schema.split(", ")]

    def run(batches):
        for b in batches:
            for name in b.column(0):
                rows, held = [], 0
                with get_stream(name.as_py()) as stream:
                    for raw in frames(stream):
                        fields, block = parse(raw)
                        if fields["warc-type"] not in ("response", "revisit"):
                            continue
                        *got, body = read_page(fields, block)
                        rows.append((*got, body.decode("utf-8", "surrogatepass") if body is not None else None) if payload else tuple(got))
                        held += len(raw) if payload else 64
                        if held > 8 << 20:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)
                            rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names)

    n = max(1, min(archives.count(), 100_000))
    return archives.select("archive").repartition(n, "archive").mapInArrow(run, schema)


def archived(spark: SparkSession, uris: list[str]) -> DataFrame:
    return spark.createDataFrame([(u,) for u in uris], "archive string")


def op7_warc(pages: DataFrame) -> DataFrame:
    """Writes pages to archives in the shared folder and reads them back; the archives are removed once the rows are kept."""
    spark = pages.sparkSession
    folder = new_path(spark, "warc")
    out = written(read_archives(write_archives(pages, folder), payload=False).drop("url"), "pages")
    delete(spark, folder)
    return out
