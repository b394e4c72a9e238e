"""Deterministic sharded WARC writer and reader.

Records are range-sorted by page_id into shards whose boundaries depend on the data alone (exact histogram
splitters over payload bytes; cells inside their parts where shards are many). A task writes a shard's records in order, one gzip member each, and rolls to a new file
once the compressed size reaches the limit; headers, record ids and digests are made from the content, dates come
from a parameter, so a second run gives the same bytes. Files are written under temporary names that carry a random
token; the names of finished files come back as a manifest table, a second step renames exactly those to their
final names (repeating it is harmless), and readers go by the manifest. What lost or repeated tasks left behind is
never named there, and is removed at the end.

Payloads of at least `LEAST_PAYLOAD` bytes that equal an earlier page's become revisit records that refer to the
page with the smallest id.

Defined results: null html is an empty payload and a response; a null url becomes "urn:page:<id>", and control
characters and white space of urls are percent-encoded; of rows with equal page_id and payload one is the response and the
others revisit it; a null page_id sorts first and is never referred to while the payload has a page with an id; an empty table writes no file and gives an empty result; other columns
are ignored. A record is held in memory whole, a file never.
"""

from __future__ import annotations

import hashlib
import re
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from flowengine.llm.common import materialise, scratch_path, slices
from flowengine.llm.sharding import HistogramSplitters

LEAST_PAYLOAD = 100
#: A file is closed once it has so many compressed bytes.
ROLL_BYTES = 64 << 20
#: Payload bytes of a shard, whatever the number of shards; splitters of one histogram sort.
SHARD_BYTES = 32 << 20
SPLITTERS = 1_024
#: Tasks of one stage; beyond so many shards a task writes several, one after the other.
MOST_TASKS = 65_536
GZIP_LEVEL = 4
#: Broadcast the digests of repeated payloads up to so many (about 80 bytes each); beyond it, shuffle.
BROADCAST_DIGESTS = 300_000
DATE = "2024-01-01T00:00:00Z"
# Names that the WARC 1.1 format defines.
VERSION = "WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_NAMESPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")


def _filesystem(path: str) -> tuple[pafs.FileSystem, str]:
    if path.startswith("file:"):
        return pafs.LocalFileSystem(), "/" + path.removeprefix("file:").lstrip("/")
    return pafs.FileSystem.from_uri(path)


def record_id(page_id: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(_NAMESPACE, f'{page_id}:{digest}')}>"


def safe_url(url: str | None, page_id: int | None) -> str:
    if not url:
        return f"urn:page:{page_id}"
    return re.sub(r"[\x00-\x20\x7f-\xa0  ]", lambda m: "".join(f"%{b:02X}" for b in m[0].encode()), url)


def build_record(page_id: int | None, url: str | None, payload: bytes, digest: str, revisit: bool = False, refers_to: int | None = None, copy: int = 0, date: str = DATE) -> bytes:
    """One record, uncompressed; a revisit leaves the payload out and names the page it refers to."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = head if revisit else head + payload
    fields = [
        ("WARC-Type", "revisit" if revisit else "response"),
        ("WARC-Record-ID", record_id(page_id, f"{digest}:{copy}" if copy else digest)),
        ("WARC-Date", date),
        ("WARC-Target-URI", safe_url(url, page_id)),
        ("WARC-Payload-Digest", f"sha256:{digest}"),
        ("WARC-Block-Digest", f"sha256:{hashlib.sha256(block).hexdigest()}"),
        ("Page-ID", "" if page_id is None else str(page_id)),
        ("Page-Payload-Length", str(len(payload))),
        ("Content-Type", "application/http; msgtype=response"),
        ("Content-Length", str(len(block))),
    ]
    if revisit:
        fields[5:5] = [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", record_id(refers_to, digest)), ("Page-Refers-To", "" if refers_to is None else str(refers_to))]
    lines = "".join(f"{k}: {v}\r\n" for k, v in fields)
    return f"{VERSION}\r\n{lines}\r\n".encode() + block + b"\r\n\r\n"


@dataclass
class Record:
    headers: dict[str, str]
    block: bytes

    @property
    def payload(self) -> bytes:
        return self.block.partition(b"\r\n\r\n")[2]


def parse_record(raw: bytes) -> Record:
    head, _, rest = raw.partition(b"\r\n\r\n")
    version, *lines = head.decode().split("\r\n")
    if version != VERSION:
        raise ValueError(f"not a {VERSION} record")
    headers = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines)
    block = rest[: int(headers["Content-Length"])]
    if hashlib.sha256(block).hexdigest() != headers["WARC-Block-Digest"].removeprefix("sha256:"):
        raise ValueError(f"block digest differs in {headers['WARC-Record-ID']}")
    return Record(headers, block)


def _compress(raw: bytes, level: int) -> bytes:
    """A gzip member without time or name."""
    squeeze = zlib.compressobj(level, zlib.DEFLATED, 31)
    return squeeze.compress(raw) + squeeze.flush()


def read_members(stream, chunk: int = 1 << 20) -> Iterator[bytes]:
    """The members of a gzip file one by one, from a stream."""
    pending, done = b"", False
    inflate, parts = zlib.decompressobj(31), []
    while True:
        if not pending and not done:
            pending = stream.read(chunk)
            done = not pending
        if not pending:
            return
        parts.append(inflate.decompress(pending))
        pending = inflate.unused_data if inflate.eof else b""
        if inflate.eof:
            yield b"".join(parts)
            inflate, parts = zlib.decompressobj(31), []


def _finer(ready: DataFrame, narrow: DataFrame, parts: int, shard_bytes: int) -> tuple[DataFrame, int]:
    """`ready` with shards of about `shard_bytes` inside the parts, and the number of shards.

    Bytes are counted in cells of each part: 1,024 by the key's place between the part's ends, and 1,024 by row for either end itself, since a
    key on very many rows starts or ends a part. Cells become shards in order, so a shard exceeds its size by a cell at most."""
    ends = F.broadcast(narrow.groupBy("part").agg(F.min("key").alias("low"), F.max("key").alias("high")))  # one row for each part
    key, low, high = (F.col(x).cast("double") for x in ("key", "low", "high"))
    by_row = F.shiftrightunsigned("row", 53).cast("int")
    cell = F.when(F.col("key") == F.col("low"), by_row).when(F.col("key") == F.col("high"), by_row + 2_048)
    cell = cell.otherwise(F.least(F.lit(2_047), F.floor((key - low) / (high - low + 1) * 1_024).cast("int") + 1_024))
    cells = narrow.join(ends, "part").groupBy("part", cell.alias("cell")).agg(F.sum("weight").alias("w"))
    before = F.sum("w").over(Window.partitionBy("part").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1))
    cells = cells.withColumn("inner", F.floor(F.coalesce(before, F.lit(0)) / shard_bytes).cast("int"))
    counts = {r.part: r.n for r in cells.groupBy("part").agg((F.max("inner") + 1).alias("n")).collect()}
    at, bases = 0, []
    for p in range(parts):
        bases.append((p, at))
        at += counts.get(p, 1)
    bases = F.broadcast(narrow.sparkSession.createDataFrame(bases, "part int, base int"))
    cells = materialise(cells.join(bases, "part").select("part", "cell", (F.col("base") + F.col("inner")).alias("shard")), "shard-cells")
    return ready.join(ends, "part").withColumn("cell", cell).join(F.broadcast(cells), ["part", "cell"]), at  # at most 3 x 2^20 cells


def write_archive(pages: DataFrame, path: str, roll_bytes: int = ROLL_BYTES, shard_bytes: int = SHARD_BYTES, level: int = GZIP_LEVEL, date: str = DATE) -> DataFrame:
    """Write `pages` (page_id, url, html) as WARC files below `path`; returns the manifest: file, records, bytes, sha256, first_page, last_page."""
    spark = pages.sparkSession
    source = pages.select(F.col("page_id").cast("long"), F.col("url").cast("string"), F.coalesce("html", F.lit("")).alias("html"))
    source = source.withColumn("digest", F.sha2(F.col("html").cast("binary"), 256)).withColumn("key", F.coalesce("page_id", F.lit(-(1 << 63))))
    # Equal page_ids are parted by what else tells rows apart.
    source = source.withColumn("row", F.shiftrightunsigned(F.xxhash64("digest", "url"), 1))
    narrow = source.select("key", "row", "page_id", "digest", F.octet_length("html").cast("long").alias("size"))
    narrow = materialise(narrow.withColumn("weight", F.col("size") + 512), "page-digests")
    firsts = narrow.where(F.col("size") >= LEAST_PAYLOAD).groupBy("digest").agg(F.min("page_id").alias("first_id"), F.count(F.lit(1)).alias("n"))
    firsts = materialise(firsts.where("n > 1").select("digest", "first_id", F.lit(True).alias("again")), "first-pages")
    total = int(narrow.agg(F.sum("weight")).first()[0] or 0)
    shards = max(1, -(-total // shard_bytes))
    parts = min(shards, SPLITTERS)
    splitters = HistogramSplitters(narrow, parts)
    ready = source.join(F.broadcast(firsts) if firsts.count() <= BROADCAST_DIGESTS else firsts, "digest", "left")
    ready = splitters.assign(ready, "part")
    if shards > parts:
        # Beyond so many splitters each part is ranged again by its own task set: sizes before a row within the part name its shard.
        ready, shards = _finer(ready, splitters.assign(narrow, "part"), parts, shard_bytes)
    else:
        ready = ready.withColumn("shard", F.col("part"))
    ready = ready.select("shard", "page_id", "url", "html", "digest", "row", "first_id", F.coalesce("again", F.lit(False)).alias("again"))
    # Shards are dealt to tasks by number, since hashes of so few numbers would collide.
    tasks = min(shards, MOST_TASKS)
    ready = ready.repartitionById(tasks, F.floor(F.col("shard") * tasks / shards).cast("int")).sortWithinPartitions("shard", F.col("page_id").asc_nulls_first(), "row", "digest", "url")
    token_path = f"{path}/_temporary"
    fs_path = path

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = _filesystem(fs_path)
        fs.create_dir(f"{root}/_temporary", recursive=True)
        token = uuid.uuid4().hex
        out: list[dict] = []
        now: dict = {}
        seen: tuple = ()
        copy = 0

        def close() -> None:
            if now:
                now.pop("stream").close()
                out.append({**now, "sha256": now["sha256"].hexdigest()})
                now.clear()

        for batch in slices(batches, "html"):
            for r in batch.to_pylist():
                if now and (r["shard"] != now["shard"] or now["bytes"] >= roll_bytes):
                    last = now["shard"], now["part"]
                    close()
                else:
                    last = (now["shard"], now["part"]) if now else (None, 0)
                if not now:
                    part = last[1] + 1 if last[0] == r["shard"] else 0
                    name = f"part-{r['shard']:05d}-{part:04d}.warc.gz"
                    now.update(file=name, temporary=f"_temporary/{name}.{token}", shard=r["shard"], part=part, records=0, bytes=0, sha256=hashlib.sha256(), first_page=r["page_id"])
                    now["stream"] = fs.open_output_stream(f"{root}/{now['temporary']}")
                copy = copy + 1 if seen == (r["page_id"], r["digest"]) else 0
                seen = (r["page_id"], r["digest"])
                # Of equal payloads the smallest page is the response; of rows equal in page and payload the first.
                revisit = r["again"] and (copy > 0 or r["page_id"] != r["first_id"])
                raw = _compress(build_record(r["page_id"], r["url"], r["html"].encode(), r["digest"], revisit, r["first_id"], copy, date), level)
                now["stream"].write(raw)
                now["sha256"].update(raw)
                now.update(records=now["records"] + 1, bytes=now["bytes"] + len(raw), last_page=r["page_id"])
        close()
        kinds = {"file": pa.string(), "temporary": pa.string(), "records": pa.int64(), "bytes": pa.int64(), "sha256": pa.string(), "first_page": pa.int64(), "last_page": pa.int64()}
        yield pa.RecordBatch.from_arrays([pa.array([x[c] for x in out], t) for c, t in kinds.items()], names=list(kinds))

    written = ready.mapInArrow(write, "file string, temporary string, records long, bytes long, sha256 string, first_page long, last_page long")
    manifest = materialise(written, "warc-manifest")

    def commit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = _filesystem(fs_path)
        for batch in batches:
            for temporary, name in zip(batch.column("temporary").to_pylist(), batch.column("file").to_pylist(), strict=True):
                if fs.get_file_info(f"{root}/{temporary}").type != pafs.FileType.NotFound:
                    fs.move(f"{root}/{temporary}", f"{root}/{name}")
                elif fs.get_file_info(f"{root}/{name}").type == pafs.FileType.NotFound:
                    raise FileNotFoundError(f"{root}/{name}")
            yield batch.select(["file"])

    done = manifest.mapInArrow(commit, "file string").count()
    final = manifest.drop("temporary")
    final.write.parquet(f"{path}/_manifest")
    fs_done = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(token_path)
    fs_done.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(fs_done, True)
    return spark.read.schema(final.schema).parquet(f"{path}/_manifest") if done else final


def read_archive(spark: SparkSession, path: str) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to, url of every record that the manifest names; digests of present payloads are made anew and compared."""
    schema = "file string, records long, bytes long, sha256 string, first_page long, last_page long"
    manifest = spark.read.schema(schema).parquet(f"{path}/_manifest").select("file")
    shard = F.split("file", "-")[1].cast("int")
    shards = (manifest.agg(F.max(shard)).first()[0] or 0) + 1
    tasks = min(shards, MOST_TASKS)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, root = _filesystem(path)
        number = lambda x: int(x) if x else None
        for batch in batches:
            for name in batch.column(0).to_pylist():
                rows: list[tuple] = []
                with fs.open_input_stream(f"{root}/{name}", compression=None) as stream:
                    for raw in read_members(stream):
                        record = parse_record(raw)
                        h = record.headers
                        digest = h["WARC-Payload-Digest"].removeprefix("sha256:")
                        size = int(h["Page-Payload-Length"])
                        if h["WARC-Type"] == "response":
                            size = len(record.payload)
                            if hashlib.sha256(record.payload).hexdigest() != digest:
                                raise ValueError(f"payload digest differs in {h['WARC-Record-ID']}")
                        rows.append((number(h["Page-ID"]), size, digest, h["WARC-Type"], number(h.get("Page-Refers-To")), h["WARC-Target-URI"]))
                        if len(rows) >= 10_000:
                            yield _rows(rows)
                            rows = []
                if rows:
                    yield _rows(rows)

    return manifest.repartitionById(tasks, F.floor(shard * tasks / shards).cast("int")).mapInArrow(read, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string")


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "url"]
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string()]
    return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)


def round_trip(pages: DataFrame) -> DataFrame:
    """Write the pages below the shared folder, and read the archive back."""
    spark = pages.sparkSession
    path = scratch_path(spark, "warc")
    write_archive(pages, path)
    return read_archive(spark, path)
