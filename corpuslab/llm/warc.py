"""WARC archives with a two-level capture index.

Writing: payload digests, without the payloads, are grouped to find for each repeated payload
of ``MIN_REVISIT`` bytes or more the least page id; its record is a response, the others
revisits. Records are text (an HTTP head and UTF-8 HTML), so Spark's own text writer lays
them down, with the CRLF CRLF that ends a WARC record as its line separator: any store, and
Spark's commit protocol when executors are lost. Files are uncompressed, so that a range of
bytes is a record.

Reading: executors open archives through pyarrow's file systems and read ranges. ``read_archives``
walks each file by Content-Length, a record in memory at a time, so payloads may hold anything and files
be of any size.

Index: captures sorted by reversed-host URL key are cut into blocks of ``BLOCK_LINES`` lines, each
compressed. The directory has the first and last key of each block, ``GROUP_BLOCKS`` blocks a row;
only the first and last keys of those rows, one in two million captures or so, ever reach the driver.
Both levels are bisected: for one key by ``lookup``, for a table of keys by ``fetch``, which sends keys
to the directory rows and blocks that may hold them, bisects the blocks, and reads the records' ranges
of bytes, file by file.

Defined cases: null html is an empty payload; null urls get the key of an empty one; control
characters of urls are percent-encoded. A null page id is written as an id of its own kind and
comes back null; it is least, so such a page is the response. Rows that repeat an id are
separate records; they are told apart by no id, so if they share a payload, each is a response. Keys
without captures give no rows. Empty tables give an empty archive and index.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from hashlib import sha256

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from corpuslab.storage import new_path, stage

MIN_REVISIT = 100
RECORDS_PER_FILE = 4000
BLOCK_LINES = 2000
GROUP_BLOCKS = 1000  # in a row of the directory
READ_BYTES = 1 << 20  # that a walk asks for at a time
BROADCAST_REVISITS = 500_000
CRLF = "\r\n"
DATE = "2024-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
FIELDS = ("page_id", "archive", "start", "length", "payload_bytes", "payload_digest", "record_type", "refers_to")
CAPTURE = "url_key string, page_id long, archive string, start long, length long, payload_bytes long, payload_digest string, record_type string, refers_to long"


def url_key(url: Column) -> Column:
    """com,example,www)/path?query of http://www.example.com/path?query#part, in lower case."""
    url = F.coalesce(url, F.lit(""))
    rest = F.regexp_replace(F.regexp_replace(url, r"^[A-Za-z][A-Za-z0-9+.-]*://", ""), r"#[\s\S]*$", "")
    host = F.lower(F.regexp_replace(F.regexp_extract(rest, r"^[^/?]*", 0), r"^[^@]*@|:(?:80|443)?$", ""))
    path = F.regexp_extract(rest, r"[/?][\s\S]*$", 0)
    key = F.concat(F.array_join(F.reverse(F.split(host, r"\.")), ","), F.lit(")"), F.when(path.startswith("/"), path).otherwise(F.concat(F.lit("/"), path)))
    return F.regexp_replace(F.lower(key), r"[\x00-\x20]", "+")


def _uuid(page_id: Column) -> Column:
    digits = F.lpad(F.hex(F.coalesce(page_id, F.lit(0))), 16, "0")
    kind = F.when(page_id.isNull(), "00000001").otherwise("00000000")
    return F.lower(F.concat(F.lit("<urn:uuid:"), kind, F.lit("-0000-0000-"), F.substring(digits, 1, 4), F.lit("-"), F.substring(digits, 5, 12), F.lit(">")))


def _page_of(uuid: str) -> int | None:
    hexes = uuid.strip("<>").removeprefix("urn:uuid:").split("-")
    if hexes[0] != "00000000":
        return None
    n = int(hexes[3] + hexes[4], 16)
    return n - (1 << 64) if n >> 63 else n


def _target(url: Column) -> Column:
    """A url as a header field holds it: no line ends, no spaces around it."""
    return F.trim(F.regexp_replace(F.regexp_replace(F.coalesce(url, F.lit("")), "\r", "%0D"), "\n", "%0A"))


def revisits(pages: DataFrame) -> DataFrame:
    """pages: (page_id, html). (page_id, refers_to, no_id) of those that are revisits."""
    marks = stage(pages.select("page_id", F.sha2("html", 256).alias("digest"), F.octet_length("html").alias("n")).where(F.col("n") >= MIN_REVISIT).drop("n"), "payloads")
    first = marks.groupBy("digest").agg(F.min(F.struct(F.col("page_id").isNotNull().alias("known"), "page_id")).alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    later = marks.join(first, "digest").where(~F.col("page_id").eqNullSafe(F.col("first.page_id")))
    return stage(later.select("page_id", F.col("first.page_id").alias("refers_to"), F.col("first.page_id").isNull().alias("no_id")).distinct(), "revisits")


def write_archives(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> str:
    """One record per row of pages. Returns path."""
    pages = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), F.coalesce(F.col(html_col), F.lit("")).alias("html"))
    again = revisits(pages)
    if again.limit(BROADCAST_REVISITS + 1).count() <= BROADCAST_REVISITS:
        again = F.broadcast(again)
    rows = pages.join(again.withColumn("revisit", F.lit(True)), "page_id", "left").withColumn("revisit", F.coalesce("revisit", F.lit(False)) & (F.octet_length("html") >= MIN_REVISIT))
    size = F.octet_length("html").cast("string")
    head = F.concat(F.lit(f"HTTP/1.1 200 OK{CRLF}Content-Type: text/html; charset=utf-8{CRLF}Content-Length: "), size, F.lit(CRLF * 2))
    body = F.when(F.col("revisit"), "").otherwise(F.col("html"))
    refers = F.when(F.col("no_id"), _uuid(F.lit(None).cast("long"))).otherwise(_uuid(F.col("refers_to")))
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit(CRLF))
    record = F.concat(
        F.lit(f"WARC/1.1{CRLF}"),
        line("WARC-Type", F.when(F.col("revisit"), "revisit").otherwise("response")),
        line("WARC-Record-ID", _uuid(F.col("page_id"))),
        line("WARC-Date", F.lit(DATE)),
        line("WARC-Target-URI", _target(F.col("url"))),
        line("WARC-Payload-Digest", F.concat(F.lit("sha256:"), F.sha2("html", 256))),
        F.when(F.col("revisit"), F.concat(line("WARC-Refers-To", refers), line("WARC-Profile", F.lit(PROFILE)))).otherwise(""),
        line("Content-Type", F.lit("application/http;msgtype=response")),
        line("Content-Length", (F.octet_length(head) + F.octet_length(body)).cast("string")),
        F.lit(CRLF), head, body,
    )
    rows.select(record.alias("value")).write.option("lineSep", CRLF * 2).option("maxRecordsPerFile", RECORDS_PER_FILE).text(path)
    return path


class RangeReader:
    """Ranges of bytes of files, on a worker; one file is open at a time. asked holds the ranges read
    since it was last emptied."""

    def __init__(self):
        self.name, self.file, self.asked = None, None, []

    def open(self, name: str) -> int:
        """The size of the file."""
        if name != self.name:
            from pyarrow import fs

            self.close()
            store, path = fs.FileSystem.from_uri(name if "//" in name else name.replace(":/", ":///", 1))
            self.file, self.name = store.open_input_file(path), name
        return self.file.size()

    def read(self, name: str, start: int, length: int) -> bytes:
        self.open(name)
        self.asked.append((start, length))
        return self.file.read_at(length, start)

    def close(self) -> None:
        if self.file is not None:
            self.file.close()
        self.name = self.file = None


def parse_head(data: bytes, at: int = 0) -> tuple[dict[str, str], int] | None:
    """Header fields in lower case of the record that begins there, and where its block begins; None
    if the head isn't whole."""
    end = data.find(b"\r\n\r\n", at)
    if not data.startswith(b"WARC/"[: len(data) - at], at):
        raise ValueError(f"no WARC record: {data[at : at + 20]!r}")
    if end < 0:
        return None
    lines = data[at:end].decode().split(CRLF)
    return {k.lower(): v.strip(" ") for k, _, v in (x.partition(":") for x in lines[1:])}, end + 4


def walk_records(reader: RangeReader, name: str) -> Iterator[tuple[int, int, dict[str, str], bytes]]:
    """(start, length, header fields, block) of each record of an archive, in order."""
    size, at, held, base = reader.open(name), 0, b"", 0
    while at < size:
        ask = READ_BYTES
        while (head := parse_head(held, at - base) if at - base < len(held) else None) is None:
            if base + len(held) >= size:
                raise ValueError(f"{name}: the record at byte {at} is cut off")
            held, base = held[at - base :], at
            held += reader.read(name, base + len(held), min(ask, size - base - len(held)))
            ask *= 2
        fields, body = head
        stop = base + body + int(fields["content-length"])
        if stop > size:
            raise ValueError(f"{name}: the record at byte {at} is cut off")
        if stop > base + len(held):
            held, body, base = held[at - base :], body - (at - base), at
            held += reader.read(name, base + len(held), min(size, stop + READ_BYTES) - base - len(held))
        yield at, stop - at, fields, held[body : stop - base]
        at = stop + 4


def capture(start: int, length: int, fields: dict[str, str], block: bytes) -> dict:
    """What the index keeps of a record; the payload's digest is computed where it is there."""
    head, _, payload = block.partition(b"\r\n\r\n")
    http = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in head.decode().split(CRLF)[1:])}
    kind, digest = fields["warc-type"], fields["warc-payload-digest"].removeprefix("sha256:")
    if kind == "response" and (sha256(payload).hexdigest() != digest or len(payload) != int(http["content-length"])):
        raise ValueError(f"record {fields['warc-record-id']}: payload and digest don't agree")
    refers = fields.get("warc-refers-to")
    return {"url": fields["warc-target-uri"], "page_id": _page_of(fields["warc-record-id"]), "start": start, "length": length, "payload_bytes": int(http["content-length"]), "payload_digest": digest, "record_type": kind, "refers_to": _page_of(refers) if refers else None}


def read_archives(spark: SparkSession, path: str) -> DataFrame:
    """One row per record: url, archive file, start and length there, and FIELDS. The text is
    left where it is; ``fetch`` and ``record_at`` read it."""

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = RangeReader()
        for batch in batches:
            for name in batch.column(0).to_pylist():
                held = []
                for record in walk_records(reader, name):
                    reader.asked.clear()
                    held.append(capture(*record) | {"archive": name})
                    if len(held) >= BLOCK_LINES:
                        yield pa.RecordBatch.from_pylist(held, SCHEMA)
                        held = []
                yield pa.RecordBatch.from_pylist(held, SCHEMA)
        reader.close()

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).select("path", "length")  # listed, not read
    sized = files.where("length > 0").select("path").repartition(max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism), "path")
    return sized.mapInArrow(walk, "url string, page_id long, archive string, start long, length long, payload_bytes long, payload_digest string, record_type string, refers_to long")


SCHEMA = pa.schema([("url", pa.string()), ("page_id", pa.int64()), ("archive", pa.string()), ("start", pa.int64()), ("length", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64())])


BLOCK = "block long, first_key string, last_key string, lines long, packed binary"
ENTRY = "struct<block: long, first_key: string, last_key: string>"


class CaptureIndex:
    """blocks: rows of BLOCK, numbered in the order of keys. directory: (grp, first_key, last_key,
    entries), GROUP_BLOCKS of them a row."""

    def __init__(self, blocks: DataFrame, directory: DataFrame):
        self.blocks, self.directory, self._top = blocks, directory, None

    @classmethod
    def build(cls, captures: DataFrame, path: str) -> CaptureIndex:
        rows = captures.withColumn("url_key", url_key(F.col("url"))).select("url_key", *FIELDS)

        def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: list[str] = []
            block = TaskContext.get().partitionId() << 32
            for batch in batches:
                held += ["\t".join("-" if v is None else str(v) for v in row) for row in zip(*(c.to_pylist() for c in batch.columns))]
                while len(held) >= BLOCK_LINES:
                    yield _block(block, held[:BLOCK_LINES])
                    held, block = held[BLOCK_LINES:], block + 1
            if held:
                yield _block(block, held)

        # by key and page, so that many captures of one key are spread too
        ordered = rows.repartitionByRange("url_key", "page_id", "archive", "start").sortWithinPartitions("url_key", "page_id", "archive", "start")
        ordered.mapInArrow(pack, BLOCK).write.parquet(f"{path}/blocks")
        entry = F.struct("block", "first_key", "last_key")
        blocks = captures.sparkSession.read.schema(BLOCK).parquet(f"{path}/blocks")
        groups = blocks.groupBy(F.expr(f"(block >> 32 << 32) + (block & 4294967295) div {GROUP_BLOCKS}").alias("grp")).agg(F.min("first_key").alias("first_key"), F.max("last_key").alias("last_key"), F.array_sort(F.collect_list(entry)).alias("entries"))
        groups.write.parquet(f"{path}/directory")
        return cls.open(captures.sparkSession, path)

    @classmethod
    def open(cls, spark: SparkSession, path: str) -> CaptureIndex:
        return cls(spark.read.schema(BLOCK).parquet(f"{path}/blocks"), spark.read.schema(f"grp long, first_key string, last_key string, entries array<{ENTRY}>").parquet(f"{path}/directory"))

    def top(self) -> list[tuple[int, bytes, bytes]]:
        """(group, first key, last key) of the rows of the directory, in order."""
        if self._top is None:
            self._top = sorted((r.grp, r.first_key.encode(), r.last_key.encode()) for r in self.directory.select("grp", "first_key", "last_key").collect())
        return self._top

    def captures(self) -> DataFrame:
        """All captures, out of the blocks."""

        def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for packed in batch.column(0):
                    yield pa.RecordBatch.from_pylist([_parsed(x) for x in _lines(packed.as_py())], KEYED)

        return self.blocks.select("packed").mapInArrow(unpack, CAPTURE)

    def lookup(self, key: str) -> list[dict]:
        """Captures of a URL key, by page id."""
        groups = _holding(self.top(), key)
        entries = [e for r in self.directory.where(F.col("grp").isin(groups)).select("entries").collect() for e in r.entries] if groups else []
        blocks = _holding(sorted((e.block, e.first_key.encode(), e.last_key.encode()) for e in entries), key)
        found = [x for r in self.blocks.where(F.col("block").isin(blocks)).select("packed").collect() for x in _captures_of(_lines(r.packed), key)] if blocks else []
        return sorted(found, key=lambda x: (x["page_id"] is not None, x["page_id"]))

    def locate(self, keys: DataFrame) -> DataFrame:
        """keys: (url_key), each once. CAPTURE rows of all of them, by way of the directory."""
        top = keys.sparkSession.sparkContext.broadcast(self.top())  # a key in GROUP_BLOCKS x BLOCK_LINES captures

        def to_groups(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                rows = [(g, k) for k in batch.column(0).to_pylist() for g in _holding(top.value, k)]
                yield pa.RecordBatch.from_arrays([pa.array([g for g, _ in rows], pa.int64()), pa.array([k for _, k in rows], pa.string())], ["grp", "url_key"])

        def to_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            group, entries = None, []
            for batch in batches:
                rows = []
                for g, k, found in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                    if found.is_valid:
                        group, entries = g, [(e["block"], e["first_key"].encode(), e["last_key"].encode()) for e in found.as_py()]
                    elif g == group:
                        rows += [(b, k) for b in _holding(entries, k)]
                yield pa.RecordBatch.from_arrays([pa.array([b for b, _ in rows], pa.int64()), pa.array([k for _, k in rows], pa.string())], ["block", "url_key"])

        def to_captures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            block, lines, keys = None, [], []
            for batch in batches:
                out = []
                for b, k, packed in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2)):
                    if packed.is_valid:
                        block, lines = b, _lines(packed.as_py())
                        keys = [x.partition("\t")[0].encode() for x in lines]
                    elif b == block:
                        out += _captures_of(lines, k, keys)
                yield pa.RecordBatch.from_pylist(out, KEYED)

        # a group's or block's own row comes first among the keys that ask for it
        grouped = keys.select("url_key").mapInArrow(to_groups, "grp long, url_key string").unionByName(self.directory.select("grp", "entries"), allowMissingColumns=True)
        blocked = grouped.repartition("grp").sortWithinPartitions("grp", F.col("entries").isNull(), "url_key").mapInArrow(to_blocks, "block long, url_key string")
        asked = blocked.unionByName(self.blocks.select("block", "packed"), allowMissingColumns=True)
        return asked.repartition("block").sortWithinPartitions("block", F.col("packed").isNull(), "url_key").mapInArrow(to_captures, CAPTURE)

    def fetch(self, keys: DataFrame) -> DataFrame:
        """keys: (url_key), each once. The record of each of their captures, read from its range of bytes:
        CAPTURE rows made of the records themselves, whose payloads are held against their digests."""
        return read_records(self.locate(keys))


def _holding(spans: list[tuple[int, bytes, bytes]], key: str) -> list[int]:
    """Of (number, first key, last key) in order the numbers of those that may hold the key, by bisection.
    Keys compare as bytes, as Spark sorts them."""
    key = key.encode()
    low, high = bisect_left(spans, key, key=lambda x: x[2]), bisect_right(spans, key, key=lambda x: x[1])
    return [x[0] for x in spans[low:high]]


def _captures_of(lines: list[str], key: str, keys: list[bytes] | None = None) -> list[dict]:
    keys = [x.partition("\t")[0].encode() for x in lines] if keys is None else keys
    return [_parsed(x) for x in lines[bisect_left(keys, key.encode()) : bisect_right(keys, key.encode())]]


def read_records(captures: DataFrame) -> DataFrame:
    """captures: CAPTURE rows. The same made of the records that stand at their ranges of bytes."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = RangeReader()
        for batch in batches:
            out = []
            for key, name, start, length in zip(*(batch.column(k).to_pylist() for k in range(4))):
                data = reader.read(name, start, length)
                reader.asked.clear()
                fields, body = parse_head(data) or ({}, 0)
                out.append({k: v for k, v in capture(start, length, fields, data[body:]).items() if k != "url"} | {"archive": name, "url_key": key})
            yield pa.RecordBatch.from_pylist(out, KEYED)
        reader.close()

    # file by file and forwards; a hot file is a bounded number of records
    rows = captures.select("url_key", "archive", "start", "length")
    return rows.repartition("archive").sortWithinPartitions("archive", "start").mapInArrow(read, CAPTURE)


KEYED = pa.schema([("url_key", pa.string()), *((f.name, f.type) for f in SCHEMA if f.name != "url")])


def _block(number: int, lines: list[str]) -> pa.RecordBatch:
    keys = [lines[k].partition("\t")[0] for k in (0, -1)]
    return pa.RecordBatch.from_pylist([{"block": number, "first_key": keys[0], "last_key": keys[1], "lines": len(lines), "packed": zlib.compress("\n".join(lines).encode())}])


def _lines(packed: bytes) -> list[str]:
    return zlib.decompress(packed).decode().split("\n")


def _parsed(line: str) -> dict:
    values = dict(zip(("url_key", *FIELDS), line.split("\t")))
    return {k: None if v == "-" and k != "url_key" else int(v) if k in ("page_id", "start", "length", "payload_bytes", "refers_to") else v for k, v in values.items()}


def record_at(archive: str, start: int, length: int) -> tuple[dict[str, str], bytes]:
    """Header fields and block of one record, by a ranged read."""
    reader = RangeReader()
    data = reader.read(archive, start, length)
    reader.close()
    fields, body = parse_head(data) or ({}, 0)
    return fields, data[body:]


def keys_of(pages: DataFrame, url_col: str = "url") -> DataFrame:
    """(url_key) of the pages' urls as archives have them, each once."""
    return pages.select(url_key(_target(F.col(url_col))).alias("url_key")).distinct()


def archive_and_index(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> CaptureIndex:
    """Writes archives and their index to shared storage; the index is built from what is read back."""
    spark = pages.sparkSession
    path = write_archives(pages, new_path(spark, "archives"), id_col, url_col, html_col)
    return CaptureIndex.build(stage(read_archives(spark, path), "captures"), new_path(spark, "index"))
