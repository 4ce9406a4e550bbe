"""WARC archives of crawled pages, and a two-level capture index over them.

Writing: one gzip member a record, records in the order of the pages, with so many to an archive as keeps its size bounded. Pages aren't shuffled where the table of revisits is small. Of equal payloads
of 1000 bytes or more, the largest page_id is a response and the others are revisits that refer to it.
Spark's text writer stores the members, so any file system that Spark writes will do; it puts a separator after each row, for which
an empty gzip member serves: archives stay streams of gzip members, and every record a range of bytes.

Index: every archive is read once. Captures are sorted by URL key (host reversed, so that
sites lie together) and cut into compressed blocks; a sparse directory has the first and last key of every block. A look-up
searches the directory by bisection, opens the blocks that can hold the key, and reads just the record's range. ``look_up`` does so for a few URLs, ``find`` for a
table of them: the directory goes to every task while it is small, keys are bisected there, and only blocks that some key points to are opened.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import json
import zlib
from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from urllib.parse import quote, urlsplit

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import few, remove, scratch, settled

#: Payloads from this size on are stored once.
REVISIT_BYTES = 1000
#: Payload bytes of an archive, on average.
ARCHIVE_BYTES = 32 << 20
#: Means that a page may have before it counts as large; also archives that one may grow to in the worst case.
LARGE = 16
#: Captures of an index block.
BLOCK_LINES = 3000
DATE = "2020-01-01T00:00:00Z"
#: The gzip member of nothing.
EMPTY_MEMBER = gzip.compress(b"", mtime=0)
CAPTURE = "key string, page_id long, url string, path string, at long, size long, record_type string, payload_bytes long, payload_digest string, refers_to long"
_NAMES = [x.split()[0] for x in CAPTURE.split(", ")]
_KINDS = [{"string": pa.string(), "long": pa.int64()}[x.split()[1]] for x in CAPTURE.split(", ")]


def url_key(url: str) -> str:
    """Host reversed by labels, then port, path and query: ``http://a.example.com/x?y`` is ``com,example,a)/x?y``."""
    try:
        parts = urlsplit(url if "//" in url else f"//{url}")
        host, port = (parts.hostname or "").rstrip("."), parts.port
    except ValueError:
        return f"){url}"
    host = ",".join(reversed(host.removeprefix("www.").split(".")))
    tail = (parts.path or "/") + (f"?{parts.query}" if parts.query else "")
    return f"{host}{f':{port}' if port and port not in (80, 443) else ''}){tail}"


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    """A record, uncompressed: a revisit if refers_to is given. Its HTTP header tells the full payload's length either way."""
    revisit = refers_to is not None
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if revisit else http + payload
    name = lambda i: f"<urn:page:{'' if i is None else i}>"
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: {name(page_id)}", f"WARC-Date: {DATE}"]
    head += [f"WARC-Target-URI: {quoted(url or '')}"]
    head += [f"WARC-Payload-Digest: sha1:{base64.b32encode(hashlib.sha1(payload).digest()).decode()}"]
    if revisit:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {name(refers_to)}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(head).encode() + block + b"\r\n\r\n"


def _page(name: str) -> int | None:
    """The page_id in a record's name."""
    return int(d) if (d := name.removeprefix("<urn:page:").rstrip(">")) else None


def quoted(url: str) -> str:
    """A URL as a record's header has it: one line of ASCII."""
    return quote(url, safe="%!#$&()*+,/:;=?@[]~'")


def parse(raw: bytes) -> tuple[dict[str, str], int, bytes]:
    """(header fields, full payload's length, stored payload) of a record."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:])
    http, _, payload = rest[: int(fields["Content-Length"])].partition(b"\r\n\r\n")
    return fields, int(http.rpartition(b"Content-Length: ")[2]), payload


def members(data: bytes, chunk: int = 1 << 16) -> Iterator[tuple[int, int, bytes]]:
    """(start, size, content) of every gzip member that holds something."""
    at = 0
    while at < len(data):
        unzip, parts, to = zlib.decompressobj(31), [], at
        while not unzip.eof:
            if to >= len(data):
                raise ValueError("an archive ends inside a record")
            parts.append(unzip.decompress(data[to : to + chunk]))
            to = min(to + chunk, len(data))
        end = to - len(unzip.unused_data)
        if content := b"".join(parts):
            yield at, end - at, content
        at = end


def _zip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        cols = [batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).cast(pa.binary()), batch.column(3).to_pylist()]
        out, held = [], 0
        for page_id, url, html, refers_to in zip(*cols, strict=True):
            out.append(gzip.compress(record(page_id, url, html.as_py() or b"", refers_to), 1, mtime=0))
            held += len(out[-1])
            if held > 1 << 23:
                yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], ["member"])
                out, held = [], 0
        yield pa.RecordBatch.from_arrays([pa.array(out, pa.binary())], ["member"])


def write_archives(pages: DataFrame, folder: str, archive_bytes: int = ARCHIVE_BYTES) -> None:
    """A record for every row of (page_id, url, html); a null html is an empty payload. Rows that share page_id and payload are alike."""
    html = F.coalesce("html", F.lit(""))
    digest = F.sha1(html.cast("binary"))
    facts = settled(pages.select("page_id", F.octet_length(html).cast("long").alias("n"), digest.alias("digest")))
    again = facts.where(F.col("n") >= REVISIT_BYTES).groupBy("digest").agg(F.max("page_id").alias("keeper"), F.count("*").alias("copies"))
    again = settled(again.where((F.col("copies") > 1) & F.col("keeper").isNotNull()).select("digest", "keeper"))
    key = F.coalesce("page_id", F.xxhash64("digest"))
    revisits = settled(facts.join(few(again, again.count()), "digest").where(~F.col("page_id").eqNullSafe(F.col("keeper"))).select(key.alias("k"), "digest", "keeper").distinct())
    told = pages.select("page_id", "url", "html", digest.alias("digest"), F.octet_length(html).alias("n")).withColumn("k", key).join(few(revisits, revisits.count()), ["k", "digest"], "left")
    mean = int(facts.agg(F.avg("n")).first()[0] or 0) + 1
    large = facts.where(F.col("n") > LARGE * mean).agg(F.max("n")).first()[0]

    def write(rows: DataFrame, records: int) -> None:
        zipped = rows.select("page_id", "url", "html", "keeper").mapInArrow(_zip, "member binary")
        writer = zipped.select(F.col("member").cast("string").alias("value")).write.mode("append").option("maxRecordsPerFile", max(1, records))
        writer.option("encoding", "ISO-8859-1").option("lineSep", EMPTY_MEMBER.decode("latin-1")).text(folder)

    write(told.where(F.col("n") <= LARGE * mean) if large else told, archive_bytes // mean)
    if large:  # pages far over the mean come apart, so that a run of them can't make an archive that no task can hold
        write(told.where(F.col("n") > LARGE * mean), LARGE * archive_bytes // large)


def _captures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for path, content in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            rows = []
            for at, size, raw in members(content.as_py()):
                fields, full, payload = parse(raw)
                said = base64.b32decode(fields["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
                kind, refers_to = fields["WARC-Type"], fields.get("WARC-Refers-To")
                if kind == "response" and (hashlib.sha1(payload).hexdigest() != said or len(payload) != full):
                    raise ValueError(f"{path} at {at}: the payload isn't what was written")
                url = fields["WARC-Target-URI"]
                rows.append((url_key(url), _page(fields["WARC-Record-ID"]), url, path, at, size, kind, full, said, refers_to and _page(refers_to)))
            for i in range(0, len(rows), 20_000):
                yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*rows[i : i + 20_000], strict=True), _KINDS, strict=True)], _NAMES)


def captures(spark: SparkSession, folder: str) -> DataFrame:
    """CAPTURE for every record in the archives of a folder, from reading them whole."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(folder)
    return files.select("path", "content").mapInArrow(_captures, CAPTURE)


def write_index(found: DataFrame, folder: str, lines: int = BLOCK_LINES) -> None:
    """Blocks under ``folder/blocks``, the directory under ``folder/directory``. Keys are dealt by range, so a busy host spreads."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[dict] = []

        def block(rows: list[dict]) -> pa.RecordBatch:
            data = zlib.compress("\n".join(json.dumps([r[n] for n in _NAMES]) for r in rows).encode())
            return pa.RecordBatch.from_arrays([pa.array([rows[0]["key"]]), pa.array([rows[-1]["key"]]), pa.array([len(rows)], pa.int64()), pa.array([data], pa.binary())], ["first_key", "last_key", "n", "data"])

        for batch in batches:
            held += batch.to_pylist()
            while len(held) >= lines:
                yield block(held[:lines])
                held = held[lines:]
        if held:
            yield block(held)

    dealt = found.repartitionByRange("key", "page_id", "path", "at").sortWithinPartitions("key", "page_id", "path", "at")
    blocks = dealt.mapInArrow(cut, "first_key string, last_key string, n long, data binary")
    named = blocks.select(F.concat_ws("-", F.spark_partition_id(), F.monotonically_increasing_id()).alias("block"), "*")
    named.write.parquet(f"{folder}/blocks")
    found.sparkSession.read.parquet(f"{folder}/blocks").select("first_key", "last_key", "n", "block").write.parquet(f"{folder}/directory")


def _unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for data in batch.column(0):
            rows = [json.loads(x) for x in zlib.decompress(data.as_py()).split(b"\n")]
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*rows, strict=True), _KINDS, strict=True)], _NAMES)


def indexed(spark: SparkSession, folder: str) -> DataFrame:
    """CAPTURE for every line of the index."""
    return spark.read.parquet(f"{folder}/blocks").select("data").mapInArrow(_unpack, CAPTURE)


def _key_column(url: Column) -> Column:
    @F.arrow_udf("string")
    def run(urls: pa.Array) -> pa.Array:
        return pa.array([url_key(quoted(u.as_py())) for u in urls], pa.string())

    return run(url)


#: Bytes of the directory up to which every task has it.
DIRECTORY_BYTES = 64 << 20


def find(spark: SparkSession, folder: str, urls: DataFrame) -> DataFrame:
    """(url, *CAPTURE) for every capture of every URL of a table with a column url, through the directory.

    Each key is bisected in the directory, in the workers: a key's blocks lie in a row, however many they are. A directory over
    DIRECTORY_BYTES isn't sent around; then all blocks are opened and meet the keys in a join.
    """
    directory = spark.read.parquet(f"{folder}/directory")
    asked = settled(urls.select("url").distinct().select(F.col("url").alias("wanted"), _key_column(F.coalesce("url", F.lit(""))).alias("key")))
    blocks = spark.read.parquet(f"{folder}/blocks").select("block", "data")
    size = directory.agg(F.coalesce(F.sum(F.octet_length("first_key") + F.octet_length("last_key") + F.octet_length("block") + 120), F.lit(0))).first()[0]
    if size <= DIRECTORY_BYTES:
        rows = sorted(map(tuple, directory.select("last_key", "first_key", "block").collect()))
        held = spark.sparkContext.broadcast(([r[0] for r in rows], [r[1] for r in rows], [r[2] for r in rows]))

        def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            lasts, firsts, names = held.value
            for batch in batches:
                yield pa.RecordBatch.from_arrays([pa.array(sorted({name for key in batch.column(0).to_pylist() for name in names[bisect_left(lasts, key) : bisect_right(firsts, key)]}), pa.string())], ["block"])

        pointed = settled(asked.select("key").distinct().mapInArrow(place, "block string").distinct())
        blocks = blocks.join(few(pointed, pointed.count()), "block", "left_semi")
    return asked.join(blocks.select("data").mapInArrow(_unpack, CAPTURE), "key").select("wanted", *_NAMES)


def look_up(spark: SparkSession, folder: str, urls: list[str], slack: int = 4096) -> dict[str, list[dict]]:
    """The captures of each of a few URLs. Only the stretch of the directory around each key is read: parquet's key ranges narrow it, bisection does the rest. URLs in over ``slack`` blocks go through ``find``."""
    directory, found = spark.read.parquet(f"{folder}/directory"), {}
    for url in urls:
        key = url_key(quoted(url))
        near = sorted(tuple(r) for r in directory.where((F.col("first_key") <= key) & (F.col("last_key") >= key)).select("last_key", "first_key", "block").limit(slack + 1).collect())
        if len(near) > slack:
            hits = find(spark, folder, spark.createDataFrame([(url,)], "url string")).drop("wanted")
            found[url] = [r.asDict() for r in hits.orderBy("page_id").collect()]
            continue
        own = near[bisect_left(near, (key,)) :]
        own = own[: bisect_right([x[1] for x in own], key)]
        blocks = spark.read.parquet(f"{folder}/blocks").where(F.col("block").isin([x[2] for x in own])).select("data")
        found[url] = [r.asDict() for r in blocks.mapInArrow(_unpack, CAPTURE).where(F.col("key") == key).orderBy("page_id").collect()] if own else []
    return found


def _read_ranges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """For mapInArrow over (page_id, path, at, size), best in order of path and at: what the record in each range says of itself. A range is all that is read of an archive."""
    import pyarrow.fs as fs

    path, file, where = None, None, None
    for batch in batches:
        rows = []
        for page_id, own, at, size in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if own != path:
                if file:
                    file.close()
                system, where = fs.FileSystem.from_uri(own)
                path, file = own, system.open_input_file(where)
            file.seek(at)
            fields, full, payload = parse(gzip.decompress(file.read(size)))
            kind, refers_to = fields["WARC-Type"], fields.get("WARC-Refers-To")
            digest = hashlib.sha1(payload).hexdigest()
            said = base64.b32decode(fields["WARC-Payload-Digest"].removeprefix("sha1:")).hex()
            if _page(fields["WARC-Record-ID"]) != page_id or (kind == "response" and (digest != said or len(payload) != full)):
                raise ValueError(f"{own} at {at}: not the record that the index names")
            rows.append((page_id, kind, full, said, refers_to and _page(refers_to)))
        yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate((pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()))], ["page_id", "record_type", "payload_bytes", "payload_digest", "refers_to"])
    if file:
        file.close()


def read_records(found: DataFrame) -> DataFrame:
    """(page_id, record_type, payload_bytes, payload_digest, refers_to) of each capture, from its range in its archive.

    A revisit's payload is that of the response it refers to, which has to be there with the digest that the revisit names: else the read fails.
    """
    ranged = found.select("page_id", "path", "at", "size").repartitionByRange("path", "at").sortWithinPartitions("path", "at")
    read = settled(ranged.mapInArrow(_read_ranges, "page_id long, record_type string, payload_bytes long, payload_digest string, refers_to long"))
    own = read.where("record_type = 'response'")
    again = read.where("record_type = 'revisit'")
    targets = own.join(again.select(F.col("refers_to").alias("page_id")).distinct(), "page_id", "left_semi").select(F.col("page_id").alias("refers_to"), F.col("payload_bytes").alias("n"), F.col("payload_digest").alias("digest")).distinct()
    met = again.join(targets, (again["refers_to"] == targets["refers_to"]) & (again["payload_digest"] == targets["digest"]), "left").drop(targets["refers_to"])
    lost = F.raise_error(F.concat(F.lit("no response for the revisit of page "), F.coalesce(F.col("page_id").cast("string"), F.lit("without id"))))
    told = met.select("page_id", "record_type", F.when(F.col("n").isNotNull(), F.col("n")).otherwise(lost.cast("long")).alias("payload_bytes"), F.col("digest").alias("payload_digest"), "refers_to")
    return own.unionByName(told)


def read_range(spark: SparkSession, path: str, at: int, size: int) -> tuple[dict[str, str], bytes]:
    """(header fields, stored payload) of one record; no other byte of the archive is read."""
    jvm = spark._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    stream = where.getFileSystem(spark._jsc.hadoopConfiguration()).open(where)
    try:
        stream.seek(at)
        fields, _, payload = parse(gzip.decompress(bytes(jvm.org.apache.commons.io.IOUtils.toByteArray(stream, size))))
    finally:
        stream.close()
    return fields, payload


def round_trip(pages: DataFrame) -> DataFrame:
    """(page_id, record_type, payload_bytes, payload_digest, refers_to) for every record that the index finds under the URLs of the pages, read by its range.

    Archives and index are written to the shared folder and read back; they are removed then. Rows that are repeated each come back, a null URL is an empty one. Other columns are ignored; an empty table gives no row.
    """
    spark = pages.sparkSession
    folder = scratch(spark, "warc")
    write_archives(pages.select("page_id", "url", "html"), f"{folder}/archives")
    write_index(settled(captures(spark, f"{folder}/archives")), f"{folder}/index")
    # different spellings of a URL can have one key: a capture is read once
    hits = find(spark, f"{folder}/index", pages.select(F.coalesce("url", F.lit("")).alias("url"))).select("page_id", "path", "at", "size").distinct()
    found = settled(read_records(hits))
    remove(spark, folder)
    return found
