"""Web archives: a deterministic sharded WARC writer with deduplicating revisit records, and the reader that checks them.

Records are range-sorted by page id (and digest) into shards of about ``shard_bytes`` of payload; a task writes its shard as gzip
members and starts a new file when ``roll_bytes`` compressed bytes are reached. Files are written under temporary names
and moved to names that depend on shard and sequence only, so a task that runs twice leaves the same file; a manifest
lists them with their checksums. The target folder is any URI that Spark and pyarrow both open.
"""

from __future__ import annotations

import gzip
import hashlib
import io
import uuid
from bisect import bisect_right
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from namefold.llm.shared import cut, drop_folder, fresh_folder

# Fixed values of the WARC 1.1 format.
VERSION = "WARC/1.1"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
END = b"\r\n\r\n"

DATE = "2020-01-01T00:00:00Z"
_SPACE = uuid.UUID("5e0d8a52-6a1e-4d0c-9d2b-1f0a5c3f7b11")
MANIFEST_SCHEMA = "file string, n_records long, n_bytes long, sha256 string"
RECORD_SCHEMA = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long, payload binary"


def record_urn(page_id: int | None, digest: str, url: str | None) -> str:
    """A record id that depends on the record only and from which the page id can be read back."""
    if page_id is None:
        return f"urn:uuid:{uuid.uuid5(_SPACE, f'{url}\x00{digest}')}"
    return f"urn:x-page:{page_id}"


def _page_of(urn: str) -> int | None:
    head, _, page = urn.strip("<>").rpartition(":")
    return int(page) if head == "urn:x-page" else None


def _headers(fields: list[tuple[str, str]]) -> bytes:
    return (VERSION + "\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields) + "\r\n").encode()


def _uri(url: str | None) -> str:
    return "".join(c if c > " " and c != "\x7f" else f"%{ord(c):02X}" for c in url) if url else "about:blank"


def one_record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """A response with its payload, or, where ``refers_to`` is given, a revisit with the HTTP head alone."""
    head = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = head if refers_to is not None else head + payload
    fields = [("WARC-Type", "response" if refers_to is None else "revisit"), ("WARC-Record-ID", f"<{record_urn(page_id, digest, url)}>"), ("WARC-Date", DATE), ("WARC-Target-URI", _uri(url))]
    if url is None:
        fields.append(("WARC-X-No-URL", "1"))
    if refers_to is not None:
        fields += [("WARC-Profile", REVISIT_PROFILE), ("WARC-Refers-To", f"<{record_urn(refers_to, digest, None)}>")]
    fields += [("WARC-Payload-Digest", f"sha1:{digest}"), ("WARC-Block-Digest", f"sha1:{hashlib.sha1(block).hexdigest()}"), ("Content-Type", "application/http; msgtype=response"), ("Content-Length", str(len(block)))]
    return _headers(fields) + block + END


def _info(name: str) -> bytes:
    block = b"format: WARC File Format 1.1\r\nsoftware: namefold\r\n"
    return _headers([("WARC-Type", "warcinfo"), ("WARC-Record-ID", f"<urn:uuid:{uuid.uuid5(_SPACE, name)}>"), ("WARC-Date", DATE), ("WARC-Filename", name), ("Content-Type", "application/warc-fields"), ("Content-Length", str(len(block)))]) + block + END


def _writer(folder: str, roll_bytes: int, level: int):
    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyarrow import fs

        store, base = fs.FileSystem.from_uri(folder)
        store.create_dir(f"{base}/_temporary", recursive=True)
        out, done, shard, part, n = None, [], None, 0, 0
        mark, answer = None, None  # the last revisit mark: whose record it is, and what that refers to

        def close() -> None:
            nonlocal out
            if out is None:
                return
            body = out.getvalue()
            name = f"part-{shard:08d}-{part:05d}.warc.gz"
            temp = f"{base}/_temporary/{name}.{uuid.uuid4().hex}"
            with store.open_output_stream(temp, compression=None) as f:
                f.write(body)
            store.move(temp, f"{base}/{name}")
            done.append((name, n, len(body), hashlib.sha256(body).hexdigest()))
            out = None

        for batch in batches:
            cols = [batch.column(c) for c in ("shard", "page_id", "url", "html", "digest", "refers_to", "kind")]
            for i in range(batch.num_rows):
                to, page, url, html, digest, refers, kind = (c[i].as_py() for c in cols)
                if kind == 0:
                    mark, answer = (page, digest), refers
                    continue
                refers = answer if mark == (page, digest) else None
                if to != shard:
                    close()
                    shard, part = to, 0
                elif out is not None and out.tell() >= roll_bytes:
                    close()
                    part += 1
                if out is None:
                    out, n = io.BytesIO(), 0
                    out.write(gzip.compress(_info(f"part-{shard:08d}-{part:05d}.warc.gz"), level, mtime=0))
                out.write(gzip.compress(one_record(page, url, (html or "").encode(), digest, refers), level, mtime=0))
                n += 1
        close()
        yield pa.RecordBatch.from_pylist([dict(zip(("file", "n_records", "n_bytes", "sha256"), x, strict=True)) for x in done], schema=pa.schema([("file", pa.string()), ("n_records", pa.int64()), ("n_bytes", pa.int64()), ("sha256", pa.string())]))

    return write


def _payload_bytes():
    return F.octet_length(F.coalesce("html", F.lit("")))


def _digest():
    return F.sha1(F.coalesce("html", F.lit("")).cast("binary"))


def _place():
    """A string that sorts as (page id, digest) does, rows without id first."""
    return F.concat(F.coalesce(F.lpad(F.hex(F.col("page_id").bitwiseXOR(F.lit(-(1 << 63)))), 16, "0"), F.lit("")), F.lit("/"), "digest")


def plan_revisits(small: DataFrame, min_bytes: int = 1000) -> DataFrame:
    """(page_id, digest, refers_to) of the records that revisit another: of equal payloads of ``min_bytes`` or more the largest page id answers for all.

    ``small``: (page_id, digest, size) of all records. The answers are written first, so a digest that very many records
    share is split where they are joined back.
    """
    long = small.where(F.col("size") >= min_bytes)
    answers = cut(long.groupBy("digest").agg(F.max("page_id").alias("refers_to"), F.count("*").alias("n")).where("n > 1 and refers_to is not null").select("digest", "refers_to"))
    return long.select("page_id", "digest").join(answers, "digest").where(~F.col("page_id").eqNullSafe(F.col("refers_to"))).select("page_id", "digest", "refers_to").distinct()


def shard_starts(small: DataFrame, shard_bytes: int, most: int) -> list[str]:
    """Where each shard but the first begins, as ``place`` strings: about equal payload, however the ids are spread.

    Exact quantiles by payload: the distinct places are dealt into sorted ranges, the ranges' totals come to the driver,
    and each place learns the payload before it. At most ``most`` shards, so they get larger beyond that.
    """
    total = small.agg(F.sum("size")).first()[0] or 0
    if total <= shard_bytes:
        return []
    shard_bytes = max(shard_bytes, -(-total // most))
    spark = small.sparkSession
    by = small.groupBy("place").agg(F.sum("size").alias("size"))
    ranges = int(spark.conf.get("spark.sql.shuffle.partitions"))
    by = cut(by.repartitionByRange(ranges, "place").withColumn("range", F.spark_partition_id()))
    run, before = 0, []
    for at, held in sorted(by.groupBy("range").agg(F.sum("size")).collect()):
        before.append((at, run))
        run += held
    upto = Window.partitionBy("range").orderBy("place").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    shard = F.floor((F.col("before") + F.sum("size").over(upto) - F.col("size")) / shard_bytes)
    placed = by.join(F.broadcast(spark.createDataFrame(before, "range int, before long")), "range").select("place", shard.alias("shard"))
    return [r["place"] for r in placed.groupBy("shard").agg(F.min("place").alias("place")).orderBy("shard").collect()][1:]


def write_archives(pages: DataFrame, folder: str, *, min_bytes: int = 1000, shard_bytes: int = 32 << 20, roll_bytes: int = 32 << 20, level: int = 6, most_shards: int = 65_536) -> DataFrame:
    """Write all ``pages`` (page_id, url, html) as WARC files into ``folder`` and return the manifest, also kept in ``folder/_manifest``.

    Null html is an empty payload, null ids sort first and are never referred to, rows that repeat an id with the same
    payload are all written as the group's kind for that id, and an empty table writes a manifest without files. Extra
    columns are ignored. The same rows give the same files. Payloads cross the network once: digests and sizes are
    planned by themselves, and the marks of revisits travel to the shards beside the records.
    """
    spark = pages.sparkSession
    small = pages.select(F.col("page_id").cast("long").alias("page_id"), _digest().alias("digest"), _payload_bytes().cast("long").alias("size"))
    small = cut(small.withColumn("place", _place()))
    starts = shard_starts(small, shard_bytes, most_shards)
    sent = spark.sparkContext.broadcast(starts)

    @F.pandas_udf("int")
    def shard(place: pd.Series) -> pd.Series:
        return place.map(lambda x: bisect_right(sent.value, x)).astype("int32")

    records = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html", _digest().alias("digest"), F.lit(None).cast("long").alias("refers_to"), F.lit(1).alias("kind"))
    marks = plan_revisits(small, min_bytes).select("page_id", F.lit(None).cast("string").alias("url"), F.lit(None).cast("string").alias("html"), "digest", "refers_to", F.lit(0).alias("kind"))
    both = records.unionByName(marks).withColumn("shard", shard(_place()))
    both = both.repartitionById(len(starts) + 1, "shard").sortWithinPartitions("shard", "page_id", "digest", "kind", "url")
    both.mapInArrow(_writer(folder, roll_bytes, level), MANIFEST_SCHEMA).write.parquet(f"{folder}/_manifest")
    return spark.read.parquet(f"{folder}/_manifest")


def parse_archive(body: bytes) -> Iterator[dict]:
    """Records of one archive, one gzip member at a time; a digest that doesn't fit its block is an error."""
    with gzip.GzipFile(fileobj=io.BytesIO(body)) as f:
        while line := f.readline():
            if line.strip() != VERSION.encode():
                raise ValueError(f"not a WARC record: {line[:40]!r}")
            fields = {}
            while (line := f.readline()).strip():
                k, _, v = line.decode().partition(":")
                fields[k.lower()] = v.strip()
            block = f.read(int(fields["content-length"]))
            if f.read(4) != END:
                raise ValueError("a record doesn't end where its length says")
            if fields["warc-type"] == "warcinfo":
                continue
            if f"sha1:{hashlib.sha1(block).hexdigest()}" != fields["warc-block-digest"]:
                raise ValueError("block digest differs")
            head, _, payload = block.partition(b"\r\n\r\n")
            length = int(head.rpartition(b"Content-Length:")[2])
            digest = fields["warc-payload-digest"].removeprefix("sha1:")
            revisit = fields["warc-type"] == "revisit"
            if not revisit and (hashlib.sha1(payload).hexdigest() != digest or len(payload) != length):
                raise ValueError("payload digest differs")
            yield {
                "page_id": _page_of(fields["warc-record-id"]), "url": None if "warc-x-no-url" in fields else fields["warc-target-uri"], "payload_bytes": length, "payload_digest": digest,
                "record_type": fields["warc-type"], "refers_to": _page_of(fields["warc-refers-to"]) if revisit else None, "payload": None if revisit else payload,
            }


def read_archives(spark: SparkSession, folder: str, payloads: bool = True) -> DataFrame:
    """Records of all archives in ``folder`` as RECORD_SCHEMA; revisits have no payload. ``payloads=False`` leaves that column null."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.warc.gz").load(folder).select("content")
    schema = pa.schema([("page_id", pa.int64()), ("url", pa.string()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("payload", pa.binary())])

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for body in batch.column(0):
                held, size = [], 0
                for r in parse_archive(body.as_py()):
                    if not payloads:
                        r["payload"] = None
                    held.append(r)
                    size += len(r["payload"] or b"")
                    if size > 8 << 20 or len(held) >= 5000:
                        yield pa.RecordBatch.from_pylist(held, schema=schema)
                        held, size = [], 0
                yield pa.RecordBatch.from_pylist(held, schema=schema)

    return files.mapInArrow(parse, RECORD_SCHEMA)


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Query: write archives of all pages and read them back."""
    folder = fresh_folder(spark, "warc")
    write_archives(spark.read.parquet(f"{sf_dir}/pages.parquet"), folder)
    back = read_archives(spark, folder, payloads=False).drop("payload", "url")
    back = cut(back)
    drop_folder(spark, folder)
    return back


ORACLE = """
WITH p AS (SELECT page_id, octet_length(encode(coalesce(html, ''))) AS b, sha1(coalesce(html, '')) AS d FROM pages),
m AS (SELECT *, max(page_id) OVER (PARTITION BY d) AS answer FROM p)
SELECT page_id, b::BIGINT AS payload_bytes, d AS payload_digest,
  CASE WHEN b >= 1000 AND page_id <> answer THEN 'revisit' ELSE 'response' END AS record_type,
  CASE WHEN b >= 1000 AND page_id <> answer THEN answer END AS refers_to
FROM m
"""
