"""A deterministic, sharded WARC writer and the reader of its archives."""

from __future__ import annotations

import base64
import gzip
import hashlib
import zlib

import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame, functions as F

from lcroute.session import discard, materialize, scratch_path, ship_package

LEAST_BYTES = 1000
ROLL_BYTES = 64 << 20
SAMPLE_IDS = 10_000
DATE = "2000-01-01T00:00:00Z"
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
_MANIFEST = "shard long, seq long, temporary string, path string, records long, bytes long, sha1 string"
_RECORDS = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, uri string, payload binary"


def _filesystem(uri: str):
    return pyarrow.fs.FileSystem.from_uri(uri)


def _base32(hex_digest: str) -> str:
    return "sha1:" + base64.b32encode(bytes.fromhex(hex_digest)).decode()


def _hex(digest: str) -> str:
    return base64.b32decode(digest.partition(":")[2]).hex()


def record_id(page_id: int | None, ordinal: int) -> str:
    return f"<urn:x-page:{'none' if page_id is None else page_id}:{ordinal}>"


def clean_uri(url: str | None, page_id: int | None) -> str:
    """A header line can hold no control characters or spaces: these are percent-encoded."""
    if not url:
        return record_id(page_id, 0)[1:-1]
    return "".join(c if c > " " and c != "\x7f" else "".join(f"%{b:02X}" for b in c.encode()) for c in url)


def encode_record(page_id, ordinal, url, payload: bytes, refers_to: int | None) -> bytes:
    """One record as a gzip member of its own, with headers and digests made anew."""
    digest = hashlib.sha1(payload).hexdigest()
    revisit = refers_to is not None
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    lines = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: {record_id(page_id, ordinal)}",
        f"WARC-Date: {DATE}",
        f"WARC-Target-URI: {clean_uri(url, page_id)}",
        f"WARC-Payload-Digest: {_base32(digest)}",
        f"WARC-Block-Digest: {_base32(hashlib.sha1(block).hexdigest())}",
        "Content-Type: application/http; msgtype=response",
    ]
    if revisit:
        lines += [f"WARC-Refers-To: {record_id(refers_to, 0)}", f"WARC-Profile: {PROFILE}"]
    lines.append(f"Content-Length: {len(block)}")
    head = "\r\n".join(lines).encode() + b"\r\n\r\n"
    return gzip.compress(head + block + b"\r\n\r\n", compresslevel=6, mtime=0)


def decode_record(data: bytes) -> dict:
    """Fields of one record; raises where a length or digest doesn't hold."""
    head, _, rest = data.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    if len(block) != int(fields["Content-Length"]) or _base32(hashlib.sha1(block).hexdigest()) != fields["WARC-Block-Digest"]:
        raise ValueError(f"damaged record {fields['WARC-Record-ID']}")
    http, _, payload = block.partition(b"\r\n\r\n")
    length = int(http.rpartition(b"Content-Length: ")[2])
    revisit = fields["WARC-Type"] == "revisit"
    if not revisit and (len(payload) != length or _base32(hashlib.sha1(payload).hexdigest()) != fields["WARC-Payload-Digest"]):
        raise ValueError(f"damaged payload of {fields['WARC-Record-ID']}")
    page = lambda name: fields[name].split(":")[2]
    return {
        "page_id": None if page("WARC-Record-ID") == "none" else int(page("WARC-Record-ID")),
        "payload_bytes": length,
        "payload_digest": _hex(fields["WARC-Payload-Digest"]),
        "record_type": fields["WARC-Type"],
        "refers_to": int(page("WARC-Refers-To")) if revisit else None,
        "uri": fields["WARC-Target-URI"],
        "payload": None if revisit else payload,
    }


def read_members(stream, size: int = 1 << 20):
    """Decompressed gzip members of a stream, one at a time."""
    inflate, parts = zlib.decompressobj(31), []
    while chunk := stream.read(size):
        while chunk:
            parts.append(inflate.decompress(chunk))
            chunk = inflate.unused_data
            if inflate.eof:
                yield b"".join(parts)
                inflate, parts = zlib.decompressobj(31), []
    if any(parts):
        raise ValueError("archive ends inside a record")


def _references(pages: DataFrame, least: int) -> DataFrame:
    """(page_id, digest, refers_to) of the pages whose payload a larger page_id has too."""
    body = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    slim = pages.select("page_id", F.octet_length(body).alias("size"), F.sha1(body).alias("digest")).where(F.col("size") >= least)
    slim = materialize(slim, "payloads")
    copies = slim.groupBy("digest").agg(F.max("page_id").alias("refers_to"), F.count("*").alias("c")).where("c > 1 and refers_to is not null")
    copies = materialize(copies.select("digest", "refers_to"), "copies")
    found = slim.join(copies, "digest").where("page_id is null or page_id <> refers_to").select("page_id", "digest", "refers_to").distinct()
    found = materialize(found, "references")
    discard(slim, copies)
    return found


def write_archives(pages: DataFrame, target: str, least: int = LEAST_BYTES, roll: int = ROLL_BYTES, shards: int | None = None) -> DataFrame:
    """Write a record per row of pages(page_id, url, html) under the folder target (a URI
    that pyarrow's file systems can open) and return the manifest, one row per file.

    Rows are range-partitioned by page_id at bounds taken from a sample that the ids alone
    decide, and sorted, so the same table always gives the same files. Each task writes
    files of about roll compressed bytes under names of its own attempt; only attempts that
    Spark commits are listed in the manifest, whose files then get their final names.

    Payload: html in UTF-8, null counts as empty. Of records with equal payloads of least
    bytes or more, that with the largest page_id is a response (all rows of that page_id, if
    it repeats), the others are revisits that refer to it; smaller ones are responses. Null
    page_ids sort first and are never referred to; a null or empty url gives a URN; an empty
    table gives an empty manifest; other columns are ignored.
    """
    ship_package(pages.sparkSession)
    spark = pages.sparkSession
    shards = shards or int(spark.conf.get("spark.sql.shuffle.partitions"))
    source = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    marks = _references(source, least)
    ids = source.select("page_id").where("page_id is not null").distinct()
    sample = sorted(r[0] for r in ids.orderBy(F.xxhash64("page_id"), "page_id").limit(SAMPLE_IDS).collect())
    bounds = sorted({sample[len(sample) * i // shards] for i in range(1, shards)} if sample else [])
    shard = F.coalesce(F.size(F.filter(F.array(*[F.lit(b).cast("long") for b in bounds]), lambda b: b <= F.col("page_id"))), F.lit(0))
    rows = source.select("page_id", F.lit(1).alias("kind"), "url", "html", F.lit(None).cast("string").alias("digest"), F.lit(None).cast("long").alias("refers_to"))
    notes = marks.select("page_id", F.lit(0).alias("kind"), F.lit(None).cast("string").alias("url"), F.lit(None).cast("string").alias("html"), "digest", "refers_to")
    dealt = rows.union(notes).withColumn("shard", F.greatest(shard, F.lit(0)).cast("int"))
    ordered = dealt.repartitionById(len(bounds) + 1, F.col("shard")).sortWithinPartitions("page_id", "kind", "url", "html")
    target = target.rstrip("/")

    def write(batches):
        import uuid

        system, folder = _filesystem(target)
        attempt = uuid.uuid4().hex
        system.create_dir(folder, recursive=True)
        state = {"file": None, "seq": 0, "shard": None}
        done = []

        def close():
            state["file"].close()
            name = f"shard-{state['shard']:06d}-{state['seq']:05d}.warc.gz"
            done.append((state["shard"], state["seq"], state["temporary"], name, state["records"], state["bytes"], state["sha1"].hexdigest()))
            state["seq"] += 1
            state["file"] = None

        page, ordinal, notes_of = (), 0, {}
        for row in (row for batch in batches for i in range(0, batch.num_rows, 128) for row in batch.slice(i, 128).to_pylist()):
            if page != (row["page_id"],):
                page, ordinal, notes_of = (row["page_id"],), 0, {}
            if row["kind"] == 0:
                notes_of[row["digest"]] = row["refers_to"]
                continue
            payload = (row["html"] or "").encode()
            refers_to = notes_of.get(hashlib.sha1(payload).hexdigest()) if notes_of and len(payload) >= least else None
            data = encode_record(row["page_id"], ordinal, row["url"], payload, refers_to)
            ordinal += 1
            if state["file"] and state["bytes"] + len(data) > roll:
                close()
            if not state["file"]:
                temporary = f"_{attempt}-{state['seq']}.tmp"
                state |= {"file": system.open_output_stream(f"{folder}/{temporary}", compression=None), "temporary": temporary, "shard": row["shard"], "records": 0, "bytes": 0, "sha1": hashlib.sha1()}
            state["file"].write(data)
            state["records"] += 1
            state["bytes"] += len(data)
            state["sha1"].update(data)
        if state["file"]:
            close()
        if done:
            names = ["shard", "seq", "temporary", "path", "records", "bytes", "sha1"]
            yield pa.RecordBatch.from_pylist([dict(zip(names, d)) for d in done])

    def commit(batches):
        system, folder = _filesystem(target)
        for batch in batches:
            for row in batch.to_pylist():
                source_path, path = f"{folder}/{row['temporary']}", f"{folder}/{row['path']}"
                if system.get_file_info(source_path).type == pyarrow.fs.FileType.File:
                    system.move(source_path, path)
                elif system.get_file_info(path).size != row["bytes"]:
                    raise ValueError(f"{row['path']} is neither written nor committed")
            yield batch

    written = materialize(ordered.mapInArrow(write, _MANIFEST), "written")
    manifest = materialize(written.mapInArrow(commit, _MANIFEST), "manifest")
    discard(marks, written)
    return manifest


def read_archives(manifest: DataFrame, target: str, payloads: bool = False) -> DataFrame:
    """Records of the files that a manifest lists; lengths and digests are checked."""
    target = target.rstrip("/")

    def read(batches):
        system, folder = _filesystem(target)
        names = [c.split()[0] for c in _RECORDS.split(", ")]
        types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.string(), pa.binary()]
        schema = pa.schema(list(zip(names, types)))
        for batch in batches:
            for path in batch.column("path").to_pylist():
                with system.open_input_stream(f"{folder}/{path}", compression=None) as stream:
                    held = []
                    for data in read_members(stream):
                        held.append(decode_record(data) | ({} if payloads else {"payload": None}))
                        if len(held) >= 256:
                            yield pa.RecordBatch.from_pylist(held, schema)
                            held = []
                    if held:
                        yield pa.RecordBatch.from_pylist(held, schema)

    width = int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return manifest.select("path").repartition(width).mapInArrow(read, _RECORDS)


def round_trip(pages: DataFrame, target: str | None = None) -> DataFrame:
    """Write the archives, read them back and return a row per record."""
    target = target or scratch_path(pages.sparkSession, "warc")
    return read_archives(write_archives(pages, target), target).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
