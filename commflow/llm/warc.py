"""Operator 4: WARC archives written with an index, read back by byte ranges.

``write`` turns pages into archive files and an index that holds file, offset,
length, URL and digest of every record; ``read`` takes any selection of index
rows, sorts them by place, joins neighbouring byte ranges into one read and
parses the records from it.

Of pages with equal payloads of at least ``min_bytes`` bytes, the one with the
largest id becomes a response and the others become revisits of it; smaller
ones are all responses. Null html is an empty payload, a null url an empty
target. Repeated rows with one id and one payload are one response and its
revisits of itself. An empty table gives an empty index. Other columns are
ignored.

Hot payloads: groups are found on digests alone (partial aggregation first);
only digests with several pages are joined back, spread over ``SALTS`` parts.
The archive a failed task leaves behind is named by no index row.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from commflow.llm.shared import fresh_folder, open_store, stored

SALTS = 16
#: Bytes of archive that one file holds at most, give or take a record.
FILE_BYTES = 256 << 20
#: Reads closer than this are joined, up to the size of one block.
GAP_BYTES = 64 << 10
BLOCK_BYTES = 8 << 20

INDEX = "page_id long, file string, offset long, length long, url string, digest string, record_type string"
RECORD = "page_id long, url string, record_type string, refers_to long, payload_bytes long, payload_digest string, payload string"


def _head(fields: list[tuple[str, object]], first: str) -> bytes:
    return (first + "\r\n" + "".join(f"{k}: {v}\r\n" for k, v in fields) + "\r\n").encode()


def _record(page_id: int, url: str, payload: bytes, digest: str, first: int | None) -> bytes:
    """One record as a gzip member. A revisit holds the reply's head alone."""
    length = len(payload)
    head = _head([("Content-Type", "text/html; charset=utf-8"), ("Content-Length", length)], "HTTP/1.1 200 OK")
    block = head if first is not None else head + payload
    fields: list[tuple[str, object]] = [
        ("WARC-Type", "response" if first is None else "revisit"),
        ("WARC-Record-ID", f"<urn:page:{page_id}>"),
        ("WARC-Target-URI", url.replace("\r", "%0D").replace("\n", "%0A")),
        ("WARC-Date", "2024-01-01T00:00:00Z"),
        ("WARC-Payload-Digest", f"sha1:{digest}"),
    ]
    if first is not None:
        fields += [("WARC-Refers-To", f"<urn:page:{first}>"), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]
    fields += [("Content-Type", "application/http; msgtype=response"), ("Content-Length", len(block))]
    packer = zlib.compressobj(4, zlib.DEFLATED, 31)
    return packer.compress(_head(fields, "WARC/1.1") + block + b"\r\n\r\n") + packer.flush()


def _fields(head: bytes) -> dict[str, str]:
    return dict(x.split(": ", 1) for x in head.decode().split("\r\n")[1:] if ": " in x)


def _parse(member: bytes) -> tuple:
    """A row of RECORD from one gzip member.

    A response's size and digest are those of the payload as it was read; an
    archive whose payload is not what it was written with is an error. A revisit
    has no payload and repeats what its head says.
    """
    raw = zlib.decompress(member, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = _fields(head)
    block = rest[: int(fields["Content-Length"])]
    reply, _, payload = block.partition(b"\r\n\r\n")
    number = lambda name: int(fields[name].strip("<>").rpartition(":")[2])
    revisit = fields["WARC-Type"] == "revisit"
    size, digest = int(_fields(reply)["Content-Length"]), fields["WARC-Payload-Digest"].partition(":")[2]
    if not revisit:
        found = len(payload), base64.b32encode(hashlib.sha1(payload).digest()).decode()
        if found != (size, digest):
            raise ValueError(f"record {fields['WARC-Record-ID']}: the payload is damaged")
    return (
        number("WARC-Record-ID"),
        fields.get("WARC-Target-URI", ""),
        fields["WARC-Type"],
        number("WARC-Refers-To") if revisit else None,
        size,
        digest,
        None if revisit else payload.decode(),
    )


def with_verdicts(pages: DataFrame, min_bytes: int = 0) -> DataFrame:
    """page_id, url, html, sha1 and ``first``: the response that a revisit repeats, else null."""
    rows = pages.select(
        F.col("page_id").cast("long").alias("page_id"),
        F.coalesce(F.col("url"), F.lit("")).alias("url"),
        F.coalesce(F.col("html"), F.lit("")).alias("html"),
    ).withColumn("sha1", F.sha1(F.col("html").cast("binary")))
    groups = (
        rows.where(F.octet_length("html") >= min_bytes)
        .groupBy("sha1")
        .agg(F.max("page_id").alias("last_id"), F.count("*").alias("n"))
        .where("n > 1")
        .select("sha1", "last_id", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    )
    salted = rows.withColumn("salt", F.pmod(F.xxhash64("page_id"), F.lit(SALTS)).cast("int"))
    joined = salted.join(groups.hint("shuffle_hash"), ["sha1", "salt"], "left")
    return joined.select("page_id", "url", "html", "sha1", F.when(F.col("last_id") != F.col("page_id"), F.col("last_id")).alias("first"))


def write(pages: DataFrame, min_bytes: int = 0, folder: str | None = None) -> DataFrame:
    """Write archives of all pages; the stored index."""
    folder = folder or fresh_folder(pages.sparkSession, "warc")

    def archive(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        store, base = open_store(folder)
        store.create_dir(base, recursive=True)
        out, name, offset = None, "", 0
        for frame in frames:
            index = []
            for page_id, url, html, sha1, first in zip(frame["page_id"], frame["url"], frame["html"], frame["sha1"], frame["first"], strict=True):
                if out is None or offset >= FILE_BYTES:
                    if out is not None:
                        out.close()
                    name, offset = f"pages-{uuid.uuid4().hex}.warc.gz", 0
                    out = store.open_output_stream(f"{base}/{name}", compression=None)
                digest = base64.b32encode(bytes.fromhex(sha1)).decode()
                revisit = not pd.isna(first)
                member = _record(page_id, url, html.encode("utf-8", "surrogatepass"), digest, int(first) if revisit else None)
                out.write(member)
                index.append((page_id, name, offset, len(member), url, digest, "revisit" if revisit else "response"))
                offset += len(member)
            yield pd.DataFrame(index, columns=[x.split()[0] for x in INDEX.split(", ")])
        if out is not None:
            out.close()

    index = with_verdicts(pages, min_bytes).mapInPandas(archive, INDEX)
    return stored(index, "warc-index").withColumn("folder", F.lit(folder))


def read(index: DataFrame) -> DataFrame:
    """The records of the given index rows, each range of neighbours read at once."""

    def ranges(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [x.split()[0] for x in RECORD.split(", ")]
        opened: tuple[str, object] = ("", None)
        for frame in frames:
            rows = frame[["folder", "file", "offset", "length"]].itertuples(index=False)
            run: list = []
            for row in [*rows, None]:
                ends = run[-1].offset + run[-1].length if run else 0
                joins = row is not None and run and (row.folder, row.file) == (run[0].folder, run[0].file) and row.offset - ends <= GAP_BYTES and row.offset + row.length - run[0].offset <= BLOCK_BYTES
                if run and not joins:
                    path = f"{run[0].folder}/{run[0].file}"
                    if opened[0] != path:
                        store, place = open_store(path)
                        opened = (path, store.open_input_file(place))
                    start = run[0].offset
                    data = opened[1].read_at(ends - start, start)
                    yield pd.DataFrame([_parse(data[x.offset - start : x.offset - start + x.length]) for x in run], columns=names).astype({"refers_to": "Int64"})
                    run = []
                if row is not None:
                    run.append(row)

    placed = index.select("folder", "file", "offset", "length", F.floor(F.col("offset") / BLOCK_BYTES).alias("block"))
    return placed.repartition("file", "block").sortWithinPartitions("file", "offset").drop("block").mapInPandas(ranges, RECORD)
