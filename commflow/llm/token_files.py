"""Operator 5: token ids in byte-aligned variable-length files.

Ids are renumbered by how often they occur over all documents, so that the
most frequent ones fit one byte. A document's numbers are stored with two
control bits each (one to four bytes), control bytes apart from data bytes, and
are decoded by table look-ups in numpy. Files hold documents in ascending id
order; a file's footer tells where each document lies and how many ids it has.

A null text is empty; an empty text is the end id alone. Equal ids of documents
keep their rows, ordered by content. An empty table gives no file and no row.
Extra columns are ignored. Texts of one batch are encoded together and split
again, so a long text needs memory for itself only. Rows are dealt by range of
(id, content), so repeated ids spread over files. Driver and broadcasts hold the
vocabulary's table (bounded by the vocabulary) and one row for each file.
"""

from __future__ import annotations

import json
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from commflow.llm.encode import word_ids
from commflow.llm.shared import fresh_folder, open_store, stored

MAGIC = b"VTOK0001"
END_ID = 2
#: Texts encoded at once, and ids aimed at in one file.
BATCH = 256
FILE_TOKENS = 64 << 20

#: For each control byte: bytes of its four numbers, and their sum.
WIDTHS = np.array([[(c >> (2 * k) & 3) + 1 for k in range(4)] for c in range(256)], np.uint8)


def pack(numbers: np.ndarray) -> bytes:
    """Control bytes, then data bytes."""
    numbers = np.ascontiguousarray(numbers, np.uint32)
    n = len(numbers)
    width = 1 + (numbers > 0xFF) + (numbers > 0xFFFF) + (numbers > 0xFFFFFF)
    codes = np.zeros(-(-n // 4) * 4, np.uint8)
    codes[:n] = width - 1
    control = codes[0::4] | codes[1::4] << 2 | codes[2::4] << 4 | codes[3::4] << 6
    data = numbers.astype("<u4").view(np.uint8).reshape(n, 4)
    return control.tobytes() + data[np.arange(4) < width[:, None]].tobytes()


def unpack(raw: bytes, n: int) -> np.ndarray:
    """The numbers of ``pack``."""
    control = -(-n // 4)
    width = WIDTHS[np.frombuffer(raw, np.uint8, control)].reshape(-1)[:n]
    data = np.frombuffer(raw, np.uint8, offset=control)
    starts = np.cumsum(width, dtype=np.int64) - width
    padded = np.concatenate([data, np.zeros(3, np.uint8)])
    out = padded[starts].astype(np.uint32)
    for k in range(1, 4):
        wide = width > k
        if not wide.any():
            break
        out[wide] |= padded[starts[wide] + k].astype(np.uint32) << np.uint32(8 * k)
    return out


ENCODED = "doc_id long, n_tokens long, ids binary, counts binary"


def encoded(docs: DataFrame, tokenizer: str, end_id: int = END_ID) -> DataFrame:
    """doc_id, n_tokens and ids (little-endian unsigned 32 or 16 bits), end id included.

    Each task ends with a row that holds, in ``counts``, how often it met each id.
    """

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = word_ids(tokenizer)
        end = np.array([end_id], words.dtype).tobytes()
        total = np.zeros(max(words.tokenizer.get_vocab_size(), end_id + 1), np.int64)
        names = [x.split()[0] for x in ENCODED.split(", ")]
        for batch in batches:
            for k in range(0, batch.num_rows, BATCH):
                part = batch.slice(k, BATCH)
                ids = [x + end for x in words.encode(part.column(1).to_pylist())]
                total += np.bincount(np.frombuffer(b"".join(ids), words.dtype), minlength=len(total))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(x) // len(end) for x in ids], pa.int64()), pa.array(ids, pa.binary()), pa.nulls(len(ids), pa.binary())], names=names)
        words.trim()
        yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.array([0], pa.int64()), pa.nulls(1, pa.binary()), pa.array([total.tobytes()], pa.binary())], names=names)

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(encode, ENCODED)


def ranks(ids: DataFrame) -> np.ndarray:
    """Ids by falling frequency (ties by id), counted over all documents."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(0, np.int64)
        for batch in batches:
            for raw in batch.column(0):
                new = np.frombuffer(raw.as_buffer(), np.int64)
                total = new + total if len(total) else new
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen, pa.int64()), pa.array(total[seen], pa.int64())], names=["id", "n"])

    rows = ids.where("counts IS NOT NULL").select("counts").mapInArrow(count, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))
    table = rows.toPandas().sort_values(["n", "id"], ascending=[False, True])  # one row for each id of the vocabulary at most
    return table["id"].to_numpy(np.uint32)


def write(docs: DataFrame, tokenizer: str, end_id: int = END_ID, folder: str | None = None) -> DataFrame:
    """Write the files; one row for each: folder, file, first_id, n_docs, n_tokens, in order of ``part``."""
    spark = docs.sparkSession
    folder = folder or fresh_folder(spark, "tokens")
    ids = stored(encoded(docs, tokenizer, end_id), "token-ids")
    table = ranks(ids)
    sent = spark.sparkContext.broadcast(table)
    size = ids.agg(F.sum("n_tokens")).first()[0] or 0
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size // FILE_TOKENS))

    def save(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        store, base = open_store(folder)
        store.create_dir(base, recursive=True)
        number = np.zeros(int(sent.value.max(initial=0)) + 1, np.uint32)
        number[sent.value] = np.arange(len(sent.value), dtype=np.uint32)
        name, out, entries = f"tokens-{uuid.uuid4().hex}.vtok", None, []
        for batch in batches:
            for doc_id, n, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                if out is None:
                    out = store.open_output_stream(f"{base}/{name}", compression=None)
                    out.write(MAGIC)
                packed = pack(number[np.frombuffer(raw.as_buffer(), np.dtype(f"<u{len(raw.as_buffer()) // n}"))])
                entries.append((doc_id, n, len(packed)))
                out.write(packed)
        if out is None:
            return
        footer = np.array([(-1 if d is None else d, d is None, n, b) for d, n, b in entries], np.int64).tobytes()
        out.write(footer + json.dumps({"docs": len(entries), "footer": len(footer)}).encode().ljust(64))
        out.close()
        columns = [[TaskContext.get().partitionId()], [name], [len(entries)], [sum(x[1] for x in entries)], [out_bytes(entries)]]
        yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int32()), pa.array(columns[1]), *(pa.array(x, pa.int64()) for x in columns[2:])], names=["part", "file", "n_docs", "n_tokens", "n_bytes"])

    placed = ids.where("ids IS NOT NULL").select("doc_id", "n_tokens", "ids").repartitionByRange(parts, "doc_id", F.xxhash64("ids")).sortWithinPartitions("doc_id", "ids")
    files = stored(placed.mapInArrow(save, "part int, file string, n_docs long, n_tokens long, n_bytes long"), "token-files")
    store, base = open_store(folder)
    store.create_dir(base, recursive=True)
    with store.open_output_stream(f"{base}/ranks.u4", compression=None) as out:
        out.write(table.astype("<u4").tobytes())
    return files.withColumn("folder", F.lit(folder))


def out_bytes(entries: list[tuple]) -> int:
    """Bytes of the packed documents of a file."""
    return sum(x[2] for x in entries)


def read(files: DataFrame, with_ids: bool = False) -> DataFrame:
    """Every document as the files hold it: doc_id, start, n_tokens, ids_crc32 (and its ids).

    Each file is read by one task, a run of whole documents at a time.
    """
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row for each file
    based = files.withColumn("base", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)))

    def load(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table: tuple[str, np.ndarray] = ("", np.empty(0, np.uint32))
        for batch in batches:
            for row in batch.to_pylist():
                if table[0] != row["folder"]:
                    store, place = open_store(f"{row['folder']}/ranks.u4")
                    with store.open_input_file(place) as f:
                        table = (row["folder"], np.frombuffer(f.read(), "<u4").astype(np.uint32))
                store, place = open_store(f"{row['folder']}/{row['file']}")
                with store.open_input_file(place) as f:
                    tail = json.loads(f.read_at(64, f.size() - 64))
                    entries = np.frombuffer(f.read_at(tail["footer"], f.size() - 64 - tail["footer"]), np.int64).reshape(-1, 4)
                    at, start, k = len(MAGIC), row["base"], 0
                    ends = np.cumsum(entries[:, 3])
                    while k < len(entries):
                        m = max(k + 1, int(np.searchsorted(ends, (ends[k - 1] if k else 0) + (4 << 20), "right")))
                        data = f.read_at(int(entries[k:m, 3].sum()), at)
                        at += len(data)
                        out, p = [], 0
                        for doc_id, null, n, size in entries[k:m].tolist():
                            ids = table[1][unpack(data[p : p + size], n)]
                            raw = ids.astype("<u4").tobytes()
                            out.append((None if null else doc_id, start, n, zlib.crc32(raw), raw if with_ids else None))
                            p, start = p + size, start + n
                        k = m
                        cols = list(zip(*out, strict=True))
                        names = ["doc_id", "start", "n_tokens", "ids_crc32", "ids"]
                        yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in cols[:4]), pa.array(cols[4], pa.binary())][: 4 + with_ids], names=names[: 4 + with_ids])

    parts = int(files.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # given, lest small rows be put in one task
    spread = based.select("folder", "file", "base").repartition(parts, "file")
    return spread.mapInArrow(load, "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids binary" * with_ids)
