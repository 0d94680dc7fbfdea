"""Operator 6: benchmark passages found with one Aho-Corasick automaton.

Test items and documents are normalised alike (A-Z lowered, everything outside
digits, letters a-z and characters beyond ASCII read as one blank). The
automaton holds every window of ten item words, or the whole item where it has
fewer words, each between blanks, so that hits fall on whole words. A text is
scanned once; hits are mapped to places in the original text.

An item or text that is null, empty or without words gives no window and no
hit. Items with equal words share windows and are all named. An empty benchmark
leaves every document clean. Documents pass through row by row (repeats as
well); extra columns stay, but for those with the name of a
result column, which are replaced.

Size: windows reach the workers in blocks of at most ``block_bytes`` of text, a
fixed bound; a larger benchmark means more blocks and one scan for each, whose
results are joined by row. No benchmark is refused and none is cut.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: One byte for each byte of UTF-8; separators become blanks.
FOLD = bytes(x + 32 if 65 <= x <= 90 else x if 48 <= x <= 57 or 97 <= x <= 122 or x >= 128 else 32 for x in range(256))
WORD = re.compile(rb"[^ ]+")
SPANS = "array<struct<item_id: string, first_byte: long, end_byte: long>>"


def folded(text: str | None) -> bytes:
    """The normalised bytes, one for each byte of the text's UTF-8."""
    return (text or "").encode("utf-8", "surrogatepass").translate(FOLD)


def windows(text: str | None, size: int) -> list[bytes]:
    """The windows of an item."""
    words = folded(text).split()
    return [b" ".join(words[i : i + size]) for i in range(max(1, len(words) - size + 1))] if words else []


def automaton(block: tuple[tuple[str, bytes], ...]):
    """One machine over (item, window) pairs."""
    import ahocorasick

    found: dict[bytes, list[str]] = {}
    for item, window in block:
        found.setdefault(window, []).append(item)
    machine = ahocorasick.Automaton()
    for window, items in found.items():
        machine.add_word(f" {window.decode('latin-1')} ", (len(window), sorted(set(items))))
    machine.make_automaton()
    return machine


def scan(text: str | None, machine) -> tuple[int, np.ndarray, list[tuple[str, int, int]]]:
    """Words, places of hit words and spans in bytes of the original text."""
    raw = folded(text)
    words = raw.split()
    line = b" " + b" ".join(words) + b" "
    hits = [(end - size, end, items) for end, (size, items) in machine.iter(line.decode("latin-1"))] if words and len(machine) else []
    if not hits:
        return len(words), np.empty(0, np.int64), []
    starts = np.concatenate([[0], np.cumsum([len(w) + 1 for w in words])]) + 1  # of words in line; the last is past the end
    places = np.array([(m.start(), m.end()) for m in WORD.finditer(raw)])
    hit = np.zeros(len(words), bool)
    spans = []
    for first, end, items in hits:
        a, b = int(np.searchsorted(starts, first)), int(np.searchsorted(starts, end))
        hit[a:b] = True
        spans += [(item, int(places[a, 0]), int(places[b - 1, 1])) for item in items]
    return len(words), np.flatnonzero(hit), spans


def _blocks(benchmark: DataFrame, item: str, text: str, size: int, block_bytes: int) -> Iterator[tuple]:
    """Windows of the items in blocks; items are streamed, not gathered."""
    block, held = [], 0
    for row in benchmark.select(F.col(item).cast("string").alias("i"), F.col(text).alias("t")).toLocalIterator():
        for window in windows(row.t, size):
            block.append((row.i, window))
            held += len(window)
            if held >= block_bytes:
                yield tuple(block)
                block, held = [], 0
    yield tuple(block)


def find(docs: DataFrame, benchmark: DataFrame, size: int = 10, block_bytes: int = 8 << 20, text: str = "text", item: str = "item_id", item_text: str = "text") -> DataFrame:
    """``docs`` with n_words, hit_words (places), spans and items of each text."""
    spark = docs.sparkSession
    own = [c for c in docs.columns if c not in ("n_words", "hit_words", "spans", "items")]
    docs = docs.select(*[F.col(f"`{c}`") for c in own])
    for k, block in enumerate(_blocks(benchmark, item, item_text, size, block_bytes)):
        sent = spark.sparkContext.broadcast(block)

        def scanned(batches: Iterator[pa.RecordBatch], sent=sent, k=k) -> Iterator[pa.RecordBatch]:
            machine = automaton(sent.value)
            for batch in batches:
                n, hit, spans = [], [], []
                for x in batch.column(batch.schema.get_field_index(text)):
                    a, b, c = scan(x.as_py(), machine)
                    n.append(a), hit.append(b.tolist()), spans.append([{"item_id": i, "first_byte": s, "end_byte": e} for i, s, e in c])
                old = [[], []] if k == 0 else [batch.column(batch.schema.get_field_index(c)).to_pylist() for c in ("hit_words", "spans")]
                if k:
                    hit = [sorted({*x, *y}) for x, y in zip(old[0], hit, strict=True)]
                    spans = [x + y for x, y in zip(old[1], spans, strict=True)]
                kind = pa.list_(pa.struct([("item_id", pa.string()), ("first_byte", pa.int64()), ("end_byte", pa.int64())]))
                kept = [batch.column(batch.schema.get_field_index(c)) for c in own]
                yield pa.RecordBatch.from_arrays([*kept, pa.array(n, pa.int64()), pa.array(hit, pa.list_(pa.int64())), pa.array(spans, kind)], names=[*own, "n_words", "hit_words", "spans"])

        schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields if f.name in own), "n_words long", "hit_words array<long>", f"spans {SPANS}"])
        docs = docs.mapInArrow(scanned, schema)
    return docs.withColumn("items", F.expr("array_sort(array_distinct(transform(spans, s -> s.item_id)))"))


def item_hash(items: str = "items") -> F.Column:
    """Digest of the sorted item ids."""
    return F.sha2(F.array_join(items, ",").cast("binary"), 256)


def hash_of(items: list[str]) -> str:
    """The same in Python."""
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()
