"""Operator 10: interpolated modified Kneser-Ney model, counted in Spark.

Texts are written once as chunks: numbers of some texts' words, packed. A
dictionary gives every training word a number; words met elsewhere share one that
no counted n-gram has. The rest goes slice by slice (``SLICES``), so that one
slice's n-grams at most are on disk at a time, and no table of the longest ones is
kept. A first round per slice counts distinct n-grams, which are dealt by their
last two words: a part sees all that counts of distinct predecessors need, down to
two words. Kept are counts of counts, the table of two-word n-grams and what
follows from it. A second round counts again, dealt by the two words before the
last: a part then has whole contexts of two and more words, scores its n-grams and
sends back sums by text.

A frequent pair of words would put too much into one part. N-grams that end in such
a pair (``HOT`` of a part or more), or have it before their last word in the second
round, are dealt by the word before, too. The driver adds up what the parts counted
of the pairs themselves, and three-word counts behind them are looked up in a table
that the first round keeps for those pairs.

Null or empty text is the end mark alone. With no training row all probabilities
are 1 / (V + 1) with V = 0. Repeated rows count each time. Extra columns are kept
but for those with the name of a result. Long texts are handled whole; n-grams do
not cross texts. The driver holds counts of counts, frequent pairs, and one row for
each chunk and a few for each part of a slice.
"""

from __future__ import annotations

import functools
import io
import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from commflow.llm import ngram_store as S
from commflow.llm.shared import discard, fresh_folder, open_store, stored

#: Tokens of a chunk, about.
CHUNK = 1_000_000
#: Tokens of a part, about.
PART_TOKENS = 1_000_000
#: Tokens of a part at least: each chunk has a block for each part, so parts of fewer would make many small blocks.
LEAST_TOKENS = 32_000
#: Parts of what is known of single words, about: each part of n-grams has a block for each of them.
SHARES = 64
#: Slices of the n-grams; the disk they need falls with it, the number of jobs rises.
SLICES = 6
#: Share of a part from which the n-grams behind one pair of words are spread.
HOT = 0.25

#: Numbers of the mark before a text and of words that were not learnt.
BEGIN, UNKNOWN = 0, 1
RESULTS = ("n_tokens", "n_known", "base_score", "score")
ROWS = "kind string, part int, block binary, file string, n int, numbers array<long>"


@dataclass
class Model:
    """Where chunks and arrays lie, and the few numbers that go with them."""

    spark: SparkSession
    folder: str
    order: int
    parts: int  # of words
    cells: int  # of a slice
    shares: int  # of what is known of single words
    fields: str | None  # columns that the chunks' rows have
    chunks: list  # names
    words: list  # files of the dictionary, by part
    tokens: int
    vocabulary: int
    grams: dict = field(default_factory=dict)  # counts of counts, by order
    discounts: dict = field(default_factory=dict)  # by order
    singles: list = field(default_factory=list)  # files of one-word counts and contexts, by part
    pairs: list = field(default_factory=list)  # files of two-word counts, by slice and part
    spread: list = field(default_factory=list)  # files of three-word counts behind frequent pairs, by slice and part
    hot: np.ndarray = field(default_factory=lambda: np.empty(0, np.uint64))  # frequent pairs, sorted
    hot_counts: np.ndarray = field(default_factory=lambda: np.empty(0, np.int64))  # their own two-word counts
    hot_sums: np.ndarray = field(default_factory=lambda: np.empty((0, 4)))  # their total as contexts and numbers of 1, 2 and more
    continuations: int = 0
    base: tuple = (0, 0, 0)  # one-word n-grams with count 1, with count 2, and all


def discounts(c1: int, c2: int, c3: int, c4: int) -> tuple[float, float, float]:
    """Discounts of counts 1, 2 and 3 or more from counts of counts; halves where those are too few."""
    if not (c1 and c2):
        return 0.5, 1.0, 1.5
    y = c1 / (c1 + 2 * c2)
    d3 = 3 - 4 * y * c4 / c3 if c3 else 1.5
    return tuple(min(float(k), max(0.0, d)) for k, d in ((1, 1 - 2 * y * c2 / c1), (2, 2 - 3 * y * c3 / c2), (3, d3)))


def _pair(high: np.ndarray, low: np.ndarray) -> np.ndarray:
    return high.astype(np.uint64) << np.uint64(32) | low.astype(np.uint64)


def _nested(columns: list[np.ndarray]) -> list[np.ndarray]:
    """The group of each row by the first column, by the first two, and so on; as many columns as fit are sorted together."""
    out, group, k = [], np.zeros(len(columns[0]), np.uint64), 0
    while k < len(columns):
        key, widths = group, []
        bits = int(group.max(initial=0)).bit_length()
        while k < len(columns) and bits + (width := int(columns[k].max(initial=0)).bit_length()) <= 64:
            key = key << np.uint64(width) | columns[k].astype(np.uint64)
            bits, k = bits + width, k + 1
            widths.append(width)
        order = np.argsort(key)
        key = key[order]
        for j in range(len(widths)):
            prefix = key >> np.uint64(sum(widths[j + 1 :]))
            new = np.zeros(len(key), np.int64)
            new[1:] = prefix[1:] != prefix[:-1]
            group = np.empty(len(key), np.uint64)
            group[order] = np.cumsum(new)
            out.append(group.astype(np.int64))
    return out


def _heads(group: np.ndarray) -> np.ndarray:
    """One place of each group."""
    first = np.empty(int(group.max(initial=-1)) + 1, np.int64)
    first[group] = np.arange(len(group))
    return first


def _hash(*columns: np.ndarray) -> np.ndarray:
    return S.keys([x.astype(np.uint64) for x in columns])


def _ending(columns: list[np.ndarray], hot: np.ndarray) -> np.ndarray:
    """What n-grams are counted by: a hash of their last two words, of three if those are a frequent pair."""
    h = _hash(*columns[-2:])
    if len(hot):
        many = np.flatnonzero(_among(_pair(*columns[-2:]), hot))
        h[many] = _hash(*[x[many] for x in columns[-3:]])
    return h


def _place(h: np.ndarray, parts: int) -> np.ndarray:
    """The part of each hash; rises with it."""
    return ((h >> np.uint64(40)) * np.uint64(parts) >> np.uint64(24)).astype(np.int64)


def _slice(pair: np.ndarray) -> np.ndarray:
    """The slice of each pair of words."""
    return ((pair * S.STEP >> np.uint64(40)) * np.uint64(SLICES) >> np.uint64(24)).astype(np.int64)


def _counts_of_counts(counts: np.ndarray) -> list[int]:
    return [int((counts == k).sum()) for k in (1, 2, 3, 4)]


def _less(count: np.ndarray, d: tuple) -> np.ndarray:
    return np.maximum(0, count - np.array([0.0, *d])[np.minimum(count, 3).astype(np.int64)])


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    """Rows of (kind, part, block, file, n, numbers)."""
    kinds = (pa.string(), pa.int32(), pa.binary(), pa.string(), pa.int32(), pa.list_(pa.int64()))
    cols = list(zip(*rows, strict=True)) if rows else [[]] * 6
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["kind", "part", "block", "file", "n", "numbers"])


def _by_part(batches: Iterator[pa.RecordBatch], first: str = "part", second: str = "block") -> Iterator[tuple[int, list[bytes]]]:
    """The blocks of one part after another; rows come part by part."""
    now, held = None, []
    for batch in batches:
        for part, raw in zip(batch.column(first).to_pylist(), batch.column(second).to_pylist(), strict=True):
            if part != now and held:
                yield now, held
                held = []
            now = part
            held.append(raw)
    if held:
        yield now, held


def _joined(blocks: list[bytes]) -> list[np.ndarray]:
    """The arrays of some blocks, end to end."""
    return [np.concatenate(x) for x in zip(*map(S.unpacked, blocks), strict=True)]


# --- chunks


def _write_chunks(texts: DataFrame, folder: str, text: str, learn: str | None, always: bool, rows: bool) -> list[str]:
    """Write the texts as chunks; their names."""
    own = [c for c in texts.columns if c not in (text, learn)] if rows else []
    extra = [F.coalesce(F.col(f"`{learn}`").cast("boolean"), F.lit(False)) if learn else F.lit(always)]
    table = texts.select(F.col(f"`{text}`").cast("string"), *extra, *[F.col(f"`{c}`") for c in own])

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, base = open_store(folder)
        store.create_dir(base, recursive=True)
        ids, kept, size = [], [], 0

        def flush() -> pa.RecordBatch:
            name = f"chunk-{uuid.uuid4().hex}"
            distinct, back, count = np.unique(np.concatenate(ids), return_inverse=True, return_counts=True)
            order = np.argsort(-count, kind="stable")
            rank = np.empty(len(order), np.uint32)
            rank[order] = np.arange(len(order), dtype=np.uint32)
            small = rank[back].astype("<u2" if len(order) <= 1 << 16 else "<u4")
            flags = np.concatenate([x.column(1).to_numpy(zero_copy_only=False) for x in kept]).astype(np.uint8)
            parts = (distinct[order].astype("<u8"), small, np.array([len(x) for x in ids], "<u4"), flags)
            _put(f"{folder}/{name}.words", pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.large_binary()) for x in parts], names=["table", "ids", "lengths", "learn"]))
            if own:
                _put(f"{folder}/{name}.rows", pa.Table.from_batches([x.select(list(range(2, 2 + len(own)))) for x in kept]).combine_chunks())
            return pa.RecordBatch.from_arrays([pa.array([name]), pa.array([sum(map(len, ids))], pa.int64())], names=["chunk", "n"])

        for batch in batches:
            start = 0
            for k, x in enumerate(S.text_ids(batch.column(0))):
                ids.append(x)
                size += len(x)
                if size >= CHUNK:
                    kept.append(batch.slice(start, k + 1 - start))
                    yield flush()
                    ids, kept, size, start = [], [], 0, k + 1
            if start < batch.num_rows:
                kept.append(batch.slice(start))
        if ids:
            yield flush()

    done = stored(table.mapInArrow(write, "chunk string, n long"), "language-chunks")
    names = [r["chunk"] for r in done.select("chunk").orderBy("chunk").collect()]  # one for each chunk
    discard(done)
    return names


def _put(path: str, data: pa.RecordBatch | pa.Table) -> None:
    store, place = open_store(path)
    with store.open_output_stream(place, compression=None) as out, pa.ipc.new_stream(out, data.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as file:
        file.write(data)


def _get(path: str) -> pa.Table:
    store, place = open_store(path)
    with store.open_input_stream(place, compression=None) as source:
        raw = source.read()
    return pa.ipc.open_stream(io.BytesIO(raw)).read_all()


def _chunk(folder: str, name: str) -> list[np.ndarray]:
    """Word numbers of the table, places in it, lengths of texts, whether they are learnt from."""
    raw = [c[0].as_buffer() for c in _get(f"{folder}/{name}.words").columns]
    table = np.frombuffer(raw[0], "<u8").astype(np.uint64)
    return [table, np.frombuffer(raw[1], "<u2" if len(table) <= 1 << 16 else "<u4"), np.frombuffer(raw[2], "<u4").astype(np.int64), np.frombuffer(raw[3], np.uint8).astype(bool)]


def _padded(ids: np.ndarray, lengths: np.ndarray, pad: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Texts with ``pad`` marks before each, the places of words, and the text of each."""
    owner = np.repeat(np.arange(len(lengths)), lengths)
    at = np.arange(len(ids)) + pad * (owner + 1)
    out = np.full(len(ids) + pad * len(lengths), BEGIN, np.uint32)
    out[at] = ids
    return out, at, owner


def _each(spark: SparkSession, names: list[str], make, schema: str) -> DataFrame:
    """``make(number, name)`` of every chunk, as rows."""
    tasks = max(1, min(len(names), max(int(spark.conf.get("spark.sql.shuffle.partitions")), len(names) // 8)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in batch.column(0).to_pylist():
                yield from make(k, names[k])

    return spark.range(0, len(names), 1, tasks).mapInArrow(run, schema)


def _dictionary(folder: str, words: list) -> S.Arrays:
    return S.Arrays(folder, "word", words, {"id": "<u4", "count": "count"})


def _numbers(words: S.Arrays, table: np.ndarray) -> np.ndarray:
    found = words.find(table)[0].astype(np.uint32)
    return np.where(found == 0, np.uint32(UNKNOWN), found)


# --- training


def _learn_words(m: Model) -> None:
    """The dictionary, and the pairs of words that are frequent."""
    folder, parts, order, shares = m.folder, m.parts, m.order, m.shares

    def make(_, name: str) -> Iterator[pa.RecordBatch]:
        table, local, lengths, learn = _chunk(folder, name)
        t, at, owner = _padded(local, lengths, 2)
        t[at] += 1  # 0 is the mark
        at = at[learn[owner]]
        count = np.bincount(t[at].astype(np.int64) - 1, minlength=len(table))
        some = np.flatnonzero(count)
        part = (table[some] % np.uint64(parts)).astype(np.int64)
        by = np.argsort(part, kind="stable")
        ends = np.searchsorted(part[by], np.arange(parts), "right").tolist()
        out = []
        for p, (a, b) in enumerate(zip([0, *ends[:-1]], ends, strict=True)):
            if b > a:
                mine = some[by[a:b]]
                out.append(("word", p, S.packed([*S.halves(table[mine]), count[mine]]), None, None, None))
        if order > 2 and len(at):
            last = at[table[t[at].astype(np.int64) - 1] == S.END]  # no context ends in it
            pair, n = np.unique(np.concatenate([_pair(t[at - 2], t[at - 1]), _pair(t[last - 1], t[last])]), return_counts=True)
            often = n >= max(64, len(at) // 4096)
            word = np.append(S.BEGIN, table)
            a, b = (word[x.astype(np.int64)].astype(np.int64) for x in (pair[often] >> np.uint64(32), pair[often] & np.uint64(0xFFFFFFFF)))
            out += [("pair", None, None, None, None, list(map(int, x))) for x in zip(a, b, n[often], strict=True)]
        yield _rows(out)

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, blocks in _by_part(batches):
            low, high, n = _joined(blocks)
            word, back = np.unique(_pair(high, low), return_inverse=True)
            n = np.bincount(back, n, len(word)).astype(np.int64)
            rank = np.empty(len(word), np.int64)
            rank[np.argsort(-n, kind="stable")] = np.arange(len(word))
            ids = (rank + 2) * parts + part
            name = f"{part}-{uuid.uuid4().hex}"
            S.save(folder, f"word-{name}", {"key": word.astype("<u8"), "id": ids.astype("<u4"), "count": S.narrow(n)})
            yield _rows([("word", part, None, f"word-{name}", None, [int(n.sum()), len(word)])])
            if order == 1:
                yield _rows(list(_singles(ids, n, None, shares)))

    made = stored(_each(m.spark, m.chunks, make, ROWS), "language-words")
    words = made.where("kind = 'word'").select("part", "block").repartition(parts, "part").sortWithinPartitions("part")
    done = stored(words.mapInArrow(add, ROWS), "language-dictionary")
    rows = done.where("kind = 'word'").select("part", "file", "numbers").collect()  # one for each part
    by = {r["part"]: r["file"] for r in rows}
    m.words = [by.get(p) for p in range(parts)]
    m.tokens, m.vocabulary = (sum(r["numbers"][k] for r in rows) for k in range(2))
    sums = made.where("kind = 'pair'").groupBy(F.col("numbers")[0].alias("a"), F.col("numbers")[1].alias("b")).agg(F.sum(F.col("numbers")[2]).alias("n"))
    often = sums.where(F.col("n") >= HOT * PART_TOKENS).collect()  # as many as there are parts, a few times
    if often:
        ids = _dictionary(folder, m.words)
        sides = []
        for side in "ab":
            word = np.array([r[side] for r in often], np.int64).astype(np.uint64)
            sides.append(np.where(word == S.BEGIN, np.uint32(BEGIN), _numbers(ids, word)))
        m.hot = np.sort(_pair(*sides))
    discard(made)
    if order == 1:
        _learn_singles(m, [done])
    discard(done)


def _singles(ids: np.ndarray, counts: np.ndarray, contexts: tuple | None, parts: int) -> Iterator[tuple]:
    """Rows of one-word counts and of contexts of one word, by part."""
    for kind, at, columns in (("single", ids, [counts]), *((("context", contexts[0], contexts[1:]),) if contexts else ())):
        part = (at % parts).astype(np.int64)
        by = np.argsort(part, kind="stable")
        ends = np.searchsorted(part[by], np.arange(parts), "right").tolist()
        for p, (a, b) in enumerate(zip([0, *ends[:-1]], ends, strict=True)):
            if b > a:
                yield kind, p, S.packed([at[by[a:b]], *(h for c in columns for h in S.halves(c[by[a:b]].astype(np.uint64)))]), None, None, None


def _singles_of(pair: np.ndarray, counts: np.ndarray, parts: int) -> Iterator[tuple]:
    """``_singles`` of distinct two-word n-grams, sorted."""
    word, times = np.unique(pair & np.uint64(0xFFFFFFFF), return_counts=True)
    before = pair >> np.uint64(32)
    first = np.flatnonzero(np.append(True, before[1:] != before[:-1])[: len(pair)])
    sums = [np.add.reduceat(w.astype(np.int64), first) if len(pair) else w for w in _weights(counts)]
    return _singles(word, times, (before[first], *sums), parts)


def _learn_singles(m: Model, made: list[DataFrame]) -> None:
    """One-word counts, and totals of contexts of one word with the weight that their discounts free."""
    folder, parts, d = m.folder, m.shares, m.discounts.get(2, (0, 0, 0))

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, total = None, np.zeros((5, 0))

        def flush() -> pa.RecordBatch:
            count = total[0].astype(np.int64)
            free = sum(x * t for x, t in zip(d, total[2:], strict=True)) / np.maximum(1, total[1])
            name = f"single-{part}-{uuid.uuid4().hex}"
            S.save(folder, name, {"key": np.empty(0, "<u8"), "count": count.astype("<u8"), "total": total[1].astype("<f8"), "free": free.astype("<f8")})
            return _rows([("single", part, None, name, None, [*_counts_of_counts(count), int(count.sum()), int((count > 0).sum())])])

        for batch in batches:
            for kind, p, raw in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                if part is not None and p != part:
                    yield flush()
                    total = np.zeros((5, 0))
                part = p
                at, *halves = S.unpacked(raw)
                at = at.astype(np.int64) // parts  # each once in a block
                if (size := int(at.max(initial=-1)) + 1) > total.shape[1]:
                    total = np.concatenate([total, np.zeros((5, size + size // 4 - total.shape[1]))], axis=1)
                for k, (low, high) in enumerate(zip(halves[::2], halves[1::2], strict=True), kind == "context"):
                    total[k, at] += _pair(high, low)
        if part is not None:
            yield flush()

    rows = functools.reduce(DataFrame.unionByName, [x.where("kind IN ('single', 'context')").select("kind", "part", "block") for x in made])
    done = rows.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(add, ROWS).select("part", "file", "numbers").collect()  # one for each part
    by = {r["part"]: r["file"] for r in done}
    m.singles = [by.get(p) for p in range(parts)]
    m.grams[1] = [sum(r["numbers"][k] for r in done) for k in range(4)]
    m.discounts[1] = discounts(*m.grams[1])
    m.continuations = sum(r["numbers"][4] for r in done)
    m.base = (*m.grams[1][:2], sum(r["numbers"][5] for r in done))


def _sent(m: Model, s: int, names: list[str], query_from: int | None) -> DataFrame:
    """chunk, part, block: the slice's distinct n-grams of each chunk with their counts.

    With ``query_from`` None they are dealt for counting; else for scoring, and chunks
    from that one on also say in which texts each stands.
    """
    folder, order, cells, words, hot = m.folder, m.order, m.cells, m.words, m.hot

    def make(number: int, name: str) -> Iterator[pa.RecordBatch]:
        table, local, lengths, learn = _chunk(folder, name)
        asked = query_from is not None and number >= query_from
        t, at, owner = _padded(_numbers(_dictionary(folder, words), table)[local], lengths, max(1, order - 1))
        if not asked:
            at, owner = at[learn[owner]], owner[learn[owner]]
        column = lambda k: t[at - k]
        ahead = 1 if query_from is not None and order > 2 else 0
        mine = np.flatnonzero((_slice(_pair(t[:-1], t[1:])) == s)[at - ahead - 1])
        at, owner = at[mine], owner[mine]
        if query_from is None or order < 3:
            h = _ending([column(k) for k in range(min(order, 3) - 1, -1, -1)], hot)
        else:
            h = _hash(column(2), column(1))
            if len(hot):
                many = np.flatnonzero(_among(_pair(column(2), column(1)), hot))
                h[many] = _hash(*[t[at[many] - k] for k in ((3, 2, 1) if order > 3 else (2, 1, 0))])
        columns = [column(k) for k in range(order - 1, -1, -1)]
        by = np.argsort((h & np.uint64(0xFFFFFF0000000000)) | (_hash(*columns) >> np.uint64(24)))
        if not len(by):
            return
        columns, h, owner = [x[by] for x in columns], h[by], owner[by]
        new = np.ones(len(by), bool)
        new[1:] = np.any([x[1:] != x[:-1] for x in columns], axis=0)
        first = np.flatnonzero(new)
        counts = np.add.reduceat(learn[owner].astype(np.int64), first)
        place = _place(h[first], cells)
        begins = np.flatnonzero(np.concatenate([[True], place[1:] != place[:-1]]))
        bounds = np.append(first, len(by))
        out = []
        for a, b in zip(begins.tolist(), [*begins[1:].tolist(), len(first)], strict=True):
            arrays = [*(x[first[a:b]] for x in columns), counts[a:b]]
            if query_from is not None:
                arrays += [np.diff(bounds[a : b + 1]), owner[bounds[a] : bounds[b]]] if asked else [np.zeros(b - a), []]
            out.append((number, int(place[a]), S.packed(arrays)))
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), (pa.int64(), pa.int32(), pa.binary()), strict=True)], names=["chunk", "part", "block"])

    return _each(m.spark, names, make, "chunk long, part int, block binary")


def _among(x: np.ndarray, known: np.ndarray) -> np.ndarray:
    return known[np.minimum(np.searchsorted(known, x), len(known) - 1)] == x


def _count_slice(m: Model, s: int) -> DataFrame:
    """Counts of the slice: rows of counts of counts, files of two-word counts, one-word counts and contexts. Stored."""
    folder, order, cells, shares, hot = m.folder, m.order, m.cells, m.shares, m.hot

    def longer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, blocks in _by_part(batches):
            *columns, counts = _joined(blocks)
            counts = counts.astype(np.int64)
            out = []
            groups = _nested(columns[::-1])  # by the last word, the last two, and so on
            for n in range(order, 1, -1):
                first = _heads(groups[n - 1])
                counts = np.bincount(groups[n - 1], counts, len(first)).astype(np.int64)
                columns, groups = [x[first] for x in columns], [x[first] for x in groups[: n - 1]]
                if n == 2:
                    break
                out.append(("counts", part, None, None, n, _counts_of_counts(counts)))
                if n == 3 and len(hot):
                    pair = _pair(columns[0], columns[1])
                    some = np.flatnonzero(_among(pair, hot))
                    if len(some):
                        key, name = _hash(*[x[some] for x in columns]), f"spread-{part}-{uuid.uuid4().hex}"
                        by = np.argsort(key)
                        S.save(folder, name, {"key": key[by].astype("<u8"), "count": S.narrow(counts[some][by])})
                        index = np.searchsorted(hot, pair[some])
                        sums = np.stack([np.bincount(index, w, len(hot)) for w in _weights(counts[some])], 1).astype(np.int64)
                        out.append(("spread", part, None, name, None, None))
                        known = np.flatnonzero(sums[:, 0])
                        out.append(("context sums", part, S.packed([known, *sums[known].T]), None, None, None))
                columns, counts = columns[1:], np.ones(len(counts), np.int64)
            pair = _pair(*columns)
            by = np.argsort(pair)
            pair, counts = pair[by], counts[by]
            if len(hot) and (many := _among(pair, hot)).any():
                out.append(("pair sums", part, S.packed([np.searchsorted(hot, pair[many]), counts[many]]), None, None, None))
                pair, counts = pair[~many], counts[~many]
            name = f"pair-{part}-{uuid.uuid4().hex}"
            S.save(folder, name, {"key": pair.astype("<u8"), "count": S.narrow(counts)})
            out += [("counts", part, None, None, 2, _counts_of_counts(counts)), ("pair", part, None, name, None, None)]
            yield _rows([*out, *_singles_of(pair, counts, shares)])

    sent = _sent(m, s, m.chunks, None).select("part", "block").repartition(cells, "part").sortWithinPartitions("part")
    return stored(sent.mapInArrow(longer, ROWS), f"language-counts{s}")


def _weights(counts: np.ndarray) -> tuple:
    """What counts add to their context: total, and numbers of 1, 2 and more."""
    return counts, counts == 1, counts == 2, counts > 2


def train(texts: DataFrame, order: int = 2, learn: str | None = None, text: str = "text") -> Model:
    """Count and store the model of a column of texts.

    With ``learn`` the rows for which that column is true are learnt from, and
    ``score_all`` scores all of them.
    """
    spark = texts.sparkSession
    folder = fresh_folder(spark, "language-model")
    kept = [f for f in texts.schema.fields if f.name not in (text, learn, *RESULTS)] if learn else []
    texts = texts.select(F.col(f"`{text}`"), *[F.col(f"`{c}`") for c in ([learn] if learn else [])], *[F.col(f"`{f.name}`") for f in kept])
    chunks = _write_chunks(texts, folder, text, learn, True, bool(learn))
    m = Model(spark, folder, order, 0, 0, 0, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept) if learn else None, chunks, [], 0, 0)

    def size(_, name: str) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([pa.array([int(_chunk(folder, name)[2].sum())], pa.int64())], names=["n"])

    total = _each(spark, chunks, size, "n long").agg(F.sum("n")).first()[0] or 0  # one number
    m.parts, m.cells = (max(1, min(int(spark.conf.get("spark.sql.shuffle.partitions")), n // LEAST_TOKENS), -(-n // PART_TOKENS)) for n in (total, total // SLICES))
    m.shares = min(m.parts, max(SHARES, m.parts // SHARES))
    _learn_words(m)
    if order > 1:
        made = [_count_slice(m, s) for s in range(SLICES)]
        by, sums, twos = {"pair": {}, "spread": {}}, np.zeros((len(m.hot), 4)), np.zeros(len(m.hot), np.int64)
        m.grams = {n: [0] * 4 for n in range(2, order + 1)}
        for s, table in enumerate(made):
            for r in table.where("kind NOT IN ('single', 'context')").select("kind", "part", "block", "file", "n", "numbers").collect():  # a few for each part
                if r["kind"] == "counts":
                    m.grams[r["n"]] = [a + b for a, b in zip(m.grams[r["n"]], r["numbers"], strict=True)]
                elif r["kind"] == "context sums":
                    at, *columns = S.unpacked(r["block"])
                    sums[at] += np.stack(columns, 1)
                elif r["kind"] == "pair sums":
                    at, n = S.unpacked(r["block"])
                    twos[at] += n
                else:
                    by[r["kind"]][s * m.cells + r["part"]] = r["file"]
        m.hot_sums, m.hot_counts = sums, twos
        some = np.flatnonzero(twos)
        if len(some):
            m.grams[2] = [a + b for a, b in zip(m.grams[2], _counts_of_counts(twos), strict=True)]
            rest = spark.createDataFrame(list(_singles_of(m.hot[some], twos[some], m.shares)), ROWS)
        m.pairs, m.spread = ([by[k].get(p) for p in range(SLICES * m.cells)] for k in ("pair", "spread"))
        m.discounts = {n: discounts(*c) for n, c in m.grams.items()}
        _learn_singles(m, [*made, rest] if len(some) else made)
        discard(*made)
    return m


# --- scoring


class _Lower:
    """Probabilities by up to two words, and what is looked up for frequent pairs."""

    def __init__(self, m: Model):
        self.m = m
        self.singles = [name and [S.mapped(m.folder, name, f, k) for f, k in (("count", "<u8"), ("total", "<f8"), ("free", "<f8"))] for name in m.singles]
        self.pairs = S.Arrays(m.folder, "pair", m.pairs, {"count": "count"})
        self.spread = S.Arrays(m.folder, "spread", m.spread, {"count": "count"})
        c1, c2, entries = m.base
        d = m.discounts[1]
        self.free = (d[0] * c1 + d[1] * c2 + d[2] * (entries - c1 - c2)) / m.continuations if m.continuations else 1.0

    def single(self, ids: np.ndarray, fields: tuple[int, ...]) -> list[np.ndarray]:
        out = [np.zeros(len(ids)) for _ in fields]
        part, rank = (ids % self.m.shares).astype(np.int64), (ids // self.m.shares).astype(np.int64)
        by = np.argsort(part, kind="stable")
        ends = np.searchsorted(part[by], np.arange(self.m.shares), "right").tolist()
        for p, (a, b) in enumerate(zip([0, *ends[:-1]], ends, strict=True)):
            if self.singles[p] and b > a:
                mine = by[a:b]
                mine = mine[rank[mine] < len(self.singles[p][0])]
                for x, f in zip(out, fields, strict=True):
                    x[mine] = self.singles[p][f][rank[mine]]
        return out

    def one(self, word: np.ndarray) -> np.ndarray:
        return _less(self.single(word, (0,))[0], self.m.discounts[1]) / max(1, self.m.continuations) + self.free / (self.m.vocabulary + 1)

    def two(self, before: np.ndarray, word: np.ndarray) -> np.ndarray:
        total, weight = self.single(before, (1, 2))
        pair, one = _pair(before, word), self.one(word)
        count = self.pairs.find(pair, _slice(pair) * self.m.cells + _place(_hash(before, word), self.m.cells))[0]
        if len(self.m.hot):
            many = np.flatnonzero(_among(pair, self.m.hot))
            count[many] = self.m.hot_counts[np.searchsorted(self.m.hot, pair[many])]
        return np.where(total > 0, _less(count.astype(np.float64), self.m.discounts[2]) / np.maximum(1, total) + weight * one, one)

    def three(self, columns: list[np.ndarray]) -> np.ndarray:
        """Counts of three-word n-grams behind frequent pairs."""
        place = _slice(_pair(*columns[1:])) * self.m.cells + _place(_ending(columns, self.m.hot), self.m.cells)
        return self.spread.find(_hash(*columns), place)[0].astype(np.float64)


def _log_scores(m: Model, lower: _Lower, columns: list[np.ndarray], counts: np.ndarray) -> np.ndarray:
    """log10 of each n-gram's probability; all n-grams with its two words before the last are there (but for frequent pairs)."""
    word = columns[-1]
    if m.order == 1:
        return np.log10(lower.one(word))
    if m.order == 2:
        return np.log10(lower.two(*columns))
    *contexts, gram = _nested([columns[-3], *columns[-2:-1], *columns[-4::-1], word])
    contexts = contexts[1:]  # by two words before the last, three, and so on
    levels, back, number = [], gram, counts.astype(np.float64)
    rows = np.arange(len(word))
    for n in range(m.order, 2, -1):  # counts of the longest n-grams, then of distinct predecessors
        context = contexts[n - 3]
        if n < m.order:
            gram = _nested([context[rows], word[rows]])[1]
            number = (levels[-1][1] > 0).astype(np.float64)
        first = _heads(gram)
        number = np.bincount(gram, number, len(first))
        rows = rows[first]
        at = context[rows]
        levels.append((gram, number, at, rows, [np.bincount(at, w) for w in _weights(number)]))
    levels = levels[::-1]
    p = lower.two(*(x[levels[0][3]] for x in columns[-2:]))
    for n, (_, number, at, first, sums) in enumerate(levels, 3):
        if n > 3:
            p = p[levels[n - 4][0]]
        total, *some = (x[at] for x in sums)
        if n == 3 and len(m.hot):
            pair = _pair(columns[-3][first], columns[-2][first])
            many = np.flatnonzero(_among(pair, m.hot))
            if len(many):
                number[many] = lower.three([x[first[many]] for x in columns[-3:]])
                known = m.hot_sums[np.searchsorted(m.hot, pair[many])]
                for x, k in zip((total, *some), range(4), strict=True):
                    x[many] = known[:, k]
        free = sum(d * x for d, x in zip(m.discounts[n], some, strict=True)) / np.maximum(1, total)
        p = np.where(total > 0, _less(number, m.discounts[n]) / np.maximum(1, total) + free * p, p)
    return np.log10(p)[back]


def _score_slice(m: Model, s: int, names: list[str], query_from: int) -> DataFrame:
    """chunk, sums: log10 of what the slice gives to each text of a chunk. Stored."""
    order = m.order
    plain = Model(**{k: None if k == "spark" else v for k, v in vars(m).items()})

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lower, now, held = None, None, []

        def done() -> pa.RecordBatch:
            parts = [S.unpacked(raw) for _, raw in held]
            columns = [np.concatenate([x[k] for x in parts]) for k in range(order + 1)]
            logs = _log_scores(plain, lower, columns[:-1], columns[-1])
            out, at = [], 0
            for (chunk, _), x in zip(held, parts, strict=True):
                mine, at = logs[at : at + len(x[0])], at + len(x[0])
                if len(x[-1]):
                    texts, back = np.unique(x[-1], return_inverse=True)
                    out.append((chunk, S.packed([np.diff(texts, prepend=0)]), np.bincount(back, np.repeat(mine, x[-2])).astype("<f8").tobytes()))
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True) if out else [[]] * 3, (pa.int64(), pa.binary(), pa.binary()), strict=True)], names=["chunk", "texts", "sums"])

        for batch in batches:
            lower = lower or _Lower(plain)
            for chunk, part, raw in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                if part != now and held:
                    yield done()
                    held = []
                now = part
                held.append((chunk, raw))
        if held:
            yield done()

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []

        def done() -> pa.RecordBatch:
            at = np.concatenate([np.cumsum(S.unpacked(x)[0], dtype=np.int64) for x, _ in held])
            sums = np.bincount(at, np.concatenate([np.frombuffer(x, "<f8") for _, x in held]))
            return pa.RecordBatch.from_arrays([pa.array([now], pa.int64()), pa.array([sums.astype("<f8").tobytes()], pa.binary())], names=["chunk", "sums"])

        for batch in batches:
            for chunk, texts, sums in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True):
                if chunk != now and held:
                    yield done()
                    held = []
                now = chunk
                held.append((texts, sums))
        if held:
            yield done()

    sent = _sent(m, s, names, query_from).repartition(m.cells, "part").sortWithinPartitions("part", "chunk")
    given = sent.mapInArrow(score, "chunk long, texts binary, sums binary").repartition(m.cells, "chunk").sortWithinPartitions("chunk")
    return stored(given.mapInArrow(add, "chunk long, sums binary"), f"language-scores{s}")


def _scored(m: Model, names: list[str], query_from: int, fields: str) -> DataFrame:
    """The rows of the chunks from ``query_from`` on, with their scores."""
    folder, words, tokens, vocabulary = m.folder, m.words, m.tokens, m.vocabulary
    made = functools.reduce(DataFrame.unionByName, [_score_slice(m, s, names, query_from) for s in range(SLICES)])

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk, held in _by_part(batches, "chunk", "sums"):
            table, local, lengths, _ = _chunk(folder, names[chunk])
            count = _dictionary(folder, words).find(table)[1].astype(np.float64)
            score = np.zeros(len(lengths))
            for raw in held:
                x = np.frombuffer(raw, "<f8")
                score[: len(x)] += x
            owner = np.repeat(np.arange(len(lengths)), lengths)
            known = np.bincount(owner, (count > 0)[local], len(lengths)).astype(np.int64)
            base = np.bincount(owner, np.log10((count + 1) / (tokens + vocabulary + 1))[local], len(lengths))
            rows = _get(f"{folder}/{names[chunk]}.rows") if fields else pa.table({})
            for name, x in zip(RESULTS, (lengths, known, base, score), strict=True):
                rows = rows.append_column(name, pa.array(x)) if rows.num_columns else pa.table({name: pa.array(x)})
            yield from rows.combine_chunks().to_batches()

    schema = ", ".join([*([fields] if fields else []), "n_tokens long, n_known long, base_score double, score double"])
    return made.repartition(m.parts, "chunk").sortWithinPartitions("chunk").mapInArrow(finish, schema)


def score_all(model: Model) -> DataFrame:
    """The rows that ``train`` was given with ``learn`` (without their text) with n_tokens, n_known, base_score and score (log10 of the text's probability)."""
    if model.fields is None:
        raise ValueError("train was called without the column that says what is learnt from")
    return _scored(model, model.chunks, 0, model.fields)


def score(docs: DataFrame, model: Model, text: str = "text") -> DataFrame:
    """``docs`` with n_tokens, n_known, base_score and score (log10 of the text's probability)."""
    own = [f for f in docs.schema.fields if f.name not in RESULTS]
    docs = docs.select(F.col(f"`{text}`").alias("language_model_text"), *[F.col(f"`{f.name}`") for f in own])
    names = _write_chunks(docs, model.folder, "language_model_text", None, False, True)
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in own)
    if not names:
        return docs.sparkSession.createDataFrame([], ", ".join([fields, "n_tokens long, n_known long, base_score double, score double"]))
    return _scored(model, [*model.chunks, *names], len(model.chunks), fields)


def held_out(doc_id: str = "doc_id") -> F.Column:
    """Rows that are not learnt from."""
    return F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(7)) == 2
