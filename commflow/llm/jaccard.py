"""Operator 7: n-gram Jaccard join by prefix trees.

Sets of five-word shingles are put in one global order, rare shingles first, by
exact counts over all texts. Two sets of Jaccard similarity t or more share a
shingle among their first n - ceil(t n) + 1 ones; the first one that they share
also tells how many more they can share. Only documents that such a shingle
leaves a chance are compared. The sets compared with one probe are held in a
prefix tree (widespread shingles first, so that similar sets share long
beginnings). The probe walks it: a common beginning's overlap is counted once,
and a whole subtree is left as soon as its overlap plus what is left of the
longest set below it, or of the probe, cannot reach what the sizes ask for.

Counting: tasks send the shingles of a few thousand texts at once, as packed
blocks, to the part that a shingle falls in. Parts add up and answer each block
with those shingles that other texts have too. A shingle that no other text has
needs no answer: it stands first in the order. Tables thus grow with the input,
and each task holds ``CHUNK`` or ``PART`` shingles. A shingle that very many
texts of a chunk have is sent as one number; its texts are listed with the chunk.
Parts keep 32 bits of a shingle next to the number of the part: shingles that
fall together share a count, which moves them in the order, the same way in all
texts, and is no error.

A null or empty text, or one without words, has an empty set and no link. A
text of fewer words than five is one shingle. Equal sets are represented by
their smallest id. Rows with one id and other texts are one node. A row without
an id belongs to the component of the sets equal to its own, and to none (null)
where no row with an id has that set; it ties nothing. Extra columns are
ignored; an empty table gives no rows. A long text is a chunk of its own.

Large groups: equal sets meet once; a first round compares the members of each
shared shingle with one of them only, the one in which it comes first (in an
original it comes before it does in its altered copies). A second round takes
all pairs that have a chance and that the first one left in different
components. In either, partners of one probe are walked in slices by several
tasks. The driver holds a few numbers; nothing is broadcast by the operator.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from commflow.llm.shared import discard, stored
from commflow.llm.shingles import text_shingles
from commflow.operators.components import components

PERCENT = 75
#: Shingles that a task counts at once, and shingles of a part, about.
CHUNK = 1_500_000
PART = 4_000_000
#: A shingle of so many texts of a chunk is counted, not listed, in its part.
LISTED = 255
#: Sets of one prefix tree, and shingles in it.
TREE_SETS = 512
TREE_SHINGLES = 2_000_000

BLOCKS = "part int, chunk long, kind int, block binary"
TEXTS, SHINGLES, ANSWERS = 0, 1, 2
SETS = "doc_id long, n long, key binary, shingle long, place int"


def least_overlap(n, m, percent: int = PERCENT):
    """Shared shingles that sets of n and m need: 100 x >= percent (n + m - x)."""
    return -(-percent * (n + m) // (100 + percent))


def begin(n, percent: int = PERCENT):
    """Length of the beginning within which similar sets must meet."""
    return n - -(-percent * n // 100) + 1


def _packed(*arrays: np.ndarray) -> bytes:
    """Arrays as bytes after their lengths and kinds."""
    head = np.array([len(arrays), *(y for x in arrays for y in (ord(x.dtype.char), len(x)))], "<i8")
    return b"".join([head.tobytes(), *(np.ascontiguousarray(x).tobytes() for x in arrays)])


def _unpacked(raw) -> list[np.ndarray]:
    """The arrays of ``_packed``."""
    raw = memoryview(raw)
    count = int(np.frombuffer(raw, "<i8", 1)[0])
    head = np.frombuffer(raw, "<i8", 2 * count, 8).tolist()
    at, out = 8 + 16 * count, []
    for kind, n in zip(head[::2], head[1::2], strict=True):
        out.append(np.frombuffer(raw, np.dtype(chr(kind)), n, at))
        at += out[-1].nbytes
    return out


def _block_rows(rows: list[tuple]) -> pa.RecordBatch:
    kinds = (pa.int32(), pa.int64(), pa.int32(), pa.binary())
    columns = zip(*rows, strict=True) if rows else [[]] * 4
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=["part", "chunk", "kind", "block"])


def _runs(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first places, lengths) of the runs of equal numbers."""
    first = np.flatnonzero(np.concatenate([[True], x[1:] != x[:-1]])) if len(x) else np.empty(0, np.int64)
    return first, np.diff(np.append(first, len(x)))


class _Chunk:
    """Texts whose shingles are counted together; equal sets once."""

    def __init__(self):
        self.ids, self.owners, self.sets, self.known, self.size = [], [], [], {}, 0

    def add(self, doc_id: int | None, numbers: np.ndarray) -> None:
        import xxhash

        key = xxhash.xxh3_128_digest(numbers.tobytes()) if len(numbers) else b""
        if key not in self.known:
            self.known[key] = len(self.sets)
            self.sets.append(numbers)
            self.size += len(numbers)
        self.ids.append(doc_id)
        self.owners.append(self.known[key])

    def full(self) -> bool:
        return self.size >= CHUNK or len(self.ids) == 1 << 16

    def rows(self, chunk: int, parts: int) -> Iterator[tuple]:
        """A block for the chunk itself and one for each part."""
        sizes = np.array([len(x) for x in self.sets], np.int64)
        numbers = np.concatenate(self.sets)
        owner = np.repeat(np.arange(len(sizes), dtype=np.uint16), sizes)
        numbers = (numbers & np.uint64(0xFFFFFFFF)) % np.uint64(parts) << np.uint64(32) | numbers >> np.uint64(32)
        order = np.argsort(numbers)
        numbers, owner = numbers[order], owner[order]
        first, count = _runs(numbers)
        many = count >= LISTED
        in_many, distinct = np.repeat(many, count), numbers[first]
        ids = np.array([0 if x is None else x for x in self.ids], np.int64)
        null = np.array([x is None for x in self.ids], bool)
        keys = np.frombuffer(b"".join(x.ljust(16, b"\0") for x in self.known), np.uint8)
        yield chunk % parts, chunk, TEXTS, _packed(ids, null, np.array(self.owners, np.uint16), sizes, keys, distinct[many], count[many], owner[in_many])
        listed, starts = owner[~in_many], np.concatenate([[0], np.cumsum(np.where(many, 0, count))])
        part = (distinct >> np.uint64(32)).astype(np.int64)
        bounds = np.searchsorted(part, np.arange(parts + 1))
        low, small = (distinct & np.uint64(0xFFFFFFFF)).astype(np.uint32), np.minimum(count, LISTED).astype(np.uint8)
        for p in np.flatnonzero(np.diff(bounds)).tolist():
            a, b = bounds[p], bounds[p + 1]
            yield p, chunk, SHINGLES, _packed(low[a:b], small[a:b], count[a:b][many[a:b]], listed[starts[a] : starts[b]])


def _spread(docs: DataFrame, parts: int) -> DataFrame:
    """Blocks of all texts' shingles, for their parts."""

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        number, held = TaskContext.get().partitionId() << 32, _Chunk()
        for batch in batches:
            for doc_id, numbers in zip(batch.column(0).to_pylist(), text_shingles(batch.column(1)), strict=True):
                held.add(doc_id, np.unique(numbers))
                if held.full():
                    yield _block_rows(list(held.rows(number, parts)))
                    number, held = number + 1, _Chunk()
        if held.ids:
            yield _block_rows(list(held.rows(number, parts)))

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(spread, BLOCKS)


def _answers(part: int, blocks: list[tuple[int, list[np.ndarray]]]) -> Iterator[tuple]:
    """For each chunk its shingles that two or more texts have, with their counts."""
    number = np.concatenate([x[0] for _, x in blocks])
    count = np.concatenate([x[1] for _, x in blocks]).astype(np.int64)
    count[count == LISTED] = np.concatenate([x[2] for _, x in blocks])
    order = np.argsort(number)
    first, length = _runs(number[order])
    total = np.empty(len(number), np.int64)
    total[order] = np.repeat(np.add.reduceat(count[order], first), length)
    at = 0
    for chunk, (low, small, _, listed) in blocks:
        here = total[at : at + len(low)]
        at += len(low)
        shared = here > 1
        if shared.any():
            mine = np.where(small == LISTED, 0, small)
            yield part, chunk, ANSWERS, _packed(low[shared], np.minimum(here[shared], 0xFFFF).astype(np.uint16), small[shared], listed[np.repeat(shared, mine)])


def _counted(blocks: DataFrame) -> DataFrame:
    """Each part's answers; the chunks' own blocks pass."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []

        def answered() -> Iterator[pa.RecordBatch]:
            out, size = [], 0
            for row in _answers(now, held):
                out.append(row)
                size += len(row[3])
                if size > 16 << 20:
                    yield _block_rows(out)
                    out, size = [], 0
            yield _block_rows(out)

        for batch in batches:
            for part, chunk, kind, raw in zip(*(batch.column(k).to_pylist() for k in range(3)), batch.column(3), strict=True):
                if kind == TEXTS:
                    yield _block_rows([(part, chunk, kind, raw.as_py())])
                    continue
                if part != now and held:
                    yield from answered()
                    held = []
                now = part
                held.append((chunk, _unpacked(raw.as_py())))
        if held:
            yield from answered()

    return blocks.repartition(F.col("part")).sortWithinPartitions("part", "kind", "chunk").mapInArrow(count, BLOCKS)


def _beginnings(own: list[np.ndarray], answers: list[tuple[int, list[np.ndarray]]], percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(set, shingle, place) of the shared shingles in the beginnings of a chunk's sets."""
    sizes, many, many_counts, many_owners = own[3], own[5], own[6], own[7]
    number = np.concatenate([np.uint64(p) << np.uint64(32) | x[0].astype(np.uint64) for p, x in answers])
    count = np.concatenate([x[1] for _, x in answers])
    small = np.concatenate([x[2] for _, x in answers])
    few = small < LISTED
    owner = [np.concatenate([x[3] for _, x in answers])]
    shingle, rank = [np.repeat(number[few], small[few])], [np.repeat(count[few], small[few])]
    if len(many):
        starts = np.cumsum(many_counts) - many_counts
        for k, at in zip(np.flatnonzero(~few).tolist(), np.searchsorted(many, number[~few]).tolist(), strict=True):
            owner.append(many_owners[starts[at] : starts[at] + many_counts[at]])
            shingle.append(np.full(many_counts[at], number[k]))
            rank.append(np.full(many_counts[at], count[k]))
    owner, shingle, rank = np.concatenate(owner).astype(np.int64), np.concatenate(shingle), np.concatenate(rank)
    order = np.lexsort((shingle, rank, owner))
    owner, shingle = owner[order], shingle[order]
    shared = np.bincount(owner, minlength=len(sizes))
    place = np.arange(len(owner)) - (np.cumsum(shared) - shared)[owner] + (sizes - shared)[owner]
    early = place < begin(sizes, percent)[owner]
    return owner[early], shingle[early], place[early]


def _sets(counted: DataFrame, percent: int) -> DataFrame:
    """A row for each text (doc_id, n, key) and one for each shared shingle in a set's beginning (n, key, shingle, place)."""
    names = [x.split()[0] for x in SETS.split(", ")]

    def starts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, answers = None, []

        def ended() -> Iterator[pa.RecordBatch]:
            ids, null, owners, sizes, keys = own[:5]
            keys = keys.reshape(-1, 16)
            fixed = lambda which: pa.FixedSizeBinaryArray.from_buffers(pa.binary(16), len(which), [None, pa.py_buffer(np.ascontiguousarray(keys[which]))]).cast(pa.binary())
            n = sizes[owners]
            key = fixed(owners).to_pandas()
            key[n == 0] = None
            nothing = [pa.nulls(len(ids), pa.int64()), pa.nulls(len(ids), pa.int32())]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64(), mask=null), pa.array(n, pa.int64()), pa.array(key, pa.binary()), *nothing], names=names)
            if answers:
                owner, shingle, place = _beginnings(own, answers, percent)
                for k in range(0, len(owner), 1 << 16):
                    which = owner[k : k + (1 << 16)]
                    columns = [pa.nulls(len(which), pa.int64()), pa.array(sizes[which], pa.int64()), fixed(which), pa.array(shingle[k : k + (1 << 16)].astype(np.int64)), pa.array(place[k : k + (1 << 16)].astype(np.int32))]
                    yield pa.RecordBatch.from_arrays(columns, names=names)

        for batch in batches:
            for part, kind, raw in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3), strict=True):
                if kind == TEXTS:
                    if own is not None:
                        yield from ended()
                    own, answers = _unpacked(raw.as_py()), []
                else:
                    answers.append((part, _unpacked(raw.as_py())))
        if own is not None:
            yield from ended()

    return counted.repartition(F.col("chunk")).sortWithinPartitions("chunk", "kind", "part").mapInArrow(starts, SETS)


class PrefixTree:
    """Sets of numbers in a tree by their common beginnings, widespread numbers first."""

    def __init__(self, sets: list[np.ndarray]):
        self.numbers, count = np.unique(np.concatenate(sets), return_counts=True)
        order = np.argsort(-count, kind="stable")
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(len(order))
        self.by_rank = self.numbers[order]
        ordered = [np.sort(rank[np.searchsorted(self.numbers, x)]) for x in sets]
        self.places = sorted(range(len(sets)), key=lambda k: ordered[k].astype(">u4").tobytes())
        self.sets = [ordered[k] for k in self.places]
        self.common = np.zeros(len(sets), np.int64)  # with the set before
        for k in range(1, len(sets)):
            x, y = self.sets[k - 1], self.sets[k]
            m = min(len(x), len(y))
            apart = np.flatnonzero(x[:m] != y[:m])
            self.common[k] = apart[0] if len(apart) else m
        self.sizes = np.array([len(x) for x in self.sets])

    def similar(self, probe: np.ndarray, percent: int = PERCENT) -> list[int]:
        """Numbers, in the order given, of the sets similar enough to the probe (distinct numbers, sorted)."""
        n, out = len(probe), []
        at = np.minimum(np.searchsorted(probe, self.by_rank), max(n - 1, 0))
        hits = np.concatenate([[0], np.cumsum(probe[at] == self.by_rank)]) if n else np.zeros(len(self.by_rank) + 1, np.int64)
        # (first set, end, depth, overlap): a subtree whose sets share ``depth`` numbers
        todo = [(0, len(self.sets), 0, 0)]
        while todo:
            first, end, depth, overlap = todo.pop()
            x = self.sets[first]
            stem = int(self.common[first + 1 : end].min()) if end - first > 1 else len(x)
            overlap += int((hits[x[depth:stem] + 1] - hits[x[depth:stem]]).sum())
            sizes = self.sizes[first:end]
            longest, shortest = int(sizes.max()), int(sizes.min())
            left = int(hits[-1] - (hits[x[stem - 1] + 1] if stem else 0))  # of the probe, from here on
            if overlap + longest - stem < least_overlap(n, longest, percent) or overlap + left < least_overlap(n, shortest, percent):
                continue
            if end - first == 1:
                if stem and overlap >= least_overlap(n, len(x), percent):
                    out.append(self.places[first])
                continue
            cuts = [first, *(first + 1 + np.flatnonzero(self.common[first + 1 : end] == stem)).tolist(), end]
            todo += [(a, b, stem, overlap) for a, b in zip(cuts, cuts[1:], strict=False)]
        return sorted(out)


def _verified(pairs: DataFrame, texts: DataFrame, percent: int) -> DataFrame:
    """The (a, b) of ``pairs`` whose sets are similar enough; a's partners make trees, in slices."""
    slices = pairs.groupBy("a").agg(F.ceil(F.count("*") / TREE_SETS).cast("int").alias("slices"))
    cut = pairs.join(slices, "a").select("a", "b", F.pmod(F.xxhash64("b"), "slices").cast("int").alias("slice"))
    both = cut.select("a", "slice", F.col("b").alias("id")).unionByName(slices.select("a", F.explode(F.sequence(F.lit(0), F.col("slices") - 1)).alias("slice"), F.col("a").alias("id")))
    rows = both.join(texts, both.id == texts.rep).select("a", "slice", "id", (F.col("id") == F.col("a")).alias("probe"), "text")

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, probes, ids, sets, size = None, [], [], [], 0

        def found() -> list[tuple[int, int]]:
            tree = PrefixTree(sets)
            return sorted({(now[0], ids[k]) for probe in probes for k in tree.similar(probe, percent)})

        for batch in batches:
            links: list[tuple[int, int]] = []
            for a, part, i, is_probe, numbers in zip(*(batch.column(k).to_pylist() for k in range(4)), text_shingles(batch.column(4)), strict=True):
                if (a, part) != now or size >= TREE_SHINGLES or len(sets) >= 2 * TREE_SETS:
                    links += found() if sets else []
                    probes, ids, sets, size = probes if (a, part) == now else [], [], [], 0
                    now = (a, part)
                numbers = np.unique(numbers)
                if is_probe:
                    probes.append(numbers)
                elif len(numbers):
                    ids.append(i)
                    sets.append(numbers)
                    size += len(numbers)
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in links], pa.int64()) for k in (0, 1)], names=["a", "b"])
        if sets:
            links = found()
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in links], pa.int64()) for k in (0, 1)], names=["a", "b"])

    placed = rows.repartition("a", "slice").sortWithinPartitions("a", "slice", F.desc("probe"), "id")
    return placed.mapInArrow(walk, "a long, b long").distinct()


def join(docs: DataFrame, percent: int = PERCENT) -> tuple[DataFrame, DataFrame]:
    """(members: doc_id, n_shingles, rep; links: pairs a, b of ids that tie every component)."""
    spark = docs.sparkSession
    size = docs.agg(F.sum(F.length("text").cast("long"))).first()[0] or 0  # one number
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-size // (6 * PART)))
    sets = stored(_sets(_counted(_spread(docs, parts)), percent), "sets")
    rows = sets.where("shingle IS NULL").select("doc_id", "n", "key")
    reps = rows.where("key IS NOT NULL AND doc_id IS NOT NULL").groupBy("key").agg(F.min("doc_id").alias("rep"))
    members = stored(rows.join(reps, "key", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("rep", "doc_id").alias("rep")), "members")
    shared = sets.where("shingle IS NOT NULL").select("shingle", "key", "n", "place").distinct().join(reps, "key")
    reach = F.expr(f"{100 + percent} * (n - place) div {percent} - n")  # size of the largest set that this one can be similar to
    shared = stored(shared.select("shingle", "rep", "n", reach.alias("reach"), "place"), "shared-starts")
    discard(sets)

    pivots = shared.groupBy("shingle").agg(F.min(F.struct("place", "rep", "n", "reach")).alias("p"), F.min("rep").alias("x"), F.max("rep").alias("y")).where("x < y")
    pivots = pivots.select("shingle", F.col("p.rep").alias("a"), F.col("p.n").alias("a_n"), F.col("p.reach").alias("a_reach"))
    first = shared.join(pivots, "shingle").where("a <> rep AND n <= a_reach AND a_n <= reach").select("a", F.col("rep").alias("b")).distinct()
    first = stored(first, "pairs")
    known = docs.select(F.col("doc_id").cast("long").alias("rep"), "text")
    ids = lambda pairs: pairs.select(F.explode(F.array("a", "b")).alias("rep")).distinct()
    texts = stored(known.join(ids(first), "rep", "left_semi"), "texts")
    links = stored(_verified(first, texts, percent), "links")
    discard(texts)

    # one id with several sets is one node
    several = members.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.min("rep").alias("a"), F.max("rep").alias("z")).where("a < z").select("doc_id", "a")
    same = stored(members.join(several, "doc_id").where("a <> rep").select("a", F.col("rep").alias("b")).distinct(), "same-ids")
    links = links.unionByName(same)

    named = components(links, a="a", b="b").withColumnRenamed("node", "rep")
    labelled = shared.join(named, "rep", "left").withColumn("c", F.coalesce("component", "rep")).drop("component")
    mixed = labelled.groupBy("shingle").agg(F.min("c").alias("x"), F.max("c").alias("y")).where("x < y").select("shingle")
    labelled = stored(labelled.join(mixed, "shingle", "left_semi").select("shingle", "c", "rep", "n", "reach"), "mixed-starts")
    # of two sets that have a chance at least the smaller one reaches its own size
    one = labelled.where("reach >= n").select("shingle", *[F.col(x).alias(f"{x}1") for x in ("c", "rep", "n", "reach")])
    two = labelled.select("shingle", *[F.col(x).alias(f"{x}2") for x in ("c", "rep", "n", "reach")])
    second = one.join(two, "shingle").where("c1 <> c2 AND n1 <= reach2 AND n2 <= reach1 AND n1 <= n2").select(F.least("rep1", "rep2").alias("a"), F.greatest("rep1", "rep2").alias("b")).distinct()
    second = stored(second.join(first.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")), ["a", "b"], "left_anti"), "pairs")
    texts = stored(known.join(ids(second), "rep", "left_semi"), "texts")
    more = stored(_verified(second, texts, percent), "links")
    discard(shared, texts, first, labelled, second)
    return members, links.unionByName(more)


def classes(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id and ``rep``, of every row's document."""
    members, links = join(docs, percent)
    named = components(links, a="a", b="b").withColumnRenamed("node", "rep")
    return members.join(named, "rep", "left").select("doc_id", "n_shingles", F.coalesce("component", "rep").alias("component_id"), "rep")
