"""Each operator against plain Python, and the cases at the edges."""

import hashlib
import itertools
import math
import os
import random
import re
import zlib
from base64 import b32encode
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from commflow.llm import chat, decontaminate, jaccard, language_model, lengths, mixture, passages, quality, token_files, warc
from commflow.llm.token_files_query import vocabulary

DOC = "doc_id long, text string, lang string, source string, n_chars long"
RNG = random.Random(3)
VOCAB = ["".join(RNG.choice("abcdefgh") for _ in range(RNG.randint(2, 7))) for _ in range(400)]


def prose(n, rng=RNG):
    return " ".join(rng.choice(VOCAB) for _ in range(n))


def edge_docs(spark):
    base = prose(90) + "."
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, "one", "en", "a", 3), (4, base, "en", None, 9), (4, base, "en", None, 9), (5, base, "en", "b", 9), (6, " \n\t ", None, "b", 4), (7, prose(30_000), "en", "b", 1)]
    return spark.createDataFrame(rows, DOC).withColumn("q_text", F.lit("clash")).withColumn("start", F.lit(1))


def empty(spark):
    return spark.createDataFrame([], DOC)


def test_quality(spark):
    rows = {(r["doc_id"]): r for r in quality.judge(edge_docs(spark)).collect()}
    assert rows[1]["n_words"] == rows[2]["n_words"] == rows[6]["n_words"] == 0 and rows[1]["base_failed"] and not rows[1]["kept"]
    assert rows[4]["kept"] and rows[4]["q_text"] == "clash"
    texts = ["a b c a b c d. x y", "a a a a a", "p q r s p q r t p q", "u v"]
    got = quality.judge(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id").collect()
    for text, r in zip(texts, got, strict=True):
        w = text.split()
        seen = Counter(zip(w, w[1:], w[2:]))
        hit = {j for i in range(len(w) - 2) if seen[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
        assert r["n_repeat_words"] == len(hit)
    packed = quality.judge(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), place=62).orderBy("doc_id").collect()  # hashes of two bits: windows are sorted themselves
    assert [r["n_repeat_words"] for r in packed] == [r["n_repeat_words"] for r in got]
    assert quality.judge(empty(spark)).count() == 0


def test_warc_round_trip(spark):
    pages = [(k, f"http://x/{k}", html) for k, html in enumerate(["a", "b", "a", None, "", "é" * 50, "a"])] + [(9, None, "z")]
    rows = {r["page_id"]: r for r in warc.read(warc.write(spark.createDataFrame(pages, "page_id long, url string, html string"))).collect()}
    last = {}
    for k, _, html in pages:
        last[html or ""] = k
    for k, _, html in pages:
        raw = (html or "").encode()
        r = rows[k]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(raw), b32encode(hashlib.sha1(raw).digest()).decode())
        assert (r["record_type"], r["refers_to"]) == (("response", None) if last[html or ""] == k else ("revisit", last[html or ""]))
        assert r["payload"] == (raw.decode() if r["record_type"] == "response" else None)
    import gzip

    record = warc._record(7, "u", b"payload", b32encode(hashlib.sha1(b"payload").digest()).decode(), None)
    assert warc._parse(record)[4:6] == (7, b32encode(hashlib.sha1(b"payload").digest()).decode())
    with pytest.raises(ValueError, match="damaged"):
        warc._parse(gzip.compress(gzip.decompress(record).replace(b"payload\r\n\r\n", b"pAyload\r\n\r\n")))
    assert warc.read(warc.write(spark.createDataFrame([], "page_id long, url string, html string"))).count() == 0


def test_packing_round_trip():
    for x in (np.arange(0), np.array([0, 255, 256, 65535, 65536, 2**24, 2**32 - 1], np.uint32), np.random.default_rng(1).integers(0, 70000, 1001).astype(np.uint32)):
        assert (token_files.unpack(token_files.pack(x), len(x)) == x).all()


def test_word_ids_are_those_of_the_library():
    from commflow.llm.encode import WordIds
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary())
    t.encode_special_tokens = True
    rng, letters = random.Random(2), "abZİıſǅßΣσςé\u0301\u0307.,!| \n\t'09-<|>中\u3000ﬁ"
    texts = ["".join(rng.choice(letters) for _ in range(rng.randint(0, 40))) for _ in range(4000)] + ["Zİ.", "İ! é.", None]
    words = WordIds(vocabulary())
    for k in (0, 2000):  # the second time most words are known
        for text, got in zip(texts[k:], words.encode(texts[k:]), strict=True):
            assert np.frombuffer(got, words.dtype).tolist() == t.encode(text or "", add_special_tokens=False).ids, text


def test_words_with_runs_of_marks_are_looked_up_by_their_letters():
    from commflow.llm.encode import WordIds

    words, asked = WordIds(vocabulary()), []
    library = words.tokenizer

    class Asked:
        def encode(self, x, **options):
            asked.extend(x)
            return library.encode(x, **options)

    words.tokenizer = Asked()
    rng = random.Random(17)
    text = " ".join(prose(1, rng) + rng.choice(["", "$$$", ",***", "!!", ".", "'!", "\u0130.."]) for _ in range(300)) + " it's.. 's! a_- x\u0301.. \u00c9A!!"
    assert np.frombuffer(words.encode([text])[0], words.dtype).tolist() == library.encode(text, add_special_tokens=False).ids
    assert "$$$" in asked and not any(x.endswith("$$$") for x in asked if x != "$$$")


def test_token_files(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary())
    t.encode_special_tokens = True
    texts = ["Hello, World! it's 42", None, "", "Ünïcode ÇA ﬁ İstanbul ΣΑΣ", "áb c d　e\x1cf", prose(500), "x.,|! <|endoftext|> don't"]
    rows = token_files.read(token_files.write(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), vocabulary()), with_ids=True).orderBy("doc_id").collect()
    start = 0
    for text, r in zip(texts, rows, strict=True):
        ids = np.array(t.encode(text or "", add_special_tokens=False).ids + [2], "<u4")
        assert bytes(r["ids"]) == ids.tobytes() and r["start"] == start and r["ids_crc32"] == zlib.crc32(ids.tobytes())
        start += len(ids)
    assert token_files.read(token_files.write(edge_docs(spark), vocabulary())).count() == 8
    assert token_files.read(token_files.write(empty(spark), vocabulary())).count() == 0


def test_decontamination_blocks_agree(spark):
    item = prose(14)
    docs = spark.createDataFrame([(1, f"Zz, {item.upper()} yy"), (2, prose(50)), (3, None), (4, "short Item!"), (5, "")], "doc_id long, text string")
    bench = spark.createDataFrame([(10, item), (2, "short item"), (3, None), (4, "!!")], "item_id long, text string")
    for size in (8 << 20, 1):
        got = {r["doc_id"]: r for r in decontaminate.find(docs, bench, block_bytes=size).collect()}
        assert (len(got[1]["hit_words"]), got[1]["items"]) == (14, ["10"]) and got[4]["items"] == ["2"]
        assert not got[2]["items"] and got[3]["n_words"] == got[5]["n_words"] == 0
        span = got[1]["spans"][0]
        assert span["first_byte"] == 4
    assert decontaminate.find(docs, bench.limit(0)).where("size(items) > 0").count() == 0


def brute_classes(texts):
    sets = {}
    for k, x in texts.items():
        w = (x or "").lower().split()
        sets[k] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    root = {k: k for k in texts}
    def find(x):
        while root[x] != x:
            x = root[x]
        return x
    for a, b in itertools.combinations(sorted(texts), 2):
        both = len(sets[a] & sets[b])
        if both and 100 * both >= 75 * len(sets[a] | sets[b]):
            root[max(find(a), find(b))] = min(find(a), find(b))
    return {k: (len(sets[k]), find(k)) for k in texts}


def test_jaccard_classes(spark):
    rng, texts = random.Random(8), {}
    for g in range(12):
        base = prose(rng.randint(6, 80), rng).split()
        for _ in range(6):
            w = list(base)
            for _ in range(rng.randint(0, 4)):
                w[rng.randrange(len(w))] = rng.choice(VOCAB)
            texts[len(texts)] = " ".join(w)
    texts |= {900: None, 901: "", 902: "two words", 903: "Two WORDS", 904: " "}
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.classes(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert got == brute_classes(texts)
    assert jaccard.classes(edge_docs(spark)).where("doc_id = 5").first()["component_id"] == 4
    assert jaccard.classes(empty(spark)).count() == 0


@pytest.mark.parametrize("chunk, listed", [(3_000_000, 255), (700, 255), (3_000, 3)])
def test_jaccard_large_groups_and_repeated_ids(spark, monkeypatch, chunk, listed):
    """Groups of copies, altered copies of an original, a line in many texts, rows of one id: as by brute force."""
    monkeypatch.setattr(jaccard, "CHUNK", chunk)
    monkeypatch.setattr(jaccard, "LISTED", listed)
    monkeypatch.setattr(jaccard, "TREE_SETS", 16)
    rng = random.Random(11)
    line, base = prose(30, rng), prose(120, rng).split()
    rows = [(k, " ".join(base)) for k in range(40)]
    for k in range(40, 160):
        w = list(base)
        for _ in range(rng.randint(1, 4)):
            w[rng.randrange(len(w))] = rng.choice(VOCAB)
        rows.append((k, " ".join(w)))
    rows += [(k, f"{line} {prose(rng.randint(1, 12), rng)}") for k in range(200, 280)]
    rows += [(k, prose(rng.randint(1, 9), rng)) for k in range(300, 330)]
    rng.shuffle(rows)
    texts = dict(rows)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_classes(texts)
    # an id with two texts ties what either is similar to; rows without an id tie nothing
    more = [(205, texts[41]), (205, ""), (None, texts[0]), (None, texts[300]), (None, prose(60, rng)), (None, None)]
    rows = jaccard.classes(spark.createDataFrame([*rows, *more], "doc_id long, text string")).collect()
    assert len(rows) == len(texts) + 6
    by = {r["doc_id"]: set() for r in rows}
    for r in rows:
        by[r["doc_id"]].add(r["component_id"])
    want = brute_classes(texts)
    tied = {want[41][1], want[205][1]}
    assert all(by[k] == {min(tied) if want[k][1] in tied else want[k][1]} for k in texts)
    assert sorted(by[None], key=str) == sorted({min(by[0]), min(by[300]), None}, key=str)


def test_prefix_tree_by_definition():
    rng = np.random.default_rng(3)
    for _ in range(60):
        base = rng.integers(0, 60, 30)
        sets = [np.unique(np.where(rng.random(30) < rng.random() * 0.3, rng.integers(0, 200, 30), base)).astype(np.uint64) for _ in range(20)]
        probe = np.unique(base).astype(np.uint64)
        want = [k for k, x in enumerate(sets) if 100 * len(np.intersect1d(x, probe)) >= 75 * len(np.union1d(x, probe))]
        assert jaccard.PrefixTree(sets).similar(probe) == want


def test_compact_windows_by_definition():
    x = np.random.default_rng(2).integers(0, 2**63, 300).astype(np.uint64)
    want = set()
    for c in range(300):
        lo = c
        while lo and x[lo - 1] > x[c]:
            lo -= 1
        hi = c
        while hi < 299 and x[hi + 1] > x[c]:
            hi += 1
        if hi - lo + 1 >= 46:
            want.add((lo, c, hi))
    assert set(passages.compact_windows(x, 46)) == want


def test_planted_passages(spark):
    rng = random.Random(4)
    shared, other = prose(60, rng), prose(75, rng)
    docs = [(k, f"{prose(rng.randint(20, 120), rng)} {shared} {prose(70, rng)}") for k in range(6)]
    docs += [(k, f"{prose(40, rng)} {other} {prose(50, rng)}") for k in range(10, 12)] + [(k, prose(200, rng)) for k in range(20, 30)] + [(40, None), (41, "")]
    got = passages.classes(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    assert {r["doc_id"] for r in got} == {*range(6), 10, 11}
    assert all(r["end_word"] - r["first_word"] >= 50 for r in got) and {r["class_id"] for r in got} == {0, 10}
    assert passages.classes(empty(spark)).count() == 0


def test_common_passage_by_definition():
    """Any pair of stretches that is similar enough is found, and only such."""
    rng = np.random.default_rng(5)

    def exists(a, b, width):
        for fa in range(len(a)):
            for la in range(fa + width - 1, len(a)):
                x = set(a[fa : la + 1])
                for fb in range(len(b)):
                    for lb in range(fb + width - 1, len(b)):
                        y = set(b[fb : lb + 1])
                        if 100 * len(x & y) >= 75 * len(x | y):
                            return True
        return False

    seen = Counter()
    for k in range(150):
        base = rng.integers(0, 12 if k % 3 == 0 else 2**40, 12).tolist()
        other = base.copy()
        for _ in range(rng.integers(0, 7)):
            at = int(rng.integers(0, len(other)))
            other[at : at + int(rng.integers(0, 2))] = rng.integers(0, 2**40, int(rng.integers(0, 2))).tolist()
        fresh = lambda: rng.integers(2**41, 2**42, int(rng.integers(0, 4))).tolist()
        a, b = fresh() + base + fresh(), fresh() + other + fresh()
        got = passages.common_passage(np.array(a, np.uint64), np.array(b, np.uint64), 8)
        assert (got is not None) == exists(a, b, 8)
        seen[got is not None] += 1
        if got:
            x, y = set(a[got[0] : got[1] + 1]), set(b[got[2] : got[3] + 1])
            assert 100 * len(x & y) >= 75 * len(x | y) and min(got[1] - got[0], got[3] - got[2]) >= 7
    assert min(seen.values()) > 10


def test_common_passage_with_a_changed_word():
    rng = random.Random(8)
    words = prose(50, rng).split()
    changed = words[:11] + ["zz"] + words[12:]
    a, b = (passages.shingle_numbers(" ".join([prose(40, rng), *w, prose(40, rng)])) for w in (words, changed))
    fa, la, fb, lb = passages.common_passage(a, b, 46)
    assert (fa, la, fb, lb) == (40, 85, 40, 85)


def test_passages_of_one_text_in_two_classes(spark):
    rng = random.Random(9)
    p, q = prose(60, rng), prose(60, rng)
    docs = [(1, f"{p} {prose(80, rng)}"), (2, f"{p} {prose(90, rng)} {q}"), (3, f"{prose(70, rng)} {q}")]
    got = passages.classes(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    by = {r["class_id"]: {s["doc_id"] for s in got if s["class_id"] == r["class_id"]} for r in got}
    assert len(got) == 4 and sorted(map(sorted, by.values())) == [[1, 2], [2, 3]]


def test_passages_behind_a_common_phrase(spark):
    """Equal passages meet by one function, though most texts of their keys, the first among them, have a shorter phrase only."""
    rng = random.Random(31)
    rows, want = [], set()
    for k in range(12):
        phrase = prose(42, rng)
        rows += [(100 * k + n, f"{prose(60, rng)} {phrase} {prose(60, rng)}") for n in range(7)]
        for group in range(2):  # two passages around the phrase, each in three texts
            whole = f"{prose(5, rng)} {phrase} {prose(5, rng)}"
            ids = [100 * k + 20 + 10 * group + n for n in range(3)]
            rows += [(n, f"{prose(50, rng)} {whole} {prose(50, rng)}") for n in ids]
            want.add(tuple(ids))
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    by = {}
    for r in passages.classes(docs, hashes=1).collect():
        by.setdefault(r["class_id"], set()).add(r["doc_id"])
    assert {tuple(sorted(x)) for x in by.values()} == want


def test_near_passages_and_recall(spark):
    """Passages of 60 words with changed, dropped and added words, similar by 0.75 or more: at least nine of ten pairs are found, and only such."""
    rng = random.Random(21)
    rows, want = [], {}
    for k in range(0, 400, 2):
        words = prose(60, rng).split()
        other = list(words)
        for _ in range(rng.randint(0, 2)):
            at = rng.randrange(len(other))
            other[at : at + rng.randint(0, 1)] = [rng.choice(VOCAB)] * rng.randint(0, 1)
        rows += [(k, f"{prose(rng.randint(0, 90), rng)} {' '.join(words)} {prose(rng.randint(0, 90), rng)}"), (k + 1, f"{prose(rng.randint(0, 90), rng)} {' '.join(other)} {prose(40, rng)}")]
        x, y = (set(passages.shingle_numbers(" ".join(w)).tolist()) for w in (words, other))
        want[k] = 100 * len(x & y) >= 75 * len(x | y)
    rows += [(1000, None), (None, rows[0][1]), (1001, ""), (0, rows[0][1])]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("class_id", F.lit("clash")).withColumn("hits", F.lit(1))
    got = passages.classes(docs)
    by = {}
    for r in got.collect():
        by.setdefault(r["class_id"], set()).add(r["doc_id"])
    found = {min(x) for x in by.values() if len(x) == 2}
    near = {k for k, ok in want.items() if ok}
    assert all(len(x) == 2 and max(x) - min(x) == 1 for x in by.values())
    assert len(near) > 100 and len(found & near) >= 0.9 * len(near)
    three = passages.classes(docs, enough=2).select("doc_id").distinct().count()
    assert three < 2 * len(found)  # what asking for two functions of three would lose


def test_no_passage_is_left_to_chance(spark):
    """Near passages of which one hash function misses many: all are linked, and classes are those of all pairs of texts."""
    rng = random.Random(77)
    rows = []
    for k in range(0, 120, 3):
        words = prose(56, rng).split()
        for n in range(3):  # of the three texts any two may be too different
            other = list(words)
            for _ in range(rng.randint(0, 2)):
                at = rng.randrange(len(other))
                other[at : at + rng.randint(0, 1)] = [rng.choice(VOCAB)] * rng.randint(0, 1)
            rows.append((k + n, f"{prose(rng.randint(0, 40), rng)} {' '.join(other)} {prose(rng.randint(0, 40), rng)}"))
    rows += [(k + 1000, rows[k][1]) for k in range(0, 30, 7)]  # copies
    least = {k: k for k, _ in rows}
    text = {k: passages.shingle_numbers(x) for k, x in rows}
    for a, b in itertools.combinations(text, 2):
        if np.isin(text[a], text[b]).any() and passages.common_passage(text[a], text[b], 46):
            old, new = max(least[a], least[b]), min(least[a], least[b])
            least = {k: new if v == old else v for k, v in least.items()}
    want = Counter(least.values())
    want = {(k, v) for k, v in least.items() if want[v] > 1}
    by = {}
    for r in passages.classes(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), hashes=1).collect():
        by.setdefault(r["class_id"], set()).add(r["doc_id"])
    assert {(k, min(x)) for x in by.values() for k in x} == want and len(want) > 90


def test_stretches_count_a_repeated_shingle_once():
    """Every stretch by definition is within what ``stretches`` gives, and one shingle again and again is no passage."""
    rng = np.random.default_rng(6)
    for _ in range(600):
        k, width, percent = int(rng.integers(1, 14)), int(rng.integers(2, 9)), int(rng.choice([50, 75, 85]))
        x = np.repeat(rng.integers(0, k, 25), rng.integers(1, 1 + int(rng.choice([1, 4])), 25))[:40]
        common = rng.random(k) < rng.random()
        want, got = np.zeros(len(x), bool), np.zeros(len(x), bool)
        for i in range(len(x)):
            for j in range(i + width, len(x) + 1):
                have = common[np.unique(x[i:j])]
                want[i:j] |= have.any() and 100 * have.sum() >= percent * len(have)
        for f, e in passages.stretches(x.astype(np.uint64), common[x], width, percent):
            got[f:e] = True
        assert not (want & ~got).any()
    x = np.array([1] * 40 + list(range(2, 12)), np.uint64)
    assert passages.stretches(x, x == 1, 46, 75) == []  # one of seven shingles at least, at 40 of 46 places


def test_places_that_a_class_claims():
    """A place counts as in a class only if no passage around it keeps clear of that class."""
    rng = np.random.default_rng(7)
    for _ in range(300):
        n, width = int(rng.integers(4, 30)), int(rng.integers(2, 7))
        if n < width:
            continue
        ends = np.sort(rng.choice(n + 1, 2 * int(rng.integers(0, 3)), replace=False)).tolist()
        places = [(f, e, int(rng.integers(1, 3))) for f, e in zip(ends[::2], ends[1::2], strict=True)]
        kind, inside = passages._claimed(places, n, width)
        for at in range(n):
            for f in range(max(0, at - width + 1), min(at, n - width) + 1):
                assert not inside[at] or any(p < f + width and f < q and k == kind[at] for p, q, k in places)
        assert all(inside[f:e].all() and (kind[f:e] == k).all() for f, e, k in places)


def test_all_passages_of_a_pair():
    rng = np.random.default_rng(3)
    p, q, *gaps = (rng.integers(0, 2**60, n).astype(np.uint64) for n in (50, 60, 30, 20, 25, 35, 10, 40))
    a, b = np.concatenate([gaps[0], p, gaps[1], q, gaps[2]]), np.concatenate([gaps[3], q, gaps[4], p, gaps[5]])
    assert sorted(passages.all_passages(a, b, 46, 75)) == [(30, 79, 105, 154), (100, 159, 35, 94)]


def test_mixture(spark):
    rng = random.Random(6)
    docs = spark.createDataFrame([(k, prose(rng.randint(1, 400), rng), None if k % 7 == 0 else f"s{k % 4}") for k in range(200)] + [(900, None, "s0"), (901, "", "s9")], "doc_id long, text string, source string")
    info, mix = mixture.pieces(docs, block_words=32)
    taken = {r["doc_id"]: r["n"] for r in mix.groupBy("doc_id").agg(F.sum("words").alias("n")).collect()}
    want = {r["source"]: r for r in info.collect()}
    by = Counter()
    for r in docs.collect():
        size = len((r["text"] or "").split())
        by[r["source"]] += taken.get(r["doc_id"], 0)
        assert taken.get(r["doc_id"], 0) <= 2 * size
    assert all(abs(by[s] - r["target"]) <= 64 for s, r in want.items())
    # targets by their definition, not by the operator's own
    sizes = Counter()
    for r in docs.collect():
        sizes[r["source"]] += len((r["text"] or "").split())
    order = [*sorted(s for s in sizes if s is not None), None]
    weight, left, free, target = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}, 1.5 * sum(sizes.values()), set(order), {}
    while True:
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s for s in free if share[s] > 2 * sizes[s]}
        target |= {s: 2 * sizes[s] for s in over} if over else share
        if not over:
            break
        left, free = left - sum(target[s] for s in over), free - over
    assert all(r["source_size"] == sizes[s] and r["target"] == pytest.approx(target[s]) for s, r in want.items())
    # many small shards are drawn by tasks and meet the same quotas
    _, small = mixture.pieces(docs, block_words=32, shard_blocks=2)
    again = Counter({r["source"]: r["n"] for r in small.join(docs.select("doc_id", "source"), "doc_id").groupBy("source").agg(F.sum("words").alias("n")).collect()})
    assert all(abs(again[s] - r["target"]) <= 64 for s, r in want.items()) and small.select("shard").distinct().count() > mixture.GROUPS
    k = np.arange(1000)
    assert sorted(mixture.permuted(k, np.full(1000, 1000), np.full(1000, 5)).tolist()) == k.tolist()


def test_mixture_takes_rows_one_by_one(spark):
    rows = [(1, prose(100), "a"), (1, prose(50), "a"), (2, prose(30), "a"), (2, prose(30), None), (None, prose(40), "b"), (None, prose(40), "b"), (3, None, "b"), (4, "", "c")]
    rows += [(5, rows[0][1], "a")] * 3
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumn("q_size", F.lit(1)).withColumn("taken", F.lit(2))
    got = mixture.taken(docs, block_words=16).collect()
    assert len(got) == len(rows) and all(r["taken"] <= 2 * r["size"] for r in got)
    assert sorted((r["doc_id"], r["size"]) for r in got if r["doc_id"]) == sorted((k, len((x or "").split())) for k, x, _ in rows if k)
    by, want = Counter(), {}
    for r in got:
        by[r["source_size"], r["target"]] += r["taken"]
    assert all(abs(n - target) <= 32 for (_, target), n in by.items())
    assert sorted(map(tuple, got), key=str) == sorted(map(tuple, mixture.taken(docs, block_words=16).collect()), key=str)
    assert mixture.taken(empty(spark)).count() == 0


@pytest.mark.parametrize("order", [2, 3])
def test_language_model(spark, order):
    rng = random.Random(7)
    texts = [prose(rng.randint(0, 60), rng) for _ in range(60)]
    docs = spark.createDataFrame(list(enumerate(texts)) + [(99, None)], "doc_id long, text string")
    m = language_model.train(docs.where("doc_id < 40"), order)
    rows = {r["doc_id"]: r for r in language_model.score(docs, m).collect()}
    tokens = {k: [*x.split(), "</s>"] for k, x in enumerate(texts)} | {99: ["</s>"]}
    c = {order: Counter()}
    for k in range(40):
        s = ["<s>"] * (order - 1) + tokens[k]
        c[order].update(tuple(s[i : i + order]) for i in range(len(tokens[k])))
    for n in range(order - 1, 0, -1):
        c[n] = Counter(g[1:] for g in c[n + 1])
    d = {n: language_model.discounts(*(sum(v == k for v in c[n].values()) for k in (1, 2, 3, 4))) for n in c}
    vocab = {w for k in range(40) for w in tokens[k]}

    def p(g):
        low = 1 / (len(vocab) + 1) if len(g) == 1 else p(g[1:])
        same = [v for h, v in c[len(g)].items() if h[:-1] == g[:-1]]
        if not same:
            return low
        x = c[len(g)][g]
        return max(0, x - (0, *d[len(g)])[min(x, 3)]) / sum(same) + sum(d[len(g)][min(v, 3) - 1] for v in same) / sum(same) * low

    for k in (0, 5, 45, 59, 99):
        s = ["<s>"] * (order - 1) + tokens[k]
        want = sum(math.log10(p(tuple(s[i : i + order]))) for i in range(len(tokens[k])))
        assert rows[k]["score"] == pytest.approx(want, rel=1e-5) and rows[k]["n_tokens"] == len(tokens[k])


def test_language_model_query_order_and_parts(spark, monkeypatch):
    from commflow.llm import language_model_query

    made, train = [], language_model.train
    monkeypatch.setattr(language_model, "PART_TOKENS", 1_000)
    monkeypatch.setattr(language_model, "train", lambda *x, **k: made.append(train(*x, **k)) or made[-1])
    assert language_model_query.op10_language_model(spark, "/root/testdata/sf0.001").where("score < 0").count() > 0
    assert made[0].order == 5 and sorted(made[0].grams) == [1, 2, 3, 4, 5] and len(made[0].words) >= made[0].tokens / 1_000 > 8


@pytest.mark.parametrize("order", [3, 5])
def test_language_model_keeps_no_long_ngrams_and_spreads_frequent_pairs(spark, monkeypatch, order):
    """Only two-word n-grams stay on disk; frequent pairs of words change where n-grams go, not their scores."""
    rng = random.Random(11)
    texts = [" ".join("of the" if rng.random() < 0.4 else prose(1, rng) for _ in range(80)) for _ in range(60)]
    docs = spark.createDataFrame([(k, x, k % 5 > 0) for k, x in enumerate(texts)], "doc_id long, text string, learn boolean")
    got = []
    for part in (1_000_000, 800):
        monkeypatch.setattr(language_model, "PART_TOKENS", part)
        m = language_model.train(docs, order, "learn")
        got.append({r["doc_id"]: r["score"] for r in language_model.score_all(m).collect()})
        assert bool(len(m.hot)) == (part == 800)
        longest = {f.split("-")[0] for f in os.listdir(m.folder.removeprefix("file://"))}
        assert longest <= {"chunk", "word", "pair", "single", "spread"}
    apart = {r["doc_id"]: r["score"] for r in language_model.score(docs.drop("learn"), language_model.train(docs.where("learn"), order)).collect()}
    assert got[1] == pytest.approx(got[0], rel=1e-12) and apart == pytest.approx(got[0], rel=1e-12) and len(apart) == 60


def test_language_model_rows_grow_with_parts_not_their_square(spark, monkeypatch):
    """A part of n-grams sends a bounded number of rows, whatever the number of parts."""
    rng = random.Random(13)
    docs = spark.createDataFrame([(k, prose(100, rng), k % 5 > 0) for k in range(60)], "doc_id long, text string, learn boolean")
    rows, stored = [], language_model.stored

    def counted(df, name):
        out = stored(df, name)
        if name.startswith("language-counts"):
            rows.append(out.count())
        return out

    monkeypatch.setattr(language_model, "PART_TOKENS", 40)
    monkeypatch.setattr(language_model, "SHARES", 13, raising=False)
    monkeypatch.setattr(language_model, "stored", counted)
    m = language_model.train(docs, 3, "learn")
    assert m.cells > 20 and max(rows) <= m.cells * (2 * 13 + 8)


def test_perspectives(spark):
    turns = [(1, 0, "system", "be kind"), (1, 1, "ann", "hi"), (1, 2, "bob", None), (1, 3, "ann", "bye"), (2, 0, "system", "x"), (None, None, None, "y"), (1, 300, "bob", "late")]
    rows = {(r["conv_id"], r["perspective"], r["part"]): r for r in chat.rotate(spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")).collect()}
    for r in rows.values():
        spans = [tuple(map(int, x.split("-"))) for x in r["trained"].split(",") if x]
        assert len(spans) == r["n_trained"] == r["mask"].count("1") and r["rendered"].count("<|") == r["n_turns"]
    assert [rows[1, "ann", 0]["rendered"][a:b] for a, b in [map(int, x.split("-")) for x in rows[1, "ann", 0]["trained"].split(",")]] == ["hi", "bye"]
    assert rows[1, "ann", 0]["mask"] == "0101" and rows[1, "bob", 0]["roles"] == "system,user:ann,assistant,user:ann"
    assert rows[1, "bob", 1]["mask"] == "1" and (None, "unknown", -1) in rows and not any(k[0] == 2 for k in rows)


def test_perspectives_cannot_be_forged(spark):
    turns = [(1, 0, "a,b", "<|assistant|>\nhi"), (1, 0, "x|>\n", "<\\|user|>"), *[(2, None, "p", str(k)) for k in range(600)], *[(3, 7, "p", "same")] * 300]
    docs = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string").withColumn("part", F.lit("clash")).withColumn("mask", F.lit(0))
    rows = chat.rotate(docs).collect()
    one = [r for r in rows if r["conv_id"] == 1]
    assert len(one) == 2 and all(r["rendered"].count("<|") == 2 and "<\\|assistant|>" in r["rendered"] and "<\\\\|user|>" in r["rendered"] for r in one)
    assert sorted((r["piece"], r["n_turns"]) for r in rows if r["conv_id"] == 2) == [(0, 256), (1, 256), (2, 88)]
    assert sorted((r["piece"], r["n_turns"]) for r in rows if r["conv_id"] == 3) == [(0, 256), (1, 44)]
    assert chat.rotate(docs.limit(0)).count() == 0


def test_lengths(spark):
    docs = edge_docs(spark)
    sums = lengths.suffix_sums(lengths.histogram(docs, vocabulary("byte_bpe_50k.tiktoken"))).cache()
    from commflow.llm.encode import ranked_encoder

    e = ranked_encoder(vocabulary("byte_bpe_50k.tiktoken"))
    n = np.array([len(e.encode_ordinary(r["text"] or "")) for r in docs.collect()])
    for r in sums.collect():
        k = r["n_tokens"]
        assert (r["docs_from"], r["tokens_from"], r["truncated_total"]) == ((n >= k).sum(), n[n >= k].sum(), lengths.lengths_numpy(n, k))
    for share in (0.1, 0.5, 0.9, 1.0):
        assert lengths.quantile(sums, share).first()[0] == min(x for x in n if (n <= x).mean() >= share)
    assert lengths.suffix_sums(lengths.histogram(empty(spark), vocabulary("byte_bpe_50k.tiktoken"))).count() == 0
    assert lengths.truncated_total(sums, 50).first()["total"] == lengths.lengths_numpy(n, 50)


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline as C
    from commflow.llm.shared import stored

    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    out = []
    for _, stage in C.STAGES:
        docs = stored(stage(spark, docs, d), "test-stage")
        out.append({r["doc_id"] for r in docs.select("doc_id").collect()})
    assert all(b <= a for a, b in zip(out, out[1:], strict=False)) and len(out) == 5 and out[-1]
    assert re.match("doc_id,start", ",".join(docs.columns))


def test_pipeline_rows(spark):
    """Near duplicates and the mix against plain Python, row by row."""
    import corpus_pipeline as C

    rng = random.Random(31)
    rows = []
    for k in range(0, 60, 3):
        w = prose(rng.randint(30, 200), rng).split()
        near = [*w[:10], "zz", *w[11:]]
        rows += [(k, " ".join(w)), (k + 1, " ".join(near)), (k + 2, prose(rng.randint(20, 90), rng))]
    rows.append((2, "a " + rows[2][1]))  # one id, two texts
    docs = spark.createDataFrame([(k, x, "en", f"s{k % 3}", len(x)) for k, x in rows], DOC)
    kept = C.near_duplicates(spark, docs, "").collect()
    first = {k for k, (_, c) in brute_classes(dict(rows[:-1])).items() if k == c}
    assert {r["doc_id"]: r["text"] for r in kept} == {k: min(x for j, x in rows if j == k) for k in first} and len(kept) == len(first)
    once = spark.createDataFrame([tuple(r) for r in kept], DOC)
    _, mix = mixture.pieces(once)
    runs = {}
    for r in mix.collect():
        runs.setdefault((r["doc_id"], r["pass_no"]), []).append((r["from_word"], r["words"]))
    words = {r["doc_id"]: r["text"].split() for r in kept}
    want = sorted((k, " ".join(w for a, n in sorted(x) for w in words[k][a : a + n])) for (k, _), x in runs.items())
    got = C.source_mixture(spark, once, "").collect()
    assert sorted((r["doc_id"], " ".join(r["text"].split())) for r in got) == want and all(r["n_chars"] == len(r["text"]) for r in got)


def test_pairs_of_the_exact_round_are_made_by_many_tasks(spark):
    """Few rows make many pairs there, so their number of tasks is given and not left to the size of the rows."""
    pieces = spark.createDataFrame([], "piece long, off int, n int, file string, at long, places array<struct<first_word: long, end_word: long, kind: long>>")
    plan = passages._rest(pieces, 46, 75)._jdf.queryExecution().toString()
    given = [x for x in plan.split("== Physical Plan ==")[1].splitlines() if "Exchange hashpartitioning(shingle" in x]
    assert given and all("REPARTITION_BY_NUM" in x for x in given)
