"""The ten operators against brute force, libraries and exact round trips, on rows with odd cases."""

import collections
import hashlib
import itertools
import json
import math
import os
import random
import re
import struct
import time
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from fragmentgraph.llm import byte_shards, kneser_ney, language_crf, memory, near_dedup, phrase_index, progressive_jpeg as pj, ranges, substring_dedup, token_files, url_trust, words
from fragmentgraph.llm.blocks import Placed, without
from fragmentgraph.llm.byte_bpe import ByteBpe, bpe_digests, byte_letters, encode_documents
from fragmentgraph.llm.fm_index import FmIndex, bounded_suffix_array
from fragmentgraph.llm.queries import RULES, tokenizer_file

DDL = "doc_id long, text string, lang string, source string, n_chars long, key string, id int, sig string, row string"


def frame(spark, texts, langs=None):
    rows = [(i, t, (langs or {}).get(i, "en"), "s", len(t or ""), "k", 1, "x", "r") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DDL)


VOCAB = [a + b for a in ("th", "on", "er", "an", "re", "st") for b in ("e", "ing", "ed", "is", "at", "or", "a")]


def sentence(rng, n):
    return " ".join(rng.choice(VOCAB) for _ in range(n))


def odd_texts():
    rng = random.Random(7)
    base = sentence(rng, 120)
    out = [None, "", "   \n\t", "one", "One", "two words", base, base, base + " more", sentence(rng, 3000)]
    w = base.split()
    for k in range(12):  # a chain of edits: neighbours are close, ends are not
        w = list(w)
        for _ in range(4):
            w[rng.randrange(len(w))] = f"edit{k}x{rng.randrange(99)}"
        out.append(" ".join(w))
    passage = sentence(rng, 60)
    out += [sentence(rng, 40) + " " + passage + " " + sentence(rng, 30), passage + " tail " + sentence(rng, 50)]
    out += ["zero\0byte \0 in a text", "a " * 90, "é ß 漢字 " * 5, "x" * 5000, sentence(rng, 200) + "\n" + sentence(rng, 50)]
    return out


TEXTS = odd_texts()


def lower(s):
    return re.sub("[A-Z]", lambda m: m[0].lower(), s or "")


@pytest.mark.parametrize("table,pattern,fold", [(words.PLAIN, r"[^\x20\x09-\x0D]+", False), (words.FOLDED, r"[^\x20\x09-\x0D]+", True), (words.ALNUM, r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", True)])
@pytest.mark.parametrize("target", [40, 1 << 22])
def test_words(table, pattern, fold, target):
    got, code = [], {}
    for w in words.word_blocks(pa.array(TEXTS), table, target):
        h = w.hashes(64)
        for i in range(w.hi - w.lo):
            own = range(w.first[i], w.first[i + 1])
            got.append([w.raw()[w.start[j] : w.end[j]].decode() for j in own])
            for j, x in zip(own, got[-1]):
                assert code.setdefault(x, h[j]) == h[j]
    assert got == [re.findall(pattern, lower(t) if fold else (t or "")) for t in TEXTS]
    assert len(set(code.values())) == len(code)


# 8
def near_brute(texts, size):
    sets = {}
    for i, t in enumerate(texts):
        w = re.findall(r"[^\x20\x09-\x0D]+", lower(t))
        sets[i] = {tuple(w[k : k + size]) for k in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())
    up = {i: i for i in sets}

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in itertools.combinations(sets, 2):
        n = len(sets[a] & sets[b])
        if sets[a] and sets[b] and 100 * n >= 80 * len(sets[a] | sets[b]):
            x, y = find(a), find(b)
            up[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i), find(i) == i) for i in sets}


@pytest.mark.parametrize("size", [2, 5])
def test_near_duplicates(spark, size):
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in near_dedup.near_duplicates(frame(spark, TEXTS), size).collect()}
    assert got == near_brute(TEXTS, size)
    assert near_dedup.near_duplicates(frame(spark, TEXTS).limit(0), size).count() == 0
    kept = near_dedup.drop_near_duplicates(frame(spark, TEXTS), size)
    assert kept.columns == frame(spark, TEXTS).columns and {r.doc_id for r in kept.collect()} == {i for i, x in got.items() if x[2]}


def ids_frame(spark, rows):
    """Rows ``(doc_id, text)`` with extra columns that carry internal names."""
    extra = ["lang", "block", "at", "row", "key", "id", "sig", "__id", "__bad", "__kept", "__kept_text", "__key", "__lang", "good", "cover"]
    return spark.createDataFrame([(i, t, *["en"] * len(extra)) for i, t in rows], "doc_id long, text string, " + ", ".join(f"{c} string" for c in extra))


def repeated_ids():
    rng = random.Random(12)
    a, b, c = (sentence(rng, 120) for _ in range(3))
    near = lambda t, k: " ".join(t.split()[:-k] + [f"other{k}"])
    return [(5, a), (5, b), (7, near(a, 1)), (9, near(b, 2)), (None, a), (None, None), (5, a), (3, ""), (3, ""), (11, c), (12, c), (12, near(c, 1)), (20, None), (21, "one"), (22, "one"), (22, None)]


@pytest.mark.parametrize("size", [2, 5])
def test_near_duplicates_with_repeated_and_null_ids(spark, size):
    rows = repeated_ids()
    by_place = near_brute([t if i is not None else None for i, t in rows], size)
    up = {}

    def find(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for k, (i, _) in enumerate(rows):  # a row links with its component and its id
        if i is not None and by_place[k][0]:
            up[find(("id", i))] = find(by_place[k][1])
    low = {}
    for i, _ in rows:
        if i is not None:
            low[find(("id", i))] = min(i, low.get(find(("id", i)), i))
    sizes = near_brute([t for _, t in rows], size)
    want = collections.Counter((i, sizes[k][0], None if i is None else low[find(("id", i))] if sizes[k][0] else i) for k, (i, _) in enumerate(rows))
    got = near_dedup.near_duplicates(ids_frame(spark, rows), size).collect()
    assert collections.Counter((r.doc_id, r.n_shingles, r.component_id) for r in got) == want
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)
    docs = ids_frame(spark, rows)
    kept = near_dedup.drop_near_duplicates(docs, size)
    assert kept.columns == docs.columns
    a, b, c = rows[0][1], rows[1][1], rows[9][1]
    assert collections.Counter((r.doc_id, r.text) for r in kept.collect()) == collections.Counter([(5, a), (5, b), (None, a), (None, None), (3, ""), (3, ""), (11, c), (20, None), (21, "one"), (22, None)])


def test_odd_rows_of_every_operator(spark):
    """Null and repeated ids, repeated rows, empty tables and columns with internal names."""
    docs, n = ids_frame(spark, repeated_ids()), len(repeated_ids())
    labels = spark.createDataFrame([(5, 1), (7, 1), (None, 1), (11, 0)], "doc_id long, quality int")
    items = spark.createDataFrame([(1, " ".join(repeated_ids()[0][1].split()[:12])), (None, None)], "item_id long, text string")
    word, byte = tokenizer_file("word_bpe_49k.json"), tokenizer_file("byte_bpe_50k.json")
    reports = {
        1: lambda d: language_crf.identify(d), 2: lambda d: kneser_ney.judge_quality(d, labels), 3: lambda d: phrase_index.contamination(d, items, 10),
        5: lambda d: pj.media_report(d), 6: lambda d: byte_shards.balanced_shards(d, 4), 7: lambda d: token_files.token_report(d, word),
        8: lambda d: near_dedup.near_duplicates(d, 2), 9: lambda d: bpe_digests(d, byte), 10: lambda d: substring_dedup.dedup_report(d, 35),
    }
    ids = collections.Counter(i for i, _ in repeated_ids())
    for k, run in reports.items():
        assert collections.Counter(r.doc_id for r in run(docs).collect()) == ids, k
        assert run(docs.limit(0)).count() == 0, k
        if k in (3, 6, 7, 8, 10):
            assert run(docs.withColumn("doc_id", F.lit(None).cast("long"))).count() == n, k
    for run in (lambda d: kneser_ney.keep_quality(d, labels), lambda d: phrase_index.drop_contaminated(d, items, 10), lambda d: substring_dedup.strip_repeats(d, 50), lambda d: near_dedup.drop_near_duplicates(d)):
        out = run(docs)
        assert out.columns == docs.columns and 0 < out.count() <= n
        assert run(docs.limit(0)).count() == 0
    left = collections.Counter((r.doc_id, r.text) for r in phrase_index.drop_contaminated(docs, items, 10).collect())
    a = repeated_ids()[0][1]
    assert left == collections.Counter((i, t) for i, t in repeated_ids() if not (t or "").startswith(a[:60]))


def test_a_megabyte_without_spaces(spark):
    docs = spark.createDataFrame([(1, "ab" * (1 << 19)), (2, "é" * (1 << 19)), (3, "short text")], "doc_id long, text string").withColumn("lang", F.lit("en"))
    labels = spark.createDataFrame([(3, 1)], "doc_id long, quality int")
    items = spark.createDataFrame([(1, "short text")], "item_id long, text string")
    assert language_crf.identify(docs).count() == kneser_ney.judge_quality(docs, labels).count() == phrase_index.contamination(docs, items).count() == 3
    assert {r.doc_id: r.n_shingles for r in near_dedup.near_duplicates(docs, 2).collect()} == {1: 1, 2: 1, 3: 1}
    assert {r.doc_id: r.n_words for r in substring_dedup.dedup_report(docs).collect()} == {1: 1, 2: 1, 3: 2}


def test_a_large_group_with_members_that_reach_nobody(spark):
    """Edits of all strengths of one text: many open pairs, bounded overlaps, later pivots."""
    rng = random.Random(3)
    base = [f"w{i}" for i in range(80)]
    texts = []
    for i in range(160):
        p = rng.random() * 0.14
        texts.append(" ".join(x if rng.random() > p else f"z{i}y{j}" for j, x in enumerate(base)))
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in near_dedup.near_duplicates(frame(spark, texts), 2).collect()}
    assert got == near_brute(texts, 2)


def test_shared_keys_are_made_and_dealt_once(spark):
    """Pipeline: the keys were made twice, and counted, dealt and sorted twice for a join."""
    rng = np.random.Generator(np.random.PCG64(5))
    a = rng.integers(0, 1 << 16, (60, near_dedup.SYMBOLS)).astype(np.uint16)
    a[30:40] = a[:10]
    a[40:50, :50] = a[10:20, :50]
    reps = spark.createDataFrame([(i, bytearray(x.tobytes())) for i, x in enumerate(a)], "id long, sig binary")
    (batch,) = near_dedup._keys(iter([pa.record_batch([pa.array(range(60), pa.int64()), pa.array([x.tobytes() for x in a], pa.binary())], names=["id", "sig"])]))
    rows = list(zip(batch["key"].to_pylist(), batch["id"].to_pylist(), strict=True))
    many = collections.Counter(k for k, _ in rows)
    shared = near_dedup._shared_keys(reps)
    assert sorted(tuple(r) for r in shared.select("key", "id").collect()) == sorted(x for x in rows if many[x[0]] > 1)
    plan = shared._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("MapInArrow") == 1 and "Join" not in plan


def test_workers_give_memory_back(monkeypatch):
    """Pipeline: idle workers kept what earlier tasks had freed."""
    calls = []
    monkeypatch.setattr(memory, "release", lambda: calls.append(1))
    assert list(memory.lean(lambda batches: (b + 1 for b in batches))(iter([1, 2]))) == [2, 3] and calls == [1]
    monkeypatch.undo()
    memory.release()


def test_pigeonhole_keys():
    rng = np.random.default_rng(0)
    a = rng.integers(0, 1 << 16, (200, near_dedup.SYMBOLS)).astype(np.uint16)
    b = a.copy()
    for row in b:  # exactly the largest allowed distance
        at = rng.choice(near_dedup.SYMBOLS, near_dedup.LIMIT, replace=False)
        row[at] += 1
    keys = []
    for m in (a, b):
        batch = pa.record_batch([pa.array(range(200)), pa.array([x.tobytes() for x in m], pa.binary())], names=["id", "sig"])
        (out,) = near_dedup._keys(iter([batch]))
        keys.append(out.column(0).to_numpy().reshape(200, -1))
    assert all(set(x) & set(y) for x, y in zip(*keys))


# 10
def repeats_brute(texts, size):
    count, split = collections.Counter(), [re.findall(r"[^\x20\x09-\x0D]+", t or "") for t in texts]
    for w in split:
        count.update(tuple(w[k : k + size]) for k in range(len(w) - size + 1))
    out = {}
    for i, w in enumerate(split):
        gone = [False] * len(w)
        for k in range(len(w) - size + 1):
            if count[tuple(w[k : k + size])] > 1:
                gone[k : k + size] = [True] * size
        kept = " ".join(x for x, g in zip(w, gone) if not g)
        out[i] = (len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out


@pytest.mark.parametrize("size,hot", [(35, 2000), (35, 0), (12, 1)])
def test_substring_dedup(spark, monkeypatch, size, hot):
    monkeypatch.setattr(substring_dedup, "HOT", hot)
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.dedup_report(frame(spark, TEXTS), size).collect()}
    assert got == repeats_brute(TEXTS, size)


def test_strip_repeats(spark):
    docs = frame(spark, TEXTS)
    out = substring_dedup.strip_repeats(docs, 50)
    assert out.columns == docs.columns and out.count() == len(TEXTS)
    want = repeats_brute(TEXTS, 50)
    for r in out.collect():
        if want[r.doc_id][1]:
            assert hashlib.sha256(r.text.encode()).hexdigest() == want[r.doc_id][2]
        else:
            assert r.text == TEXTS[r.doc_id]
    assert substring_dedup.strip_repeats(docs.limit(0), 50).count() == 0


def test_strip_sends_a_text_once(spark):
    """Pipeline: workers got each text twice, in its row and beside it."""
    out = substring_dedup.strip_repeats(frame(spark, TEXTS), 50)
    assert out._jdf.queryExecution().analyzed().toString().count("AS text#") == 1


def test_texts_reach_workers_in_small_batches(spark, tmp_path):
    """Pipeline: a batch held up to 10,000 texts or 64 MB."""
    spark.conf.unset("spark.sql.execution.arrow.maxBytesPerBatch")
    spark.range(0, 60, 1, 1).select(F.col("id").alias("doc_id"), F.repeat(F.lit("word "), 60_000).alias("text")).write.parquet(f"{tmp_path}/t")
    place = Placed(spark.read.parquet(f"{tmp_path}/t"))

    def sizes(batches):
        for b in batches:
            yield pa.record_batch([pa.array([b.nbytes])], names=["n"])

    got = [r.n for r in place.select(F.col("text")).mapInArrow(sizes, "n long").collect()]
    assert sum(got) > 60 * 300_000 and max(got) < 8 << 20
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", "5000000")
    Placed(spark.read.parquet(f"{tmp_path}/t"))
    assert spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch").startswith("5000000")  # a bound that is set stays
    spark.conf.unset("spark.sql.execution.arrow.maxBytesPerBatch")


def test_fm_index():
    rng = np.random.default_rng(1)
    text = rng.integers(1, 6, 400)
    sa = bounded_suffix_array(text, 400)
    assert [tuple(text[i:]) for i in sa] == sorted(tuple(text[i:]) for i in range(len(text)))
    index = FmIndex(text, np.ones(len(text), np.int64), 20)
    end = np.arange(20, 400)
    got = index.matched(text.astype(np.int64), end, 12)
    grams = collections.Counter(tuple(text[i : i + k]) for k in range(1, 13) for i in range(len(text) - k + 1))
    for e, n in zip(end, got):
        best = max((k for k in range(1, 13) if grams[tuple(text[e - k : e])] >= 2), default=0)
        assert n == best


# 3
ITEMS = [(1, " ".join(TEXTS[9].split()[100:140])), (2, "Two, words!"), (3, None), (4, "..."), (5, "never seen in any text at all here or there ok"), (5, TEXTS[7])]


@pytest.mark.parametrize("group", [16 << 20, 300])
def test_contamination(spark, monkeypatch, group):
    monkeypatch.setattr(phrase_index, "GROUP_BYTES", group)
    items = spark.createDataFrame(ITEMS, "item_id long, text string")
    got = {r.doc_id: tuple(r)[1:] for r in phrase_index.contamination(frame(spark, TEXTS), items, 10).collect()}
    tok = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(t))
    windows = collections.defaultdict(set)
    for i, t in ITEMS:
        w = tok(t)
        for k in range(max(1, len(w) - 9) if w else 0):
            windows[tuple(w[k : k + 10])].add(str(i))
    for i, t in enumerate(TEXTS):
        w, hit, who = tok(t), set(), set()
        for x, ids in windows.items():
            for k in range(len(w) - len(x) + 1):
                if tuple(w[k : k + len(x)]) == x:
                    hit |= set(range(k, k + len(x)))
                    who |= ids
        assert got[i] == (len(w), len(hit), len(who), hashlib.sha256(",".join(sorted(who)).encode()).hexdigest(), bool(hit))
    kept = phrase_index.drop_contaminated(frame(spark, TEXTS), items, 10)
    assert {r.doc_id for r in kept.collect()} == {i for i in got if not got[i][4]}


def test_proximity(spark):
    docs = frame(spark, ["b x x a", "a x x x x x b", "c a b", None, "a", "b"])
    got = phrase_index.proximity(phrase_index.build_index(docs), [["a", "b"], ["c", "zz"]], 4).collect()
    assert {(r.doc_id, r.query) for r in got} == {("0", 0), ("2", 0)}


def test_gap_codec():
    v = np.array([0, 1, 127, 128, 16383, 16384, 1 << 30], np.int64)
    assert phrase_index.unpack_gaps(phrase_index.pack_gaps(v)).tolist() == v.tolist()


# 9
@pytest.fixture(scope="module")
def byte_bpe():
    from tokenizers import Tokenizer

    path = tokenizer_file("byte_bpe_50k.json")
    t = Tokenizer.from_file(path)
    t.no_truncation()
    t.no_padding()
    return ByteBpe(path), t


def test_byte_bpe_equals_the_library(spark, byte_bpe):
    own, library = byte_bpe
    rng = random.Random(5)
    bits = ["a", "the", " ", "  ", "\n", "'s", "'", "12", "é", "漢", "<|endoftext|>", "<|", "!", " ", "　", "\x1c", "\x85", "ing", "-" * 40]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randrange(40))) for _ in range(800)] + [t or "" for t in TEXTS]
    for t in texts:
        want = library.encode(t, add_special_tokens=False).ids
        got = own.encode(t)
        assert np.frombuffer(got, "<u4").tolist() == want
        assert own.decode(got).decode() == library.decode(want, skip_special_tokens=False)
    rows = {r.doc_id: r for r in bpe_digests(frame(spark, TEXTS), tokenizer_file("byte_bpe_50k.json")).collect()}
    for i, t in enumerate(TEXTS):
        ids = np.array(library.encode(t or "", add_special_tokens=False).ids, "<u4")
        assert (rows[i].n_tokens, rows[i].ids_sha256) == (len(ids), hashlib.sha256(ids.tobytes()).hexdigest())
    assert {r.key: r.decoded for r in encode_documents(frame(spark, TEXTS), tokenizer_file("byte_bpe_50k.json")).collect()} == {i: t or "" for i, t in enumerate(TEXTS)}


@pytest.mark.parametrize("alphabet", [["a", "b"], ["-", "="], ["th", "er", "on"], ["é", "ê"], ["0"], list("abcdefghijklmnop")])
def test_transducer_on_long_pieces(byte_bpe, alphabet):
    own, library = byte_bpe
    rng = random.Random(9)
    s = "".join(rng.choice(alphabet) for _ in range(700))
    if len(own.pattern.findall(s)) == 1:
        raw = s.encode()
        chunks = [raw[i : i + 17] for i in range(0, len(raw), 17)]
        assert list(own.stream(chunks)) == library.encode(s, add_special_tokens=False).ids


def test_lookahead_of_any_merge_list(tmp_path):
    """Random merge lists: tokens emitted early equal those of the whole piece, and the window is enough."""
    letters = {b: c for c, b in byte_letters().items()}
    rng, seen = random.Random(21), set()
    for k in range(40):
        tokens = [letters[b] for b in range(256)]
        merges, live = [], [letters[b] for b in b"abc"]
        while len(merges) < rng.randrange(3, 40):
            a, b = rng.choice(live), rng.choice(live)
            if a + b not in tokens and len(a + b) < 14:
                merges.append(f"{a} {b}")
                tokens.append(a + b)
                live.append(a + b)
        path = tmp_path / f"{k}.json"
        path.write_text(json.dumps({"model": {"vocab": {t: i for i, t in enumerate(tokens)}, "merges": merges}, "added_tokens": []}))
        own = ByteBpe(str(path))
        seen.add(own.lookahead)
        for _ in range(10):
            raw = "".join(rng.choice("abc") for _ in range(rng.randrange(20, 600))).encode()
            want = own.merged(raw)
            assert list(own.stream([raw])) == want == list(own.stream(raw[i : i + 1] for i in range(len(raw))))
            cut = rng.randrange(len(raw))
            # Whatever follows the cut, the tokens a lookahead before it stay.
            head, end = own.merged(raw[:cut]), 0
            for i, t in enumerate(head):
                end += len(own.bytes_of[t])
                if end > cut - own.lookahead:
                    break
                assert want[i] == t
    assert len(seen) > 5


def test_a_piece_of_a_megabyte(byte_bpe):
    own, library = byte_bpe
    s = "".join(random.Random(1).choice("abcdefgh") for _ in range(1 << 20))
    start = time.monotonic()
    got = np.frombuffer(own.encode(s), "<u4").tolist()
    assert time.monotonic() - start < 60 and own.lookahead < 1000
    assert got == library.encode(s, add_special_tokens=False).ids


def test_ill_formed_bytes_decode_as_the_library(byte_bpe):
    own, library = byte_bpe
    rng = random.Random(11)
    for _ in range(200):
        ids = [rng.randrange(50256) for _ in range(8)]
        assert own.decode(np.array(ids, "<u4").tobytes()).decode() == library.decode(ids, skip_special_tokens=False)


# 7
def test_token_files(spark, tmp_path):
    from tokenizers import Tokenizer

    path = tokenizer_file("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    library.no_truncation()
    library.no_padding()
    target = f"file://{tmp_path}"
    rows = {r.doc_id: r for r in token_files.token_report(frame(spark, TEXTS), path, target, length=64).collect()}
    at, everything = 0, []
    for i, t in enumerate(TEXTS):
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        assert (rows[i].start, rows[i].n_tokens, rows[i].ids_crc32) == (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
        everything += ids.tolist()
    flat = []
    for f in sorted(x for x in os.listdir(tmp_path) if x.endswith(".tokens.arrows")):
        part = token_files.TokenFile(f"{target}/{f.removesuffix('.tokens.arrows')}")
        for k in range(len(part)):
            tokens, mask = part[k]
            assert len(tokens) == 64
            flat += tokens[mask].tolist()
    assert flat == everything


def test_word_encoder_equals_the_library():
    from tokenizers import Tokenizer

    path = tokenizer_file("word_bpe_49k.json")
    library, own, rng = Tokenizer.from_file(path), token_files.WordEncoder(path), random.Random(2)
    bits = ["A", "b", "the", " ", "\n", "'s", "'", "1", "23", "é", "É", "漢", "<|endoftext|>", "<|EndOfText|>", "<|", "!", "..", ",", ".", " ", "Th", "\x1c", "\x85", "K", "İ", "Σ", "́", "***", "w.,", "9)"]
    for _ in range(2000):
        s = "".join(rng.choice(bits) for _ in range(rng.randrange(30)))
        ((_, _, ids, n),) = own.encode(pa.array([s, None, s]), 1)
        want = [*library.encode(s, add_special_tokens=False).ids, 1]
        assert ids.tolist() == [*want, 1, *want] and n.tolist() == [len(want), 1, len(want)]


def test_ranges(spark):
    v = [None, -5, 0, 3, 3, 4, 10, 11, 12, 99]
    for bounds in ([], [3], [0, 3, 10], [-5, 0, 3, 4, 11, 12, 99]):
        got = spark.createDataFrame([(x,) for x in v], "v long").select("v", ranges.range_id(F.col("v"), bounds).alias("r")).collect()
        assert all(r.r == (0 if r.v is None else sum(b <= r.v for b in bounds)) for r in got)
    assert len(ranges.range_bounds(spark.range(1000), "id", 4)) == 3 and len(ranges.range_bounds(spark.range(5000), "id", 700)) == 699


# 6
def test_byte_shards(spark):
    docs = frame(spark, TEXTS)
    r = sorted(byte_shards.balanced_shards(docs, 4).collect(), key=lambda x: x.doc_id)
    assert [(x.size, x.text_crc32) for x in r] == [(len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for t in TEXTS]
    assert [x.shard for x in r] == sorted(x.shard for x in r) and all(x.law == "bytes" and x.grown_shard is None for x in r)
    total, largest, sums = sum(x.size for x in r), max(x.size for x in r), collections.Counter()
    for s, own in itertools.groupby(r, key=lambda x: x.shard):
        own = list(own)
        assert [x.slot for x in own] == list(range(len(own)))
        sums[s] = sum(x.size for x in own)
    assert all(abs(sums[s] - total / 4) <= largest for s in range(4))
    assert byte_shards.balanced_shards(docs.limit(0), 4).count() == 0


# 5
def test_media_round_trip(spark):
    for r in pj.media_report(frame(spark, TEXTS)).collect():
        raw = (TEXTS[r.doc_id] or "").encode()
        p = pj.padded(raw)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-32:]))
        assert len(r.rgb) == r.height * r.width * 3 and f"{zlib.crc32(r.rgb):08x}" in r.feature
    # All byte values at all places, with both code lengths.
    every = np.random.default_rng(3).integers(0, 256, 64 * 97).astype(np.uint8).tobytes()
    assert pj.payload(pj.decode(pj.encode(every))) == every
    media = pj.to_media(frame(spark, TEXTS[:4]))
    t = pj.rgb_tensors(media).first()
    assert len(t.rgb) == t.height * t.width * 3


class Bits:
    def __init__(self):
        self.s = ""

    def put(self, v, n):
        self.s += format(v, f"0{n}b") if n else ""

    def done(self):
        s = self.s + "1" * (-len(self.s) % 8)
        return bytes(int(s[i : i + 8], 2) for i in range(0, len(s), 8)).replace(b"\xff", b"\xff\x00")


def grey_file(coefs, wide, tall, interval):
    """A one-component progressive file with zero runs, ended blocks, refinements and restarts."""
    symbols = bytes(range(255))  # codes of nine bits, in order
    table = lambda k: pj._segment(0xC4, bytes([k, *[0] * 8, 255, *[0] * 7]) + symbols)

    def code(b, s):
        b.put(s, 9)

    def size(v):
        return abs(v).bit_length()

    def value(b, v):
        b.put(v if v > 0 else v + (1 << size(v)) - 1, size(v))

    def down(v):
        return v // 2 if v >= 0 else -(-v // 2)

    out = [b"\xff\xd8", pj._segment(0xDB, bytes([0] + [2] * 64)), pj._segment(0xC2, struct.pack(">BHHB", 8, 8 * tall, 8 * wide, 1) + bytes([1, 0x11, 0])), table(0), table(0x10)]
    if interval:
        out.append(pj._segment(0xDD, struct.pack(">H", interval)))

    def scan(first, last, high, low, block, flush=lambda b: None, begin=lambda: None):
        data, k = [], 0
        step = interval or len(coefs)
        for lo in range(0, len(coefs), step):
            b = Bits()
            begin()
            for c in coefs[lo : lo + step]:
                block(b, c)
            flush(b)
            data.append(b.done())
        body = data[0]
        for k, x in enumerate(data[1:]):
            body += bytes([0xFF, 0xD0 + k % 8]) + x
        out.append(pj._segment(0xDA, bytes([1, 1, 0, first, last, high << 4 | low])) + body)

    state = {"dc": 0, "run": 0, "tail": []}

    def dc(b, c):
        v = c[0] >> 1
        d, state["dc"] = v - state["dc"], v
        code(b, size(d))
        value(b, d)

    scan(0, 0, 0, 1, dc, begin=lambda: state.update(dc=0))

    def end_run(b):
        if state["run"]:
            r = state["run"].bit_length() - 1
            code(b, r << 4)
            b.put(state["run"] - (1 << r), r)
            b.s += "".join(state["tail"])
            state.update(run=0, tail=[])

    for a, z in ((1, 20), (21, 63)):

        def ac(b, c, a=a, z=z):
            zeros, todo = 0, [down(c[k]) for k in range(a, z + 1)]
            while todo and not todo[-1]:
                todo.pop()
            if todo:
                end_run(b)
            for v in todo:
                if not v:
                    zeros += 1
                    continue
                while zeros > 15:
                    code(b, 0xF0)
                    zeros -= 16
                code(b, zeros << 4 | size(v))
                value(b, v)
                zeros = 0
            if len(todo) < z - a + 1:
                state["run"] += 1

        scan(a, z, 0, 1, ac, end_run)
    scan(0, 0, 1, 0, lambda b, c: b.put(c[0] & 1, 1))

    def refine(b, c):
        row = c[1:]
        new = [k for k, v in enumerate(row) if abs(v) == 1]
        zeros, fix, at = 0, [], 0
        for k, v in enumerate(row):
            if not new or k > new[-1]:
                break
            if abs(v) > 1:
                fix.append(str(abs(v) & 1))
            elif v == 0:
                zeros += 1
                if zeros == 16:
                    end_run(b)
                    code(b, 0xF0)
                    b.s += "".join(fix)
                    zeros, fix = 0, []
            else:
                end_run(b)
                code(b, zeros << 4 | 1)
                b.put(int(v > 0), 1)
                b.s += "".join(fix)
                zeros, fix = 0, []
            at = k + 1
        if at < 63:
            state["run"] += 1
            state["tail"].append("".join(str(abs(v) & 1) for v in row[at:] if abs(v) > 1))

    scan(1, 63, 1, 0, refine, end_run)
    return b"".join([*out, b"\xff\xd9"])


@pytest.mark.parametrize("interval", [0, 2, 5])
@pytest.mark.parametrize("density", [0.0, 0.1, 0.6])
def test_any_progressive_scan(interval, density):
    rng = np.random.default_rng(int(density * 10) + interval)
    wide, tall = 3, 4
    coefs = rng.integers(-9, 10, (wide * tall, 64)) * (rng.random((wide * tall, 64)) < density)
    coefs[:, 0] = rng.integers(-200, 200, wide * tall)
    f = pj.decode(grey_file(coefs.tolist(), wide, tall, interval))
    assert (f.components[0].coefs == coefs).all()
    assert pj.samples(f).shape == (8 * tall, 8 * wide, 3)


def test_media_of_one_geometry_share_their_tables(monkeypatch):
    """op5_progressive_jpeg: every file found its block orders anew and shifted its bits one by one."""
    calls, order = [], pj._mcu_order
    monkeypatch.setattr(pj, "_mcu_order", lambda *x: calls.append(x) or order(*x))
    pj._interleaved.cache_clear()
    pj._units.cache_clear()
    rng = np.random.default_rng(2)
    for _ in range(5):
        data = rng.integers(0, 256, 4 * pj.UNIT, dtype=np.uint8).tobytes()
        assert pj.payload(pj.decode(pj.encode(data))) == data
    assert len(calls) == 1 and pj._units.cache_info().misses == 3


def test_inverse_transform():
    c = np.zeros((1, 64))
    c[0, 0] = 80
    assert np.allclose((c @ pj.INVERSE) / 65536, 10, atol=1e-2)
    k = np.arange(8)
    d = np.sqrt(np.where(k == 0, 1, 2) / 8)[:, None] * np.cos((2 * k[None] + 1) * k[:, None] * np.pi / 16)
    x = np.random.default_rng(0).normal(size=(8, 8)) * 50
    assert np.allclose(((d @ x @ d.T).ravel()[pj.ZIGZAG] @ pj.INVERSE).reshape(8, 8) / 65536, x, atol=1e-2)


# 4
def test_url_rules_and_propagation(spark):
    link = lambda h: f'<a href="https://{h}/x">' if h else ""
    urls = [
        ("https://A.net/q?z", ""), ("http://x.example.net/en/1", "good.test"), ("https://www.example.com/de/2#t", ""), ("https://fr.org/fr/", "mid.test"),
        ("no scheme", ""), (None, ""), ("https://good.test/a", "far.test"), ("https://mid.test", "a.net"), ("https://far.test/", ""), ("https://bad.test/", "a.net"), ("https://anet/", ""),
    ]
    pages = spark.createDataFrame([(i, u, link(h)) for i, (u, h) in enumerate(urls)], "page_id long, url string, html string")
    got = {r.page_id: r for r in url_trust.judge_urls(pages, RULES).collect()}
    assert [(got[i].host, got[i].path, got[i].rule) for i in (0, 1, 2, 3, 4, 5, 7)] == [
        ("a.net", "/q", "net/"), ("x.example.net", "/en/1", "example.net/en/"), ("www.example.com", "/de/2", "example.com/de/"),
        ("fr.org", "/fr/", "org/fr/"), ("", "", None), ("", "", None), ("mid.test", "", None),
    ]
    assert got[10].rule is None and [got[i].verdict for i in (0, 1, 2, 3, 4)] == ["block", "allow", "block", "allow", "allow"]
    assert got[9].distrust > 0 and got[6].trust > got[8].trust > 0
    names = [h for h in (got[i].host for i in got) if h]
    edges = {(h, h) for h in [*names, "a.net"]} | {("x.example.net", "good.test"), ("fr.org", "mid.test"), ("good.test", "far.test"), ("mid.test", "a.net"), ("bad.test", "a.net")}
    for low in ("x.example.net", "www.example.com"):
        up = low.partition(".")[2]
        edges |= {(low, up), (up, low)}
    for name, seeds, use in (("trust", {"x.example.net": 1, "fr.org": 1}, edges), ("distrust", {"a.net": 1, "www.example.com": 1}, {(b, a) for a, b in edges})):
        deg = collections.Counter(a for a, _ in use)
        score = {h: url_trust.UNIT for h in seeds}
        for _ in range(10):
            nxt = collections.Counter({h: url_trust.UNIT // 2 for h in seeds})
            for a, b in use:
                nxt[b] += score.get(a, 0) * 50 // (100 * deg[a])
            score = nxt
        for r in got.values():
            assert getattr(r, name) == score.get(r.host, 0)


def test_url_links_and_empty_tables(spark):
    html = '<a href="//B.test/x"><img src=\'https://c.test\'><meta http-equiv="refresh" content="0; url=https://d.test/"><a href="/rel"><a href="mailto:x@e.test"><a href="http://1.2.3.4/">'
    pages = spark.createDataFrame([(1, "https://m.a.test/", html), (1, "https://m.a.test/", None), (None, None, html)], "page_id long, url string, html string")
    got = {(r.src, r.dst) for r in url_trust.host_edges(pages).collect()}
    hosts = {"m.a.test", "b.test", "c.test", "d.test", "1.2.3.4"}
    assert got == {(h, h) for h in hosts} | {("m.a.test", h) for h in hosts} | {("m.a.test", "a.test"), ("a.test", "m.a.test")}
    assert url_trust.judge_urls(pages, RULES).count() == 3 and url_trust.judge_urls(pages.limit(0), RULES).count() == 0


# 1
def test_forward_backward_is_exact(monkeypatch):
    monkeypatch.setattr(language_crf, "SEGMENT", 4)
    rng = np.random.default_rng(0)
    lengths = np.array([1, 4, 5, 9, 2])
    scores, a = rng.normal(size=(lengths.sum(), 3)), rng.normal(size=(3, 3))
    got, o = language_crf.forward_backward(scores, lengths, a), 0
    for n in lengths:
        p = np.zeros((n, 3))
        for y in itertools.product(range(3), repeat=n):
            s = np.exp(sum(scores[o + t, y[t]] for t in range(n)) + sum(a[y[t - 1], y[t]] for t in range(1, n))) * np.exp(a[:, y[0]]).sum()
            for t in range(n):
                p[t, y[t]] += s
        assert np.allclose(p / p.sum(1, keepdims=True), got[o : o + n])
        o += n
    # Expected transitions of one short sequence.
    lengths, want = np.array([4]), np.zeros((3, 3))
    for y in itertools.product(range(3), repeat=4):
        s = np.exp(sum(scores[t, y[t]] for t in range(4)) + sum(a[y[t - 1], y[t]] for t in range(1, 4))) * np.exp(a[:, y[0]]).sum()
        for t in range(1, 4):
            want[y[t - 1], y[t]] += s
    _, pair = language_crf.forward_backward(scores[:4], lengths, a, np.arange(1, 4))
    assert np.allclose(pair, want / want.sum() * 3)


def test_language(spark):
    rng = random.Random(4)
    stems = {"xx": ["zorp", "zil", "zan"], "yy": ["ael", "aion", "aeth"], "zz": ["kug", "kod", "krim"]}
    texts, langs = [], {}
    for i in range(150):
        lang = "xyz"[i % 3] * 2
        langs[i] = lang
        texts.append(" ".join(rng.choice(stems[lang]) + rng.choice("abcdef") for _ in range(rng.randrange(5, 200))))
    texts += [None, "", "123 !!", "zorpa zila kuga zana zilb"]
    got = {r.doc_id: r for r in language_crf.identify(frame(spark, texts, langs).withColumn("lang", F.when(F.col("doc_id") < 150, F.col("lang")))).collect()}
    assert all(got[i].lang_pred == langs[i] for i in range(150)) and [got[i].lang_pred for i in (150, 151, 152)] == ["und"] * 3
    assert got[153].lang_pred == "xx" and all(0 <= r.score <= 1 for r in got.values())
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 4 == 2) for i, r in got.items())
    assert language_crf.identify(frame(spark, texts).limit(0)).count() == 0


# 2
def test_kneser_ney(spark):
    rng = random.Random(6)
    texts = [sentence(rng, rng.randrange(20, 200)) for _ in range(120)] + ["the! " * 80, "".join(rng.choice("#$%&*QZ ") for _ in range(900)), None, "", "  "]
    docs = frame(spark, texts)
    labels = spark.createDataFrame([(i, 1) for i in range(60)] + [(120, 0), (121, 0)], "doc_id long, quality int")
    got = {r.doc_id: r for r in kneser_ney.judge_quality(docs, labels).collect()}
    assert all(got[i].kept for i in range(120)) and not got[120].kept and not got[121].kept
    assert all(got[i].kept and got[i].perplexity is None for i in (122, 123, 124))
    model = kneser_ney.train(docs.where("doc_id < 60").select("text"))
    tables = kneser_ney._arrays(model)
    for context in tables[4][2][::97]:
        assert np.isclose(kneser_ney.probabilities((int(context) << 8) + np.arange(256), tables).sum(), 1)
    keyed = docs.select(F.col("doc_id").alias("key"), "text")
    a = {r.key: r.bits for r in kneser_ney.score(keyed, model).collect()}
    b = {r.key: r.bits for r in kneser_ney.score_blocks(Placed(docs), F.col("doc_id"), "text", model).collect()}
    assert a.keys() == b.keys() and all(np.isclose(a[k], b[k]) for k in a)
    kept = kneser_ney.keep_quality(docs, labels)
    assert kept.columns == docs.columns and kept.count() == len(texts) - 2
    assert kneser_ney.judge_quality(docs.limit(0), labels).count() == 0


def test_kneser_ney_sees_word_order_and_repetition(spark):
    rng = random.Random(16)
    phrases = [[rng.choice(VOCAB) for _ in range(6)] for _ in range(8)]

    def prose():
        return " ".join(f"{p[0].capitalize()} {' '.join(p[1:])}." for p in (rng.choice(phrases) for _ in range(rng.randrange(15, 40))))

    texts = [prose() for _ in range(300)]
    mixed = texts[250].split()
    rng.shuffle(mixed)
    first = texts[251].split()[0]
    texts += [" ".join(mixed), f"{first} " * 100, f"{phrases[0][1]} " * 100]
    got = {r.doc_id: r for r in kneser_ney.judge_quality(frame(spark, texts), spark.createDataFrame([(i, 1) for i in range(240)], "doc_id long, quality int")).collect()}
    # The shuffled text has the words of text 250, each as often.
    assert got[300].symbols == got[250].symbols and got[300].perplexity > 1.2 * got[250].perplexity
    assert not any(got[i].kept for i in (300, 301, 302))
    assert sum(got[i].kept for i in range(300)) >= 290


def kneser_ney_brute(trusted, texts):
    """Perplexities by the textbook formulas over dictionaries, text by text."""

    def grams(t):
        words = re.findall(rb"[^\x20\x09-\x0D]+", (t or "").encode())
        s = b"\1" * 4 + b"".join(w + b"\1" for w in words)
        return [s[i - 4 : i + 1] for i in range(4, len(s))]

    counts = {5: collections.Counter(g for t in trusted for g in grams(t))}
    for n in (4, 3, 2, 1):
        counts[n] = collections.Counter(g[1:] for g in counts[n + 1])
    cut, total, kinds = {}, {}, {}
    for n, c in counts.items():
        k = collections.Counter(c.values())
        cut[n] = [0, 0.5, 0.5, 0.5]  # where the counts of counts tell nothing
        if k[1] and k[2]:
            y = k[1] / (k[1] + 2 * k[2])
            cut[n] = [0, *(min(max(i - (i + 1) * y * k[i + 1] / k[i] if k[i] else 0.5, 0.1), i) for i in (1, 2, 3))]
        total[n], kinds[n] = collections.Counter(), collections.defaultdict(collections.Counter)
        for g, x in c.items():
            total[n][g[:-1]] += x
            kinds[n][g[:-1]][min(x, 3)] += 1

    def p(g):
        n = len(g)
        if not n:
            return 1 / 256
        h = g[:-1]
        if not total[n][h]:
            return p(g[1:])
        left = sum(min(cut[n][i], i) * k for i, k in kinds[n][h].items()) / total[n][h]
        x = counts[n][g]
        return max(x - cut[n][min(x, 3)], 0) / total[n][h] + left * p(g[1:])

    out = []
    for t in texts:
        g = grams(t)
        out.append(2 ** (-sum(math.log2(p(x)) for x in g) / len(g)) if g else None)
    return out


@pytest.mark.parametrize("parts", [None, 3])
def test_kneser_ney_trains_on_all_trusted_and_equals_brute_force(spark, monkeypatch, parts):
    rng = random.Random(17)
    texts = [sentence(rng, 12) for _ in range(1500)] + [None, " ", "unseen Ünïcode \0 zero", "x", texts_end := sentence(rng, 900), texts_end]
    docs = frame(spark, texts)
    labels = spark.createDataFrame([(i, 1) for i in range(1200)] + [(3, 1), (1300, 0), (None, 1)], "doc_id long, quality int")
    # No registered query may need the broadcast tables.
    monkeypatch.setattr(kneser_ney, "score", None)
    got = {r.doc_id: r.perplexity for r in kneser_ney.judge_quality(docs.repartitionByRange(parts, "doc_id") if parts else docs, labels).collect()}
    want = kneser_ney_brute(texts[:1200], texts)
    assert len(got) == len(texts)
    for i, x in enumerate(want):
        assert (got[i] is None) == (x is None) and (x is None or np.isclose(got[i], x, rtol=1e-5))


def test_rows_are_marked_by_place(spark, tmp_path):
    """Whatever the splits, a row's place is its own; odd column names stay."""
    rows = [(i, None if i % 7 == 0 else "x" * (i % 5), "b", "a") for i in range(40_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string, block string, at string")
    df.repartitionByRange(2, "doc_id").write.parquet(f"{tmp_path}/t")
    place = Placed(spark.read.parquet(f"{tmp_path}/t"))
    gone = place.select(F.col("doc_id").alias("id")).where("id % 3 = 1").select("block", "at")
    for size in ("128m", "20k"):
        spark.conf.set("spark.sql.files.maxPartitionBytes", size)
        left = without(place, gone, "gone")
        assert left.columns == df.columns
        assert {tuple(r) for r in left.collect()} == {r for r in rows if r[0] % 3 != 1} and left.count() == sum(i % 3 != 1 for i in range(40_000))
    spark.conf.unset("spark.sql.files.maxPartitionBytes")


# The pipeline.
def test_pipeline_stage_by_stage(spark, tmp_path):
    import corpus_pipeline as cp

    rng = random.Random(8)
    base = [sentence(rng, rng.randrange(60, 160)) for _ in range(60)]
    passage, item = sentence(rng, 70), sentence(rng, 30)
    texts = base + [base[0], base[1] + " end"] + [base[2] + " " + passage + " " + sentence(rng, 60), passage + " " + sentence(rng, 90)]
    texts += [sentence(rng, 80) + " " + item + " " + sentence(rng, 80), "".join(rng.choice("#$%&*QZ ") for _ in range(900))]
    d = str(tmp_path)
    cols = ["doc_id", "text", "lang", "source", "n_chars"]
    frame(spark, texts).select(cols).write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in range(50)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    spark.createDataFrame([(0, item)], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    docs, left = spark.read.parquet(f"{d}/documents.parquet"), {}
    for name, stage in cp.STAGES[:-1]:
        docs = cp.stash(stage(spark, docs, d), "t")
        assert docs.columns == cols
        left[name] = {r.doc_id: r.text for r in docs.collect()}
    n = len(texts)
    assert set(left["quality classifier"]) == set(range(n - 1))
    near = near_brute(texts[: n - 1], 5)
    assert set(left["MinHash near-dedup"]) == {i for i in near if near[i][2]}
    cut = left["substring dedup"]
    assert passage not in cut[62] and passage not in cut[63] and all(cut[i] == texts[i] for i in range(3, 60))
    assert 64 not in left["benchmark decontamination"] and set(range(3, 60)) <= set(left["benchmark decontamination"])
    final = {r.doc_id: r.n_tokens for r in cp.run(spark, d).collect()}
    assert set(final) == set(left["benchmark decontamination"])
