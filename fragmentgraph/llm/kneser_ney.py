"""Quality by perplexity under an interpolated modified Kneser-Ney model.

Symbols are the bytes of a text (case and punctuation count), every run of
white space being one mark; the order is five symbols and n-grams span words,
so that word order and repetition count.  The model is trained
on trusted text: all labelled good rows.

Training is count joins, sharded by n-gram: raw counts of the highest order,
continuation counts below (how many different symbols precede), three
discounts per order from the counts of counts, totals per context, and
probabilities joined upwards from the order below.

Scoring asks for the distinct n-grams of each block of rows (``blocks``), sharded
with the tables.  A shard gives each asked n-gram its log-probability; the
answers are written by block, where a second scan of the texts sums them.  Both
scans read the texts where they are; only n-grams are shuffled, packed as gaps.
A shard is chosen by the two symbols before the last one, which an n-gram of
order three or more shares with all it backs off to; the shorter orders have at
most 256 ** 2 n-grams and go to all shards.  ``score`` broadcasts the tables
instead, for models known to be small, with equal results.

A text is rejected when its cross-entropy leaves the range of its language and
length class: from the ``TAIL`` to the ``1 - TAIL`` quantile of the trusted
texts.  Too predictable text is as untrusted as surprising text.  A quantile
that far out needs ``EXACT`` trusted texts; with fewer it is extrapolated, as
the median plus or minus ``SPREAD`` times the distance to the upper or lower
quartile.

The shared folder must be one that ``pyarrow.fs`` reads.

Defined results: null, empty and word-less texts have no score and are kept;
classes with few trusted texts use the range of their language, then of their
length, then of all; without a range all is kept, and without trusted text the
model is uniform.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F
from pyspark.sql.types import BooleanType, DoubleType, LongType, StructField, StructType

from ..storage import discard, stash
from .blocks import ROWS, BlockReader, BlockTable, Placed, by_block, marked, marks, without
from .memory import lean, release
from .phrase_index import pack_gaps, unpack_gaps
from .ranges import range_count
from .words import PLAIN, Words, mix, word_blocks

ORDER = 5
#: Bytes of text whose n-grams a worker lists at once, and counts that it holds.
PIECE, HELD = 1 << 20, 2_000_000
TAIL = 0.005
#: Trusted texts that have the quantile inside them.
EXACT = 200
SPREAD = 8.0
#: Trusted texts that an extrapolated range needs.
ENOUGH = 40
_MARK = 1
ALPHABET = 256


def text_grams(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """Packed n-grams that end at each symbol of the texts, and each one's row."""
    size, pad = words.end - words.start, ORDER - 1
    rows, rank = np.unique(words.row, return_inverse=True)
    # A text starts with a context of marks; a word is followed by one.
    first = np.cumsum(size + 1) - (size + 1) + pad * (rank + 1)
    text = np.full(int((size + 1).sum()) + pad * len(rows), _MARK, np.int64)
    inner = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
    text[np.repeat(first, size) + inner] = words.data[np.repeat(words.start, size) + inner]
    gram = np.zeros(max(0, len(text) - pad), np.int64)
    for k in range(ORDER):
        gram = gram << 8 | text[k : k + len(gram)]
    at = np.arange(int((size + 1).sum())) - np.repeat(np.cumsum(size + 1) - size - 1, size + 1)
    return gram[np.repeat(first - pad, size + 1) + at], np.repeat(words.row, size + 1)


def _merge(parts: list[tuple[np.ndarray, np.ndarray]], gram: np.ndarray, n: np.ndarray) -> None:
    """Add sorted counts; like a binary counter, so that each n-gram is sorted few times."""
    parts.append((gram, n))
    while len(parts) > 1 and 2 * len(parts[-1][0]) > len(parts[-2][0]):
        (x, k), (y, m) = parts.pop(), parts.pop()
        both, at = np.unique(np.concatenate((x, y)), return_inverse=True)
        parts.append((both, np.bincount(at, np.concatenate((k, m)), len(both)).astype(np.int64)))


def _count(marked_rows: BlockReader | None):
    """(gram, c) of a task's texts, or of their marked rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: list[tuple[np.ndarray, np.ndarray]] = []
        last, own = None, None
        if marked_rows is None:
            texts = (b.column(0) for b in batches)
        else:

            def texts_of() -> Iterator[pa.Array]:
                nonlocal last, own
                for block, b in by_block(batches):
                    if block != last:
                        last, own = block, marks(marked_rows, block)
                    yield b.filter(pa.array(own[b.column("at").to_numpy()])).column("text")

            texts = texts_of()
        for text in texts:
            for w in word_blocks(text, PLAIN, PIECE):
                _merge(parts, *np.unique(text_grams(w)[0], return_counts=True))
                if sum(len(x) for x, _ in parts) > HELD:
                    yield from (pa.record_batch([pa.array(x), pa.array(n)], names=["gram", "c"]) for x, n in parts)
                    parts.clear()
        yield from (pa.record_batch([pa.array(x), pa.array(n)], names=["gram", "c"]) for x, n in parts)

    return run


def gram_counts(texts: DataFrame, marked_rows: BlockReader | None = None) -> DataFrame:
    """``gram, c`` over the first column of ``texts``, or over ``block, at, text`` where marked."""
    return texts.mapInArrow(lean(_count(marked_rows)), "gram long, c long").groupBy("gram").agg(F.sum("c").alias("c"))


def discounts(counts: DataFrame) -> list[float]:
    """The three discounts of an order from its counts of counts."""
    n = counts.agg(*[F.count_if(F.col("c") == k) for k in range(1, 5)]).first()
    if not n[0] or not n[1]:
        return [0.5, 0.5, 0.5]
    y = n[0] / (n[0] + 2 * n[1])
    d = [k - (k + 1) * y * (n[k] / n[k - 1]) if n[k - 1] else 0.5 for k in (1, 2, 3)]
    # Above zero, so that every context leaves mass to unseen symbols.
    return [min(max(x, 0.1), float(k)) for k, x in zip((1, 2, 3), d, strict=True)]


@dataclass
class Model:
    """Per order: n-grams with probabilities, and contexts with weights of the order below."""

    grams: list[DataFrame]  # (gram, p), orders 1 to ORDER
    contexts: list[DataFrame]  # (context, g)


def train(texts: DataFrame, marked_rows: BlockReader | None = None) -> Model:
    """All tables of the model from trusted texts (one column ``text``, or ``block, at, text`` where marked)."""
    counts = {ORDER: stash(gram_counts(texts, marked_rows), "counts")}
    for n in range(ORDER - 1, 0, -1):
        # A suffix's continuation count: one row for each different symbol before it.
        counts[n] = stash(counts[n + 1].groupBy(F.col("gram").bitwiseAND((1 << 8 * n) - 1).alias("gram")).agg(F.count(F.lit(1)).alias("c")), "counts")
    grams, contexts, below = [], [], None
    for n in range(1, ORDER + 1):
        d = discounts(counts[n])
        cut = F.when(F.col("c") == 1, d[0]).when(F.col("c") == 2, d[1]).otherwise(d[2])
        own = counts[n].withColumn("context", F.shiftright("gram", 8)).withColumn("cut", F.least(cut, F.col("c").cast("double")))
        total = own.groupBy("context").agg(F.sum("c").alias("total"), F.sum("cut").alias("mass"))
        weight = stash(total.select("context", "total", (F.col("mass") / F.col("total")).alias("g")), "contexts")
        joined = own.join(weight, "context")
        if below is None:
            lower = joined.withColumn("q", F.lit(1.0 / ALPHABET))
        else:
            lower = joined.withColumn("suffix", F.col("gram").bitwiseAND((1 << 8 * (n - 1)) - 1)).join(below.select(F.col("gram").alias("suffix"), F.col("p").alias("q")), "suffix")
        below = stash(lower.select("gram", ((F.col("c") - F.col("cut")) / F.col("total") + F.col("g") * F.col("q")).alias("p")), "grams")
        grams.append(below)
        contexts.append(weight.select("context", "g"))
    return Model(grams, contexts)


def _lookup(keys: np.ndarray, values: np.ndarray, ask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(keys):
        return np.zeros(len(ask), bool), np.zeros(len(ask))
    at = np.minimum(np.searchsorted(keys, ask), len(keys) - 1)
    return keys[at] == ask, values[at]


def probabilities(gram: np.ndarray, tables: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]) -> np.ndarray:
    """Interpolated probabilities of packed n-grams: the longest known one, weighted by the contexts above it."""
    p, weight, open_ = np.zeros(len(gram)), np.ones(len(gram)), np.arange(len(gram))
    for n in range(ORDER, 0, -1):
        keys, value, context, g = tables[n - 1]
        ask = gram[open_] & ((1 << 8 * n) - 1)
        found, x = _lookup(keys, value, ask)
        p[open_[found]] = weight[open_[found]] * x[found]
        open_, ask = open_[~found], ask[~found]
        known, x = _lookup(context, g, ask >> 8)
        weight[open_[known]] *= x[known]
    p[open_] = weight[open_] / ALPHABET
    return p


def _score(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = shared.value
        for b in batches:
            for w in word_blocks(b.column(1), PLAIN, PIECE):
                gram, row = text_grams(w)
                gram, at = np.unique(gram, return_inverse=True)
                n = w.hi - w.lo
                total, size = np.bincount(row, -np.log2(probabilities(gram, tables))[at], n), np.bincount(row, minlength=n).astype(np.int64)
                yield pa.record_batch([b.column(0).slice(w.lo, n), pa.array(size), pa.array(total)], names=["key", "symbols", "bits"])

    return run


def _shard_of(pair: np.ndarray, shards: int) -> np.ndarray:
    return (mix(pair.astype(np.uint64) & np.uint64(0xFFFF)) % np.uint64(shards)).astype(np.int64)


def _ask(shards: int):
    """(shard, block, grams): each block's distinct n-grams, ascending, packed as gaps."""
    schema = pa.schema([("shard", pa.int32()), ("block", pa.int64()), ("grams", pa.binary())])

    def packed(block: int, parts: list[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
        if not parts:
            return
        gram = np.unique(np.concatenate([x for x, _ in parts]))
        shard = _shard_of(gram >> 8, shards)
        order = np.argsort(shard, kind="stable")
        gram, shard = gram[order], shard[order]
        own, first = np.unique(shard, return_index=True)
        gap = np.diff(gram, prepend=0)
        gap[first] = gram[first]
        data = [pack_gaps(x).tobytes() for x in np.split(gap, first[1:])]
        yield pa.record_batch([pa.array(own.astype(np.int32)), pa.array(np.full(len(own), block)), pa.array(data, pa.binary())], schema=schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, parts = None, []
        for block, b in by_block(batches):
            if block != last:
                yield from packed(last, parts)
                last, parts = block, []
            for w in word_blocks(b.column("text"), PLAIN, PIECE):
                gram = np.unique(text_grams(w)[0])
                _merge(parts, gram, np.ones(len(gram), np.int64))
        yield from packed(last, parts)

    return run


def _unpack(data: list[bytes]) -> list[np.ndarray]:
    return [np.cumsum(unpack_gaps(np.frombuffer(x, np.uint8))) for x in data]


def _look_up(short):
    def run(asked: pa.Table, table: pa.Table) -> pa.Table:
        order, kind, key, value = (table[c].to_numpy() for c in ("n", "kind", "key", "value"))
        tables = list(short.value)
        for n in range(len(tables) + 1, ORDER + 1):
            pair = ()
            for k in (0, 1):
                own = np.flatnonzero((order == n) & (kind == k))
                own = own[np.argsort(key[own])]
                pair += key[own], value[own]
            tables.append(pair)
        bits = []
        for part in asked["grams"].chunks:
            for lo in range(0, len(part), 64):
                grams = _unpack(part.slice(lo, 64).to_pylist())
                b = -np.log2(probabilities(np.concatenate(grams), tables)).astype(np.float32)
                bits += [x.tobytes() for x in np.split(b, np.cumsum([len(x) for x in grams])[:-1])]
        del tables
        release()
        return pa.table({"block": asked["block"], "grams": asked["grams"], "bits": pa.array(bits, pa.binary())})

    return run


def _known(found: pa.Table | None) -> tuple[np.ndarray, np.ndarray]:
    """The n-grams of a block and their bits."""
    if found is None:
        return np.zeros(0, np.int64), np.zeros(0, np.float32)
    gram = np.concatenate(_unpack(found["grams"].to_pylist()))
    bits = np.frombuffer(b"".join(found["bits"].to_pylist()), np.float32)
    # A block that two tasks read was asked twice, with the same answers.
    gram, one = np.unique(gram, return_index=True)
    return gram, bits[one]


def _sum(answers: BlockReader, trusted: BlockReader | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = gram = bits = own = None
        for block, b in by_block(batches):
            if block != last:
                last, (gram, bits) = block, _known(answers(block))
                own = marks(trusted, block) if trusted else np.zeros(ROWS, bool)
            for w in word_blocks(b.column("text"), PLAIN, PIECE):
                ask, row = text_grams(w)
                ask, at = np.unique(ask, return_inverse=True)
                n, rows = w.hi - w.lo, b.slice(w.lo, w.hi - w.lo)
                total = np.bincount(row, bits[np.searchsorted(gram, ask)][at].astype(np.float64), n) if len(ask) else np.zeros(n)
                mine = own[rows.column("at").to_numpy()]
                cols = [rows.column("block"), rows.column("at"), rows.column("key"), pa.array(np.bincount(row, minlength=n)), pa.array(total), pa.array(mine)]
                yield pa.record_batch(cols, names=["block", "at", "key", "symbols", "bits", "trusted"])

    return run


def score_blocks(place: Placed, key: Column, text_col: str, model: Model, trusted: BlockReader | None = None) -> DataFrame:
    """``block, at, key, symbols, bits, trusted`` of each row, stashed, with sharded tables of any size."""
    spark = place.docs.sparkSession
    # Each block sends a row to each shard, so their number is bounded.
    shards = min(range_count(place.docs), 8192)
    texts = place.select(F.col(text_col).alias("text"))
    asked = texts.mapInArrow(lean(_ask(shards)), "shard int, block long, grams binary")
    table = None
    pair = np.arange(1 << 16)
    pairs = spark.createDataFrame(pa.table({"pair": pair, "shard": _shard_of(pair, shards).astype(np.int32)}))
    for k in range(3, ORDER + 1):
        for kind, df, name, value, pair in ((0, model.grams[k - 1], "gram", "p", F.shiftright("gram", 8)), (1, model.contexts[k - 1], "context", "g", F.col("context"))):
            own = df.select(pair.bitwiseAND(0xFFFF).alias("pair"), F.lit(k).alias("n"), F.lit(kind).alias("kind"), F.col(name).alias("key"), F.col(value).alias("value"))
            table = own if table is None else table.unionByName(own)
    # 65,536 pairs.
    table = table.join(F.broadcast(pairs), "pair").drop("pair")
    short = spark.sparkContext.broadcast(_arrays(model, 2))
    known = asked.groupBy("shard").cogroup(table.groupBy("shard")).applyInArrow(_look_up(short), "block long, grams binary, bits binary")
    answers = BlockTable(known, place.docs, "answers")
    rows = place.select(key.alias("key"), F.col(text_col).alias("text"))
    kind = StructType([*rows.schema.fields[:3], StructField("symbols", LongType()), StructField("bits", DoubleType()), StructField("trusted", BooleanType())])
    out = stash(rows.mapInArrow(lean(_sum(answers.reader(), trusted)), kind), "scored")
    discard(answers)
    return out


def _arrays(model: Model, orders: int = ORDER) -> list[tuple[np.ndarray, ...]]:
    out = []
    for grams, contexts in zip(model.grams[:orders], model.contexts[:orders], strict=True):
        g, c = grams.toArrow().sort_by("gram"), contexts.toArrow().sort_by("context")
        out.append((g["gram"].to_numpy(), g["p"].to_numpy(), c["context"].to_numpy(), c["g"].to_numpy()))
    return out


def score(keyed: DataFrame, model: Model) -> DataFrame:
    """``key, symbols, bits`` of ``keyed(key, text)`` with the tables broadcast."""
    shared = keyed.sparkSession.sparkContext.broadcast(_arrays(model))
    kind = dict(keyed.dtypes)["key"]
    return keyed.mapInArrow(_score(shared), f"key {kind}, symbols long, bits double")


def trusted_rows(place: Placed, labels: DataFrame, id_col: str = "doc_id") -> BlockTable:
    """Places of the labelled good rows that the model is trained on; only ids are shuffled."""
    good = labels.where("quality = 1").select(F.col("doc_id").alias("good")).distinct()
    ids = place.select(F.col(id_col).alias("id"))
    return marked(ids.join(good, F.col("id") == F.col("good"), "left_semi").select("block", "at"), place, "trusted")


def ranges(scored: DataFrame, spread: float = SPREAD) -> DataFrame:
    """``lang, size, low, high`` of ``scored(lang, size, entropy)``, by language, by length, and over all."""
    q = F.percentile_approx("entropy", F.array(*[F.lit(x) for x in (0.25, 0.5, 0.75, TAIL, 1 - TAIL)]), 10_000)
    out = scored.cube("lang", "size")
    out = out.agg(q.alias("q"), F.count(F.lit(1)).alias("n"), F.grouping("lang").alias("any_lang"), F.grouping("size").alias("any_size"))
    # Only a language or all may be extrapolated.
    exact = F.col("n") >= EXACT
    out = out.where(exact | (F.col("any_size") == 1) & (F.col("n") >= ENOUGH))
    low, mid, high, tail, head = (F.col("q")[k] for k in range(5))
    return out.select("lang", "size", "any_lang", "any_size", F.when(exact, tail).otherwise(mid - spread * (mid - low)).alias("low"), F.when(exact, head).otherwise(mid + spread * (high - mid)).alias("high"))


def judged_rows(place: Placed, labels: DataFrame, id_col: str, text_col: str, lang_col: str, spread: float = SPREAD) -> DataFrame:
    """``block, at, doc_id, lang, symbols, perplexity, low, high, kept`` of each row."""
    trusted = trusted_rows(place, labels, id_col).reader()
    model = train(place.select(F.col(text_col).alias("text")), trusted)
    key = F.struct(F.col(id_col).alias("doc_id"), F.col(lang_col).alias("lang"))
    scored = score_blocks(place, key, text_col, model, trusted).select("block", "at", "key.*", "symbols", "bits", "trusted")
    scored = scored.withColumn("entropy", F.when(F.col("symbols") > 0, F.col("bits") / F.col("symbols"))).withColumn("size", F.floor(F.log2(F.greatest("symbols", F.lit(1))) / 2).cast("int"))
    known = scored.where("entropy is not null and trusted").select("lang", "size", "entropy")
    # A row for each language and power of four of the length.
    table = stash(ranges(known, spread), "ranges")
    for k, (by_lang, by_size) in enumerate(((True, True), (True, False), (False, True), (False, False))):
        own = table.where((F.col("any_lang") == int(not by_lang)) & (F.col("any_size") == int(not by_size)))
        own = own.select(F.col("lang").alias("l"), F.col("size").alias("s"), F.col("low").alias(f"low{k}"), F.col("high").alias(f"high{k}"))
        on = F.lit(True)
        if by_lang:
            on = on & F.col("lang").eqNullSafe(F.col("l"))
        if by_size:
            on = on & (F.col("size") == F.col("s"))
        scored = scored.join(F.broadcast(own), on, "left").drop("l", "s")
    low, high = (F.coalesce(*[F.col(f"{c}{k}") for k in range(4)]) for c in ("low", "high"))
    kept = F.coalesce(F.col("entropy").between(low, high), F.lit(True))
    return scored.select("block", "at", "doc_id", "lang", "symbols", F.pow(F.lit(2.0), "entropy").alias("perplexity"), F.pow(F.lit(2.0), low).alias("low"), F.pow(F.lit(2.0), high).alias("high"), kept.alias("kept"))


def judge_quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", spread: float = SPREAD) -> DataFrame:
    """Per row: ``doc_id, lang, symbols, perplexity, low, high, kept``."""
    return judged_rows(Placed(docs), labels, id_col, text_col, lang_col, spread).drop("block", "at")


def keep_quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """``docs`` without the rows that ``judge_quality`` rejects."""
    place = Placed(docs)
    return without(place, judged_rows(place, labels, id_col, text_col, lang_col).where("not kept").select("block", "at"), "rejected")
