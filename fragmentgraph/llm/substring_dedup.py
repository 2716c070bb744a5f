"""Removal of word passages that occur more than once, with FM-indexes per shard.

A window is ``size`` consecutive words of one text.  Each window is tied to its
anchor, the leftmost smallest hash among the word 8-grams it holds; equal
windows have equal anchors.  Neighbouring windows with one anchor position
form a segment.  Only segments whose anchor is selected at two or more places
can hold a repeated window:

1. count segments by anchor and content (summed per block before the shuffle);
2. keep repeated anchors in a bit filter, scan the texts again and emit the
   places of the segments that pass, and each content once a task;
3. shard the contents by anchor.  Each shard builds a compressed FM-index of its
   distinct segments, weighted with their counts, and streams the segments
   through backward search.  The matching statistics of a place tell the longest
   run of words that ends there and occurs at least twice; the windows inside
   such runs are repeated.  Anchors with very many different segments are cut
   into single windows first, merged, and sharded by content, so that no anchor
   overfills a shard;
4. map repeated windows back to word intervals of each text.  They are written by
   block of rows (``blocks``), where a last scan cuts the texts in place.

False passes of the filter only add segments to the index.  Words are compared
by 64-bit hashes.

Defined results: null, empty and short texts lose nothing; rows with equal id
and text are separate places, so they are copies of each other; windows shorter
than eight words have shorter grams as anchors.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, functions as F

from ..storage import discard, stash
from .blocks import ROWS, BlockReader, BlockTable, Placed, by_block
from .fm_index import FmIndex
from .memory import lean, release
from .words import PLAIN, ZERO, Words, binary_column, mix, word_blocks

GRAM = 8
#: Words of the bit filter: 16 bits for each repeated anchor, but at least and at most so many (128 kB, 64 MB).
FILTER_WORDS = (1 << 14, 1 << 23)
#: Words that a shard's index holds on average, and different segments of an anchor before it is cut.
SHARD_WORDS, HOT = 400_000, 2_000
#: Bytes of text that are cut at a time; the places of kept bytes take some 60 times as much.
PIECE = 1 << 19


class Segments:
    """Runs of windows with one anchor position, over a block of texts."""

    def __init__(self, words: Words, size: int):
        h = words.hashes()
        n = len(h)
        self.words, self.size, self.h = words, size, h
        m = n - size + 1
        if m <= 0:
            self.start = self.stop = np.zeros(0, np.int64)
            self.anchor = np.zeros(0, np.uint64)
            return
        gram = min(GRAM, size)
        g = np.zeros(n - gram + 1, np.uint64)
        for k in range(gram):
            g = g * np.uint64(0x9E3779B97F4A7C15) + h[k : k + len(g)]
        g = mix(g)
        best, span, want = np.arange(len(g)), 1, size - gram + 1
        while span < want:
            step = min(span, want - span)
            a, b = best[:-step] if step else best, best[step:]
            best = np.where(g[a] <= g[b], a, b)
            span += step
        inside = np.flatnonzero(words.row[:m] == words.row[size - 1 :])
        p = best[inside]
        new = np.ones(len(p), bool)
        new[1:] = (p[1:] != p[:-1]) | (np.diff(inside) != 1)
        at = np.flatnonzero(new)
        self.start = inside[at]
        self.stop = inside[np.append(at[1:], len(inside)) - 1] + 1 if len(at) else at
        # Minima crowd at the low end; mixed again they fill the filter evenly.
        self.anchor = mix(g[p[at]])

    def content(self, pick: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Word hashes of the picked segments, concatenated, and their bounds."""
        length = self.stop[pick] - self.start[pick] + self.size - 1
        bounds = np.concatenate(([0], np.cumsum(length)))
        at = np.arange(bounds[-1]) - np.repeat(bounds[:-1] - self.start[pick], length)
        return self.h[at], bounds


def fingerprints(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each slice of word hashes, order-dependent."""
    if len(bounds) < 2:
        return np.zeros(0, np.uint64)
    length = np.diff(bounds)
    at = np.arange(len(values)) - np.repeat(bounds[:-1], length)
    salted = mix(values ^ (at.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)))
    return mix(np.add.reduceat(salted, bounds[:-1]) + length.astype(np.uint64))


def _count_segments(size: int):
    """(anchor, fp, n): segments of a block by content."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for w in word_blocks(b.column(0), PLAIN):
                s = Segments(w, size)
                fp = fingerprints(*s.content(np.arange(len(s.anchor))))
                _, one, n = np.unique(fp, return_index=True, return_counts=True)
                yield pa.record_batch([pa.array(s.anchor[one].view(np.int64)), pa.array(fp[one].view(np.int64)), pa.array(n)], names=["anchor", "fp", "n"])

    return run


_SEGMENT = pa.schema([("fp", pa.int64()), ("block", pa.int64()), ("at", pa.int32()), ("start", pa.int32()), ("windows", pa.int32()), ("anchor", pa.int64()), ("content", pa.binary())])
_SEGMENT_DDL = "fp long, block long, at int, start int, windows int, anchor long, content binary"


def _passes(filt: np.ndarray, anchor: np.ndarray) -> np.ndarray:
    slot = (anchor >> np.uint64(64 - 6 - (len(filt).bit_length() - 1))).astype(np.int64)
    return (filt[slot >> 6] >> (slot & 63).astype(np.uint64) & np.uint64(1)).astype(bool)


def _filter_of(anchors: DataFrame) -> np.ndarray:
    """A bit for each anchor's leading bits; at most a row for each word of the filter reaches the driver."""
    words = min(max(anchors.count() // 4, FILTER_WORDS[0]), FILTER_WORDS[1])
    size = 1 << (words - 1).bit_length()
    shift = 64 - 6 - (size.bit_length() - 1)
    slot = F.shiftrightunsigned("anchor", shift)
    bit = F.expr(f"shiftleft(1L, cast(shiftrightunsigned(anchor, {shift}) & 63 as int))")
    packed = anchors.groupBy(F.shiftright(slot, 6).cast("int").alias("w")).agg(F.bit_or(bit).alias("b")).toArrow()
    bits = np.zeros(size, np.uint64)
    bits[packed["w"].to_numpy()] = packed["b"].to_numpy().view(np.uint64)
    return bits


def _emit_segments(size: int, shared):
    """Two kinds of rows: places (fp, block, at, start, windows), and contents (fp, anchor, content)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sent: set[int] = set()
        for b in batches:
            for w in word_blocks(b.column("text"), PLAIN):
                s = Segments(w, size)
                pick = np.flatnonzero(_passes(shared.value, s.anchor))
                if not len(pick):
                    continue
                fp = fingerprints(*s.content(pick))
                row = w.row[s.start[pick]]
                k = len(pick)
                block, at = (b.column(c).take(pa.array(row + w.lo)) for c in ("block", "at"))
                start = (s.start[pick] - w.first[row]).astype(np.int32)
                yield pa.record_batch([pa.array(fp.view(np.int64)), block, at, pa.array(start), pa.array((s.stop - s.start)[pick].astype(np.int32)), pa.nulls(k, pa.int64()), pa.nulls(k, pa.binary())], schema=_SEGMENT)
                fp, one = np.unique(fp, return_index=True)
                if len(sent) > 400_000:
                    sent.clear()
                own = np.flatnonzero([x not in sent for x in fp.tolist()])
                sent.update(fp[own].tolist())
                k, at = len(own), pick[one[own]]
                yield pa.record_batch([pa.array(fp[own].view(np.int64)), pa.nulls(k, pa.int64()), *[pa.nulls(k, pa.int32())] * 3, pa.array(s.anchor[at].view(np.int64)), binary_column(*s.content(at))], schema=_SEGMENT)

    return run


def _cut(size: int):
    """Segments to their single windows: (fp, at, wfp, n, content)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, len(b), 4096):
                part = b.slice(lo, 4096)
                parts = [np.frombuffer(x.as_buffer(), np.uint64) for x in part.column(2)]
                count = np.array([len(x) - size + 1 for x in parts])
                values = np.concatenate([np.lib.stride_tricks.sliding_window_view(x, size).ravel() for x in parts])
                bounds = np.arange(int(count.sum()) + 1) * size
                fp = fingerprints(values, bounds)
                owner = np.repeat(np.arange(len(parts)), count)
                at = np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count)
                yield pa.record_batch(
                    [part.column(0).take(pa.array(owner)), pa.array(at.astype(np.int32)), pa.array(fp.view(np.int64)), part.column(1).take(pa.array(owner)), binary_column(values, bounds)],
                    names=["fp", "at", "wfp", "n", "content"],
                )

    return run


def judge(fp: np.ndarray, n: np.ndarray, contents: list[np.ndarray], size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Repeated windows of one shard as runs (fp, from, to) of window numbers."""
    length = np.array([len(x) for x in contents], np.int64)
    first = np.concatenate(([0], np.cumsum(length + 1)))[:-1]
    _, symbols = np.unique(np.concatenate(contents), return_inverse=True)
    text = np.zeros(int((length + 1).sum()), np.int64)
    owner = np.repeat(np.arange(len(contents)), length)
    text[np.arange(len(symbols)) + owner] = symbols.ravel() + 1
    weight = np.zeros(len(text), np.int64)
    weight[np.arange(len(symbols)) + owner] = n[owner]
    index = FmIndex(text, weight, int(length.max()))
    seg, end = np.arange(len(contents)), length.copy()
    out = []
    while len(seg):
        # The longest repeated run that ends here holds end - run .. end; the next open window ends before it.
        run = np.concatenate([index.matched(text, (first[seg] + end)[lo : lo + (1 << 17)], end[lo : lo + (1 << 17)]) for lo in range(0, len(seg), 1 << 17)])
        hit = run >= size
        out.append((seg[hit], (end - run)[hit], (end - size + 1)[hit]))
        end = np.where(hit, end - run + size - 1, end - 1)
        seg, end = seg[end >= size], end[end >= size]
    seg, begin, stop = (np.concatenate(x) for x in zip(*out, strict=True))
    return fp[seg], begin, stop


def _judge(size: int):
    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        # Rows with a count and rows with a content; a content can come from several tasks.
        fp, n, column = table["fp"].to_numpy(), table["n"].fill_null(0).to_numpy(), table["content"]
        has = np.flatnonzero(column.is_valid().to_numpy())
        own, one = np.unique(fp[has], return_index=True)
        at = np.searchsorted(own, fp)
        at[at == len(own)] = 0
        ok = own[at] == fp if len(own) else np.zeros(len(fp), bool)
        total = np.bincount(at[ok], weights=n[ok], minlength=len(own)).astype(np.int64)
        known = total > 0  # a content let in by chance has no count
        contents = [np.frombuffer(column[int(i)].as_buffer(), np.uint64) for i in has[one[known]]]
        if not contents:
            return pa.table({"fp": own[:0], "from": np.zeros(0, np.int32), "to": np.zeros(0, np.int32)})
        f, a, z = judge(own[known], total[known], contents, size)
        release()  # an index is much larger than what follows in this worker
        return pa.table({"fp": f, "from": a.astype(np.int32), "to": z.astype(np.int32)})

    return run


def _sharded(counts: DataFrame, contents: DataFrame, key: str, size: int) -> DataFrame:
    """Judge ``contents(key, fp, content)`` with ``counts(key, fp, n)`` in shards by ``key``."""
    words = contents.agg(F.coalesce(F.sum(F.octet_length("content")), F.lit(0))).first()[0] // 8
    parts = int(contents.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    shards = max(words // SHARD_WORDS, min(parts, words // (SHARD_WORDS // 16))) + 1
    shard = F.pmod(F.xxhash64(key), F.lit(int(shards))).alias("shard")
    rows = contents.select(shard, "fp", F.lit(None).cast("long").alias("n"), "content")
    rows = rows.union(counts.select(shard, "fp", "n", F.lit(None).cast("binary")))
    return rows.groupBy("shard").applyInArrow(_judge(size), "fp long, `from` int, `to` int")


def repeated_intervals(place: Placed, text_col: str, size: int) -> DataFrame:
    """``block, at, first, last``: words of each row that repeated windows cover."""
    texts = place.select(F.col(text_col).alias("text"))
    counts = texts.select("text").mapInArrow(lean(_count_segments(size)), "anchor long, fp long, n long")
    counts = stash(counts.groupBy("anchor", "fp").agg(F.sum("n").alias("n")), "counts")
    anchors = counts.groupBy("anchor").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("kinds")).where("total > 1")
    anchors = stash(anchors, "anchors")
    some = stash(counts.join(anchors.select("anchor"), "anchor", "left_semi"), "repeated")
    discard(counts)
    shared = place.docs.sparkSession.sparkContext.broadcast(_filter_of(anchors))
    rows = stash(texts.mapInArrow(lean(_emit_segments(size, shared)), _SEGMENT_DDL), "segments")
    places = rows.where("content is null").select("fp", "block", "at", "start")
    contents = rows.where("content is not null").select("anchor", "fp", "content")
    hot = stash(anchors.where(F.col("kinds") > HOT).select("anchor"), "hot")
    some_hot = not hot.isEmpty()
    usual = [x.join(hot, "anchor", "left_anti") if some_hot else x for x in (some, contents)]
    found = _sharded(*usual, "anchor", size)
    old = [anchors, some, rows, hot]
    if some_hot:
        n = some.join(hot, "anchor", "left_semi").select("fp", "n")
        cut = contents.join(hot, "anchor", "left_semi").dropDuplicates(["fp"]).join(n, "fp").select("fp", "n", "content")
        cut = stash(cut.mapInArrow(lean(_cut(size)), "fp long, at int, wfp long, n long, content binary"), "cut")
        merged = cut.groupBy(F.col("wfp").alias("fp")).agg(F.sum("n").alias("n"), F.first("content").alias("content"))
        merged = stash(merged, "merged")
        dup = _sharded(merged.select("fp", "n"), merged.select("fp", "content"), "fp", size).select(F.col("fp").alias("wfp")).distinct()
        found = found.union(cut.join(dup, "wfp", "left_semi").select("fp", F.col("at").alias("from"), (F.col("at") + 1).alias("to")).distinct())
        old += [cut, merged]
    found = places.join(found, "fp").select("block", "at", (F.col("start") + F.col("from")).alias("first"), (F.col("start") + F.col("to") + (size - 2)).alias("last"))
    out = stash(found, "found")
    discard(*old)
    return out


def _strip(spans: BlockReader, with_row: bool, text_at: int):
    """Digests of the kept words of ``text``, or the structs ``row`` with the text at a position replaced where words go."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = found = None
        for block, b in by_block(batches):
            if block != last:
                last, found = block, spans(block)
                if found is not None:
                    at, first, end = (found[c].to_numpy() for c in ("at", "first", "last"))
            place = np.full(ROWS, -1)
            place[b.column("at").to_numpy()] = np.arange(len(b))
            for w in word_blocks(b.column("row").field(text_at) if with_row else b.column("text"), PLAIN, PIECE):
                rows, cover = w.hi - w.lo, np.zeros(len(w.start) + 1, np.int32)
                if found is not None:
                    row = place[at]
                    own = np.flatnonzero((row >= w.lo) & (row < w.hi))
                    np.add.at(cover, w.first[row[own] - w.lo] + first[own], 1)
                    np.add.at(cover, w.first[row[own] - w.lo] + end[own] + 1, -1)
                left = np.flatnonzero(np.cumsum(cover)[:-1] == 0)
                n_words, kept = np.diff(w.first), np.bincount(w.row[left], minlength=rows)
                text, bounds = _joined(w, left, kept)
                if with_row:
                    row = b.column("row").slice(w.lo, rows)
                    cut = np.flatnonzero(kept < n_words)
                    if len(cut):
                        old = row.field(text_at)
                        new = pa.array([text[bounds[i] : max(bounds[i], bounds[i + 1] - 1)] for i in cut.tolist()], pa.binary()).cast(old.type)
                        mask = np.zeros(rows, bool)
                        mask[cut] = True
                        parts = [row.field(i) for i in range(row.type.num_fields)]
                        parts[text_at] = pc.replace_with_mask(old, pa.array(mask), new)
                        row = pa.StructArray.from_arrays(parts, fields=list(row.type))
                    yield pa.record_batch([row], names=["row"])
                else:
                    digest = [hashlib.sha256(text[x : max(x, y - 1)]).hexdigest() for x, y in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)]
                    yield pa.record_batch([b.column("doc_id").slice(w.lo, rows), pa.array(n_words), pa.array(n_words - kept), pa.array(digest, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return run


def _joined(w: Words, left: np.ndarray, kept: np.ndarray) -> tuple[memoryview, np.ndarray]:
    """The picked words, each with a space behind it, and the rows' bounds."""
    size = (w.end - w.start)[left]
    to = np.cumsum(size + 1) - (size + 1)
    inner = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
    out = np.full(int((size + 1).sum()), 32, np.uint8)
    out[np.repeat(to, size) + inner] = w.data[np.repeat(w.start[left], size) + inner]
    out[out == ZERO] = 0
    return memoryview(out), np.concatenate((to, [len(out)]))[np.concatenate(([0], np.cumsum(kept)))]


def dedup_report(docs: DataFrame, size: int = 35, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: ``doc_id, n_words, n_removed, kept_sha256``."""
    place = Placed(docs)
    spans = _spans(place, text_col, size)
    kind = dict(docs.dtypes)[id_col]
    rows = place.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(_strip(spans, False, 0), f"doc_id {kind}, n_words long, n_removed long, kept_sha256 string")


def _spans(place: Placed, text_col: str, size: int) -> BlockReader:
    found = repeated_intervals(place, text_col, size)
    table = BlockTable(found, place.docs, "spans")
    discard(found)
    return table.reader()


def strip_repeats(docs: DataFrame, size: int = 50, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` with repeated passages cut out of the text; other texts stay as they are."""
    place = Placed(docs)
    spans = _spans(place, text_col, size)
    columns = place.docs.columns
    rows = place.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("row"))  # with the text, which goes to a worker once
    return rows.mapInArrow(lean(_strip(spans, True, columns.index(text_col))), rows.select("row").schema).select("row.*")
