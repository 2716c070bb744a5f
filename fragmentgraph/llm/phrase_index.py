"""Benchmark decontamination over a positional inverted index.

``build_index`` stores, for each block of whole documents, a term dictionary
(sorted 64-bit term hashes), the length of each posting list, and all posting
lists as variable-length position gaps.  Positions run through the block with
one free place after each document, so a phrase can never cross documents.
A block is a row of the stored table: it is searched where it is read, and
neither postings nor texts are shuffled.

``search`` sends the phrases to every block.  A phrase needs all its terms in
the dictionary; then the posting lists, each shifted by its term's offset, are
intersected from the rarest on.  ``proximity`` finds texts that hold all terms
of a query within a given number of words, in any order.

Phrases are broadcast in groups of bounded size; more groups mean more passes
over the index, never less results.

Defined results: null or word-less documents have no words and no hits; items
without words are ignored; an item shorter than a window is one window; items
without id mark words as hit but are not listed; repeated rows are judged one
by one.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..storage import stash
from .blocks import Placed, without
from .memory import lean
from .words import ALNUM, word_blocks

#: Phrases are broadcast in groups of at most this many bytes of item text.
GROUP_BYTES = 16 << 20
_INDEX_DDL = "doc_ids array<string>, n_words array<int>, terms binary, sizes binary, postings binary"


def pack_gaps(values: np.ndarray) -> np.ndarray:
    """Unsigned integers below 2**42 as bytes of 7 bits, low first; the last byte of each is below 128."""
    width = 1 + sum((values >= (1 << (7 * k))).astype(np.int64) for k in range(1, 6))
    end = np.cumsum(width)
    out = np.zeros(int(end[-1]) if len(end) else 0, np.uint8)
    for k in range(6):
        has = width > k
        if not has.any():
            break
        part = (values[has] >> (7 * k)) & 127
        out[(end - width)[has] + k] = part | np.where(width[has] > k + 1, 128, 0)
    return out


def unpack_gaps(data: np.ndarray) -> np.ndarray:
    stop = np.flatnonzero(data < 128)
    if not len(stop):
        return np.zeros(0, np.int64)
    start = np.concatenate(([0], stop[:-1] + 1))
    shift = np.arange(len(data)) - np.repeat(start, stop - start + 1)
    return np.add.reduceat((data & 127).astype(np.int64) << (7 * shift), start)


def _index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for w in word_blocks(b.column(1), ALNUM):
            h = w.hashes()
            place = np.arange(len(h)) + w.row
            order = np.argsort(h, kind="stable")
            h, place = h[order], place[order]
            head = np.ones(len(h), bool)
            head[1:] = h[1:] != h[:-1]
            first = np.flatnonzero(head)
            gap = place.copy()
            gap[1:] = np.where(head[1:], place[1:], place[1:] - place[:-1])
            sizes = pack_gaps(np.diff(np.append(first, len(h))))
            yield pa.record_batch(
                [
                    pa.array([b.column(0).slice(w.lo, w.hi - w.lo).to_pylist()], pa.list_(pa.string())),
                    pa.array([np.diff(w.first).astype(np.int32)], pa.list_(pa.int32())),
                    pa.array([h[first].tobytes()], pa.binary()),
                    pa.array([sizes.tobytes()], pa.binary()),
                    pa.array([pack_gaps(gap).tobytes()], pa.binary()),
                ],
                names=["doc_ids", "n_words", "terms", "sizes", "postings"],
            )


def build_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The stored index of ``docs``; one row holds a block of documents."""
    return stash(docs.select(F.col(id_col).cast("string").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(lean(_index), _INDEX_DDL), "postings", "zstd")


class Block:
    """One stored block, opened for search."""

    def __init__(self, n_words: np.ndarray, terms: bytes, sizes: bytes, postings: bytes):
        self.first = np.concatenate(([0], np.cumsum(n_words + 1)))
        self.terms = np.frombuffer(terms, np.uint64)
        self.sizes = unpack_gaps(np.frombuffer(sizes, np.uint8))
        raw = np.frombuffer(postings, np.uint8)
        stop = np.flatnonzero(raw < 128) + 1
        last = np.cumsum(self.sizes)
        self.cut = np.concatenate(([0], stop[last - 1])) if len(last) else np.zeros(1, np.int64)
        self.raw, self.lists = raw, {}

    def find(self, terms: np.ndarray) -> np.ndarray:
        """Dictionary numbers of term hashes, -1 where absent."""
        if not len(self.terms):
            return np.full(terms.shape, -1)
        at = np.minimum(np.searchsorted(self.terms, terms), len(self.terms) - 1)
        return np.where(self.terms[at] == terms, at, -1)

    def places(self, term: int) -> np.ndarray:
        if term not in self.lists:
            self.lists[term] = np.cumsum(unpack_gaps(self.raw[self.cut[term] : self.cut[term + 1]]))
        return self.lists[term]

    def phrase(self, terms: np.ndarray) -> np.ndarray:
        """Start positions of consecutive ``terms`` (dictionary numbers)."""
        order = np.argsort(self.sizes[terms], kind="stable")
        at = self.places(int(terms[order[0]])) - order[0]
        for k in order[1:]:
            if not len(at):
                break
            other = self.places(int(terms[k]))
            j = np.minimum(np.searchsorted(other, at + k), len(other) - 1)
            at = at[other[j] == at + k]
        return at

    def within(self, terms: np.ndarray, width: int) -> np.ndarray:
        """Positions where a run of ``width`` words begins that holds all ``terms``."""
        terms = terms[np.argsort(self.sizes[terms], kind="stable")]
        rare = self.places(int(terms[0]))
        at = np.unique(np.concatenate([self.places(int(t)) for t in terms]))
        for t in terms:  # from the rarest on: the next place of each must be near
            other = rare if t == terms[0] else self.places(int(t))
            j = np.searchsorted(other, at)
            near = j < len(other)
            at, j = at[near], j[near]
            at = at[other[j] < at + width]
        doc = np.searchsorted(self.first, at, "right") - 1
        end = np.max([self.places(int(t))[np.searchsorted(self.places(int(t)), at)] for t in terms], axis=0) if len(at) else at
        return at[end < self.first[doc + 1] - 1]


def item_windows(items: pa.Table, size: int) -> tuple[np.ndarray, np.ndarray, list[list[str | None]]]:
    """Distinct windows as rows of term hashes, their lengths, and the items of each."""
    seen: dict[tuple, set] = {}
    for w in word_blocks(items["text"], ALNUM):
        h = w.hashes()
        ids = items["item_id"].slice(w.lo, w.hi - w.lo).to_pylist()
        for i, item in enumerate(ids):
            own = h[w.first[i] : w.first[i + 1]].tolist()
            for k in range(max(1, len(own) - size + 1) if own else 0):
                seen.setdefault(tuple(own[k : k + size]), set()).add(item)
    length = np.array([len(x) for x in seen], np.int64)
    terms = np.zeros((len(seen), size), np.uint64)
    for i, x in enumerate(seen):
        terms[i, : len(x)] = x
        terms[i, len(x) :] = x[0]
    return terms, length, [sorted(x, key=str) for x in seen.values()]


_HITS_DDL = "doc_id string, n_words long, spans array<struct<first:int,last:int>>, items array<string>"


def _search(phrases):
    spans_type = pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        terms, length, owners = phrases.value
        for b in batches:
            for r in range(len(b)):
                ids, n_words, *rest = (b.column(k)[r] for k in range(5))
                n_words = n_words.values.to_numpy()
                block = Block(n_words, *(x.as_buffer() for x in rest))
                found = block.find(terms)
                spans: dict[int, list] = {}
                items: dict[int, set] = {}
                for i in np.flatnonzero((found >= 0).all(1)):
                    at = block.phrase(found[i, : length[i]])
                    doc = np.searchsorted(block.first, at, "right") - 1
                    for d, p in zip(doc.tolist(), (at - block.first[doc]).tolist(), strict=True):
                        spans.setdefault(d, []).append({"first": p, "last": p + int(length[i]) - 1})
                        items.setdefault(d, set()).update(x for x in owners[i] if x is not None)
                n = len(n_words)
                yield pa.record_batch(
                    [ids.values, pa.array(n_words, pa.int64()), pa.array([spans.get(i, []) for i in range(n)], spans_type), pa.array([sorted(items.get(i, ())) for i in range(n)], pa.list_(pa.string()))],
                    names=["doc_id", "n_words", "spans", "items"],
                )

    return run


def search(index: DataFrame, items: DataFrame, size: int = 10, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """Per indexed document: ``doc_id, n_words, spans, items`` of exact phrase matches.

    With more than one group of items a document has a row for each group.
    """
    spark = index.sparkSession
    items = items.select(F.col(id_col).cast("string").alias("item_id"), F.col(text_col).alias("text"))
    total = items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    groups = int(total // GROUP_BYTES + 1)
    out = None
    for g in range(groups):
        part = items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(groups)) == g) if groups > 1 else items
        shared = spark.sparkContext.broadcast(item_windows(part.toArrow(), size))
        hits = index.mapInArrow(lean(_search(shared)), _HITS_DDL)
        out = hits if out is None else out.union(hits)
    return out


def proximity(index: DataFrame, queries: list[list[str]], width: int) -> DataFrame:
    """``doc_id, query, first``: documents with all words of a query within ``width`` words."""
    tables = [next(iter(word_blocks(pa.array([" ".join(q)]), ALNUM))).hashes() for q in queries]
    shared = index.sparkSession.sparkContext.broadcast(tables)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(len(b)):
                ids, n_words, *rest = (b.column(k)[r] for k in range(5))
                block = Block(n_words.values.to_numpy(), *(x.as_buffer() for x in rest))
                for q, terms in enumerate(shared.value):
                    found = np.unique(block.find(terms))
                    if not len(found) or (found < 0).any():
                        continue
                    at = block.within(found, width)
                    doc = np.searchsorted(block.first, at, "right") - 1
                    doc, one = np.unique(doc, return_index=True)
                    yield pa.record_batch([ids.values.take(pa.array(doc)), pa.array(np.full(len(doc), q, np.int32)), pa.array((at[one] - block.first[doc]).astype(np.int32))], names=["doc_id", "query", "first"])

    return index.mapInArrow(run, "doc_id string, query int, first int")


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        hit = []
        for spans in b.column("spans").to_pylist():
            n = end = 0
            for s in sorted((x["first"], x["last"] + 1) for x in spans):
                n += max(0, s[1] - max(end, s[0]))
                end = max(end, s[1])
            hit.append(n)
        items = b.column("items").to_pylist()
        yield pa.record_batch(
            [
                b.column("doc_id"), b.column("n_words"), pa.array(hit, pa.int64()), pa.array([len(x) for x in items], pa.int64()),
                pa.array([hashlib.sha256(",".join(sorted(x)).encode()).hexdigest() for x in items]), pa.array([x > 0 for x in hit]),
            ],
            names=["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"],
        )


def contamination(docs: DataFrame, items: DataFrame, size: int = 10, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: ``doc_id, n_words, n_hit, n_items, items_sha256, contaminated``."""
    # A row number inside the index keeps repeated ids apart only within one group of items;
    # with more groups the text is part of the key.
    kind = dict(docs.dtypes)[id_col]
    keyed = docs.select(F.concat_ws(":", F.xxhash64(text_col).cast("string"), F.coalesce(F.col(id_col).cast("string"), F.lit("\x00"))).alias("doc_id"), F.col(text_col).alias("text"))
    hits = search(build_index(keyed), items, size)
    groups = int(items.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0] // GROUP_BYTES + 1)
    if groups > 1:
        # Each group has each row once; equal rows have equal hits.
        copies = hits.groupBy("doc_id").agg(F.count(F.lit(1)).alias("k"), F.first("n_words").alias("n_words"), F.array_distinct(F.flatten(F.collect_set("spans"))).alias("spans"), F.array_distinct(F.flatten(F.collect_set("items"))).alias("items"))
        hits = copies.select("doc_id", "n_words", "spans", "items", F.explode(F.sequence(F.lit(1), (F.col("k") / groups).cast("int")))).drop("col")
    out = hits.mapInArrow(_digest, "doc_id string, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean")
    own = F.substring_index("doc_id", ":", -1) if kind in ("bigint", "int") else F.expr("substring(doc_id, instr(doc_id, ':') + 1)")
    return out.withColumn("doc_id", F.when(own != "\x00", own).cast(kind))


def drop_contaminated(docs: DataFrame, items: DataFrame, size: int = 10, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the rows that hold a window of any item; rows are told apart by place."""
    place = Placed(docs)
    rows = place.select(F.col(text_col).alias("text")).select(F.concat_ws(":", "block", "at").alias("key"), "text")
    bad = search(build_index(rows, "key"), items, size).where(F.size("spans") > 0)
    at = F.split("doc_id", ":")
    return without(place, bad.select(at[0].cast("long").alias("block"), at[1].cast("int").alias("at")), "contaminated")
