"""Token ids in Arrow stream files with batches of fixed-size lists.

Each file holds equal-length sequences: ``tokens`` and ``mask`` are fixed-size
lists, so row i of a batch lies at i * length in one buffer and is read
without a copy.  A second stream file beside it lists the documents.  Files
follow each other in ascending document id; a file's tokens run through its
sequences, and only its last sequence is padded (mask false).

Documents are dealt to files by fixed bounds of the id (one shuffle of the
texts), tokenised and written where they are; a file's name holds the task
attempt, and only files named by a finished task's manifest row count, so a
lost executor leaves at most an unused file.

Words are encoded by the tokenizer library once for each cache of a worker;
white space separates words in this vocabulary, so a text's ids are those of
its words, gathered by position.  Words are told apart by 64-bit hashes.  Defined results: null and empty texts hold the end id only; a null id
sorts first; rows with one id follow each other by hash and text; an empty
table gives no files and no rows.
"""

from __future__ import annotations

import json
import os
import re
import zlib
from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
import pyarrow.fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, functions as F

from ..storage import file_system, new_path, stash
from .ranges import range_bounds, range_count, range_id
from .words import FOLDED, PLAIN, Words, word_blocks

#: Entries of a worker's word cache (about 40 bytes each); a full cache starts anew.
CACHE = 2_000_000
#: ASCII marks that end a word; the apostrophe and the brackets of special tokens are left out.
_MARKS = b"!\"#$%&()*+,-./:;=?@[\\]^_`{}~"


class WordEncoder:
    """Packed ids of texts, word by word, with the tokenizer library for unknown words."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        self.kind = np.dtype("<u2") if self.library.get_vocab_size() <= 1 << 16 else np.dtype("<u4")
        self._clear()
        self.plain = re.compile("[A-Za-z\xc0-\xd6\xd8-\xf6\xf8-\xff]+").fullmatch
        suffix = json.loads(self.library.to_str())["model"]["end_of_word_suffix"]
        self.ends = np.zeros(self.library.get_vocab_size(), bool)
        self.ends[[i for t, i in self.library.get_vocab().items() if t.endswith(suffix)]] = True

    def _library_ids(self, words: list[bytes]) -> dict[bytes, bytes]:
        """Packed ids from the library; words of plain letters go many to a call.

        Such a word is one pre-token and so has one token that ends a word.
        """
        known, plain, other = {}, [], []
        for w in words:
            (plain if w.isalpha() or self.plain(w.decode()) else other).append(w)
        for lo in range(0, len(plain), 2000):
            own = plain[lo : lo + 2000]
            ids = np.array(self.library.encode_batch_fast([b" ".join(own).decode()], add_special_tokens=False)[0].ids, self.kind)
            stop = ((np.flatnonzero(self.ends[ids]) + 1) * self.kind.itemsize).tolist()
            raw = ids.tobytes()
            known.update(zip(own, [raw[a:z] for a, z in zip([0, *stop[:-1]], stop, strict=True)], strict=True))
        for w, e in zip(other, self.library.encode_batch_fast([w.decode() for w in other], add_special_tokens=False), strict=True):
            known[w] = np.array(e.ids, self.kind).tobytes()
        return known

    def learn(self, words: list[bytes]) -> list[bytes]:
        """Packed ids of distinct words."""
        # "word," is "word" and ",": marks after a letter or digit are a pre-token of their own.
        whole, ended = set(), {}
        for w in words:
            base = w.rstrip(_MARKS)
            if base and base != w and base[-1:].isalnum():
                ended[w] = base
                whole.add(w[len(base) :])
                whole.add(base)
            else:
                whole.add(w)
        known = self._library_ids(list(whole))
        return [known[ended[w]] + known[w[len(ended[w]) :]] if w in ended else known[w] for w in words]

    def _clear(self) -> None:
        """No word is known.  Known ones are kept by ascending hash, with places in ``ids``."""
        self.hash, self.first, self.size = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.ids, self.used = np.zeros(1 << 16, self.kind), 0

    def _keep(self, hashes: np.ndarray, ids: list[bytes]) -> None:
        """Store the ids of words that were not known."""
        flat = np.frombuffer(b"".join(ids), self.kind)
        while len(self.ids) < self.used + len(flat):
            self.ids = np.concatenate((self.ids, np.zeros_like(self.ids)))
        self.ids[self.used : self.used + len(flat)] = flat
        size = np.fromiter(map(len, ids), np.int64, len(ids)) // self.kind.itemsize
        at = np.searchsorted(self.hash, hashes)
        self.hash, self.size = np.insert(self.hash, at, hashes), np.insert(self.size, at, size)
        self.first = np.insert(self.first, at, self.used + np.cumsum(size) - size)
        self.used += len(flat)

    def _blocks(self, texts: pa.Array) -> Iterator[Words]:
        """Words in lower case; as they are where special tokens, matched before lower-casing, may occur."""
        for w in word_blocks(texts, FOLDED):
            if b"<|" in w.data.tobytes():
                (w,) = (replace(x, lo=w.lo, hi=w.hi) for x in word_blocks(texts.slice(w.lo, w.hi - w.lo), PLAIN, 1 << 62))
            yield w

    def encode(self, texts: pa.Array, end_id: int) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        """Blocks of rows ``lo`` to ``hi``: all their ids, each row closed by ``end_id``, and ids per row.

        Words unknown so far are encoded once; ids are then gathered by position.
        """
        for w in self._blocks(texts):
            if len(self.hash) > CACHE or self.used > 8 * CACHE:
                self._clear()
            rows = w.hi - w.lo
            types, one, word = np.unique(w.hashes(), return_index=True, return_inverse=True)
            at = np.searchsorted(self.hash, types)
            new = np.flatnonzero(self.hash[np.minimum(at, len(self.hash) - 1)] != types) if len(self.hash) else np.arange(len(types))
            if len(new):
                raw, own = w.raw(), one[new]
                self._keep(types[new], self.learn([raw[a:z] for a, z in zip(w.start[own].tolist(), w.end[own].tolist(), strict=True)]))
                at = np.searchsorted(self.hash, types)
            n = self.size[at][word]
            at = np.repeat(self.first[at][word] - (np.cumsum(n) - n), n)
            row = np.repeat(w.row, n)
            place = np.arange(len(at))
            out = np.full(len(at) + rows, end_id, self.kind)
            out[place + row] = self.ids[at + place]
            yield w.lo, w.hi, out, np.bincount(row, minlength=rows) + 1


_encoders: dict[str, WordEncoder] = {}


def word_encoder(path: str) -> WordEncoder:
    if path not in _encoders:
        _encoders[path] = WordEncoder(path)
    return _encoders[path]


class SequenceWriter:
    """Both stream files of one part."""

    def __init__(self, base: str, length: int, kind: np.dtype, rows: int = 64):
        self.length, self.kind, self.rows = length, kind, rows
        self.fs, path = file_system(base)
        self.fs.create_dir(os.path.dirname(path), recursive=True)
        value = pa.from_numpy_dtype(kind)
        self.schema = pa.schema([("tokens", pa.list_(value, length)), ("mask", pa.list_(pa.bool_(), length))])
        self.doc_schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64())])
        self.sinks = [self.fs.open_output_stream(path + s) for s in (".tokens.arrows", ".docs.arrows")]
        self.out, self.docs = (pa.ipc.new_stream(s, x) for s, x in zip(self.sinks, (self.schema, self.doc_schema), strict=True))
        self.rest, self.n_tokens, self.n_docs = np.zeros(0, kind), 0, 0

    def add(self, ids: pa.Array, tokens: np.ndarray, n: np.ndarray) -> None:
        start = self.n_tokens + np.concatenate(([0], np.cumsum(n)))[:-1]
        self.docs.write_batch(pa.record_batch([ids, pa.array(start), pa.array(n)], schema=self.doc_schema))
        self.n_tokens += int(n.sum())
        self.n_docs += len(n)
        flat = np.concatenate((self.rest, tokens))
        full = len(flat) // self.length
        for lo in range(0, full, self.rows):
            self._write(flat[lo * self.length : min(full, lo + self.rows) * self.length], None)
        self.rest = flat[full * self.length :].copy()

    def _write(self, flat: np.ndarray, valid: int | None) -> None:
        mask = np.ones(len(flat), bool)
        if valid is not None:
            mask[valid:] = False
        lists = [pa.FixedSizeListArray.from_arrays(pa.array(x), self.length) for x in (flat, mask)]
        self.out.write_batch(pa.record_batch(lists, schema=self.schema))

    def close(self) -> None:
        if len(self.rest):
            flat = np.zeros(self.length, self.kind)
            flat[: len(self.rest)] = self.rest
            self._write(flat, len(self.rest))
        for x in (self.out, self.docs, *self.sinks):
            x.close()


def _write(path: str, target: str, length: int, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer = None
        for b in batches:
            if not len(b):
                continue
            encoder = word_encoder(path)
            if writer is None:
                part = b.column(0)[0].as_py()
                name = f"{target}/part-{part:06d}-{TaskContext.get().taskAttemptId()}"
                writer = SequenceWriter(name, length, encoder.kind)
            for lo, hi, tokens, n in encoder.encode(b.column(2), end_id):
                writer.add(b.column(1).slice(lo, hi - lo), tokens, n)
        if writer is not None:
            writer.close()
            yield pa.record_batch([pa.array([part], pa.int32()), pa.array([name]), pa.array([writer.n_tokens]), pa.array([writer.n_docs])], names=["part", "file", "n_tokens", "n_docs"])

    return run


def write_token_files(docs: DataFrame, path: str, target: str | None = None, length: int = 2048, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Write all documents; returns the manifest ``part, file, n_tokens, n_docs, start``."""
    spark = docs.sparkSession
    target = target or new_path(spark, "tokens")
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    bounds = range_bounds(rows, "doc_id", range_count(docs))
    dealt = rows.select(range_id(F.col("doc_id"), bounds).alias("part"), "doc_id", "text").repartitionById(len(bounds) + 1, F.col("part"))
    manifest = dealt.sortWithinPartitions("doc_id", F.xxhash64("text"), "text").mapInArrow(_write(path, target, length, end_id), "part int, file string, n_tokens long, n_docs long")
    # A row for each file, so one for each ``RANGE_BYTES`` of input.
    done = stash(manifest, "manifest").orderBy("part").toPandas()
    done["start"] = done["n_tokens"].cumsum() - done["n_tokens"]
    return spark.createDataFrame(done, "part int, file string, n_tokens long, n_docs long, start long")


class TokenFile:
    """Random access to one part; rows are views of the mapped file where it is local."""

    def __init__(self, name: str):
        fs, path = file_system(name)
        local = isinstance(fs, pa.fs.LocalFileSystem)
        self._source = pa.memory_map(path + ".tokens.arrows") if local else fs.open_input_file(path + ".tokens.arrows")
        self.batches = list(pa.ipc.open_stream(self._source))
        self._first = np.cumsum([0, *(len(b) for b in self.batches)])

    def __len__(self) -> int:
        return int(self._first[-1])

    def __getitem__(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        k = int(np.searchsorted(self._first, i, "right")) - 1
        batch, row = self.batches[k], i - int(self._first[k])
        tokens, mask = batch.column(0), batch.column(1)
        size = tokens.type.list_size
        return tokens.flatten().to_numpy()[row * size : (row + 1) * size], mask.flatten()[row * size : (row + 1) * size].to_numpy(zero_copy_only=False)


def read_documents(name: str) -> Iterator[tuple[pa.RecordBatch, list[np.ndarray]]]:
    """The documents of one part, in order: rows (doc_id, start, n_tokens) and their ids."""
    fs, path = file_system(name)
    with fs.open_input_stream(path + ".tokens.arrows") as a, fs.open_input_stream(path + ".docs.arrows") as d:
        sequences = iter(pa.ipc.open_stream(a))
        have = None
        for docs in pa.ipc.open_stream(d):
            n = docs.column(2).to_numpy()
            pieces, got = ([have], len(have)) if have is not None else ([], 0)
            while got < n.sum():
                b = next(sequences)
                flat = b.column(0).flatten().to_numpy()
                mask = b.column(1).flatten()
                if mask.true_count != len(flat):
                    flat = flat[mask.to_numpy(zero_copy_only=False)]
                pieces.append(flat)
                got += len(flat)
            flat = np.concatenate(pieces)
            cut = np.cumsum(n)
            yield docs, np.split(flat[: cut[-1]], cut[:-1])
            have = flat[cut[-1] :]


def _digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for name, base in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            for docs, ids in read_documents(name):
                start = pa.array(docs.column(1).to_numpy() + base)
                crc = pa.array([zlib.crc32(x.astype("<u4").tobytes()) for x in ids], pa.int64())
                yield pa.record_batch([docs.column(0), start, docs.column(2), crc], names=["doc_id", "start", "n_tokens", "ids_crc32"])


def token_report(docs: DataFrame, path: str, target: str | None = None, length: int = 2048, end_id: int = 1) -> DataFrame:
    """Write the files, read them back: ``doc_id, start, n_tokens, ids_crc32``."""
    manifest = write_token_files(docs, path, target, length, end_id)
    files = manifest.select("file", "start", "part")
    # A file to a task.
    files = files.repartitionById(max(1, manifest.count()), F.col("part")).select("file", "start")
    return files.mapInArrow(_digest, "doc_id long, start long, n_tokens long, ids_crc32 long")
