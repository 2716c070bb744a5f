"""Byte-level BPE as a bounded-lookahead transducer, and an incremental decoder.

Encoding.  The text is cut at special tokens and by the pre-token pattern; the
pieces are independent.  Bytes that follow can change earlier tokens only
through a chain of merges of rising rank, each of which takes the left part or
the result of the one before as its right part.  The longest such chain of the
merge list, in bytes, is its sufficient *lookahead*: tokens that end that far
before the end of the bytes seen are stable, whatever follows.  The transducer
merges a window of a few lookaheads, emits its stable tokens, and goes on from
the last stable bound, so its state is a window and not the piece.

Decoding feeds token bytes to a UTF-8 state machine that holds back at most an
unfinished character; ill-formed bytes become U+FFFD.

Defined results: a null or empty text has no tokens and decodes to an empty
text; rows are independent, so repeated rows and any order are fine.
"""

from __future__ import annotations

import codecs
import hashlib
import heapq
import json
import struct
from collections.abc import Iterable, Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, functions as F

#: Entries of each cache of a worker; full caches start anew.
CACHE = 300_000
#: Bytes of a piece that is kept in a cache, and ids that the decoder takes at once.
KEPT, TAKEN = 256, 4096
# Fixed value: the pre-token pattern of the byte-level vocabulary.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def byte_letters() -> dict[str, int]:
    """The printable stand-in of each byte in vocabulary files."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class ByteBpe:
    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters = byte_letters()
        self.vocab = {bytes(letters[c] for c in t): i for t, i in spec["model"]["vocab"].items() if all(c in letters for c in t)}
        size = max([*spec["model"]["vocab"].values(), *(t["id"] for t in spec["added_tokens"])]) + 1
        self.bytes_of = [b""] * size
        for t, i in self.vocab.items():
            self.bytes_of[i] = t
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        for text, i in self.special.items():
            self.bytes_of[i] = bytes(letters[c] for c in text) if all(c in letters for c in text) else text.encode()
        self.unit = [self.vocab[bytes([b])] for b in range(256)]
        self.merge: dict[int, tuple[int, int]] = {}
        for rank, pair in enumerate(spec["model"]["merges"]):
            a, b = (self.vocab[bytes(letters[c] for c in x)] for x in (pair if isinstance(pair, list) else pair.split(" ")))
            new = self.vocab[self.bytes_of[a] + self.bytes_of[b]]
            self.merge.setdefault(a << 32 | b, (rank, new))
        # For short windows: rules by number, so that the first that applies is the least of a list.
        self.made = [new for _, new in self._rules()]
        self.rule = {(a << 32 | b): k for k, ((a, b), _) in enumerate(self._rules())}
        self.none = len(self.made)
        self.first = [self.rule.get(a << 32 | b, self.none) for a in self.unit for b in self.unit]
        self.horizon = max(map(len, self.vocab))
        self.lookahead = self._lookahead()
        self.window = 3 * (self.lookahead + self.horizon)
        self.pattern = regex.compile(PATTERN)
        self.doubled = regex.compile(r"\s\s")
        self.cut = regex.compile("|".join(map(regex.escape, sorted(self.special, key=len, reverse=True)))) if self.special else None
        self.pieces: dict[str, bytes] = {}
        self.spaced: dict[str, bytes] = {}

    def _lookahead(self) -> int:
        """Bytes after a token that settle it: the longest chain of merges that reaches to the left."""
        made, out = set(self.unit), 1
        reach: dict[int, int] = {}  # from the start of a token, how far the chains that change it extend
        for (a, b), new in self._rules():
            if a not in made or b not in made or new in made:
                raise ValueError("each merge must join tokens that earlier merges made, into a new one")
            made.add(new)
            far = len(self.bytes_of[a]) + max(len(self.bytes_of[b]), reach.get(b, 0))
            for t in (a, new):
                reach[t] = max(reach.get(t, 0), far)
            out = max(out, far)
        return out

    def _rules(self) -> Iterator[tuple[tuple[int, int], int]]:
        for key, (_, new) in sorted(self.merge.items(), key=lambda x: x[1][0]):
            yield (key >> 32, key & 0xFFFFFFFF), new

    def merged(self, piece: bytes) -> list[int]:
        """Tokens by the merge list: the first rule that applies, leftmost, again and again."""
        ids = list(map(self.unit.__getitem__, piece))
        if len(ids) > 48:
            return self._merged_long(ids)
        rule, none, made, first = self.rule.get, self.none, self.made, self.first
        pairs = [first[a << 8 | b] for a, b in zip(piece, piece[1:])]
        while pairs and (best := min(pairs)) != none:
            at = pairs.index(best)
            ids[at] = new = made[best]
            del ids[at + 1], pairs[at]
            if at < len(pairs):
                pairs[at] = rule(new << 32 | ids[at + 1], none)
            if at:
                pairs[at - 1] = rule(ids[at - 1] << 32 | new, none)
        return ids

    def _merged_long(self, ids: list[int]) -> list[int]:
        """The same with a heap of open merges and links between the tokens left."""
        merge, n = self.merge, len(ids)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        heap = [(m[0], k, m[1], ids[k], ids[k + 1]) for k in range(n - 1) if (m := merge.get(ids[k] << 32 | ids[k + 1]))]
        heapq.heapify(heap)
        while heap:
            _, k, new, a, b = heapq.heappop(heap)
            j = after[k]
            if ids[k] != a or j >= n or ids[j] != b:
                continue  # one of the two was merged meanwhile
            ids[k], ids[j] = new, -1
            j = after[k] = after[j]
            if j < n:
                before[j] = k
                if m := merge.get(new << 32 | ids[j]):
                    heapq.heappush(heap, (m[0], k, m[1], new, ids[j]))
            if (i := before[k]) >= 0 and (m := merge.get(ids[i] << 32 | new)):
                heapq.heappush(heap, (m[0], i, m[1], ids[i], new))
        return [t for t in ids if t >= 0]

    def stream(self, chunks: Iterable[bytes]) -> Iterator[int]:
        """Tokens of one piece whose bytes come in chunks, emitted once they are stable."""
        for some in self.bursts(chunks):
            yield from some

    def bursts(self, chunks: Iterable[bytes]) -> Iterator[list[int]]:
        """The tokens that become stable at once."""
        window, tail = self.window, b""
        for chunk in chunks:
            for lo in range(0, len(chunk), window):
                tail += chunk[lo : lo + window]
                if len(tail) < window:
                    continue
                stable, end, some = len(tail) - self.lookahead, 0, []
                for t in self.merged(tail):
                    if end + len(self.bytes_of[t]) > stable:
                        break
                    end += len(self.bytes_of[t])
                    some.append(t)
                yield some
                tail = tail[end:]
        yield self.merged(tail)

    def _packed(self, text: str) -> bytes:
        ids = []
        for some in self.bursts((text.encode(),)):
            ids += some
        return struct.pack(f"<{len(ids)}I", *ids)

    def piece(self, text: str) -> bytes:
        """Token ids of one piece as little-endian 32-bit integers."""
        known = self.pieces.get(text)
        if known is None:
            known = self._packed(text)
            if len(text) <= KEPT:
                if len(self.pieces) >= CACHE:
                    self.pieces.clear()
                self.pieces[text] = known
        return known

    def _spaced(self, word: str) -> bytes:
        """Ids of a word and the single space before it."""
        parts = self.pattern.findall(" " + word)
        # A word of one piece is kept once, as a word.
        ids = self._packed(parts[0]) if len(parts) == 1 else b"".join(map(self.piece, parts))
        if len(word) <= KEPT:
            if len(self.spaced) >= CACHE:
                self.spaced.clear()
            self.spaced[word] = ids
        return ids

    def plain(self, text: str) -> bytes:
        """Ids of a text that holds no special token."""
        if self.doubled.search(text):
            return b"".join(self.piece(m[0]) for m in self.pattern.finditer(text))
        # No two white-space characters in a row: each space belongs to the word after it.
        first, *words = text.split(" ")
        get, make = self.spaced.get, self._spaced
        head = b"".join(map(self.piece, self.pattern.findall(first)))
        return head + b"".join([get(w) or make(w) for w in words])

    def encode(self, text: str) -> bytes:
        if self.cut is None or not self.cut.search(text):
            return self.plain(text)
        out, at = [], 0
        for m in self.cut.finditer(text):
            out += [self.plain(text[at : m.start()]), np.array([self.special[m[0]]], "<u4").tobytes()]
            at = m.end()
        return b"".join([*out, self.plain(text[at:])])

    def decode_stream(self, ids: Iterable[int], taken: int = 1) -> Iterator[str]:
        """Text as the tokens come, ``taken`` at a time; an unfinished character waits for its bytes."""
        machine = codecs.getincrementaldecoder("utf-8")("replace")
        ids = iter(ids)
        while part := list(islice(ids, taken)):
            yield machine.decode(b"".join(map(self.bytes_of.__getitem__, part)))
        yield machine.decode(b"", True)

    def decode(self, ids: bytes) -> bytes:
        """The decoded text of packed ids, as UTF-8."""
        return "".join(self.decode_stream(np.frombuffer(ids, "<u4").tolist(), TAKEN)).encode()


_loaded: dict[str, ByteBpe] = {}


def tokenizer(path: str) -> ByteBpe:
    if path not in _loaded:
        _loaded[path] = ByteBpe(path)
    return _loaded[path]


def _round_trip(path: str, full: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = tokenizer(path)
        for b in batches:
            for lo in range(0, len(b), 512):
                part = b.slice(lo, 512)
                ids = [t.encode(x or "") for x in part.column(1).to_pylist()]
                text = [t.decode(x) for x in ids]
                n = pa.array([len(x) // 4 for x in ids], pa.int64())
                if full:
                    flat = pa.array(np.frombuffer(b"".join(ids), "<u4").astype(np.int32))
                    bounds = pa.array(np.concatenate(([0], np.cumsum([len(x) // 4 for x in ids]))).astype(np.int32))
                    yield pa.record_batch([part.column(0), pa.ListArray.from_arrays(bounds, flat), pa.array(text, pa.binary()).cast(pa.string())], names=["key", "token_ids", "decoded"])
                else:
                    sha = [pa.array([hashlib.sha256(x).hexdigest() for x in col]) for col in (ids, text)]
                    yield pa.record_batch([part.column(0), n, *sha], names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return run


def bpe_digests(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: ``doc_id, n_tokens, ids_sha256, decoded_sha256``."""
    kind = dict(docs.dtypes)[id_col]
    return docs.select(id_col, text_col).mapInArrow(_round_trip(path, False), f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")


def encode_documents(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``key (the id), token_ids, decoded`` per document."""
    kind = dict(docs.dtypes)[id_col]
    return docs.select(F.col(id_col), F.col(text_col)).mapInArrow(_round_trip(path, True), f"key {kind}, token_ids array<int>, decoded string")
