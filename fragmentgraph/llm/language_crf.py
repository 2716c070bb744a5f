"""Language of texts from a linear-chain conditional random field over words.

Words get scores from learned weights of byte n-grams with word-boundary marks
(so prefixes, suffixes and inner n-grams are distinct features) and of whole
words (a learned lexicon); neighbouring labels get learned transition scores.
Forward-backward gives each word's label distribution; a text's label is the
one with the largest mean, so code-switched texts are judged by all words.

Training sequences splice runs of words from texts of different languages, so
that transitions are learned from switches.  The field is fitted on a bounded
sample of labelled rows (``SAMPLE`` texts a language, those with the smallest
hash of id and text).  Prediction reads whole texts: long ones are cut into
segments whose transfer matrices are multiplied, which is exact.

Defined results: ``und`` with score 0 for null texts, texts without a letter,
and where nothing could be learned.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from ..storage import stash
from .words import ALNUM, Words, mix, word_blocks

#: Labelled texts of a language that the field is fitted on.
SAMPLE = 120
ORDERS, BUCKETS = (1, 2, 3, 4), 1 << 16
SEGMENT = 64


def held_out(id_col: str = "doc_id") -> Column:
    return F.crc32(F.col(id_col).cast("string")) % 4 == 2


class Types:
    """Distinct words of a block, with hashed features."""

    def __init__(self, words: Words):
        h = words.hashes()
        _, one, self.of_word = np.unique(h, return_index=True, return_inverse=True)
        start, end = words.start[one], words.end[one]
        size = end - start
        # Each type as bytes between boundary marks.
        first = np.concatenate(([0], np.cumsum(size + 2)))
        marked = np.full(int(first[-1]), 1, np.uint64)
        inner = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
        raw = words.data[np.repeat(start, size) + inner]
        marked[np.repeat(first[:-1] + 1, size) + inner] = raw
        self.n = len(one)
        own = np.repeat(np.arange(self.n), size + 2)
        left = first[1:][own] - np.arange(len(marked))  # symbols up to the end of the word
        ids, rows, key = [], [], np.zeros(len(marked), np.uint64)
        for n in range(1, max(ORDERS) + 1):
            key = key[: len(marked) - n + 1] * np.uint64(257) + marked[n - 1 :]
            at = np.flatnonzero(left[: len(key)] >= n)
            ids.append((mix(key[at] + np.uint64(n << 56)) % np.uint64(BUCKETS)).astype(np.int64) + (n - 1) * BUCKETS)
            rows.append(own[at])
        ids.append((h[one] % np.uint64(BUCKETS)).astype(np.int64) + len(ORDERS) * BUCKETS)
        rows.append(np.arange(self.n))
        rows, ids = np.concatenate(rows), np.concatenate(ids)
        order = np.argsort(rows, kind="stable")
        self.ids, self.first = ids[order], np.searchsorted(rows[order], np.arange(self.n + 1))
        self.scale = (1 / np.sqrt(np.maximum(1, np.diff(self.first)))).astype(np.float32)
        ascii_letter = np.zeros(self.n, np.int64)
        np.add.at(ascii_letter, np.repeat(np.arange(self.n), size), (raw >= 97) & (raw <= 122))
        self.letter = ascii_letter > 0
        for i in np.flatnonzero(~self.letter):
            text = words.data[start[i] : end[i]].tobytes()
            self.letter[i] = not text.isascii() and any(c.isalpha() for c in text.decode("utf-8", "replace"))

    def scores(self, weights: np.ndarray) -> np.ndarray:
        if not self.n:
            return np.zeros((0, weights.shape[1]), np.float32)
        return np.add.reduceat(weights[self.ids], self.first[:-1], axis=0) * self.scale[:, None]


def forward_backward(scores: np.ndarray, lengths: np.ndarray, transition: np.ndarray, pairs_at: np.ndarray | None = None):
    """Label distributions of all words of sequences of the given lengths.

    With ``pairs_at`` (words that have one before them) also the expected
    number of each transition into those words.
    """
    k = scores.shape[1]
    psi = np.exp(scores - scores.max(1, keepdims=True)).astype(np.float64)
    step = np.exp(transition - transition.max()).astype(np.float64)
    # Sequences as chains of segments of at most SEGMENT words.
    count = -(-lengths // SEGMENT)
    seq = np.repeat(np.arange(len(lengths)), count)
    rank = np.arange(len(seq)) - np.repeat(np.cumsum(count) - count, count)
    base = np.concatenate(([0], np.cumsum(lengths)))[:-1]
    begin = base[seq] + rank * SEGMENT
    size = np.minimum(SEGMENT, lengths[seq] - rank * SEGMENT)
    order = np.argsort(-size, kind="stable")
    live = [int(np.searchsorted(-size[order], -t, "left")) for t in range(SEGMENT)]  # segments longer than t
    where = begin[order]
    moved = np.tile(np.eye(k), (len(seq), 1, 1))
    for t in range(SEGMENT):
        m = live[t]
        if not m:
            break
        x = (moved[:m] @ step) * psi[where[:m] + t][:, None, :]
        moved[:m] = x / x.sum((1, 2), keepdims=True)
    place = np.empty(len(seq), np.int64)
    place[order] = np.arange(len(seq))
    into, back = np.full((len(seq), k), 1 / k), np.full((len(seq), k), 1 / k)
    top = int(count.max(initial=0))
    for r in range(1, top):
        s = place[np.flatnonzero(rank == r)]
        p = place[np.flatnonzero(rank == r) - 1]
        x = np.einsum("nk,nkj->nj", into[p], moved[p])
        into[s] = x / x.sum(1, keepdims=True)
    for r in range(top - 1, 0, -1):
        s = place[np.flatnonzero(rank == r)]
        p = place[np.flatnonzero(rank == r) - 1]
        x = np.einsum("nkj,nj->nk", moved[s], back[s])
        back[p] = x / x.sum(1, keepdims=True)
    alpha = np.empty_like(psi)
    cur = into
    for t in range(SEGMENT):
        m = live[t]
        if not m:
            break
        x = (cur[:m] @ step) * psi[where[:m] + t]
        cur = x / x.sum(1, keepdims=True)
        alpha[where[:m] + t] = cur
    beta, cur = np.empty_like(psi), back.copy()
    for t in range(SEGMENT - 1, -1, -1):
        m = live[t]
        if not m:
            continue
        beta[where[:m] + t] = cur[:m]
        x = (psi[where[:m] + t] * cur[:m]) @ step.T
        cur[:m] = x / x.sum(1, keepdims=True)
    out = alpha * beta
    out /= out.sum(1, keepdims=True)
    if pairs_at is None:
        return out
    pair = alpha[pairs_at - 1][:, :, None] * step[None] * (psi[pairs_at] * beta[pairs_at])[:, None, :]
    return out, (pair / pair.sum((1, 2), keepdims=True)).sum(0)


def fit(texts: pa.Array, labels: list[str], rounds: int = 25, seed: int = 5) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Label names, feature weights and transition scores by regularised likelihood (Adam)."""
    names = sorted(set(labels))
    rng = np.random.Generator(np.random.PCG64(seed))
    block = next(word_blocks(texts, ALNUM, 1 << 62))
    types = Types(block)
    gold_row = np.array([names.index(x) for x in labels])
    word = np.flatnonzero(types.letter[types.of_word])
    token, gold, row = types.of_word[word], gold_row[block.row[word]], block.row[word]
    # Runs of 1 to 30 words, shuffled and rejoined: code-switched training sequences.
    cut = np.cumsum(rng.integers(1, 31, len(word)))
    edge = np.unique(np.concatenate(([0], cut[cut < len(word)], np.flatnonzero(np.diff(row)) + 1)))
    runs = np.split(np.arange(len(word)), edge[1:])
    rng.shuffle(runs)
    mixed = np.concatenate(runs) if len(word) else np.zeros(0, np.int64)
    token, gold = token[mixed], gold[mixed]
    lengths = np.full(-(-len(token) // SEGMENT), SEGMENT)
    if len(lengths):
        lengths[-1] = len(token) - SEGMENT * (len(lengths) - 1)
    k = len(names)
    weights = np.zeros(((len(ORDERS) + 1) * BUCKETS, k), np.float32)
    transition = np.zeros((k, k))
    if not len(token) or k < 2:
        return names, weights, transition
    inside = np.ones(len(token), bool)
    inside[::SEGMENT] = False
    at = np.flatnonzero(inside)
    seen = np.zeros((k, k))
    np.add.at(seen, (gold[at - 1], gold[at]), 1)
    feature = np.unique(types.ids)
    compact = np.searchsorted(feature, types.ids)
    own = np.repeat(np.arange(types.n), np.diff(types.first))
    m = [np.zeros((len(feature), k)), np.zeros((k, k))]
    v = [np.zeros((len(feature), k)), np.zeros((k, k))]
    w = np.zeros((len(feature), k))
    for i in range(1, rounds + 1):
        scores = np.add.reduceat(w[compact], types.first[:-1], axis=0) * types.scale[:, None]
        post, expected = forward_backward(scores[token], lengths, transition, at)
        delta = -post
        delta[np.arange(len(token)), gold] += 1
        by_type = np.stack([np.bincount(token, delta[:, j], types.n) for j in range(k)], axis=1) * types.scale[:, None]
        grad = np.stack([np.bincount(compact, by_type[own, j], len(feature)) for j in range(k)], axis=1) - 0.5 * w
        grads = [grad, (seen - expected) * 0.1 - 0.5 * transition]
        for j, (x, g) in enumerate(zip((w, transition), grads, strict=True)):
            m[j] = 0.8 * m[j] + 0.2 * g
            v[j] = 0.95 * v[j] + 0.05 * g * g
            x += 0.25 * (m[j] / (1 - 0.8**i)) / (np.sqrt(v[j] / (1 - 0.95**i)) + 1e-3)
    weights[feature] = w
    return names, weights, transition


def _predict(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, weights, transition = shared.value
        for b in batches:
            for w in word_blocks(b.column(1), ALNUM):
                n = w.hi - w.lo
                types = Types(w)
                keep = types.letter[types.of_word]
                row = w.row[keep]
                total = np.bincount(row, minlength=n)
                label, score = np.full(n, len(names)), np.zeros(n)
                full = np.flatnonzero(total)
                if len(full) and names:
                    post = forward_backward(types.scores(weights)[types.of_word[keep]], total[full], transition)
                    first = np.concatenate(([0], np.cumsum(total[full])))[:-1]
                    mean = np.add.reduceat(post, first, axis=0) / total[full][:, None]
                    label[full] = mean.argmax(1)
                    score[full] = np.clip(mean.max(1), 0, 1)
                picked = pa.array([*names, "und"]).take(pa.array(label))
                yield pa.record_batch([b.column(0).slice(w.lo, n), b.column(2).slice(w.lo, n), picked, pa.array(score)], names=["doc_id", "held_out", "lang_pred", "score"])

    return run


def _smallest(per_label: int):
    """(lang, h): the smallest hashes of each language in a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: dict[str, np.ndarray] = {}
        for b in batches:
            lang, h = b.column(0).dictionary_encode(), b.column(1).to_numpy()
            code = lang.indices.to_numpy()
            for i, name in enumerate(lang.dictionary.to_pylist()):
                best[name] = np.unique(np.concatenate((best.get(name, h[:0]), h[code == i])))[:per_label]
        for name, h in best.items():
            yield pa.record_batch([pa.array([name] * len(h)), pa.array(h)], names=["lang", "h"])

    return run


def training_sample(docs: DataFrame, per_label: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> pa.Table:
    """``text, lang`` of the labelled rows that the field is fitted on; repeated rows count once."""
    known = docs.where(~F.coalesce(held_out(id_col), F.lit(False)) & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    known = known.select(F.col(text_col).alias("text"), F.col(lang_col).alias("lang"), F.xxhash64(id_col, text_col).alias("h"))
    # Tasks pass on per_label hashes a language at most, twice, before one sorts them.
    best = known.select("lang", "h").mapInArrow(_smallest(per_label), "lang string, h long").repartition(32).mapInArrow(_smallest(per_label), "lang string, h long")
    limit = best.groupBy("lang").agg(F.array_sort(F.collect_set("h")).alias("h")).select(F.col("lang").alias("l"), F.element_at("h", F.least(F.size("h"), F.lit(per_label))).alias("limit"))
    # A row for each language.
    picked = known.join(F.broadcast(stash(limit, "limits")), (F.col("lang") == F.col("l")) & (F.col("h") <= F.col("limit")))
    return picked.groupBy("lang", "h").agg(F.first("text").alias("text")).select("text", "lang").toArrow()


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_label: int = SAMPLE) -> DataFrame:
    """Learn from the rows not held out; per document ``doc_id, held_out, lang_pred, score``."""
    sample = training_sample(docs, per_label, id_col, text_col, lang_col)
    order = np.lexsort((sample["text"].to_numpy(), sample["lang"].to_numpy())) if len(sample) else []
    sample = sample.take(pa.array(order, pa.int64()))
    model = fit(sample["text"], sample["lang"].to_pylist()) if len(sample) else ([], np.zeros((0, 0)), np.zeros((0, 0)))
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kind = dict(docs.dtypes)[id_col]
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.coalesce(held_out(id_col), F.lit(False)).alias("held_out"))
    return rows.mapInArrow(_predict(shared), f"doc_id {kind}, held_out boolean, lang_pred string, score double")
