"""Near-duplicate detection: min-hash signatures and a multi-index Hamming join.

Every text becomes a set of word shingles and a signature of ``SYMBOLS``
b-bit min-hash symbols.  Two sets of Jaccard similarity s agree in each symbol
with probability at least s, so at s = 0.8 the number of differing symbols is
binomial(100, 0.2); a distance limit of 39 loses such a pair with probability
4e-6.  Signatures are split in 20 chunks of 5 symbols.  By the pigeonhole
principle a pair within distance 39 has a chunk with at most one error, so it
shares one of the 5 keys of that chunk that leave out one symbol: **every**
pair within the distance limit meets in a key.  Links are then confirmed on
the full shingle sets.

Equal sets are merged first and never compared.  Within a key all members are
compared with one pivot and the confirmed links contracted to components; then
only members of *different* components that share a key are of interest, and
another pivot follows, until few such pairs are open.  Where many stay open,
shingles that only one member has are counted: they bound each overlap from
above, settle the members that can reach nobody, and name better pivots.  For
the rest, bit masks against a shared reference bound the overlap of each pair
closely; the pairs that pass are confirmed one by one.  So a huge group of near
copies costs a few comparisons per member, and no link between different
components is lost.

Texts are scanned in place (``blocks``): the sets of the texts that share a key
are made again from one row of each, and dropped rows are marked by place.

Defined results: a null, empty or word-less text has an empty set, links with
nothing and keeps its own id; a text with fewer words than a shingle is one
shingle; rows that repeat a document id are one document, which links with all
that any of its texts links with; a row with a null id links with nothing, has
a null component and is kept.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from ..baselines.star_components import star_components
from ..storage import discard, stash
from .blocks import ROWS, BlockReader, BlockTable, Placed, by_block, without
from .memory import lean
from .words import FOLDED, binary_column, mix, word_blocks

SYMBOLS, CHUNK, LIMIT = 100, 5, 39
CHUNKS = SYMBOLS // CHUNK
assert LIMIT // CHUNKS == 1
_rng = np.random.Generator(np.random.PCG64(20240801))
_XOR = _rng.integers(0, 1 << 32, SYMBOLS, dtype=np.uint32)
_MUL = _rng.integers(0, 1 << 32, SYMBOLS, dtype=np.uint32) | np.uint32(1)
MAX_TURNS, PIVOTS, TRIED = 3, 3, 2
#: Ids or pairs (16 bytes each) that may be broadcast after counting them.
FEW = 1_000_000
_PIVOT = np.random.Generator(np.random.PCG64(7)).integers(0, 1 << 62, PIVOTS)
_KEY = _rng.integers(0, 1 << 63, (CHUNKS, CHUNK, CHUNK), dtype=np.uint64) | np.uint64(1)


def shingle_sets(words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes, ascending within each row, and the rows' bounds."""
    h, n = words.hashes(), len(words.start)
    rows = words.hi - words.lo
    count = np.diff(words.first)
    acc = np.full(n, size, np.uint64)
    at = np.arange(n)
    last = words.first[1:][words.row] - 1 if n else at
    for k in range(size):
        j = np.minimum(at + k, last)
        acc = np.where(at + k <= last, mix(acc * np.uint64(0x100000001B3) + h[j]), acc)
    whole = count[words.row] < size
    keep = np.where(whole, at == words.first[:-1][words.row], at + size - 1 <= last)
    s, row = acc[keep], words.row[keep]
    order = np.argsort(s)
    if rows < 1 << 16:
        order = order[np.argsort(row[order].astype(np.uint16), kind="stable")]
    else:
        order = order[np.argsort(row[order], kind="stable")]
    s, row = s[order], row[order]
    new = np.ones(len(s), bool)
    new[1:] = (s[1:] != s[:-1]) | (row[1:] != row[:-1])
    s, row = s[new], row[new]
    return s, np.searchsorted(row, np.arange(rows + 1))


def _reduce(op, values: np.ndarray, bounds: np.ndarray, empty) -> np.ndarray:
    out = np.full(len(bounds) - 1, empty, values.dtype)
    full = np.flatnonzero(np.diff(bounds))
    if len(full):
        out[full] = op.reduceat(values, bounds[full])
    return out


def signatures(s: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """One row of ``SYMBOLS`` 16-bit symbols per set."""
    out = np.empty((len(bounds) - 1, SYMBOLS), np.uint16)
    low = (s >> np.uint64(32)).astype(np.uint32)
    for j in range(SYMBOLS):
        m = _reduce(np.minimum, (low ^ _XOR[j]) * _MUL[j], bounds, np.uint32(0))
        m = m * np.uint32(2654435761)
        out[:, j] = (m ^ (m >> np.uint32(15))) >> np.uint32(8)
    return out


_SIGNED = "block long, at int, doc_id long, n_shingles long, f1 long, f2 long, sig binary"


def _sign(size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for w in word_blocks(b.column("text"), FOLDED):
                s, bounds = shingle_sets(w, size)
                sig = signatures(s, bounds)
                f1 = _reduce(np.add, mix(s ^ np.uint64(0x5851F42D4C957F2D)), bounds, np.uint64(0)).view(np.int64)
                f2 = _reduce(np.bitwise_xor, mix(s * np.uint64(0xD1342543DE82EF95)), bounds, np.uint64(0)).view(np.int64)
                own = b.slice(w.lo, w.hi - w.lo)
                yield pa.record_batch(
                    [own.column("block"), own.column("at"), own.column("doc_id"), pa.array(np.diff(bounds)), pa.array(f1), pa.array(f2), binary_column(sig.ravel(), np.arange(len(sig) + 1) * SYMBOLS)],
                    names=["block", "at", "doc_id", "n_shingles", "f1", "f2", "sig"],
                )

    return run


def _keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(key, id): each chunk without one of its symbols, for signature rows."""
    for b in batches:
        for lo in range(0, len(b), 512):
            part = b.slice(lo, 512)
            sig = np.frombuffer(b"".join(part.column(1).to_pylist()), np.uint16).reshape(-1, CHUNKS, CHUNK).astype(np.uint64)
            keys = np.empty((len(sig), CHUNKS, CHUNK), np.uint64)
            for gone in range(CHUNK):
                acc = np.full((len(sig), CHUNKS), gone + 1, np.uint64) + _KEY[None, :, gone, gone]
                for k in range(CHUNK):
                    if k != gone:
                        acc = mix(acc ^ (sig[:, :, k] * _KEY[None, :, gone, k]))
                keys[:, :, gone] = acc
            ids = np.repeat(part.column(0).to_numpy(), SYMBOLS)
            yield pa.record_batch([pa.array(keys.reshape(-1).view(np.int64)), pa.array(ids)], names=["key", "id"])


def _shared_keys(reps: DataFrame) -> DataFrame:
    """``key, id`` of the keys that several of ``reps(id, sig)`` have: made once and dealt once."""
    own = Window.partitionBy("key")
    keys = reps.select("id", "sig").mapInArrow(lean(_keys), "key long, id long")
    keys = keys.select("key", "id", F.min("id").over(own).alias("low"), F.max("id").over(own).alias("high"))
    return keys.where("low < high").select("key", "id")


def _sets(size: int, members: BlockReader):
    """(id, items): the shingle sets of the rows that represent a set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = own = None
        for block, b in by_block(batches):
            if block != last:
                last, own, found = block, np.full(ROWS, -1), members(block)
                if found is not None:
                    own[found["at"].to_numpy()] = found["id"].to_numpy()
            ids = own[b.column("at").to_numpy()]
            keep = ids >= 0
            ids, text = ids[keep], b.column("text").filter(pa.array(keep))
            for w in word_blocks(text, FOLDED):
                yield pa.record_batch([pa.array(ids[w.lo : w.hi]), binary_column(*shingle_sets(w, size))], names=["id", "items"])

    return run


def _near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Candidate pairs (a, b, sig_a, sig_b) within the distance limit."""
    for b in batches:
        if not len(b):
            continue
        x, y = (np.frombuffer(b"".join(b.column(k).to_pylist()), np.uint16).reshape(-1, SYMBOLS) for k in (2, 3))
        keep = pa.array((x != y).sum(1) <= LIMIT)
        yield b.select([0, 1]).filter(keep)


def _confirm(num: int, den: int):
    """Pairs (a, b, items_a, items_b) with den * |intersection| >= num * |union|."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = np.zeros(len(b), bool)
            for i, (x, y) in enumerate(zip(b.column(2), b.column(3), strict=True)):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                if min(len(x), len(y)) * den < num * max(len(x), len(y)):
                    continue
                at = np.searchsorted(y, x)
                at[at == len(y)] = 0
                both = int((y[at] == x).sum())
                keep[i] = den * both >= num * (len(x) + len(y) - both)
            yield b.select([0, 1]).filter(pa.array(keep))

    return run


def _pick(table: DataFrame, ids: DataFrame, few: bool) -> DataFrame:
    """Rows of ``table`` with one of the ids; few ids are broadcast, so the table stays where it is."""
    return table.join(F.broadcast(ids) if few else ids, "id", "left_semi")


def _links(pairs: DataFrame, reps: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs (stashed) whose full sets are similar enough, stashed."""

    def both(pairs: DataFrame, table: DataFrame) -> DataFrame:
        few = pairs.count() <= FEW
        for side in ("a", "b"):
            own = _pick(table, pairs.select(F.col(side).alias("id")).distinct(), few)
            pairs = pairs.join(own.toDF(*[c if c == "id" else f"{c}_{side}" for c in table.columns]).withColumnRenamed("id", side), side)
        return pairs

    near = both(pairs, reps.select("id", "sig", "n_shingles")).where(F.least("n_shingles_a", "n_shingles_b") * den >= F.greatest("n_shingles_a", "n_shingles_b") * num)
    near = stash(near.select("a", "b", "sig_a", "sig_b").mapInArrow(lean(_near), "a long, b long"), "near")
    links = stash(both(near, sets).select("a", "b", "items_a", "items_b").mapInArrow(lean(_confirm(num, den)), "a long, b long"), "links")
    discard(near)
    return links


def _tokens(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, token): the shingles of set rows."""
    for b in batches:
        for lo in range(0, len(b), 256):
            part = b.slice(lo, 256)
            raw = part.column(1).to_pylist()
            token = np.frombuffer(b"".join(raw), np.int64)
            yield pa.record_batch([pa.array(np.repeat(part.column(0).to_numpy(), [len(x) // 8 for x in raw])), pa.array(token)], names=["id", "token"])


def _open(known: DataFrame, num: int, den: int) -> DataFrame:
    """Rows of keys that still have several components, stashed.

    ``o`` bounds a member's overlap with any other; a member that cannot reach
    the similarity with the best of its key is settled and left out.
    """
    best = known.groupBy("key").agg(F.min("c").alias("c1"), F.max("c").alias("c2"), F.max("o").alias("mo"), F.min("n").alias("mn")).where("c1 < c2")
    able = F.least("o", "mo") * (den + num) >= (F.col("n") + F.col("mn")) * num
    return stash(known.join(best, "key").where(able).select("key", "id", "c", "n", "o"), "open")


def _masks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, ref, mask, outside): which shingles of the reference a member has, as bits, and how many others."""
    for b in batches:
        mask, outside = [], []
        for x, y in zip(b.column(2), b.column(3), strict=True):
            x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
            at = np.minimum(np.searchsorted(x, y), len(x) - 1)
            has = np.zeros(-(-len(y) // 64) * 64, np.uint8)
            has[: len(y)] = x[at] == y
            mask.append(np.packbits(has, bitorder="little").view("<i8"))
            outside.append(len(x) - int(has.sum()))
        yield pa.record_batch([b.column(0), b.column(1), pa.array(mask, pa.list_(pa.int64())), pa.array(outside, pa.int64())], names=["id", "ref", "mask", "outside"])


def _against_reference(known: DataFrame, sets: DataFrame) -> DataFrame:
    """``known`` with ``ref, mask, beyond``, stashed.

    A member's reference is the most central member it shares a key with.  Two
    members with one reference share the common bits of their masks and, of
    their other shingles, at most the smaller number ``beyond`` (those that
    some other member has): a close upper bound of their overlap.
    """
    best = known.groupBy("key").agg(F.min(F.struct((F.col("n") - F.col("o")).alias("u"), "id")).alias("best"))
    ref = known.select("key", "id", "n", "o").join(best, "key").groupBy("id", "n", "o").agg(F.min("best").alias("best"))
    ref = stash(ref.select("id", F.col("best.id").alias("ref"), (F.col("n") - F.col("o")).alias("lone")), "refs")
    few = ref.count() <= FEW
    own = _pick(sets, ref.select("id"), few)
    pair = ref.select("id", "ref").join(own, "id").join(_pick(sets, ref.select(F.col("ref").alias("id")).distinct(), few).toDF("ref", "items_ref"), "ref")
    bits = pair.select("id", "ref", "items", "items_ref").mapInArrow(lean(_masks), "id long, ref long, mask array<long>, outside long")
    bits = bits.join(ref.select("id", "lone"), "id").select("id", "ref", "mask", F.greatest(F.col("outside") - F.col("lone"), F.lit(0)).alias("beyond"))
    return stash(known.join(stash(bits, "masks"), "id"), "masked")


def _open_pairs(known: DataFrame) -> int:
    left = known.groupBy("key", "c").agg(F.count(F.lit(1)).alias("k")).groupBy("key").agg(F.sum("k").alias("s"), F.sum(F.col("k") * F.col("k")).alias("q"))
    return left.agg(F.coalesce(F.sum((F.col("s") * F.col("s") - F.col("q")) / 2), F.lit(0))).first()[0]


def linked(place: Placed, size: int, num: int, den: int, id_col: str, text_col: str) -> DataFrame:
    """``block, at, doc_id, n_shingles, f1, f2, component_id`` of every row."""
    if num * 100 < 80 * den:
        raise ValueError("the distance limit is set for similarities of 0.8 or more")
    texts = place.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    signed = stash(texts.mapInArrow(lean(_sign(size)), _SIGNED), "signed")
    # One node for each distinct set, with its smallest document id and one of its rows.
    groups = signed.where("n_shingles > 0 and doc_id is not null").groupBy("f1", "f2", "n_shingles")
    groups = groups.agg(F.min("doc_id").alias("low"), F.min(F.struct("block", "at")).alias("row"), F.min("sig").alias("sig"))
    groups = stash(groups.withColumn("id", F.monotonically_increasing_id()), "groups")
    nodes = _link_sets(place, texts, groups, size, num, den)
    # Documents with several sets join their components.
    owned = signed.where("doc_id is not null").groupBy("doc_id").agg(F.min("f1").alias("x"), F.max("f1").alias("y"), F.min("f2").alias("z"), F.max("f2").alias("w"))
    several = stash(owned.where("x <> y or z <> w").select("doc_id"), "several")
    if not several.isEmpty():
        own = signed.where("n_shingles > 0").join(several, "doc_id", "left_semi").join(groups.select("f1", "f2", "n_shingles", "id"), ["f1", "f2", "n_shingles"])
        own = own.join(nodes.withColumnRenamed("node", "id"), "id", "left").select("doc_id", F.coalesce("component", "id").alias("c"))
        first = own.groupBy("doc_id").agg(F.min("c").alias("first"))
        joined = stash(star_components(own.join(first, "doc_id").select(F.col("first").alias("a"), F.col("c").alias("b")).distinct()), "joined")
        every = groups.select("id").join(nodes.withColumnRenamed("node", "id"), "id", "left").select("id", F.coalesce("component", "id").alias("c"))
        nodes = every.join(joined.toDF("c", "to"), "c", "left").select(F.col("id").alias("node"), F.coalesce("to", "c").alias("component"))
    named = groups.join(nodes.withColumnRenamed("node", "id"), "id", "left").withColumn("component", F.coalesce("component", "id"))
    low = named.groupBy("component").agg(F.min("low").alias("component_id"))
    labels = stash(named.join(low, "component").select("f1", "f2", "n_shingles", "component_id"), "labels")
    out = signed.drop("sig").join(labels, ["f1", "f2", "n_shingles"], "left")
    discard(groups, several)
    # A set shared with a null id names no component for it; a document without words keeps its id.
    return out.withColumn("component_id", F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")))


def near_duplicates(docs: DataFrame, size: int = 5, num: int = 80, den: int = 100, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: ``doc_id, n_shingles, component_id, kept``.

    Links documents with ``den * |A and B| >= num * |A or B|``, closes them
    transitively, and keeps the smallest id of each component.
    """
    rows = linked(Placed(docs), size, num, den, id_col, text_col)
    return rows.select("doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"))


def _link_sets(place: Placed, texts: DataFrame, groups: DataFrame, size: int, num: int, den: int) -> DataFrame:
    """``node, component`` of the sets that link with another (stashed)."""
    reps = groups.select("id", "sig", "n_shingles")
    known = stash(_shared_keys(reps).withColumn("c", F.col("id")), "keys")
    # Sets of the texts that share a key with another.
    members = groups.join(known.select("id").distinct(), "id").select("row.block", "row.at", "id")
    members = BlockTable(members, place.docs, "members")
    sets = stash(texts.mapInArrow(lean(_sets(size, members.reader())), "id long, items binary"), "sets")
    old = [members, sets]
    n_reps = reps.count()
    sizes = reps.select("id", F.col("n_shingles").alias("n"))
    known = known.join(sizes, "id").withColumn("o", F.col("n"))
    links = comps = tested = None
    for turn in range(MAX_TURNS):
        # Every key compares its members with one pivot.
        if turn == 0:
            mask = F.element_at(F.array(*[F.lit(int(m)) for m in _PIVOT]), (F.pmod("key", F.lit(PIVOTS)) + 1).cast("int"))
            marked = known.select("key", mask.alias("m"), "id")
            pivot = marked.groupBy("key", "m").agg(F.min(F.col("id").bitwiseXOR(F.col("m"))).alias("p"))
            pivot = pivot.select("key", F.col("p").bitwiseXOR(F.col("m")).alias("p"))
        else:
            # The member with the fewest shingles of its own; by turns, ties and near ties change.
            rank = F.struct((F.col("n") - F.col("o")).bitwiseOR(F.lit((1 << (turn - 1)) - 1)), F.xxhash64("id", F.lit(turn)), F.col("id").alias("p"))
            pivot = known.groupBy("key").agg(F.min(rank).alias("best")).select("key", "best.p")
        pairs = known.join(pivot, "key").where("id <> p").groupBy("id", "c", "n", "o", "p").agg(F.count(F.lit(1)).alias("keys"))
        if turn:
            other = comps.select(F.col("node").alias("p"), F.col("component").alias("cp"))
            pairs = pairs.join(other, "p", "left").where("c <> coalesce(cp, p)")
        # The pivots that share most keys with a member are tried first.
        best = Window.partitionBy("id").orderBy(F.col("keys").desc(), "p")
        pairs = pairs.withColumn("r", F.row_number().over(best)).where(F.col("r") <= TRIED)
        pairs = pairs.select(F.greatest("id", "p").alias("a"), F.least("id", "p").alias("b")).distinct()
        pairs = stash(pairs if tested is None else pairs.join(tested, ["a", "b"], "left_anti"), "pairs")
        tested = pairs if tested is None else tested.union(pairs)
        found = _links(pairs, reps, sets, num, den)
        links = found if links is None else links.union(found)
        old.append(found)
        if comps is None:
            comps = stash(star_components(found), "comps")
        else:
            # Only components that a new link joins change their label.
            own = comps.select(F.col("node"), F.col("component"))
            ends = found.join(own.toDF("a", "ca"), "a", "left").join(own.toDF("b", "cb"), "b", "left").select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b"))
            joined = stash(star_components(ends), "joined")
            moved = own.join(joined.toDF("component", "to"), "component", "left").select("node", F.coalesce("to", "component").alias("component"))
            fresh = joined.join(own.select("node"), "node", "left_anti").select("node", "component")
            comps = stash(moved.union(fresh), "comps")
        before = known
        known = _open(known.drop("c").join(comps.withColumnRenamed("node", "id"), "id", "left").withColumn("c", F.coalesce("component", "id")), num, den)
        discard(before)
        open_pairs = _open_pairs(known)
        if open_pairs > n_reps and turn == 0:
            # Shingles that no other member has bound every overlap.
            own = _pick(sets, known.select("id").distinct(), n_reps <= FEW).mapInArrow(lean(_tokens), "id long, token long")
            lone = own.groupBy("token").agg(F.count(F.lit(1)).alias("k"), F.min("id").alias("id")).where("k = 1").groupBy("id").agg(F.count(F.lit(1)).alias("lone"))
            before = known
            known = _open(known.join(lone, "id", "left").withColumn("o", F.col("n") - F.coalesce("lone", F.lit(0))), num, den)
            discard(before)
            open_pairs = _open_pairs(known)
        if open_pairs <= n_reps // 4:
            break
    # What is left: members of one key in different components, not compared yet.
    known = _against_reference(known, sets)
    left, right = (known.select("key", *[F.col(x).alias(f"{x}_{y}") for x in ("id", "c", "n", "o", "ref", "mask", "beyond")]) for y in ("a", "b"))
    able = F.least("o_a", "o_b") * (den + num) >= (F.col("n_a") + F.col("n_b")) * num
    inside = F.aggregate(F.zip_with("mask_a", "mask_b", lambda x, y: F.bit_count(x.bitwiseAND(y))), F.lit(0), lambda z, x: z + x)
    able = able & ((F.col("ref_a") != F.col("ref_b")) | ((inside + F.least("beyond_a", "beyond_b")) * (den + num) >= (F.col("n_a") + F.col("n_b")) * num))
    rest = left.join(right, (left["key"] == right["key"]) & (F.col("id_a") > F.col("id_b")) & (F.col("c_a") != F.col("c_b")) & able)
    rest = rest.select(F.col("id_a").alias("a"), F.col("id_b").alias("b")).distinct().join(tested, ["a", "b"], "left_anti")
    more = _links(stash(rest, "rest"), reps, sets, num, den)
    final = comps if more.isEmpty() else stash(star_components(links.union(more)), "comps")
    discard(*old, known, tested)
    return final


def drop_near_duplicates(docs: DataFrame, size: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that ``near_duplicates`` keeps, with all their columns.

    Of rows with one id and equal sets only one is kept; rows without words stay.
    """
    place = Placed(docs)
    rows = stash(linked(place, size, 80, 100, id_col, text_col), "linked")
    kept = F.col("doc_id").eqNullSafe(F.col("component_id"))
    again = rows.where(kept & (F.col("n_shingles") > 0) & F.col("doc_id").isNotNull())
    first = again.groupBy("doc_id", "f1", "f2", "n_shingles").agg(F.min(F.struct("block", "at")).alias("first"), F.count(F.lit(1)).alias("k")).where("k > 1")
    again = again.join(first, ["doc_id", "f1", "f2", "n_shingles"]).where(F.struct("block", "at") != F.col("first"))
    return without(place, rows.where(~kept).select("block", "at").union(again.select("block", "at")), "duplicates")
