"""Fragments: local edges, copies and border nodes, packed to one row each."""

from __future__ import annotations

import json
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from .model import FragmentedGraph, Graph
from .storage import appearing, discard, file_system, new_path, remove, stash

_PACKED = "fid int, nodes binary, owned binary, border binary, label binary, indptr binary, target binary, weight binary"


_NAMES = ("nodes", "owned", "border", "label", "indptr", "target", "weight")
#: Fragments that get a task each to be packed and stored, and tasks at most; of more fragments a task takes several.
SINGLE, TASKS = 64, 256


def _tasks(m: int) -> int:
    """The driver keeps counts of every task, and of every file that a task writes, so they must not grow with the fragments."""
    return m if m <= SINGLE else min(TASKS, max(SINGLE, m // 16))


def _whole(parts: list[np.ndarray]) -> np.ndarray:
    out = np.concatenate(parts)
    parts.clear()
    return out


def _pack(fid: int, nodes: tuple, edges: tuple) -> pa.RecordBatch:
    """A fragment's nodes (id, 1 owned + 2 border, label) and edges (a, b, weight), each a list of parts, as sorted arrays; the lists are emptied."""
    node, flag, label = map(_whole, nodes)
    order = np.argsort(node, kind="stable")
    node, flag, label = node[order], flag[order], label[order].astype(np.int32)

    def place(ids: np.ndarray) -> np.ndarray:
        """Local numbers, -1 where the node table lacks a node."""
        out = np.searchsorted(node, ids).astype(np.int32)
        out[out == len(node)] = -1
        if len(node):
            out[node[out] != ids] = -1
        return out

    src, dst = place(_whole(edges[0])), place(_whole(edges[1]))
    w = _whole(edges[2])
    # An edge to a node that the node table lacks has no place here.
    known = (src >= 0) & (dst >= 0)
    if not known.all():
        src, dst, w = src[known], dst[known], w[known]
    order = np.argsort(src * np.int64(len(node)) + dst, kind="stable")
    dst, w = dst[order], w[order]
    del order, known
    indptr = np.concatenate(([0], np.cumsum(np.bincount(src, minlength=len(node))))).astype(np.int64)
    if len(w) and (w == w[0]).all():
        w = w[:1]  # one weight for all
    values = (node, (flag & 1).astype(np.uint8), ((flag >> 1) & 1).astype(np.uint8), label, indptr, dst, w)
    return pa.record_batch([pa.array([fid], pa.int32()), *[pa.array([v.tobytes()], pa.binary()) for v in values]], names=["fid", *_NAMES])


def _packs(batches):
    """A packed row for each fragment, from rows that lie together by fragment."""
    last, nodes, edges = None, ([], [], []), ([], [], [])
    for x in batches:
        fid = x.column("fid").to_numpy()
        edge = x.column("edge").to_numpy(zero_copy_only=False)
        a, b, w, label = (x.column(c).to_numpy() for c in ("a", "b", "w", "label"))
        cuts = np.flatnonzero(np.diff(fid)) + 1
        for lo, hi in zip([0, *cuts], [*cuts, len(fid)], strict=True):
            if lo == hi:
                continue
            if last is not None and fid[lo] != last:
                yield _pack(last, nodes, edges)
            last, e = int(fid[lo]), edge[lo:hi]
            for parts, values in zip((*nodes, *edges), (*(c[lo:hi][~e] for c in (a, b, label)), *(c[lo:hi][e] for c in (a, b, w))), strict=True):
                parts.append(values)
    if last is not None:
        yield _pack(last, nodes, edges)


def coded_nodes(g: Graph, codes: dict[str, int]) -> DataFrame:
    """``node, c``: label numbers, -1 without a label."""
    nodes = g.vertices().select(F.col("id").alias("node"), "label")
    if not codes:
        return nodes.select("node", F.lit(-1).alias("c"))
    ids = g.edges.sparkSession.createDataFrame(list(codes.items()), "label string, c int")
    return nodes.join(F.broadcast(ids), "label", "left").select("node", F.coalesce("c", F.lit(-1)).alias("c"))


def _rows(owners: DataFrame, copies: DataFrame, holders: DataFrame, coded: DataFrame | None, work: DataFrame, m: int) -> DataFrame:
    """Nodes and edges of ``owners(node, fid)``, ``copies(node, fid)`` and ``work(fid, src, dst, weight)``, dealt so that a fragment's lie together.

    ``coded`` may be none where no node has a label and all are of the graph.
    """
    # Every copy is a border node; an owned one is if it has a copy.
    own = owners.select("node", "fid").join(holders.where("owner").select("node", "fid", F.lit(3).alias("b")), ["node", "fid"], "left")
    everywhere = own.select("node", "fid", F.coalesce("b", F.lit(1)).alias("b")).union(copies.select("node", "fid", F.lit(2)))
    everywhere = everywhere.join(coded, "node") if coded is not None else everywhere.withColumn("c", F.lit(-1))
    rows = everywhere.select("fid", F.lit(False).alias("edge"), F.col("node").alias("a"), F.col("b").cast("long").alias("b"), F.lit(0.0).alias("w"), F.col("c").alias("label"))
    rows = rows.union(work.select("fid", F.lit(True), "src", "dst", F.col("weight").cast("double"), F.lit(0)))
    parts = _tasks(m)
    rows = rows.repartitionById(parts, F.pmod("fid", F.lit(parts)).cast("int"))
    return rows if parts == m else rows.sortWithinPartitions("fid")


def packed_rows(*tables) -> DataFrame:
    """A packed row for each fragment of ``_rows``."""
    return _rows(*tables).mapInArrow(_packs, _PACKED)


#: Arcs of a fragment that a worker packs and solves in some 200 MB.
ARCS = 2_000_000


def written(g: Graph) -> Graph:
    """The graph with its edges written, so that they are not found again for owners, arcs and nodes."""
    return Graph(stash(g.edges.select("src", "dst", "weight"), "edges"), g.directed, g.nodes)


def sized(g: Graph, least: int, arcs: int = ARCS) -> tuple[Graph, int]:
    """The graph with its edges written once, and fragments for it: ``least``, or more so that each has about ``arcs``."""
    g = written(g)
    n = g.edges.count() * (1 if g.directed else 2)
    return g, max(least, -(-n // arcs))


def build(g: Graph, owners: DataFrame, m: int, shards: int | None = None, arcs: DataFrame | None = None) -> FragmentedGraph:
    """Deal a graph to fragments by node owners (edge-cut), or by ``arcs(src, dst, weight, fid)`` (vertex-cut)."""
    spark = g.edges.sparkSession
    fid_of = getattr(owners, "_fid_of", None)
    # Owners of all ends of edges, where nothing else is known of nodes: no join is needed to tell.
    bare = g.nodes is None and (fid_of is not None or getattr(owners, "_whole", False))
    owners = stash(owners.select("node", "fid"), "owners")
    # Labels are a small dictionary; larger ones are refused, not cut.
    names = [r[0] for r in g.vertices().select("label").where("label is not null").distinct().orderBy("label").limit(100_001).collect()] if g.nodes is not None else []
    if len(names) > 100_000:
        raise ValueError("too many labels for a dictionary")
    codes = {x: i for i, x in enumerate(names)}
    if arcs is None:
        if fid_of:
            # The owner follows from the id: nothing is joined, and the edges are read where they are.
            e = g.arcs() if hasattr(g.edges, "_stash_path") else stash(g.arcs(), "arcs")
            e = e.withColumns({"fs": fid_of("src"), "fd": fid_of("dst")})
        else:
            e = g.arcs().join(owners.toDF("src", "fs"), "src").join(owners.toDF("dst", "fd"), "dst")
            e = stash(e.select("src", "dst", "weight", "fs", "fd"), "arcs")
        local = e.select(F.col("fs").alias("fid"), "src", "dst", "weight", F.lit(False).alias("is_copy")).union(e.where("fs <> fd").select("fd", "src", "dst", "weight", F.lit(True)))
        work = e.select(F.col("fs").alias("fid"), "src", "dst", "weight")
        copies = e.where("fs <> fd").select(F.col("dst").alias("node"), F.col("fs").alias("fid")).distinct()
    else:
        e = stash(arcs, "arcs")
        local = e.select("fid", "src", "dst", "weight", F.lit(False).alias("is_copy"))
        work = e.select("fid", "src", "dst", "weight")
        at = e.select("fid", F.explode(F.array("src", "dst")).alias("node")).distinct()
        copies = at.join(owners, ["node", "fid"], "left_anti").select("node", "fid")
    copies = stash(copies, "copies")
    masters = owners.join(copies.select("node").distinct(), "node", "left_semi").select("node", "fid")
    holders = stash(copies.withColumn("owner", F.lit(False)).union(masters.withColumn("owner", F.lit(True))), "holders")
    # Packed rows go to files at once: a large one takes its size several times where Spark passes it on.
    folder = new_path(spark, "fragments")
    rows = _rows(owners, copies, holders, None if bare else coded_nodes(g, codes), work, m)
    files = stash(rows.mapInArrow(_storing(folder, _packs), "fid int, file string"), "files")
    packed = files.mapInArrow(_loaded, _PACKED)
    fg = FragmentedGraph(g, m, shards or min(m, spark.sparkContext.defaultParallelism), packed, holders, owners, local, codes, "edge" if arcs is None else "vertex")
    fg._parts, fg._stored, fg._folder = [owners, e, copies], files, folder
    return fg


class Fragment:
    """The arrays of one packed row."""

    def __init__(self, row: dict):
        self.fid = row["fid"]
        self.nodes = np.frombuffer(row["nodes"], np.int64)
        self.owned = np.frombuffer(row["owned"], bool)
        self.border = np.frombuffer(row["border"], bool)
        self.label = np.frombuffer(row["label"], np.int32)
        self.indptr = np.frombuffer(row["indptr"], np.int64)
        self.target = np.frombuffer(row["target"], np.int32)
        self.weight = self._each(np.frombuffer(row["weight"], np.float64))
        # Derived arrays are stored with a fragment's file; see ``stored``.
        self._cost = self._each(np.frombuffer(row["cost"], np.int64)) if "cost" in row else None
        self._back = (np.frombuffer(row["back"], np.int32), np.frombuffer(row["back_first"], np.int64)) if "back" in row else None
        self._source = None
        #: What programs derive from the fragment alone, kept as long as a worker holds it.
        self.memo: dict = {}

    def __len__(self) -> int:
        return len(self.nodes)

    def _each(self, weight: np.ndarray) -> np.ndarray:
        """A weight for each edge; equal ones are stored once."""
        return np.broadcast_to(weight, len(self.target)) if len(weight) == 1 else weight

    @property
    def source(self) -> np.ndarray:
        if self._source is None:
            self._source = np.repeat(np.arange(len(self.nodes)), np.diff(self.indptr))
        return self._source

    @property
    def tail(self) -> np.ndarray:
        """``source`` in 32 bits."""
        if "tail" not in self.memo:
            self.memo["tail"] = np.repeat(np.arange(len(self.nodes), dtype=np.int32), np.diff(self.indptr))
        return self.memo["tail"]

    @property
    def cost(self) -> np.ndarray:
        """Weights as integers."""
        if self._cost is None:
            one = len(self.weight) and self.weight.strides == (0,)
            self._cost = self._each((self.weight[:1] if one else self.weight).astype(np.int64))
        return self._cost

    @property
    def back(self) -> tuple[np.ndarray, np.ndarray]:
        """Sources of the edges into each node, and where each node's begin."""
        if self._back is None:
            order = np.argsort(self.target, kind="stable")
            self._back = self.tail[order], np.concatenate(([0], np.cumsum(np.bincount(self.target, minlength=len(self)))))
        return self._back

    def find(self, ids: np.ndarray) -> np.ndarray:
        """Local numbers of node ids that the fragment holds."""
        return np.searchsorted(self.nodes, ids)


_ARRAYS = ("nodes", "owned", "border", "label", "indptr", "target", "weight", "cost", "back", "back_first")


def file_of(folder: str, fid: int) -> str:
    return f"{folder}/{fid}"


def _storing(folder: str, packs=iter):
    """Write each packed row to a file of its own."""

    def run(batches):
        for b in packs(batches):
            for i in range(len(b)):
                row = {c: b.column(c)[i].as_buffer() for c in _NAMES}
                frag = Fragment(row | {"fid": b.column("fid")[i].as_py()})
                row |= {"cost": frag.cost[: row["weight"].size // 8].tobytes(), "back": frag.back[0].tobytes(), "back_first": frag.back[1].astype(np.int64).tobytes()}
                name = file_of(folder, frag.fid)
                table = pa.record_batch([pa.array([frag.fid], pa.int32()), *[pa.Array.from_buffers(pa.large_binary(), 1, [None, pa.py_buffer(np.array([0, len(memoryview(row[c]))], np.int64)), pa.py_buffer(row[c])]) for c in _ARRAYS]], names=["fid", *_ARRAYS])
                with appearing(name) as sink, pa.ipc.new_file(sink, table.schema) as out:
                    out.write_batch(table)
                yield pa.record_batch([pa.array([frag.fid], pa.int32()), pa.array([name])], names=["fid", "file"])

    return run


def _loaded(batches):
    """The packed rows of stored fragments."""
    for b in batches:
        for name in b.column("file").to_pylist():
            fs, path = file_system(name)
            with fs.open_input_file(path) as f:
                row = pa.ipc.open_file(f).get_batch(0)
            yield pa.record_batch([row.column("fid"), *[row.column(c).cast(pa.binary()) for c in _NAMES]], names=["fid", *_NAMES])


def stored(fg: FragmentedGraph) -> DataFrame:
    """``fid, file``: each fragment in a file of the shared folder, written once for a fragmented graph.

    Workers map the files, so that no round moves a fragment.  A file is found
    by the fragment's number, so the driver needs no list of them.
    """
    done = getattr(fg, "_stored", None)
    if done is None:
        folder = new_path(fg.packed.sparkSession, "fragments")
        # A task for each fragment, so that a worker has one at a time, unless there are very many.
        parts = max(fg.shards, _tasks(fg.m))
        done = fg._stored = stash(fg.packed.repartitionById(parts, F.pmod("fid", F.lit(parts)).cast("int")).mapInArrow(_storing(folder), "fid int, file string"), "files")
        fg._folder = folder
    return done


_open: dict[str, Fragment] = {}
#: Fragments that a worker keeps open; local files are mapped and take no memory of their own.
OPEN = 64


def opened(name: str) -> Fragment:
    """The fragment in a file, mapped where the file is local."""
    if name not in _open:
        if len(_open) >= OPEN:
            _open.pop(next(iter(_open)))
        fs, path = file_system(name)
        source = pa.memory_map(path) if fs.type_name == "local" else fs.open_input_file(path)
        row = pa.ipc.open_file(source).get_batch(0)
        _open[name] = Fragment({"fid": row.column("fid")[0].as_py()} | {c: row.column(c)[0].as_buffer() for c in _ARRAYS})
    return _open[name]


def settle(fg: FragmentedGraph) -> FragmentedGraph:
    """Only runs follow, which read the stored fragments and the holders: delete the tables that both were made of."""
    stored(fg)
    discard(*getattr(fg, "_parts", ()))
    fg._parts = []
    return fg


def _unkept(fg: FragmentedGraph) -> None:
    for df in getattr(fg, "_homes", None) or ():
        df.unpersist(True)
    fg._homes = None


def drop(fg: FragmentedGraph) -> None:
    """Delete all that a fragmented graph of ``build`` has on disk; it is of no use then."""
    _unkept(fg)
    discard(*getattr(fg, "_parts", ()), fg.holders)
    done = getattr(fg, "_stored", None)
    if done is not None:
        discard(done)
        remove(done.sparkSession, fg._folder)


def index(fg: FragmentedGraph, kind: str = "label") -> DataFrame:
    """A local index of each fragment: ``(fid, label, n)`` candidates, or ``(fid, node, sources)`` reverse adjacency."""
    if kind == "label":
        names = fg.packed.sparkSession.createDataFrame(list(fg.labels.items()) or [("", -1)], "label string, code int")

        def count(batches):
            for b in batches:
                for i in range(len(b)):
                    code, n = np.unique(np.frombuffer(b.column(1)[i].as_buffer(), np.int32), return_counts=True)
                    yield pa.record_batch([pa.array(np.full(len(code), b.column(0)[i].as_py(), np.int32)), pa.array(code), pa.array(n)], names=["fid", "code", "n"])

        return fg.packed.select("fid", "label").mapInArrow(count, "fid int, code int, n long").join(F.broadcast(names), "code").select("fid", "label", "n")
    return fg.local.where("not is_copy").groupBy("fid", F.col("dst").alias("node")).agg(F.count(F.lit(1)).alias("sources"))


def borders(fg: FragmentedGraph) -> DataFrame:
    """``node, fid, role``: owned nodes that a cut edge enters, and copies that a cut edge reaches."""
    e = fg.local.where("is_copy")
    inner = e.select(F.col("dst").alias("node"), "fid", F.lit("in").alias("role")).distinct()
    outer = e.select(F.col("dst").alias("node")).join(fg.holders.where("not owner").select("node", "fid"), "node").select("node", "fid", F.lit("out").alias("role")).distinct()
    return inner.union(outer)


def boundary(fg: FragmentedGraph, d: int = 0, side: str = "both") -> DataFrame:
    """``node, fid``: border nodes of the side, grown by ``d`` hops inside each fragment."""
    b = borders(fg)
    if side != "both":
        b = b.where(F.col("role") == side)
    cur = b.select("node", "fid").distinct()
    step = fg.local.select("fid", F.col("src").alias("node"), F.col("dst").alias("to")).union(fg.local.select("fid", "dst", "src"))
    for _ in range(d):
        cur = cur.union(step.join(cur, ["fid", "node"]).select(F.col("to").alias("node"), "fid")).distinct()
    return cur


def place(fg: FragmentedGraph, shards: int) -> FragmentedGraph:
    """Run the fragments in ``shards`` tasks: several virtual workers share one."""
    _unkept(fg)
    fg.shards = shards
    return fg


def save(fg: FragmentedGraph, path: str | None = None) -> str:
    """Write a fragmented graph; it is loaded without partitioning again.

    Each call writes a version of its own; readers see the one named last.
    """
    spark = fg.packed.sparkSession
    path = path or new_path(spark, "store")
    version = f"v-{uuid.uuid4().hex}"
    fg.packed.withColumn("shard", F.col("fid") % fg.shards).write.partitionBy("shard").parquet(f"{path}/{version}/packed")
    for name in ("holders", "owners", "local"):
        getattr(fg, name).write.parquet(f"{path}/{version}/{name}")
    fg.graph.arcs().write.parquet(f"{path}/{version}/arcs")
    fg.graph.vertices().write.parquet(f"{path}/{version}/nodes")
    meta = json.dumps({"m": fg.m, "shards": fg.shards, "labels": fg.labels, "cut": fg.cut, "directed": fg.graph.directed, "version": version})
    spark.createDataFrame([(meta,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")
    return path


def version_of(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(f"{path}/meta").first()[0])


def load(spark: SparkSession, path: str) -> FragmentedGraph:
    meta = version_of(spark, path)
    part = lambda n: spark.read.parquet(f"{path}/{meta['version']}/{n}")
    g = Graph(part("arcs"), True, part("nodes"))
    return FragmentedGraph(g, meta["m"], meta["shards"], part("packed").drop("shard"), part("holders"), part("owners"), part("local"), meta["labels"], meta["cut"])
