"""Connected components: local components once, then only roots' labels move."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..baselines.star_components import star_components
from ..fragments import Fragment, opened
from ..model import FragmentedGraph
from ..runtime.program import Answer, FragmentProgram, LocalResult
from ..runtime.rounds import RunResult, homes, run


def local_roots(n: int, source: np.ndarray, target: np.ndarray) -> np.ndarray:
    """The smallest local number of each node's component (pointer jumping)."""
    root = np.arange(n)
    while len(source):
        a, b = root[source], root[target]
        apart = a != b
        if not apart.any():
            break
        source, target, a, b = source[apart], target[apart], a[apart], b[apart]
        np.minimum.at(root, np.maximum(a, b), np.minimum(a, b))
        while True:
            nxt = root[root]
            if (nxt == root).all():
                break
            root = nxt
    return root


class Components(FragmentProgram):
    """Slots are component ids; the least wins.  State: root of each node (fixed), label of each root."""

    merge, value_type = "min", "long"
    answer_ddl = "node long, cid long"

    def _report(self, frag: Fragment, root, label, roots: np.ndarray, touched: int, known=None) -> LocalResult:
        """Labels of the border nodes below ``roots``, but those that ``known(v, value)`` told."""
        if "border" not in frag.memo:
            v = np.flatnonzero(frag.border)
            order = np.argsort(root[v], kind="stable")
            frag.memo["border"] = v[order], root[v][order]
        v, of = frag.memo["border"]
        lo, hi = np.searchsorted(of, roots), np.searchsorted(of, roots, "right")
        n = hi - lo
        v = v[np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n) + np.repeat(lo, n)]
        value = label[root[v]]
        if known is not None and len(known[0]):
            order = np.argsort(known[0])
            told, what = known[0][order], known[1][order]
            at = np.minimum(np.searchsorted(told, v), len(told) - 1)
            keep = (told[at] != v) | (what[at] != value)
            v, value = v[keep], value[keep]
        return LocalResult((root, label), np.zeros(len(v), np.int32), frag.nodes[v], value, touched + len(v))

    def _roots(self, frag: Fragment) -> np.ndarray:
        return local_roots(len(frag), frag.source, frag.target.astype(np.int64))

    def solve(self, query, frag: Fragment) -> LocalResult:
        root = self._roots(frag)
        return self._report(frag, root, frag.nodes.copy(), np.unique(root), len(frag.target))

    def absorb(self, query, frag: Fragment, state, q, node, value) -> LocalResult:
        root, label = state
        v = frag.find(node)
        before = label[root[v]]
        np.minimum.at(label, root[v], value)
        fell = np.unique(root[v][label[root[v]] < before])
        return self._report(frag, root, label, fell, len(v), (v, value))

    def slots(self, query, frag: Fragment, state):
        v = np.flatnonzero(frag.border)
        return np.zeros(len(v), np.int32), frag.nodes[v], state[1][state[0][v]]

    def resolve(self, query, frag: Fragment, state, q, node, value) -> LocalResult:
        again = self._roots(frag)
        r = self.absorb(query, frag, (again, state[1]), q, node, value)
        r.touched += len(frag.target)
        return r

    def gather(self, query, frag: Fragment, state) -> Answer:
        own = np.flatnonzero(frag.owned)
        return Answer({"node": pa.array(frag.nodes[own]), "cid": pa.array(state[1][state[0][own]])})


def components(fg: FragmentedGraph, mode: str = "rounds", **options) -> RunResult:
    """``(node, cid)``; ``mode='contract'`` joins the fragments' local components in the root graph instead of rounds."""
    if mode == "rounds":
        return run(fg, Components(), None, **options)

    def roots(batches):
        for b in batches:
            for file in b.column("file").to_pylist():
                frag = opened(file)
                root = local_roots(len(frag), frag.source, frag.target.astype(np.int64))
                yield pa.record_batch([pa.array(frag.nodes), pa.array(frag.nodes[root]), pa.array(np.full(len(frag), frag.fid, np.int32)), pa.array(frag.owned), pa.array(frag.border)], names=["node", "root", "fid", "owned", "border"])

    from ..storage import stash

    local = stash(homes(fg)[0].mapInArrow(roots, "node long, root long, fid int, owned boolean, border boolean"), "roots")
    # Vertices of the root graph are roots' ids; a border node ties the roots of its holders.
    low = local.where("border").groupBy("node").agg(F.min("root").alias("low"))
    ties = local.where("border").join(low, "node").select(F.col("root").alias("a"), F.col("low").alias("b")).distinct()
    cid = star_components(ties)
    df = local.where("owned").join(cid.withColumnsRenamed({"node": "root", "component": "c"}), "root", "left").select("node", F.coalesce("c", "root").alias("cid"))
    return RunResult(df, 1, [])


def buckets(df: DataFrame) -> DataFrame:
    """``cid, size, low, high`` per component."""
    return df.groupBy("cid").agg(F.count(F.lit(1)).alias("size"), F.min("node").alias("low"), F.max("node").alias("high"))
