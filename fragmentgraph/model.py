"""Graphs as DataFrames: nodes (id, label) and edges (src, dst, weight)."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, functions as F

#: Kinds of the shared id space; an id is kind * 2**40 + key.
KINDS = {
    "region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "event": 7, "user": 8,
    "document": 9, "page": 10, "path": 11, "host": 12, "vector": 13, "turn": 14, "benchmark": 15,
}


def global_id(kind: str, key: Column) -> Column:
    return F.lit(KINDS[kind] << 40) + key.cast("long")


@dataclass(frozen=True)
class Graph:
    """``edges(src, dst, weight)``; an undirected graph names each edge once, in either direction."""

    edges: DataFrame
    directed: bool = False
    nodes: DataFrame | None = None

    def vertices(self) -> DataFrame:
        """``id, label``: the node table, or the ends of edges without labels."""
        if self.nodes is not None:
            return self.nodes.select("id", "label")
        ends = self.edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
        return ends.withColumn("label", F.lit(None).cast("string"))

    def arcs(self) -> DataFrame:
        """Directed edges; undirected ones in both directions."""
        e = self.edges.select("src", "dst", "weight")
        return e if self.directed else e.union(e.select("dst", "src", "weight"))


def validate(g: Graph) -> Graph:
    """Check column names and types at the edge of the library, and positive weights."""
    kinds = dict(g.edges.dtypes)
    for c in ("src", "dst"):
        if kinds.get(c) != "bigint":
            raise TypeError(f"edges.{c} must be bigint, not {kinds.get(c)}")
    if kinds.get("weight") not in ("bigint", "int", "double"):
        raise TypeError("edges.weight must be a number")
    if not g.edges.where("weight is null or weight <= 0").isEmpty():
        raise ValueError("weights must be positive")
    return g


@dataclass
class FragmentedGraph:
    """A graph dealt to ``m`` fragments; static over rounds and queries.

    ``packed``: a row per fragment with its local nodes and edges as arrays;
    ``holders(node, fid, owner)``: all fragments that hold a border node;
    ``owners(node, fid)``; ``local(fid, src, dst, weight, is_copy)``.
    """

    graph: Graph
    m: int
    shards: int
    packed: DataFrame
    holders: DataFrame
    owners: DataFrame
    local: DataFrame
    labels: dict[str, int] = field(default_factory=dict)
    cut: str = "edge"
