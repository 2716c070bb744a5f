"""Choices made from cheap statistics; each can be switched off by not calling it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, functions as F

from .. import partition
from ..model import FragmentedGraph, Graph
from ..programs.simulation import prune_labels

#: Bytes of mail that may be broadcast to the fragments' side of a join.
BROADCAST_MAIL = 8 << 20


def edge_span(g: Graph, parts: int = 16) -> float:
    """Share of edges (between ids of one kind) whose ends fall into one of ``parts`` equal id ranges."""
    owners = partition.by_range(g, parts)
    e = g.edges.join(owners.toDF("src", "a"), "src").join(owners.toDF("dst", "b"), "dst")
    return e.agg(F.avg((F.col("a") == F.col("b")).cast("double"))).first()[0] or 0.0


def choose_partitioner(g: Graph, parts: int = 16, least: float = 0.5) -> Callable[[Graph, int], DataFrame]:
    """Ranges if id order predicts neighbours, else label propagation on lean graphs and hash on dense ones."""
    if edge_span(g, parts) >= least:
        return partition.by_range
    edges, nodes = g.edges.count(), g.vertices().count()
    return partition.by_label_propagation if edges <= 3 * nodes else partition.by_hash


def choose_route_join(mail: DataFrame, rows: int, row_bytes: int = 24) -> DataFrame:
    """Broadcast mail whose counted size allows it; otherwise leave the join to the planner."""
    return F.broadcast(mail) if rows * row_bytes <= BROADCAST_MAIL else mail


def active_shards(fg: FragmentedGraph, mail: DataFrame) -> DataFrame:
    """Shards with mail: a join on ``shard`` lets a partitioned store skip the others."""
    return mail.select((F.col("fid") % fg.shards).alias("shard")).distinct()


__all__ = ["edge_span", "choose_partitioner", "choose_route_join", "active_shards", "prune_labels"]
