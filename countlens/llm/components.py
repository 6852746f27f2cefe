"""Connected components of an edge list by minimum labels and pointer jumping, all in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written

MAX_ROUNDS = 60


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component): component is the smallest node reachable.  Only nodes with edges appear.

    Each round contracts the graph: every node hooks onto the smallest node in its neighbourhood,
    pointers are followed once, and edges are replaced by those between the nodes pointed at.  Edges
    inside one node vanish, so the edge table shrinks by a constant share at least each round, and the
    rounds are logarithmic in the longest path.  Minima are taken with map-side combination, so a node
    with very many edges costs its task one row from each other task.  Each round's tables are written
    to the shared folder: lineage stays short and lost executors cost no earlier round.
    """
    e = edges.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).where("a <> b").distinct()
    e = written(e, "edges")
    rounds: list[DataFrame] = []
    for _ in range(MAX_ROUNDS):
        if e.isEmpty():
            break
        both = e.select(F.col("a").alias("node"), F.col("b").alias("near")).unionByName(
            e.select(F.col("b").alias("node"), F.col("a").alias("near"))
        )
        hook = both.groupBy("node").agg(F.least(F.min("near"), F.first("node")).alias("up"))
        hook = written(hook, "hooks")
        jump = written(
            hook.alias("x")
            .join(hook.alias("y"), F.col("x.up") == F.col("y.node"))
            .select(F.col("x.node").alias("node"), F.col("y.up").alias("up")),
            "jumps",
        )
        rounds.append(jump)
        e = written(
            e.join(jump.select(F.col("node").alias("a"), F.col("up").alias("ua")), "a")
            .join(jump.select(F.col("node").alias("b"), F.col("up").alias("ub")), "b")
            .where("ua <> ub")
            .select(F.least("ua", "ub").alias("a"), F.greatest("ua", "ub").alias("b"))
            .distinct(),
            "edges",
        )
    else:
        raise RuntimeError("components did not settle")
    if not rounds:
        return e.select(F.col("a").alias("node"), F.col("b").alias("component")).where("1 = 0")
    # From the last round back: a node's component is that of the node its pointer ends at.
    final = rounds[-1].select("node", F.col("up").alias("component"))
    for jump in reversed(rounds[:-1]):
        final = (
            jump.join(final.select(F.col("node").alias("up"), "component"), "up", "left")
            .select("node", F.coalesce("component", "up").alias("component"))
        )
        final = written(final, "labels")
    return final
