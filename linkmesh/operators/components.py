"""Connected components by contraction: forests first, then rounds on shrinking edges.

1. Each task contracts its share of the edges, a bounded number at a time, to a spanning
   forest of stars, in arrays: dense graphs shrink to about their nodes.
2. Up to ``ONE_TASK`` edges that are left are contracted once more in one task.
3. More edges are numbered: nodes become longs. In each round every node hooks to the
   neighbour, or itself, with the smallest hash of (number, round), edges are renamed to the
   nodes that their ends hooked to, and loops and repeats go. The random order makes the
   number of nodes fall by a constant factor whatever the graph, long chains included. The
   hooks of each round are kept; when at most ``ONE_TASK`` edges are left they are settled in
   one task, and the hooks are followed back, last round first, so that all rounds together
   cost a small multiple of the first.

All joins read staged tables on both sides, so that the adaptive planner can split hot nodes
(one node may be an end of a third of all edges); all groupings are minima that combine
before the shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from linkmesh.staging import Stage

#: Edges that one task settles, and that a task contracts at a time.
ONE_TASK = 1 << 20
_ROWS = 100_000


def contract(a: pa.Array, b: pa.Array) -> tuple[pa.Array, pa.Array]:
    """(node, smallest node of its component), nodes ascending, of edges between the two arrays."""
    nodes = pc.unique(pa.chunked_array([a, b]))
    nodes = nodes.take(pc.sort_indices(nodes))
    p, q = (pc.index_in(x, value_set=nodes).to_numpy(zero_copy_only=False).astype(np.int64) for x in (a, b))
    label = np.arange(len(nodes))
    while len(p):
        np.minimum.at(label, np.maximum(p, q), np.minimum(p, q))
        while True:  # follow the labels to their roots
            further = label[label]
            if (further == label).all():
                break
            label = further
        p, q = label[p], label[q]
        apart = p != q
        p, q = p[apart], q[apart]
    return nodes, nodes.take(pa.array(label))


def forest(edges: DataFrame, loops: bool) -> DataFrame:
    """(a, b) of edges (a, b): in each task, every node with the smallest of its component; roots, if ``loops``, with themselves."""
    kind = edges.schema["a"].dataType.simpleString()

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[pa.Array, pa.Array]] = []

        def flush() -> tuple[pa.Array, pa.Array]:
            node, label = contract(*[pa.concat_arrays(x) for x in zip(*held)])
            if not loops:
                keep = pc.not_equal(node, label)
                node, label = node.filter(keep), label.filter(keep)
            return node, label

        def given(node: pa.Array, label: pa.Array) -> Iterator[pa.RecordBatch]:
            for at in range(0, len(node), _ROWS):
                yield pa.RecordBatch.from_arrays([node.slice(at, _ROWS), label.slice(at, _ROWS)], names=["a", "b"])

        for batch in batches:
            held.append((batch.column(0), batch.column(1)))
            if sum(len(x) for x, _ in held) >= ONE_TASK:
                # What the forest does not shrink to half goes on as it is; the rest meets more edges.
                held = [flush()]
                if len(held[0][0]) > ONE_TASK // 2:
                    yield from given(*held[0])
                    held = []
        if held:
            yield from given(*flush())

    return edges.select("a", "b").mapInArrow(scan, f"a {kind}, b {kind}")


def _hooks(edges: DataFrame, stage: Stage) -> tuple[list[DataFrame], DataFrame]:
    """Hooks (a, b) of each round, and the edges that are left, of numbered edges without loops."""
    rounds, size = [], None
    while size is None or size > ONE_TASK:
        turn = F.lit(len(rounds))
        both = edges.unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        near = both.groupBy("a").agg(F.min(F.struct(F.xxhash64("b", turn).alias("h"), "b")).alias("x"))
        own = F.struct(F.xxhash64("a", turn).alias("h"), F.col("a").alias("b"))
        hook = stage.put(near.select("a", F.least("x", own)["b"].alias("b")), f"hooks{len(rounds)}")
        rounds.append(hook)
        once = stage.put(edges.join(hook.select("a", F.col("b").alias("ha")), "a").select("b", "ha"), f"half{len(rounds)}")
        named = once.join(hook.select(F.col("a").alias("b"), F.col("b").alias("hb")), "b").where("ha != hb")
        fresh = stage.put(named.select(F.least("ha", "hb").alias("a"), F.greatest("ha", "hb").alias("b")).distinct(), f"edges{len(rounds)}")
        stage.drop(once, edges)
        edges, size = fresh, fresh.count()
    return rounds, edges


def connected_components(edges: DataFrame, a: str, b: str, stage: Stage) -> DataFrame:
    """Return (node, label): label is the smallest node of the component.

    ``edges`` may hold either direction, repeats, self loops (which keep their node as a
    component of one) and nulls (dropped). An empty input gives an empty result.
    """
    pairs = edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a is not null and b is not null")
    first = stage.put(forest(pairs, True), "forest")
    if first.count() <= ONE_TASK:
        return stage.put(forest(first.coalesce(1), True), "components").select(F.col("a").alias("node"), F.col("b").alias("label"))
    nodes = first.select("a").unionAll(first.select("b")).distinct().select(F.col("a").alias("node"))
    nodes = stage.put(nodes.withColumn("n", F.monotonically_increasing_id()), "nodes")
    tree = first.where("a != b").distinct()
    once = stage.put(tree.join(nodes.select(F.col("node").alias("a"), F.col("n").alias("na")), "a").select("b", "na"), "numbered")
    numbered = stage.put(once.join(nodes.select(F.col("node").alias("b"), F.col("n").alias("nb")), "b").select(F.col("na").alias("a"), F.col("nb").alias("b")), "tree")
    rounds, left = _hooks(numbered, stage)
    roots = stage.put(forest(left.coalesce(1), False), "roots")
    for hook in reversed(rounds):
        step = hook.select("a", F.col("b").alias("h")).join(roots.select(F.col("a").alias("h"), F.col("b").alias("r")), "h", "left")
        roots = stage.put(step.select("a", F.coalesce("r", "h").alias("b")), "roots")
    placed = nodes.join(roots, nodes.n == roots.a, "left").select("node", F.coalesce("b", "n").alias("root"))
    placed = stage.put(placed, "placed")
    lowest = stage.put(placed.groupBy("root").agg(F.min("node").alias("label")), "lowest")
    return stage.put(placed.join(lowest, "root").select("node", "label"), "components")
