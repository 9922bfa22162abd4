"""Connected components of an edge table.

Three engines give the same labels (the smallest node of each component):

- ``stars``: every round first links each node's larger neighbours to its smallest one, then its smaller neighbours to
  its smallest one; labels stop moving after a number of rounds that grows with the logarithm of the diameter. Each
  round is written to the shared folder. For any size.
- ``forest``: each task first reduces its edges to a spanning forest in its own union-find; what is left is joined by one
  task if it is at most ``FOREST_EDGES``, else by ``stars``.
- ``local``: one union-find over compact arrays in a single task, for edge tables of a checked size.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgraph.storage import stored

LOCAL_EDGES = 5_000_000
FOREST_EDGES = 300_000


class UnionFind:
    """Union by smaller label with path halving."""

    def __init__(self):
        self.parent: dict[int, int] = {}

    def find(self, x: int) -> int:
        p = self.parent
        p.setdefault(x, x)
        while p[x] != x:
            p[x] = x = p[p[x]]
        return x

    def union(self, a: int, b: int) -> bool:
        a, b = self.find(a), self.find(b)
        if a == b:
            return False
        self.parent[max(a, b)] = min(a, b)
        return True


def spanning_forest(edges: DataFrame, limit: int = 500_000) -> DataFrame:
    """Edges (node, smallest node of its tree within the task); a union-find is emptied when it holds ``limit`` nodes."""

    def run(batches):
        import pyarrow as pa

        def rows(held):
            found = [(held.find(x), x) for x in list(held.parent)]
            found = [(r, x) for r, x in found if r != x]
            return pa.RecordBatch.from_arrays([pa.array([f[k] for f in found], pa.int64()) for k in (0, 1)], ["a", "b"])

        held = UnionFind()
        for batch in batches:
            for a, b in zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), strict=True):
                held.union(a, b)
            if len(held.parent) > limit:
                yield rows(held)
                held = UnionFind()
        yield rows(held)

    return edges.mapInArrow(run, "a long, b long")


def _stars(edges: DataFrame, most_rounds: int) -> DataFrame:
    """(a, b) with a < b, every a being a root."""
    for _ in range(most_rounds):
        # large star: larger neighbours go to the smallest of the neighbourhood
        both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select((F.col("a") + 0 * F.col("m")).alias("of"), F.least("a", "m").alias("m"))
        large = both.join(least, F.col("a") == F.col("of")).where("b > a").select(F.col("m").alias("a"), "b").where("a < b").distinct()
        # small star: smaller neighbours, and the node itself, go to the smallest
        down = large.select(F.col("b").alias("a"), F.col("a").alias("b"))
        least = down.groupBy("a").agg(F.min("b").alias("m")).select((F.col("a") + 0 * F.col("m")).alias("of"), "m")
        small = down.join(least, F.col("a") == F.col("of"))
        step = small.select(F.col("m").alias("a"), F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("b"))
        edges = stored(step.distinct(), "components")
        # settled when every node that has a parent has one, and is nobody's parent
        ends = edges.select("a", "b").withColumn("x", F.explode(F.array(F.struct(F.col("a").alias("node"), F.lit(1).alias("up"), F.lit(0).alias("down")), F.struct(F.col("b").alias("node"), F.lit(0).alias("up"), F.lit(1).alias("down")))))
        loose = ends.groupBy("x.node").agg(F.max("x.up").alias("up"), F.sum("x.down").alias("down")).where("down > 1 or (down > 0 and up > 0)")
        if loose.limit(1).count() == 0:
            return edges
    raise RuntimeError(f"components did not settle in {most_rounds} rounds")


def connected_components(edges: DataFrame, engine: str = "forest", most_rounds: int = 60) -> DataFrame:
    """node, component for each node of ``edges`` (a, b); loops and repeated edges are allowed, nulls are ignored."""
    clean = edges.select(F.least("a", "b").cast("long").alias("a"), F.greatest("a", "b").cast("long").alias("b")).where("a is not null and b is not null and a <> b")
    loops = edges.where("a = b").select(F.col("a").cast("long").alias("node"), F.col("a").cast("long").alias("component"))
    if engine == "local":
        if clean.limit(LOCAL_EDGES + 1).count() > LOCAL_EDGES:
            raise ValueError(f"more than {LOCAL_EDGES} edges: use the stars or forest engine")
        tree = spanning_forest(clean.coalesce(1), 1 << 62)
    elif engine in ("stars", "forest"):
        tree = stored(spanning_forest(clean) if engine == "forest" else clean.distinct(), "components")
        if engine == "forest" and tree.limit(FOREST_EDGES + 1).count() <= FOREST_EDGES:
            tree = spanning_forest(tree.coalesce(1), 1 << 62)
        else:
            tree = _stars(tree, most_rounds)
    else:
        raise ValueError(f"unknown engine {engine}")
    labelled = tree.select(F.col("b").alias("node"), F.col("a").alias("component")).union(tree.select(F.col("a").alias("node"), F.col("a").alias("component")))
    return labelled.union(loops).groupBy("node").agg(F.min("component").alias("component"))
