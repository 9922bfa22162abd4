"""Bin packing of components into sub-problems that fit in memory."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Items that first-fit and best-fit place in one task; larger tables are dealt into groups of about this many.
GROUP_ITEMS = 100_000


def first_fit(weights: list[int], capacity: int) -> list[int]:
    """Bin of each item, heaviest first, each into the first bin with room; a tree of rooms finds it in log time."""
    order = sorted(range(len(weights)), key=lambda i: (-weights[i], i))
    size = 1
    while size < max(1, len(weights)):
        size *= 2
    room, out = [capacity] * (2 * size), [0] * len(weights)
    for i in order:
        need, node = weights[i], 1
        if need > capacity:  # too heavy for any bin: one of its own, the first unused
            need = capacity
        while node < size:
            node = 2 * node if room[2 * node] >= need else 2 * node + 1
        out[i] = node - size
        room[node] -= need
        while node > 1:
            node //= 2
            room[node] = max(room[2 * node], room[2 * node + 1])
    return out


def best_fit(weights: list[int], capacity: int) -> list[int]:
    """Heaviest first, each into the fullest bin with room."""
    from bisect import bisect_left, insort

    order, rooms, out, bins = sorted(range(len(weights)), key=lambda i: (-weights[i], i)), [], [0] * len(weights), 0
    for i in order:
        need = min(weights[i], capacity)
        k = bisect_left(rooms, (need, -1))
        if k < len(rooms):
            left, b = rooms.pop(k)
        else:
            left, b, bins = capacity, bins, bins + 1
        out[i] = b
        insort(rooms, (left - need, b))
    return out


def next_fit(components: DataFrame, capacity: int) -> DataFrame:
    """component, bin_id: a new bin whenever the running weight would pass the capacity (heaviest first).

    One pass over a sorted list in one task; its rows are the components that are kept, two numbers each.
    """

    def run(batches):
        import pyarrow as pa

        bin_id, used = 0, 0
        for batch in batches:
            out = []
            for w in batch.column("weight").to_pylist():
                if used and used + w > capacity:
                    bin_id, used = bin_id + 1, 0
                used += w
                out.append(bin_id)
            yield pa.RecordBatch.from_arrays([batch.column("component"), pa.array(out, pa.int64())], ["component", "bin_id"])

    return components.select("component", "weight").repartition(1).sortWithinPartitions(F.desc("weight"), "component").mapInArrow(run, "component long, bin_id long")


def pack_components(components: DataFrame, capacity: int, packer: str = "first_fit", count: int | None = None) -> DataFrame:
    """component, bin_id. ``components``: component, weight; a component heavier than the capacity gets its own bin."""
    if packer == "next_fit":
        return next_fit(components, capacity)
    place = {"first_fit": first_fit, "best_fit": best_fit}[packer]
    groups = max(1, -(-(components.count() if count is None else count) // GROUP_ITEMS))

    def run(batches):
        import pyarrow as pa

        def packed(group, held):
            bins = [b * groups + group for b in place([w for _, w in held], capacity)]
            return pa.RecordBatch.from_arrays([pa.array([c for c, _ in held], pa.int64()), pa.array(bins, pa.int64())], ["component", "bin_id"])

        at, held = None, []
        for batch in batches:
            for group, component, weight in zip(*(batch.column(c).to_pylist() for c in ("_g", "component", "weight")), strict=True):
                if group != at and held:
                    yield packed(at, held)
                    held = []
                at = group
                held.append((component, weight))
        if held:
            yield packed(at, held)

    dealt = components.select("component", "weight", F.pmod(F.xxhash64("component"), F.lit(groups)).cast("int").alias("_g"))
    return dealt.repartition("_g").sortWithinPartitions("_g", F.desc("weight"), "component").mapInArrow(run, "component long, bin_id long")


def bin_stats(components: DataFrame, bins: DataFrame, capacity: int) -> DataFrame:
    """bins, mean fill in basis points, over_capacity."""
    used = components.join(bins, "component").groupBy("bin_id").agg(F.sum("weight").alias("used"))
    return used.agg(F.count("*").alias("bins"), F.floor(F.sum("used") * 10000 / (F.count("*") * capacity)).cast("long").alias("fill_bp"), F.coalesce(F.sum((F.col("used") > capacity).cast("long")), F.lit(0)).cast("long").alias("over_capacity"))


def bins_in_order(assignment: DataFrame) -> DataFrame:
    """Bins with their components, for reports."""
    return assignment.groupBy("bin_id").agg(F.count("*").alias("n_files"), F.countDistinct("component").alias("components")).withColumn("rank", F.row_number().over(Window.orderBy(F.desc("n_files"), "bin_id")))
