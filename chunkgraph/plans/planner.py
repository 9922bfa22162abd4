"""Choices that depend on measured statistics, with a record of why each was made."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgraph.config import MatchSpec, PartitionSpec, with_changes

#: Pair rows per edge above which posting blocks replace the self-join.
MANY_PAIRS = 50
#: Share of files that must be out of reach before partitioning pays.
PRUNE_SHARE = 0.2


@dataclass
class Planner:
    files: int
    edges: int
    pair_rows: int
    alone: int
    max_degree: int
    match: MatchSpec
    prune: bool = False
    decisions: list[str] = field(default_factory=list)

    @classmethod
    def measure(cls, edges: DataFrame, match: MatchSpec, degrees: DataFrame | None = None, known: tuple[int, int] | None = None) -> Planner:
        """One pass over the edges: degrees (``d`` of each chunk) give the pair rows that a self-join would make.

        ``known``: numbers of files and edges; then ``degrees`` need not have the chunks of one file.
        """
        degrees = edges.groupBy("digest").agg(F.count("*").alias("d")) if degrees is None else degrees
        row = degrees.agg(F.sum("d").alias("edges"), F.sum(F.col("d") * (F.col("d") - 1) / 2).alias("pairs"), F.max("d").alias("most"), F.sum((F.col("d") == 1).cast("long")).alias("alone")).first()
        n, alone = int(row["edges"] or 0), int(row["alone"] or 0)
        if known is None:
            files = edges.select("file_id").distinct().count()
        else:
            files, alone = known[0], alone + known[1] - n
            n = known[1]
        out = cls(files, n, int(row["pairs"] or 0), alone, int(row["most"] or min(n, 1)), match)
        out.choose()
        return out

    def choose(self) -> None:
        if self.match.strategy == "prefix":
            self.decisions.append("no partition: rare chunks find the pairs, so that chunks of one file and chunks of very many make none")
            self.decisions.append(f"prefix: a self-join would make {self.pair_rows} pair rows for {self.edges} edges")
            return
        self.prune = bool(self.edges) and self.alone >= PRUNE_SHARE * self.edges
        self.decisions.append(f"{'partition' if self.prune else 'no partition'}: {self.alone} of {self.edges} edges have a chunk of one file")
        if self.match.strategy == "merge" and self.pair_rows > MANY_PAIRS * max(1, self.edges):
            self.match = with_changes(self.match, strategy="postings")
            self.decisions.append(f"posting blocks: {self.pair_rows} pair rows for {self.edges} edges, greatest degree {self.max_degree}")
        else:
            self.decisions.append(f"{self.match.strategy}: {self.pair_rows} pair rows for {self.edges} edges")

    def partitions(self, part: PartitionSpec) -> bool:
        """Whether to partition: worth it, and no chunk is beyond the cap unless such chunks are to count nowhere."""
        cap = part.cap(self.files)
        if self.prune and self.max_degree > cap and part.stop_scope != "everywhere":
            self.decisions.append(f"no partition after all: a chunk is in {self.max_degree} files, beyond the cap of {cap}")
            return False
        return self.prune
