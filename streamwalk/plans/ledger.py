"""What a run costs: passes over the edges, words of working space, progress per pass."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "run_id string, purpose string, passes long, peak_rows long, peak_words long, progress long"


@dataclass
class Ledger:
    """Passes and peaks by purpose: stats, anchors, hops, repair, step, final, reconstruct, walkers."""

    run_id: str = "run"
    entries: dict = field(default_factory=dict)
    rounds: list = field(default_factory=list)  # (active walkers, progress) of each repair pass
    shortages: int = 0
    phases: list = field(default_factory=list)  # (phase, walks, hop walks)
    probes: list = field(default_factory=list)  # lengths tried by a search

    def add(self, purpose: str, passes: int = 0, rows: int = 0, width: int = 1, progress: int = 0) -> None:
        e = self.entries.setdefault(purpose, {"passes": 0, "peak_rows": 0, "peak_words": 0, "progress": 0})
        e["passes"] += passes
        e["progress"] += progress
        e["peak_rows"], e["peak_words"] = max(e["peak_rows"], rows), max(e["peak_words"], rows * width)

    def merge(self, entries: dict, rounds: list, phases: list, shortages: int) -> None:
        """Adds what a task has counted on its own."""
        for purpose, x in entries.items():
            self.add(purpose, passes=x["passes"], progress=x["progress"])
            e = self.entries[purpose]
            e |= {k: max(e[k], x[k]) for k in ("peak_rows", "peak_words")}
        self.rounds += [tuple(r) for r in rounds]
        self.phases += [tuple(p) for p in phases]
        self.shortages += shortages

    def passes(self, *purposes: str) -> int:
        return sum(e["passes"] for p, e in self.entries.items() if not purposes or p in purposes)

    def words(self) -> int:
        return sum(e["peak_words"] for e in self.entries.values())

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(self.run_id, p, e["passes"], e["peak_rows"], e["peak_words"], e["progress"]) for p, e in sorted(self.entries.items())]
        return spark.createDataFrame(rows, SCHEMA)
