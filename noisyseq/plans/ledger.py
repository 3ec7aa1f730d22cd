"""What a mining run costs: passes over the full database, patterns counted in them, time, CPU of the counting tasks."""

from __future__ import annotations

import time
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from noisyseq.functions.compat import Blocks, Table
from noisyseq.functions.lattice import Pattern
from noisyseq.operators import match


@dataclass
class Scan:
    scan: int
    phase: str
    round: int
    probes: int
    rows: int
    wall_ms: int
    cpu_ms: int = 0


@dataclass
class ScanLedger:
    """Counts every complete pass over the database, whatever is cached."""

    rows: int = 0
    scans: list[Scan] = field(default_factory=list)

    def note(self, phase: str, round_: int, probes: int, began: float, cpu: float = 0.0) -> None:
        self.scans.append(Scan(len(self.scans) + 1, phase, round_, probes, self.rows, int(1000 * (time.time() - began)), int(1000 * cpu)))

    @property
    def passes(self) -> int:
        return len(self.scans)

    @property
    def probes(self) -> int:
        return sum(s.probes for s in self.scans)

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(s.scan, s.phase, s.round, s.probes, s.rows, s.wall_ms, s.cpu_ms) for s in self.scans]
        return spark.createDataFrame(rows, "scan int, phase string, round int, probes long, rows long, wall_ms long, cpu_ms long")


@dataclass
class Database:
    """A sequence database with its matrix, its size and the ledger that its passes are noted in."""

    frame: DataFrame
    matrix: Table | Blocks
    n: int
    budget: int = 2000
    ledger: ScanLedger = field(default_factory=ScanLedger)

    def count(self, patterns: Iterable[Pattern], phase: str, round_: int = 0) -> dict[Pattern, float]:
        """Exact match of each pattern; one pass for each ``budget`` of them and block of the matrix. A row for each pattern reaches the driver."""
        own, out = sorted(set(patterns)), {}
        self.ledger.rows = self.n
        for i in range(0, len(own), self.budget):
            for part, table in self.matrix.parts(own[i : i + self.budget]):
                began, cpu = time.time(), self.frame.sparkSession.sparkContext.accumulator(0.0)
                out |= {p: total / max(self.n, 1) for p, (total, _, _) in match.measured(self.frame, part, table, cpu).items()}
                self.ledger.note(phase, round_, len(part), began, cpu.value)
        return out
