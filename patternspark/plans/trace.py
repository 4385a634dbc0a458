"""What an execution did, step by step; measures are computed from traces."""

from __future__ import annotations

from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession

SCHEMA = "method string, order_id int, phase string, step int, pattern int, pos string, motif string, m long, cols int, rows long, cells long, walked long, seconds double"


@dataclass
class Step:
    method: str
    phase: str
    step: int
    pattern: int
    pos: str
    motif: str
    m: int
    cols: int
    rows: int
    seconds: float = 0.0
    order_id: int = 0

    @property
    def cells(self) -> int:
        return self.cols * self.rows


@dataclass
class Trace:
    steps: list[Step] = field(default_factory=list)
    #: Bindings per variable after each reduce step.
    bindings: list[dict[str, int]] = field(default_factory=list)
    result_rows: int | None = None
    result_cols: int = 0

    def add(self, *args, **kw) -> None:
        self.steps.append(Step(*args, **kw))

    def of(self, phase: str) -> list[Step]:
        return [s for s in self.steps if s.phase == phase]

    def order(self, phase: str = "join") -> list[int]:
        return [s.pattern for s in self.of(phase)]

    def cell_sum(self) -> int:
        """Columns times rows over the intermediates; the answer's size if nothing was joined."""
        joined = [s for s in self.steps if s.phase in ("join", "naive")]
        if joined:
            return sum(s.cells for s in joined)
        return (self.result_rows or 0) * self.result_cols

    def walked(self) -> int:
        """Edges examined: the chosen statistic of every step."""
        return sum(s.m for s in self.steps)

    def table(self, spark: SparkSession) -> DataFrame:
        rows = [{**asdict(s), "cells": s.cells, "walked": s.m} for s in self.steps]
        return spark.createDataFrame(rows, SCHEMA)
