"""What a run reports about its passes."""

from __future__ import annotations

import time
from contextlib import contextmanager
from dataclasses import dataclass, field


@dataclass
class PassReport:
    phase: str
    k: int
    seconds: float
    candidates: int | None = None
    frequent: int | None = None
    counter: str | None = None


@dataclass
class Report:
    passes: list[PassReport] = field(default_factory=list)

    @contextmanager
    def timed(self, phase: str, k: int = 0):
        entry, began = PassReport(phase, k, 0.0), time.perf_counter()
        yield entry
        entry.seconds = time.perf_counter() - began
        self.passes.append(entry)

    @property
    def total(self) -> float:
        return sum(p.seconds for p in self.passes)
