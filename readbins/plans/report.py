"""What a run reports: rows, sweeps, seconds, load."""

from __future__ import annotations

from dataclasses import dataclass, field

from readbins.schema import TRIPLE_BYTES


@dataclass
class RunReport:
    variant: str = ""
    layout: str = ""
    seconds: float = 0.0
    load_seconds: float = 0.0
    sweeps: list[dict] = field(default_factory=list)
    load: list[dict] = field(default_factory=list)
    settled_paths: list[str] = field(default_factory=list)

    @property
    def sweeps_used(self) -> int:
        return len(self.sweeps)

    @property
    def initial_triples(self) -> int:
        return self.sweeps[0]["rows"] if self.sweeps else 0

    @property
    def bytes(self) -> int:
        return self.initial_triples * TRIPLE_BYTES

    @property
    def peak_bytes_ratio(self) -> float:
        """Most bytes of live rows that any sweep wrote against the first."""
        held = [s.get("bytes", 0) for s in self.sweeps]
        return max(held, default=0) / max(1, held[0] if held else 0)

    def search_seconds(self) -> tuple[float, float]:
        """Of a search by seeds: seconds of the largest component, and the mean of all others."""
        ordered = sorted(self.sweeps, key=lambda s: -s.get("members", 0))
        others = [s["seconds"] for s in ordered[1:]]
        return (ordered[0]["seconds"] if ordered else 0.0), (sum(others) / len(others) if others else 0.0)

    @property
    def peak_ratio(self) -> float:
        """Most live rows of any sweep against the first."""
        return max((s["rows"] for s in self.sweeps), default=0) / max(1, self.initial_triples)


@dataclass
class LabelResult:
    labels: object
    report: RunReport
