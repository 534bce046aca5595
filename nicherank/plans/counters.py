"""Work counters of a search: what a method aggregates, and how often it asks."""

from __future__ import annotations

from dataclasses import asdict, dataclass, field


@dataclass
class Counters:
    method: str = ""
    cells_aggregated: int = 0
    objects_aggregated: int = 0
    cells_in_footprint: int = 0
    cells_skipped: int = 0
    objects_dropped: int = 0
    tuples_scanned: int = 0
    jobs: int = 0
    seconds: float = 0.0
    notes: list[str] = field(default_factory=list)

    def row(self) -> dict:
        return asdict(self) | {"notes": "; ".join(self.notes)}
