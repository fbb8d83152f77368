"""Declared schemas and the small result types."""

from __future__ import annotations

from dataclasses import dataclass, field

FACT = "cluster bigint, query_id bigint, ts timestamp, t1 string, a1 string, t2 string, a2 string, b1 bigint, b2 bigint, w decimal(38,0)"
EDGE = "cluster bigint, t1 string, a1 string, t2 string, a2 string, weight decimal(38,0), runs bigint, rank int"
ASSIGNMENT = "cluster bigint, tbl string, col string, method string"
ANSWER = "cluster bigint, method string, seed bigint, tbl string, col string, weight decimal(38,0), proved boolean, seconds double"

#: (t1, a1, t2, a2, weight, rank); a rank breaks ties of weight before names do.
Edge = tuple[str, str, str, str, int, int]


@dataclass
class KeyAssignment:
    """At most one hash column per table; ``members`` has weight and seconds of a portfolio's parts."""

    keys: dict[str, str]
    weight: int
    method: str
    proved_optimal: bool = False
    seconds: float = 0.0
    bound: float | None = None
    members: dict[str, tuple[int, float]] = field(default_factory=dict)

    @property
    def gap(self) -> float:
        """(bound - weight) / bound of a search that was stopped."""
        return 0.0 if self.proved_optimal or not self.bound else max(0.0, (self.bound - self.weight) / self.bound)

    def layout(self, table: str) -> tuple[str, str | None]:
        return ("hashed", self.keys[table]) if table in self.keys else ("even", None)
