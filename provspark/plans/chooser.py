"""Which search to run, from sizes: exact while its work is affordable, cells beyond, and product codes where the bank's bytes are not."""

from __future__ import annotations

from dataclasses import dataclass
from math import sqrt


@dataclass(frozen=True)
class Plan:
    search: str
    k: int
    nlist: int
    nprobe: int
    work: float
    why: str

    def explain(self) -> str:
        return f"{self.search}: k={self.k}, nlist={self.nlist}, nprobe={self.nprobe}, about {self.work:.3g} multiply-adds; {self.why}"


def plan_search(queries: int, entries: int, width: int, k: int = 32, attribution: bool = True, budget: float = 1e13, memory: float = 1e14, bytes_each: int | None = None) -> Plan:
    """queries and entries: rows of both sides. Without attribution only the best neighbour is needed, so k is 1."""
    k = k if attribution else 1
    exact = float(queries) * entries * width
    if exact <= budget:
        return Plan("exact", k, 0, 0, exact, "all pairs are affordable")
    nlist = max(1, int(sqrt(entries)))
    # as many cells as the budget allows
    nprobe = max(1, min(nlist, int((budget / (float(queries) * width) - nlist) * nlist / entries)))
    work = float(queries) * (nlist + nprobe * entries / nlist) * width
    stored = entries * (bytes_each or 4 * width)
    if stored > memory:
        return Plan("ivfpq", k, nlist, nprobe, work, f"{stored:.3g} bytes of fingerprints are too many; codes take a sixteenth or less")
    return Plan("ivf", k, nlist, nprobe, work, "all pairs are too many")
