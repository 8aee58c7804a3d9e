"""What a query did: logical requests, rows and bytes moved, cardinalities, phases, shape of the plan."""

from __future__ import annotations

import time
from collections import Counter
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field
from enum import Enum


class Outcome(Enum):
    OK = "ok"
    TIMEOUT = "timeout"
    MEMORY = "out of memory"
    ERROR = "runtime error"
    ZERO = "zero-result error"
    UNSUPPORTED = "unsupported"


@dataclass
class Trace:
    requests: Counter = field(default_factory=Counter)  #: by kind: ask, check, count, subquery, bound
    per_endpoint: Counter = field(default_factory=Counter)
    waves: list[dict[int, int]] = field(default_factory=list)  #: requests of each endpoint in steps that follow each other
    shipped: Counter = field(default_factory=Counter)  #: rows that left the endpoints, by subquery
    moved: Counter = field(default_factory=Counter)  #: their bytes, as Spark keeps them
    seconds: Counter = field(default_factory=Counter)  #: by phase: sources, analysis, execution
    cards: dict[str, float] = field(default_factory=dict)
    estimates: list[tuple[str, int, float, int]] = field(default_factory=list)  #: subquery, patterns, estimate, actual
    checks: int = 0
    check_bound: int = 0
    plan: dict = field(default_factory=dict)
    preprocess_s: float = 0.0

    def ask(self, kind: str, endpoints, each: int = 1) -> None:
        wave = {ep: each for ep in endpoints}
        self.requests[kind] += sum(wave.values())
        self.per_endpoint.update(wave)
        self.waves.append(wave)

    @contextmanager
    def phase(self, name: str) -> Iterator[None]:
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] += time.perf_counter() - began

    def total_requests(self) -> int:
        return sum(self.requests.values())


def q_error(estimate: float, actual: float) -> float:
    """max(e/a, a/e); 1 if both are 0, infinite if one is."""
    if estimate == actual:
        return 1.0
    if not estimate or not actual:
        return float("inf")
    return max(estimate / actual, actual / estimate)


def network_seconds(trace: Trace, links: dict[int, tuple[float, float]], row_bytes: int = 64) -> float:
    """Simulated network time: of each wave its slowest endpoint's round trips; and what was shipped over the mean link.

    ``row_bytes`` is for rows whose bytes weren't measured.
    """
    trips = sum(max((n * links[ep][0] / 1000 for ep, n in wave.items()), default=0.0) for wave in trace.waves)
    mbps = sum(link[1] for link in links.values()) / max(len(links), 1)
    moved = sum(trace.moved.values()) or sum(trace.shipped.values()) * row_bytes
    return trips + moved * 8 / (mbps * 1e6)
