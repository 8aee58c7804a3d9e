"""Outcomes of source selection and checks, kept across queries, by the endpoints' versions."""

from __future__ import annotations

from collections.abc import Hashable
from typing import Any

from pyspark.sql import SparkSession


class PlanCache:
    """``mode``: off, sources (counts and ASK only) or all (checks too)."""

    def __init__(self, mode: str = "all"):
        self.mode = mode
        self._kept: dict[Hashable, tuple[tuple, Any]] = {}
        self.hits = self.misses = 0

    def _on(self, kind: str) -> bool:
        return self.mode == "all" or (self.mode == "sources" and kind == "sources")

    def get(self, kind: str, key: Hashable, versions: tuple) -> Any:
        kept = self._kept.get((kind, key)) if self._on(kind) else None
        if kept and kept[0] == versions:
            self.hits += 1
            return kept[1]
        self.misses += 1
        return None

    def put(self, kind: str, key: Hashable, versions: tuple, value: Any) -> None:
        if self._on(kind):
            self._kept[kind, key] = versions, value

    def save(self, spark: SparkSession, path: str) -> None:
        """The keys and outcomes as text, for reports."""
        rows = [(k[0], str(k[1]), str(v[1])) for k, v in self._kept.items()]
        spark.createDataFrame(rows, "kind string, key string, outcome string").write.mode("overwrite").parquet(path)
