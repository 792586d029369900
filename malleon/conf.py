"""Settings of the engine in one place; nothing is global."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from malleon.operators.fd import Lattice, discover_fds
from malleon.operators.maintain import CountStateMaintainer
from malleon.operators.span import SpanTable


@dataclass(frozen=True)
class EngineConf:
    max_lhs: int | None = None
    prune: str = "R1"
    mode: str = "exact"
    state: str = "errors_only"
    empties: str = "definition"
    merge: str = "auto"
    strategy: str = "fused"
    carry: str = "all"
    watermark: str = "1 day"

    def discover(self, df: DataFrame, cols: list[str] | None = None) -> Lattice:
        return discover_fds(df, cols, max_lhs=self.max_lhs, prune=self.prune, mode=self.mode)

    def maintainer(self, df: DataFrame, id_col: str, cols: list[str]) -> CountStateMaintainer:
        return CountStateMaintainer(df, id_col, cols, state=self.state, max_lhs=self.max_lhs)

    def move_in(self, span: SpanTable, attr: str, target: str) -> SpanTable:
        return span.move_in(attr, target, empties=self.empties, strategy=self.strategy, merge=self.merge)

    def move_out(self, span: SpanTable, attr: str, target: str = "") -> SpanTable:
        return span.move_out(attr, target, empties=self.empties)

    def lift(self, span: SpanTable, attr: str, name: str) -> SpanTable:
        return span.lift(attr, name, carry=self.carry)
