"""Physical plans: one operator for each logical node or part of a chain or conjunction."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

from .logical import Node

#: Operators by logical kind. Probing ones evaluate one side first and restrict the other by it.
SCANS = ("scan_window", "scan_eval", "scan_index")
CHAINS = ("chain_merge", "chain_probe_right", "chain_probe_left", "chain_gap", "chain_pad_left", "chain_pad_right")
BOTHS = ("both_merge", "both_probe_right", "both_probe_left")
NEGS = ("not_materialized", "not_probe")


@dataclass(frozen=True)
class Plan:
    op: str
    node: Node  # of a part of a chain or conjunction: the whole node, with only its own kids
    kids: tuple[Plan, ...] = ()
    cost: float = field(default=0.0, compare=False)
    rows: float = field(default=0.0, compare=False)
    once: float = field(default=0.0, compare=False)  # the part of the cost that is paid once, however often the plan is probed

    def walk(self) -> Iterator[Plan]:
        yield self
        for k in self.kids:
            yield from k.walk()

    def ops(self) -> list[str]:
        return [p.op for p in self.walk()]

    def show(self, depth: int = 0) -> str:
        name = self.node.name or ""
        return "\n".join([f"{'  ' * depth}{self.op} {name} (rows {self.rows:.3g}, cost {self.cost:.3g})".replace("  (", " ("), *(k.show(depth + 1) for k in self.kids)])
