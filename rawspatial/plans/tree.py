"""Physical plans as small trees: operators, the grain on each edge, pipelines between barriers."""

from __future__ import annotations

import dataclasses
from collections.abc import Callable

from pyspark.sql import DataFrame

#: Grains from most to least parallel.
GRAINS = ("point", "edge", "ring", "shape")


@dataclasses.dataclass
class Node:
    """accepts: grains that the operator can work at; run: DataFrames of the inputs -> DataFrame; barrier: needs all input first."""

    name: str
    accepts: tuple[str, ...]
    run: Callable[..., DataFrame]
    inputs: tuple[Node, ...] = ()
    barrier: bool = False

    def grain(self, child: Node) -> str:
        """The lowest grain that both ends of the edge accept."""
        return next(g for g in GRAINS if g in self.accepts and g in child.accepts)


@dataclasses.dataclass
class PhysicalPlan:
    root: Node

    def pipelines(self) -> list[list[str]]:
        """Linear sections cut at barriers, inputs first."""
        out: list[list[str]] = []

        def walk(node: Node) -> list[str]:
            mine: list[str] = []
            for k, child in enumerate(node.inputs):
                inner = walk(child)
                if node.barrier or k:
                    out.append(inner)
                else:
                    mine = inner
            return [*mine, node.name]

        out.append(walk(self.root))
        return out

    def build(self) -> DataFrame:
        """One DataFrame; Spark fuses narrow operators into stages and cuts at exchanges."""

        def make(node: Node) -> DataFrame:
            return node.run(*map(make, node.inputs))

        return make(self.root)


def containment_plan(read: Callable[[], DataFrame], keep: Callable[[DataFrame], DataFrame], finish: Callable[[DataFrame], DataFrame]) -> PhysicalPlan:
    source = Node("parse", ("point", "edge", "ring", "shape"), read)
    chosen = Node("filter", ("edge", "ring", "shape"), keep, (source,))
    return PhysicalPlan(Node("aggregate", ("edge", "ring", "shape"), finish, (chosen,)))


def join_plan(left: Callable[[], DataFrame], right: Callable[[], DataFrame], join: Callable[[DataFrame, DataFrame], DataFrame], finish: Callable[[DataFrame], DataFrame]) -> PhysicalPlan:
    sides = tuple(Node(n, ("shape",), f) for n, f in (("parse left", left), ("parse right", right)))
    joined = Node("grid join", ("shape",), join, sides, barrier=True)
    return PhysicalPlan(Node("finish", ("shape",), finish, (joined,)))
