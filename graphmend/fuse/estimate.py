"""Sizes of graphs and of star tables before they are matched: what the fusing and scheduling decisions weigh."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, functions as F

from ..match.reach import COMPARE
from ..model.graph import PropertyGraph
from .split import FusedStar, HalfRule


def graph_size(graph: PropertyGraph) -> int:
    """Vertices and edges; an edge is a vertex' filled foreign key, so one count per label (from file footers) bounds both."""
    return _size(graph, {label: found[0] for label, found in _aggregated(graph, {}).items()})


def _size(graph: PropertyGraph, rows: dict[str, float]) -> int:
    return int(sum(rows[label] for label in graph.vertices) + sum(rows[e.source] for e in graph.edges.values()))


def _aggregated(graph: PropertyGraph, asked: dict[str, dict[tuple, Column]]) -> dict[str, list[float]]:
    """Rows, then the aggregates asked for, of every label: one query, whose labels are read side by side."""
    one = lambda label: [F.count("*"), *asked.get(label, {}).values()]
    parts = [graph.table(label).agg(F.array(*[c.cast("double") for c in one(label)]).alias("found")).select(F.lit(label).alias("label"), "found") for label in {**graph.vertices, **asked}]
    return {row["label"]: row["found"] for row in reduce(DataFrame.unionByName, parts).collect()}


@dataclass
class Statistics:
    """Rows of each label, share of centres that have an arm, leaves per centre, share that meets a constant.

    One aggregate per label, all in one query, reads only the columns asked for; distinct counts
    are approximate (2 % error), so nothing is shuffled but sketches.
    """

    size: int
    rows: dict[str, int] = field(default_factory=dict)
    present: dict[tuple, float] = field(default_factory=dict)
    leaves: dict[tuple, float] = field(default_factory=dict)
    share: dict[tuple, float] = field(default_factory=dict)

    @classmethod
    def of(cls, graph: PropertyGraph, halves: list[HalfRule]) -> Statistics:
        asked: dict[str, dict[tuple, object]] = {}
        for half in halves:
            asked.setdefault(half.center, {})
            for slot, arm in zip(half.slots, half.arms, strict=True):
                key = (half.center, slot[0])
                first = arm.steps[0] if arm.steps else None
                if first is None:
                    asked[half.center]["present", key] = F.count(graph.attribute(half.center, arm.attribute))
                elif first.along:
                    asked[half.center]["present", key] = F.count(graph.edges[first.edge].column)
                else:
                    edge = graph.edges[first.edge]
                    label = asked.setdefault(edge.source, {})
                    label["linked", key] = F.approx_count_distinct(edge.column, 0.02)
                    label["links", key] = F.count(edge.column)
            for slot, test in half.unary:
                arm = dict(zip(half.slots, half.arms, strict=True))[slot]
                label = arm.steps[-1].label if arm.steps else half.center
                met = COMPARE[test.op](F.col(graph.attribute(label, arm.attribute)), F.lit(test.constant))
                asked.setdefault(label, {})["share", (half.center, slot[0], test.op, test.constant)] = F.count_if(met)
        found = _aggregated(graph, asked)
        out = cls(_size(graph, {label: numbers[0] for label, numbers in found.items()}))
        for label, wanted in asked.items():
            n, *numbers = found[label]
            out.rows[label] = int(n)
            for (what, key), number in zip(wanted, numbers, strict=True):
                held = {"present": out.present, "share": out.share}.get(what)
                if held is not None:
                    held[key] = number / max(1, n)
                elif what == "linked":
                    out.present[key] = number  # centres; made a share below
                else:
                    out.leaves[key] = number
        for key, links in out.leaves.items():
            centres = max(1.0, out.present[key])
            out.leaves[key] = links / centres
            out.present[key] = min(1.0, centres / max(1, out.rows[key[0]]))
        return out

    def rows_of(self, star: FusedStar) -> float:
        """Estimated rows: the label's, times the rarest required arm, times every shared constant's share."""
        rare = min((self.present.get((star.center, slot[0]), 1.0) for slot in star.shared_slots), default=1.0)
        out = self.rows.get(star.center, 1) * rare
        for slot, op, constant in star.shared_tests:
            if not dict(star.whole)[slot].steps or dict(star.whole)[slot].single:
                out *= self.share.get((star.center, slot[0], op, constant), 1.0)
        return out

    def bytes_of(self, star: FusedStar) -> float:
        """Estimated bytes: 16 a row and 8 a value, lists with their mean length."""
        per = 16.0 + sum(8.0 * self.leaves.get((star.center, slot[0]), 1.0) for slot, _ in star.whole)
        return self.rows_of(star) * per
