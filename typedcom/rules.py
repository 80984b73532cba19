"""Rules on neighbour counts, and sets of them."""

from __future__ import annotations

import re
from collections import defaultdict
from dataclasses import dataclass, replace


@dataclass(frozen=True, order=True)
class Rule:
    """Every vertex labelled src needs at least k neighbours labelled dst; via and direction narrow the edges that count."""

    src: str
    dst: str
    k: int
    via: str | None = None
    direction: str = "any"

    def __post_init__(self):
        if self.k < 1:
            raise ValueError(f"k must be at least 1: {self}")
        if self.direction not in ("any", "out", "in"):
            raise ValueError(f"direction is any, out or in: {self}")


class RuleSet:
    """Rules and the labels concerned; vertices of other labels are never part of a community."""

    def __init__(self, rules, concerned=()):
        best: dict = {}
        for r in rules:  # the same pair twice: the larger k holds
            key = (r.src, r.dst, r.via, r.direction)
            best[key] = max(best.get(key, r), r, key=lambda x: x.k)
        self.rules = tuple(sorted(best.values(), key=lambda r: (r.src, r.dst, r.via or "", r.direction)))
        self.concerned = tuple(sorted({*concerned, *(x for r in self.rules for x in (r.src, r.dst))}))

    @classmethod
    def of(cls, text: str, concerned=()) -> "RuleSet":
        """From text such as "A>B 2, B>A 1"."""
        return cls([Rule(*m.group(1, 2), int(m.group(3))) for m in re.finditer(r"([^\s,>]+)>([^\s,>]+) (\d+)", text)], concerned)

    @classmethod
    def core(cls, k: int, label: str = "*") -> "RuleSet":
        """One label, one rule: the community of minimum degree k."""
        return cls([Rule(label, label, k)])

    def by_label(self) -> dict[str, list[tuple[str, int]]]:
        out = defaultdict(list)
        for r in self.rules:
            out[r.src].append((r.dst, r.k))
        return dict(out)

    def cardinality(self) -> dict[str, int]:
        """Sum of k over the rules of each concerned label."""
        out = dict.fromkeys(self.concerned, 0)
        for r in self.rules:
            out[r.src] += r.k
        return out

    def avg_cardinality(self) -> float:
        c = self.cardinality()
        return sum(c.values()) / len(c) if c else 0.0

    def relaxed(self) -> "RuleSet":
        """A largest k lowered by one (the first in order); a rule at 1 goes, its labels stay concerned."""
        if not self.rules:
            return self
        top = max(self.rules, key=lambda r: r.k)
        top = next(r for r in self.rules if r.k == top.k)
        rest = [r for r in self.rules if r != top] + ([replace(top, k=top.k - 1)] if top.k > 1 else [])
        return RuleSet(rest, self.concerned)

    def rows(self) -> list[tuple[str, str, int]]:
        return [(r.src, r.dst, r.k) for r in self.rules]

    def frame(self, spark):
        return spark.createDataFrame(self.rows(), "src_label string, dst_label string, k int")

    def __repr__(self) -> str:
        return "RuleSet(" + ", ".join(f"{r.src}>{r.dst} {r.k}" for r in self.rules) + ")"

    def __eq__(self, other) -> bool:
        return isinstance(other, RuleSet) and (self.rules, self.concerned) == (other.rules, other.concerned)

    def __hash__(self) -> int:
        return hash((self.rules, self.concerned))
