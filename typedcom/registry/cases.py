"""Frozen cases: which rules on which graph."""

from __future__ import annotations

from ..rules import Rule, RuleSet


def pairs(labels, k: int = 1) -> RuleSet:
    return RuleSet([Rule(a, b, k) for a in labels for b in labels if a != b])


RULES = {
    "F1a": RuleSet.of("O>P 4, P>O 17"),
    "F1b": RuleSet.of("C>O 5, O>P 4, P>O 12, O>C 1, P>S 10, S>P 100"),
    "F1c": RuleSet.of("O>P 4, P>O 15, O>S 4, S>P 5"),
    "F2a": RuleSet.of("ECONOMY>LARGE 1, LARGE>ECONOMY 1"),
    "F2b": pairs(("ECONOMY", "LARGE", "MEDIUM")),
    "F3": RuleSet.of("C>P 9, P>C 7"),
    "F3e": RuleSet.of("C>P 10, P>C 7"),
    "F3s": RuleSet.of("C>P 14, P>C 10, P>S 8"),
    "F3m": RuleSet.of("C>P 9, P>C 6, P>S 7, S>P 10"),
    "F4": RuleSet.of("U>K 9, K>U 14"),
    "F4e": RuleSet.of("U>K 40, K>U 60"),
    "F5": RuleSet.of("STANDARD>ECONOMY 2, ECONOMY>STANDARD 1, ECONOMY>SMALL 2, SMALL>STANDARD 2, SMALL>ECONOMY 2"),
    "F6": RuleSet.of("STANDARD>STANDARD 1, STANDARD>SMALL 1, SMALL>STANDARD 1, LARGE>SMALL 1"),
    "F7": RuleSet.of("SMALL>SMALL 1, SMALL>STANDARD 2, SMALL>LARGE 2, STANDARD>STANDARD 2, STANDARD>LARGE 2, LARGE>STANDARD 3"),
    "AS": RuleSet.of("C>P 14, P>C 9"),
    "W11": RuleSet.of("O>P 2, P>O 3"),
    "W12": RuleSet.of("S>N 1, N>S 3"),
}
#: Graph of each case, and a part of the community that searches start from (largest that brute force can follow).
GRAPH = {"F1a": "trade", "F1b": "trade", "F1c": "trade", "F2a": "co2", "F2b": "co2", "F3": "marketf", "F3e": "marketf", "F3s": "marketf", "F3m": "marketf", "F4": "purchase", "F4e": "activity", "F5": "cof", "F6": "co2", "F7": "cof", "W11": "trade", "W12": "trade"}
START = {"F5": 70, "F6": 210, "F7": 1905}
