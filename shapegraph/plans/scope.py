"""Which labels count forward and which backward."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass


@dataclass(frozen=True)
class LabelScope:
    forward: frozenset[str] = frozenset()
    backward: frozenset[str] = frozenset()

    @staticmethod
    def of(forward: Iterable[str] = (), backward: Iterable[str] = ()) -> LabelScope:
        return LabelScope(frozenset(forward), frozenset(backward))

    @staticmethod
    def none() -> LabelScope:
        return LabelScope()

    @staticmethod
    def forward_all(labels: Iterable[str]) -> LabelScope:
        return LabelScope(frozenset(labels), frozenset())

    @staticmethod
    def backward_all(labels: Iterable[str]) -> LabelScope:
        return LabelScope(frozenset(), frozenset(labels))

    @staticmethod
    def all(labels: Iterable[str]) -> LabelScope:
        return LabelScope(frozenset(labels), frozenset(labels))

    @property
    def key(self) -> tuple:
        return tuple(sorted(self.forward)), tuple(sorted(self.backward))

    def __le__(self, other: LabelScope) -> bool:
        return self.forward <= other.forward and self.backward <= other.backward


#: the commerce workload's scope, without the one backward label that would shatter the index
COMMERCE_SCOPE = LabelScope.of(("placed", "hasReturned", "hasAccepted", "hasOpen", "inRegion", "locatedIn", "brand"), ("ships", "supplies"))
