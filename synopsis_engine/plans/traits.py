"""Algebraic classes of a synopsis, and what they permit."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Traits:
    mergeable: bool = False
    commutative: bool = False
    invertible: bool = False
    order_based: bool = False

    def __post_init__(self):
        if self.mergeable and self.order_based:
            raise ValueError("a synopsis is not both mergeable and order-based")
        if self.invertible and not self.mergeable:
            raise ValueError("an inverse of merge needs merge")

    @property
    def parallel(self) -> bool:
        return self.mergeable or self.order_based

    @property
    def accepts_late(self) -> bool:
        return self.commutative

    @property
    def allows_repair(self) -> bool:
        return self.invertible


LINEAR = Traits(mergeable=True, commutative=True, invertible=True)
COMMUTATIVE = Traits(mergeable=True, commutative=True)
MERGEABLE = Traits(mergeable=True)
ORDERED = Traits(order_based=True)
NONE = Traits()
