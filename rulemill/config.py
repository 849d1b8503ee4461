"""Thresholds and options of a mining run, in one place."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace
from decimal import Decimal
from fractions import Fraction
from itertools import count
from math import ceil, floor


@dataclass(frozen=True)
class MiningConfig:
    """min_support is a share of baskets, exact (a string or Decimal); `gt` asks for more than that many, `ge` for at least."""

    min_support: Decimal | str = "0.01"
    min_confidence: Decimal | str = "0.5"
    support_cmp: str = "gt"
    confidence_cmp: str = "ge"
    #: The longest set to look for; None mines until a level is empty.
    max_len: int | None = None
    prune: str = "semi_chain"
    #: Candidate tables are broadcast up to this many rows; beyond it the same joins shuffle.
    broadcast_rows: int = 1_000_000

    def least_count(self, n_tx: int) -> int:
        """The smallest count that is frequent."""
        exact = Fraction(str(self.min_support)) * n_tx
        return max(1, floor(exact) + 1 if self.support_cmp == "gt" else ceil(exact))

    def confident(self, both, antecedent):
        """Column: the rule holds. Compared as whole numbers, so that a ratio equal to the threshold is decided exactly."""
        share = Fraction(str(self.min_confidence))
        left, right = both * share.denominator, antecedent * share.numerator
        return left >= right if self.confidence_cmp == "ge" else left > right

    def lengths(self, first: int = 2) -> Iterator[int]:
        """Set sizes from `first` on, up to max_len if there is one."""
        return iter(range(first, self.max_len + 1)) if self.max_len else count(first)

    def but(self, **changes) -> MiningConfig:
        return replace(self, **changes)
