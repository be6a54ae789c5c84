"""What a mining run is asked for, with exact thresholds."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction


def relative(support: str | int | Fraction) -> Fraction | None:
    """The exact share that ``'6%'`` or ``'0.06'`` or a Fraction means; None for an absolute count (an int)."""
    if isinstance(support, int) and not isinstance(support, bool):
        return None
    if isinstance(support, float):
        raise TypeError("give a share as text or Fraction: a float has no exact ceiling")
    share = Fraction(support[:-1]) / 100 if isinstance(support, str) and support.endswith("%") else Fraction(support)
    if not 0 <= share <= 1:
        raise ValueError(f"a share between 0 and 1, not {support}")
    return share


def threshold(support: str | int | Fraction, n_rows: int) -> int:
    """The smallest row count that reaches ``support`` of ``n_rows``; at least 1, so that absent itemsets never count."""
    share = relative(support)
    return max(1, support if share is None else -(-share.numerator * n_rows // share.denominator))


def local_threshold(global_count: int, part_rows: int, n_rows: int) -> int:
    """A part's proportional share of the global threshold, rounded up to whole rows."""
    return max(1, -(-global_count * part_rows // max(1, n_rows)))


@dataclass(frozen=True)
class MiningSpec:
    """Attributes in the user's order (which itemset keys follow), the threshold, and what bounds the search."""

    attrs: tuple[str, ...]
    min_support: str | int | Fraction
    max_size: int | None = None
    order: str = "cardinality"
    null_as_item: bool = False

    def __post_init__(self):
        if len(set(self.attrs)) != len(self.attrs) or not self.attrs:
            raise ValueError("attributes must be given, once each")
        if self.order not in ("cardinality", "ascending", "skew", "given", "auto"):
            raise ValueError(f"no such order: {self.order}")

    @property
    def deepest(self) -> int:
        return min(len(self.attrs), self.max_size or len(self.attrs))
