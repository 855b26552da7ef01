"""Parameters of a mining run."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

BOUNDS = ("both", "upper", "lower", "none")
SUFFIX_RULES = ("exact_suffix", "head_tail", "off")
EXACT = ("tree", "dp", "tail_dp", "charfn", "auto")
KEEP = ("visited", "frequent", "full", "none")
ORDERS = ("esup", "sup", "psup", "esup_desc", "label")


@dataclass(frozen=True)
class MiningParams:
    """``min_sup`` (a count) or ``min_sup_rel`` (a share of all transactions); an itemset is frequent if P(support >= min_sup) > tau.

    ``keep_tree`` says which nodes a result holds: all that the search looked at, the frequent ones among them, ``full`` for all frequent
    itemsets (which pruning skips, so a level-wise search adds them), or none, which bounds the memory of a long search. ``exact`` is the method for undecided itemsets. The
    other fields switch single prunings, for ablations; they change costs, never results.
    """

    min_sup: int | None = None
    min_sup_rel: float | None = None
    tau: float = 0.1
    bounds: str = "both"
    use_cover: bool = True
    suffix_rule: str = "exact_suffix"
    order_by: str = "esup"
    partners: str = "siblings"
    batch: int = 512
    max_candidates: int = 200_000
    keep_tree: str = "visited"
    exact: str = "tree"

    def __post_init__(self) -> None:
        if not 0 < self.tau < 1:
            raise ValueError("tau must lie strictly between 0 and 1")
        if (self.min_sup is None) == (self.min_sup_rel is None):
            raise ValueError("give either min_sup or min_sup_rel")
        if (self.min_sup is not None and self.min_sup < 1) or (self.min_sup_rel is not None and not 0 < self.min_sup_rel <= 1):
            raise ValueError("the minimum support must be positive, a relative one at most 1")
        for value, allowed in ((self.bounds, BOUNDS), (self.suffix_rule, SUFFIX_RULES), (self.order_by, ORDERS), (self.partners, ("siblings", "all")), (self.keep_tree, KEEP), (self.exact, EXACT)):
            if value not in allowed:
                raise ValueError(f"{value!r} is not one of {allowed}")

    def resolve(self, n: int) -> MiningParams:
        """With the count that the relative minimum support means for ``n`` transactions (at least 1)."""
        if self.min_sup is not None:
            return self
        return replace(self, min_sup=max(1, math.ceil(self.min_sup_rel * n - 1e-9)), min_sup_rel=None)
