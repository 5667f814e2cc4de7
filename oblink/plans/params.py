"""Parameters of a linkage, checked once."""

from __future__ import annotations

from dataclasses import dataclass, replace

from oblink.functions.grams import LONGEST


@dataclass(frozen=True)
class LinkParams:
    n_gram: int = 2
    t: int = 2
    d: int = 32
    l: int = 1024
    sigma_rule: str | int = "n_over_l"
    pad_tags: str = "private"
    scan: str = "window"
    join: str = "fast"
    dup_mode: str = "composite"
    seed: str = "s"

    def __post_init__(self) -> None:
        if not 1 <= self.t <= LONGEST:
            raise ValueError(f"t must be between 1 and {LONGEST}")
        if min(self.n_gram, self.d, self.l) < 1:
            raise ValueError("n_gram, d and l must be positive")
        if not (isinstance(self.sigma_rule, int) and self.sigma_rule > 0) and self.sigma_rule not in ("n_over_l", "n_over_2l"):
            raise ValueError("sigma_rule is n_over_l, n_over_2l or a positive number")
        for name, allowed in (("pad_tags", ("private", "shared")), ("scan", ("window", "two_level", "block_merge", "agg", "serial")), ("join", ("fast", "oblivious")), ("dup_mode", ("composite", "loop"))):
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} is one of {', '.join(allowed)}")

    def but(self, **changes) -> LinkParams:
        return replace(self, **changes)


#: Small parameters that show the same behaviour at test size.
SMALL = LinkParams(t=2, d=8, l=256)


def suggest_bins(n: int, per_bin: int = 10) -> int:
    """Bins that keep about per_bin records each: comparisons then grow with n, not with its square."""
    return max(1, -(-n // per_bin))
