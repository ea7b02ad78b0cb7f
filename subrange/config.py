"""Settings of an index and of one query."""

from __future__ import annotations

import math
from dataclasses import dataclass, field


@dataclass(frozen=True)
class RangeConfig:
    """n dimensions, norm p (1 or more, or inf), query sizes kmin to kmax, and the bound form.

    ``scaled``: two averages a pivot, multiplied by k at query time; ``flat``: two norms that
    hold for every k; ``both``: the tighter of the two; ``per_k``: exact bounds for each k.
    """

    n: int
    p: float = 2.0
    kmin: int = 2
    kmax: int = 6
    bound: str = "scaled"
    slack: float = 1e-9

    def __post_init__(self):
        if not 1 <= self.kmin <= self.kmax <= self.n:
            raise ValueError("1 <= kmin <= kmax <= n must hold")
        if not self.p >= 1:
            raise ValueError("p must be at least 1")
        if self.bound not in ("scaled", "flat", "both", "per_k"):
            raise ValueError(f"unknown bound form {self.bound}")

    @property
    def sizes(self) -> range:
        return range(self.kmin, self.kmax + 1)


@dataclass(frozen=True)
class RangeQuery:
    """A point of k chosen dimensions and a radius; dims are sorted and must differ."""

    dims: tuple[int, ...]
    values: tuple[float, ...]
    eps: float
    qid: int = field(default=0, compare=False)

    def __post_init__(self):
        if len(self.dims) != len(self.values) or not self.dims:
            raise ValueError("one value for each dimension is needed")
        if len(set(self.dims)) != len(self.dims) or min(self.dims) < 0:
            raise ValueError("dimensions must be distinct and not negative")
        if not (self.eps >= 0 and math.isfinite(self.eps) and all(map(math.isfinite, self.values))):
            raise ValueError("the radius must not be negative; all numbers must be finite")
        pairs = sorted(zip(self.dims, map(float, self.values), strict=True))
        object.__setattr__(self, "dims", tuple(d for d, _ in pairs))
        object.__setattr__(self, "values", tuple(v for _, v in pairs))

    @property
    def k(self) -> int:
        return len(self.dims)


def dim_col(i: int) -> str:
    return f"d{i:03d}"


def dim_cols(n: int) -> list[str]:
    return [dim_col(i) for i in range(n)]
