"""Table functions."""

from __future__ import annotations

import itertools
import math

from pyspark.sql.functions import udtf

MOST = 1_000_000


@udtf(returnType="dims array<int>")
class Subspaces:
    """Every set of kmin to kmax of n dimensions; refuses to list more than a million."""

    def eval(self, n: int, kmin: int, kmax: int):
        if sum(math.comb(n, k) for k in range(kmin, kmax + 1)) > MOST:
            raise ValueError("too many subspaces to list")
        for k in range(kmin, kmax + 1):
            for dims in itertools.combinations(range(n), k):
                yield (list(dims),)


@udtf(returnType="start int, v array<double>")
class SeriesWindows:
    """Windows of a series: size values, every step."""

    def eval(self, values: list, size: int, step: int):
        for at in range(0, len(values) - size + 1, step):
            yield at, [float(x) for x in values[at : at + size]]
