"""Counts over all (object, query) pairs, by NumPy on blocks of objects: every query still meets
every object, but pairs never become rows. What goes to the driver is a row a query or pivot."""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence
from copy import copy
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subrange.config import RangeConfig, dim_cols
from subrange.functions.scores import scores_of_gaps

#: Objects of a block; pairs of one matrix, about; those of a matrix that stays in a core's cache; slack of the flags of excluded objects.
ROWS, PAIRS, CACHED, SLACK = 32_768, 1 << 22, 1 << 18, 1e-9


class Batch:
    """A batch of queries on the driver, ordered by size: a few dozen numbers a query. Where eps is an
    array there are several batches, and ``of`` is that of a query, from 0."""

    def __init__(self, queries: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig):
        drawn = sorted(queries.collect(), key=lambda r: (r.k, r.qid))
        radii = [list(enumerate(r.eps if isinstance(r.eps, list) else [r.eps])) for r in drawn]
        rows = [r for r, each in zip(drawn, radii, strict=True) for _ in each]
        self.qid, self.part = np.array([r.qid for r in rows], np.int64), np.array([getattr(r, "part", "") for r in rows])
        self.of, eps = np.array([of for each in radii for of, _ in each], np.int64), [e for each in radii for _, e in each]
        self.k, self.eps = np.array([r.k for r in rows], np.int64), np.array(eps, float)
        self.dims = np.full((len(rows), max(map(len, (r.dims for r in rows)), default=1)), -1)
        self.qv = np.zeros(self.dims.shape)
        for j, r in enumerate(rows):
            self.dims[j, : r.k], self.qv[j, : r.k] = r.dims, r.qv
        self.size, self.lq = len(rows), np.zeros((len(pivots), len(rows)))
        for i, pv in enumerate(np.array(pivots, float)):
            for k, s in self.sizes():
                self.lq[i, s] = _norm((np.abs(pv[self.dims[s, t]] - self.qv[s, t]) for t in range(k)), cfg.p)

    def only(self, own: np.ndarray) -> Batch:
        """The queries of a mask."""
        out = copy(self)
        for name in ("qid", "part", "of", "k", "eps", "dims", "qv"):
            setattr(out, name, getattr(self, name)[own])
        out.lq, out.size = self.lq[:, own], int(np.count_nonzero(own))
        return out

    def sizes(self) -> Iterator[tuple[int, slice]]:
        """Each size and the queries that have it."""
        for k in np.unique(self.k):
            yield int(k), slice(*np.searchsorted(self.k, [k, k + 1]))

    def width(self) -> int:
        """Objects of one matrix, a multiple of 64."""
        return max(64, PAIRS // max(self.size, 1) // 64 * 64)


def _blocks(batches) -> Iterator[np.ndarray]:
    """Columns of record batches, ROWS rows or a few more at a time; ids are exact up to 2**53."""
    held, n = [], 0
    for b in batches:
        held.append(np.array([c.to_numpy(zero_copy_only=False) for c in b.columns], float))
        n += b.num_rows
        if n >= ROWS:
            yield np.concatenate(held, axis=1)
            held, n = [], 0
    if n:
        yield np.concatenate(held, axis=1)


def _ones(x: np.ndarray) -> np.ndarray:
    """True values of each row."""
    return np.array([np.count_nonzero(r) for r in x], np.int64)


def _limits(b: Batch, i: int) -> tuple[np.ndarray, np.ndarray]:
    """Pivot i excludes what has a largest score below the one or a smallest above the other, by the arithmetic of ``prune_flags``."""
    lq = b.lq[i]
    return lq - b.eps - SLACK * (1 + lq + b.eps), lq + b.eps + SLACK * (1 + lq + b.eps)


def _excluded(b: Batch, i: int, lo: np.ndarray, hi: np.ndarray, out: np.ndarray) -> None:
    """Rows of queries, columns of objects: what pivot i excludes."""
    most, least = _limits(b, i)
    for k, s in b.sizes():
        np.less(k * hi, most[s, None], out=out[s, : len(hi)])
        out[s, : len(lo)] |= k * lo > least[s, None]


def _norm(gaps: Iterator[np.ndarray], p: float) -> np.ndarray:
    """Gaps of one dimension after the other, summed in their order."""
    total = 0.0
    for g in gaps:
        total = np.maximum(total, g) if math.isinf(p) else total + (g if p == 1 else g * g if p == 2 else g**p)
    return total if p == 1 or math.isinf(p) else np.sqrt(total) if p == 2 else total ** (1 / p)


def _met(b: Batch, lo: Sequence[np.ndarray], hi: Sequence[np.ndarray], ms: Sequence[int], mine: Sequence[np.ndarray], sums: dict[tuple, np.ndarray]) -> None:
    """Adds, for the first m pivots of each m, what each excludes and any does (objects at ``mine``
    aside) and candidates. A few queries meet the whole block at a time."""
    limits, n, step = [_limits(b, i) for i in range(len(lo))], len(lo[0]), max(1, CACHED // len(lo[0]))
    for k, s in b.sizes():
        low, high = [k * x for x in lo], [k * x for x in hi]
        for c in range(s.start, s.stop, step):
            q = slice(c, min(c + step, s.stop))
            met, hit, more = np.zeros((q.stop - c, n), bool), np.empty((q.stop - c, n), bool), np.empty((q.stop - c, n), bool)
            for i, (most, least) in enumerate(limits):
                np.less(high[i], most[q, None], out=hit)
                np.greater(low[i], least[q, None], out=more)
                hit |= more
                met |= hit
                each = _ones(hit)
                for m, at in zip(ms, mine, strict=True):
                    if i < m:
                        sums[f"x{i}", m][q] += each - hit[:, at].sum(axis=1)
                    if i == m - 1:
                        total = _ones(met)
                        sums["any", m][q] += total - met[:, at].sum(axis=1)
                        sums["candidates", m][q] += n - total


def _near(b: Batch, v: np.ndarray, lo: Sequence[np.ndarray], hi: Sequence[np.ndarray], p: float, lists: bool, ms: Sequence[int], sums: dict[tuple, np.ndarray]) -> None:
    """Adds each query's answers among the objects that no pivot excludes and, for ``lists``, what
    the sorted lists of its dimensions hold within the radius. The shortest range of its sorted
    dimensions is looked through."""
    order = {d: np.argsort(v[d], kind="stable") for d in np.unique(b.dims[b.dims >= 0])}
    wide = b.eps * (1 + 1e-9) + 1e-12
    first, last, left, right = (np.zeros(b.dims.shape, np.int64) for _ in range(4))
    for d, o in order.items():
        j, t = np.nonzero(b.dims == d)
        x, q = v[d][o], b.qv[j, t]
        first[j, t], last[j, t] = np.searchsorted(x, q - wide[j]), np.searchsorted(x, q + wide[j], "right")
        left[j, t], right[j, t] = np.searchsorted(x, q - b.eps[j]), np.searchsorted(x, q + b.eps[j], "right")
    span = np.where(b.dims >= 0, last - first, np.iinfo(np.int64).max)
    for j in range(b.size):
        k, e = b.k[j], b.eps[j]
        t0 = int(span[j].argmin())
        at = order[b.dims[j, t0]][first[j, t0] : last[j, t0]]
        for t in range(k):
            if t != t0 and len(at):
                at = at[np.abs(v[b.dims[j, t]][at] - b.qv[j, t]) <= wide[j]]
        if len(at):
            at = at[_norm((np.abs(v[b.dims[j, t]][at] - b.qv[j, t]) for t in range(k)), p) <= e]
            for i, lq in enumerate(b.lq[:, j]):
                d = SLACK * (1 + lq + e)
                at = at[(lo[i][at] * k <= lq + e + d) & (hi[i][at] * k >= lq - e - d)]
                if i + 1 in ms:
                    sums["answers", i + 1][j] += len(at)
        if lists:
            mark = np.zeros(v.shape[1], bool)
            for t in range(k):
                mark[order[b.dims[j, t]][left[j, t] : right[j, t]]] = True
            sums["union", 0][j] += np.count_nonzero(mark)
    if lists:
        for t in range(b.dims.shape[1]):
            sums[f"hits{t}", 0] += right[:, t] - left[:, t]


@dataclass
class Tally:
    """Sums by name, one number a query of ``batch``; moments of the scores by pivot; objects that aren't pivots."""

    batch: Batch
    sums: dict[str, np.ndarray]
    moments: list[tuple[int, float, float, float, float]]
    others: int

    MOMENTS = "piv_no int, mu_hi double, var_hi double, mu_lo double, var_lo double"

    def only(self, own: np.ndarray) -> Tally:
        """The queries of a mask."""
        return Tally(self.batch.only(own), {c: x[own] for c, x in self.sums.items()}, self.moments, self.others)

    def shares(self, part: str = "test") -> tuple[list[float], float] | tuple[None, None]:
        """Shares of all (other object, query) pairs that each pivot excludes, and that any does."""
        own = self.batch.part == part
        pairs = self.others * int(own.sum())
        if not pairs:
            return None, None
        return [float(self.sums[f"x{i}"][own].sum() / pairs) for i in range(len(self.moments))], float(self.sums["any"][own].sum() / pairs)


def tally(objects: DataFrame, queries: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig, ids: Sequence[int], lists: bool = False) -> Tally:
    """One pass over the objects, whose scores are made on the way: of each query the objects that
    pivots exclude (``x0``, ... and ``any``, pivots by their ``ids`` aside), candidates, answers, the
    part of the list before the stop (``scanned``) and, for ``lists``, entries within the radius."""
    return tallies(objects, Batch(queries, pivots, cfg), pivots, cfg, ids, [len(pivots)], lists)[0]


def tallies(objects: DataFrame, b: Batch, pivots: Sequence[Sequence[float]], cfg: RangeConfig, ids: Sequence[int], ms: Sequence[int], lists: bool = False) -> list[Tally]:
    """``tally`` of the first m pivots for each m of ``ms``, all in the same pass."""
    if cfg.slack != SLACK:
        raise ValueError(f"slack must be {SLACK}")
    points, sizes = np.array(pivots, float), sorted(set(ms))
    # what depends on the number of pivots, by it; the rest under 0
    names = [(c, m) for m in sizes for c in ("candidates", "answers", "any", *[f"x{i}" for i in range(m)])]
    names += [("scanned", 0), *([("union", 0), *[(f"hits{t}", 0) for t in range(b.dims.shape[1])]] if lists else [])]

    def count(batches):
        sums = {c: np.zeros(b.size, np.int64) for c in names}
        seen = []
        for block in _blocks(batches):
            own, v = [np.isin(block[0], np.array(ids[:m], float)) for m in sizes], block[1:]
            x = np.ascontiguousarray(v.T)
            scores = [scores_of_gaps(np.abs(x - pv), cfg) for pv in points]
            lo, hi = [s[0] for s in scores], [s[1] for s in scores]
            others = [int((~o).sum()) for o in own]
            seen += [(i, len(s), s.mean(), s.var() * len(s), r.mean(), r.var() * len(r), *others) for i, (r, s) in enumerate(scores)]
            sums["scanned", 0] += np.searchsorted(np.sort(lo[0]), (b.lq[0] + b.eps) / b.k, "right")
            _met(b, lo, hi, sizes, [np.flatnonzero(o) for o in own], sums)
            _near(b, v, lo, hi, cfg.p, lists, sizes, sums)
        if not seen:
            return
        held = pa.array(np.stack([sums[c] for c in names], axis=1).ravel())
        counts = pa.ListArray.from_arrays(pa.array(np.arange(b.size + 1, dtype=np.int32) * len(names)), held)
        none = pa.nulls(b.size, pa.list_(pa.float64()))
        yield pa.RecordBatch.from_arrays([pa.array(["query"] * b.size, pa.string()), pa.array(np.arange(b.size)), counts, none], names=["of", "key", "counts", "moments"])
        pivot = [pa.array(["pivot"] * len(seen), pa.string()), pa.array([s[0] for s in seen], pa.int64()), pa.array([[]] * len(seen), pa.list_(pa.int64()))]
        yield pa.RecordBatch.from_arrays([*pivot, pa.array([[float(z) for z in s[1:]] for s in seen], pa.list_(pa.float64()))], names=["of", "key", "counts", "moments"])

    each = objects.select("obj_id", *dim_cols(cfg.n)).mapInArrow(count, "of string, key long, counts array<long>, moments array<double>")
    rows = each.groupBy("of", "key").agg(F.array(*[F.sum(F.get("counts", c)) for c in range(len(names))]).alias("counts"), F.collect_list("moments").alias("moments")).collect()
    sums = {c: np.zeros(b.size, np.int64) for c in names}
    moments, others = [], {m: 0 for m in sizes}
    for r in rows:
        if r.of == "query":
            for c, x in zip(names, r.counts, strict=True):
                sums[c][r.key] = x
        else:
            z = np.array(r.moments)
            n, row = z[:, 0], [int(r.key)]
            for at in (1, 3):  # hi, then lo: groups' means and squares about them, merged
                mean = float((n * z[:, at]).sum() / n.sum())
                row += [mean, float((z[:, at + 1] + n * (z[:, at] - mean) ** 2).sum() / n.sum())]
            moments.append(tuple(row))
            others = {m: int(z[:, 5 + at].sum()) for at, m in enumerate(sizes)}
    moments.sort()
    return [Tally(b, {c: x for (c, of), x in sums.items() if of in (0, m)}, moments[:m], others[m]) for m in ms]


def violations(objects: DataFrame, queries: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig) -> tuple[int, int]:
    """(violations, cases): how often the L2 distance of an object to a pivot, over the dimensions of
    a query, lies outside its two bounds. ``objects`` have their scores; sums over dimensions of all
    queries are one product of matrices a pivot and block."""
    b, m, points = Batch(queries, pivots, cfg), len(pivots), np.array(pivots, float)
    taken = np.zeros((b.size, cfg.n))
    j, t = np.nonzero(b.dims >= 0)
    taken[j, b.dims[j, t]] = 1

    def count(batches):
        bad = cases = 0
        for block in _blocks(batches):
            scores, v = block[: 2 * m], block[2 * m :]
            for c in range(0, v.shape[1], b.width()):
                s = slice(c, c + b.width())
                for i, pv in enumerate(points):
                    d = np.sqrt(taken @ (v[:, s] - pv[:, None]) ** 2)
                    lo, hi = scores[2 * i][s], scores[2 * i + 1][s]
                    for k, own in b.sizes():
                        bad += int(np.count_nonzero((k * lo > d[own] + 1e-9) | (k * hi < d[own] - 1e-9)))
                    cases += d.size
        yield pa.RecordBatch.from_pydict({"bad": [bad], "cases": [cases]})

    each = objects.select(*[f"p{i}_{f}" for i in range(m) for f in ("lo", "hi")], *dim_cols(cfg.n)).mapInArrow(count, "bad long, cases long")
    return tuple(each.agg(F.coalesce(F.sum("bad"), F.lit(0)), F.coalesce(F.sum("cases"), F.lit(0))).first())


def masks(scored: DataFrame, queries: DataFrame, pivots: Sequence[Sequence[float]], cfg: RangeConfig, ids: Sequence[int]) -> tuple[np.ndarray, int]:
    """(own, mask, n) in rows, and the number of queries: all pairs counted by the set of pivots that
    exclude the object (bit i for pivot i, 16 at most), objects that are pivot ``own`` apart from others (-1)."""
    b, m = Batch(queries, pivots, cfg), len(pivots)

    def count(batches):
        sums = np.zeros((m + 1, 1 << m), np.int64)
        for block in _blocks(batches):
            for c in range(0, block.shape[1], b.width()):
                s = slice(c, min(c + b.width(), block.shape[1]))
                mask, hit = np.zeros((b.size, s.stop - s.start), np.uint16), np.empty((b.size, s.stop - s.start), bool)
                for i in range(m):
                    _excluded(b, i, block[1 + 2 * i][s], block[2 + 2 * i][s], hit)
                    mask |= np.left_shift(hit, i, dtype=np.uint16)
                sums[m] += np.bincount(mask.ravel(), minlength=1 << m)
                for i, x in enumerate(ids):
                    for at in np.flatnonzero(block[0][s] == x):
                        one = np.bincount(mask[:, at], minlength=1 << m)
                        sums[i] += one
                        sums[m] -= one
        own, mask = np.nonzero(sums)
        yield pa.RecordBatch.from_pydict({"own": np.where(own == m, -1, own), "mask": mask, "n": sums[own, mask]})

    each = scored.select("obj_id", *[f"p{i}_{f}" for i in range(m) for f in ("lo", "hi")]).mapInArrow(count, "own long, mask long, n long")
    rows = each.groupBy("own", "mask").agg(F.sum("n").alias("n")).collect()
    return np.array([(r.own, r.mask, r.n) for r in rows], np.int64).reshape(-1, 3), b.size
