"""The stored index: scores and coordinates side by side, sorted on one score, with a manifest."""

from __future__ import annotations

import json
import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subrange.config import RangeConfig, RangeQuery, dim_cols
from subrange.functions.distance import host_normal_cdf
from subrange.functions.scores import add_scores, keep_predicate
from subrange.operators import search as S
from subrange.plans.pivots import choose_method
from subrange.sources.vectors import Ranges

File = tuple[str, float, float, int]
MANIFEST = "layout string, file string, lo double, hi double, n long, head string, version int"


@dataclass
class SubspaceIndex:
    """A directory with a folder of Parquet files for each layout, that is each score column the
    list is kept in the order of, and versions of the manifest: one row a file with its layout,
    least and largest sort value and rows, and settings, pivots, ranges and moments of the
    scores as JSON. A version is one file that appears whole; readers take the last one.

    A query reads one layout, the one whose early stop leaves the fewest rows: of it the files
    that the stop leaves, and of them the row groups that pushed comparisons leave.
    """

    spark: SparkSession
    path: str
    cfg: RangeConfig
    pivots: list[list[float]]
    ranges: Ranges | None
    moments: list[list[float]]
    layouts: dict[str, list[File]]
    version: int

    @classmethod
    def build(cls, objects: DataFrame, cfg: RangeConfig, pivots: list[list[float]], path: str, sort_by: str | tuple[str, ...] = "p0_lo", files: int | None = None, ranges: Ranges | None = None) -> SubspaceIndex:
        """One map for the scores and a range shuffle for each layout; ``files`` defaults to the
        session's shuffle partitions, raise it so that a file holds some hundred megabytes.
        ``path`` names a folder that doesn't exist yet."""
        spark = objects.sparkSession
        index = cls(spark, path, cfg, pivots, ranges, [], {}, -1)
        return index._add(add_scores(objects, pivots, cfg), (sort_by,) if isinstance(sort_by, str) else sort_by, files or int(spark.conf.get("spark.sql.shuffle.partitions")))

    def append(self, objects: DataFrame, files: int = 1) -> SubspaceIndex:
        """New objects scored with the same pivots; their files join the manifest, whose new
        version is made from the last one and the new files alone."""
        return self._add(add_scores(objects, self.pivots, self.cfg), tuple(self.layouts), files)

    def _add(self, scored: DataFrame, layouts: tuple[str, ...], files: int) -> SubspaceIndex:
        version = self.version + 1
        rows = [(layout, *f) for layout, fs in self.layouts.items() for f in fs]
        for i, layout in enumerate(layouts):
            here = f"{self.path}/{layout}/batch={version}"
            if i:  # scores are made once
                scored = self.spark.read.parquet(f"{self.path}/{layouts[0]}/batch={version}")
            order = F.col(layout)
            scored.repartitionByRange(files, order).sortWithinPartitions(order).write.parquet(here)
            each = self.spark.read.parquet(here).groupBy(F.input_file_name().alias("file"))
            rows += [(layout, *r) for r in each.agg(F.min(layout), F.max(layout), F.count("*")).collect()]  # one row a file
        if not rows:
            raise ValueError("the index holds no objects")
        written = self.spark.read.parquet(f"{self.path}/{layouts[0]}/batch={version}")
        new = written.agg(F.count("*"), *[f(f"p{i}_{side}") for i in range(len(self.pivots)) for side in ("lo", "hi") for f in (F.avg, F.var_pop)]).first()
        moments = _pooled(self.moments, [float(new[0]), *[float(x or 0) for x in new[1:]]])
        cfg = self.cfg
        head = {"n": cfg.n, "p": "inf" if math.isinf(cfg.p) else cfg.p, "kmin": cfg.kmin, "kmax": cfg.kmax, "bound": cfg.bound, "pivots": self.pivots, "ranges": [self.ranges.lo, self.ranges.hi] if self.ranges else None, "moments": moments}
        table = self.spark.createDataFrame([(*r, json.dumps(head) if i == 0 else None) for i, r in enumerate(rows)], MANIFEST.rsplit(",", 1)[0])
        table.coalesce(1).write.json(f"{self.path}/manifest/version={version}")
        return self.open(self.spark, self.path)

    @classmethod
    def open(cls, spark: SparkSession, path: str) -> SubspaceIndex:
        all_rows = spark.read.schema(MANIFEST).json(f"{path}/manifest")
        version = all_rows.agg(F.max("version")).first()[0]
        rows = all_rows.where(F.col("version") == version).collect() if version is not None else []
        if not rows:
            raise ValueError("the index holds no objects")
        head = json.loads(next(r.head for r in rows if r.head))
        cfg = RangeConfig(head["n"], float(head["p"]), head["kmin"], head["kmax"], head["bound"])
        layouts: dict[str, list[File]] = {}
        for r in rows:
            layouts.setdefault(r.layout, []).append((r.file, r.lo, r.hi, r.n))
        return cls(spark, path, cfg, head["pivots"], Ranges(*head["ranges"]) if head["ranges"] else None, head["moments"], {k: sorted(v) for k, v in layouts.items()}, version)

    @property
    def n_objects(self) -> int:
        return sum(f[3] for f in next(iter(self.layouts.values())))

    def scored(self, files: list[str] | None = None) -> DataFrame:
        return self.spark.read.parquet(*(files or [f[0] for f in next(iter(self.layouts.values()))]))

    def left(self, layout: str, q: RangeQuery) -> list[File]:
        """Files of a layout that the sorted list's early stop leaves."""
        i, side = int(layout[1 : layout.index("_")]), layout.split("_", 1)[1]
        lq = S.pivot_distances(q, [self.pivots[i]], self.cfg.p)[0]
        d = self.cfg.slack * (1 + lq + q.eps)
        scale = 1 if side.startswith("flat") else q.k
        if side.endswith("lo"):
            return [f for f in self.layouts[layout] if f[1] <= (lq + q.eps + d) / scale]
        return [f for f in self.layouts[layout] if f[2] >= (lq - q.eps - d) / scale]

    def files_for(self, q: RangeQuery) -> list[File]:
        """The files to read: those of the layout that leaves the fewest rows."""
        return min((self.left(layout, q) for layout in self.layouts), key=lambda fs: sum(f[3] for f in fs))

    def expected_share(self, q: RangeQuery) -> float:
        """Share of the objects that the cost model expects to be left by all pivots for this query."""
        share = 1.0
        for lq, m in zip(S.pivot_distances(q, self.pivots, self.cfg.p), zip(*[iter(self.moments[1:])] * 4), strict=True):
            lo, var_lo, hi, var_hi = m
            by_lo = _below((lq + q.eps) / q.k - lo, var_lo)
            by_hi = _below(hi - (lq - q.eps) / q.k, var_hi)
            share *= min(1.0, max(0.0, by_lo + by_hi - 1))
        return share

    def method(self, q: RangeQuery) -> str:
        if not self.cfg.kmin <= q.k <= self.cfg.kmax:
            return "scan"
        total = self.n_objects
        scanned = sum(f[3] for f in self.files_for(q)) / max(total, 1)
        return choose_method(min(self.expected_share(q), scanned), scanned, total, len(self.pivots), q, self.cfg)

    def search(self, q: RangeQuery, method: str | None = None) -> DataFrame:
        """(obj_id, dist); the method never changes the answer."""
        if (method or self.method(q)) == "scan":
            return S.scan_search(self.scored().select("obj_id", *dim_cols(self.cfg.n)), q, self.cfg.p)
        files = [f[0] for f in self.files_for(q)]
        if not files:
            return self.scored().where("false").select("obj_id", F.lit(0.0).alias("dist"))
        return S.pivot_search(self.scored(files), self.pivots, q, self.cfg)

    def search_batch(self, queries: DataFrame) -> DataFrame:
        return S.multipivot_join(self.scored(), self.pivots, queries, self.cfg)

    def knn(self, q: RangeQuery, top: int) -> DataFrame:
        return S.knn_search(self.scored(), self.pivots, q, self.cfg, top)

    def explain(self, q: RangeQuery) -> dict:
        kept = self.files_for(q)
        plan = self.search(q, "pivot")._jdf.queryExecution().explainString(self.spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
        lqs = S.pivot_distances(q, self.pivots, self.cfg.p)
        return {
            "method": self.method(q), "files": len(next(iter(self.layouts.values()))), "files_read": len(kept), "rows_read": sum(f[3] for f in kept), "expected_share": self.expected_share(q),
            "pivot_distances": lqs, "predicate": str(keep_predicate(self.cfg, lqs, q.k, q.eps)), "pushed": [x for x in plan.split("\n") if "PushedFilters" in x],
        }


def _below(margin: float, var: float) -> float:
    """Probability that a normal variable with this variance exceeds its mean by at most the margin."""
    return host_normal_cdf(margin / math.sqrt(var)) if var > 0 else float(margin >= 0)


def _pooled(old: list[float], new: list[float]) -> list[float]:
    """Number, then mean and variance of each score, of two sets together."""
    if not old or not new[0]:
        return new if not old else old
    n, m = old[0], new[0]
    pairs = zip(zip(*[iter(old[1:])] * 2), zip(*[iter(new[1:])] * 2), strict=True)
    both = [((n * a + m * b) / (n + m), (n * va + m * vb) / (n + m) + n * m * (a - b) ** 2 / (n + m) ** 2) for (a, va), (b, vb) in pairs]
    return [n + m, *reduce(lambda x, y: [*x, *y], both, [])]
