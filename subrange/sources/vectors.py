"""Vector tables: flat columns d000, d001, ... beside obj_id, built from the given tables."""

from __future__ import annotations

import string
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subrange.config import dim_col, dim_cols


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def embeddings(spark: SparkSession, sf_dir: str, n: int = 64) -> DataFrame:
    t = read_table(spark, sf_dir, "embeddings")
    return t.select(F.col("vec_id").cast("long").alias("obj_id"), *[F.get("embedding", i).cast("double").alias(dim_col(i)) for i in range(n)])


#: The bins of doc_density: each letter (either case), digits, then these characters, then the rest.
SINGLES = (" ", "\n", ".", ",")


def _letters() -> list[str]:
    return list(string.ascii_lowercase)


def doc_density(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Shares of 32 character bins, zeros for an empty text."""
    text = F.coalesce("text", F.lit(""))
    total = F.length(text)
    count = lambda pattern: F.regexp_count(text, F.lit(pattern)).cast("long")
    counts = [count(f"[{c}{c.upper()}]") for c in _letters()] + [count("[0-9]")] + [count(f"\\x{ord(c):02x}") for c in SINGLES]
    t = read_table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("obj_id"), total.cast("long").alias("total"), *[c.alias(dim_col(i)) for i, c in enumerate(counts)])
    known = reduce(lambda a, b: a + b, [F.col(dim_col(i)) for i in range(31)])
    t = t.withColumn(dim_col(31), F.col("total") - known)
    return t.select("obj_id", *[F.when(F.col("total") == 0, 0.0).otherwise(F.col(c) / F.col("total")).alias(c) for c in dim_cols(32)])


def doc_pairs(spark: SparkSession, sf_dir: str, n: int = 64) -> DataFrame:
    """Densities of two documents side by side: neighbours in hash order, named by the first.

    Ranks come from counts of hash values (65,521 at most), not from one global sort."""
    from subrange.functions.distance import portable_hash

    t = doc_density(spark, sf_dir).withColumn("h", portable_hash(F.col("obj_id"), F.lit(5)))
    counts = t.groupBy("h").agg(F.count("*").alias("n"))
    before = counts.select("h", F.coalesce(F.sum("n").over(Window.orderBy("h").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("r0"))
    r = F.row_number().over(Window.partitionBy("h").orderBy("obj_id")) - 1
    ranked = t.withColumn("r", r).join(F.broadcast(before), "h").withColumn("r", F.col("r0") + F.col("r"))
    a = ranked.where("r % 2 = 0").select("obj_id", F.col("r").alias("pair"), *dim_cols(32))
    b = ranked.where("r % 2 = 1").select((F.col("r") - 1).alias("pair"), *[F.col(dim_col(i)).alias(dim_col(32 + i)) for i in range(32)])
    return a.join(b, "pair").select("obj_id", *dim_cols(n))


def supplier_walk(spark: SparkSession, sf_dir: str, n: int = 64, step: int = 8) -> DataFrame:
    """Windows of each supplier's running sum of centred quantities, in the order of shipping."""
    t = read_table(spark, sf_dir, "lineitem")
    w = Window.partitionBy("l_suppkey").orderBy("l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_quantity")
    walk = t.select("l_suppkey", F.row_number().over(w).alias("r"), F.sum((2 * F.col("l_quantity") - 51).cast("long")).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("s"))
    steps = walk.groupBy("l_suppkey").agg(F.array_sort(F.collect_list(F.struct("r", "s"))).alias("w"))
    starts = F.sequence(F.lit(0), F.size("w") - n, F.lit(step))
    each = steps.where(F.size("w") >= n).select("l_suppkey", "w", F.explode(starts).alias("at"))
    return each.select((F.col("l_suppkey") * 100000 + F.col("at")).alias("obj_id"), *[F.get(F.col("w")["s"], F.col("at") + i).cast("double").alias(dim_col(i)) for i in range(n)])


def _order_sums(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """(obj_id, s0, s1, ...): cents that each customer has ordered by the end of each of n equal stretches of time.

    Sums by stretch are shuffled, n rows a customer at most, and become n columns behind the shuffle."""
    t = read_table(spark, sf_dir, "orders").select(F.col("o_custkey").cast("long").alias("obj_id"), F.to_date("o_orderdate").alias("day"), F.round(F.col("o_totalprice") * 100).cast("long").alias("cents"))
    span = t.agg(F.min("day").alias("d0"), F.max("day").alias("d1"))
    t = t.join(F.broadcast(span), F.lit(True))
    bucket = F.floor(F.datediff("day", "d0") * n / (F.datediff("d1", "d0") + 1))
    t = t.select("obj_id", bucket.alias("b"), "cents").groupBy("obj_id", "b").agg(F.sum("cents").alias("cents"))
    return t.repartition("obj_id").groupBy("obj_id").agg(*[F.sum(F.when(F.col("b") <= i, F.col("cents")).otherwise(0)).alias(f"s{i}") for i in range(n)])


def customer_cumulative(spark: SparkSession, sf_dir: str, n: int = 64) -> DataFrame:
    t = _order_sums(spark, sf_dir, n)
    return t.select("obj_id", *[F.col(f"s{i}").cast("double").alias(dim_col(i)) for i in range(n)])


def customer_level(spark: SparkSession, sf_dir: str, n: int = 64) -> DataFrame:
    """Series that their level dominates: the balance, plus the drift from the mean bucket."""
    t = _order_sums(spark, sf_dir, n)
    mean = t.agg((F.sum(f"s{n - 1}") / (F.count("*") * n)).cast("long").alias("mean"))
    c = read_table(spark, sf_dir, "customer").select(F.col("c_custkey").cast("long").alias("obj_id"), (500 * F.round(F.col("c_acctbal") * 100)).cast("long").alias("base"))
    t = t.join(c, "obj_id").join(F.broadcast(mean), F.lit(True))
    return t.select("obj_id", *[(F.col("base") + F.col(f"s{i}") - (i + 1) * F.col("mean")).cast("double").alias(dim_col(i)) for i in range(n)])


PART_FLAGS = ("A", "N", "R")


def part_measures() -> list[Column]:
    q, cents = F.col("l_quantity").cast("long"), F.round(F.col("l_extendedprice") * 100).cast("long")
    disc, tax = F.round(F.col("l_discount") * 100).cast("long"), F.round(F.col("l_tax") * 100).cast("long")
    out = [F.count("*"), F.sum(q), F.min(q), F.max(q), F.sum(cents), F.min(cents), F.max(cents), F.sum(disc), F.min(disc), F.max(disc), F.sum(tax), F.max(tax)]
    for f in PART_FLAGS:
        own = F.col("l_returnflag") == f
        out += [F.count(F.when(own, 1)), F.sum(F.when(own, q).otherwise(0)), F.sum(F.when(own, cents).otherwise(0)), F.sum(F.when(own, disc).otherwise(0))]
    return out


def part_olap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """24 measures of each part's lines."""
    t = read_table(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").cast("long").alias("obj_id"))
    return t.agg(*[m.cast("double").alias(dim_col(i)) for i, m in enumerate(part_measures())])


EVENT_TYPES = ("click", "view", "purchase", "signup", "error")


def user_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts and summed cents by kind of event, kinds ranked by name, and the summed ``k``.

    There are columns for as many kinds as EVENT_TYPES has; events of more kinds are refused."""
    t = read_table(spark, sf_dir, "events")
    most = len(EVENT_TYPES)
    kinds = [r[0] for r in t.select("event_type").distinct().orderBy("event_type").limit(most + 1).collect()]
    if len(kinds) > most:
        raise ValueError(f"events of over {most} kinds: {kinds}")
    k = F.coalesce(F.get_json_object("props", "$.k").cast("long"), F.lit(0))
    cents = F.round(F.col("value") * 100).cast("long")
    own = [F.col("event_type") == x for x in kinds]
    aggs = [F.count(F.when(o, 1)) for o in own] + [F.sum(F.when(o, cents).otherwise(0)) for o in own] + [F.sum(k)]
    return t.groupBy(F.col("user_id").cast("long").alias("obj_id")).agg(*[a.cast("double").alias(dim_col(i)) for i, a in enumerate(aggs)])


def width(df: DataFrame) -> int:
    return sum(c[0] == "d" and c[1:].isdigit() for c in df.columns)


def dim_ranges(df: DataFrame) -> DataFrame:
    """(dim, lo, hi): one aggregate over all columns, unpivoted."""
    n = width(df)
    row = df.agg(*[f(c).alias(f"{f.__name__}_{c}") for c in dim_cols(n) for f in (F.min, F.max)])
    return row.select(F.posexplode(F.array(*[F.struct(F.col(f"min_{c}").alias("lo"), F.col(f"max_{c}").alias("hi")) for c in dim_cols(n)])).alias("dim", "r")).select("dim", "r.lo", "r.hi")


class Ranges:
    """Minimum and maximum of each dimension; a constant dimension becomes 0."""

    def __init__(self, lo: list[float], hi: list[float]):
        self.lo, self.hi = lo, hi

    @classmethod
    def fit(cls, df: DataFrame) -> Ranges:
        rows = sorted(dim_ranges(df).collect(), key=lambda r: r.dim)
        return cls([r.lo if r.lo is not None else 0.0 for r in rows], [r.hi if r.hi is not None else 0.0 for r in rows])

    def apply(self, df: DataFrame) -> DataFrame:
        scaled = [((F.col(dim_col(i)) - a) / (b - a) if b > a else F.lit(0.0)).alias(dim_col(i)) for i, (a, b) in enumerate(zip(self.lo, self.hi, strict=True))]
        return df.select(*[c for c in df.columns if c not in dim_cols(len(self.lo))], *scaled)

    def apply_value(self, dim: int, x: float) -> float:
        a, b = self.lo[dim], self.hi[dim]
        return (x - a) / (b - a) if b > a else 0.0


def normalize(df: DataFrame) -> DataFrame:
    return Ranges.fit(df).apply(df)


def reject_invalid(df: DataFrame, n: int, column: str = "v") -> DataFrame:
    """Rows whose array has exactly n finite numbers; a NaN would otherwise be pruned unseen."""
    v = F.col(column)
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return df.where(v.isNotNull() & (F.size(v) == n) & ~F.coalesce(bad, F.lit(True)))


def to_flat(df: DataFrame, n: int, column: str = "v") -> DataFrame:
    return df.select("obj_id", *[F.get(column, i).cast("double").alias(dim_col(i)) for i in range(n)])


def to_array(df: DataFrame) -> DataFrame:
    return df.select("obj_id", F.array(*dim_cols(width(df))).alias("v"))


def to_coords(df: DataFrame) -> DataFrame:
    """(obj_id, dim, val), a row for each coordinate."""
    return df.select("obj_id", F.posexplode(F.array(*dim_cols(width(df)))).alias("dim", "val"))


def from_coords(coords: DataFrame, n: int) -> DataFrame:
    return coords.groupBy("obj_id").pivot("dim", list(range(n))).agg(F.first("val")).select("obj_id", *[F.col(str(i)).alias(dim_col(i)) for i in range(n)])


def read_vectors(spark: SparkSession, path: str, form: str, n: int) -> DataFrame:
    """Vectors from CSV (obj_id and n columns) or JSON (obj_id, v); rows that don't parse or
    aren't n finite numbers are left out."""
    if form == "csv":
        schema = T.StructType([T.StructField("obj_id", T.LongType()), *[T.StructField(c, T.DoubleType()) for c in dim_cols(n)], T.StructField("_bad", T.StringType())])
        t = spark.read.schema(schema).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad").csv(path)
        t = t.where("_bad is null").select("obj_id", F.array(*dim_cols(n)).alias("v"))
    elif form == "json":
        t = spark.read.schema("obj_id long, v array<double>").json(path)
    else:
        t = spark.read.format(form).load(path).select("obj_id", "v")
    return to_flat(reject_invalid(t.where("obj_id is not null"), n), n)
