"""Shards cut from a Hilbert curve over metadata.

Each dimension is quantised to 2**bits levels; a document's place on the curve through
those cells orders the table, and equal runs of that order become the shards, so that a
shard covers few values of every dimension and its files can be skipped by any of them.

The order is total (cell, part, checksum of the text, id), so ranks are whole numbers without
gaps. They come from counts: a cell is split by a hash into parts of about ``rows_each`` rows, the
parts' counts give each part's first rank, and rows are numbered within their part. A cell
that holds a third of all rows is thus numbered by many tasks.

Nulls and ends: a null text has size 1 and the checksum of no bytes; a null dimension has
a level of its own; rows equal in every column get consecutive slots; an empty table gives
an empty table.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from subrange.llm import common as C


#: Most bits a dimension by default: three of them make 32,768 cells.
MOST_BITS = 5


def hilbert_place(cell: list[int], bits: int) -> int:
    """Place of a cell on the Hilbert curve of len(cell) dimensions, by Gray-code rotations."""
    x, n = list(cell), len(cell)
    high = 1 << (bits - 1)
    q = high
    while q > 1:
        p = q - 1
        for i in range(n):
            if x[i] & q:
                x[0] ^= p
            else:
                t = (x[0] ^ x[i]) & p
                x[0] ^= t
                x[i] ^= t
        q >>= 1
    for i in range(1, n):
        x[i] ^= x[i - 1]
    t, q = 0, high
    while q > 1:
        if x[n - 1] & q:
            t ^= q - 1
        q >>= 1
    place = 0
    for b in range(bits - 1, -1, -1):
        for v in x:
            place = place << 1 | ((v ^ t) >> b & 1)
    return place


def frequent_values(docs: DataFrame, name: str, most: int) -> list[str]:
    """The ``most`` most frequent names of a column, in their order; the rest share a level."""
    counts = docs.where(F.col(f"`{name}`").isNotNull()).groupBy(F.col(f"`{name}`").cast("string").alias("v")).agg(F.count("*").alias("n"))
    return sorted(r.v for r in counts.orderBy(F.desc("n"), "v").limit(most).collect())


def category_level(c: Column, values: list[str], bits: int) -> Column:
    """A level for a name: 0 for null, its rank among the frequent ``values`` from 1 on, and the
    last level for all others. Neighbouring names are neighbours, and no two frequent ones share a level."""
    rank = F.lit(None).cast("int")
    if values:
        rank = F.create_map(*[F.lit(x) for i, v in enumerate(values) for x in (v, i + 1)])[c.cast("string")]
    return F.when(c.isNull(), F.lit(0)).otherwise(F.coalesce(rank, F.lit((1 << bits) - 1))).cast("int")


def size_level(c: Column, bits: int) -> Column:
    """A level for a positive size: its logarithm to base 2, at most 2**bits - 1."""
    return F.least(F.floor(F.log2(F.greatest(c, F.lit(1)).cast("double"))), F.lit((1 << bits) - 1)).cast("int")


def hilbert_shards(docs: DataFrame, n_shards: int = 16, law: str = "rows", dims: tuple[str, ...] = ("lang", "source"), bits: int | None = None, id_col: str = "doc_id", rows_each: int = 20_000) -> DataFrame:
    """One row a document: id, size, text_crc32, law, place, shard and slot (its rank in the shard).

    ``rows`` cuts runs whose counts differ by one at most; ``bytes`` cuts at equal shares of
    the running sum of sizes. ``dims`` are quantised by rank among their frequent names, the
    size by its logarithm, all to 2**bits levels; without ``bits`` as many as the names need,
    4 to MOST_BITS.
    """
    if law not in ("rows", "bytes"):
        raise ValueError("the law of runs of a curve is 'rows' or 'bytes'")
    spark = docs.sparkSession
    raw = F.coalesce(F.col("text").cast("binary"), F.lit(b""))
    size = (F.octet_length(raw) + 1).cast("long")
    names = [frequent_values(docs, c, (1 << (bits or MOST_BITS)) - 2) for c in dims]
    bits = bits or max(4, *(math.ceil(math.log2(len(v) + 2)) for v in names))
    levels = [category_level(F.col(f"`{c}`"), v, bits) for c, v in zip(dims, names, strict=True)]
    rows = docs.select(F.col(id_col).alias("id"), size.alias("size"), F.crc32(raw).alias("crc"), *[v.alias(f"level{i}") for i, v in enumerate(levels)])
    rows = rows.withColumn(f"level{len(dims)}", size_level(F.col("size"), bits))
    n = len(dims) + 1
    side = 1 << bits
    cells = [(*c, hilbert_place(c, bits)) for c in ([k >> (bits * i) & (side - 1) for i in range(n)] for k in range(side**n))]
    curve = spark.createDataFrame(cells, ", ".join([*(f"level{i} int" for i in range(n)), "place long"]))
    rows = rows.join(F.broadcast(curve), [f"level{i}" for i in range(n)]).drop(*[f"level{i}" for i in range(n)])
    rows = C.stored(rows, "curve-places")  # 30 bytes a document; the texts are read once
    # at most side ** n cells, whatever the number of documents
    per_cell = rows.groupBy("place").agg(F.count("*").alias("n_cell"))
    parts = per_cell.select("place", F.ceil(F.col("n_cell") / rows_each).alias("n_parts"))
    rows = rows.join(F.broadcast(parts), "place").withColumn("part", F.pmod(F.xxhash64("crc", "id"), F.col("n_parts"))).drop("n_parts")
    counts = C.stored(rows.groupBy("place", "part").agg(F.count("*").alias("n"), F.sum("size").alias("b")), "curve-counts")
    all_n, all_b = (x or 1 for x in counts.agg(F.sum("n"), F.sum("b")).first())
    before = Window.orderBy("place", "part").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("place", "part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("rank0"), F.coalesce(F.sum("b").over(before), F.lit(0)).alias("bytes0"))
    inside = Window.partitionBy("place", "part").orderBy("crc", "id", "size")
    run = inside.rowsBetween(Window.unboundedPreceding, -1)
    ranked = rows.select("*", F.row_number().over(inside).alias("r"), F.coalesce(F.sum("size").over(run), F.lit(0)).alias("b"))
    ranked = ranked.join(starts, ["place", "part"]).withColumn("rank", F.col("rank0") + F.col("r") - 1).withColumn("at", F.col("bytes0") + F.col("b"))
    shard = F.expr(f"rank * {n_shards} div {all_n}" if law == "rows" else f"at * {n_shards} div {all_b}")
    out = ranked.select(F.col("id").alias(id_col), "size", F.col("crc").alias("text_crc32"), F.lit(law).alias("law"), shard.cast("int").alias("shard"), "rank", "place")
    if law == "rows":  # the first rank of a shard is the least r with r * n_shards >= shard * all_n
        first = F.expr(f"(shard * {all_n}L + {n_shards - 1}) div {n_shards}")
        return out.select(id_col, "size", "text_crc32", "law", "shard", (F.col("rank") - first).cast("long").alias("slot"), "place")
    least = out.groupBy("shard").agg(F.min("rank").alias("rank1"))
    return out.join(F.broadcast(least), "shard").withColumn("slot", F.col("rank") - F.col("rank1")).select(id_col, "size", "text_crc32", "law", "shard", "slot", "place")


def write_shards(docs: DataFrame, path: str, id_col: str = "doc_id", **options) -> DataFrame:
    """Writes ``docs`` as one folder a shard, sorted by slot; returns (shard, n, bytes, first and
    last place), the table by which a reader skips shards. Rows are matched by id and text."""
    places = hilbert_shards(docs, id_col=id_col, **options).distinct()
    key = [F.col(f"d.{id_col}").eqNullSafe(F.col(f"p.{id_col}")), F.crc32(F.coalesce(F.col("d.text").cast("binary"), F.lit(b""))) == F.col("p.text_crc32")]
    one = places.groupBy(id_col, "text_crc32").agg(F.min_by("shard", "slot").alias("shard"), F.min("slot").alias("slot"), F.min("place").alias("place"))
    joined = docs.alias("d").join(one.alias("p"), key[0] & key[1]).select("d.*", F.col("p.shard").alias("_shard"), F.col("p.slot").alias("_slot"), F.col("p.place").alias("_place"))
    joined.repartitionByRange("_shard", "_slot").sortWithinPartitions("_shard", "_slot").write.partitionBy("_shard").parquet(path)
    return joined.groupBy(F.col("_shard").alias("shard")).agg(F.count("*").alias("n"), F.sum(F.octet_length(F.coalesce("text", F.lit("")))).alias("bytes"), F.min("_place").alias("first_place"), F.max("_place").alias("last_place"))
