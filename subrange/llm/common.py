"""Building blocks shared by the text operators.

Texts are handled as UTF-8 bytes. A chunk is a run of rows of one Arrow batch whose
texts hold about ``CHUNK_BYTES``; every array made for a chunk is proportional to it,
so a worker's memory doesn't depend on the size of a batch or a partition (a single
longer text forms a chunk of its own).
"""

from __future__ import annotations

import atexit
import gc
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CHUNK_BYTES = 1 << 19
WHITE = b" \t\n\x0b\x0c\r"

_MUL = 0x9E3779B97F4A7C15 | 1
_INV = pow(_MUL, -1, 1 << 64)


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the folder that all executors share; removed when the driver ends."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        jvm = spark.sparkContext._jvm
        root = f"file://{jvm.System.getProperty('java.io.tmpdir')}/subrange-shared"
    path = f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    atexit.register(_remove, spark, path)
    return path


def _remove(spark: SparkSession, path: str) -> None:
    try:
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
    except Exception:  # the session has ended; nothing is left to clean with
        pass


def stored(df: DataFrame, name: str) -> DataFrame:
    """The rows of ``df`` written to the shared folder and read back: lineage ends here."""
    spark = df.sparkSession
    path = scratch(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def plan_bytes(df: DataFrame) -> int:
    """Catalyst's estimate of the input's size, 0 if it has none."""
    n = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return 0 if n >= 1 << 60 else n


#: Rows of a batch that goes to a Python worker, at most; a batch is held by the JVM and the worker.
BATCH_ROWS = 2000


def small_batches(df: DataFrame) -> DataFrame:
    """``df``, with the session's limit on rows of an Arrow batch lowered to BATCH_ROWS where it is higher."""
    conf, name = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(conf.get(name)) <= BATCH_ROWS:
        conf.set(name, BATCH_ROWS)
    return df


def tidy() -> None:
    """Frees what earlier tasks left in a worker that Spark uses again: their functions and the
    arrays these hold lie in cycles, and Arrow's pool keeps what it has freed."""
    gc.collect()
    pa.default_memory_pool().release_unused()


def chunks(batch: pa.RecordBatch, column: str = "text", limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of consecutive runs of rows; a null text counts as empty."""
    texts = batch.column(batch.schema.get_field_index(column))
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = texts.fill_null("")
    n = len(texts)
    if not n:
        return
    kind = np.int64 if pa.types.is_large_string(texts.type) else np.int32
    offs = np.frombuffer(texts.buffers()[1], kind)[texts.offset : texts.offset + n + 1].astype(np.int64)
    data = texts.buffers()[2]
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    first = 0
    while first < n:
        end = int(np.searchsorted(offs, offs[first] + limit, "right")) - 1
        end = min(n, max(first + 1, end))
        yield first, end, data[offs[first] : offs[end]], offs[first : end + 1] - offs[first]
        first = end


def slices(batch: pa.RecordBatch, rows: int = 500) -> Iterator[pa.RecordBatch]:
    """Consecutive parts of a batch, so that arrays made for a part stay small."""
    for i in range(0, batch.num_rows, rows):
        yield batch.slice(i, rows)


def byte_table(members: bytes, other: bool = False) -> np.ndarray:
    """A table of 256 flags: ``other`` for the bytes listed, its opposite for the rest."""
    table = np.full(256, not other)
    table[list(members)] = other
    return table


NOT_WHITE = byte_table(WHITE)
#: Digits, letters of either case and every byte above ASCII.
ALNUM = byte_table(bytes(b for b in range(128) if not chr(b).isalnum()))
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def word_spans(data: np.ndarray, offs: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, row) of each maximal run of bytes flagged in ``table``, never across rows."""
    if not len(data):
        return (np.zeros(0, np.int64),) * 3
    inside = table[data]
    before, after = np.empty_like(inside), np.empty_like(inside)
    before[0] = after[-1] = False
    before[1:], after[:-1] = inside[:-1], inside[1:]
    edges = offs[(offs > 0) & (offs < len(data))]
    before[edges] = False
    after[edges - 1] = False
    starts = np.flatnonzero(inside & ~before)
    ends = np.flatnonzero(inside & ~after) + 1
    return starts, ends, np.searchsorted(offs, starts, "right") - 1


class Powers:
    """Powers of the hash base and of its inverse, grown on demand; pickled without them, so
    that what has been computed on the driver doesn't travel with every task."""

    def __init__(self):
        self.up = self.down = np.ones(1, np.uint64)

    def __reduce__(self):
        return Powers, ()

    def first(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            for name, base in (("up", _MUL), ("down", _INV)):
                a = np.full(max(n, CHUNK_BYTES + 1), base, np.uint64)
                a[0] = 1
                setattr(self, name, np.multiply.accumulate(a))
        return self.up[:n], self.down[:n]


POWERS = Powers()


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span's bytes, the same wherever the span lies."""
    up, down = POWERS.first(len(data) + 1)
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data + np.uint64(1)) * up[:-1], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts])


def gram_hashes(h: np.ndarray, k: int, seed: int = 1) -> np.ndarray:
    """Hash of each k consecutive values of ``h`` (len(h) - k + 1 values)."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    base = (_MUL * (2 * seed + 1)) % (1 << 64) | 1
    out, power = np.zeros(n, np.uint64), 1
    for j in range(k):
        out += h[j : j + n] * np.uint64(power)
        power = power * base % (1 << 64)
    return mix(out)


def as_long(h: np.ndarray) -> np.ndarray:
    return h.view(np.int64)


# -- two Bloom filters: bits seen by one insertion and bits seen by two ------------------

MIN_BITS, MAX_BITS, PROBES = 20, 27, 3
SEGMENT_BITS = 19


def filter_bits(df: DataFrame, per_byte: float = 0.125, most: int = MAX_BITS) -> int:
    """log2 of a filter's bits for an input of this size; 2**most bits at most, at any size."""
    want = plan_bytes(df) * per_byte
    return int(min(most, max(MIN_BITS, np.ceil(np.log2(max(want, 1))))))


def probe_bits(h: np.ndarray, bits: int) -> list[np.ndarray]:
    mask = np.uint64((1 << bits) - 1)
    step = (h >> np.uint64(32)) | np.uint64(1)
    return [((h + np.uint64(i) * step) & mask).astype(np.int64) for i in range(PROBES)]


class SeenTwice:
    """State of one task, two bits a cell: those an insertion set and those set again."""

    def __init__(self, bits: int):
        self.bits = bits
        self.once, self.twice = (np.zeros((1 << bits) // 8, np.uint8) for _ in range(2))

    def add(self, h: np.ndarray) -> None:
        """Insert values; equal ones within the call count as often as they come."""
        h, n = np.unique(h, return_counts=True)
        at = [(a >> 3, np.uint8(128) >> (a & 7).astype(np.uint8)) for a in probe_bits(h, self.bits)]
        seen = np.ones(len(h), bool)
        for a, bit in at:
            seen &= (self.once[a] & bit) > 0
        again = seen | (n > 1)
        for a, bit in at:
            np.bitwise_or.at(self.once, a, bit)
            np.bitwise_or.at(self.twice, a[again], bit[again])

    def rows(self) -> Iterator[pa.RecordBatch]:
        size, task = (1 << min(SEGMENT_BITS, self.bits)) // 8, TaskContext.get().partitionId()
        for k in range(0, len(self.once), size):
            part = [p[k : k + size] for p in (self.once, self.twice)]
            if part[0].any():
                once, twice = (zlib.compress(p.tobytes(), 1) for p in part)
                yield pa.RecordBatch.from_pydict({"segment": [k // size], "task": [task], "once": [once], "twice": [twice]}, SEGMENTS)


SEGMENTS = pa.schema([("segment", pa.int32()), ("task", pa.int32()), ("once", pa.binary()), ("twice", pa.binary())])
#: Tasks that keep a fixed-size state, at most, and rows of states that one task merges at a time.
STATE_TASKS, MERGED_TASKS = 4096, 64


def few_tasks(df: DataFrame) -> DataFrame:
    """``df`` in STATE_TASKS partitions at most, so that the states of all tasks together have a bound."""
    return small_batches(df).coalesce(STATE_TASKS)


def merged(states: DataFrame, part: str, merge) -> DataFrame:
    """The states of all tasks merged, a row for each value of ``part``: first those of each
    MERGED_TASKS tasks, then what these gave; a task streams through at most that many rows of
    a part (STATE_TASKS is the square of MERGED_TASKS)."""
    some = states.groupBy(part, F.floor(F.col("task") / MERGED_TASKS)).applyInArrow(merge, states.schema)
    return some.groupBy(part).applyInArrow(merge, states.schema)


def twice_filter(hash_rows, df: DataFrame, bits: int) -> np.ndarray:
    """Packed bits of the twice-seen filter over the 64-bit values that ``hash_rows(batch)``
    yields for every batch of ``df``. A value inserted twice or more always has all its bits
    set; others seldom have. 2**bits / 8 bytes whatever the input."""

    def build(batches):
        tidy()
        seen = SeenTwice(bits)
        for batch in batches:
            for h in hash_rows(batch):
                for i in range(0, len(h), 1 << 18):
                    seen.add(h[i : i + (1 << 18)])
        yield from seen.rows()

    def merge(held: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        once = twice = segment = None
        for batch in held:
            segment = batch.column(0)[0].as_py()
            for a, b in zip(batch.column(2), batch.column(3), strict=True):
                a, b = (np.frombuffer(zlib.decompress(x.as_py()), np.uint8) for x in (a, b))
                if once is None:
                    once, twice = a.copy(), b.copy()
                else:
                    twice |= b | (once & a)
                    once |= a
        yield pa.RecordBatch.from_pydict({"segment": [segment], "task": [0], "once": [zlib.compress(once.tobytes(), 1)], "twice": [zlib.compress(twice.tobytes(), 1)]}, SEGMENTS)

    parts = few_tasks(df).mapInArrow(build, "segment int, task int, once binary, twice binary")
    size = (1 << min(SEGMENT_BITS, bits)) // 8
    out = np.zeros((1 << bits) // 8, np.uint8)
    for row in merged(parts, "segment", merge).select("segment", "twice").collect():
        out[row.segment * size : (row.segment + 1) * size] = np.frombuffer(zlib.decompress(row.twice), np.uint8)
    return out


def suspected(packed: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Which values may have been inserted twice."""
    bits = int(len(packed) * 8).bit_length() - 1
    out = np.ones(len(h), bool)
    for a in probe_bits(h, bits):
        out &= ((packed[a >> 3] >> (7 - (a & 7)).astype(np.uint8)) & 1).astype(bool)
    return out


def appended(batch: pa.RecordBatch, columns: dict[str, pa.Array]) -> pa.RecordBatch:
    """The batch with columns put after its own."""
    return pa.RecordBatch.from_arrays([*batch.columns, *columns.values()], names=[*batch.schema.names, *columns])


def tables(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def broadcast_if(df: DataFrame, size_bytes: int, bound: int) -> DataFrame:
    """Hinted for broadcast when its measured size is within the bound; else the planner joins by shuffling."""
    return F.broadcast(df) if size_bytes <= bound else df


def without(df: DataFrame, *names: str) -> DataFrame:
    """``df`` without columns that an operator is about to add: its own results take those names."""
    low = {n.lower() for n in names}
    return df.select([F.col(f"`{c}`") for c in df.columns if c.lower() not in low])


def mapped(df: DataFrame, fn, added: dict[str, str]) -> DataFrame:
    """Rows of ``df`` with the columns ``added`` (name to SQL type), which ``fn(batch)`` gives
    as a dict of Arrow arrays; columns of these names in ``df`` give way, ``text`` too if added."""
    small_batches(df)
    kept = [c for c in df.columns if c.lower() not in added]
    passed = without(df, *added)
    schema = passed.schema
    fields = [(f.name, f.dataType.simpleString()) for f in schema]
    whole = ", ".join(f"`{n}` {t}" for n, t in [*fields, *added.items()])
    names = set(kept)

    def run(batches):
        tidy()
        for batch in (part for whole in batches for part in slices(whole, 1000)):
            new = fn(batch)
            cols = [(n, batch.column(i)) for i, n in enumerate(batch.schema.names) if n in names]
            cols += [(n, new[n]) for n in added]
            yield pa.RecordBatch.from_arrays([c for _, c in cols], names=[n for n, _ in cols])

    return df.mapInArrow(run, whole)


def rows_of(batch: pa.RecordBatch, column: str = "text") -> Iterator[tuple[int, bytes]]:
    """(row number, UTF-8 bytes) of every row, without copying the batch; null as empty."""
    for first, end, data, offs in chunks(batch, column):
        raw = data.tobytes()
        for i in range(end - first):
            yield first + i, raw[offs[i] : offs[i + 1]]
