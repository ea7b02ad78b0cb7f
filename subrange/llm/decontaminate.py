"""Benchmark decontamination by Wu-Manber multi-pattern search over words.

Test strings are the windows of ``window`` consecutive words of each benchmark item (an
item with fewer words is one string). Words are the symbols: for strings of one length a
table gives, for a block of two words, how far the search may move on before a string can
end; where it gives 0, the bucket of strings with that last block is looked up, and the
strings in it are compared word for word. Many stretches of a chunk are searched side by
side, each with a cursor of its own.

The strings of at most ``block_bytes`` of benchmark text are broadcast at a time; a larger
benchmark is cut into blocks of items by a hash, and the documents pass the blocks one
after another in the same stage (with a stored table after every fourth).

Nulls and ends: a null or empty text has no words and isn't contaminated; an item without
words, or with a null id, has no test strings; repeated items count once for each id. An
empty benchmark leaves every document clean; empty documents give an empty table.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subrange.llm import common as C

SHIFT_BITS = 16
LANE = 256


def words_of(text: bytes) -> list[bytes]:
    """Lower-cased words: digits, ASCII letters and bytes above ASCII."""
    return text.translate(_NORMAL).split()


_NORMAL = bytes(int(C.LOWER[b]) if C.ALNUM[b] else 32 for b in range(256))


class StringsOfOneLength:
    def __init__(self, length: int, strings: list[bytes]):
        self.length, self.strings = length, strings
        joined = b" ".join(strings)
        data = np.frombuffer(joined, np.uint8)
        s, e, _ = C.word_spans(data, np.array([0, len(data)]), C.ALNUM)
        h = C.span_hashes(data, s, e).reshape(len(strings), length)
        self.block = min(2, length)
        self.shift = np.full(1 << SHIFT_BITS, length - self.block + 1, np.int64)
        for j in range(self.block, length + 1):
            np.minimum.at(self.shift, self._slot(self._blocks(h[:, j - self.block : j])), length - j)
        last = self._blocks(h[:, length - self.block :])
        self.order = np.argsort(last, kind="stable")
        self.last = last[self.order]

    @staticmethod
    def _slot(block: np.ndarray) -> np.ndarray:
        return (block >> np.uint64(64 - SHIFT_BITS)).astype(np.int64)

    @staticmethod
    def _blocks(h: np.ndarray) -> np.ndarray:
        """One value for each row of one or two word hashes."""
        return C.mix(h[:, 0]) if h.shape[1] == 1 else C.mix(h[:, 0] * np.uint64(3) + h[:, 1])

    def ends(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(word number of a possible last word, number of the string), before comparison."""
        n, m = len(h), self.length
        if n < m:
            return (np.zeros(0, np.int64),) * 2
        block = C.mix(h) if self.block == 1 else np.concatenate([h[:1], C.mix(h[:-1] * np.uint64(3) + h[1:])])
        at = np.arange(m - 1, n, LANE, dtype=np.int64)
        stop = np.minimum(at + LANE, n)
        found = []
        while len(at):
            step = self.shift[self._slot(block[at])]
            found.append(at[step == 0])
            at = at + np.maximum(step, 1)
            left = at < stop
            at, stop = at[left], stop[left]
        ends = np.sort(np.concatenate(found))
        lo, hi = (np.searchsorted(self.last, block[ends], side) for side in ("left", "right"))
        many = hi - lo
        first = np.repeat(lo - np.concatenate([[0], np.cumsum(many)[:-1]]), many) if len(ends) else lo
        return np.repeat(ends, many), self.order[first + np.arange(len(first))] if many.sum() else np.zeros(0, np.int64)


class Patterns:
    """Test strings of a block of items, grouped by their number of words."""

    def __init__(self, items: list[tuple[str, str]], window: int):
        held: dict[bytes, set[str]] = {}
        for item, text in items:
            w = words_of((text or "").encode())
            if item is None or not w:
                continue
            for i in range(max(1, len(w) - window + 1)):
                held.setdefault(b" ".join(w[i : i + window]), set()).add(str(item))
        by_length: dict[int, list[bytes]] = {}
        for s in sorted(held):
            by_length.setdefault(s.count(b" ") + 1, []).append(s)
        self.groups = [StringsOfOneLength(n, s) for n, s in sorted(by_length.items())]
        self.items = [[sorted(held[s]) for s in g.strings] for g in self.groups]


def _search(data: np.ndarray, offs: np.ndarray, patterns: Patterns):
    """(words a row, first word of each row, per group (starts, ends, rows, string numbers))."""
    s, e, row = C.word_spans(data, offs, C.ALNUM)
    lowered = C.LOWER[data]
    h = C.span_hashes(lowered, s, e)
    n = np.bincount(row, minlength=len(offs) - 1)
    raw = lowered.tobytes()
    hits = []
    for g, items in zip(patterns.groups, patterns.items, strict=True):
        ends, strings = g.ends(h)
        starts = ends - g.length + 1
        ok = row[starts] == row[ends]
        for a, b, k in zip(starts[ok].tolist(), ends[ok].tolist(), strings[ok].tolist(), strict=True):
            if b" ".join(raw[s[a] : e[b]].translate(_NORMAL).split()) == g.strings[k]:
                hits.append((int(row[a]), a, b + 1, items[k]))
    return n, np.concatenate([[0], np.cumsum(n)]), hits


def _merge(spans: list[int]) -> list[int]:
    """Flat [start, end, ...] pairs, joined where they touch."""
    out: list[int] = []
    for a, b in sorted(zip(spans[::2], spans[1::2], strict=True)):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += [a, b]
    return out


ADDED = {"n_words": "long", "hit_spans": "array<long>", "item_ids": "array<string>"}


def _results(batch: pa.RecordBatch, patterns: Patterns, again: bool) -> dict[str, pa.Array]:
    words = np.zeros(batch.num_rows, np.int64)
    before = [batch.column(batch.schema.get_field_index(c)).to_pylist() if again else [[]] * batch.num_rows for c in ("hit_spans", "item_ids")]
    spans, items = ({i: list(x) for i, x in enumerate(col) if x} for col in before)
    for first, end, data, offs in C.chunks(batch):
        n, start, hits = _search(data, offs, patterns)
        words[first:end] = n
        for r, a, b, ids in hits:
            spans.setdefault(first + r, []).extend((a - int(start[r]), b - int(start[r])))
            items.setdefault(first + r, []).extend(ids)
    return {
        "n_words": pa.array(words),
        "hit_spans": pa.array([_merge(spans.get(i, [])) for i in range(batch.num_rows)], pa.list_(pa.int64())),
        "item_ids": pa.array([sorted(set(items.get(i, []))) for i in range(batch.num_rows)], pa.list_(pa.string())),
    }


def find_benchmark(docs: DataFrame, benchmark: DataFrame, window: int = 13, least_share: float = 0.05, block_bytes: int = 32 << 20) -> DataFrame:
    """``docs`` with n_words, hit_spans (flat word ranges), item_ids (sorted as strings), n_hit
    and ``contaminated`` (some word is hit, and at least ``least_share`` of the words are);
    columns of these names give way."""
    spark = docs.sparkSession
    bench = benchmark.select(F.col("item_id").cast("string").alias("item_id"), "text")
    size = bench.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n_blocks = max(1, -(-size // block_bytes))
    out = docs
    for k in range(n_blocks):
        block = bench.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n_blocks)) == k) if n_blocks > 1 else bench
        patterns = spark.sparkContext.broadcast(Patterns([tuple(r) for r in block.collect()], window))
        if k % 4 == 3:
            out = C.stored(out, "decontaminate")
        if k == 0:
            out = C.mapped(out, lambda b, p=patterns: _results(b, p.value, False), ADDED)
        else:
            out = C.mapped(out, lambda b, p=patterns: _results(b, p.value, True), ADDED)
    n_hit = F.aggregate(F.sequence(F.lit(1), F.size("hit_spans")), F.lit(0).cast("long"), lambda s, i: s + F.when(i % 2 == 0, F.element_at("hit_spans", i)).otherwise(-F.element_at("hit_spans", i)))
    out = C.without(out, "n_hit", "contaminated")
    out = out.withColumn("n_hit", F.when(F.size("hit_spans") == 0, F.lit(0).cast("long")).otherwise(n_hit))
    parts = round(1 / least_share)
    return out.withColumn("contaminated", (F.col("n_hit") > 0) & (parts * F.col("n_hit") >= F.col("n_words")))


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = 13, least_share: float = 0.05) -> DataFrame:
    """The documents that aren't contaminated, with their own columns only."""
    found = find_benchmark(C.without(docs, *ADDED, "n_hit", "contaminated"), benchmark, window, least_share)
    clashing = [c for c in docs.columns if c.lower() in {*ADDED, "n_hit", "contaminated"}]
    if clashing:  # they come back beside the verdict, under names of their own
        spare = docs.withColumnsRenamed({c: f"_own_{c}" for c in clashing})
        found = find_benchmark(spare, benchmark, window, least_share)
        found = found.where(~F.col("contaminated")).drop(*ADDED, "n_hit", "contaminated")
        return found.withColumnsRenamed({f"_own_{c}": c for c in clashing}).select(docs.columns)
    return found.where(~F.col("contaminated")).select(docs.columns)
