"""Line deduplication with two Bloom filters.

A line's key is the line without white space at its ends and with A-Z lower-cased. One
pass over the texts sets a once-seen and a twice-seen filter over the keys of each
document; only lines whose key the twice-seen filter holds are hashed with 128 bits,
counted exactly (one row per key and task leaves a task), and matched with the document
that keeps them. The filters have at most 2**27 bits at any input size: on a corpus for
which that is too few, more lines count as suspects and are shuffled, and the result
stays the same.

Nulls and ends: a null or empty text has one empty line, which is kept (the text becomes
empty); a null id ranks below every id; rows with equal ids each count as a document and
all keep the line if theirs is the largest id. An empty table gives an empty table.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subrange.llm import common as C

NO_ID = -(1 << 63)
FLUSH = 200_000


def line_keys(text: bytes, min_chars: int) -> tuple[list[bytes], list[int], list[bytes]]:
    """The lines; numbers of the lines whose key has ``min_chars`` code points; their digests."""
    lines = text.split(b"\n")
    at, digests = [], []
    for i, line in enumerate(lines):
        if len(line) >= min_chars:
            key = line.strip().lower()
            if len(key) >= min_chars and (key.isascii() or len(key.decode("utf-8", "replace")) >= min_chars):
                at.append(i)
                digests.append(xxhash.xxh3_128_digest(key))
    return lines, at, digests


def _pairs(digests: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(digests), np.uint64).reshape(-1, 2)


def _filter_values(batch: pa.RecordBatch, min_chars: int) -> Iterator[np.ndarray]:
    held: list[bytes] = []
    for _, text in C.rows_of(batch):
        held.extend(set(line_keys(text, min_chars)[2]))
        if len(held) > FLUSH:
            yield _pairs(held)[:, 0]
            held = []
    if held:
        yield _pairs(held)[:, 0]


def _counted(batches, twice, min_chars: int):
    """Per key that the filter holds: the task's documents with it and the largest id of them."""
    schema = pa.schema([("key", pa.binary()), ("n_docs", pa.int64()), ("keep_id", pa.int64())])
    seen: dict[bytes, list] = {}

    def rows():
        return pa.RecordBatch.from_pydict({"key": list(seen), "n_docs": [x[0] for x in seen.values()], "keep_id": [x[1] for x in seen.values()]}, schema)

    for batch in batches:
        ids = batch.column(0).fill_null(NO_ID).to_pylist()
        for i, text in C.rows_of(batch):
            digests = list(set(line_keys(text, min_chars)[2]))
            if not digests:
                continue
            for j in np.flatnonzero(C.suspected(twice.value, _pairs(digests)[:, 0])).tolist():
                x = seen.setdefault(digests[j], [0, NO_ID])
                x[0] += 1
                x[1] = max(x[1], ids[i])
        if len(seen) > FLUSH:
            yield rows()
            seen.clear()
    if seen:
        yield rows()


def repeated_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3, id_col: str = "doc_id") -> DataFrame:
    """(key, n_docs, keep_id) of every line key held by ``min_docs`` documents or more."""
    docs = docs.select(F.col(id_col).cast("long").alias("id"), "text")
    bits = C.filter_bits(docs)
    packed = C.twice_filter(lambda b: _filter_values(b, min_chars), docs.select("text"), bits)
    twice = docs.sparkSession.sparkContext.broadcast(packed)
    counted = docs.mapInArrow(lambda it: _counted(it, twice, min_chars), "key binary, n_docs long, keep_id long")
    found = counted.groupBy("key").agg(F.sum("n_docs").alias("n_docs"), F.max("keep_id").alias("keep_id"))
    return found.where(F.col("n_docs") >= min_docs)


class _Repeats:
    """Repeated keys sorted for look-up of a whole chunk at a time: 24 bytes a key."""

    def __init__(self, keys: np.ndarray, keep: np.ndarray):
        order = np.lexsort((keys[:, 1], keys[:, 0]))
        self.lo, self.hi, self.keep = keys[order, 0].copy(), keys[order, 1].copy(), keep[order]

    def keepers(self, digests: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(which digests are repeated, the id that keeps each)."""
        q = _pairs(digests)
        hit, keep = np.zeros(len(q), bool), np.zeros(len(q), np.int64)
        at = np.searchsorted(self.lo, q[:, 0])
        for shift in range(2):  # two keys that share 64 bits are still told apart
            p = np.minimum(at + shift, len(self.lo) - 1)
            same = (self.lo[p] == q[:, 0]) & (self.hi[p] == q[:, 1])
            keep[same] = self.keep[p[same]]
            hit |= same
        return hit, keep


def _dropped(text: bytes, own_id: int, min_chars: int, repeats: _Repeats | None) -> tuple[bytes, int, int]:
    lines, at, digests = line_keys(text, min_chars)
    gone: set[int] = set()
    if digests and repeats is not None and len(repeats.lo):
        hit, keep = repeats.keepers(digests)
        gone = {at[j] for j in np.flatnonzero(hit & (keep != own_id)).tolist()}
    if gone:
        text = b"\n".join(x for i, x in enumerate(lines) if i not in gone)
    return text, len(lines), len(gone)


def _results(batch: pa.RecordBatch, repeats_of, id_col: str, min_chars: int) -> dict[str, pa.Array]:
    ids = batch.column(batch.schema.get_field_index(id_col)).cast(pa.int64()).fill_null(NO_ID).to_pylist()
    texts, n, gone = [], [], []
    for i, text in C.rows_of(batch):
        kept, a, b = _dropped(text, ids[i], min_chars, repeats_of(i))
        texts.append(kept)
        n.append(a)
        gone.append(b)
    return {"text": pa.array(texts, pa.binary()).cast(pa.string()), "n_lines": pa.array(n, pa.int64()), "n_dropped": pa.array(gone, pa.int64())}


ADDED = {"text": "string", "n_lines": "long", "n_dropped": "long"}


def dedup_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3, id_col: str = "doc_id", broadcast_bytes: int = 64 << 20) -> DataFrame:
    """``docs`` with repeated lines left only in the document of the largest id that holds
    them, and with ``n_lines`` (before) and ``n_dropped``; columns of these names give way.

    The repeated keys (24 bytes each) are broadcast while they measure at most
    ``broadcast_bytes``; beyond, they are joined with the suspected lines and the lines to
    drop with their documents, both by shuffles that adaptive execution can split.
    """
    spark = docs.sparkSession
    found = C.stored(repeated_lines(docs, min_chars, min_docs, id_col), "repeated-lines")
    if found.count() * 24 <= broadcast_bytes:
        rows = found.select("key", "keep_id").toArrow()
        keys = _pairs([k.as_py() for k in rows["key"]]) if len(rows) else np.zeros((0, 2), np.uint64)
        table = spark.sparkContext.broadcast(_Repeats(keys, np.asarray(rows["keep_id"], np.int64)))
        return C.mapped(docs, lambda b: _results(b, lambda i: table.value, id_col, min_chars), ADDED)
    return _dedup_by_join(docs, found, min_chars, id_col)



def _dedup_by_join(docs: DataFrame, found: DataFrame, min_chars: int, id_col: str) -> DataFrame:
    """The same by joins; a document is known by its id and its text, equal rows lose equal lines."""
    keyed = docs.select(F.col(id_col).cast("long").alias("id"), "text").distinct()

    def lines(batches):
        schema = pa.schema([("id", pa.int64()), ("text_key", pa.binary()), ("key", pa.binary())])
        for batch in batches:
            ids = batch.column(0).to_pylist()
            for i, text in C.rows_of(batch):
                keys = sorted(set(line_keys(text, min_chars)[2]))
                if keys:
                    yield pa.RecordBatch.from_pydict({"id": [ids[i]] * len(keys), "text_key": [hashlib.sha256(text).digest()] * len(keys), "key": keys}, schema)

    own = keyed.mapInArrow(lines, "id long, text_key binary, key binary")
    drops = own.join(found, "key").where(F.coalesce("id", F.lit(NO_ID)) != F.col("keep_id"))
    drops = drops.groupBy("id", "text_key").agg(F.array_join(F.transform(F.array_sort(F.collect_set("key")), F.hex), "").alias("_gone"))
    drops = drops.withColumnsRenamed({"id": "_id", "text_key": "_text_key"})
    whole = docs.join(drops, F.col(id_col).cast("long").eqNullSafe(F.col("_id")) & (F.unhex(F.sha2(F.coalesce("text", F.lit("")), 256)) == F.col("_text_key")), "left").drop("_id", "_text_key")

    def results(batch):
        gone = batch.column(batch.schema.get_field_index("_gone")).to_pylist()

        def repeats(i):
            if not gone[i]:
                return None
            keys = np.frombuffer(bytes.fromhex(gone[i]), np.uint64).reshape(-1, 2)
            return _Repeats(keys, np.full(len(keys), NO_ID + 1))

        return _results(batch, repeats, id_col, min_chars)

    return C.mapped(whole, results, ADDED).drop("_gone")
