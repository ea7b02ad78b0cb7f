"""N-gram Jaccard join with adaptive multi-match prefixes, and its components.

A document's set holds the hashes (64 bits) of its distinct word shingles. Documents with
equal sets form a class, known by a 128-bit digest of the set; the join works on classes,
so copies are never paired. Tokens are ordered by estimated frequency (a count sketch of
fixed size over all documents), rarest first. Of two sets of Jaccard similarity t or more,
each with a prefix of n - ceil(t n) + l tokens, the prefixes share l tokens at least. Each
class picks its own l by estimated cost: longer prefixes cost more look-ups, but a pair must
then share min(l, l') tokens before it is verified.

One aggregation by token drops tokens of one class and pairs the two classes that share a token
with nobody else; tokens of more classes are joined. First every class is verified with
one hub, at best the class with most of its prefix shared among those that share a token;
classes linked so far count as one component, and further rounds look only at pairs of
classes in different components, so that a group of near copies costs about one pair a
member. The last round verifies every pair that is left.

The table of classes holds the parity of each class's tokens in PARITY_BITS cells. Two sets differ
in as many tokens at least as their parities differ in cells, so pairs whose parities differ in
more cells than linked sets may differ in tokens are dropped early, exactly. For
long sets that bound says little; pairs found are held against counts of tokens in a number
of cells that grows with the set (a byte a cell, modulo 256), which bound the difference in
the same way, before whole sets are fetched.

Nulls and ends: a text without words (or null) has an empty set, links with nothing and is
its own component; fewer words than a shingle form one shingle; a null id doesn't name a
component unless no id of the component does. Repeated rows are copies of each other.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subrange.llm import common as C

SKETCH_BITS, SKETCH_ROWS, SKETCH_PARTS = 20, 2, 32
MOST_MATCHES = 6
VERIFY_COST = 8.0
PARITY_BITS = 256
CELL_TOKENS = 8


def token_sets(batch: pa.RecordBatch, k: int):
    """(row, sorted distinct shingle hashes) of every row of a batch."""
    for first, end, data, offs in C.chunks(batch):
        lowered = C.LOWER[data]
        s, e, row = C.word_spans(data, offs, C.NOT_WHITE)
        h = C.span_hashes(lowered, s, e)
        grams = C.gram_hashes(h, k)
        at = np.searchsorted(row, np.arange(end - first + 1))
        for i in range(end - first):
            a, b = int(at[i]), int(at[i + 1])
            if b - a >= k:
                yield first + i, np.unique(grams[a : b - k + 1])
            elif b > a:
                yield first + i, C.gram_hashes(h[a:b], b - a, seed=97)
            else:
                yield first + i, np.zeros(0, np.uint64)


def set_digest(tokens: np.ndarray) -> bytes:
    """128 bits that equal sets share."""
    a = C.mix(tokens ^ np.uint64(0x5851F42D4C957F2D)).sum(dtype=np.uint64)
    b = C.mix(tokens + np.uint64(0x14057B7EF767814F)).sum(dtype=np.uint64)
    return np.array([a, b ^ np.uint64(len(tokens))], np.uint64).tobytes()


def parity(tokens: np.ndarray) -> np.ndarray:
    """PARITY_BITS parities of the number of tokens in each cell, as 64-bit integers."""
    odd = np.bincount((tokens >> np.uint64(7)).astype(np.int64) & (PARITY_BITS - 1), minlength=PARITY_BITS) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def cells(tokens: np.ndarray) -> bytes:
    """Number of tokens in each cell, modulo 256; a power of two of cells, CELL_TOKENS tokens a cell at most."""
    size = 1 << max(4, int(np.ceil(np.log2(max(len(tokens), 1) / CELL_TOKENS))))
    return np.bincount((tokens >> np.uint64(7)).astype(np.int64) & (size - 1), minlength=size).astype(np.uint8).tobytes()


def least_difference(x: np.ndarray, y: np.ndarray) -> int:
    """Tokens in which sets of these cells differ at least; the finer cells are folded."""
    size = min(len(x), len(y))
    x, y = (a.reshape(-1, size).sum(axis=0, dtype=np.uint8) for a in (x, y))
    return int(np.minimum(x - y, y - x).sum(dtype=np.int64))


def _slots(tokens: np.ndarray) -> list[np.ndarray]:
    return [(tokens >> np.uint64(20 * r)).astype(np.int64) & ((1 << SKETCH_BITS) - 1) for r in range(SKETCH_ROWS)]


def frequency_sketch(docs: DataFrame, k: int) -> np.ndarray:
    """(rows, slots) counts of the documents' tokens: 8 MB for any input."""
    size = (1 << SKETCH_BITS) // SKETCH_PARTS
    parts = pa.schema([("part", pa.int32()), ("task", pa.int32()), ("counts", pa.binary())])

    def count(batches):
        C.tidy()
        total = np.zeros((SKETCH_ROWS, 1 << SKETCH_BITS), np.int64)
        held, n = [], 0
        for batch in batches:
            for _, tokens in token_sets(batch, k):
                held.append(tokens)
                n += len(tokens)
                if n > 1 << 20:
                    for r, at in enumerate(_slots(np.concatenate(held))):
                        total[r] += np.bincount(at, minlength=1 << SKETCH_BITS)
                    held, n = [], 0
        for r, at in enumerate(_slots(np.concatenate(held)) if held else []):
            total[r] += np.bincount(at, minlength=1 << SKETCH_BITS)
        if total.any():
            for p in range(SKETCH_PARTS):
                yield pa.RecordBatch.from_pydict({"part": [p], "task": [TaskContext.get().partitionId()], "counts": [zlib.compress(total[:, p * size : (p + 1) * size].tobytes(), 1)]}, parts)

    def add(held: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, part = 0, 0
        for batch in held:
            part = batch.column(0)[0].as_py()
            for x in batch.column(2):
                total = total + np.frombuffer(zlib.decompress(x.as_py()), np.int64)
        yield pa.RecordBatch.from_pydict({"part": [part], "task": [0], "counts": [zlib.compress(total.tobytes(), 1)]}, parts)

    counted = C.few_tasks(docs.select("text")).mapInArrow(count, "part int, task int, counts binary")
    out = np.zeros((SKETCH_ROWS, 1 << SKETCH_BITS), np.float32)
    for row in C.merged(counted, "part", add).collect():
        out[:, row.part * size : (row.part + 1) * size] = np.frombuffer(zlib.decompress(row.counts), np.int64).reshape(SKETCH_ROWS, size)
    return out


def prefix(tokens: np.ndarray, sketch: np.ndarray, noise: float, percent: int) -> tuple[np.ndarray, int]:
    """(the tokens of the prefix, rarest first; shared tokens it asks for)."""
    n = len(tokens)
    if not n:
        return tokens, 1
    need = -(-percent * n // 100)
    freq = np.minimum.reduce([sketch[r, at] for r, at in enumerate(_slots(tokens))])
    order = np.lexsort((tokens, freq))
    cost = np.cumsum(np.maximum(freq[order] - noise, 0.0))
    best, matches = np.inf, 1
    for m in range(1, min(MOST_MATCHES, need) + 1):
        c = cost[n - need + m - 1] * (1 + VERIFY_COST / m)
        if c < best:
            best, matches = c, m
    return tokens[order[: n - need + matches]], matches


def size_step(n: np.ndarray, percent: int) -> np.ndarray:
    """Number of the step of set sizes; sizes of linked sets lie in the same step or in neighbours."""
    width = float(np.log(100 / percent)) + 1e-9 if percent < 100 else 1.0
    return np.floor(np.log(np.maximum(np.asarray(n, np.float64), 1)) / width).astype(np.int64)


PREFIXES = pa.schema([("id", pa.int64()), ("key", pa.int64()), ("n", pa.int64()), ("size", pa.int64()), ("cls", pa.binary()), ("matches", pa.int32()), ("parity", pa.list_(pa.int64())), ("cells", pa.binary()), ("tokens", pa.list_(pa.int64()))])

PREFIXES_SQL = "id long, key long, n long, size long, cls binary, matches int, parity array<long>, cells binary, tokens array<long>"


def _prefixes(docs: DataFrame, k: int, percent: int, sketch: np.ndarray) -> DataFrame:
    """(id, key, n, size, cls, matches, parity, cells, tokens) of every document."""
    noise = float(np.median(sketch)) + 1
    shared = docs.sparkSession.sparkContext.broadcast(sketch)

    def run(batches):
        C.tidy()
        for batch in batches:
            ids, text_keys = batch.column(0), batch.column(1)
            out = {f: [] for f in PREFIXES.names}
            for i, tokens in token_sets(batch, k):
                head, matches = prefix(tokens, shared.value, noise, percent)
                size = int(size_step(len(tokens), percent))
                for f, v in zip(PREFIXES.names, (ids[i].as_py(), text_keys[i].as_py(), len(tokens), size, set_digest(tokens), matches, parity(tokens), cells(tokens), C.as_long(head)), strict=True):
                    out[f].append(v)
                if len(out["id"]) >= 500:
                    yield pa.RecordBatch.from_pydict(out, PREFIXES)
                    out = {f: [] for f in PREFIXES.names}
            yield pa.RecordBatch.from_pydict(out, PREFIXES)

    return docs.mapInArrow(run, PREFIXES_SQL)


PARITIES = [f"f{i}" for i in range(PARITY_BITS // 64)]


def _classes(rows: DataFrame) -> DataFrame:
    """One row for each distinct set, numbered: its digest, its first row by id and key (null ids
    last), and what its rows have in common. Rows whose digest a twice-seen filter doesn't hold
    are alone and aren't shuffled."""
    full = rows.where("n > 0")

    def digests(batch):
        yield np.frombuffer(b"".join(batch.column(0).to_pylist()), np.uint64)[::2]

    few = full.select("cls")
    twice = rows.sparkSession.sparkContext.broadcast(C.twice_filter(digests, few, C.filter_bits(few, per_byte=2.0)))

    def picked(again: bool) -> DataFrame:
        def pick(batches):
            C.tidy()
            for batch in batches:
                h = np.frombuffer(b"".join(batch.column(4).to_pylist()), np.uint64)[::2]
                yield batch.filter(pa.array(C.suspected(twice.value, h) == again))

        return full.select(PREFIXES.names).mapInArrow(pick, PREFIXES_SQL)

    own = F.struct(F.col("id").isNull().alias("none"), "id", "key")
    same = [c for c in PREFIXES.names if c not in ("id", "key", "cls")]
    alone = picked(False).select("cls", own.alias("first"), *same)
    equal = picked(True).groupBy("cls").agg(F.min(own).alias("first"), *[F.any_value(c).alias(c) for c in same])
    odd = [F.get("parity", i).alias(f) for i, f in enumerate(PARITIES)]
    every = alone.union(equal).select(F.monotonically_increasing_id().alias("num"), "cls", "first", F.col("first.id").alias("rep"), "n", "size", "matches", *odd, "cells", "tokens")
    classes = C.stored(every, "classes")
    twice.unpersist()
    return classes


def _sets(docs: DataFrame, pairs: DataFrame, classes: DataFrame, k: int) -> DataFrame:
    """(num, set) of each class in ``pairs``: the tokens of its representative, as bytes. Only
    documents whose id a broadcast filter holds are cut into words again."""
    needed = pairs.select(F.explode(F.array("a", "b")).alias("num")).distinct().join(classes.select("num", "cls", "rep"), "num")
    needed = C.stored(needed, "needed")

    def values(batch):
        yield np.repeat(C.mix(np.asarray(batch.column(0).fill_null(0), np.int64).view(np.uint64)), 2)

    packed = C.twice_filter(values, needed.select("rep"), C.filter_bits(needed, per_byte=1.0))
    wanted = docs.sparkSession.sparkContext.broadcast(packed)
    schema = pa.schema([("id", pa.int64()), ("cls", pa.binary()), ("set", pa.binary())])

    def run(batches):
        C.tidy()
        for batch in batches:
            ids = np.asarray(batch.column(0).fill_null(0), np.int64)
            some = np.flatnonzero(C.suspected(wanted.value, C.mix(ids.view(np.uint64))))
            for first in range(0, len(some), 500):
                part = batch.take(pa.array(some[first : first + 500]))
                found = [(i, t) for i, t in token_sets(part, k) if len(t)]
                at = pa.array([i for i, _ in found], pa.int64())
                yield pa.RecordBatch.from_arrays([part.column(0).take(at), pa.array([set_digest(t) for _, t in found], pa.binary()), pa.array([t.tobytes() for _, t in found], pa.binary())], schema=schema)

    found = docs.mapInArrow(run, "id long, cls binary, set binary")
    found = found.join(C.broadcast_if(needed, needed.count() * 64, COMPONENT_BYTES), "cls").where(F.col("id").eqNullSafe(F.col("rep")))
    sets = C.stored(found.groupBy("num").agg(F.any_value("set").alias("set")), "sets")
    wanted.unpersist()
    return sets


def verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b, linked) of pairs of classes: 100 * intersection >= percent * union, exactly."""
    a, b = (sets.select(F.col("num").alias(x), F.col("set").alias(f"set_{x}")) for x in "ab")
    both = pairs.select("a", "b").join(a, "a").join(b, "b")

    def run(batches):
        C.tidy()
        for batch in batches:
            linked = np.zeros(batch.num_rows, bool)
            for i in range(batch.num_rows):
                x, y = (np.frombuffer(batch.column(j)[i].as_buffer(), np.uint64) for j in (2, 3))
                if 100 * min(len(x), len(y)) >= percent * max(len(x), len(y)):
                    common = len(np.intersect1d(x, y, assume_unique=True))
                    linked[i] = 100 * common >= percent * (len(x) + len(y) - common)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(linked)], names=["a", "b", "linked"])

    return both.select("a", "b", "set_a", "set_b").mapInArrow(run, "a long, b long, linked boolean")


def components(edges: DataFrame) -> DataFrame:
    """(node, root) of every node of (a, b) edges, the root being the component's least node.

    Large and small stars alternate until nothing changes; each pass is written to the shared
    folder, and minima are combined in the tasks, so a node of any degree costs a row a task.
    """

    def signature(df: DataFrame):
        return df.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()

    e = C.stored(edges.where("a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    last = signature(e)
    while last[0]:
        both = e.union(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = C.stored(large.where("a != b").distinct(), "large-star")
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").where("b != m").select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b")))
        e = C.stored(small.where("a != b").distinct(), "small-star")
        now = signature(e)
        if now == last:
            break
        last = now
    return e.select(F.col("a").alias("node"), F.col("b").alias("root")).union(e.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def _may_link(x: str, y: str, percent: int):
    """Whether sizes and parities of two classes allow the link."""
    n, m = F.col(f"{x}n"), F.col(f"{y}n")
    differ = sum((F.bit_count(F.col(f"{x}{f}").bitwiseXOR(F.col(f"{y}{f}"))) for f in PARITIES), F.lit(0))
    return (100 * F.least(n, m) >= percent * F.greatest(n, m)) & ((100 + percent) * differ <= (100 - percent) * (n + m))


def _near_enough(pairs: DataFrame, percent: int) -> DataFrame:
    """(a, b) of the pairs (a, b, a_n, b_n, a_cells, b_cells) whose cells allow the link."""

    def run(batches):
        for batch in batches:
            n, m = (np.asarray(batch.column(i), np.int64) for i in (2, 3))
            near = np.zeros(batch.num_rows, bool)
            for i in range(batch.num_rows):
                x, y = (np.frombuffer(batch.column(j)[i].as_buffer(), np.uint8) for j in (4, 5))
                near[i] = (100 + percent) * least_difference(x, y) <= (100 - percent) * int(n[i] + m[i])
            at = pa.array(np.flatnonzero(near))
            yield pa.RecordBatch.from_arrays([batch.column(i).take(at) for i in (0, 1)], names=["a", "b"])

    return pairs.select("a", "b", "a_n", "b_n", "a_cells", "b_cells").mapInArrow(run, "a long, b long")


COMPONENT_BYTES = 32 << 20
#: Rows of a crowded token that one task pairs with all others of it.
TOKEN_ROWS = 256


def _with_facts(pairs: DataFrame, facts: DataFrame) -> DataFrame:
    """``pairs`` (x, y) with what the table of classes holds about both."""
    for s in "xy":
        pairs = pairs.join(facts.select(*[F.col(c).alias(s if c == "num" else f"{s}_{c}") for c in facts.columns]), s)
    return pairs


def _keys() -> Column:
    """Keys that a shared token gives classes x and y: two in one size step, one in neighbouring steps."""
    return 2 - F.abs(F.col("x_size") - F.col("y_size"))


def _least() -> Column:
    """Keys that classes x and y must share: each asks for its matches."""
    return F.least("x_matches", "y_matches") * _keys()


def _split(classes: DataFrame, facts: DataFrame, percent: int) -> tuple[DataFrame, DataFrame]:
    """(duets, crowded): pairs (x, y, c, least) of classes that share prefix tokens which nobody
    else has and that may link; and the rows (num, share, token) of tokens of three classes or
    more, with the share of such tokens in the class's prefix. One aggregation drops tokens of
    one class and settles those of two, and only crowded tokens are joined.

    A crowded token stands twice, with the class's size step and the next: linked sets differ by
    one step at most, so they have keys in common, and sets of unlike sizes don't meet. Shared
    tokens of duets are counted in such keys too."""
    tokens = classes.select("num", F.explode("tokens").alias("token"))
    met = tokens.groupBy("token").agg(F.count("*").alias("c"), F.min("num").alias("x"), F.max("num").alias("y")).where("c > 1")
    met = C.stored(met, "met")
    duets = met.where("c = 2").groupBy("x", "y").agg(F.count("*").alias("c"))
    duets = _with_facts(duets, facts).where(_may_link("x_", "y_", percent) & (F.abs(F.col("x_size") - F.col("y_size")) < 2))
    duets = C.stored(duets.select("x", "y", (F.col("c") * _keys()).alias("c"), _least().alias("least")), "duets")

    def values(batch):
        yield np.repeat(np.asarray(batch.column(0), np.int64).view(np.uint64), 2)

    many = met.where("c > 2").select("token")
    kept = classes.sparkSession.sparkContext.broadcast(C.twice_filter(values, many, C.filter_bits(many, per_byte=4.0)))

    def crowded(batches):
        C.tidy()
        for batch in (part for whole in batches for part in C.slices(whole)):
            lists = batch.column(2)
            flat = np.asarray(lists.flatten(), np.int64).view(np.uint64)
            total = np.asarray(lists.value_lengths(), np.int64)
            hit = C.suspected(kept.value, flat)
            row = np.repeat(np.arange(len(lists)), total)[hit]
            share = (255 * np.bincount(row, minlength=len(lists)) // np.maximum(total, 1)).astype(np.int32)
            step = np.asarray(batch.column(1), np.int64)
            both = [C.mix(flat[hit] ^ C.mix((step[row] + i).view(np.uint64))) for i in (0, 1)]
            row = np.concatenate([row, row])
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row)), pa.array(share[row]), pa.array(C.as_long(np.concatenate(both)))], names=["num", "share", "token"])

    rows = C.stored(classes.select("num", "size", "tokens").mapInArrow(crowded, "num long, share int, token long"), "crowded")
    kept.unpersist()
    return duets, rows


def _apart(pairs: DataFrame, comp: DataFrame | None) -> DataFrame:
    """The pairs (x, y) of classes that no links connect yet."""
    if comp is None:
        return pairs
    size = comp.count() * 64
    for s in "xy":
        pairs = pairs.join(C.broadcast_if(comp.select(F.col("node").alias(s), F.col("root").alias(f"{s}_root")), size, COMPONENT_BYTES), s, "left")
    return pairs.where(F.coalesce("x_root", "x") != F.coalesce("y_root", "y")).drop("x_root", "y_root")


def _candidates(duets: DataFrame, crowded: DataFrame, facts: DataFrame, comp: DataFrame | None, percent: int, hubs: int | None) -> DataFrame:
    """Pairs (a, b) to verify among classes that share a prefix token and aren't connected yet:
    with ``hubs`` one hub a class, chosen by that round's order; else every pair that shares
    as many tokens as its prefixes ask for."""
    t = crowded.withColumn("comp", F.col("num"))
    if comp is not None:  # classes that have links: broadcast while they measure little
        own = C.broadcast_if(comp.withColumnRenamed("node", "num"), comp.count() * 64, COMPONENT_BYTES)
        t = crowded.join(own, "num", "left").withColumn("comp", F.coalesce("root", "num")).drop("root")
    mixed = F.shiftrightunsigned(F.xxhash64("num", F.lit(hubs or 0)), 16)
    order = F.shiftleft(F.col("share").cast("long"), 48) + mixed if hubs == 0 else mixed
    groups = t.groupBy("token").agg(F.max_by("num", order).alias("hub"), F.count("*").alias("rows"), F.min("comp").alias("c0"), F.max("comp").alias("c1")).where("c0 != c1")
    if hubs is not None:
        near = t.join(groups.select("token", "hub"), "token").where("num != hub").groupBy(F.col("num").alias("x"), F.col("hub").alias("y")).agg(F.count("*").alias("c"))
        near = _with_facts(_apart(near, comp), facts).where(_may_link("x_", "y_", percent)).select("x", "y", "c")
        near = near.union(_apart(duets, comp).select("x", "y", "c")).groupBy("x", "y").agg(F.sum("c").alias("c"))
        best = near.groupBy("x").agg(F.max_by("y", F.shiftleft("c", 40) + F.shiftrightunsigned(F.xxhash64("y"), 24)).alias("y"))
        pairs = best.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    else:
        # a crowded token's rows are cut into runs of about TOKEN_ROWS, each paired with all rows of it
        salts = F.ceil(F.col("rows") / TOKEN_ROWS)
        t = t.join(groups.select("token", salts.alias("salts")), "token").join(facts, "num")
        x = t.withColumn("salt", F.pmod(F.xxhash64("num"), F.col("salts"))).drop("salts", "share")
        y = t.withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.col("salts") - 1))).drop("salts", "share")
        x, y = (d.select("token", "salt", *[F.col(c).alias(s if c == "num" else f"{s}_{c}") for c in ("num", "comp", "n", "matches", "size", *PARITIES)]) for s, d in (("x", x), ("y", y)))
        met = x.join(y, ["token", "salt"]).where((F.col("x") < F.col("y")) & (F.col("x_comp") != F.col("y_comp")) & _may_link("x_", "y_", percent))
        both = met.select("x", "y", F.lit(1).cast("long").alias("c"), _least().alias("least")).union(_apart(duets, comp))
        counted = both.groupBy("x", "y").agg(F.sum("c").alias("c"), F.min("least").alias("least"))
        pairs = counted.where("c >= least").select(F.col("x").alias("a"), F.col("y").alias("b"))
    return C.stored(pairs, "near-pairs")


def _linked(docs: DataFrame, k: int, percent: int, hub_rounds: int) -> DataFrame:
    """(id, key, n, component_id, component_key) of every row (id, key, text): the size of its set
    and the first row, by id and key with null ids last, among those that links reach."""
    rows = C.stored(_prefixes(docs, k, percent, frequency_sketch(docs, k)), "prefixes")
    classes = _classes(rows)
    facts = classes.select("num", "n", "matches", "size", *PARITIES)
    duets, crowded = _split(classes, facts, percent)
    comp = tried = None
    for r in [*range(hub_rounds), None]:
        pairs = _candidates(duets, crowded, facts, comp, percent, r)
        n = pairs.count() * 64
        x, y = (classes.select(F.col("num").alias(c), F.col("n").alias(f"{c}_n"), F.col("cells").alias(f"{c}_cells")) for c in "ab")
        y = y.join(C.broadcast_if(pairs.select("b").distinct(), n, COMPONENT_BYTES), "b", "left_semi")
        pairs = _near_enough(x.join(C.broadcast_if(pairs, n, COMPONENT_BYTES), "a").join(y, "b"), percent)
        if tried is not None:
            pairs = pairs.join(tried.select("a", "b"), ["a", "b"], "left_anti")
        pairs = C.stored(pairs, "pairs")
        done = C.stored(verified(pairs, _sets(docs.drop("key"), pairs, classes, k), percent), "verified")
        tried = done if tried is None else tried.union(done)
        comp = C.stored(components(tried.where("linked").select("a", "b")), "components")
    named = classes.select("num", "cls", "first").join(comp.withColumnRenamed("node", "num"), "num", "left").withColumn("root", F.coalesce("root", "num"))
    least = named.groupBy("root").agg(F.min("first").alias("least"))
    of_class = named.join(least, "root").select("cls", F.col("least.id").alias("component_id"), F.col("least.key").alias("component_key"))
    return rows.select("id", "key", "n", "cls").join(of_class, "cls", "left").drop("cls")


def jaccard_components(docs: DataFrame, k: int = 3, percent: int = 90, id_col: str = "doc_id", hub_rounds: int = 1) -> DataFrame:
    """(id, n_shingles, component_id) of every row: the size of its set and the smallest id
    among the documents that links reach, itself included."""
    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.lit(0).cast("long").alias("key"), "text")
    found = _linked(rows, k, percent, hub_rounds)
    return found.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("id")).alias("component_id"))


def one_of_each(docs: DataFrame, k: int = 5, percent: int = 80, id_col: str = "doc_id") -> DataFrame:
    """``docs`` with one row of each component left, the first by id and, where ids repeat, by
    a hash of the text; null ids come last. Rows are told apart by id and text: a row stays or
    goes by its own text, whatever other rows have its id, and of rows that share both one
    stays. Rows without words all stay. Any columns may be present."""
    key, own_id = F.xxhash64("text"), F.col(f"`{id_col}`").cast("long")
    found = C.stored(_linked(docs.select(own_id.alias("id"), key.alias("key"), "text"), k, percent, 1).where("n > 0"), "similar")
    stays = F.col("id").eqNullSafe(F.col("component_id")) & (F.col("key") == F.col("component_key"))
    go = found.where(~stays).select(F.col("id").alias("_go"), F.col("key").alias("_go_key")).distinct()
    same = own_id.eqNullSafe(F.col("_go")) & (key == F.col("_go_key"))
    kept = docs.join(C.broadcast_if(go, found.count() * 24, COMPONENT_BYTES), same, "left_anti")
    twice = found.where(stays).groupBy(F.col("id").alias("_go"), F.col("key").alias("_go_key")).count().where("count > 1").select("_go", "_go_key")
    if twice.isEmpty():
        return kept
    return kept.join(twice, same, "left_anti").unionByName(kept.join(twice, same, "left_semi").dropDuplicates([id_col, "text"]))
