"""Substring deduplication with suffix automata of reference shards.

A window of ``window`` words is repeated if its word sequence starts anywhere else, in the
same document or another; every word of repeated windows is removed. The corpus is its own
reference, cut into shards so that each text meets one shard only:

1. Each window picks an anchor, the least hash of the short word runs in it, so that equal
   windows pick equal anchors. Two twice-seen filters, over anchors and over the windows that
   pass the first, drop windows that can't be repeated. They only save work: what passes by
   chance is decided below.
2. Consecutive windows of one anchor form a segment, and each window lies in one segment. A
   task sends each distinct segment twice at most; equal ones are counted together.
3. A shard holds the segments of the anchors that hash to it. Its suffix automaton knows how
   often each word sequence occurs in the shard, copies included, which for windows is how
   often they occur in the corpus. The shard's segments stream through it for their matching
   statistics, and maximal spans of windows that occur twice or more are removed. Most segments
   that pass the filters are repeated from end to end; only the others are sent back.
4. An anchor with more than ``crowded`` distinct segments is dealt anew by the hash of each
   whole window, so that no shard has to hold it.

Automata are built where their shard's segments meet instead of being broadcast, since the
reference grows with the corpus. ``match_reference`` is the form for a given reference table:
automata of its shards are broadcast in turn, and documents stream through them.

Nulls and ends: a null text has no words; fewer words than a window are never removed;
copies of a document lose the same words; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subrange.llm import common as C

ANCHOR = 8
#: Text of a shard, about: 60,000 words.
SHARD_BYTES = 400_000
CROWDED = 1000
#: Segments and documents that a task remembers to have sent.
REMEMBERED = 400_000


class Automaton:
    """Suffix automaton of stretches of word numbers, each with a weight: how often it occurs.
    0 marks a stretch's end and matches nothing."""

    def __init__(self, stretches: list[list[int]], weights: list[int] | None = None):
        self.next: list[dict[int, int]] = [{}]
        self.link, self.size, self.count = [-1], [0], [0]
        last = 0
        for stretch, weight in zip(stretches, weights or [1] * len(stretches), strict=True):
            for c in (*stretch, 0):
                last = self._add(last, c, weight)
        order = np.argsort(np.asarray(self.size))[::-1].tolist()
        link, count = self.link, self.count
        for state in order[:-1]:  # longest first; what ends in a state ends in its link
            count[link[state]] += count[state]

    def _add(self, last: int, c: int, weight: int) -> int:
        nxt, link, size = self.next, self.link, self.size
        state = len(size)
        size.append(size[last] + 1)
        nxt.append({})
        link.append(0)
        self.count.append(weight)
        p = last
        while p >= 0 and c not in nxt[p]:
            nxt[p][c] = state
            p = link[p]
        if p >= 0:
            q = nxt[p][c]
            if size[q] == size[p] + 1:
                link[state] = q
            else:
                copy = len(size)
                size.append(size[p] + 1)
                nxt.append(dict(nxt[q]))
                link.append(link[q])
                self.count.append(0)
                link[q] = link[state] = copy
                while p >= 0 and nxt[p].get(c) == q:
                    nxt[p][c] = copy
                    p = link[p]
        return state

    def spans(self, words: list[int], least: int, times: int = 1) -> list[tuple[int, int]]:
        """[start, end) of the words covered by runs of ``least`` words that occur ``times`` times
        or more in the stretches, joined."""
        out: list[list[int]] = []
        state = length = 0
        nxt, link, size, count = self.next, self.link, self.size, self.count
        for i, c in enumerate(words):
            while state and c not in nxt[state]:
                state = link[state]
                length = size[state]
            if c and c in nxt[state]:
                state = nxt[state][c]
                length += 1
            else:
                state = length = 0
            if length >= least:
                length = least  # the state of the last ``least`` words alone
                while size[link[state]] >= least:
                    state = link[state]
                if count[state] >= times:
                    if out and i + 1 - least <= out[-1][1]:
                        out[-1][1] = i + 1
                    else:
                        out.append([i + 1 - least, i + 1])
        return [(a, b) for a, b in out]


def anchors(h: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """(place, value) of the anchor of each window of word hashes: the first of the least short
    runs in it. Equal windows at different places have different places."""
    grams = C.gram_hashes(h, min(ANCHOR, window), seed=5)
    width = len(grams) - len(h) + window  # grams in a window
    at, done = np.arange(len(grams)), 1
    while done < width:  # minima over runs of doubling length
        step = min(done, width - done)
        a, b = at[: len(at) - step], at[step:]
        at = np.where(grams[a] <= grams[b], a, b)
        done += step
    at = at[: max(len(h) - window + 1, 0)]
    return at, grams[at]


def run_hashes(h: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int) -> np.ndarray:
    """A 64-bit hash of each run [start, end) of word hashes, the same wherever the run lies."""
    up, down = C.POWERS.first(len(h) + 1)
    sums = np.zeros(len(h) + 1, np.uint64)
    np.cumsum(C.mix(h + np.uint64(seed)) * up[:-1], out=sums[1:])
    return C.mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


class Windows:
    """The windows of a chunk of texts: starts (word numbers in the chunk), anchors' places and values."""

    def __init__(self, data: np.ndarray, offs: np.ndarray, window: int):
        self.data, self.window = data, window
        self.s, self.e, self.row = C.word_spans(data, offs, C.NOT_WHITE)
        self.h = C.span_hashes(data, self.s, self.e)
        self.first = np.searchsorted(self.row, np.arange(len(offs)))  # of each row, and the end
        self.starts = self.place = np.zeros(0, np.int64)
        self.value = np.zeros(0, np.uint64)
        if len(self.h) >= window:
            place, value = anchors(self.h, window)
            self.starts = np.flatnonzero(np.arange(len(place)) + window <= self.first[self.row[: len(place)] + 1])
            self.place, self.value = place[self.starts], value[self.starts]

    def only(self, held: np.ndarray) -> Windows:
        self.starts, self.place, self.value = self.starts[held], self.place[held], self.value[held]
        return self

    def new_anchor(self) -> np.ndarray:
        return np.concatenate([[True], self.place[1:] != self.place[:-1]]) if len(self.place) else np.zeros(0, bool)

    def hashes(self) -> np.ndarray:
        return run_hashes(self.h, self.starts, self.starts + self.window, 11)


def _chunk_windows(batch: pa.RecordBatch, window: int, anchor_bits=None, window_bits=None) -> Iterator[Windows]:
    """Windows of the batch's chunks that pass the filters given."""
    for _, _, data, offs in C.chunks(batch):
        w = Windows(data, offs, window)
        if anchor_bits is not None:
            new = w.new_anchor()
            w.only(C.suspected(anchor_bits, w.value[new])[np.cumsum(new) - 1])
        if window_bits is not None:
            w.only(C.suspected(window_bits, w.hashes()))
        yield w


SENT = pa.schema([("anchor", pa.int64()), ("digest", pa.binary()), ("words", pa.binary()), ("doc", pa.binary()), ("at", pa.list_(pa.int32())), ("size", pa.list_(pa.int32())), ("digests", pa.binary())])
SENT_SQL = "anchor long, digest binary, words binary, doc binary, at array<int>, size array<int>, digests binary"


def _segments(batches, window: int, anchor_bits, window_bits):
    """Rows of two sorts: segments (anchor, digest, words: null from the second time on), and for
    each distinct text (doc) the first words, sizes and digests of its segments."""
    C.tidy()
    seen: dict[bytes, bool] = {}
    docs: set[bytes] = set()
    for batch in batches:
        for w in _chunk_windows(batch, window, anchor_bits.value, window_bits.value):
            if not len(w.starts):
                continue
            cut = w.new_anchor()
            cut[1:] |= w.starts[1:] != w.starts[:-1] + 1
            begin = w.starts[cut]
            end = w.starts[np.append(np.flatnonzero(cut)[1:], len(w.starts)) - 1] + window
            digest = np.stack([run_hashes(w.h, begin, end, 23), run_hashes(w.h, begin, end, 41)], axis=1).tobytes()
            raw = w.data.tobytes()
            rows: dict[str, list] = {f: [] for f in SENT.names}

            def send(rows=rows, **values):
                for f in SENT.names:
                    rows[f].append(values.get(f))

            of = w.row[begin]
            for i, (a, b, anchor) in enumerate(zip(begin.tolist(), end.tolist(), C.as_long(w.value[cut]).tolist(), strict=True)):
                d = digest[16 * i : 16 * i + 16]
                if d not in seen:
                    seen[d] = False
                    send(anchor=anchor, digest=d, words=b" ".join(raw[w.s[a] : w.e[b - 1]].split()))
                elif not seen[d]:
                    seen[d] = True
                    send(anchor=anchor, digest=d)
            for k in np.flatnonzero(np.diff(of, prepend=-1)).tolist():
                r = int(of[k])
                a, b = int(w.first[r]), int(w.first[r + 1])
                doc = xxhash.xxh3_128_digest(raw[w.s[a] : w.e[b - 1]])
                if doc not in docs:
                    docs.add(doc)
                    last = int(np.searchsorted(of, r, "right"))
                    send(doc=doc, at=(begin[k:last] - a).tolist(), size=(end[k:last] - begin[k:last]).tolist(), digests=digest[16 * k : 16 * last])
            yield pa.RecordBatch.from_pydict(rows, SENT)
            if len(seen) > REMEMBERED:
                seen = {}
            if len(docs) > REMEMBERED:
                docs = set()


def _exceptions(table: pa.Table, window: int) -> pa.Table:
    """(digest, spans) of a shard's segments that aren't repeated from end to end, read from the
    shard's automaton: the spans of their windows that are, if any."""
    text: dict[bytes, bytes] = {}
    times: dict[bytes, int] = {}
    for d, n, x in zip(table["digest"].to_pylist(), table["n"].to_pylist(), table["words"].to_pylist(), strict=True):
        times[d] = min(2, times.get(d, 0) + n)
        if x is not None:
            text[d] = x
    numbers: dict[bytes, int] = {}
    stretches = [[numbers.setdefault(w, len(numbers) + 1) for w in x.split(b" ")] for x in text.values()]
    automaton = Automaton(stretches, [times[d] for d in text])
    digests, spans = [], []
    for d, words in zip(text, stretches, strict=True):
        found = automaton.spans(words, window, 2)
        if found != [(0, len(words))]:
            digests.append(d)
            spans.append([v for s in found for v in s])
    return pa.table({"digest": pa.array(digests, pa.binary()), "spans": pa.array(spans, pa.list_(pa.int64()))})


def _shard_answers(segments: DataFrame, window: int) -> DataFrame:
    """(digest, spans) of the segments (anchor, digest, n, words) that aren't repeated as a whole, shard by shard."""
    size = segments.agg(F.sum(F.octet_length("words"))).first()[0] or 0
    shards = segments.withColumn("shard", F.pmod(F.xxhash64("anchor"), F.lit(max(1, -(-size // SHARD_BYTES)))))
    dealt = shards.select("shard", "digest", "n", "words").groupBy("shard")
    return dealt.applyInArrow(lambda table: _exceptions(table, window), "digest binary, spans array<long>")


def _counted(rows: DataFrame) -> DataFrame:
    """(anchor, digest, n, words): equal segments as one, n being 1 or 2 for more."""
    n = F.least(F.sum("n"), F.lit(2)).cast("int").alias("n")
    return rows.groupBy("anchor", "digest").agg(n, F.first("words", ignorenulls=True).alias("words"))


def _crowded_anchors(segments: DataFrame, crowded: int) -> DataFrame:
    """Anchors with more distinct segments than ``crowded``; those with few rows are out at once."""
    rows = segments.where("words is not null")
    many = rows.groupBy("anchor").agg(F.count("*").alias("c")).where(F.col("c") > crowded).select("anchor")
    distinct = rows.select("anchor", "digest").join(many, "anchor", "left_semi").distinct()
    return distinct.groupBy("anchor").agg(F.count("*").alias("c")).where(F.col("c") > crowded).select("anchor")


def _crowded_answers(reference: DataFrame, window: int) -> DataFrame:
    """(digest, spans) of all segments (counted) whose anchors have too many: their windows, counted
    together, are dealt by the hash of the whole window, and what the automata say goes back."""

    def cut(batches):
        for batch in (part for whole in batches for part in C.slices(whole)):
            out: dict[str, list] = {"segment": [], "at": [], "anchor": [], "digest": [], "n": [], "words": []}
            for d, n, x in zip(batch.column(0), batch.column(1), batch.column(2), strict=True):
                words = x.as_py().split(b" ")
                for i in range(len(words) - window + 1):
                    text = b" ".join(words[i : i + window])
                    own = xxhash.xxh3_128_digest(text)
                    for f, v in zip(out, (d.as_py(), i, int.from_bytes(own[:8], "little", signed=True), own, n.as_py(), text), strict=True):
                        out[f].append(v)
            yield pa.RecordBatch.from_pydict(out, pa.schema([("segment", pa.binary()), ("at", pa.int64()), ("anchor", pa.int64()), ("digest", pa.binary()), ("n", pa.int32()), ("words", pa.binary())]))

    windows = C.stored(reference.select("digest", "n", "words").mapInArrow(cut, "segment binary, at long, anchor long, digest binary, n int, words binary"), "crowded-windows")
    once = C.stored(_shard_answers(C.stored(_counted(windows), "window-reference"), window).select("digest", F.lit(True).alias("once")), "crowded-answers")
    found = windows.select("segment", "at", "digest").join(once, "digest", "left")
    span = F.when(F.col("once").isNull(), F.array(F.col("at"), F.col("at") + window))
    return found.groupBy(F.col("segment").alias("digest")).agg(F.flatten(F.array_sort(F.collect_list(span))).alias("spans"))


def _joined(spans: list[int]) -> list[int]:
    """The ranges, sorted and joined where they meet."""
    out: list[int] = []
    for a, b in sorted(zip(spans[::2], spans[1::2], strict=True)):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += [a, b]
    return out


def repeated_spans(docs: DataFrame, window: int = 35, crowded: int = CROWDED) -> DataFrame:
    """(doc, spans): for each text with repeated windows, known by the 128-bit hash of its text
    without white space around it, the word ranges that such windows cover."""
    texts, context = docs.select("text"), docs.sparkSession.sparkContext
    anchor_bits = context.broadcast(C.twice_filter(lambda b: (w.value[w.new_anchor()] for w in _chunk_windows(b, window)), texts, C.filter_bits(docs, per_byte=0.25)))
    window_bits = context.broadcast(C.twice_filter(lambda b: (w.hashes() for w in _chunk_windows(b, window, anchor_bits.value)), texts, C.filter_bits(docs, per_byte=1.0)))
    sent = C.stored(C.few_tasks(texts).mapInArrow(lambda it: _segments(it, window, anchor_bits, window_bits), SENT_SQL), "segments")
    for used in (anchor_bits, window_bits):
        used.unpersist()
    segments = sent.where("doc is null").select("anchor", "digest", F.lit(1).alias("n"), "words")
    many = C.stored(_crowded_anchors(segments, crowded), "crowded-anchors")
    n = many.count()
    if n:
        hot = C.broadcast_if(many, n * 16, BROADCAST_BYTES)
        few, most = segments.join(hot, "anchor", "left_anti"), segments.join(hot, "anchor", "left_semi")
        answers = _shard_answers(few, window).union(_crowded_answers(C.stored(_counted(most), "crowded-segments"), window))
    else:
        answers = _shard_answers(segments, window)
    answers = C.stored(answers, "exceptions")
    held = sent.where("doc is not null").select("doc", "at", "size", "digests")
    n, size = answers.agg(F.count("*"), F.coalesce(F.sum(F.size("spans")), F.lit(0))).first()
    if n * 24 + size * 4 <= BROADCAST_BYTES:
        shared = docs.sparkSession.sparkContext.broadcast(SpanTable(answers.toArrow(), "digest"))

        def found(batches):
            C.tidy()
            for batch in batches:
                out = []
                for at, sizes, digests in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                    spans = []
                    for i, (a, b) in enumerate(zip(at, sizes, strict=True)):
                        own = shared.value.get(digests[16 * i : 16 * i + 16])
                        spans += [a, a + b] if own is None else (own + a).tolist()
                    out.append(_joined(spans))
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.list_(pa.int64()))], names=["doc", "spans"])

        spans = held.mapInArrow(found, "doc binary, spans array<long>").where("size(spans) > 0")
    else:
        each = held.select("doc", "size", "digests", F.posexplode("at").alias("i", "at"))
        each = each.select("doc", "at", F.get("size", F.col("i")).alias("size"), F.expr("substring(digests, 16 * i + 1, 16)").alias("digest"))
        own = F.coalesce("spans", F.array(F.lit(0).cast("long"), F.col("size").cast("long")))
        each = each.join(answers, "digest", "left").select("doc", F.transform(own, lambda x: x + F.col("at")).alias("spans"))

        def join_up(batches):
            for batch in batches:
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([_joined(x.as_py()) for x in batch.column(1)], pa.list_(pa.int64()))], names=["doc", "spans"])

        together = each.groupBy("doc").agg(F.flatten(F.collect_list("spans")).alias("spans"))
        spans = together.mapInArrow(join_up, "doc binary, spans array<long>").where("size(spans) > 0")
    return C.stored(spans.groupBy("doc").agg(F.first("spans").alias("spans")), "repeated-spans")


BROADCAST_BYTES = 16 << 20


def _cut(text: bytes, spans: list[int] | None) -> tuple[bytes, int, int]:
    """(kept words joined by blanks, words, words removed)."""
    words = text.split()
    if spans is None or not len(spans):
        return b" ".join(words), len(words), 0
    gone = np.zeros(len(words) + 1, np.int64)
    np.add.at(gone, spans[::2], 1)
    np.add.at(gone, spans[1::2], -1)
    drop = np.cumsum(gone)[:-1] > 0
    return b" ".join(w for w, d in zip(words, drop.tolist(), strict=True) if not d), len(words), int(drop.sum())


ADDED = {"text": "string", "n_words": "long", "n_removed": "long"}


def _results(batch: pa.RecordBatch, spans_of) -> dict[str, pa.Array]:
    texts, n, gone = [], [], []
    for i, text in C.rows_of(batch):
        a, b, c = _cut(text, spans_of(i, text))
        texts.append(a)
        n.append(b)
        gone.append(c)
    return {"text": pa.array(texts, pa.binary()).cast(pa.string()), "n_words": pa.array(n, pa.int64()), "n_removed": pa.array(gone, pa.int64())}


def _doc_key(text: bytes) -> bytes | None:
    words = text.strip()
    return xxhash.xxh3_128_digest(words) if words else None


class SpanTable:
    """Ranges of words by 128-bit key, as flat arrays sorted by key."""

    def __init__(self, table: pa.Table, key: str = "doc"):
        keys = np.frombuffer(b"".join(table[key].to_pylist()), "<u8").reshape(-1, 2)
        order = np.lexsort((keys[:, 1], keys[:, 0]))
        self.high, self.low = keys[order, 0].copy(), keys[order, 1].copy()
        lists = table["spans"].combine_chunks() if len(table) else pa.array([], pa.list_(pa.int64()))
        lists = lists.take(pa.array(order))
        self.ends = np.cumsum(np.append(0, np.asarray(lists.value_lengths(), np.int64)))
        self.flat = np.asarray(lists.flatten(), np.int32)

    def get(self, key: bytes | None) -> np.ndarray | None:
        if key is None:
            return None
        high, low = np.frombuffer(key, "<u8")
        i = int(np.searchsorted(self.high, high))
        while i < len(self.high) and self.high[i] == high:
            if self.low[i] == low:
                return self.flat[self.ends[i] : self.ends[i + 1]]
            i += 1
        return None


def dedup_substrings(docs: DataFrame, window: int = 35, broadcast_bytes: int = BROADCAST_BYTES, crowded: int = CROWDED) -> DataFrame:
    """``docs`` with ``text`` as its kept words joined by blanks, n_words (before) and n_removed;
    columns of these names give way.

    The ranges are broadcast while they measure at most ``broadcast_bytes``; beyond, documents
    and ranges meet by the hash of the text in a shuffle.
    """
    spark = docs.sparkSession
    spans = repeated_spans(docs.select("text"), window, crowded)
    n, size = spans.agg(F.count("*"), F.coalesce(F.sum(F.size("spans")), F.lit(0))).first()
    if n * 24 + size * 4 <= broadcast_bytes:
        shared = spark.sparkContext.broadcast(SpanTable(spans.toArrow()))
        return C.mapped(docs, lambda b: _results(b, lambda i, text: shared.value.get(_doc_key(text))), ADDED)
    taken = {c.lower() for c in docs.columns}
    key, own = (next(f"_{x}{i}" for i in range(len(taken) + 1) if f"_{x}{i}" not in taken) for x in ("doc", "spans"))

    def keyed(batch):
        return {key: pa.array([_doc_key(text) for _, text in C.rows_of(batch)], pa.binary())}

    wide = C.mapped(docs, keyed, {key: "binary"}).join(spans.select(F.col("doc").alias(key), F.col("spans").alias(own)), key, "left").drop(key)

    def cut(batch):
        col = batch.column(batch.schema.get_field_index(own)).to_pylist()
        return _results(batch, lambda i, text: col[i])

    return C.mapped(wide, cut, ADDED).drop(own)


def match_reference(docs: DataFrame, reference: DataFrame, window: int = 35, shard_bytes: int = 1 << 20, together: int = 8) -> DataFrame:
    """``docs`` without the spans of ``window`` words or more that occur in the texts of
    ``reference``: its shards (by hash, about ``shard_bytes`` of text each) become suffix
    automata, which are built on the driver one by one, broadcast ``together`` at a time,
    and dropped; documents stream through each set of them. For a reference that is small
    beside the documents, such as a list of notices."""
    spark = docs.sparkSession
    texts = reference.select(F.coalesce("text", F.lit("")).alias("text"))
    size = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-size // shard_bytes))
    out = docs.withColumn("_spans", F.array().cast("array<long>"))
    for first in range(0, n, together):
        shards = []
        for k in range(first, min(n, first + together)):
            numbers: dict[bytes, int] = {}
            rows = texts.where(F.pmod(F.xxhash64("text"), F.lit(n)) == k).toLocalIterator()
            shards.append((Automaton([[numbers.setdefault(w, len(numbers) + 1) for w in r.text.encode().split()] for r in rows]), numbers))
        shared = spark.sparkContext.broadcast(shards)

        def more(batch, shared=shared):
            spans = batch.column(batch.schema.get_field_index("_spans")).to_pylist()
            for i, text in C.rows_of(batch):
                words = text.split()
                for automaton, numbers in shared.value:
                    spans[i] = spans[i] + [v for s in automaton.spans([numbers.get(w, 0) for w in words], window) for v in s]
            return {"_spans": pa.array(spans, pa.list_(pa.int64()))}

        out = C.mapped(out, more, {"_spans": "array<long>"})
        if n > together:
            out = C.stored(out, "matched")

    def cut(batch):
        col = batch.column(batch.schema.get_field_index("_spans")).to_pylist()
        return _results(batch, lambda i, text: col[i])

    return C.mapped(out, cut, ADDED).drop("_spans")
