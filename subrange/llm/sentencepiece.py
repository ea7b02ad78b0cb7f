"""SentencePiece encoding and decoding: unigram Viterbi over a double-array trie.

The vocabulary's pieces lie in a double-array trie of bytes with a log score each; a text's
encoding is its segmentation of the largest total score. A character that no piece covers
becomes its bytes' pieces. Blanks are written as the marker at the front of pieces, and a
marker is put before the text, which decoding takes off again; the marker character itself,
where a text has it, is encoded as bytes, so that decoding returns every text exactly.

No piece goes on past the end of a word, so a text is cut before each run of blanks and at
ASCII characters without a piece; each distinct unit of a chunk is solved once, all units
side by side (units of over LONG bytes one by one).

Vocabulary files whose scores are ranks (pair encodings) are given log scores by Zipf's law,
-ln(rank + 2); files with log scores are taken as they are.

Nulls and ends: a null or empty text has no pieces and decodes to the empty text; texts of
any length are encoded whole. Rows are independent.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from subrange.llm import common as C

MARKER = "▁"
LONG = 48
ENCODE_BYTES = 1 << 20


class DoubleArray:
    """Trie of byte strings: the child of a node by byte b is at base + b if check there is the node."""

    def __init__(self, words: list[bytes]):
        order = sorted(range(len(words)), key=words.__getitem__)
        base, check, value = [1], [-1], [-1]

        def room(n: int) -> None:
            while len(check) < n:
                base.append(0)
                check.append(-1)
                value.append(-1)

        free = 1
        todo = [(0, 0, len(order), 0)]
        while todo:
            node, lo, hi, depth = todo.pop()
            if lo < hi and len(words[order[lo]]) == depth:
                value[node] = order[lo]
                lo += 1
            children, i = [], lo
            while i < hi:
                b, j = words[order[i]][depth], i
                while j < hi and words[order[j]][depth] == b:
                    j += 1
                children.append((b, i, j))
                i = j
            if not children:
                continue
            while free < len(check) and check[free] >= 0:
                free += 1
            start, tries = max(1, free - children[0][0]), 0
            while True:
                room(start + 257)
                if all(check[start + b] < 0 for b, _, _ in children) and start + children[0][0] > 0:
                    break
                start += 1
                tries += 1
                if tries > 24:  # crowded front: go on from the end
                    start, tries = max(start, len(check) - 256), 0
            base[node] = start
            for b, i, j in children:
                check[start + b] = node
                todo.append((start + b, i, j, depth + 1))
        room(len(check) + 257)
        self.base, self.check, self.value = (np.array(x, np.int32) for x in (base, check, value))


class Vocabulary:
    """Pieces, scores and byte pieces of a vocabulary file, ready for encoding."""

    def __init__(self, pieces: list[str], scores: list[float], kinds: list[str]):
        """``kinds``: normal, byte, or other (never produced by encoding)."""
        self.n = len(pieces)
        ids = [i for i, k in enumerate(kinds) if k == "normal" and pieces[i]]
        words = [pieces[i].replace(MARKER, " ").encode() for i in ids]
        if any(" " in w.decode().lstrip(" ") for w in words):
            raise ValueError("a piece goes on past the end of a word")
        self.trie = DoubleArray(words)
        self.ids = np.array(ids, np.int32)
        self.scores = np.array([scores[i] for i in ids])
        self.longest = max(map(len, words), default=1)
        self.unknown = float(self.scores.min(initial=0.0)) - 10
        self.byte_ids = np.full(256, -1, np.int32)
        spelled = {i: w for i, w in zip(ids, words, strict=True)}
        for i, k in enumerate(kinds):
            if k == "byte":
                b = int(pieces[i][3:5], 16)
                self.byte_ids[b] = i
                spelled[i] = bytes([b])
        if (self.byte_ids < 0).any():
            raise ValueError("the vocabulary has no pieces for single bytes")
        used = {b for w in words for b in w}
        self.alone = np.array([b < 128 and b not in used for b in range(256)])
        parts = [spelled.get(i, b"") for i in range(self.n)]
        self.spelled = np.frombuffer(b"".join(parts), np.uint8)
        self.spelled_at = np.concatenate([[0], np.cumsum([len(p) for p in parts])])


def load_vocabulary(path: str | None = None) -> Vocabulary:
    """From a SentencePiece model file; by default the installed public one with byte pieces."""
    import sentencepiece

    if path is None:
        import _tokenizer_assets

        path = _tokenizer_assets.path("piece_bpe_32k.model")
    sp = sentencepiece.SentencePieceProcessor(model_file=str(path))
    n = sp.get_piece_size()
    kinds = ["byte" if sp.is_byte(i) else "other" if sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) else "normal" for i in range(n)]
    scores = [sp.get_score(i) for i in range(n)]
    normal = [s for s, k in zip(scores, kinds, strict=True) if k == "normal"]
    if all(s == int(s) for s in normal) and len(set(normal)) > len(normal) // 2:
        scores = [-float(np.log(2 - s)) for s in scores]
    return Vocabulary([sp.id_to_piece(i) for i in range(n)], scores, kinds)


def _one_unit(unit: bytes, v: Vocabulary) -> list[int]:
    """Pieces of one unit, as the side-by-side form finds them."""
    n = len(unit)
    base, check, value = v.trie.base, v.trie.check, v.trie.value
    best, back = [0.0] + [-np.inf] * n, [(0, -1)] * (n + 1)
    for s in range(n):
        if best[s] == -np.inf:
            continue
        b = unit[s]
        char = 1 if b < 0xC0 else 2 if b < 0xE0 else 3 if b < 0xF0 else 4
        node, covered = 0, False
        for e in range(s, n):
            t = base[node] + unit[e]
            if check[t] != node:
                break
            node = t
            if (k := value[t]) >= 0:
                covered |= e + 1 - s == char
                if best[s] + v.scores[k] > best[e + 1]:
                    best[e + 1], back[e + 1] = best[s] + v.scores[k], (s, int(k))
        if not covered and best[s] + v.unknown > best[e := min(n, s + char)]:
            best[e], back[e] = best[s] + v.unknown, (s, -1)
    out: list[int] = []
    while n:
        s, k = back[n]
        out += [int(v.ids[k])] if k >= 0 else [int(v.byte_ids[x]) for x in reversed(unit[s:n])]
        n = s
    return out[::-1]


def _many_units(text: np.ndarray, start: np.ndarray, size: np.ndarray, v: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """(pieces of all units in turn, number of pieces a unit); sizes up to LONG."""
    m, width = len(start), int(size.max())
    cols = np.arange(width)
    grid = np.where(cols < size[:, None], text[np.minimum(start[:, None] + cols, len(text) - 1)], 0).astype(np.int32)
    best = np.full((width + 1, m), -np.inf)
    best[0] = 0
    from_, piece = np.zeros((width + 1, m), np.int16), np.full((width + 1, m), -1, np.int32)
    base, check, value = v.trie.base, v.trie.check, v.trie.value
    grid = np.ascontiguousarray(grid.T)
    for s in range(width):
        lane = np.flatnonzero((size > s) & (best[s] > -np.inf))
        if not len(lane):
            continue
        b = grid[s, lane]
        char = np.where(b < 0xC0, 1, np.where(b < 0xE0, 2, np.where(b < 0xF0, 3, 4)))
        covered = np.zeros(len(lane), bool)
        own, node = np.arange(len(lane)), np.zeros(len(lane), np.int32)
        score0 = best[s, lane]
        for e in range(s, min(width, s + v.longest)):
            t = base[node] + grid[e, lane[own]]
            ok = (check[t] == node) & (size[lane[own]] > e)
            own, node = own[ok], t[ok]
            if not len(own):
                break
            k = value[node]
            here = np.flatnonzero(k >= 0)
            if len(here):
                o, kk = own[here], k[here]
                covered[o] |= char[o] == e + 1 - s
                new = score0[o] + v.scores[kk]
                better = new > best[e + 1, lane[o]]
                at = lane[o[better]]
                best[e + 1, at], from_[e + 1, at], piece[e + 1, at] = new[better], s, kk[better]
        rest = np.flatnonzero(~covered)
        for c in np.unique(char[rest]):
            o = rest[char[rest] == c]
            end = np.minimum(s + c, size[lane[o]])
            new = score0[o] + v.unknown
            better = new > best[end, lane[o]]
            at, end = lane[o[better]], end[better]
            best[end, at], from_[end, at], piece[end, at] = new[better], s, -1
    # walk back: pieces come last first
    units, ids, order = [], [], []
    lane, at, step = np.arange(m), size.astype(np.int64).copy(), 0
    while len(lane):
        k, s = piece[at, lane], from_[at, lane].astype(np.int64)
        known = k >= 0
        units.append(lane[known])
        ids.append(v.ids[k[known]])
        order.append(np.full(known.sum(), step))
        raw = np.flatnonzero(~known)
        for back in range(int((at[raw] - s[raw]).max(initial=0))):
            o = raw[at[raw] - s[raw] > back]
            units.append(lane[o])
            ids.append(v.byte_ids[grid[at[o] - 1 - back, lane[o]]])
            order.append(np.full(len(o), step + back))
        step += 4
        left = s > 0
        lane, at = lane[left], s[left]
    units, ids, order = np.concatenate(units), np.concatenate(ids), np.concatenate(order)
    sort = np.lexsort((-order, units))
    return ids[sort], np.bincount(units, minlength=m)


def encode_chunk(data: np.ndarray, offs: np.ndarray, v: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """(piece ids of all rows in turn, offsets of the rows in them)."""
    size = np.diff(offs)
    full = np.flatnonzero(size)
    if not len(full):
        return np.zeros(0, np.int32), np.zeros(len(offs), np.int64)
    # every text that isn't empty gets a blank in front
    start = offs[:-1] + np.cumsum(size > 0) - (size > 0)
    text = np.empty(len(data) + len(full), np.uint8)
    body = np.ones(len(text), bool)
    body[start[full]] = False
    text[body], text[~body] = data, 32
    cut = np.zeros(len(text), bool)
    cut[start[full]] = True
    blank, alone = text == 32, v.alone[text]
    cut[1:] |= blank[1:] & ~blank[:-1]
    cut |= alone
    cut[1:] |= alone[:-1]
    begin = np.flatnonzero(cut)
    end = np.append(begin[1:], len(text))
    row = np.searchsorted(start[full], begin, "right") - 1
    h = C.span_hashes(text, begin, end)
    _, first, which = np.unique(h, return_index=True, return_inverse=True)
    width = end[first] - begin[first]
    counts = np.zeros(len(first), np.int64)
    parts: list[tuple[np.ndarray, np.ndarray]] = []
    for lo, hi in ((0, 12), (12, LONG)):
        own = np.flatnonzero((width > lo) & (width <= hi))
        for a in range(0, len(own), 1 << 15):
            o = own[a : a + (1 << 15)]
            ids, n = _many_units(text, begin[first[o]], width[o], v)
            counts[o] = n
            parts.append((np.repeat(o, n), ids))
    for o in np.flatnonzero(width > LONG).tolist():
        ids = _one_unit(text[begin[first[o]] : end[first[o]]].tobytes(), v)
        counts[o] = len(ids)
        parts.append((np.full(len(ids), o), np.array(ids, np.int32)))
    owner, ids = (np.concatenate([p[i] for p in parts]) for i in (0, 1))
    ids = ids[np.argsort(owner, kind="stable")]
    at = np.concatenate([[0], np.cumsum(counts)])
    n = counts[which]
    take = np.repeat(at[which] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(n.sum())
    per_row = np.zeros(len(size), np.int64)
    per_row[full] = np.bincount(row, weights=n, minlength=len(full)).astype(np.int64)
    return ids[take].astype(np.int32), np.concatenate([[0], np.cumsum(per_row)])


def decode_ids(ids: np.ndarray, offs: np.ndarray, v: Vocabulary) -> tuple[np.ndarray, np.ndarray]:
    """(bytes of all rows in turn, offsets): the pieces' spelling without the marker in front."""
    at, end = v.spelled_at[ids], v.spelled_at[ids + 1]
    n = end - at
    before = np.concatenate([[0], np.cumsum(n)])
    data = v.spelled[np.repeat(at - before[:-1], n) + np.arange(before[-1])]
    offs = before[offs]
    front = offs[:-1][(np.diff(offs) > 0)]
    front = front[data[front] == 32]
    keep = np.ones(len(data), bool)
    keep[front] = False
    return data[keep], offs - np.searchsorted(front, offs, "left")


def encode(docs: DataFrame, vocabulary: Vocabulary | None = None) -> DataFrame:
    """``docs`` with ``ids``, the piece ids of the text; a column of that name gives way."""
    shared = docs.sparkSession.sparkContext.broadcast(vocabulary or load_vocabulary())

    def results(batch):
        out, at, total = [], [np.zeros(1, np.int64)], 0
        for _, _, data, offs in C.chunks(batch, limit=ENCODE_BYTES):
            ids, ends = encode_chunk(data, offs, shared.value)
            out.append(ids)
            at.append(ends[1:] + total)
            total += len(ids)
        return {"ids": pa.ListArray.from_arrays(pa.array(np.concatenate(at).astype(np.int32)), pa.array(np.concatenate(out) if out else np.zeros(0, np.int32)))}

    return C.mapped(docs, results, {"ids": "array<int>"})


def decode(rows: DataFrame, vocabulary: Vocabulary | None = None, text_col: str = "decoded") -> DataFrame:
    """``rows`` with the text that their ``ids`` spell; null ids give the empty text, ids that
    aren't in the vocabulary spell nothing; bytes that form no character become U+FFFD."""
    shared = rows.sparkSession.sparkContext.broadcast(vocabulary or load_vocabulary())

    def results(batch):
        col = batch.column(batch.schema.get_field_index("ids"))
        out = []
        for a in range(0, len(col), 256):
            part = col.slice(a, 256)
            lists = [np.asarray(x.values if x.values is not None else [], np.int64) if x.is_valid else np.zeros(0, np.int64) for x in part]
            lists = [x[(x >= 0) & (x < shared.value.n)] for x in lists]
            data, offs = decode_ids(np.concatenate(lists), np.concatenate([[0], np.cumsum([len(x) for x in lists])]).astype(np.int64), shared.value)
            raw = data.tobytes()
            out += [raw[offs[i] : offs[i + 1]].decode("utf-8", "replace") for i in range(len(lists))]
        return {text_col: pa.array(out, pa.string())}

    return C.mapped(rows, results, {text_col: "string"})
