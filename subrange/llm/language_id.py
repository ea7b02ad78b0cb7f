"""Language identification by nearest centroids.

A text becomes a vector of hashed byte trigrams (letters in lower case, anything else in
ASCII a space), weighted by log term frequency and inverse document frequency and scaled to
length 1. Each language has several centroids, found by spherical k-means; a text gets the
language of the centroid with the largest cosine, and is rejected where that cosine is far
under what texts of about its length reach.

The model is fitted on a bounded sample: about ``rows_each`` labelled rows of every
language, picked by a hash of the id, for ``max_languages`` languages at most (the most
frequent, ties by name). Prediction covers every row and reads whole texts.

Nulls and ends: a text that is null or has no letter gets ``und``, score 0, rejected; so
does every text if nothing is labelled. Rows are independent; repeated rows agree.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subrange.llm import common as C

DIMS = 4096
ROWS = 512
UNKNOWN = "und"
_PLAIN = np.array([C.LOWER[b] if chr(b).isalpha() or b >= 128 else 32 for b in range(256)], np.uint8)
_ASCII_LETTER = np.array([b < 128 and chr(b).isalpha() for b in range(256)])


def trigram_counts(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """(rows, DIMS) counts of hashed trigrams, none of them across rows."""
    n = len(offs) - 1
    if len(data) < 3:
        return np.zeros((n, DIMS), np.float32)
    b = _PLAIN[data].astype(np.uint32)
    code = (b[:-2] << np.uint32(16)) | (b[1:-1] << np.uint32(8)) | b[2:]
    slot = ((code * np.uint32(2654435761)) >> np.uint32(20)).astype(np.int64)
    row = np.repeat(np.arange(n), np.diff(offs))
    same = row[:-2] == row[2:]
    return np.bincount((row[:-2] * DIMS + slot)[same], minlength=n * DIMS).reshape(n, DIMS).astype(np.float32)


def pieces(batch: pa.RecordBatch):
    """(first row, bytes, offsets) with at most ROWS rows each: bounded vectors."""
    for first, end, data, offs in C.chunks(batch, limit=1 << 20):
        for a in range(0, end - first, ROWS):
            z = min(a + ROWS, end - first)
            yield first + a, data[offs[a] : offs[z]], offs[a : z + 1] - offs[a]


def has_letter(data: np.ndarray, offs: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(_ASCII_LETTER[data])])
    out = total[offs[1:]] > total[offs[:-1]]
    for i in np.flatnonzero(~out & (np.diff(offs) > 0)):
        out[i] = any(map(str.isalpha, data[offs[i] : offs[i + 1]].tobytes().decode("utf-8", "replace")))
    return out


@dataclass
class LanguageModel:
    languages: list[str]
    centroids: np.ndarray  # (centroids, DIMS), rows of length 1
    owner: np.ndarray  # language of each centroid
    idf: np.ndarray
    least: np.ndarray  # smallest cosine accepted, by log2 of the number of trigrams

    def vectors(self, counts: np.ndarray) -> np.ndarray:
        v = np.log1p(counts) * self.idf
        return v / np.maximum(np.linalg.norm(v, axis=1, keepdims=True), 1e-12)

    def predict(self, data: np.ndarray, offs: np.ndarray):
        """(languages, scores, rejected) of the rows of a chunk."""
        n = len(offs) - 1
        if not len(self.languages):
            return [UNKNOWN] * n, np.zeros(n), np.ones(n, bool)
        counts = trigram_counts(data, offs)
        cos = self.vectors(counts) @ self.centroids.T
        best = cos.argmax(axis=1)
        letters = has_letter(data, offs)
        score = np.where(letters, np.clip(cos[np.arange(n), best], 0, 1), 0.0).astype(np.float64)
        names = [self.languages[self.owner[b]] if ok else UNKNOWN for b, ok in zip(best, letters, strict=True)]
        return names, score, ~letters | (score < self.least[length_class(counts)])


def length_class(counts: np.ndarray) -> np.ndarray:
    return np.log2(1 + counts.sum(axis=1)).astype(np.int64).clip(0, 31)


def _clusters(v: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Spherical k-means from far-apart starts; deterministic."""
    mean = v.mean(axis=0)
    first = int((v @ mean).argmax())
    picked = [first]
    near = v @ v[first]
    while len(picked) < min(k, len(v)):
        far = int(near.argmin())
        if near[far] > 1 - 1e-6:
            break
        picked.append(far)
        near = np.maximum(near, v @ v[far])
    c = v[picked].copy()
    for _ in range(rounds):
        own = (v @ c.T).argmax(axis=1)
        for j in range(len(c)):
            if (own == j).any():
                m = v[own == j].mean(axis=0)
                c[j] = m / max(np.linalg.norm(m), 1e-12)
    return c


def _sample(labelled: DataFrame, rows_each: int, max_languages: int, id_col: str) -> list:
    top = labelled.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(max_languages).collect()
    if not top:
        return []
    span = 1 << 30
    share = F.create_map(*[x for r in top for x in (F.lit(r["lang"]), F.lit(min(span, int(span * rows_each / r["count"]) + 1)))])
    at = F.pmod(F.xxhash64(F.lit("language sample"), id_col), F.lit(span))
    picked = labelled.where(at < F.coalesce(F.try_element_at(share, F.col("lang")), F.lit(0))).select("lang", "text")

    def vectors(batches):
        schema = pa.schema([("lang", pa.string()), ("at", pa.binary()), ("n", pa.binary())])
        for batch in batches:
            for first, data, offs in pieces(batch):
                counts = trigram_counts(data, offs)
                for i, c in enumerate(counts):
                    if at := np.flatnonzero(c).astype(np.uint16).tobytes():
                        yield pa.RecordBatch.from_pydict({"lang": [batch.column(0)[first + i].as_py()], "at": [at], "n": [c[c > 0].tobytes()]}, schema)

    return picked.mapInArrow(vectors, "lang string, at binary, n binary").collect()


def fit_languages(labelled: DataFrame, per_language: int = 4, rows_each: int = 500, max_languages: int = 100, id_col: str = "doc_id", slack: float = 0.5) -> LanguageModel:
    """A model from the columns text and lang of ``labelled``; rows without either are left out."""
    rows = _sample(labelled.where("lang is not null and text is not null"), rows_each, max_languages, id_col)
    rows = sorted(rows, key=lambda r: (r["lang"], r["at"], r["n"]))
    languages = sorted({r["lang"] for r in rows})
    counts = np.zeros((len(rows), DIMS), np.float32)
    for i, r in enumerate(rows):
        counts[i, np.frombuffer(r["at"], np.uint16)] = np.frombuffer(r["n"], np.float32)
    idf = (np.log((1 + len(rows)) / (1 + (counts > 0).sum(axis=0))) + 1).astype(np.float32)
    model = LanguageModel(languages, np.zeros((0, DIMS), np.float32), np.zeros(0, np.int64), idf, np.zeros(32))
    if not rows:
        return model
    v = model.vectors(counts)
    lang = np.array([languages.index(r["lang"]) for r in rows])
    parts = [_clusters(v[lang == k], per_language) for k in range(len(languages))]
    model.centroids = np.concatenate(parts).astype(np.float32)
    model.owner = np.repeat(np.arange(len(languages)), [len(p) for p in parts])
    cos = np.array([(v[i] @ parts[lang[i]].T).max() for i in range(len(rows))])
    cls = length_class(counts)
    least = 0.0
    for k in range(32):  # never lower for longer texts; classes seldom seen take over the last one
        own = cos[cls == k]
        if len(own) >= 20:
            least = max(least, slack * float(np.quantile(own, 0.005)))
        model.least[k] = least
    return model


ADDED = {"lang_pred": "string", "score": "double", "rejected": "boolean"}


def identify_languages(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """``docs`` with lang_pred, score (the cosine) and rejected; columns of these names give way."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def results(batch):
        names, scores, rejected = [], [], []
        for _, data, offs in pieces(batch):
            a, b, c = shared.value.predict(data, offs)
            names += a
            scores.append(b)
            rejected.append(c)
        join = lambda x, kind: np.concatenate(x) if x else np.zeros(0, kind)
        return {"lang_pred": pa.array(names, pa.string()), "score": pa.array(join(scores, float)), "rejected": pa.array(join(rejected, bool))}

    return C.mapped(docs, results, ADDED)


def training_rows(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The rows that may be learned from: four of five by the checksum of the id."""
    return docs.where(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 != 0)
