"""Language identification by hyperdimensional profiles.

Every letter has a random vector of signs. An n-gram binds its letters: the vectors, each permuted once more
for every place further left, are multiplied place by place. A text bundles its n-grams by addition, a
language the texts it was taught, each at unit length. A text goes to the prototype of largest cosine.

Letters are compared in lower case; whatever is no letter counts as one gap between words. Vectors come from the
code point alone, so no alphabet is fixed in advance and every worker makes the same ones.
"""

from __future__ import annotations

import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, resident, slices

DIMENSIONS = 1024
GRAM = 3
#: Texts that teach a language: about so many rows, chosen by a hash of the text, from each.
TAUGHT = 4000
GAP = 32
#: N-gram vectors that a worker remembers.
REMEMBERED = 8192
_BITS = 21  # of a code point


class Space:
    """Letter vectors, and texts as bundles of n-grams."""

    def __init__(self, dimensions: int = DIMENSIONS, seed: int = 11):
        self.dimensions, self.seed = dimensions, seed
        self.letters: dict[int, np.ndarray] = {}
        self.codes = np.full(0x110000, -1, dtype=np.int32)  # lower-cased letter, or the gap; -1: not looked up yet
        self.grams: dict[int, int] = {}
        self.rows = np.empty((REMEMBERED, dimensions), dtype=np.float32)

    def letter(self, code: int) -> np.ndarray:
        if code not in self.letters:
            self.letters[code] = np.random.default_rng([self.seed, code]).integers(0, 2, self.dimensions, dtype=np.int8) * 2 - 1
        return self.letters[code]

    def fold(self, points: np.ndarray) -> np.ndarray:
        got = self.codes[points]
        for p in np.unique(points[got < 0]).tolist():
            c = chr(p)
            low = c.lower()
            self.codes[p] = ord(low[0]) if unicodedata.category(c)[0] == "L" else GAP
        return self.codes[points]

    def bind(self, keys: np.ndarray) -> np.ndarray:
        out = np.ones((len(keys), self.dimensions), dtype=np.int8)
        for place in range(GRAM):
            codes = (keys >> (_BITS * place)) & ((1 << _BITS) - 1)
            distinct, at = np.unique(codes, return_inverse=True)
            out *= np.stack([np.roll(self.letter(c), place) for c in distinct.tolist()])[at]
        return out

    def profiles(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """A row for each text, and whether the text has a letter."""
        joined = (" " * GRAM).join(["", *texts, ""])
        points = np.frombuffer(joined.encode("utf-32-le", "replace"), dtype=np.uint32)
        codes = self.fold(points).astype(np.int64)
        lengths = np.fromiter(map(len, texts), np.int64, len(texts))
        owner = np.repeat(np.arange(len(texts) + 1), np.append(lengths + GRAM, GRAM))
        gap = codes == GAP
        single = ~gap | ~np.concatenate(([False], gap[:-1]))  # a run of gaps counts once
        codes, owner = codes[single], owner[single]
        # A text's grams begin with the gap before its first word and end with the one behind its last.
        codes, owner = np.append(codes, GAP), np.append(owner, len(texts))
        keys = codes[2:] | codes[1:-1] << _BITS | codes[:-2] << (2 * _BITS)
        whose = owner[1:-1]
        letter = codes[1:-1] != GAP
        keys, whose = keys[letter], whose[letter]  # one gram around each letter
        distinct, at = np.unique(keys, return_inverse=True)
        pair, count = np.unique(whose * len(distinct) + at, return_counts=True)
        text_of, gram_of = (pair // len(distinct), pair % len(distinct)) if len(distinct) else (pair, pair)
        vectors = self._vectors(distinct)
        out = np.zeros((len(texts), self.dimensions), dtype=np.float32)
        ends = np.searchsorted(text_of, np.arange(len(texts) + 1))
        weights = count.astype(np.float32)
        for i in range(len(texts)):
            a, b = ends[i], ends[i + 1]
            if b > a:
                out[i] = weights[a:b] @ vectors[gram_of[a:b]]
        return out, ends[1:] > ends[:-1]

    def _vectors(self, keys: np.ndarray) -> np.ndarray:
        """Bound vectors, from memory as far as they are there; a full memory starts anew."""
        if len(keys) > REMEMBERED:
            return self.bind(keys).astype(np.float32)
        at = np.fromiter((self.grams.get(k, -1) for k in keys.tolist()), np.int64, len(keys))
        new = np.flatnonzero(at < 0)
        if len(new):
            if len(self.grams) + len(new) > REMEMBERED:
                self.grams, new = {}, np.arange(len(keys))
            at[new] = len(self.grams) + np.arange(len(new))
            self.rows[at[new]] = self.bind(keys[new])
            self.grams.update(zip(keys[new].tolist(), at[new].tolist(), strict=True))
        return self.rows[at]


def space(dimensions: int) -> Space:
    return resident(("space", dimensions), lambda: Space(dimensions))


def held_out(doc_id: str = "doc_id") -> Column:
    """True where crc32 of the id as text leaves 1 modulo 3; null ids are not held out."""
    return F.coalesce(F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(3)) == 1, F.lit(False))


def learn(labelled: DataFrame, taught: int = TAUGHT, dimensions: int = DIMENSIONS) -> dict[str, np.ndarray]:
    """Prototype of each language from (text, lang): about ``taught`` texts each, all of them where there are fewer.

    The choice follows a hash of the text, so it is the same in every run. What comes to the driver is one vector for each language.
    """
    bounded_batches(labelled.sparkSession)
    rows = labelled.filter("lang is not null and text is not null")
    counts = rows.groupBy("lang").agg(F.count("*").alias("_n"))
    share = F.pmod(F.xxhash64("text"), F.lit(1_000_000)) < F.lit(1_000_000.0) * taught / F.col("_n")
    chosen = rows.join(F.broadcast(counts), "lang").filter(share).select("lang", "text")  # a row for each language

    def bundle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for start, n in slices(batch["text"], 1 << 19):
                part = batch.slice(start, n)
                vectors, some = space(dimensions).profiles(part["text"].to_pylist())
                norms = np.linalg.norm(vectors, axis=1)
                for i, lang in enumerate(part["lang"].to_pylist()):
                    if some[i] and norms[i]:
                        sums[lang] = sums.get(lang, np.zeros(dimensions)) + np.round(vectors[i] / norms[i] * 2**20)
        if sums:
            yield pa.RecordBatch.from_pydict({"lang": list(sums), "vector": [v.astype(np.int64).tolist() for v in sums.values()]})

    parts = chosen.mapInArrow(bundle, "lang string, vector array<long>").select("lang", F.posexplode("vector").alias("k", "x"))
    total = parts.groupBy("lang", "k").agg(F.sum("x").alias("x")).groupBy("lang").agg(F.array_sort(F.collect_list(F.struct("k", "x"))).alias("v"))
    return {r["lang"]: np.array([e["x"] for e in r["v"]], dtype=np.float64) for r in total.collect()}  # integers: the same sum in any order


def predict(docs: DataFrame, prototypes: dict[str, np.ndarray], text: str = "text", dimensions: int = DIMENSIONS) -> DataFrame:
    """``docs`` with lang_pred and score appended, from the text alone.

    The score is the cosine with the chosen prototype, 0 where it is negative. A null text or one without a letter gets
    ``und`` and 0, and so does every text when nothing was learned. Ties go to the language first in order.
    """
    bounded_batches(docs.sparkSession)
    names = sorted(prototypes)
    known = np.stack([prototypes[n] / max(np.linalg.norm(prototypes[n]), 1e-12) for n in names]).astype(np.float32) if names else np.zeros((0, dimensions), np.float32)
    inputs = list(docs.columns)
    schema = docs.schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(inputs.index(text))
            for start, n in slices(column, 1 << 19):
                vectors, some = space(dimensions).profiles(pc.fill_null(column.slice(start, n), "").to_pylist())
                langs, scores = ["und"] * n, np.zeros(n)
                if names:
                    norms = np.linalg.norm(vectors, axis=1)
                    cosines = vectors @ known.T / np.maximum(norms, 1e-12)[:, None]
                    best = np.argmax(np.round(cosines, 5), axis=1)
                    for i in np.flatnonzero(some).tolist():
                        langs[i], scores[i] = names[best[i]], min(1.0, max(0.0, float(round(cosines[i, best[i]], 5))))
                part = batch.slice(start, n)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(langs, pa.string()), pa.array(scores, pa.float64())], names=[*inputs, "lang_pred", "score"])

    from pyspark.sql.types import DoubleType, StringType, StructField, StructType

    out = StructType([*schema.fields, StructField("lang_pred", StringType()), StructField("score", DoubleType())])
    return docs.mapInArrow(run, out)


def identify(docs: DataFrame, taught: int = TAUGHT) -> DataFrame:
    """doc_id, held_out, lang_pred and score of every document; held-out documents teach nothing.

    Only text and lang of the others are learned from. Repeated rows get equal results; an empty table gives none.
    """
    rows = docs.select("doc_id", "text", "lang", held_out().alias("held_out"))
    prototypes = learn(rows.filter("not held_out").select("text", "lang"), taught)
    return predict(rows.select("doc_id", "text", "held_out"), prototypes).select("doc_id", "held_out", "lang_pred", "score")
