"""Language identification with hyperdimensional profiles.

Every letter of Unicode has a random vector of +1 and -1 of its own.  A trigram is the product of its letters' vectors, each
rotated by its place; a text is the sum of its trigrams, a language the sum of its texts.  A text gets the language whose sum
has the highest cosine with its own; that cosine, not below 0, is the score.

Null texts and texts without letters get ``und`` and score 0; so does everything when no text has a label.  Ties go to
the language that sorts first.  Repeated rows count repeatedly in training and get equal results.  Texts of any length are
taken whole.  Empty tables give empty results.  Other columns of the input are not looked at, so that their names may clash
with any of ours.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import PART_ROWS, resident

UNKNOWN = "und"
DIMENSIONS = 512
SEED = 11
#: Memory, not results: letters whose trigrams have a place in a dense table, trigrams whose vectors a worker keeps at hand
#: (others are made anew for each text), and trigrams bound at once.
DENSE, KEPT_TRIGRAMS, BOUND = 128, 30_000, 4_096
_LETTER_BITS = 21


class TrigramSpace:
    def __init__(self, dimensions: int = DIMENSIONS, seed: int = SEED):
        self.dimensions, self.seed = dimensions, seed
        self.is_letter = np.fromiter((chr(cp).isalpha() for cp in range(0x110000)), dtype=bool, count=0x110000)
        #: Code point to the row of its vector, in the order letters are met; row 0 is the gap.
        self.row = np.full(0x110000, -1, dtype=np.int32)
        self.row[0] = 0
        self.letters = [np.zeros((0, dimensions), dtype=np.int8) for _ in range(3)]
        self._add(np.zeros(1, dtype=np.int64))
        self.place = np.full(DENSE**3, -1, dtype=np.int32)
        self.kept = 0
        self.vectors = np.zeros((KEPT_TRIGRAMS, dimensions), dtype=np.float32)

    def _add(self, points: np.ndarray) -> None:
        """Vectors of new code points; each depends on seed and code point alone, so that all workers agree."""
        base = np.stack([np.random.default_rng([self.seed, int(cp)]).integers(0, 2, size=self.dimensions, dtype=np.int8) * 2 - 1 for cp in points])
        self.row[points] = np.arange(len(self.letters[0]), len(self.letters[0]) + len(points))
        self.letters = [np.concatenate([have, np.roll(base, k, axis=1)]) for k, have in enumerate(self.letters)]

    def trigrams(self, text: str) -> np.ndarray:
        """Rows of the letters of each trigram; runs of other characters count as one gap, which is never in the middle."""
        points = np.frombuffer(f" {text.lower()} ".encode("utf-32-le", "replace"), dtype=np.uint32).astype(np.int64)
        points = np.where(self.is_letter[points], points, 0)
        points = points[np.r_[True, (points[1:] != 0) | (points[:-1] != 0)]]
        rows = self.row[points]
        if (rows < 0).any():
            self._add(np.unique(points[rows < 0]))
            rows = self.row[points]
        rows = rows.astype(np.int64)
        return np.stack([rows[:-2], rows[1:-1], rows[2:]])[:, rows[1:-1] != 0]

    def bind(self, three: np.ndarray) -> np.ndarray:
        first, second, third = self.letters
        return (first[three[0]] * second[three[1]] * third[three[2]]).astype(np.float32)

    def histogram(self, text: str) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Rows and counts of the kept trigrams of a text, then the others (three rows of letters) and their counts."""
        three = self.trigrams(text)
        dense = (three < DENSE).all(axis=0)
        codes = (three[0, dense] * DENSE + three[1, dense]) * DENSE + three[2, dense]
        rows = self.place[codes]
        if (rows < 0).any():
            new = np.unique(codes[rows < 0])[: KEPT_TRIGRAMS - self.kept]
            if len(new):
                upto = self.kept + len(new)
                self.place[new] = np.arange(self.kept, upto)
                self.vectors[self.kept : upto] = self.bind(np.stack([new // DENSE**2, new // DENSE % DENSE, new % DENSE]))
                self.kept = upto
                rows = self.place[codes]
        counts = np.bincount(rows[rows >= 0])
        left = np.ones(three.shape[1], dtype=bool)
        left[np.flatnonzero(dense)[rows >= 0]] = False
        packed, rest_counts = np.unique((three[0, left] << 2 * _LETTER_BITS) | (three[1, left] << _LETTER_BITS) | three[2, left], return_counts=True)
        mask = (1 << _LETTER_BITS) - 1
        hit = np.flatnonzero(counts)
        return hit, counts[hit], np.stack([packed >> 2 * _LETTER_BITS, packed >> _LETTER_BITS & mask, packed & mask]), rest_counts

    def bound_sum(self, three: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Sum of trigram vectors, so many times each; exact, as all are whole numbers."""
        out = np.zeros(self.dimensions, dtype=np.float64)
        for at in range(0, len(counts), BOUND):
            out += counts[at : at + BOUND].astype(np.float64) @ self.bind(three[:, at : at + BOUND]).astype(np.float64)
        return out

    def bundles(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The texts' vectors and how many trigrams each has: one product of a matrix of counts with the vectors."""
        found = [self.histogram(t) for t in texts]
        counts = np.zeros((len(texts), self.kept), dtype=np.float32)
        for k, (hit, n, _, _) in enumerate(found):
            counts[k, hit] = n
        out, size = counts @ self.vectors[: self.kept], counts.sum(axis=1)
        for k, (_, _, rest, n) in enumerate(found):
            if len(n):
                out[k] += self.bound_sum(rest, n)
                size[k] += n.sum()
        return out, size


def space(dimensions: int = DIMENSIONS, seed: int = SEED) -> TrigramSpace:
    return resident(("trigrams", dimensions, seed), lambda: TrigramSpace(dimensions, seed))


def train(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", dimensions: int = DIMENSIONS, seed: int = SEED) -> dict[str, list[int]]:
    """Language to the sum of its texts' vectors, from all rows that have a text and a language.

    Tasks add up trigram counts by language and send one vector for each; Spark adds these up by language and dimension.
    What reaches the driver is one vector for each language there is, however many texts there are.
    """

    def run(batches):
        sp = space(dimensions, seed)
        kept: dict[str, np.ndarray] = {}
        rest: dict[str, np.ndarray] = {}
        for b in batches:
            for lang, text in zip(b["lang"], b["text"], strict=True):
                hit, counts, others, n = sp.histogram(text)
                kept.setdefault(lang, np.zeros(KEPT_TRIGRAMS, dtype=np.int64))[hit] += counts
                if len(n):
                    rest.setdefault(lang, np.zeros(dimensions))[:] += sp.bound_sum(others, n)
        for lang, total in kept.items():
            whole = total[: sp.kept].astype(np.float64) @ sp.vectors[: sp.kept].astype(np.float64) + rest.get(lang, 0)
            yield pd.DataFrame({"lang": [lang], "sums": [np.rint(whole).astype(np.int64).tolist()]})

    labelled = docs.where(F.col(text_col).isNotNull() & F.col(lang_col).isNotNull())
    labelled = labelled.select(F.col(lang_col).cast("string").alias("lang"), F.col(text_col).cast("string").alias("text"))
    partial = labelled.mapInPandas(run, "lang string, sums array<long>").select("lang", F.posexplode("sums").alias("at", "v"))
    model: dict[str, list[int]] = {}
    for r in partial.groupBy("lang", "at").agg(F.sum("v").alias("v")).toLocalIterator():
        model.setdefault(r["lang"], [0] * dimensions)[r["at"]] = r["v"]
    return model


def predict(docs: DataFrame, model: dict[str, list[int]], id_col: str = "doc_id", text_col: str = "text", carry: list[Column] | None = None, seed: int = SEED, with_text: bool = False) -> DataFrame:
    """id, the columns of ``carry``, lang_pred and score; ``with_text`` adds the text, as ``whole_text``."""
    langs = sorted(k for k, v in model.items() if any(v))
    dimensions = len(next(iter(model.values()))) if model else DIMENSIONS
    towers = np.array([model[k] for k in langs], dtype=np.float64).reshape(len(langs), dimensions)
    towers = (towers / np.linalg.norm(towers, axis=1, keepdims=True)).astype(np.float32)
    narrow = docs.select(F.col(id_col).cast("long").alias("id"), (F.struct(*carry) if carry else F.lit(True)).alias("carry"), F.col(text_col).cast("string").alias("text"))
    carried = narrow.schema["carry"].dataType.simpleString()

    def verdicts(texts: list[str]) -> tuple[list[str], list[float]]:
        sp, best, score = space(dimensions, seed), [], []
        for at in range(0, len(texts), 64):
            vectors, size = sp.bundles(texts[at : at + 64])
            if not langs:
                best += [UNKNOWN] * len(size)
                score += [0.0] * len(size)
                continue
            cos = vectors @ towers.T / np.maximum(np.linalg.norm(vectors, axis=1, keepdims=True), 1e-9)
            k = cos.argmax(axis=1)
            best += np.where(size > 0, np.array(langs, dtype=object)[k], UNKNOWN).tolist()
            score += np.where(size > 0, np.clip(cos[np.arange(len(k)), k], 0, 1), 0).astype(float).tolist()
        return best, score

    def run(batches):
        # Parts of a batch, so that a worker holds few texts as Python strings at once.
        for b in (whole.slice(at, PART_ROWS) for whole in batches for at in range(0, whole.num_rows, PART_ROWS)):
            best, score = verdicts([t or "" for t in b.column("text").to_pylist()])
            columns = [b.column("id"), b.column("carry"), pa.array(best, pa.string()), pa.array(score, pa.float64())]
            names = ["id", "carry", "lang_pred", "score"]
            yield pa.RecordBatch.from_arrays(columns + [b.column("text")] * with_text, names + ["whole_text"] * with_text)

    out = narrow.mapInArrow(run, f"id long, carry {carried}, lang_pred string, score double" + ", whole_text string" * with_text)
    return out.select(F.col("id").alias(id_col), *(["carry.*"] if carry else []), "lang_pred", "score", *(["whole_text"] * with_text))


def held_out(id_col: str = "doc_id") -> Column:
    """Rows that no model may learn from: CRC-32 of the id's decimal text leaves 2 when divided by 4."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))
