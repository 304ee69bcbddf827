"""Language identification by hyperdimensional profiles.

Every letter has a random vector of +1 and -1 drawn from its code point alone.
An n-gram's vector binds (multiplies) the vectors of its letters, each permuted by
its place; a text's vector bundles (sums) the vectors of all its n-grams; a
language's prototype bundles the unit vectors of its training texts. A text gets
the language whose prototype has the largest cosine with the text's vector.

A text's distinct n-grams are counted first, so the bundle is a product of a count
matrix with the vectors of the distinct n-grams of a batch.

A text in no learned language still has some largest cosine: that of unrelated texts is
about 1 / sqrt(DIMENSIONS), and that of a text in the language grows with the root of its
number of distinct n-grams. So the least cosine of rejection follows the text's length,
by a rate learned with each prototype.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import in_crc_fold, map_arrow, worker_cache

#: Dimensions of the vectors, letters of an n-gram.
DIMENSIONS, GRAM = 4096, 3
#: Training texts taken of a language, at most about so many.
TRAIN_PER_LANGUAGE = 1_500
#: Code points of a text handled at a time; texts and n-grams in a product.
PIECE, TEXTS, GRAMS = 1 << 20, 64, 512
#: A text is rejected below this share of the cosine that a text of its length has in the language, less so
#: many standard deviations of the cosine of unrelated vectors.
LEAST_SHARE, SLACK = 0.38, 2.5
#: Letter vectors that a worker keeps.
LETTERS = 4_096

_LETTER_VECTORS: dict[int, np.ndarray] = worker_cache(__name__)
_FOLD: list[np.ndarray] = []


def _fold() -> np.ndarray:
    """Code point to its lower-case letter, 0 for all that is no letter."""
    if not _FOLD:
        table = np.zeros(0x110000, dtype=np.uint32)
        for i in range(0x110000):
            c = chr(i)
            if c.isalpha():
                low = c.lower()
                table[i] = ord(low) if len(low) == 1 else i
        _FOLD.append(table)
    return _FOLD[0]


def letter_vector(code: int) -> np.ndarray:
    """The letter's +1 / -1 vector; the same in every process."""
    found = _LETTER_VECTORS.get(code)
    if found is None:
        bits = np.random.Generator(np.random.Philox(key=code + 1)).integers(0, 2, DIMENSIONS, dtype=np.int8)
        if len(_LETTER_VECTORS) >= LETTERS:
            _LETTER_VECTORS.clear()
        found = _LETTER_VECTORS[code] = bits * np.int8(2) - np.int8(1)
    return found


def gram_vectors(grams: np.ndarray) -> np.ndarray:
    """Bound vectors of n-grams given as packed code points, 21 bits each."""
    out = np.ones((len(grams), DIMENSIONS), dtype=np.int8)
    for place in range(GRAM):
        codes, at = np.unique((grams >> np.uint64(21 * place)) & np.uint64(0x1FFFFF), return_inverse=True)
        letters = np.stack([np.roll(letter_vector(int(c)), place) for c in codes])
        out *= letters[at]
    return out


def gram_counts(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct n-grams of a whole text and their counts; a run of other characters counts as one gap."""
    grams: list[np.ndarray] = []
    counts: list[np.ndarray] = []
    text = text or ""
    carry = np.zeros(1, dtype=np.uint32)
    letters = 0
    for at in range(0, len(text), PIECE):
        codes = _fold()[np.frombuffer(text[at : at + PIECE].encode("utf-32-le", "surrogatepass"), dtype=np.uint32)]
        letters += int(np.count_nonzero(codes))
        codes = np.concatenate([carry, codes])
        if at + PIECE >= len(text):
            codes = np.append(codes, np.uint32(0))
        keep = np.ones(len(codes), dtype=bool)
        keep[1:] = (codes[1:] != 0) | (codes[:-1] != 0)
        codes = codes[keep].astype(np.uint64)
        if len(codes) >= GRAM:
            packed = np.zeros(len(codes) - GRAM + 1, dtype=np.uint64)
            for place in range(GRAM):
                packed |= codes[place : len(codes) - GRAM + 1 + place] << np.uint64(21 * place)
            g, c = np.unique(packed, return_counts=True)
            grams.append(g)
            counts.append(c)
        carry = codes[-(GRAM - 1) :].astype(np.uint32)
    if not letters or not grams:
        return np.empty(0, dtype=np.uint64), np.empty(0, dtype=np.int64)
    if len(grams) == 1:
        return grams[0], counts[0]
    g, at = np.unique(np.concatenate(grams), return_inverse=True)
    return g, np.bincount(at, weights=np.concatenate(counts)).astype(np.int64)


def text_vectors(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Unit vectors of texts, and which of them have a letter."""
    return _bundles([gram_counts(t) for t in texts])


def _bundles(found: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    """Unit vectors of n-gram counts, and which of them are not empty."""
    has = np.array([len(g) > 0 for g, _ in found], dtype=bool)
    out = np.zeros((len(found), DIMENSIONS), dtype=np.float32)
    if has.any():
        grams, at = np.unique(np.concatenate([g for g, _ in found]), return_inverse=True)
        row = np.repeat(np.arange(len(found)), [len(g) for g, _ in found])
        value = np.concatenate([c for _, c in found]).astype(np.float32)
        for start in range(0, len(grams), GRAMS):
            part = (at >= start) & (at < start + GRAMS)
            dense = np.zeros((len(found), min(GRAMS, len(grams) - start)), dtype=np.float32)
            dense[row[part], at[part] - start] = value[part]
            out += dense @ gram_vectors(grams[start : start + GRAMS]).astype(np.float32)
        norm = np.linalg.norm(out, axis=1)
        out[norm > 0] /= norm[norm > 0][:, None]
    return out, has


def breadths(found: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
    """Root of each text's effective number of n-grams: many repeats of few n-grams count as few."""
    return np.array([c.sum() / np.sqrt(np.square(c.astype(np.float64)).sum()) if len(c) else 0.0 for _, c in found])


class Profiles(dict):
    """Unit prototypes by language. ``rate`` is the mean cosine of a fresh text of the language, per unit of breadth."""

    def __init__(self) -> None:
        super().__init__()
        self.rate: dict[str, float] = {}


def train_profiles(labelled: DataFrame) -> Profiles:
    """Language prototypes from columns text and lang.

    At most about TRAIN_PER_LANGUAGE texts of a language are used, picked by a hash of
    the text; the sums are formed on the executors and a vector a language comes back.
    A language of one training text has rate 0, for nothing shows how alike its texts are.
    """
    labelled = labelled.select(F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang")).where("text is not null and lang is not null")
    sizes = labelled.groupBy("lang").agg(F.count("*").alias("rows"))
    pick = F.pmod(F.xxhash64("text"), F.lit(1_000_000)) < F.lit(1_000_000.0 * TRAIN_PER_LANGUAGE) / F.col("rows")
    some = labelled.join(F.broadcast(sizes), "lang").where(pick).select("lang", "text")

    def bundle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for at in range(0, batch.num_rows, TEXTS):
                part = batch.slice(at, TEXTS)
                langs = part.column(0).to_pylist()
                found = [gram_counts(t) for t in part.column(1).to_pylist()]
                vectors, has = _bundles(found)
                for lang, v in zip(langs, np.column_stack([vectors.astype(np.float64), has, breadths(found)])):
                    sums[lang] = sums.get(lang, 0) + v
        if sums:
            yield pa.RecordBatch.from_arrays([pa.array(list(sums)), pa.array([v.tolist() for v in sums.values()], pa.list_(pa.float64()))], names=["lang", "v"])

    parts = map_arrow(some, bundle, "lang string, v array<double>")
    summed = parts.select("lang", F.posexplode("v").alias("at", "x")).groupBy("lang", "at").agg(F.sum("x").alias("x"))
    rows = summed.groupBy("lang").agg(F.sort_array(F.collect_list(F.struct("at", "x"))).alias("v")).orderBy("lang").collect()
    out = Profiles()
    for r in rows:
        *v, texts, breadth = np.round(np.array([x["x"] for x in r["v"]]), 6)
        norm = np.linalg.norm(v)
        if norm > 0:
            out[r["lang"]] = (np.array(v) / norm).astype(np.float32)
            # the mean cosine of two different training texts; a text's cosine with itself would flatter a small language
            alike = max((norm**2 - texts) / (texts * (texts - 1)), 0) if texts > 1 else 0
            out.rate[r["lang"]] = float(texts * alike / norm / (breadth / texts))
    return out


def predict_language(docs: DataFrame, profiles: dict[str, np.ndarray], reject: bool = False) -> DataFrame:
    """Adds lang_pred and score (the cosine, 0 to 1) to ``docs``, which has a text.

    A null text, or one without a letter, is ``und`` with score 0; so is every text
    if no language was learned. Ties go to the first language by name. All input
    columns stay, in order; the two new ones come last and replace namesakes.

    With ``reject``, which needs ``Profiles``, a text is ``und`` too (and keeps its score) where its cosine is
    under LEAST_SHARE of what texts of its breadth have in that language, less SLACK / sqrt(DIMENSIONS).
    One or two letters are thus never rejected: nothing can be told from them.
    """
    names = sorted(profiles)
    matrix = docs.sparkSession.sparkContext.broadcast(np.stack([profiles[n] for n in names]) if names else None)
    rates = np.array([profiles.rate[n] for n in names]) if reject else None
    kept = docs.drop("lang_pred", "score")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            where = batch.schema.get_field_index("text")
            for at in range(0, batch.num_rows, TEXTS):
                part = batch.slice(at, TEXTS)
                found = [gram_counts(t) for t in part.column(where).to_pylist()]
                vectors, has = _bundles(found)
                if matrix.value is None:
                    best, score = np.full(len(vectors), -1), np.zeros(len(vectors))
                else:
                    cosine = vectors @ matrix.value.T
                    best = np.where(has, cosine.argmax(axis=1), -1)
                    score = np.where(has, np.clip(cosine.max(axis=1), 0, 1), 0).astype(np.float64)
                    if rates is not None:
                        best = np.where(score < LEAST_SHARE * rates[best] * breadths(found) - SLACK / np.sqrt(DIMENSIONS), -1, best)
                pred = pa.array([names[b] if b >= 0 else "und" for b in best], pa.string())
                yield pa.RecordBatch.from_arrays([*part.columns, pred, pa.array(score, pa.float64())], names=[*part.schema.names, "lang_pred", "score"])

    schema = T.StructType([*kept.schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    return map_arrow(kept, run, schema)


def identify_languages(docs: DataFrame, modulus: int = 4, remainder: int = 2) -> DataFrame:
    """Learn from the rows outside the held-out fold, then predict every whole text.

    Returns doc_id, held_out, lang_pred, score per input row. Repeated rows and null
    ids (never held out) keep their rows; an empty table gives no rows.
    """
    rows = docs.select(F.col("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    held_out = in_crc_fold("doc_id", modulus, remainder)
    profiles = train_profiles(rows.where(~held_out))
    named = rows.select("doc_id", held_out.alias("held_out"), "text")
    return predict_language(named, profiles).select("doc_id", "held_out", "lang_pred", "score")
