"""Document quality by Bradley-Terry pairwise ranking.

A preference pair says that a document of label 1 beats one of label 0. The chance
of that is the logistic function of the difference of their scores, a score being a
weighted sum of text features; the weights minimise the logistic loss over the pairs.
The threshold is the score quantile that leaves the share of label 1 above it, and the
score is moved and squashed so that this quantile falls on the decision value.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import in_crc_fold, map_arrow, stored

#: Preference pairs drawn at least, and partners of the other label that each labelled document meets at least.
PAIRS, PARTNERS = 60_000, 8
#: Labelled documents of a cell, within which pairs are drawn; more, up to MOST_CELL, where a label is rare.
CELL, MOST_CELL = 2_000, 20_000
#: Labels up to this many are broadcast to the texts (some 64 bytes each).
BROADCAST_LABELS = 1_000_000
#: Bins that raw scores are counted in at a time.
BINS = 4_096
#: Code points of a text handled at a time.
PIECE = 1 << 20
RIDGE = 1e-3
#: Buckets of hashed pairs of neighbouring characters, whose shares of a text are features beside its surface counts.
PAIR_BUCKETS = 128

FEATURES = (
    "log_words", "letters", "upper", "digits", "spaces", "stops", "marks", "symbols", "bars", "word_length",
    "distinct_words", "words_with_symbol", "same_word_again", "line_repeats", "few_words", "top_word",
    *(f"pairs_{k}" for k in range(PAIR_BUCKETS)),
)
_CLASS: list[np.ndarray] = []


def _classes() -> np.ndarray:
    """Code point to 0 other letter, 1 upper case, 2 digit, 3 white space, 4 full stop or comma, 5 bang or query, 6 bar, 7 other sign."""
    if not _CLASS:
        table = np.full(0x110000, 7, dtype=np.uint8)
        for i in range(0x110000):
            c = chr(i)
            if c.isalpha():
                table[i] = 1 if c.isupper() else 0
            elif c.isdigit():
                table[i] = 2
            elif c.isspace():
                table[i] = 3
        table[[ord(c) for c in ".,;:'\"-"]] = 4
        table[[ord(c) for c in "!?"]] = 5
        table[ord("|")] = 6
        _CLASS.append(table)
    return _CLASS[0]


def features(text: str | None) -> np.ndarray:
    """The feature vector of a whole text; a null or empty text has all zeros but ``few_words``."""
    text = text or ""
    n, pairs = np.zeros(8, dtype=np.int64), np.zeros(PAIR_BUCKETS, dtype=np.int64)
    for at in range(0, len(text), PIECE):
        codes = np.frombuffer(text[max(0, at - 1) : at + PIECE].encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        pairs += np.bincount((codes[:-1] * np.uint32(0x9E3779B1) + codes[1:] * np.uint32(0x85EBCA6B)) >> np.uint32(25), minlength=PAIR_BUCKETS)
        n += np.bincount(_classes()[codes[min(at, 1) :]], minlength=8)
    words = text.split()
    total, chars = max(1, len(words)), max(1, len(text))
    distinct = set(words)
    lines = [x for x in text.split("\n") if x]
    signed = int(n[5] + n[6] + n[7])
    again = sum(a == b for a, b in zip(words, words[1:]))
    letters = max(1, int(n[0] + n[1]))
    return np.array([
        np.log1p(len(words)), (n[0] + n[1]) / chars, n[1] / letters, n[2] / chars, n[3] / chars, n[4] / total, min(3.0, n[5] / total),
        min(3.0, n[7] / total), min(3.0, n[6] / total), min(20.0, letters / total), len(distinct) / total, min(1.0, signed / total),
        again / total, 1 - len(set(lines)) / max(1, len(lines)), float(len(words) < 5), len(words) / (total + len(distinct) * 9.0),
        *(pairs / max(1, len(text) - 1)),
    ])


class PairwiseRanker:
    """Weights of standardised features, the quantile threshold, and the map to scores."""

    def __init__(self, mean, scale, weights, threshold, slope, decision):
        self.mean, self.scale, self.weights = mean, scale, weights
        self.threshold, self.slope, self.decision = threshold, slope, decision

    def raw(self, x: np.ndarray) -> np.ndarray:
        return np.clip((x - self.mean) / self.scale, -8, 8) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        z = self.slope * (self.raw(x) - self.threshold) + np.log(self.decision / (1 - self.decision))
        return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def fit_pairs(x: np.ndarray, y: np.ndarray, decision: float = 0.3, seed: int = 7) -> PairwiseRanker:
    """Newton steps on the logistic loss of feature differences of (label 1, label 0) pairs.

    Ties of scores stay ties: equal feature vectors get equal scores. Without both labels there is no pair: every score is then the decision value
    (label 1 or none) or just below it (only label 0).
    """
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    k = x.shape[1] if x.ndim == 2 and x.size else len(FEATURES)
    if not len(good) or not len(bad):
        lift = -1e-6 if len(bad) else 0.0
        return PairwiseRanker(np.zeros(k), np.ones(k), np.zeros(k), -lift, 1.0, decision)
    mean, scale = x.mean(axis=0), x.std(axis=0)
    scale[scale < 1e-9] = 1.0
    z = np.clip((x - mean) / scale, -8, 8)
    rng = np.random.default_rng(seed)
    d = z[good[rng.integers(0, len(good), PAIRS)]] - z[bad[rng.integers(0, len(bad), PAIRS)]]
    w = np.zeros(k)
    for _ in range(25):
        p = 1 / (1 + np.exp(np.clip(d @ w, -30, 30)))
        slope = -(d.T @ p) / len(d) + RIDGE * w
        curve = (d * (p * (1 - p))[:, None]).T @ d / len(d) + RIDGE * np.eye(k)
        step = np.linalg.solve(curve, slope)
        w -= step * min(1.0, 5.0 / max(1e-9, np.linalg.norm(step)))
        if np.abs(step).max() < 1e-7:
            break
    return PairwiseRanker(mean, scale, w, 0.0, 1.0, decision)


def _cell_pairs(y: np.ndarray, cell: int, least: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of the (label 1, label 0) pairs of a cell: each document meets PARTNERS others or more, ``least`` pairs at least."""
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    if not len(good) or not len(bad):
        return good[:0], bad[:0]
    rng, count = np.random.default_rng([7, cell]), max(least, PARTNERS * max(len(good), len(bad)))
    dealt = lambda side: rng.permuted(np.tile(side, (-(-count // len(side)), 1)), axis=1).ravel()[:count]
    return dealt(good), dealt(bad)


def _cells(docs: DataFrame, labels: DataFrame, share: dict[int, int]) -> tuple[DataFrame, int]:
    """All labelled documents in cells dealt by a hash of the id, a row each (cell, x, y), and the number of cells.

    Texts stay where they lie: up to BROADCAST_LABELS labels go to them, beyond it the features of all texts meet the labels.
    """
    n, rare = sum(share.values()), min(share.values())
    count = max(1, n // MOST_CELL, min(n // CELL, rare // (CELL // 20)))
    few = n <= BROADCAST_LABELS
    texts = docs.join(F.broadcast(labels.select("doc_id").distinct()), "doc_id", "left_semi") if few else docs

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = [features(t.as_py()).tobytes() for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(x, pa.binary())], names=["doc_id", "x"])

    texts = texts.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    each = map_arrow(texts, extract, T.StructType([texts.schema["doc_id"], T.StructField("x", T.BinaryType())]))
    each = each.join(F.broadcast(labels) if few else labels, "doc_id")
    each = each.select(F.pmod(F.xxhash64("doc_id"), F.lit(count)).cast("int").alias("cell"), "doc_id", "quality", "x")
    dealt = each.repartition("cell").sortWithinPartitions("cell", "doc_id", "quality", "x").select("cell", "quality", "x")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, x, y = None, [], []
        row = lambda: pa.RecordBatch.from_arrays([pa.array([last], pa.int32()), pa.array([b"".join(x)]), pa.array([bytes(y)])], names=["cell", "x", "y"])
        for batch in batches:
            for cell, label, own in zip(*(batch.column(k).to_pylist() for k in range(3))):
                if cell != last:
                    if x:
                        yield row()
                    last, x, y = cell, [], []
                x.append(own)
                y.append(label)
        if x:
            yield row()

    return stored(map_arrow(dealt, pack, "cell int, x binary, y binary"), "quality-cells"), count


def _sums(cells: DataFrame, function) -> list[np.ndarray]:
    """The sums over all cells of the arrays that ``function`` (cell, x, y) returns, added up by tasks first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = None
        for batch in batches:
            for cell, x, y in zip(*(batch.column(k) for k in range(3))):
                x, y = np.frombuffer(x.as_py(), dtype=float).reshape(-1, len(FEATURES)), np.frombuffer(y.as_py(), dtype=np.uint8)
                found = function(cell.as_py(), x, y)
                total = found if total is None else [a + b for a, b in zip(total, found)]
        for k, a in enumerate(total or []):
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([a.astype(float).tobytes()])], names=["k", "a"])

    out: dict[int, np.ndarray] = {}
    for r in sorted(map_arrow(cells, run, "k int, a binary").collect()):
        out[r["k"]] = out.get(r["k"], 0.0) + np.frombuffer(r["a"], dtype=float)
    return [out[k] for k in sorted(out)]


def _score_at(ranker: PairwiseRanker, cells: DataFrame, rank: int) -> float:
    """The raw score of a rank (from 0) among all cells' documents, by counts in ever finer bins."""
    high = 8 * float(np.abs(ranker.weights).sum()) + 1  # features are clipped at 8
    low = -high
    while True:
        edges = np.linspace(low, high, BINS + 1)
        counts = _sums(cells, lambda c, x, y: [np.bincount(np.searchsorted(edges, ranker.raw(x), side="right"), minlength=BINS + 2)])[0]  # noqa: B023
        at = int(np.searchsorted(np.cumsum(counts), rank, side="right"))
        if high - low < 1e-9 or not 0 < at <= BINS:
            return (low + high) / 2
        low, high = float(edges[at - 1]), float(edges[at])


def train_ranker(docs: DataFrame, labels: DataFrame, decision: float = 0.3) -> PairwiseRanker:
    """Fit on all texts of ``docs`` (doc_id, text) that ``labels`` (doc_id, quality) names.

    Documents are dealt into cells; those of a cell are paired, each with PARTNERS others of the other label or more. Each Newton step is a pass
    over the cells, of which the driver gets sums only. The quantile is that of all labelled documents.
    """
    labels = labels.where("quality in (0, 1) and doc_id is not null").select("doc_id", F.col("quality").cast("int").alias("quality"))
    share = {0: 0, 1: 0} | {r["quality"]: r["rows"] for r in labels.groupBy("quality").agg(F.count("*").alias("rows")).collect()}
    if not sum(share.values()):
        return fit_pairs(np.zeros((0, len(FEATURES))), np.zeros(0), decision)
    cells, count = _cells(docs, labels, share)
    first = _sums(cells, lambda c, x, y: [np.array([(y == 0).sum(), (y == 1).sum()]), x.sum(axis=0)])
    if not first or not first[0].all():
        seen = [k for k in (0, 1) if first and first[0][k]]
        return fit_pairs(np.zeros((len(seen), len(FEATURES))), np.array(seen), decision)
    n = first[0].sum()
    mean = first[1] / n
    scale = np.sqrt(_sums(cells, lambda c, x, y: [((x - mean) ** 2).sum(axis=0)])[0] / n)
    scale[scale < 1e-9] = 1.0
    k, w, least = len(FEATURES), np.zeros(len(FEATURES)), -(-PAIRS // count)

    def step_sums(cell: int, x: np.ndarray, y: np.ndarray) -> list[np.ndarray]:
        z = np.clip((x - mean) / scale, -8, 8)
        good, bad = _cell_pairs(y, cell, least)
        slope, curve = np.zeros(k), np.zeros((k, k))
        for at in range(0, len(good), 8_192):
            d = z[good[at : at + 8_192]] - z[bad[at : at + 8_192]]
            p = 1 / (1 + np.exp(np.clip(d @ w, -30, 30)))
            slope -= d.T @ p
            curve += (d * (p * (1 - p))[:, None]).T @ d
        return [np.array([len(good)]), slope, curve.ravel()]

    for _ in range(25):
        pairs, slope, curve = _sums(cells, step_sums)
        pairs = max(1.0, float(pairs[0]))
        step = np.linalg.solve(curve.reshape(k, k) / pairs + RIDGE * np.eye(k), slope / pairs + RIDGE * w)
        w = w - step * min(1.0, 5.0 / max(1e-9, np.linalg.norm(step)))
        if np.abs(step).max() < 1e-5:
            break
    ranker = PairwiseRanker(mean, scale, w, 0.0, 1.0, decision)
    # the score between the label 0 share of the documents and the rest
    place = int(first[0][0])
    ranker.threshold = (_score_at(ranker, cells, place - 1) + _score_at(ranker, cells, place)) / 2
    ranker.slope = 4.0 / max(1e-6, _score_at(ranker, cells, int(n * 0.9)) - _score_at(ranker, cells, int(n * 0.1)))
    return ranker


def score_quality(docs: DataFrame, ranker: PairwiseRanker) -> DataFrame:
    """Adds score and predicted to ``docs``; all input columns stay, namesakes of the two are replaced."""
    model = docs.sparkSession.sparkContext.broadcast(ranker)
    kept = docs.drop("score", "predicted")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            where = batch.schema.get_field_index("text")
            x = [features(t.as_py()) for t in batch.column(where)]
            s = model.value.score(np.array(x)) if x else np.zeros(0)
            rest = [c for k, c in enumerate(batch.columns) if k != where]
            names = [c for c in batch.schema.names if c != "text"]
            yield pa.RecordBatch.from_arrays([*rest, pa.array(s, pa.float64()), pa.array((s >= model.value.decision).astype(np.int32))], names=[*names, "score", "predicted"])

    schema = T.StructType([*kept.drop("text").schema.fields, T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())])
    return map_arrow(kept, run, schema)


def rank_quality(docs: DataFrame, labels: DataFrame, modulus: int = 5, remainder: int = 0) -> DataFrame:
    """Learn from labelled rows outside the held-out fold, then score every whole text.

    Returns doc_id, held_out, score, predicted per input row. Texts may be null or
    empty (both are scored as empty). A document with several labels trains with each; null
    labels train nothing. Repeated rows keep their rows; an empty table gives no rows.
    """
    rows = docs.select(F.col("doc_id"), F.col("text").cast("string").alias("text"))
    held_out = in_crc_fold("doc_id", modulus, remainder)
    known = labels.select(F.col("doc_id"), F.col("quality").cast("int").alias("quality")).where("quality is not null").where(~held_out)
    ranker = train_ranker(rows, known)
    return score_quality(rows.select("doc_id", held_out.alias("held_out"), "text"), ranker)
