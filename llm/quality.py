"""Quality rules and a hashed n-gram classifier with calibrated probabilities."""

from __future__ import annotations

import warnings
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import SPACES, as_bytes, pick, slices

MIN_WORDS, WINDOW, MAX_REPEAT = 20, 8, 30
WORD_BITS, CHAR_BITS = 16, 15
DIMS = (1 << WORD_BITS) + (1 << CHAR_BITS)
#: At most so many labelled rows train the model, those with the least hashes of their ids; a third of them calibrate it.
TRAIN_ROWS = 3000
#: Documents of at least this calibrated probability of good quality stay.
THRESHOLD = 0.5
SYMBOLS = "#*$%&|<>"
MIX = np.uint64(0x9E3779B97F4A7C15)


@lru_cache(400_000)
def _word_bucket(word: bytes) -> int:
    import xxhash

    return xxhash.xxh64_intdigest(word, 6) >> (64 - WORD_BITS)


def features(raw: bytes, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Buckets with their weights: words and word pairs, and strings of three characters (code points) of the whole text; each kind sums to one."""
    single = np.fromiter(map(_word_bucket, words), np.uint64, len(words))
    pairs = ((single[:-1] * MIX + single[1:]) * MIX) >> np.uint64(64 - WORD_BITS)
    word = np.concatenate([single, pairs]).astype(np.int64)
    text = raw if raw.isascii() else raw.decode("utf-8", "replace").encode("utf-32-le", "replace")
    chars = np.frombuffer(text, np.uint8 if text is raw else "<u4").astype(np.uint64)
    three = ((chars[:-2] << np.uint64(42) | chars[1:-1] << np.uint64(21) | chars[2:]) * MIX) >> np.uint64(64 - CHAR_BITS) if len(chars) > 2 else np.zeros(0, np.uint64)
    three = three.astype(np.int64) + (1 << WORD_BITS)
    return np.concatenate([word, three]), np.concatenate([np.full(len(word), 1 / max(1, len(word)), np.float32), np.full(len(three), 1 / max(1, len(three)), np.float32)])


def repeated_words(words: list[bytes], window: int = WINDOW) -> int:
    """Words inside windows of so many words that occur twice or more, the first occurrence included."""
    n = len(words) - window + 1
    if n < 2:
        return 0
    number: dict[bytes, int] = {}
    ids = np.fromiter([number.setdefault(w, len(number)) for w in words], np.uint64, len(words)) + np.uint64(1)
    ids = (ids ^ ids >> np.uint64(31)) * np.uint64(0xBF58476D1CE4E5B9)
    ids = (ids ^ ids >> np.uint64(27)) * np.uint64(0x94D049BB133111EB)
    keys = np.zeros(n, np.uint64)
    for i in range(window):
        keys = keys * MIX + ids[i : i + n]
    _, back, counts = np.unique(keys, return_inverse=True, return_counts=True)
    twice = counts[back] > 1
    if not twice.any():
        return 0
    edge = np.zeros(len(words) + 1, np.int64)
    np.add.at(edge, np.flatnonzero(twice), 1)
    np.add.at(edge, np.flatnonzero(twice) + window, -1)
    return int((np.cumsum(edge[:-1]) > 0).sum())


def measures(text: str, words: list[bytes]) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of a whole text."""
    seen, dup = set(), 0
    if "\n" in text:
        for line in text.split("\n"):
            if line in seen:
                dup += 1
            elif line.strip(SPACES):
                seen.add(line)
    return len(words), len(text) - sum(map(text.count, SPACES)), sum(map(text.count, SYMBOLS)), dup, repeated_words(words)


class Model:
    """Logistic regression on hashed features, with a logistic calibration of its score fitted on rows held out of training."""

    def __init__(self, weights: np.ndarray, bias: float, slope: float, shift: float):
        self.weights, self.bias, self.slope, self.shift = weights, bias, slope, shift

    def score(self, raw: bytes, words: list[bytes]) -> float:
        at, x = features(raw, words)
        return float(self.weights[at] @ x) + self.bias

    def probability(self, score: float) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.slope * score + self.shift, -50, 50))))


def fit(rows: list[tuple[np.ndarray, np.ndarray, int]], rounds: int = 300, rate: float = 0.5, decay: float = 1e-5) -> Model:
    """Full-batch Adam on two thirds of the rows; both classes count alike. The rest fit the calibration.

    Labels of one class, or none, teach nothing: the model then warns and keeps what the base rules keep.
    """
    weights = np.zeros(DIMS)
    if len({r[2] for r in rows}) < 2:
        warnings.warn(f"{len(rows)} labels of one class train no classifier: every text that passes the base rules is kept", stacklevel=2)
        return Model(weights.astype(np.float32), 0.0, 1.0, 50.0)
    train, held = [r for i, r in enumerate(rows) if i % 3], [r for i, r in enumerate(rows) if not i % 3]
    if len({r[2] for r in train}) < 2 or len({r[2] for r in held}) < 2:
        train = held = rows

    def table(part):
        at, x = np.concatenate([r[0] for r in part]), np.concatenate([r[1] for r in part])
        return at, x, np.repeat(np.arange(len(part)), [len(r[0]) for r in part]), np.array([r[2] for r in part], float)

    at, x, row, y = table(train)
    share = np.where(y == 1, 0.5 / max(1, y.sum()), 0.5 / max(1, (1 - y).sum()))
    m, v, bias, mb, vb = np.zeros(DIMS), np.zeros(DIMS), 0.0, 0.0, 0.0
    for t in range(1, rounds + 1):
        p = 1 / (1 + np.exp(-np.clip(np.bincount(row, weights[at] * x, len(y)) + bias, -50, 50)))
        err = share * (p - y)
        g, gb = np.bincount(at, err[row] * x, DIMS) + decay * weights, err.sum()
        m, v, mb, vb = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g, 0.9 * mb + 0.1 * gb, 0.999 * vb + 0.001 * gb * gb
        fix = np.sqrt(1 - 0.999**t) / (1 - 0.9**t)
        weights -= rate * fix * m / (np.sqrt(v) + 1e-8)
        bias -= 0.1 * rate * fix * mb / (np.sqrt(vb) + 1e-8)
    at, x, row, y = table(held)
    s = np.bincount(row, weights[at] * x, len(y)) + bias
    slope, shift = 1.0, 0.0
    soft = np.where(y == 1, (y.sum() + 1) / (y.sum() + 2), 1 / ((1 - y).sum() + 2))  # targets that keep the fit finite
    scale = s.std() or 1.0
    z = s / scale
    slope *= scale
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(slope * z + shift, -50, 50)))
        w = p * (1 - p) + 1e-6
        g = np.array([((p - soft) * z).sum(), (p - soft).sum()])
        h = np.array([[(w * z * z).sum(), (w * z).sum()], [(w * z).sum(), w.sum()]]) + 1e-6 * np.eye(2)
        step = np.linalg.solve(h, g)
        slope, shift = slope - np.clip(step[0], -2, 2), shift - np.clip(step[1], -2, 2)
        if np.abs(step).max() < 1e-7:
            break
    return Model(weights.astype(np.float32), bias, float(slope / scale), float(shift))


def train(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS) -> Model:
    """Fit on at most ``rows`` labelled documents; their features, not their texts, reach the driver."""
    chosen = labels.where("doc_id is not null and quality is not null").select("doc_id", F.col("quality").cast("int").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(rows)
    pairs = docs.join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "quality")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            out = []
            for raw in as_bytes(part.column("text")):
                at, x = features(raw, raw.split())
                kept, back = np.unique(at, return_inverse=True)
                out.append((kept.astype("<i4").tobytes(), np.bincount(back, x, len(kept)).astype("<f4").tobytes()))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([o[0] for o in out], pa.binary()), pa.array([o[1] for o in out], pa.binary()), part.column("quality")], ["doc_id", "at", "x", "quality"])

    got = pairs.mapInArrow(run, "doc_id long, at binary, x binary, quality int").toLocalIterator(prefetchPartitions=True)
    got = sorted((r.doc_id, bytes(r.at), bytes(r.x), r.quality) for r in got)
    return fit([(np.frombuffer(a, "<i4"), np.frombuffer(x, "<f4"), q) for _, a, x, q in got])


def judge(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """Measures, score and verdict of every row's whole text; null text has no words and fails the base rules."""
    schema = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, probability double"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            rows = []
            for raw in as_bytes(part.column("text")):
                words = raw.split()
                m = measures(raw.decode("utf-8", "replace"), words)
                failed = m[0] < MIN_WORDS or 100 * m[4] > MAX_REPEAT * m[0]
                p = model.probability(model.score(raw, words))
                rows.append((*m, failed, not failed and p >= threshold, p))
            kinds = [pa.int64()] * 5 + [pa.bool_()] * 2 + [pa.float64()]
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), *[pa.array(c, k) for c, k in zip(zip(*rows), kinds)]], [x.split()[0] for x in schema.split(", ")])

    return pick(docs, doc_id=id_col, text=text_col).mapInArrow(run, schema)


def keep(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that :func:`judge` keeps, with all their columns."""
    schema = docs.schema
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            stay = []
            for raw in as_bytes(part.column(at)):
                words = raw.split()
                n = len(words)
                stay.append(n >= MIN_WORDS and 100 * repeated_words(words) <= MAX_REPEAT * n and model.probability(model.score(raw, words)) >= THRESHOLD)
            yield pa.RecordBatch.from_arrays([c.filter(pa.array(stay, pa.bool_())) for c in part.columns], schema=part.schema)
        _word_bucket.cache_clear()  # the worker goes on to other stages, whose memory this would take

    return docs.mapInArrow(run, schema)


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return judge(docs, train(docs.select("doc_id", "text"), spark.read.parquet(f"{sf_dir}/labels.parquet")))
