"""Quality rules: logistic regression over hashed word and character n-grams, calibrated, with a base rule."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shroudset.llm.textops import BLOCK_BYTES, arrow_schema, batch_texts, documents, mix64, release_memory, slices, word_hashes

#: Buckets of words and pairs of words, and of character n-grams; length of the latter (bytes of UTF-8).
WORD_BITS, CHAR_BITS, CHAR_N = 15, 15, 4

#: The classifier is fitted on at most so many labelled documents, those whose hashed ids are least.
FIT_ROWS = 3000

#: Share of these rows held back to calibrate probabilities.
CALIBRATION = 0.2

#: Least calibrated probability of good quality that is kept.
THRESHOLD = 0.5

#: Base rule: fewest words; most percent of words in repeated 8-word windows.
MIN_WORDS, WINDOW, MAX_REPEAT_PERCENT = 20, 8, 30

SYMBOLS = b"#*$%&|<>"
SIZE = (1 << WORD_BITS) + (1 << CHAR_BITS)


def repeated_words(hashes: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """For each text: words that lie in a WINDOW-word window found twice or more in it."""
    n, out = len(hashes), np.zeros(len(bounds) - 1, dtype=np.int64)
    if n < WINDOW:
        return out
    owner = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    key = mix64(owner.astype(np.uint64)[: n - WINDOW + 1])
    for k in range(WINDOW):
        key = key * np.uint64(0x9E3779B97F4A7C15) + hashes[k : n - WINDOW + 1 + k]
    key = mix64(key)
    inside = owner[: n - WINDOW + 1] == owner[WINDOW - 1 :]
    at = np.flatnonzero(inside)
    order = np.argsort(key[at])
    ordered = key[at][order]
    twin = np.zeros(len(at), dtype=bool)
    same = ordered[1:] == ordered[:-1]
    twin[1:] |= same
    twin[:-1] |= same
    starts = at[order[twin]]
    edge = np.zeros(n + 1, dtype=np.int32)
    np.add.at(edge, starts, 1)
    np.add.at(edge, starts + WINDOW, -1)
    covered = np.cumsum(edge[:-1]) > 0
    return np.bincount(owner[covered], minlength=len(out))


def word_buckets(hashes: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(text, bucket) of every word, then of every pair of neighbouring words of a text."""
    owner = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    pairs = mix64(hashes[:-1] * np.uint64(0x9E3779B97F4A7C15) + hashes[1:])
    inside = owner[1:] == owner[:-1]
    every = np.concatenate([hashes, pairs[inside]])
    return np.concatenate([owner, owner[1:][inside]]), (every >> np.uint64(64 - WORD_BITS)).astype(np.int64)


def gram_buckets(texts: list[bytes]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(text, bucket) of every character n-gram of all texts in lower case, in blocks; none crosses texts."""
    data = np.frombuffer(b"".join(t.lower() for t in texts), dtype=np.uint8)
    ends = np.cumsum([len(t) for t in texts])
    for x in range(0, max(0, len(data) - CHAR_N + 1), BLOCK_BYTES):
        block = data[x : x + BLOCK_BYTES + CHAR_N - 1].astype(np.uint32)
        m = len(block) - CHAR_N + 1
        h = np.zeros(m, dtype=np.uint32)
        for k in range(CHAR_N):
            h = h * np.uint32(0x01000193) ^ block[k : k + m] * np.uint32(0x9E3779B1)
        owner = np.searchsorted(ends, np.arange(x, x + m), side="right")
        inside = np.arange(x + CHAR_N, x + m + CHAR_N) <= ends[owner]
        yield owner[inside], (h >> np.uint32(32 - CHAR_BITS)).astype(np.int64)[inside] + (1 << WORD_BITS)


def logits(texts: list[bytes], hashes: np.ndarray, bounds: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """weights @ features + bias; a feature is a bucket's share within its kind. A text without words has only
    what its n-grams give, one without either only the bias."""
    n = len(texts)
    out = np.full(n, weights[-1], dtype=np.float64)
    for parts in ([word_buckets(hashes, bounds)], gram_buckets(texts)):
        sums, counts = np.zeros(n), np.zeros(n)
        for owner, bucket in parts:
            sums += np.bincount(owner, weights[bucket], minlength=n)
            counts += np.bincount(owner, minlength=n)
        out += SCALE * sums / np.maximum(counts, 1)
    return out


def sparse_features(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(buckets, values) of one text."""
    hashes, bounds = word_hashes([text])
    kinds = [word_buckets(hashes, bounds)[1], np.concatenate([np.zeros(0, dtype=np.int64), *(b for _, b in gram_buckets([text]))])]
    both = [(np.unique(kind, return_counts=True), max(len(kind), 1)) for kind in kinds]
    return np.concatenate([u for (u, _), _ in both]).astype(np.int32), np.concatenate([SCALE * c / n for (_, c), n in both]).astype(np.float32)


#: Frequencies are scaled so that one regularisation suits both kinds.
SCALE = 30.0


def calibrate(z: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and shift of logits z, by damped Newton steps on the logistic loss of smoothed targets."""
    target = np.where(y > 0, (y.sum() + 1) / (y.sum() + 2), 1 / ((1 - y).sum() + 2))
    ridge = np.asarray([1e-3, 1e-6]) * len(z)

    def loss(v: np.ndarray) -> float:
        m = v[0] * z + v[1]
        return float((np.logaddexp(0, m) - target * m).sum() + (ridge * (v - [1, 0]) ** 2).sum() / 2)

    v = np.asarray([1.0, 0.0])
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(v[0] * z + v[1], -30, 30)))
        slope = np.asarray([((p - target) * z).sum(), (p - target).sum()]) + ridge * (v - [1, 0])
        w = p * (1 - p)
        step = np.linalg.solve(np.asarray([[(w * z * z).sum(), (w * z).sum()], [(w * z).sum(), w.sum()]]) + np.diag(ridge + 1e-9), slope)
        size = 1.0
        while size > 1e-8 and loss(v - size * step) > loss(v):
            size /= 2
        v = v - size * step
        if abs(size * step).max() < 1e-7:
            break
    return float(v[0]), float(v[1])


def train(rows: list[tuple[np.ndarray, np.ndarray]], labels: np.ndarray, rounds: int = 120, ridge: float = 1e-4) -> np.ndarray:
    """Weights and bias by full-batch adaptive gradient steps, then two calibration numbers (slope, shift).

    Calibration fits slope and shift of the logit on rows that training did not see. One class only, or
    no rows: all weights 0 and a shift that keeps every document.
    """
    neutral = np.zeros(SIZE + 1), np.asarray([1.0, 2.0])
    if not len(rows) or labels.min() == labels.max():
        return np.concatenate(neutral)
    held = np.arange(len(rows)) % round(1 / CALIBRATION) == 0
    if labels[held].min() == labels[held].max() or labels[~held].min() == labels[~held].max():
        held[:] = False
    weights = np.zeros(SIZE + 1)

    def flat(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        chosen = [rows[k] for k in np.flatnonzero(mask)]
        return np.concatenate([c[0] for c in chosen]), np.concatenate([c[1] for c in chosen]), np.repeat(np.arange(len(chosen)), [len(c[0]) for c in chosen])

    index, value, row = flat(~held)
    y = labels[~held]
    balance = np.where(y > 0, 0.5 / max(y.mean(), 1e-9), 0.5 / max(1 - y.mean(), 1e-9)) / len(y)
    momentum, square = np.zeros_like(weights), np.zeros_like(weights)
    for t in range(1, rounds + 1):
        z = np.bincount(row, weights[index] * value, minlength=len(y)) + weights[-1]
        error = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - y) * balance
        slope = np.append(np.bincount(index, error[row] * value, minlength=SIZE), error.sum()) + ridge * weights
        momentum, square = 0.9 * momentum + 0.1 * slope, 0.99 * square + 0.01 * slope * slope
        weights -= 0.05 * (momentum / (1 - 0.9**t)) / (np.sqrt(square / (1 - 0.99**t)) + 1e-6)
    if not held.any():
        return np.concatenate([weights, [1.0, 0.0]])
    index, value, row = flat(held)
    z, y = np.bincount(row, weights[index] * value, minlength=int(held.sum())) + weights[-1], labels[held]
    a, b = calibrate(z, y)
    return np.concatenate([weights, [a, b] if a > 0 else [1.0, 0.0]])


def fit(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS) -> np.ndarray:
    """Fits on a bounded sample: the `rows` labelled documents of least hashed id. Labels of an id are averaged.

    Rows of null text, id or label are passed over; an id that occurs twice counts twice.
    """
    marks = labels.filter("doc_id IS NOT NULL AND quality IS NOT NULL").groupBy("doc_id").agg((F.avg("quality") >= 0.5).cast("double").alias("y"))
    chosen = marks.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)  # bounded, so it may be broadcast
    ddl = "doc_id long, y double, buckets array<int>, weights array<float>"
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            index, value = zip(*(sparse_features(t) for t in batch_texts(b.column(1))), strict=True)
            lists = [pa.array(x, f.type) for x, f in zip((index, value), list(schema)[2:], strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), *lists], schema=schema)

    some = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).filter("text IS NOT NULL").join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "y")
    got = some.mapInArrow(work, ddl).toArrow().sort_by("doc_id")
    sparse = [(np.asarray(i, dtype=np.int64), np.asarray(v)) for i, v in zip(got.column("buckets").to_numpy(zero_copy_only=False), got.column("weights").to_numpy(zero_copy_only=False), strict=True)] if got.num_rows else []
    model = train(sparse, got.column("y").to_numpy() if got.num_rows else np.zeros(0))
    del got, sparse
    release_memory()
    return model


STATS = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, quality double, kept boolean"


def measure(texts: list[str | None], model: np.ndarray, threshold: float = THRESHOLD) -> list[np.ndarray | list]:
    """Columns of STATS for a batch of whole texts. Null: no words, so the base rule fails it."""
    plain = [t or "" for t in texts]
    data = [t.encode("utf-8", "surrogatepass") for t in plain]
    hashes, bounds = word_hashes(data)
    n_words = np.diff(bounds)
    chars = np.asarray([len(t) - sum(map(d.count, (b" ", b"\t", b"\n", b"\x0b", b"\x0c", b"\r"))) for t, d in zip(plain, data, strict=True)], dtype=np.int64)
    symbols = np.asarray([len(d) - len(d.translate(None, SYMBOLS)) for d in data], dtype=np.int64)
    lines = [[x for x in d.split(b"\n") if x.strip(b" \t\x0b\x0c\r")] for d in data]
    copies = np.asarray([len(x) - len(set(x)) for x in lines], dtype=np.int64)
    repeats = repeated_words(hashes, bounds)
    failed = (n_words < MIN_WORDS) | (100 * repeats > MAX_REPEAT_PERCENT * n_words)
    z = model[-2] * logits(data, hashes, bounds, model[: SIZE + 1]) + model[-1]
    p = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    return [n_words, chars, symbols, copies, repeats, failed, p, ~failed & (p >= threshold)]


def quality(docs: DataFrame, model: np.ndarray, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id and STATS of every row. Narrow; the model is an array of fixed size.

    Null text: no words, so the base rule fails it, as it does an empty one. Repeated and null ids: each row
    for itself. Other columns are not read; an empty table gives no rows.
    """
    ddl = f"doc_id long, {STATS}"
    schema, shared = arrow_schema(ddl), docs.sparkSession.sparkContext.broadcast(model)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            columns = measure(b.column(1).to_pylist(), shared.value, threshold)
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, f.type) for c, f in zip(columns, list(schema)[1:], strict=True))], schema=schema)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(work, ddl)


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """Rows, with all their columns, that the rules keep; null and empty texts go, equal texts share their fate."""
    shared = docs.sparkSession.sparkContext.broadcast(fit(docs, labels))
    at = docs.columns.index("text")
    arrow = arrow_schema(", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, text_at=at):
            kept = b.filter(pa.array(measure(b.column(at).to_pylist(), shared.value, threshold)[-1], pa.bool_()))
            yield pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip(kept.columns, arrow, strict=True)], schema=arrow)

    return docs.mapInArrow(work, docs.schema)


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id and STATS of all documents, by a model fitted on their labels."""
    docs = documents(spark, sf_dir)
    return quality(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
