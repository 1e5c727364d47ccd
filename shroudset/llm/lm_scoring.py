"""Language-model scoring: a log-bilinear model trained by noise-contrastive estimation in numpy.

The model predicts a word from the two tokens before it. A target has a row of parameters: every word that
occurs often enough has its own, so their number grows with the vocabulary up to a bound; all other words
share rows by the hash of their ending, and such a word's probability is that of its row times its smoothed
share of the row. The vector of a target is that of its ending plus its own. Context vectors belong to
frequent words and to endings. With two context positions the exponent is a sum of one term for each, so
the normaliser of every context pair comes out of one product of two exponentiated matrices: scores are
exactly normalised without a sum over the vocabulary for each token.

Training follows the rows, not the layout of files: a row's shard is a hash of its id and text, a shard
learns its rows in the order of that hash, and replicas are averaged in exact integer sums.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from shroudset.llm.langid import remainder
from shroudset.llm.textops import arrow_schema, batch_texts, discard, documents, materialise, release_memory, slices

#: Additive smoothing of counts.
ADD = 0.1

#: Most rows of words of their own, least count of such a word, rows shared by endings (16 bits number all rows).
OWN_MOST, OWN_COUNT, ENDINGS = 65_024, 4, 512

#: Frequent words with context vectors of their own; all others have that of their ending.
OWN_CONTEXTS = 512

#: Dimensions, noise words for each block of contexts, contexts of a block, mini-batch, rate.
DIMENSIONS, NOISE, CONTEXTS, BATCH, RATE = 16, 48, 256, 4096, 0.15

#: A replica starts with small mini-batches, for so many tokens; it learns from blocks of so many.
FIRST_BATCH, FAST_TOKENS, BLOCK_TOKENS = 512, 1 << 20, 1 << 18

#: Frequent words whose counts every task holds; the counts of all others are joined. A fixed bound.
FREQUENT = 1 << 18

#: The end of a document, as a token: no word is empty.
END = b""

#: Tokens of a shard, shards at most (beyond it they grow), rounds: replicas are averaged after each.
SHARD_TOKENS, SHARDS, ROUNDS = 8_000_000, 1 << 16, 2

#: Fixed-point scale of averaged parameters: sums of integers do not depend on their order.
POINT = 1 << 20


def tokens(text: bytes) -> list[bytes]:
    """Words of the text with A-Z in lower case; bytes.split() separates at the six ASCII white-space bytes."""
    return text.lower().split()


def ending(word: bytes) -> int:
    return zlib.crc32(word[-4:]) % ENDINGS


def count_words(df: DataFrame) -> DataFrame:
    """(word binary, c): counts of all words, and of END once for each row. Pre-aggregated in the tasks."""
    ddl = "word binary, n long"
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter[bytes] = Counter()

        def rows() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays([pa.array(list(counts.keys()), schema[0].type), pa.array(list(counts.values()), pa.int64())], schema=schema)
            counts.clear()
            return out

        for b in slices(batches, text_at=0):
            for text in batch_texts(b.column(0)):
                counts.update(tokens(text))
            counts[END] += b.num_rows
            if len(counts) > 400_000:
                yield rows()
        if counts:
            yield rows()

    return df.select("text").mapInArrow(work, ddl).groupBy("word").agg(F.sum("n").alias("c"))


@dataclass
class Vocabulary:
    """Counts of frequent words and sums of rows; everything here has a fixed bound."""

    place: dict[bytes, int]
    own: int  # so many frequent words have rows of their own, the first ones
    classes: np.ndarray  # row of each frequent word
    counts: np.ndarray
    ends: np.ndarray  # ending of each row
    contexts: np.ndarray  # context row of each row
    class_mass: np.ndarray  # sum of (c + ADD) over a row, with one unseen word for each ending
    n: int
    v: int

    def row(self, word: bytes) -> int:
        at = self.place.get(word)
        return self.own + ending(word) if at is None else int(self.classes[at])


def frequent_words(counts: DataFrame) -> pa.Table:
    """Words whose count reaches the least number that at most FREQUENT words reach, most frequent first.

    The bar comes from the numbers of words of each count, so no task ever sorts the words.
    """
    by_count = counts.groupBy("c").agg(F.count("*").alias("v"))
    reached = by_count.withColumn("at_least", F.sum("v").over(W.orderBy(F.desc("c")).rowsBetween(W.unboundedPreceding, 0)))
    bar = reached.filter(F.col("at_least") <= FREQUENT).agg(F.min("c")).first()[0]
    return counts.select("word", "c").filter(F.col("c") >= (bar if bar is not None else 1 << 62)).toArrow().sort_by([("c", "descending"), ("word", "ascending")])


def vocabulary(counts: DataFrame) -> Vocabulary:
    top = frequent_words(counts)
    words, c = top.column(0).to_pylist(), top.column(1).to_numpy().astype(np.int64)
    own = min(int((c >= OWN_COUNT).sum()), OWN_MOST)
    end_of = np.fromiter(map(ending, words), dtype=np.int64, count=len(words))
    classes = np.where(np.arange(len(words)) < own, np.arange(len(words)), own + end_of)
    ends = np.concatenate([end_of[:own], np.arange(ENDINGS)])
    contexts = np.where(np.arange(own + ENDINGS) < min(own, OWN_CONTEXTS), np.arange(own + ENDINGS), OWN_CONTEXTS + ends)
    tail = F.substring(F.col("word"), -4, 4)
    by_end = counts.withColumn("e", F.crc32(F.when(F.length("word") < 4, F.col("word")).otherwise(tail)) % ENDINGS)
    sums = by_end.groupBy("e").agg(F.sum("c").alias("c"), F.count("*").alias("v")).toArrow()
    shared_c, shared_v = np.zeros(ENDINGS, dtype=np.int64), np.zeros(ENDINGS, dtype=np.int64)
    if sums.num_rows:
        shared_c[sums.column("e").to_numpy()], shared_v[sums.column("e").to_numpy()] = sums.column("c").to_numpy(), sums.column("v").to_numpy()
    n, v = int(shared_c.sum()), int(shared_v.sum())
    np.subtract.at(shared_c, end_of[:own], c[:own])
    np.subtract.at(shared_v, end_of[:own], 1)
    mass = np.concatenate([c[:own] + ADD, shared_c + ADD * (shared_v + 1)])
    return Vocabulary({w: k for k, w in enumerate(words)}, own, classes, c, ends, contexts, mass, n, v)


def class_stream(texts: list[bytes], vocab: Vocabulary) -> tuple[list[bytes], np.ndarray, np.ndarray, np.ndarray]:
    """All tokens (END after each text), tokens of each text, place among frequent words or -1, row."""
    flat: list[bytes] = []
    edges = [0]
    for text in texts:
        flat += tokens(text)
        flat.append(END)
        edges.append(len(flat))
    where = np.fromiter(map(vocab.place.get, flat, repeat(-1)), dtype=np.int64, count=len(flat))
    classes = np.empty(len(where), dtype=np.int64)
    known = where >= 0
    classes[known] = vocab.classes[where[known]]
    classes[~known] = [vocab.own + ending(flat[k]) for k in np.flatnonzero(~known).tolist()]
    return flat, np.diff(edges), where, classes


def contexts(classes: np.ndarray, sizes: np.ndarray, start: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows one and two tokens before each token; `start` before a text begins."""
    first, second = np.concatenate([[start], classes[:-1]]), np.concatenate([[start, start], classes[:-2]])[: len(classes)]
    begin = np.cumsum(sizes) - sizes
    first[begin] = second[begin] = start
    more = begin[sizes > 1] + 1
    second[more] = start
    return first, second


@dataclass
class Parameters:
    near: np.ndarray  # context matrix of the token before
    far: np.ndarray  # of the one before that
    own: np.ndarray  # a target's own vector
    ending: np.ndarray  # vector of an ending
    bias: np.ndarray

    @staticmethod
    def start(vocab: Vocabulary) -> Parameters:
        share = (vocab.class_mass + 1e-3) / (vocab.class_mass + 1e-3).sum()
        none = lambda rows: np.zeros((rows, DIMENSIONS), np.float32)
        shared = np.random.default_rng(5).normal(0, 0.3, (ENDINGS, DIMENSIONS)).astype(np.float32)
        return Parameters(none(OWN_CONTEXTS + ENDINGS), none(OWN_CONTEXTS + ENDINGS), none(len(share)), shared, np.log(share).astype(np.float32))

    def matrices(self) -> list[np.ndarray]:
        """All parameters as matrices; the bias has one column."""
        return [self.near, self.far, self.own, self.ending, self.bias[:, None]]

    def copy(self) -> Parameters:
        return Parameters(*(a.copy() for a in (self.near, self.far, self.own, self.ending, self.bias)))


class Trainer:
    """Stochastic noise-contrastive steps with a per-row adaptive rate; a noise sample serves a block of contexts."""

    def __init__(self, begin: Parameters, squares: list[np.ndarray], vocab: Vocabulary, seed: int, seen: int = 0) -> None:
        self.p = begin.copy()
        self.matrices = self.p.matrices()
        self.ends = vocab.ends
        noise = vocab.class_mass / vocab.class_mass.sum()
        self.log_noise = np.log(NOISE * noise).astype(np.float32)
        self.cumulative = np.cumsum(noise)
        self.rng = np.random.default_rng(seed)
        self.squares = [a.copy() for a in squares]
        self.touched = [np.zeros(len(a), np.int64) for a in squares]
        self.seen = seen

    def _add(self, which: int, rows: np.ndarray, slopes: np.ndarray, bias: bool = False) -> None:
        """Adds up slopes of equal rows, then one step for each of these rows; the last column is the bias's."""
        order = np.argsort(rows.astype(np.uint16), kind="stable")
        ordered = rows[order]
        begin = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]]))
        times = np.diff(np.append(begin, len(ordered)))
        own, total = ordered[begin], np.add.reduceat(slopes[order], begin, axis=0)
        total /= np.sqrt(times)[:, None].astype(np.float32)
        for part, gain in ((which, total[:, :DIMENSIONS]), (4, total[:, DIMENSIONS:]))[: 2 if bias else 1]:
            self.touched[part][own] += times
            self.squares[part][own] += (gain * gain).mean(axis=1)
            self.matrices[part][own] += RATE * gain / np.sqrt(self.squares[part][own])[:, None]

    def learn(self, word: np.ndarray, near: np.ndarray, far: np.ndarray) -> None:
        """All tokens of a block in random order; mini-batches grow after the first FAST_TOKENS."""
        order = self.rng.permutation(len(word))
        at = 0
        while at < len(order):
            some = order[at : at + (FIRST_BATCH if self.seen < FAST_TOKENS else BATCH)]
            at += len(some)
            self.seen += len(some)
            whole = len(some) - len(some) % CONTEXTS
            for part in (some[:whole], some[whole:]):
                if len(part):
                    self.step(word[part], near[part], far[part])

    def step(self, word: np.ndarray, near: np.ndarray, far: np.ndarray) -> None:
        """A mini-batch of whole blocks of contexts, or of less than one."""
        p = self.p
        blocks = max(1, len(word) // CONTEXTS)
        noise = np.minimum(np.searchsorted(self.cumulative, self.rng.random(NOISE * blocks)), len(self.cumulative) - 1)
        context = p.near[near] + p.far[far]
        rows = np.concatenate([word, noise])
        target = p.own[rows] + p.ending[self.ends[rows]]
        true, false = target[: len(word)], target[len(word) :].reshape(blocks, NOISE, DIMENSIONS)
        offset = p.bias[rows] - self.log_noise[rows]
        margin = np.einsum("ij,ij->i", context, true) + offset[: len(word)]
        up = 1 / (1 + np.exp(np.clip(margin, -30, 30)))
        by_block = context.reshape(blocks, -1, DIMENSIONS)
        away = np.matmul(by_block, false.transpose(0, 2, 1)) + offset[len(word) :].reshape(blocks, 1, NOISE)
        down = -1 / (1 + np.exp(-np.clip(away, -30, 30)))
        slope = up[:, None] * true + np.matmul(down, false).reshape(-1, DIMENSIONS)
        pushed = np.matmul(down.transpose(0, 2, 1), by_block).reshape(-1, DIMENSIONS)
        slopes = np.concatenate([np.hstack([up[:, None] * context, up[:, None]]), np.hstack([pushed, down.sum(axis=1).reshape(-1, 1)])]).astype(np.float32)
        self._add(2, rows, slopes, bias=True)
        self._add(3, self.ends[rows], slopes)
        self._add(0, near, slope)
        self._add(1, far, slope)


def streams(df: DataFrame, shared: Broadcast, shards: int) -> DataFrame:
    """(shard, round, key, rows): the rows of parameters of each text's tokens, 16 bits each."""
    ddl = "key long, rows binary"
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab = shared.value
        for b in slices(batches):
            _, sizes, _, classes = class_stream(batch_texts(b.column(1)), vocab)
            edges = np.concatenate([[0], np.cumsum(sizes)]) * 2
            data = classes.astype("<u2").tobytes()
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([data[x:y] for x, y in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)], schema[1].type)], schema=schema)

    cut = df.select(F.xxhash64(F.col("doc_id").cast("string"), "text").alias("key"), "text").mapInArrow(work, ddl)
    place = F.pmod("key", F.lit(shards * ROUNDS))
    return cut.select(F.floor(place / ROUNDS).cast("int").alias("shard"), (place % ROUNDS).cast("int").alias("round"), "key", "rows")


def train(df: DataFrame, vocab: Vocabulary) -> Parameters:
    """One pass over all rows in ROUNDS rounds: in each, a replica for each shard learns the shard's rows of the
    round from the common start, and replicas are averaged by use.

    A shard is what about SHARD_TOKENS tokens are, whatever the files. The average is computed by the
    engine, one row for each row of parameters; what is gathered has a fixed bound.
    """
    spark = df.sparkSession
    shards = min(SHARDS, max(1, -(-vocab.n // SHARD_TOKENS)))
    known = spark.sparkContext.broadcast(vocab)
    rows = materialise(streams(df, known, shards), "streams")
    start = int(vocab.contexts[vocab.row(END)])
    values = [f"v{k}" for k in range(DIMENSIONS)]
    ddl = "part int, row int, weight long, squares long, " + ", ".join(f"{v} long" for v in values)
    schema = arrow_schema(ddl)
    p = Parameters.start(vocab)
    squares = [np.full(len(a), 1e-2, np.float32) for a in p.matrices()]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, (first, heat, turn) = known.value, shared.value
        trainer = Trainer(first, heat, own, turn + 1, FAST_TOKENS if turn else 0)
        held: list[bytes] = []
        size = 0

        def block() -> None:
            nonlocal size
            if held:
                classes = np.frombuffer(b"".join(held), dtype="<u2").astype(np.int64)
                trainer.learn(classes, *contexts(own.contexts[classes], np.asarray([len(x) // 2 for x in held]), start))
            held.clear()
            size = 0

        for b in batches:
            for row in b.column(0):
                held.append(row.as_py())
                size += len(held[-1]) // 2
                if size >= BLOCK_TOKENS:
                    block()
        block()
        for part, (matrix, heat) in enumerate(zip(trainer.matrices, trainer.squares, strict=True)):
            used = np.flatnonzero(trainer.touched[part])
            times = trainer.touched[part][used]
            fixed = np.zeros((len(used), DIMENSIONS + 1))
            fixed[:, 0], fixed[:, 1 : 1 + matrix.shape[1]] = np.log(heat[used]), matrix[used]
            fixed = np.rint(fixed * (times[:, None] * float(POINT))).astype(np.int64)
            columns = [np.full(len(used), part, np.int32), used.astype(np.int32), times, *fixed.T]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], schema=schema)
        release_memory()

    for turn in range(ROUNDS):
        shared = spark.sparkContext.broadcast((p, squares, turn))
        now = rows.filter(F.col("round") == turn).repartitionById(shards, "shard").sortWithinPartitions("key", "rows")
        replicas = now.select("rows").mapInArrow(work, ddl)
        whole = [F.sum(F.col(c).cast("decimal(20,0)")).cast("double").alias(c) for c in ("weight", "squares", *values)]
        mean = replicas.groupBy("part", "row").agg(*whole).toArrow()
        shared.unpersist()
        if mean.num_rows:
            part, row = mean.column("part").to_numpy(), mean.column("row").to_numpy()
            got = np.column_stack([mean.column(c).to_numpy() for c in ("squares", *values)]) / (mean.column("weight").to_numpy()[:, None] * POINT)
            for k, (matrix, heat) in enumerate(zip(p.matrices(), squares, strict=True)):
                some = part == k
                matrix[row[some]], heat[row[some]] = got[some, 1 : 1 + matrix.shape[1]], np.exp(got[some, 0])
    discard(rows)
    known.unpersist()
    return p


@dataclass
class Model:
    """What scoring needs of the parameters: whole target vectors and the normaliser of each pair of contexts."""

    near: np.ndarray
    far: np.ndarray
    target: np.ndarray
    bias: np.ndarray
    table: np.ndarray

    @staticmethod
    def of(p: Parameters, ends: np.ndarray) -> Model:
        target = p.own + p.ending[ends]
        return Model(p.near, p.far, target, p.bias, normalisers(p.near, p.far, target, p.bias))


def normalisers(near: np.ndarray, far: np.ndarray, target: np.ndarray, bias: np.ndarray, most: int = 4096) -> np.ndarray:
    """log of the sum over all targets, for every pair (context before, context before that).

    One product of two exponentiated matrices, in slices of `most` targets, so that memory does not
    grow with the vocabulary.
    """
    cuts = [slice(k, k + most) for k in range(0, len(bias), most)]
    top_a = np.max([(near @ target[c].T + bias[c]).max(axis=1) for c in cuts], axis=0)[:, None]
    top_b = np.max([(far @ target[c].T).max(axis=1) for c in cuts], axis=0)[:, None]
    total = np.zeros((len(near), len(far)), np.float32)
    for c in cuts:
        total += np.exp(near @ target[c].T + bias[c] - top_a) @ np.exp(far @ target[c].T - top_b).T
    return (np.log(np.maximum(total, 1e-30)) + top_a + top_b.T).astype(np.float32)


def log_class(m: Model, classes: np.ndarray, near: np.ndarray, far: np.ndarray) -> np.ndarray:
    """Normalised natural log-probability of each row in its context."""
    return np.einsum("ij,ij->i", m.near[near] + m.far[far], m.target[classes]) + m.bias[classes] - m.table[near, far]


def score(df: DataFrame, counts: DataFrame, vocab: Vocabulary, p: Parameters) -> DataFrame:
    """(doc_id, n_tokens, n_known, base_score, score) of every row.

    Tasks score rows of parameters and the words of the bounded list. Words beyond it, a small share of tokens,
    are sent as (row, word, times) to a join with the counts and come back as sums for each row. A
    row's own figures travel under a key that no word can have, so they need no second pass.
    """
    spark = df.sparkSession
    shared = spark.sparkContext.broadcast((vocab, Model.of(p, vocab.ends)))
    ddl = "word binary, doc long, times long, doc_id long, n_tokens long, n_known long, log_counts double, log_classes double"
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        own, model = shared.value
        start = int(own.contexts[own.row(END)])
        logs, log_mass = np.log10(own.counts + ADD), np.log10(np.maximum(own.class_mass, ADD))
        doc = TaskContext.get().partitionId() << 33
        for b in slices(batches):
            flat, sizes, where, classes = class_stream(batch_texts(b.column(1)), own)
            near, far = contexts(own.contexts[classes], sizes, start)
            begin = np.cumsum(sizes) - sizes
            known = where >= 0
            class_logs = np.add.reduceat(log_class(model, classes, near, far).astype(np.float64) / np.log(10) - log_mass[classes], begin)
            count_logs = np.add.reduceat(np.where(known, logs[where] if len(logs) else 0.0, 0.0), begin)
            n_known = np.add.reduceat(known.astype(np.int64), begin)
            missing = np.flatnonzero(~known)
            in_doc = np.repeat(np.arange(doc, doc + len(sizes)), sizes)[missing]
            found = Counter(zip(in_doc.tolist(), map(flat.__getitem__, missing.tolist()), strict=True))
            owner, rare, times = [d for d, _ in found], [w for _, w in found], list(found.values())
            n, m = len(sizes), len(rare)
            keys = [b" %d" % (doc + k) for k in range(n)]
            none = pa.nulls(m, pa.int64())
            columns = [pa.array(keys + rare, schema[0].type), pa.array(list(range(doc, doc + n)) + owner, pa.int64()), pa.array([0] * n + times, pa.int64()), pa.concat_arrays([b.column(0).cast(pa.int64()), none])]
            columns += [pa.concat_arrays([pa.array(x).cast(t), pa.nulls(m, t)]) for x, t in ((sizes, pa.int64()), (n_known, pa.int64()), (count_logs, pa.float64()), (class_logs, pa.float64()))]
            doc += n
            yield pa.RecordBatch.from_arrays(columns, schema=schema)

    parts = df.select(F.col("doc_id").cast("long"), "text").mapInArrow(work, ddl)
    joined = parts.join(counts, "word", "left")
    sums = joined.groupBy("doc").agg(
        F.max("doc_id").alias("doc_id"), F.max("n_tokens").alias("n_tokens"),
        (F.sum(F.coalesce("n_known", F.lit(0))) + F.sum(F.when(F.col("c").isNotNull(), F.col("times")).otherwise(0))).alias("n_known"),
        (F.sum(F.coalesce("log_counts", F.lit(0.0))) + F.sum(F.col("times") * F.log10(F.coalesce("c", F.lit(0)) + F.lit(ADD)))).alias("log_counts"),
        F.max("log_classes").alias("log_classes"),
    )
    all_mass = float(np.log10(vocab.n + ADD * (vocab.v + 1)))
    return sums.select("doc_id", "n_tokens", "n_known", (F.col("log_counts") - F.col("n_tokens") * F.lit(all_mass)).alias("base_score"), (F.col("log_counts") + F.col("log_classes")).alias("score"))


def lm_scores(df: DataFrame, modulus: int = 10, held: int = 0) -> DataFrame:
    """Scores of all rows by a model of those whose id's remainder is not `held`.

    Null text: empty, which is the end token alone. Without any training row all words are unseen and
    the model is the starting one. Repeated and null ids are scored row by row.
    """
    training = df.select("doc_id", "text").filter(remainder("doc_id", modulus) != held)
    counts = materialise(count_words(training), "words")
    vocab = vocabulary(counts)
    p = train(training, vocab)
    scored = score(df, counts, vocab, p)
    return scored.select("doc_id", (remainder("doc_id", modulus) == held).alias("held_out"), "n_tokens", "n_known", F.lit(vocab.n).cast("long").alias("train_tokens"), "base_score", "score")


def op1_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_scores(documents(spark, sf_dir))
