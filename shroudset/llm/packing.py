"""Cost-balanced packing of token sequences.

A document costs `linear * n + quadratic * n * n` (attention). Documents are taken in descending
length and each goes to the sequence of least cost that still has room for it; when none has room for
all of it, it is cut at the emptiest sequence's room and the rest is placed again. Texts longer than a
sequence first give up full sequences of their own.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shroudset.llm.bpe import default_vocabulary, encoder
from shroudset.llm.textops import arrow_schema, batch_texts, documents, slices

#: Id appended to each document.
END_ID = 2

#: Tokens that one round of assignment holds; a round's sequences are filled completely.
ROUND_TOKENS = 1 << 21

PIECE_DDL = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def capacities(total: int, size: int) -> list[int]:
    """Rooms for `total` tokens without padding: full sequences, then the binary parts of the rest."""
    full, rest = divmod(total, size)
    return [size] * full + [1 << k for k in reversed(range(size.bit_length())) if rest >> k & 1]


def assign(lengths: np.ndarray, size: int, linear: float = 1.0, quadratic: float = 1.0 / 4096) -> list[tuple[int, int, int, int, int]]:
    """(document, start, length, sequence, offset) of every piece; deterministic, ties go to the lower index.

    Lengths of 0 make no piece. The pieces of a round fill every sequence exactly.
    """
    out: list[tuple[int, int, int, int, int]] = []
    rooms = capacities(int(lengths.sum()), size)
    n_full = sum(int(n) // size for n in lengths)
    sequence = 0
    heap: list[tuple[int, int, int]] = []
    for k, n in enumerate(lengths.tolist()):
        start = 0
        while n - start >= size:
            out.append((k, start, size, sequence, 0))
            sequence, start = sequence + 1, start + size
        if n > start:
            heap.append((start - n, k, start))
    heapq.heapify(heap)
    rooms = rooms[n_full:]
    room = np.asarray(rooms, dtype=np.int64)
    used = np.zeros(len(rooms), dtype=np.int64)
    cost = np.zeros(len(rooms))
    while heap:
        negative, k, start = heapq.heappop(heap)
        n = -negative
        fits = room - used >= n
        if fits.any():
            at = int(np.where(fits, cost, np.inf).argmin())
            take = n
        else:
            at = int((room - used).argmax())
            take = int(room[at] - used[at])
            heapq.heappush(heap, (take - n, k, start + take))
        out.append((k, start, take, sequence + at, int(used[at])))
        used[at] += take
        cost[at] += linear * take + quadratic * take * take
    return out


def pack(df: DataFrame, path: str, size: int = 4096, end_id: int = END_ID) -> DataFrame:
    """Pieces of all documents (see PIECE_DDL); narrow: each task packs the documents it reads.

    sequence_id is the task's number and a counter, so it is unique and the same when a lost task is
    run again. Null or empty text: the end id alone. Repeated ids are packed as separate documents.
    """
    schema = arrow_schema(PIECE_DDL)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        base = TaskContext.get().partitionId() << 32
        ids: list[int | None] = []
        tokens: list[np.ndarray] = []
        held = 0

        def flush() -> pa.RecordBatch:
            nonlocal base, held
            pieces = assign(np.asarray([len(t) for t in tokens], dtype=np.int64), size)
            doc, start, length, seq, offset = (np.asarray(c, dtype=np.int64) for c in zip(*pieces, strict=True))
            crc = [zlib.crc32(tokens[d][s : s + n]) for d, s, n in zip(doc.tolist(), start.tolist(), length.tolist(), strict=True)]
            totals = np.asarray([len(t) for t in tokens], dtype=np.int64)
            columns = [pa.array([ids[d] for d in doc.tolist()], pa.int64()), start, length, np.asarray(crc, dtype=np.int64), totals[doc], seq + base, offset]
            base += int(seq.max()) + 1
            ids.clear()
            tokens.clear()
            held = 0
            return pa.RecordBatch.from_arrays([pa.array(c) for c in columns], schema=schema)

        end = np.asarray([end_id], dtype="<u4")
        for b in slices(batches):
            for i, row in zip(b.column(0).to_pylist(), enc.encode_batch(batch_texts(b.column(1))), strict=True):
                ids.append(i)
                tokens.append(np.concatenate([row.astype("<u4"), end]))
                held += len(row) + 1
            if held >= ROUND_TOKENS:
                yield flush()
        enc.forget()
        if tokens:
            yield flush()

    return df.select(F.col("doc_id").cast("long"), "text").mapInArrow(work, PIECE_DDL)


def padding(pieces: DataFrame, size: int = 4096) -> DataFrame:
    """One row: sequences, tokens, padding to `size` (none at a power of two), attention cost spread."""
    per = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"), F.sum(F.col("length") + F.col("length") * F.col("length") / size).alias("cost"))
    power = (F.col("n").bitwiseAND(F.col("n") - 1)) == 0
    return per.agg(F.count("*").alias("sequences"), F.sum("n").alias("tokens"), F.sum(F.when(power, 0).otherwise(size - F.col("n"))).alias("padding"), F.max(F.when(F.col("n") == size, F.col("cost"))).alias("max_cost"), F.avg(F.when(F.col("n") == size, F.col("cost"))).alias("mean_cost"))


def op6_packing(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    return pack(documents(spark, sf_dir), path or default_vocabulary())
