"""Shared pieces of the text operators: reading, byte-level word hashing, shared scratch space."""

from __future__ import annotations

import ctypes
import os
import tempfile
import uuid
import zipfile
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text handled by one round of numpy work; bounds a worker's memory.
BLOCK_BYTES = 1 << 21

#: The six ASCII whitespace bytes that separate words in every operator.
WHITESPACE = b"\x20\x09\x0a\x0b\x0c\x0d"

IS_SPACE = np.zeros(256, dtype=bool)
IS_SPACE[list(WHITESPACE)] = True

_U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_BASE_INVERSE = pow(_BASE, -1, 1 << 64)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def ship(spark: SparkSession) -> None:
    """Sends this package to the executors once for each application, so that workers can import it."""
    context = spark.sparkContext
    if getattr(context, "_shroudset_shipped", False):
        return
    context._shroudset_shipped = True
    package = Path(__file__).resolve().parent.parent
    if not package.is_dir():  # already imported from an archive
        return
    archive = Path(tempfile.mkdtemp(prefix="shroudset-code-")) / "shroudset.zip"
    with zipfile.ZipFile(archive, "w", zipfile.ZIP_DEFLATED) as z:
        for file in sorted(package.rglob("*.py")):
            z.write(file, file.relative_to(package.parent))
    context.addPyFile(str(archive))


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser with full avalanche on uint64 arrays (multiply / xor-shift rounds)."""
    x = x ^ (x >> _U64(30))
    x = x * _U64(0xBF58476D1CE4E5B9)
    x ^= x >> _U64(27)
    x *= _U64(0x94D049BB133111EB)
    x ^= x >> _U64(31)
    return x


def byte_values(seed: int) -> np.ndarray:
    """256 random 64-bit values, one for each byte."""
    return np.random.default_rng(seed).integers(0, np.iinfo(np.uint64).max, 256, dtype=np.uint64, endpoint=True)


class Powers:
    """Powers of the hash base and of its inverse modulo 2**64, grown on demand."""

    def __init__(self) -> None:
        self.up = self.down = np.ones(1, dtype=np.uint64)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, BLOCK_BYTES + 4096)
            up, down = np.full(size, _BASE, dtype=np.uint64), np.full(size, _BASE_INVERSE, dtype=np.uint64)
            up[0] = down[0] = 1
            np.multiply.accumulate(up, out=up)
            np.multiply.accumulate(down, out=down)
            if n > 4 * BLOCK_BYTES:
                return up, down
            self.up, self.down = up, down
        return self.up, self.down


POWERS = Powers()

try:
    _TRIM = ctypes.CDLL(None).malloc_trim
except AttributeError:  # another C library
    _TRIM = None
_WORD_BYTES = byte_values(11)


def prefix_hash(data: np.ndarray, values: np.ndarray) -> np.ndarray:
    """prefix[i] is the polynomial hash of data[:i]; length len(data) + 1, modulo 2**64."""
    up, _ = POWERS.upto(len(data) + 1)
    out = np.empty(len(data) + 1, dtype=np.uint64)
    out[0] = 0
    np.cumsum(values[data] * up[: len(data)], out=out[1:])
    return out


def span_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Position-free hash of data[start:end] for arrays of starts and ends."""
    _, down = POWERS.upto(len(prefix))
    return mix64((prefix[end] - prefix[start]) * down[start])


def _pieces(text: bytes) -> list[bytes]:
    """A long text cut at white space into pieces of about BLOCK_BYTES; together they are the text."""
    out, at = [], 0
    while len(text) - at > BLOCK_BYTES:
        cut = at + BLOCK_BYTES
        ahead = np.frombuffer(text, dtype=np.uint8, offset=cut)
        step = 1 << 16
        for k in range(0, len(ahead), step):
            hit = np.flatnonzero(IS_SPACE[ahead[k : k + step]])
            if len(hit):
                cut += k + int(hit[0])
                break
        else:
            cut = len(text)
        out.append(text[at:cut])
        at = cut
    out.append(text[at:])
    return out


def word_spans(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, first byte, last byte + 1) of all words of all texts, and for text i its range bounds[i]:bounds[i+1].

    A word is a maximal run of bytes other than ASCII white space; places count from the start of its text.
    """
    parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    counts = np.zeros(len(texts) + 1, dtype=np.int64)
    group: list[tuple[int, int, bytes]] = []
    size = 0

    def flush() -> None:
        nonlocal size
        if not group:
            return
        data = np.frombuffer(b" " + b" ".join(t for _, _, t in group) + b" ", dtype=np.uint8)
        space = IS_SPACE[data]
        starts = np.flatnonzero(space[:-1] & ~space[1:]) + 1
        ends = np.flatnonzero(~space[:-1] & space[1:]) + 1
        edges = np.cumsum([1] + [len(t) + 1 for _, _, t in group])
        inside = np.diff(np.searchsorted(starts, edges))
        shift = np.repeat(np.asarray([at for _, at, _ in group]) - edges[:-1], inside)
        parts.append((span_hash(prefix_hash(data, _WORD_BYTES), starts, ends), starts + shift, ends + shift))
        np.add.at(counts, np.asarray([i for i, _, _ in group]) + 1, inside)
        group.clear()
        size = 0

    for i, text in enumerate(texts):
        at = 0
        for piece in [text] if len(text) <= BLOCK_BYTES else _pieces(text):
            if size + len(piece) > BLOCK_BYTES:
                flush()
            group.append((i, at, piece))
            at += len(piece)
            size += len(piece)
    flush()
    kinds = (np.uint64, np.int64, np.int64)
    hashes, starts, ends = (np.concatenate([p[k] for p in parts]) if parts else np.zeros(0, dtype=t) for k, t in enumerate(kinds))
    return hashes, starts, ends, np.cumsum(counts)


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of all texts and, for text i, its range bounds[i]:bounds[i+1]."""
    hashes, _, _, bounds = word_spans(texts)
    return hashes, bounds


def batch_texts(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of every value of an Arrow string column; null becomes empty."""
    return pc.fill_null(column, "").cast(pa.binary() if pa.types.is_string(column.type) else pa.large_binary()).to_pylist()


def release_memory() -> None:
    """Gives freed memory back to the system: workers live on after a task, beside others on the machine."""
    POWERS.__init__()
    pa.default_memory_pool().release_unused()
    if _TRIM is not None:
        _TRIM(0)


def slices(batches: Iterator[pa.RecordBatch], text_at: int = 1, most: int = 2 * BLOCK_BYTES) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of about `most` bytes of text (one row at least); tidies up after the last."""
    for batch in batches:
        if not batch.num_rows:
            continue
        lengths = pc.fill_null(pc.binary_length(batch.column(text_at)), 0).to_numpy(zero_copy_only=False)
        block = np.cumsum(lengths) // most
        cuts = [0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), batch.num_rows]
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            if b > a:
                yield batch.slice(a, b - a)
        del batch
    release_memory()


def arrow_schema(ddl: str) -> pa.Schema:
    """Arrow schema of a DDL string, as mapInArrow wants its batches."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    return to_arrow_schema(_parse_datatype_string(ddl))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir of the session.

    Only where that is unset (tests, one machine) a temporary folder is made and used.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        folder = getattr(shared_dir, "own", None)
        if not folder:
            folder = shared_dir.own = tempfile.mkdtemp(prefix="shroudset-")
    return folder


def scratch(spark: SparkSession, name: str) -> str:
    """A path in the shared folder that nothing else uses."""
    return os.path.join(shared_dir(spark), f"{name}-{uuid.uuid4().hex}")


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a path of the store that holds it."""
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(place, True)


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Writes a DataFrame as Parquet into the shared folder and reads it again.

    This cuts lineage, and a lost executor costs nothing that was written. See `discard`.
    """
    spark = df.sparkSession
    path = scratch(spark, name)
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def discard(*frames: DataFrame) -> None:
    """Deletes the files of materialised frames that no later job reads."""
    for df in frames:
        remove(df.sparkSession, df._scratch)


#: Bits of the map that tells rows that may be hit from the others, as a power of two: at most 2**18 words of 64 bits.
MAP_BITS = 24


def split_hits(rows: DataFrame, key: str, wanted: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(rows whose key may be among those of `wanted`, the other rows), told apart before any shuffle.

    Both are narrow: the keys are folded into a bit map of fixed size, which is broadcast. Where more keys
    are wanted than the map can tell apart more rows are in the first part; none is ever missing there.
    """
    p, w, m = (free_name(rows, x) for x in ("__place", "__word", "__bits"))
    place = F.pmod(F.xxhash64(F.col(key)), F.lit(1 << MAP_BITS))
    bit = F.expr(f"shiftleft(1L, cast({p} & 63 AS int))")
    words = materialise(wanted.select(place.alias(p)).groupBy(F.shiftright(p, 6).alias(w)).agg(F.bit_or(bit).alias(m)), "map")
    marked = rows.withColumn(p, place).join(F.broadcast(words), F.shiftright(p, 6) == F.col(w), "left")
    hit = F.expr(f"coalesce(shiftright({m}, cast({p} & 63 AS int)) & 1L, 0L)")
    own = [F.col(f"`{c}`") for c in rows.columns]
    return marked.filter(hit == 1).select(*own), marked.filter(hit == 0).select(*own)


#: Plan nodes over which a file scan keeps its rows in place whatever columns are read.
_STEADY = {"Project", "Filter", "LogicalRelation", "SubqueryAlias", "InMemoryRelation"}


def free_name(df: DataFrame, name: str) -> str:
    """A column name that the frame does not have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def pin_splits(spark: SparkSession) -> None:
    """Keeps the places of rows in scans when executors come and go between two jobs.

    Unless told otherwise Spark cuts small tables by the cores that it has at the moment.
    """
    if not spark.conf.get("spark.sql.files.minPartitionNum", None):
        spark.conf.set("spark.sql.files.minPartitionNum", str(max(spark.sparkContext.defaultParallelism, 1)))


def with_row_key(df: DataFrame, name: str) -> DataFrame:
    """Adds a key for each row, for ids may repeat or be null.

    Several jobs read the keyed rows, so the key must not change with the columns that a job needs. Over
    a plain scan it does not: the key is the place in the scan. Any other input is written first.
    """
    pin_splits(df.sparkSession)
    keyed = df.withColumn(name, F.monotonically_increasing_id())
    left = [df._jdf.queryExecution().analyzed()]
    while left:
        node = left.pop()
        if str(node.nodeName()) not in _STEADY:
            return materialise(keyed, "rows")
        children = node.children()
        left += [children.apply(k) for k in range(children.size())]
    return keyed
