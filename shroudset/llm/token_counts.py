"""Token counts of flat token files by a separator scan.

A flat file holds only token ids, each document followed by the end-of-document id; there is no index.
Blocks are searched for the separator with one vector comparison each; a block knows only what lies
inside it, and a two-level prefix scan over short block summaries supplies what came before.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from shroudset.llm.bpe import default_vocabulary, encoder
from shroudset.llm.textops import arrow_schema, batch_texts, documents, materialise, pin_splits, release_memory, remove, scratch, slices

#: Ids of a flat file: two bytes each, the higher first.
TOKEN = ">u2"

#: End-of-document id, past the word vocabulary. Its bytes are the UTF-8 form of one character, as Spark's text sink wants of a separator.
END_OF_DOCUMENT = 0xC380

#: Bytes of a block and blocks of a group of the scan.
BLOCK = 1 << 20
GROUP = 1024

#: Bytes of a file that one row of work stands for, where tasks read files by ranges.
SPAN = 1 << 26

FOUND_DDL = "file long, name string, block long, n long, ends array<int>"


def write_flat_files(df: DataFrame, path: str, folder: str, end_id: int = END_OF_DOCUMENT, dtype: str = TOKEN) -> None:
    """Writes the token ids of every text of `df` to flat files in `folder`, one for each task, and nothing else.

    Spark's own text sink writes them, in any store that Spark reaches: a row is the bytes of a document's
    ids, the line separator is the end-of-document id. So that id must lie outside the vocabulary, and its
    bytes must be valid UTF-8. Null and empty texts: the separator alone. Rows keep their order in a task;
    the number in a file's name (part-N) is that of the task.
    """
    end = np.asarray([end_id], dtype=dtype).tobytes().decode()

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for b in slices(batches, 0):
            ids = [np.asarray(one).astype(dtype).tobytes() for one in enc.encode_batch(batch_texts(b.column(0)))]
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.binary())], names=["ids"])
        enc.forget()

    df.select("text").mapInArrow(work, "ids binary").select(F.col("ids").cast("string")).write.option("lineSep", end).text(folder)


def separators(spark: SparkSession, path: str, end_id: int = END_OF_DOCUMENT, dtype: str = TOKEN, block: int = BLOCK, span: int = SPAN, ranged: bool | None = None) -> DataFrame:
    """(file, name, block, n, ends) for each block of the flat files at a path: its ids and the places of end_id in it.

    With `ranged` a task opens files itself and reads ranges of `span` bytes of them, a block at a time, so a
    file may have any length and is shared by many tasks. This needs a store mounted on every executor; by
    default it is done for paths of the scheme `file`. Of other stores Spark hands over whole files (of 2 GB
    at most, as write_flat_files makes them). `file` is the 64-bit hash of the name. Empty files have no
    blocks; a partial id at the end of a file is ignored.
    """
    schema = arrow_schema(FOUND_DDL)
    width = np.dtype(dtype).itemsize
    step = block - block % width
    reach = max(span // step, 1) * step
    listed = spark.read.format("binaryFile").load(path).filter("length > 0")
    if ranged is None:
        place = spark._jvm.org.apache.hadoop.fs.Path(path)
        ranged = place.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).getScheme() == "file"

    def one(file: int, name: str, number: int, raw: memoryview | bytes) -> pa.RecordBatch:
        ids = np.frombuffer(raw, dtype=dtype, count=len(raw) // width)
        ends = np.flatnonzero(ids == end_id).astype(np.int32)
        values = ([file], [name], [number], [len(ids)], [ends])
        return pa.RecordBatch.from_arrays([pa.array(v, f.type) for v, f in zip(values, schema, strict=True)], schema=schema)

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store = fs.LocalFileSystem()
        for b in batches:
            for row in b.to_pylist():
                with store.open_input_file("/" + row["name"].removeprefix("file:").lstrip("/")) as f:
                    for at in range(row["start"], min(row["start"] + reach, row["length"]), step):
                        yield one(row["file"], row["name"], at // step, f.read_at(min(step, row["length"] - at), at))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                whole = memoryview(b.column(2)[i].as_buffer())
                for at in range(0, len(whole), step):
                    yield one(b.column(0)[i].as_py(), b.column(1)[i].as_py(), at // step, whole[at : at + step])
        release_memory()

    file, name = F.xxhash64("path").alias("file"), F.col("path").alias("name")
    if not ranged:
        return listed.select(file, name, "content").mapInArrow(cut, FOUND_DDL)
    spans = listed.select(file, name, "length", F.explode(F.sequence(F.lit(0).cast("long"), F.col("length") - 1, F.lit(reach).cast("long"))).alias("start"))
    return spans.repartition("name", "start").mapInArrow(read, FOUND_DDL)


def scan(found: DataFrame, group: int = GROUP) -> DataFrame:
    """(file, document, start, n_tokens, ended) for each document of each file, from the rows of `separators`.

    n_tokens leaves the separator out. Two separators in a row make a document of 0 tokens. Tokens after
    the last separator make a last document with ended = false. Files without blocks have no documents.
    Only one summary row of each block is ordered by a window, first within groups of blocks, then over the
    groups of a file.
    """
    found = materialise(found.select("file", "block", "n", "ends"), "separators")
    short = found.select("file", "block", "n", F.floor(F.col("block") / group).alias("grp"), F.size("ends").cast("long").alias("n_ends"), F.try_element_at("ends", F.lit(-1)).alias("last"))
    inner = W.partitionBy("file", "grp").orderBy("block")
    before = inner.rowsBetween(W.unboundedPreceding, -1)
    local = short.withColumn("at", F.coalesce(F.sum("n").over(before), F.lit(0)))
    local = local.withColumn("open", F.when(F.col("last").isNotNull(), F.col("at") + F.col("last") + 1))
    local = local.withColumn("doc", F.coalesce(F.sum("n_ends").over(before), F.lit(0))).withColumn("from", F.max("open").over(before))
    outer = W.partitionBy("file").orderBy("grp").rowsBetween(W.unboundedPreceding, -1)
    groups = local.groupBy("file", "grp").agg(F.sum("n").alias("g_n"), F.sum("n_ends").alias("g_ends"), F.max("open").alias("g_open"), F.max("block").alias("g_last"))
    groups = groups.withColumn("g_at", F.coalesce(F.sum("g_n").over(outer), F.lit(0))).withColumn("g_doc", F.coalesce(F.sum("g_ends").over(outer), F.lit(0)))
    groups = groups.withColumn("g_from", F.coalesce(F.max(F.col("g_at") + F.col("g_open")).over(outer), F.lit(0)))
    groups = groups.withColumn("g_final", F.col("g_last") == F.max("g_last").over(W.partitionBy("file")))
    carried = local.join(groups.select("file", "grp", "g_at", "g_doc", "g_from", "g_last", "g_final"), ["file", "grp"])
    carried = carried.select(
        "file", "block", "n_ends",
        (F.col("g_at") + F.col("at")).alias("at"),
        (F.col("g_doc") + F.col("doc")).alias("doc"),
        F.coalesce(F.col("g_at") + F.col("from"), F.col("g_from")).alias("from"),
        (F.col("g_final") & (F.col("block") == F.col("g_last"))).alias("final"),
    )
    whole = found.join(carried, ["file", "block"])
    absolute = F.transform("ends", lambda e: e.cast("long") + F.col("at"))
    total = F.col("at") + F.col("n")
    open_from = F.when(F.size("stops") > 0, F.element_at("stops", -1) + 1).otherwise(F.col("from"))
    rows = whole.withColumn("stops", absolute)
    rows = rows.withColumn("tail", F.when(F.col("final") & (total > open_from), F.array(total)).otherwise(F.array().cast("array<bigint>")))
    rows = rows.select("file", "doc", "from", F.size("stops").alias("n_stops"), F.concat("stops", "tail").alias("stops"))
    listed = rows.select("file", "doc", "n_stops", F.posexplode(F.arrays_zip(F.concat(F.array("from"), F.transform(F.slice("stops", 1, F.greatest(F.size("stops") - 1, F.lit(0))), lambda e: e + 1)).alias("a"), F.col("stops").alias("b"))))
    listed = listed.filter(F.col("col.b").isNotNull())
    return listed.select("file", (F.col("doc") + F.col("pos")).alias("document"), F.col("col.a").alias("start"), (F.col("col.b") - F.col("col.a")).alias("n_tokens"), (F.col("pos") < F.col("n_stops")).alias("ended"))


def op5_token_counts(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    """Tokens of every document, counted in flat token files that are written first: doc_id, n_tokens, file, document, start.

    A document is known by its place alone: the task that wrote it, which names the file, and its number there.
    """
    docs, folder = documents(spark, sf_dir), scratch(spark, "tokens")
    pin_splits(spark)
    write_flat_files(docs, path or default_vocabulary(), folder)
    part = F.regexp_extract("name", r"part-(\d+)[^/]*$", 1).cast("long")
    counted = scan(separators(spark, folder).withColumn("file", part))
    remove(spark, folder)
    place = docs.select(F.col("doc_id").cast("long"), F.monotonically_increasing_id().alias("place"))
    labels = place.select("doc_id", F.shiftright("place", 33).alias("file"), F.col("place").bitwiseAND(F.lit((1 << 33) - 1)).alias("document"))
    return counted.join(labels, ["file", "document"]).select("doc_id", "n_tokens", "file", "document", "start")
