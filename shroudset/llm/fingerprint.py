"""Document fingerprints: a canonical exact digest.

Text is normalised (compatibility composition), case-folded and white-space-folded; the digest is the
128-bit xxh3 of that canonical form. Documents are grouped on the digest, and inside a bucket with
several documents canonical bytes are compared, so a hash collision can never join two texts.
"""

from __future__ import annotations

import hashlib
import unicodedata
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

from shroudset.llm.textops import arrow_schema, documents, materialise, slices, split_hits


#: Ranges of ids at least; there are two for each input split beyond that.
RANGES = 64


def canonical(text: str | None) -> str:
    """NFKC, full case folding, NFKC again, and every run of Unicode white space as one space."""
    text = text or ""
    if not text.isascii():
        text = unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", text).casefold())
    else:
        text = text.lower()
    return " ".join(text.split())


def digest(canonical_text: str) -> str:
    """32 hex digits."""
    return xxhash.xxh3_128_hexdigest(canonical_text.encode("utf-8", "surrogatepass"))


def likeness(a: str, b: str) -> float:
    """Of two canonical texts: an exact digest knows equal (1) and different (0) only.

    Digests are compared first; bytes decide when they are equal.
    """
    return float(digest(a) == digest(b) and a == b)


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint, canonical_bytes) of every row; a null text counts as empty. Narrow."""
    ddl = f"`{id_col}` {df.schema[id_col].dataType.simpleString()}, fingerprint string, canonical_bytes long"
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            forms = [canonical(t) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0).cast(schema[0].type), pa.array(map(digest, forms), pa.string()), pa.array([len(f.encode("utf-8", "surrogatepass")) for f in forms], pa.int64())], schema=schema)

    return df.select(id_col, text_col).mapInArrow(work, ddl)


def _canonical_column(column: Column) -> Column:
    @F.pandas_udf(T.StringType())
    def fold(texts):  # noqa: ANN001, ANN202
        return texts.map(canonical)

    return fold(column)


def exact_groups(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, fingerprint, class_id, n_members): documents with equal canonical text share a class.

    Only digests travel for documents that are alone in their bucket. Texts of larger buckets are grouped
    on digest and canonical text together, which compares the bytes; the map side of that aggregate
    already folds copies, so a bucket with a third of all rows makes few shuffled rows. Rows find their
    class by the SHA-256 of the canonical text. Null text: empty. Rows with a null id are kept, class_id
    is the least non-null id of the class (null if it has none).
    """
    prints = materialise(fingerprints(df, id_col, text_col).select(F.col(id_col), "fingerprint"), "prints")
    buckets = prints.groupBy("fingerprint").agg(F.count("*").alias("__n"), F.min(id_col).alias("__first"))
    shared = materialise(buckets.filter("__n > 1").select("fingerprint"), "shared")
    wanted = prints.join(shared, "fingerprint", "left_semi").select(F.coalesce(F.col(id_col).cast("string"), F.lit("")).alias("__name"))
    named = df.select(F.col(id_col), F.coalesce(F.col(text_col), F.lit("")).alias("__text"), F.coalesce(F.col(id_col).cast("string"), F.lit("")).alias("__name"))
    hit, _ = split_hits(named, "__name", wanted)
    forms = hit.select(id_col, _canonical_column(F.col("__text")).alias("__form"))
    forms = forms.select(id_col, "__form", _digest_column(F.col("__form")).alias("fingerprint"))
    several = forms.join(shared, "fingerprint", "left_semi")
    classes = several.groupBy("fingerprint", "__form").agg(F.min(id_col).alias("class_id"), F.count("*").alias("n_members"))
    sealed = classes.select("fingerprint", F.sha2("__form", 256).alias("__seal"), "class_id", "n_members")
    grouped = several.select(id_col, "fingerprint", F.sha2("__form", 256).alias("__seal")).join(sealed, ["fingerprint", "__seal"]).select(id_col, "fingerprint", "class_id", "n_members")
    single = buckets.filter("__n = 1").select(F.col("__first").alias(id_col), "fingerprint", F.col("__first").alias("class_id"), F.col("__n").alias("n_members"))
    return grouped.unionByName(single)


def _digest_column(column: Column) -> Column:
    @F.pandas_udf(T.StringType())
    def hashed(forms):  # noqa: ANN001, ANN202
        return forms.map(digest)

    return hashed(column)


def with_next(df: DataFrame, id_col: str, text_col: str, ranges: int) -> DataFrame:
    """Adds next_text, the text of the row that follows in descending id order (the first follows the last).

    Ids are cut into quantile ranges, the first row of each range is also sent to the range before it,
    and `lead` runs within a range: one shuffle of the text, no global sort. Equal ids are ordered by a
    hash of the text; null ids come last.
    """
    rows = df.select(F.col(id_col).alias("__id"), F.coalesce(F.col(text_col), F.lit("")).alias("__text"))
    as_double = F.col("__id").cast("double")
    cuts = np.unique(rows.select(as_double.alias("x")).approxQuantile("x", [k / ranges for k in range(1, ranges)], 0.2 / ranges)) if ranges > 1 else np.zeros(0)

    @F.pandas_udf("int")
    def range_of(ids: pd.Series) -> pd.Series:
        """0 for the largest ids; null ids are in the last range."""
        at = len(cuts) - np.searchsorted(cuts, ids.to_numpy(dtype=float, na_value=-np.inf), side="right")
        return pd.Series(at.astype(np.int32))

    keyed = rows.withColumn("__range", range_of(as_double)).withColumn("__hash", F.xxhash64("__text"))
    order = F.struct(F.col("__id").isNotNull().alias("known"), F.col("__id"), F.col("__hash"))
    heads = keyed.groupBy("__range").agg(F.max(order).alias("head"))
    # As many short rows as ranges, which the caller bounds.
    w = W.orderBy("__range")
    heads = heads.withColumn("__before", F.coalesce(F.lag("__range").over(w), F.max("__range").over(W.partitionBy())))
    sent = keyed.join(F.broadcast(heads), "__range")
    is_head = (F.col("__hash") == F.col("head.__hash")) & F.col("__id").eqNullSafe(F.col("head.__id"))
    stay = F.struct(F.col("__range").alias("r"), F.lit(False).alias("ghost"))
    # A copy of a head only serves as the row that follows; repeated equal heads add equal ghosts.
    ghost = F.struct(F.col("__before").alias("r"), F.lit(True).alias("ghost"))
    sent = sent.select("__id", "__text", "__hash", F.explode(F.when(is_head, F.array(stay, ghost)).otherwise(F.array(stay))).alias("to"))
    sent = sent.select("__id", "__text", "__hash", F.col("to.r").alias("r"), F.col("to.ghost").alias("ghost"))
    within = W.partitionBy("r").orderBy("ghost", F.desc_nulls_last("__id"), F.desc("__hash"))
    led = sent.repartitionById(len(cuts) + 1, F.col("r")).withColumn("next_text", F.lead("__text").over(within))
    return led.filter(~F.col("ghost")).select(F.col("__id").alias(id_col), F.col("__text").alias(text_col), "next_text")


FINGERPRINT_DDL = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def edited_fingerprints(df: DataFrame, ranges: int = RANGES) -> DataFrame:
    """For each document: its fingerprint, that of its edited text, and likenesses 0 or 1.

    The edited text has the last half of the code points replaced by as many first ones (or all) of the
    next document in descending id order. Null text: empty. A single document follows itself.
    """
    schema = arrow_schema(FINGERPRINT_DDL)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            rows = []
            for text, following in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                following = text if following is None else following
                half = len(text) // 2
                edited = text[: len(text) - half] + following[:half]
                own, other, after = canonical(text), canonical(edited), canonical(following)
                rows.append((len(text), hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest(), digest(own), digest(other), likeness(own, other), likeness(own, after)))
            columns = zip(*rows, strict=True)
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, f.type) for c, f in zip(columns, list(schema)[1:], strict=True))], schema=schema)

    return with_next(df, "doc_id", "text", max(ranges, 2 * df.rdd.getNumPartitions())).select(F.col("doc_id").cast("long"), "text", "next_text").mapInArrow(work, FINGERPRINT_DDL)


def op2_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The rows of `edited_fingerprints` for all documents, with class_id and n_members of `exact_groups`."""
    docs = documents(spark, sf_dir)
    classes = exact_groups(docs).dropDuplicates(["doc_id", "fingerprint"]).select(F.col("doc_id").alias("__id"), F.col("fingerprint").alias("__print"), "class_id", "n_members")
    rows = edited_fingerprints(docs)
    met = rows.join(classes, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("fingerprint") == F.col("__print")), "left")
    return met.select(*rows.columns, "class_id", "n_members")
