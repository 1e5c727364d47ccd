"""Language identification: multinomial naive Bayes over hashed character n-grams."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from shroudset.llm.textops import arrow_schema, documents, slices

#: Buckets of n-grams, lengths of n-grams, additive smoothing.
BUCKET_BITS, LENGTHS, SMOOTHING = 14, (1, 2, 3), 0.5

#: Evidence of a text is scaled to at most so many independent n-grams, so that scores do not saturate.
EVIDENCE = 40.0

#: Largest matrix (languages times buckets) that is broadcast; more languages raise an error.
MATRIX_CELLS = 1 << 25

_ASCII_LETTER = re.compile("[A-Za-z]")


def has_letter(text: str) -> bool:
    return bool(_ASCII_LETTER.search(text)) or (not text.isascii() and any(map(str.isalpha, text)))


def grams(texts: list[str]) -> Iterator[tuple[int, int, list[tuple[np.ndarray, np.ndarray]]]]:
    """(first text, texts, (text, bucket) of every n-gram for each length) for groups of texts.

    A text is lower-cased and stands between two blanks; n-grams never cross texts.
    """
    def hashed(group: list[str]) -> list[tuple[np.ndarray, np.ndarray]]:
        padded = [f" {t.lower()} " for t in group]
        codes = np.frombuffer("".join(padded).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        owner = np.repeat(np.arange(len(group), dtype=np.int32), [len(t) for t in padded])
        out = []
        h = np.zeros(len(codes), dtype=np.uint32)
        for n in range(1, max(LENGTHS) + 1):
            h = (h[: len(codes) - n + 1] ^ codes[n - 1 :]) * np.uint32(0x9E3779B1)
            h ^= h >> np.uint32(15)
            if n in LENGTHS:
                own = owner[: len(h)]
                inside = own == owner[n - 1 :]
                out.append((own[inside], ((h * np.uint32(0x85EBCA77)) >> np.uint32(32 - BUCKET_BITS)).astype(np.int32)[inside]))
        return out

    at, group, held = 0, [], 0
    for t in texts:
        group.append(t)
        held += len(t)
        if held > 1 << 20:
            yield at, len(group), hashed(group)
            at, group, held = at + len(group), [], 0
    if group:
        yield at, len(group), hashed(group)


def remainder(id_col: str, modulus: int) -> Column:
    """crc32 of the id written as text, modulo; a null id counts as the empty text."""
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % modulus


def fit(df: DataFrame, text_col: str = "text", lang_col: str = "lang") -> tuple[list[str], np.ndarray]:
    """Languages and log-probabilities (languages x buckets + 1 prior column) from all rows with text and language.

    Each task sums its own n-gram counts, the engine adds them up; only the finished matrix is gathered.
    """
    ddl = "lang string, bucket int, n long"
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}

        def rows() -> Iterator[pa.RecordBatch]:
            for lang, total in sums.items():
                at = np.flatnonzero(total)
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at.astype(np.int32)), pa.array(total[at])], schema=schema)
            sums.clear()

        for b in slices(batches, text_at=0):
            langs = np.asarray(b.column(1).to_pylist(), dtype=object)
            for at, n, found in grams(b.column(0).to_pylist()):
                here = langs[at : at + n]
                for lang in dict.fromkeys(here.tolist()):
                    mine = here == lang
                    total = sums.setdefault(lang, np.zeros((1 << BUCKET_BITS) + 1, dtype=np.int64))
                    for owner, bucket in found:
                        total[:-1] += np.bincount(bucket[mine[owner]], minlength=1 << BUCKET_BITS)
                    total[-1] += int(mine.sum())  # documents, for the prior
                if len(sums) > 256:
                    yield from rows()
        yield from rows()

    labelled = df.select(F.col(text_col).alias("t"), F.col(lang_col).alias("l")).filter("t IS NOT NULL AND l IS NOT NULL")
    table = labelled.mapInArrow(work, ddl).groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    per_lang = 1 << BUCKET_BITS
    got = table.groupBy("lang").agg(F.collect_list(F.struct("bucket", "n")).alias("c")).limit(MATRIX_CELLS // per_lang + 1).toArrow()
    langs = sorted(got.column(0).to_pylist())
    if len(langs) * per_lang > MATRIX_CELLS:
        raise ValueError(f"more than {MATRIX_CELLS // per_lang} languages: the matrix would pass its bound")
    counts = np.zeros((len(langs), per_lang + 1))
    place = {lang: k for k, lang in enumerate(langs)}
    for lang, cells in zip(got.column(0).to_pylist(), got.column(1).to_pylist(), strict=True):
        counts[place[lang], [c["bucket"] for c in cells]] = [c["n"] for c in cells]
    smoothed, priors = counts[:, :-1] + SMOOTHING, counts[:, -1:]
    logs = np.log(smoothed / smoothed.sum(axis=1, keepdims=True)) if langs else smoothed
    return langs, np.hstack([logs, np.log(priors / priors.sum())] if langs else [logs, priors]).astype(np.float32)


def predict(texts: list[str | None], langs: list[str], matrix: np.ndarray) -> tuple[list[str], np.ndarray]:
    """Language and score of each text; `und` and 0 for null, for no letter and without any language."""
    names, scores = ["und"] * len(texts), np.zeros(len(texts))
    if not langs:
        return names, scores
    logs, prior = matrix[:, :-1], matrix[:, -1]
    for at, rows, found in grams([t or "" for t in texts]):
        evidence, n = np.zeros((rows, len(langs))), np.zeros((rows, 1))
        for owner, bucket in found:  # only the buckets that occur
            n[:, 0] += np.bincount(owner, minlength=rows)
            for k in range(len(langs)):
                evidence[:, k] += np.bincount(owner, logs[k][bucket], minlength=rows)
        points = evidence * (EVIDENCE / np.maximum(n, EVIDENCE)) + prior
        points = np.exp(points - points.max(axis=1, keepdims=True))
        points /= points.sum(axis=1, keepdims=True)
        best = points.argmax(axis=1)
        for k, (j, p) in enumerate(zip(best.tolist(), points[np.arange(len(best)), best].tolist(), strict=True)):
            t = texts[at + k]
            if t is not None and has_letter(t):
                names[at + k], scores[at + k] = langs[j], min(1.0, p)
    return names, scores


def identify(df: DataFrame, model: tuple[list[str], np.ndarray], text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """Columns `keep` of every row with lang_pred and score, which must not be among them. Narrow.

    Null text and text without a letter: `und` with score 0. Equal texts have equal answers; of languages
    with equal scores the first by name is taken.
    """
    spark = df.sparkSession
    shared = spark.sparkContext.broadcast(model)
    source = df.select(F.col(text_col).alias("__text"), *keep)
    ddl = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema.fields[1:]), "lang_pred string", "score double"])
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, text_at=0):
            names, scores = predict(b.column(0).to_pylist(), *shared.value)
            columns = [c.cast(f.type) for c, f in zip(b.columns[1:], schema, strict=False)]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(names, pa.string()), pa.array(scores, pa.float64())], schema=schema)

    return source.mapInArrow(work, ddl)


def language_ids(df: DataFrame, modulus: int = 4, held: int = 2) -> DataFrame:
    """doc_id, held_out, lang_pred, score; documents of remainder `held` are never learned from.

    Each row for itself, also of a null or repeated id. Rows of null text or null lang teach nothing; where
    no row teaches, all are `und`. Other columns are not read; an empty table gives no rows.
    """
    model = fit(df.filter(remainder("doc_id", modulus) != held))
    named = identify(df.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), model, "text", ("doc_id",))
    return named.select("doc_id", (remainder("doc_id", modulus) == held).alias("held_out"), "lang_pred", "score")


def op8_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language and score of all documents, learned from those that are not held out."""
    return language_ids(documents(spark, sf_dir))


#: A document of a learned language stays if its score reaches this.
KEEP_SCORE = 0.5


def keep_identified(docs: DataFrame, least: float = KEEP_SCORE) -> DataFrame:
    """Rows, with all their columns, whose text is in a learned language.

    Learns from the rows' own text and language where both are known. `und` and low scores go.
    """
    model = fit(docs)
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(model)
    schema_of = docs.schema
    at = schema_of.fieldNames().index("text")
    arrow = arrow_schema(", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema_of.fields))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, text_at=at):
            names, scores = predict(b.column(at).to_pylist(), *shared.value)
            stay = pa.array([n != "und" and s >= least for n, s in zip(names, scores, strict=True)], pa.bool_())
            kept = b.filter(stay)
            yield pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip(kept.columns, arrow, strict=True)], schema=arrow)

    return docs.mapInArrow(work, schema_of)
