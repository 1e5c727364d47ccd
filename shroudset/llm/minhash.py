"""Near-duplicate documents by ProbMinHash signatures of weighted word shingles.

A text is the multiset of its five-word shingles (words in lower-case ASCII). Each distinct shingle is
a Poisson process whose rate is its weight; its arrivals fall into signature slots, and a slot keeps
the shingle that came first. Generation stops for a shingle once its next arrival lies behind the
slowest slot. Two texts agree in a slot with the probability Jaccard similarity of their weights.
Banded signatures give candidates, exact similarities decide, connected documents form a class.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shroudset.llm.textops import arrow_schema, batch_texts, discard, documents, free_name, materialise, mix64, slices, split_hits, with_row_key, word_hashes

#: Words of a shingle, least similarity, bands and rows of each band.
WORDS, LEAST, BANDS, ROWS = 5, 0.8, 20, 4

#: Buckets of up to so many texts are compared in full as pairs of rows; larger ones in blocks of about so many texts, see `links`.
SMALL, BLOCK = 16, 512

#: Leaders of a round, and open comparisons for each member above which a round of leaders comes before the blocks.
LEADERS, OPEN = 3, 10_000

#: Pairs whose keys may be broadcast (16 bytes each).
BROADCAST_PAIRS = 1_000_000

#: Pairs whose signatures agree in less than `least` minus so many standard deviations are not compared exactly.
DEVIATIONS = 4.5

_U64 = np.uint64


def weighted_shingles(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(shingle, weight, bounds, digest words) of all texts: distinct shingles with their number, sorted.

    A text of one to four words is one shingle; a text without words has none. The last array has two
    64-bit digests of the word sequence of each text.
    """
    hashes, bounds = word_hashes([t.lower() for t in texts])
    n = len(hashes)
    owner = np.repeat(np.arange(len(texts)), np.diff(bounds))
    sizes = np.diff(bounds)
    # Digests: sums of position-dependent mixes.
    place = np.arange(n, dtype=np.uint64) - np.repeat(bounds[:-1], sizes).astype(np.uint64)
    full = np.zeros((len(texts), 2), dtype=np.uint64)
    some = np.flatnonzero(sizes)
    if n:
        for k, salt in enumerate((0x632BE59BD9B4E019, 0xD6E8FEB86659FD93)):
            full[some, k] = np.add.reduceat(mix64(hashes ^ mix64(place + _U64(salt))), bounds[:-1][some])
    key = np.zeros(max(0, n - WORDS + 1), dtype=np.uint64)
    for k in range(WORDS):
        key = key * _U64(0x9E3779B97F4A7C15) + hashes[k : k + len(key)]
    inside = owner[: len(key)] == owner[WORDS - 1 :] if len(key) else np.zeros(0, dtype=bool)
    shingle, of = mix64(key)[inside], owner[: len(key)][inside]
    short = np.flatnonzero((sizes > 0) & (sizes < WORDS))
    shingle, of = np.concatenate([shingle, full[short, 0]]), np.concatenate([of, short])
    order = np.lexsort((shingle, of))
    shingle, of = shingle[order], of[order]
    first = np.flatnonzero(np.concatenate([[True], (shingle[1:] != shingle[:-1]) | (of[1:] != of[:-1])])) if len(of) else np.zeros(0, dtype=np.int64)
    weight = np.diff(np.append(first, len(of)))
    return shingle[first], weight, np.searchsorted(of[first], np.arange(len(texts) + 1)), full


def signatures(shingle: np.ndarray, weight: np.ndarray, bounds: np.ndarray, slots: int = BANDS * ROWS) -> np.ndarray:
    """One row of `slots` shingles for each text; zeros for a text without shingles.

    Round r draws the r-th arrival of every shingle that is still running, for all texts at once.
    """
    n = len(bounds) - 1
    owner = np.repeat(np.arange(n), np.diff(bounds))
    time = np.full(n * slots, np.inf)
    winner = np.zeros(n * slots, dtype=np.uint64)
    live = np.arange(len(shingle))
    at = np.zeros(len(shingle))
    r = 0
    while len(live):
        draw = mix64(shingle[live] + _U64((0xA0761D6478BD642F * (2 * r + 1)) % (1 << 64)))
        at = at - np.log(((draw >> _U64(11)).astype(np.float64) + 0.5) * 2.0**-53) / weight[live]
        pick = mix64(draw ^ _U64(0xE7037ED1A0B428DB))
        slot = owner[live] * slots + ((pick >> _U64(32)) * _U64(slots) >> _U64(32)).astype(np.int64)
        better = np.flatnonzero(at < time[slot])
        np.minimum.at(time, slot[better], at[better])
        won = better[time[slot[better]] == at[better]]
        winner[slot[won]] = shingle[live[won]]
        slowest = time.reshape(n, slots).max(axis=1)
        on = at < slowest[owner[live]]
        live, at, r = live[on], at[on], r + 1
    return winner.reshape(n, slots)


def probability_jaccard(a: np.ndarray, wa: np.ndarray, b: np.ndarray, wb: np.ndarray) -> float:
    """Exact J_P of two sorted weighted sets: sum over shared d of 1 / sum over e of max(a_e / a_d, b_e / b_d).

    A sort of the shared shingles by the quotient of their weights turns the inner sums into prefix sums.
    """
    if not len(a) or not len(b):
        return 0.0
    _, ia, ib = np.intersect1d(a, b, assume_unique=True, return_indices=True)
    if not len(ia):
        return 0.0
    x, y = wa[ia].astype(np.float64), wb[ib].astype(np.float64)
    only_a, only_b = wa.sum() - x.sum(), wb.sum() - y.sum()
    if (x == y).all():
        return float((x / (x.sum() + only_a + only_b)).sum())
    # e takes a_e / a_d where a_e / b_e > a_d / b_d, else b_e / b_d.
    q = x / y
    order = np.argsort(q, kind="stable")
    x, y = x[order], y[order]
    below_b, above_a = np.cumsum(y), x.sum() - np.cumsum(x)
    return float((1 / ((above_a + only_a) / x + (below_b + only_b) / y)).sum())


SIGNATURE_DDL = "row long, id long, d1 long, d2 long, bands array<long>, sketch binary"


def band_keys(rows: DataFrame) -> DataFrame:
    """(row, id, digest, keys of its bands, 16 bits of each slot) of rows (id, text, row); rows without words have no bands."""
    schema = arrow_schema(SIGNATURE_DDL)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            shingle, weight, bounds, full = weighted_shingles(batch_texts(b.column(1)))
            rows = signatures(shingle, weight, bounds)
            keys = np.zeros((len(rows), BANDS), dtype=np.uint64)
            for k in range(ROWS):
                keys = mix64(keys * _U64(0x9E3779B97F4A7C15) + rows[:, k::ROWS] + np.arange(BANDS, dtype=np.uint64) * _U64(0xC2B2AE3D27D4EB4F))
            has = np.diff(bounds) > 0
            edges = np.cumsum(np.concatenate([[0], np.where(has, BANDS, 0)])).astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(edges), pa.array(keys[has].reshape(-1).view(np.int64))).cast(schema[4].type)
            short = (rows >> _U64(48)).astype(np.uint16)
            sketch = pa.array([r.tobytes() if w else None for r, w in zip(short, has, strict=True)], schema[5].type)
            yield pa.RecordBatch.from_arrays([b.column(2), b.column(0), pa.array(full[:, 0].view(np.int64)), pa.array(full[:, 1].view(np.int64)), lists, sketch], schema=schema)

    return rows.select(F.col("id").cast("long"), "text", "row").mapInArrow(work, SIGNATURE_DDL)


def shingle_sets(df: DataFrame) -> DataFrame:
    """(d1, d2, shingles, weights) of (d1, d2, text)."""
    ddl = "d1 long, d2 long, shingles binary, weights binary"
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, text_at=2):
            shingle, weight, bounds, _ = weighted_shingles(batch_texts(b.column(2)))
            parts = [(shingle[p:q].tobytes(), weight[p:q].astype(np.int32).tobytes()) for p, q in zip(bounds[:-1], bounds[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), *(pa.array(c, f.type) for c, f in zip(zip(*parts, strict=True), list(schema)[2:], strict=True))], schema=schema)

    return df.select("d1", "d2", "text").mapInArrow(work, ddl)


def of_pairs(rows: DataFrame, pairs: DataFrame) -> DataFrame:
    """Rows (key, ...) of texts that are in some pair, picked before they are shuffled if the pairs are few.

    Keys of at most BROADCAST_PAIRS written pairs are broadcast; with more of them the joins that follow
    do without.
    """
    if pairs.limit(BROADCAST_PAIRS + 1).count() > BROADCAST_PAIRS:
        return rows
    keys = pairs.select(F.col("a").alias("key")).union(pairs.select(F.col("b").alias("key"))).distinct()
    return rows.join(F.broadcast(keys), "key", "left_semi")


def slot_bar(least: float) -> float:
    """Share of equal slots below which a pair is not compared exactly."""
    return least - DEVIATIONS * (least * (1 - least) / (BANDS * ROWS)) ** 0.5


def promising(pairs: DataFrame, sketches: DataFrame, least: float) -> DataFrame:
    """Pairs (a, b) whose signatures agree often enough that `least` is not ruled out; sketches: (key, sketch)."""
    ddl = "a long, b long"
    schema = arrow_schema(ddl)
    slots, bar = BANDS * ROWS, slot_bar(least)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = (np.frombuffer(b"".join(batch.column(k).to_pylist()), dtype=np.uint16).reshape(-1, slots) for k in (2, 3))
            mask = pa.array((x == y).mean(axis=1) >= bar)
            yield pa.RecordBatch.from_arrays([batch.column(k).filter(mask) for k in range(2)], schema=schema)

    left, right = (sketches.select(F.col("key").alias(k), F.col("sketch").alias(f"s{k}")) for k in "ab")
    return pairs.join(left, "a").join(right, "b").select("a", "b", "sa", "sb").mapInArrow(work, ddl)


def verified(pairs: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """Pairs (a, b) of text keys whose exact similarity reaches `least`."""
    ddl = "a long, b long"
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = []
            rows = zip(*(batch.column(k) for k in range(2, 6)), strict=True)
            for sa, wa, sb, wb in rows:
                get = (np.frombuffer(x.as_buffer(), dtype=t) for x, t in ((sa, np.uint64), (wa, np.int32), (sb, np.uint64), (wb, np.int32)))
                good.append(probability_jaccard(*get) >= least - 1e-9)
            mask = pa.array(good, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(k).filter(mask) for k in range(2)], schema=schema)

    left = sets.select(F.col("key").alias("a"), F.col("shingles").alias("sa"), F.col("weights").alias("wa"))
    right = sets.select(F.col("key").alias("b"), F.col("shingles").alias("sb"), F.col("weights").alias("wb"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "sa", "wa", "sb", "wb").mapInArrow(work, ddl)


def components(edges: DataFrame) -> DataFrame:
    """(node, root), written, for every node of the edges (a, b): root is the least node of its component.

    Every round each node takes the least root among itself and its neighbours, then the root of that
    root; each is an aggregate or a join with a written table, and it ends when no root changes.
    """
    few = 2 * edges.sparkSession.sparkContext.defaultParallelism  # files of short rows, as many as the cluster works on at a time
    both = materialise(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct().coalesce(few), "edges")
    roots = materialise(both.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("node"), F.least("a", "b").alias("root"), F.lit(0).cast("long").alias("old")).coalesce(few), "roots")
    while True:
        near = both.join(roots.select(F.col("node").alias("b"), "root"), "b").groupBy("a").agg(F.min("root").alias("near"))
        step = roots.select("node", F.col("root").alias("old")).join(near, F.col("node") == F.col("a")).select("node", "old", F.least("old", "near").alias("r"))
        jump = roots.select(F.col("node").alias("r"), F.col("root").alias("further"))
        new = materialise(step.join(jump, "r").select("node", F.least("r", "further").alias("root"), "old").coalesce(few), "roots")
        discard(roots)
        roots = new
        if not roots.filter("root <> old").limit(1).count():
            discard(both)
            return roots


def leader_pairs(members: DataFrame, asking: DataFrame, seeds: list[int]) -> DataFrame:
    """(a, b): each asking (bucket, key) with the member of its bucket whose key hashes least, for each seed.

    The hash does not depend on the bucket, so a text leads in all its buckets and pairs repeat.
    """
    ranked = members.select("bucket", "key", *[F.xxhash64("key", F.lit(s)).alias(f"o{s}") for s in seeds])
    lead = ranked.groupBy("bucket").agg(*[F.min_by("key", f"o{s}").alias(f"l{s}") for s in seeds])
    both = asking.select("bucket", "key").join(lead, "bucket").select("key", F.explode(F.array_distinct(F.array(*[f"l{s}" for s in seeds]))).alias("leader"))
    return both.filter("key <> leader").select(F.least("key", "leader").alias("a"), F.greatest("key", "leader").alias("b")).distinct()


def similarities(one: int, others: np.ndarray, place: np.ndarray, shingle: np.ndarray, weight: np.ndarray, bounds: np.ndarray, scratch: np.ndarray, least: float) -> np.ndarray:
    """Exact similarities of a text to others as far as they reach `least`; smaller ones may come out as any smaller number.

    place has the number of each shingle in the block and scratch a zero for each number. Where shared
    shingles have equal weights the similarity is a quotient of sums. Else the shared share of both texts
    bounds it from above, and only texts within the bound are worked out.
    """
    p, q = bounds[one], bounds[one + 1]
    scratch[place[p:q]] = weight[p:q]
    sizes = bounds[others + 1] - bounds[others]
    starts = np.cumsum(sizes) - sizes
    at = np.arange(sizes.sum()) + np.repeat(bounds[others] - starts, sizes)
    mine, theirs = scratch[place[at]], weight[at]
    scratch[place[p:q]] = 0
    total, totals = weight[p:q].sum(), np.add.reduceat(theirs, starts)
    shared = np.add.reduceat(np.minimum(mine, theirs), starts)
    out = shared / (total + totals - shared)
    unequal = np.add.reduceat((mine > 0) & (mine != theirs), starts, dtype=np.int64) > 0
    bound = np.add.reduceat(np.minimum(mine / total, theirs / np.repeat(totals, sizes)), starts)
    out[unequal] = 0.0
    for k in np.flatnonzero(unequal & (bound >= least - 1e-9)):
        r, t = bounds[others[k]], bounds[others[k] + 1]
        out[k] = probability_jaccard(shingle[p:q], weight[p:q], shingle[r:t], weight[r:t])
    return out


def block_links(bucket: int, asks: np.ndarray, minor: np.ndarray, key: np.ndarray, root: np.ndarray, sketch: np.ndarray, bands: np.ndarray, sets: list[tuple[np.ndarray, np.ndarray]], least: float) -> list[tuple[int, int]]:
    """Links between asking texts and the others of one block of a bucket, enough to join all that are similar.

    Pairs of one class are passed over, also of a class that the block has just joined, and pairs that
    meet in an earlier band, where they are compared as well. Texts that are minor ask in some block
    themselves, so of two of them the lesser asks the greater.
    """
    label = np.unique(root, return_inverse=True)[1]
    shingle, weight = (np.concatenate([s[k] for s in sets]) for k in (0, 1))
    weight = weight.astype(np.float64)
    bounds = np.cumsum([0, *(len(s[0]) for s in sets)])
    names, place = np.unique(shingle, return_inverse=True)
    scratch = np.zeros(len(names))
    band = int(np.flatnonzero(bands[0] == bucket)[0])
    bar = slot_bar(least)
    answers = np.flatnonzero(~asks)
    out = []
    for x in np.flatnonzero(asks):
        y = answers[label[answers] != label[x]]
        y = y[(sketch[y] == sketch[x]).mean(axis=1) >= bar]
        y = y[~(minor[y] & (key[y] < key[x])) & ~(bands[y, :band] == bands[x, :band]).any(axis=1)]
        if not len(y):
            continue
        for k in y[similarities(x, y, place, shingle, weight, bounds, scratch, least) >= least - 1e-9]:
            if label[k] != label[x]:
                out.append((int(min(key[x], key[k])), int(max(key[x], key[k]))))
                label[label == label[k]] = label[x]
    return out


def compared_in_blocks(rest: DataFrame, sketches: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """(a, b): links that join all similar texts of large buckets, from rest (bucket, key, root, major, n, open).

    Members outside the largest class of a bucket are dealt over blocks of about BLOCK, all members over
    as many parts, and each block meets each part in a group of its own, of bounded size.
    """
    blocks, parts = (F.ceil(F.col(c) / BLOCK).cast("int") for c in ("open", "n"))
    dealt = lambda seed, into: F.pmod(F.xxhash64("key", F.lit(seed)), into).cast("int")
    every = rest.select("bucket", "key", "root", F.explode(F.sequence(F.lit(0), blocks - 1)).alias("i"), dealt(1, parts).alias("c"), F.lit(False).alias("asks"), (F.col("root") != F.col("major")).alias("minor"))
    asking = rest.filter("root <> major").select("bucket", "key", "root", dealt(2, blocks).alias("i"), F.explode(F.sequence(F.lit(0), parts - 1)).alias("c"), F.lit(True).alias("asks"), F.lit(True).alias("minor"))
    ddl = "a long, b long"
    schema = arrow_schema(ddl)

    def work(t: pa.Table) -> pa.Table:
        joined = lambda c, kind: np.frombuffer(b"".join(t.column(c).to_pylist()), dtype=kind)
        flag = lambda c: np.asarray(t.column(c).to_pylist(), dtype=bool)
        texts = [(np.frombuffer(s, dtype=np.uint64), np.frombuffer(w, dtype=np.int32)) for s, w in zip(t.column("shingles").to_pylist(), t.column("weights").to_pylist(), strict=True)]
        bands = np.asarray(t.column("bands").combine_chunks().flatten()).reshape(t.num_rows, -1)
        found = block_links(t.column("bucket")[0].as_py(), flag("asks"), flag("minor"), t.column("key").to_numpy(), t.column("root").to_numpy(), joined("sketch", np.uint16).reshape(t.num_rows, -1), bands, texts, least)
        return pa.table([pa.array([x[k] for x in found], pa.int64()) for k in (0, 1)], schema=schema)

    wanted = rest.select("key").distinct()
    load = sketches.join(wanted, "key", "left_semi").join(sets, "key")
    return every.union(asking).join(load, "key").select("bucket", "i", "c", "key", "root", "asks", "minor", "sketch", "bands", "shingles", "weights").groupBy("bucket", "i", "c").applyInArrow(work, ddl)


def bucket_members(texts: DataFrame) -> DataFrame:
    """(bucket, key, n, leader), written, for every band of texts (key, bands) that another text has, too.

    n: texts of the bucket; leader: the one whose key hashes least. The hash does not depend on the bucket,
    so a text leads in all its buckets and pairs with leaders repeat.
    """
    bucketed = texts.select("key", F.explode("bands").alias("bucket"))
    shared = bucketed.groupBy("bucket").agg(F.count("*").alias("n"), F.min_by("key", F.xxhash64("key", F.lit(0))).alias("leader")).filter("n > 1")
    return materialise(bucketed.join(shared, "bucket").select("bucket", "key", "n", "leader"), "members")


def links(sized: DataFrame, sketches: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """(node, root) of texts that are linked to another one, from `bucket_members` and sketches (key, sketch, bands).

    Every two texts that share a bucket are compared unless they are in one class already. Buckets of at
    most SMALL members are expanded into pairs. In larger ones every member is first compared with a
    leader, and where very many comparisons are open with LEADERS further ones, in rounds that go on while
    they halve what is open. What is still open is compared in blocks that give only the links that join
    classes, so a class of n alike texts is never expanded into rows of pairs.
    """
    large = sized.filter(F.col("n") > SMALL).select("bucket", "key")
    met = sized.filter(F.col("n") <= SMALL).groupBy("bucket").agg(F.collect_list("key").alias("keys"))  # at most SMALL
    every = met.select(F.explode(F.expr("flatten(transform(keys, x -> transform(filter(keys, y -> y > x), y -> named_struct('a', x, 'b', y))))")).alias("p")).select("p.a", "p.b")
    led = sized.filter((F.col("n") > SMALL) & (F.col("key") != F.col("leader"))).select(F.least("key", "leader").alias("a"), F.greatest("key", "leader").alias("b"))

    def proved(pairs: DataFrame) -> DataFrame:
        every_pair = materialise(pairs, "pairs")
        some = materialise(promising(every_pair, of_pairs(sketches, every_pair), least), "promising")
        found = materialise(verified(some, of_pairs(sets, some), least), "links")
        discard(every_pair, some)
        return found

    def between_classes(pairs: DataFrame, roots: DataFrame) -> DataFrame:
        """Pairs of different classes with the roots ra and rb of their texts."""
        for k in "ab":
            pairs = pairs.join(roots.select(F.col("node").alias(k), F.col("root").alias(f"r{k}")), k, "left").withColumn(f"r{k}", F.coalesce(f"r{k}", k))
        return pairs.filter("ra <> rb")

    def with_links(roots: DataFrame, more: DataFrame) -> DataFrame:
        """The roots after further links, which are discarded with the old roots."""
        joined = materialise(between_classes(more, roots).select(F.col("ra").alias("a"), F.col("rb").alias("b")).distinct(), "joined")
        discard(more)
        if not joined.limit(1).count():
            discard(joined)
            return roots
        # Only classes that a new link joins are renamed; texts that were alone until now are added.
        step = components(joined)
        new = step.select(F.col("node").alias("root"), F.col("root").alias("new"))
        renamed = roots.select("node", "root").join(new, "root", "left").select("node", F.coalesce("new", "root").alias("root"))
        added = new.select(F.col("root").alias("node"), F.col("new").alias("root")).join(roots.select("node"), "node", "left_anti")
        both = materialise(renamed.union(added), "roots")
        discard(joined, step, roots)
        return both

    def still_open(roots: DataFrame) -> tuple[DataFrame, int, int]:
        """Members of large buckets with several classes, their number, and the comparisons that are open there."""
        classed = large.join(roots.select(F.col("node").alias("key"), "root"), "key", "left").select("bucket", "key", F.coalesce("root", "key").alias("root"))
        counts = classed.groupBy("bucket", "root").agg(F.count("*").alias("m")).groupBy("bucket").agg(F.max_by("root", F.struct("m", "root")).alias("major"), F.count("*").alias("classes"), F.sum("m").alias("n"), (F.sum("m") - F.max("m")).alias("open"))
        rest = materialise(classed.join(counts.filter("classes > 1"), "bucket"), "rest")
        total = rest.agg(F.count("*").alias("n"), F.coalesce(F.sum("open"), F.lit(0)).alias("open")).first()
        return rest, total["n"], total["open"]

    found = proved(every.union(led).distinct())
    roots = components(found)
    discard(found)
    rest, n, comparisons = still_open(roots)
    seed, before = 1, 2 * comparisons
    while comparisons > OPEN * n and 2 * comparisons <= before:
        pairs = leader_pairs(rest, rest.filter("root <> major"), list(range(seed, seed + LEADERS)))
        roots = with_links(roots, proved(between_classes(pairs, roots).select("a", "b")))
        discard(rest)
        seed, before = seed + LEADERS, comparisons
        rest, n, comparisons = still_open(roots)
    if n:
        roots = with_links(roots, materialise(compared_in_blocks(rest, sketches, sets, least), "links"))
    discard(rest)
    return roots


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = LEAST) -> DataFrame:
    """(row, id, class_id, class_size, kept) for every row.

    class_id is the least id of the class; kept marks one row of each class, that with this id (the
    first, where ids repeat). Texts with equal word sequences are one text from the start and need no
    comparison. Texts without words are alone. Null ids come last and are represented by null.
    """
    rows = with_row_key(df.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), "row")
    return classes_of(rows, least)


def classes_of(rows: DataFrame, least: float) -> DataFrame:
    """`near_duplicates` of (row, id, text)."""
    base = materialise(band_keys(rows), "signatures")
    has = F.size("bands") > 0
    # A text is named by its first row: one key for each distinct word sequence.
    texts = base.filter(has).groupBy("d1", "d2").agg(F.min("row").alias("key"), F.first("bands").alias("bands"), F.first("sketch").alias("sketch"))
    texts = materialise(texts, "texts")
    members = bucket_members(texts)
    # Texts outside these buckets need no sets; a few that the map cannot tell apart are worked out in vain.
    wanted, _ = split_hits(rows.select("row", "text"), "row", members.select(F.col("key").alias("row")))
    sets = materialise(wanted.select(F.col("row").alias("d1"), F.lit(0).cast("long").alias("d2"), "text").transform(shingle_sets).select(F.col("d1").alias("key"), "shingles", "weights"), "sets")
    roots = links(members, texts.select("key", "sketch", "bands"), sets, least)
    discard(members, sets)
    named = texts.select("d1", "d2", "key").join(roots.select(F.col("node").alias("key"), "root"), "key", "left").select("d1", "d2", F.coalesce("root", "key").alias("root"))
    row_root = base.filter(has).select("row", "id", "d1", "d2").join(named, ["d1", "d2"]).select("row", "id", "root")
    row_root = materialise(row_root.union(base.filter(~has).select("row", "id", F.col("row").alias("root"))), "classes")
    discard(base, texts, roots)
    order = F.struct(F.col("id").isNull().alias("none"), F.col("id"), F.col("row"))
    classes = row_root.groupBy("root").agg(F.min(order).alias("first"), F.count("*").alias("class_size"))
    return row_root.join(classes, "root").select("row", "id", F.col("first.id").alias("class_id"), "class_size", (F.col("row") == F.col("first.row")).alias("kept"))


def keep_one(docs: DataFrame, least: float = LEAST) -> DataFrame:
    """Rows, with all their columns, of which one is left for each class."""
    key = free_name(docs, "__row")
    keyed = with_row_key(docs, key)
    classes = classes_of(keyed.select(F.col(key).alias("row"), F.col("doc_id").cast("long").alias("id"), "text"), least)
    gone = materialise(classes.filter(~F.col("kept")).select(F.col("row").alias(key)), "gone")
    hit, other = split_hits(keyed, key, gone)  # only texts that may go are moved
    own = [F.col(f"`{c}`") for c in docs.columns]
    return hit.join(gone, key, "left_anti").select(*own).union(other.select(*own))


def op9_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, class_id, class_size, kept."""
    return near_duplicates(documents(spark, sf_dir)).select(F.col("id").alias("doc_id"), "class_id", "class_size", "kept")
