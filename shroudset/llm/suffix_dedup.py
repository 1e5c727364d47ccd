"""Removal of repeated passages by a hash-compared suffix sort.

Every byte that lies in a string of a given length which also starts elsewhere is removed; a length is a
number of bytes or of words, see `Bar`. Two equal strings contain the same least-hashed gram at the same
place, so the suffixes to be compared are those at these anchors; only anchors whose gram occurs twice are
kept, with the text around them. Equal texts around an anchor are folded, by their bytes; the others meet
in one task and are mergesorted as suffixes: prefix polynomial hashes and a binary search give the common
extension of two suffixes, so a comparison costs a logarithm of their length. Where neighbours extend far
enough, the suffixes at all their strings are sorted in the same way, and strings whose neighbour in suffix
order extends over their whole length are repeated. Their bytes are compared at last, so that a collision
of hashes removes nothing.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from shroudset.llm.textops import BLOCK_BYTES, POWERS, arrow_schema, batch_texts, byte_values, discard, documents, free_name, materialise, mix64, prefix_hash, release_memory, slices, span_hash, split_hits, with_row_key, word_spans


@dataclass(frozen=True)
class Bar:
    """What counts as a repeated string: `length` bytes, or `length` words with what lies between them.

    gram: bytes or words of the grams that anchor strings.
    """

    unit: str
    length: int
    gram: int


#: Repeated strings of op10, and passages of the pipeline stage.
BYTES, PASSAGES = Bar("byte", 400, 64), Bar("word", 50, 8)

#: Distinct texts around one anchor that are sorted together in a task. The strings of more common anchors
#: are sorted by a shuffle instead, see `common_runs`; the result is the same.
TOGETHER = 20_000

#: Bytes of texts around anchors that a task remembers to fold equal ones; what it forgets is folded later.
REMEMBERED = 1 << 25

#: Copies of the table of repeated string digests, one for each part of the strings.
SALTS = 16

#: Words that are anchored at a time.
WORD_BLOCK = 1 << 20

_VALUES = byte_values(23)
_PLACE = np.uint64((1 << 24) - 1)
_U64 = np.uint64


def window_least(values: np.ndarray, width: int) -> np.ndarray:
    """Least of values[p : p + width] for every p: running minima of blocks from both sides."""
    n = len(values) - width + 1
    padded = np.full(-(-len(values) // width) * width, np.iinfo(np.uint64).max, dtype=np.uint64)
    padded[: len(values)] = values
    blocks = padded.reshape(-1, width)
    ahead = np.minimum.accumulate(blocks, axis=1).reshape(-1)
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(back[:n], ahead[width - 1 : width - 1 + n])


def periodic(prefix: np.ndarray, at: np.ndarray, gram: int) -> np.ndarray:
    """Whether the gram at each place repeats with a period of at most half its length."""
    out = np.zeros(len(at), dtype=bool)
    for p in range(1, gram // 2 + 1):
        out |= span_hash(prefix, at, at + gram - p) == span_hash(prefix, at + p, at + gram)
    return out


def periodic_everywhere(data: np.ndarray, gram: int) -> np.ndarray:
    """The same for all places of a buffer, by counting unequal bytes for each period."""
    n = len(data) - gram + 1
    out = np.zeros(max(0, n), dtype=bool)
    for p in range(1, gram // 2 + 1 if n > 0 else 0):
        unequal = np.concatenate([[0], np.cumsum(data[p:] != data[:-p], dtype=np.int32)])
        out |= unequal[gram - p : gram - p + n] == unequal[:n]
    return out


def byte_anchors(texts: list[bytes], length: int, gram: int) -> Iterator[tuple[np.ndarray, ...]]:
    """(text, gram hash, place of the gram, start of the first and end of the last string it anchors), in parts.

    Each string of `length` bytes belongs to the leftmost gram of least hash in it, so equal strings have
    equal anchors at equal offsets. Grams of a short period come after all others: a repeated word would
    otherwise give an anchor at every repeat, and one anchor to all texts that repeat it. Long texts are handled in parts that overlap by length - 1 bytes.
    """
    group: list[tuple[int, int, bytes]] = []
    held = 0

    def find() -> tuple[np.ndarray, ...]:
        data = np.frombuffer(b"".join(t for _, _, t in group), dtype=np.uint8)
        sizes = np.asarray([len(t) for _, _, t in group])
        begin = np.cumsum(sizes) - sizes
        prefix = prefix_hash(data, _VALUES)
        n = len(data) - gram + 1
        hashes = span_hash(prefix, np.arange(n), np.arange(gram, gram + n))
        packed = ((hashes >> _U64(1)) & ~_PLACE) | np.arange(n, dtype=np.uint64)
        part = np.repeat(np.arange(len(group)), sizes)
        starts = np.flatnonzero(np.arange(n - length + gram) + length <= (begin + sizes)[part[: n - length + gram]])
        of = part[starts]
        place = (window_least(packed, length - gram + 1)[starts] & _PLACE).astype(np.int64)
        dull = np.zeros(len(group), dtype=bool)
        distinct = place[np.flatnonzero(np.diff(place, prepend=-1))]
        dull[part[distinct[periodic(prefix, distinct, gram)]]] = True
        if dull.any():  # only texts in which a periodic gram was least can change when those grams come last
            some = np.flatnonzero(dull[part])
            inner = data[some]
            flags = periodic_everywhere(inner, gram)
            at = some[: len(flags)][flags]
            packed[at[at < n]] |= _U64(1 << 63)
            place = (window_least(packed, length - gram + 1)[starts] & _PLACE).astype(np.int64)
        new = np.flatnonzero(np.concatenate([[True], (place[1:] != place[:-1]) | (of[1:] != of[:-1])])) if len(starts) else np.zeros(0, dtype=np.int64)
        last = starts[np.append(new[1:], len(starts)) - 1] if len(new) else new
        of = of[new]
        shift = np.asarray([s for _, s, _ in group])[of] - begin[of]
        return np.asarray([d for d, _, _ in group])[of], hashes[place[new]].view(np.int64), place[new] + shift, starts[new] + shift, last + shift + length

    for d, text in enumerate(texts):
        for at in range(0, max(1, len(text) - length + 1), BLOCK_BYTES):
            part = text[at : at + BLOCK_BYTES + length - 1]
            if len(part) < length:
                continue
            if group and held + len(part) > BLOCK_BYTES:
                yield find()
                group, held = [], 0
            group.append((d, at, part))
            held += len(part)
    if group:
        yield find()


def word_anchors(texts: list[bytes], length: int, gram: int) -> Iterator[tuple[np.ndarray, ...]]:
    """The same for strings and grams of words. A gram is known by its words, whatever lies between them."""
    hashes, first, last, bounds = word_spans(texts)
    owner = np.repeat(np.arange(len(texts)), np.diff(bounds))
    for x in range(0, len(hashes) - length + 1, WORD_BLOCK):
        words, of = hashes[x : x + WORD_BLOCK + length - 1], owner[x : x + WORD_BLOCK + length - 1]
        n = len(words) - gram + 1
        key = np.zeros(n, dtype=np.uint64)
        for k in range(gram):
            key = key * _U64(0x9E3779B97F4A7C15) + words[k : k + n]
        key = mix64(key)
        packed = ((key >> _U64(1)) & ~_PLACE) | np.arange(n, dtype=np.uint64)
        for p in range(1, gram // 2 + 1):
            unequal = np.concatenate([[0], np.cumsum(words[p:] != words[:-p], dtype=np.int32)])
            packed[unequal[gram - p : gram - p + n] == unequal[:n]] |= _U64(1 << 63)
        starts = np.flatnonzero(of[: len(words) - length + 1] == of[length - 1 :])
        if not len(starts):
            continue
        place = (window_least(packed, length - gram + 1)[starts] & _PLACE).astype(np.int64)
        new = np.flatnonzero(np.concatenate([[True], (place[1:] != place[:-1]) | (of[starts[1:]] != of[starts[:-1]])]))
        final = starts[np.append(new[1:], len(starts)) - 1]
        yield of[starts[new]], key[place[new]].view(np.int64), first[x + place[new]], first[x + starts[new]], last[x + final + length - 1]


def anchors(texts: list[bytes], bar: Bar) -> Iterator[tuple[np.ndarray, ...]]:
    find = byte_anchors if bar.unit == "byte" else word_anchors
    return find(texts, bar.length, min(bar.gram, bar.length))


def strings_of(contexts: list[bytes], bar: Bar) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(context, first byte, bytes) of all strings of contexts, each of which begins and ends with one."""
    if bar.unit == "byte":
        count = np.asarray([len(c) - bar.length + 1 for c in contexts], dtype=np.int64)
        own = np.repeat(np.arange(len(contexts)), count)
        start = np.arange(len(own)) - np.repeat(np.cumsum(count) - count, count)
        return own, start, np.full(len(own), bar.length, dtype=np.int64)
    _, first, last, bounds = word_spans(contexts)
    owner = np.repeat(np.arange(len(contexts)), np.diff(bounds))
    at = np.flatnonzero(owner[: len(owner) - bar.length + 1] == owner[bar.length - 1 :])
    return owner[at], first[at], last[at + bar.length - 1] - first[at]


class Suffixes:
    """Contexts in one buffer with their prefix hashes; suffixes are compared by hash."""

    def __init__(self, contexts: list[bytes]) -> None:
        self.text = b"".join(contexts)
        self.data = np.frombuffer(self.text, dtype=np.uint8)
        self.size = np.asarray([len(c) for c in contexts], dtype=np.int64)
        self.begin = np.cumsum(self.size) - self.size
        # Powers run within a context, so that few are needed however long the buffer is.
        self.place = (np.arange(len(self.data)) - np.repeat(self.begin, self.size)).astype(np.int32)
        self.up, self.down = POWERS.upto(int(self.size.max()) + 1)
        self.prefix = np.zeros(len(self.data) + 1, dtype=np.uint64)
        np.cumsum(_VALUES[self.data] * self.up[self.place], out=self.prefix[1:])

    def span(self, start: np.ndarray, length: np.ndarray) -> np.ndarray:
        """Hash of the bytes from a place in a context, at most to its end."""
        at = self.place[np.minimum(start, len(self.place) - 1)]
        return mix64((self.prefix[start + length] - self.prefix[start]) * self.down[at])

    def extension(self, a: np.ndarray, b: np.ndarray, most: np.ndarray) -> np.ndarray:
        """Longest common prefix, up to `most`, of the suffixes at a and at b."""
        low, high = np.zeros(len(a), dtype=np.int64), most.copy()
        while True:
            open_ = np.flatnonzero(low < high)
            if not len(open_):
                return low
            middle = (low[open_] + high[open_] + 1) // 2
            same = self.span(a[open_], middle) == self.span(b[open_], middle)
            low[open_] = np.where(same, middle, low[open_])
            high[open_] = np.where(same, high[open_], middle - 1)

    def before(self, at: np.ndarray, left: np.ndarray, p: np.ndarray, q: np.ndarray) -> np.ndarray:
        """Whether suffix p sorts before q: by bytes, a prefix before what it begins, then by number."""
        most = np.minimum(left[p], left[q])
        common = self.extension(at[p], at[q], most)
        last = len(self.data) - 1
        byte_p, byte_q = self.data[np.minimum(at[p] + common, last)], self.data[np.minimum(at[q] + common, last)]
        by_size = (left[p] < left[q]) | ((left[p] == left[q]) & (p < q))
        return np.where(common >= most, by_size, byte_p < byte_q)

    def mergesort(self, group: np.ndarray, at: np.ndarray, left: np.ndarray) -> np.ndarray:
        """Order of suffixes at[i] of left[i] bytes, group by group. Runs of a group double; an element's place
        in the merged run is its own rank plus its rank in the sister run, found by bisection for all
        elements of all groups at once."""
        order = np.argsort(group, kind="stable")
        first, size = group_ranges(group[order])
        begin, end = np.repeat(first, size), np.repeat(first + size, size)
        run = 1
        while run < size.max():
            place = np.flatnonzero(end - begin > run)
            head, inside = begin[place], place - begin[place]
            low = np.minimum(head + ((inside // run) ^ 1) * run, end[place])
            start, high = low.copy(), np.minimum(low + run, end[place])
            while True:
                open_ = np.flatnonzero(low < high)
                if not len(open_):
                    break
                middle = (low[open_] + high[open_]) // 2
                lower = self.before(at, left, order[middle], order[place[open_]])
                low[open_] = np.where(lower, middle + 1, low[open_])
                high[open_] = np.where(lower, high[open_], middle)
            merged = order.copy()
            merged[head + (inside // (2 * run)) * (2 * run) + inside % run + (low - start)] = order[place]
            order, run = merged, 2 * run
        return order

    def neighbours(self, group: np.ndarray, at: np.ndarray, left: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Pairs of suffixes next to each other in suffix order of their group, with their common extension."""
        order = self.mergesort(group, at, left)
        pair = np.flatnonzero(group[order[1:]] == group[order[:-1]])
        p, q = order[pair], order[pair + 1]
        return p, q, self.extension(at[p], at[q], np.minimum(left[p], left[q]))


def group_ranges(ordered: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First place and size of each run of equal values."""
    first = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]])) if len(ordered) else np.zeros(0, dtype=np.int64)
    return first, np.diff(np.append(first, len(ordered)))


def repeated_in_groups(group: np.ndarray, offset: np.ndarray, contexts: list[bytes], bar: Bar) -> list[list[tuple[int, int]]]:
    """For each context the byte ranges of its strings that another context of its group has, too.

    group: anchor; offset: place of the anchor in the context. Contexts of a group differ from each other.
    Only strings at the same distance from the anchor are compared: equal strings have it in the same place.
    """
    n = len(contexts)
    runs: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    if n < 2:
        return runs
    s = Suffixes(contexts)
    # A context can share a string only if a neighbour in suffix order extends far enough past the anchor.
    p, q, near = s.neighbours(group, s.begin + offset, s.size - offset)
    best = np.full(n, -1, dtype=np.int64)
    np.maximum.at(best, p, near)
    np.maximum.at(best, q, near)
    likely = np.flatnonzero(best >= 0)
    if not len(likely):
        return runs
    own, shift, size = strings_of([contexts[k] for k in likely], bar)
    own = likely[own]
    least = np.full(n, np.iinfo(np.int64).max)
    np.minimum.at(least, own, shift + size)  # where the first string of a context ends
    able = best[own] >= least[own] - offset[own]
    own, shift, size = own[able], shift[able], size[able]
    if not len(own):
        return runs
    by = np.lexsort((offset[own] - shift, group[own]))
    g, d = group[own][by], (offset[own] - shift)[by]
    kind = np.empty(len(own), dtype=np.int64)
    kind[by] = np.cumsum(np.concatenate([[0], (g[1:] != g[:-1]) | (d[1:] != d[:-1])]))
    where = s.begin[own] + shift
    a, b, common = s.neighbours(kind, where, size)
    same = (common >= size[a]) & (size[a] == size[b])
    a, b = a[same], b[same]
    swap = where[a] > where[b]
    a, b = np.where(swap, b, a), np.where(swap, a, b)
    ordered = np.lexsort((b - a, a))
    a, b = a[ordered], b[ordered]
    hit = np.zeros(len(own), dtype=bool)
    if len(a):
        # Pairs that go on together are compared as one stretch of bytes.
        fresh = np.concatenate([[True], (np.diff(a) != 1) | (np.diff(b) != 1) | (own[a[1:]] != own[a[:-1]]) | (own[b[1:]] != own[b[:-1]])])
        edges = np.append(np.flatnonzero(fresh), len(a))
        head, tail = edges[:-1], edges[1:] - 1
        spans = ((where[x[head]].tolist(), (where[x[tail]] + size[x[tail]]).tolist()) for x in (a, b))
        if all(s.text[x:y] == s.text[v:w] for (x, y), (v, w) in zip(*(zip(*ab, strict=True) for ab in spans), strict=True)):
            hit[a] = hit[b] = True
        else:  # a collision: equal bytes decide for every string of the task
            seen: dict[tuple[int, bytes], int] = {}
            for k, (x, z, c) in enumerate(zip(where.tolist(), size.tolist(), kind.tolist(), strict=True)):
                twin = seen.setdefault((c, s.text[x : x + z]), k)
                if twin != k:
                    hit[k] = hit[twin] = True
    edge = np.flatnonzero(hit)
    if len(edge):
        fresh = np.concatenate([[True], (np.diff(edge) != 1) | (own[edge[1:]] != own[edge[:-1]])])
        ends = edge[np.append(np.flatnonzero(fresh)[1:], len(edge)) - 1]
        for o, x, y in zip(own[edge[fresh]].tolist(), shift[edge[fresh]].tolist(), (shift + size)[ends].tolist(), strict=True):
            runs[o].append((x, y))
    return runs


ANCHOR_DDL = "doc long, bar int, anchor long, place int, low int, stop int"
CONTEXT_DDL = "anchor long, bar int, offset int, rep long, doc long, low int, body binary"
RUN_DDL = "rep long, begin int, end int"
SPAN_DDL = "doc long, bar int, start int, stop int"


def common_runs(bodies: DataFrame, bars: tuple[Bar, ...]) -> DataFrame:
    """Runs of repeated strings at very common anchors: strings meet by their 256-bit digests, not their anchors.

    No task gets a group as a whole: counts combine in the tasks, and the way back to the places is a join
    whose other side is salted. A digest stands for the bytes; work is linear in the strings.
    """
    ddl = "digest binary, rep long, begin int, end int"
    schema = arrow_schema(ddl)

    def digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 64):
                part = b.slice(at, 64)
                texts, reps = part.column(2).to_pylist(), part.column(1).to_numpy()
                for number, bar in enumerate(bars):
                    chosen = np.flatnonzero(part.column(0).to_numpy() == number)
                    own, shift, size = strings_of([texts[k] for k in chosen], bar)
                    own = chosen[own]
                    mark = bytes([number])
                    found = [hashlib.sha256(mark + texts[o][x : x + z]).digest() for o, x, z in zip(own.tolist(), shift.tolist(), size.tolist(), strict=True)]
                    yield pa.RecordBatch.from_arrays([pa.array(found, schema[0].type), pa.array(reps[own]), pa.array(shift.astype(np.int32)), pa.array((shift + size).astype(np.int32))], schema=schema)

    strings = materialise(bodies.select("bar", "rep", "body").mapInArrow(digests, ddl), "strings")
    twice = strings.groupBy("digest").agg(F.count("*").alias("n")).filter("n > 1").select("digest", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    salted = strings.withColumn("salt", F.pmod(F.hash("rep", "begin"), F.lit(SALTS)))
    runs = materialise(salted.join(twice, ["digest", "salt"], "left_semi").select("rep", "begin", "end"), "runs")
    discard(strings)
    return runs


def repeated_spans(rows: DataFrame, bars: tuple[Bar, ...] = (BYTES,), together: int = TOGETHER) -> DataFrame:
    """(doc, bar, start, stop): byte ranges, possibly overlapping, of repeated strings in rows (doc, text).

    bar: number of the bar that they reach. doc must be unique. Strings never cross texts; a string may
    repeat within its text.
    """
    schema = arrow_schema(ANCHOR_DDL)

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            docs, texts = b.column(0).to_numpy(), batch_texts(b.column(1))
            for number, bar in enumerate(bars):
                for d, anchor, *places in anchors(texts, bar):
                    yield pa.RecordBatch.from_arrays([pa.array(docs[d]), pa.array(np.full(len(d), number, dtype=np.int32)), pa.array(anchor), *(pa.array(c.astype(np.int32)) for c in places)], schema=schema)

    found = materialise(rows.select("doc", "text").mapInArrow(find, ANCHOR_DDL), "anchors")
    several = found.groupBy("anchor", "bar").agg(F.count("*").alias("n")).filter("n > 1").select("anchor", "bar")
    # Written before it is grouped by text: a skewed join is split at run time only where it ends a stage.
    repeated = materialise(found.join(several, ["anchor", "bar"]), "places")
    discard(found)
    lists = repeated.groupBy("doc").agg(F.collect_list(F.struct("anchor", "bar", "place", "low", "stop")).alias("at"))
    context_schema = arrow_schema(CONTEXT_DDL)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The text around each anchor, under a number that equal ones of a task share; its bytes go along the
        first two times, for whether it occurs twice is all that the comparison has to know."""
        known: dict[tuple[int, int, int, bytes], list[int]] = {}
        held, number = 0, TaskContext.get().partitionId() << 40
        for b in slices(batches):
            texts, docs = batch_texts(b.column(1)), b.column(0).to_numpy()
            at = b.column(2)
            flat = at.flatten()
            of = np.repeat(np.arange(len(texts)), np.diff(at.offsets.to_numpy()))
            columns = [flat.field(k).to_numpy() for k in range(5)]
            for x in range(0, len(of), 8192):  # what lies around anchors is longer than the text
                anchor, bar, place, low, stop = (c[x : x + 8192] for c in columns)
                reps, body = [], []
                for key in zip(anchor.tolist(), bar.tolist(), (place - low).tolist(), [texts[d][p:q] for d, p, q in zip(of[x : x + 8192].tolist(), low.tolist(), stop.tolist(), strict=True)], strict=True):
                    entry = known.get(key)
                    if entry is None:
                        if held > REMEMBERED:
                            known.clear()
                            held = 0
                        number += 1
                        held += len(key[3]) + 200
                        entry = known[key] = [number, 0]
                    entry[1] += 1
                    reps.append(entry[0])
                    body.append(key[3] if entry[1] <= 2 else None)
                yield pa.RecordBatch.from_arrays([pa.array(anchor), pa.array(bar), pa.array(place - low), pa.array(reps, pa.int64()), pa.array(docs[of[x : x + 8192]]), pa.array(low), pa.array(body, context_schema[6].type)], schema=context_schema)

    hit, _ = split_hits(rows.select("doc", "text"), "doc", repeated.select("doc"))
    contexts = materialise(hit.join(lists, "doc").select("doc", "text", "at").mapInArrow(cut, CONTEXT_DDL), "contexts")
    discard(repeated)
    bodies = contexts.filter("body IS NOT NULL")
    run_schema = arrow_schema(RUN_DDL)

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by anchor; whole groups are taken together until they fill a block."""
        held: list[pa.RecordBatch] = []
        size = 0
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            size += b.nbytes
            if size > 2 * BLOCK_BYTES:
                table, size = pa.Table.from_batches(held), 0
                keys = table.column(0).to_numpy()
                edge = int(np.searchsorted(keys, keys[-1]))  # where the last, perhaps unfinished, group begins
                if edge:
                    yield from solve(table.slice(0, edge))
                held = table.slice(edge).to_batches()
        if held:
            yield from solve(pa.Table.from_batches(held))
        release_memory()

    def solve(table: pa.Table) -> Iterator[pa.RecordBatch]:
        anchor, bar, offset, rep = (table.column(k).to_numpy() for k in range(4))
        kinds: dict[tuple[int, int, int, bytes], int] = {}
        kind = np.asarray([kinds.setdefault(k, len(kinds)) for k in zip(anchor.tolist(), bar.tolist(), offset.tolist(), table.column(4).to_pylist(), strict=True)])
        first = np.full(len(kinds), len(kind))
        np.minimum.at(first, kind, np.arange(len(kind)))
        copies, texts = np.bincount(kind), [k[3] for k in kinds]
        # What occurs twice is repeated as a whole. The rest needs a comparison if its anchor has another text.
        runs = [[(0, len(t))] if c > 1 else [] for t, c in zip(texts, copies.tolist(), strict=True)]
        for number, b in enumerate(bars):
            some = np.flatnonzero(bar[first] == number)
            _, which, sizes = np.unique(anchor[first[some]], return_inverse=True, return_counts=True)
            single = np.bincount(which, copies[some] == 1, minlength=len(sizes)) > 0
            some = some[(sizes > 1)[which] & single[which]]
            some = some[np.argsort(anchor[first[some]], kind="stable")]
            for part in parts(anchor[first[some]], 8 * BLOCK_BYTES // 600):
                chosen = some[part]
                got = repeated_in_groups(anchor[first[chosen]], offset[first[chosen]].astype(np.int64), [texts[k] for k in chosen], b)
                for k, r in zip(chosen.tolist(), got, strict=True):
                    runs[k] = runs[k] or r
        out = [(r, *x) for r, k in dict(zip(rep.tolist(), kind.tolist(), strict=True)).items() for x in runs[k]]
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), run_schema, strict=True)], schema=run_schema)

    def parts(which: np.ndarray, most: int) -> Iterator[slice]:
        """Cuts of rows ordered by group into ranges of whole groups of about `most` rows."""
        edges = np.append(np.flatnonzero(np.concatenate([[True], which[1:] != which[:-1]])), len(which)) if len(which) else np.zeros(0, dtype=np.int64)
        at = 0
        for k in range(1, len(edges)):
            if k == len(edges) - 1 or edges[k + 1] - at > most:
                yield slice(at, int(edges[k]))
                at = int(edges[k])

    columns = ("anchor", "bar", "offset", "rep", "body")
    common = materialise(bodies.groupBy("anchor", "bar").agg(F.count("*").alias("n")).filter(F.col("n") > together).select("anchor", "bar"), "common")
    very_common = bool(common.limit(1).count())
    met = (bodies.join(common, ["anchor", "bar"], "left_anti") if very_common else bodies).select(*columns)
    runs = materialise(met.repartition("anchor").sortWithinPartitions("anchor").mapInArrow(compare, RUN_DDL), "runs")
    if very_common:
        runs = runs.union(common_runs(bodies.join(common, ["anchor", "bar"], "left_semi").select(*columns), bars))
    out = contexts.select("rep", "bar", "doc", "low").join(runs, "rep").select("doc", "bar", (F.col("low") + F.col("begin")).alias("start"), (F.col("low") + F.col("end")).alias("stop"))
    spans = materialise(out, "spans")
    discard(contexts, common)
    return spans


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Maximal runs covered by byte ranges; ranges that touch become one run."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def without(text: bytes, runs: list[tuple[int, int]]) -> bytes:
    at, out = 0, []
    for a, b in runs:
        out.append(text[at:a])
        at = b
    out.append(text[at:])
    return b"".join(out)


def with_spans(df: DataFrame, bars: tuple[Bar, ...], together: int = TOGETHER) -> DataFrame:
    """All columns of df and a last one with (bar, start, stop) of the repeated strings in `text` (null: none).

    Only rows that may have some are joined with them; the text of the others is not moved.
    """
    key, out = free_name(df, "__row"), free_name(df, "__spans")
    keyed = with_row_key(df, key)
    spans = repeated_spans(keyed.select(F.col(key).alias("doc"), F.coalesce("text", F.lit("")).alias("text")), bars, together)
    lists = spans.distinct().groupBy(F.col("doc").alias(key)).agg(F.collect_list(F.struct("bar", "start", "stop")).alias(out))
    hit, other = split_hits(keyed, key, spans.select(F.col("doc").alias(key)))
    own = [F.col(f"`{c}`") for c in df.columns]
    found = hit.join(lists, key, "left").select(*own, F.col(out))
    return found.union(other.select(*own, F.lit(None).cast(found.schema[out].dataType).alias(out)))


REMOVED_DDL = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, n_passage_bytes long, n_passages long"


def removed(df: DataFrame, bar: Bar = BYTES, passages: Bar = PASSAGES, together: int = TOGETHER) -> DataFrame:
    """What `bar` removes from every document and the digest of what is left, one row for each row of df.

    n_passage_bytes and n_passages say how much, in how many maximal runs, lies in repeated strings of the
    second bar. Null text: empty. Repeated or null ids: each row for itself; equal texts are copies of each
    other. Other columns are not read. Empty table: no rows.
    """
    schema = arrow_schema(REMOVED_DDL)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            rows = []
            for text, spans in zip(batch_texts(b.column(1)), b.column(2).to_pylist(), strict=True):
                runs, more = (merged([(s["start"], s["stop"]) for s in spans or [] if s["bar"] == k]) for k in (0, 1))
                rows.append((len(text), sum(y - x for x, y in runs), len(runs), hashlib.sha256(without(text, runs)).hexdigest(), sum(y - x for x, y in more), len(more)))
            yield pa.RecordBatch.from_arrays([b.column(0), *(pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), list(schema)[1:], strict=True))], schema=schema)

    source = df.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return with_spans(source, (bar, passages), together).select("doc_id", "text", "__spans").mapInArrow(work, REMOVED_DDL)


def strip_repeats(docs: DataFrame, bar: Bar = PASSAGES) -> DataFrame:
    """Rows, with all their columns, without repeated passages in their text, every copy of them.

    Every row stays. Null text stays null, an empty one empty; rows of equal text are copies of each other.
    Where strings are of bytes, a cut inside a character leaves part of its bytes; those are dropped, too.
    """
    @F.pandas_udf("string")
    def cut(texts, spans):  # noqa: ANN001, ANN202
        import pandas as pd

        def one(text, ranges):  # noqa: ANN001, ANN202
            if text is None or ranges is None or not len(ranges):
                return text
            return without(text.encode(), merged([(s["start"], s["stop"]) for s in ranges])).decode("utf-8", "ignore")

        return pd.Series([one(t, r) for t, r in zip(texts, spans, strict=True)], dtype=object)

    joined = with_spans(docs, (bar,))
    spans = F.col(joined.columns[-1])
    fixed = F.when(spans.isNull(), F.col("text")).otherwise(cut("text", spans)).alias("text")
    return joined.select(*[fixed if c == "text" else F.col(f"`{c}`") for c in docs.columns])


def op10_suffix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id and the columns of `removed` for all documents."""
    return removed(documents(spark, sf_dir))
