"""BPE encoding and decoding by speculation and verification.

A greedy longest match over the vocabulary proposes the tokens of a word. A proposal is the true
encoding exactly when each token encodes to itself and every two neighbours are compatible, that is,
when no merge across their boundary would have come first. Both tests are array operations over all
distinct pairs of a batch; only words with a failing pair are merged exactly, with a heap.
"""

from __future__ import annotations

import hashlib
import heapq
import json
from collections import defaultdict
from collections.abc import Iterator
from itertools import chain

import ahocorasick
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from shroudset.llm.textops import BLOCK_BYTES, arrow_schema, batch_texts, documents, slices

#: White-space-separated chunks whose encoding a task remembers; the memory is emptied when full and at
#: the end of a task, since workers live on.
CACHE_CHUNKS = 400_000

#: Words of up to so many bytes are merged exactly in one array, longer ones with a heap.
WIDE = 40

#: Size of the table of merge pairs, as a power of two.
SLOT_BITS = 20

#: Pre-token pattern of the vocabulary file (fixed value), with its white space spelled out for text
#: below U+0250 and the line feed, which ends a chunk here, as a token of its own.
LATIN_PRETOKENS = r"\n|'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\x09-\x0D\x20\x85\xA0\p{L}\p{N}]+"


def byte_level_alphabet() -> dict[str, int]:
    """Printable stand-in character of each byte in byte-level vocabularies."""
    printable = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(printable)]
    return {chr(b): b for b in printable} | {chr(256 + k): b for k, b in enumerate(rest)}


class WordBpe:
    """Vocabulary with word ends, read from a tokenizer file.

    A word is written as a string of base symbols: byte b as chr(b), its last byte as chr(256 + b).
    """

    def __init__(self, path: str) -> None:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model, alphabet = spec["model"], byte_level_alphabet()
        self.suffix = model.get("end_of_word_suffix") or "</w>"
        vocab: dict[str, int] = model["vocab"]
        self.size = max([*vocab.values(), *(t["id"] for t in spec["added_tokens"])]) + 1
        self.strings = [""] * self.size
        for s, i in vocab.items():
            self.strings[i] = s
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        for s, i in self.special.items():
            self.strings[i] = s

        def symbols(token: str) -> str:
            if token.endswith(self.suffix) and len(token) > len(self.suffix):
                *head, last = (alphabet[c] for c in token[: -len(self.suffix)])
                return "".join(map(chr, head)) + chr(256 + last)
            return "".join(chr(alphabet[c]) for c in token)

        self.base = np.full(512, -1, dtype=np.int64)
        by_symbols = {symbols(s): i for s, i in vocab.items() if s not in self.special}
        for s, i in by_symbols.items():
            if len(s) == 1:
                self.base[ord(s)] = i
        # rank: position of the merge that makes a token; -1 for base symbols. left, right: its parts.
        self.rank = np.full(self.size, -1, dtype=np.int64)
        self.left = np.full(self.size, -1, dtype=np.int64)
        self.right = np.full(self.size, -1, dtype=np.int64)
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self.merges: dict[tuple[int, int], tuple[int, int]] = {}
        keys, ranks = [], []
        for r, (a, b) in enumerate(merges):
            i, x, y = vocab[a + b], vocab[a], vocab[b]
            if self.rank[i] < 0:
                self.rank[i], self.left[i], self.right[i] = r, x, y
            self.merges.setdefault((x, y), (r, i))
            keys.append(x * self.size + y)
            ranks.append(r)
        order = np.argsort(keys, kind="stable")
        self.pair_keys, self.pair_ranks = np.asarray(keys)[order], np.asarray(ranks)[order]
        self.made_by = np.asarray([vocab[a + b] for a, b in merges], dtype=np.int64)
        # A table over hashed pairs answers most rank lookups at once; crowded slots fall back to bisection.
        slot = ((self.pair_keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - SLOT_BITS)).astype(np.int64)
        self.slots = np.full(1 << SLOT_BITS, len(merges), dtype=np.int32)
        self.slots[slot] = np.arange(len(merges), dtype=np.int32)
        self.crowded = np.bincount(slot, minlength=1 << SLOT_BITS) > 1
        self.by_slot_key = np.append(self.pair_keys, -1)
        self.by_slot_rank = np.append(self.pair_ranks, np.iinfo(np.int32).max).astype(np.int32)
        self.tree = ahocorasick.Automaton()
        for s, i in by_symbols.items():
            self.tree.add_word(s, len(s) << 32 | i)
        self.tree.make_automaton()
        ids = np.arange(self.size)
        made = self.rank >= 0
        self.whole = np.ones(self.size, dtype=bool)
        self.whole[made] = self._free_boundary(self.left[made], self.right[made], self.rank[made])
        for i in ids[made][np.argsort(self.rank[made])]:  # parts come before what is made of them
            self.whole[i] &= self.whole[self.left[i]] & self.whole[self.right[i]]
        self.n_words = self.n_exact = 0

    def _free_boundary(self, a: np.ndarray, b: np.ndarray, until: np.ndarray) -> np.ndarray:
        """Whether no merge across the boundary of a|b comes before merge `until`.

        Goes back in time from the finished tokens to base symbols. What touches the boundary is
        undone newest first; each state lasts until the merge that ends it, and a merge of the two
        neighbours that ranks before that end would have happened. Merges of equal rank run from the
        left, so one across the boundary precedes one on its right and follows one on its left.
        """
        a, b, until = a.copy(), b.copy(), until.copy()
        free = np.ones(len(a), dtype=bool)
        live = np.arange(len(a))
        while len(live):
            x, y = a[live], b[live]
            clash = self._pair_rank(x, y) < until[live]
            free[live[clash]] = False
            live, x, y = live[~clash], x[~clash], y[~clash]
            rx, ry = self.rank[x], self.rank[y]
            on = (rx >= 0) | (ry >= 0)
            live, x, y, rx, ry = live[on], x[on], y[on], rx[on], ry[on]
            undo_left = rx > ry
            until[live] = np.where(undo_left, rx, ry + 1)
            a[live] = np.where(undo_left, self.right[x], x)
            b[live] = np.where(undo_left, y, self.left[y])
        return free

    def _exact(self, symbols: list[int]) -> list[int]:
        """Merging in rank order with a heap and a linked list: n log n for a word of n bytes."""
        ids = self.base[symbols].tolist()
        n = len(ids)
        before, after = list(range(-1, n - 1)), list(range(1, n + 1))
        heap = [(m[0], k, ids[k], ids[k + 1], m[1]) for k in range(n - 1) if (m := self.merges.get((ids[k], ids[k + 1])))]
        heapq.heapify(heap)
        while heap:
            _, k, x, y, made = heapq.heappop(heap)
            j = after[k]
            if ids[k] != x or j >= n or ids[j] != y:
                continue
            ids[k], ids[j] = made, -1
            after[k] = after[j]
            if after[k] < n:
                before[after[k]] = k
            for p, q in ((before[k], k), (k, after[k])):
                if p >= 0 and q < n and (m := self.merges.get((ids[p], ids[q]))):
                    heapq.heappush(heap, (m[0], p, ids[p], ids[q], m[1]))
        return [i for i in ids if i >= 0]

    def encode_words(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Token ids of all words, none of which holds a line feed, and the bounds of each word's own."""
        if not words:
            return np.zeros(0, dtype=np.int64), np.zeros(1, dtype=np.int64)
        data = np.frombuffer(b"\n".join(words) + b"\n", dtype=np.uint8)
        ends = np.flatnonzero(data == 10)
        codes = data.astype(np.uint16)
        codes[ends - 1] += 256
        codes = codes[data != 10]
        lengths = np.diff(ends, prepend=-1) - 1
        stops = np.cumsum(lengths)
        found = np.asarray([v for _, v in self.tree.iter_long(codes.tobytes().decode("utf-16-le"))], dtype=np.int64)
        ids = found & 0xFFFFFFFF
        reach = np.cumsum(found >> 32)
        bounds = np.concatenate([[0], np.searchsorted(reach, stops, side="left") + 1])
        if not len(reach) or reach[-1] != stops[-1] or not np.array_equal(reach[bounds[1:] - 1], stops):
            return self._exact_batch(codes, stops - lengths, lengths)  # the match left a gap: no proposal to verify
        owner = np.repeat(np.arange(len(words)), np.diff(bounds))
        bad = np.zeros(len(words), dtype=bool)
        bad[owner[~self.whole[ids]]] = True
        inside = owner[1:] == owner[:-1]
        keys, back = np.unique((ids[:-1] * self.size + ids[1:])[inside], return_inverse=True)
        fits = self._free_boundary(keys // self.size, keys % self.size, np.full(len(keys), np.iinfo(np.int32).max))
        bad[owner[1:][inside][~fits[back]]] = True
        self.n_words += len(words)
        self.n_exact += int(bad.sum())
        if not bad.any():
            return ids, bounds
        failed = np.flatnonzero(bad)
        merged, edges = self._exact_batch(codes, (stops - lengths)[failed], lengths[failed])
        sizes = np.diff(bounds)
        sizes[failed] = np.diff(edges)
        new = np.concatenate([[0], np.cumsum(sizes)])
        out = np.empty(new[-1], dtype=np.int64)
        good = ~bad[owner]
        out[(np.arange(len(ids)) - bounds[owner] + new[owner])[good]] = ids[good]
        out[np.arange(len(merged)) + np.repeat(new[failed] - edges[:-1], np.diff(edges))] = merged
        return out, new

    def _exact_batch(self, codes: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Exact merging of many words: each round does the next merge of every word at once."""
        long = {int(k): np.asarray(self._exact(codes[starts[k] : starts[k] + lengths[k]].tolist()), dtype=np.int64) for k in np.flatnonzero(lengths > WIDE)}
        sizes = lengths.copy()
        for k, row in long.items():
            sizes[k] = len(row)
        ordered = np.argsort(lengths, kind="stable")
        ordered = ordered[lengths[ordered] <= WIDE]
        found = []
        for at in range(0, len(ordered), 8192):  # words of like length together
            some = ordered[at : at + 8192]
            matrix = self._merge_matrix(gather(codes, starts[some], lengths[some]), lengths[some])
            keep = matrix >= 0
            sizes[some] = keep.sum(axis=1)
            found.append((some, matrix[keep]))
        edges = np.concatenate([[0], np.cumsum(sizes)])
        out = np.empty(edges[-1], dtype=np.int64)
        for some, flat in found:
            n = sizes[some]
            out[np.arange(len(flat)) + np.repeat(edges[some] - (np.cumsum(n) - n), n)] = flat
        for k, row in long.items():
            out[edges[k] : edges[k + 1]] = row
        return out, edges

    def _merge_matrix(self, codes: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """Rows of base symbols become rows of tokens; -1 marks places merged away or beyond the end."""
        n, width = len(lengths), int(lengths.max())
        places = np.arange(width + 1)
        inside = places[None, :] < lengths[:, None]
        ids = np.full((n, width + 1), -1, dtype=np.int64)
        ids[inside] = self.base[codes]
        after = np.minimum(np.tile(places + 1, (n, 1)), width)
        before = np.tile(places - 1, (n, 1))
        rank = np.full(ids.shape, np.iinfo(np.int32).max, dtype=np.int32)
        pairs = inside[:, 1:]
        rank[:, :-1][pairs] = self._pair_rank(ids[:, :-1][pairs], ids[:, 1:][pairs])
        live = np.arange(n)
        while len(live):
            best = rank[live].argmin(axis=1)
            r = rank[live, best]
            on = r < np.iinfo(np.int32).max
            live, best, r = live[on], best[on], r[on]
            if not len(live):
                break
            gone = after[live, best]
            ids[live, best], ids[live, gone] = self.made_by[r], -1
            rank[live, gone] = np.iinfo(np.int32).max
            follow = after[live, gone]
            after[live, best] = follow
            before[live, follow] = best
            new = ids[live, best]
            rank[live, best] = self._pair_rank(new, ids[live, follow])
            prior = before[live, best]
            has = prior >= 0
            rank[live[has], prior[has]] = self._pair_rank(ids[live[has], prior[has]], new[has])
        return ids

    def _pair_rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of merging a and b, the largest int32 where there is none (or b is -1, the end)."""
        keys = a * self.size + b
        slot = ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - SLOT_BITS)).astype(np.int64)
        at = self.slots[slot]
        out = self.by_slot_rank[at]
        miss = self.by_slot_key[at] != keys
        shared = miss & self.crowded[slot]
        out[miss] = np.iinfo(np.int32).max
        if shared.any():
            k = keys[shared]
            p = np.minimum(np.searchsorted(self.pair_keys, k), len(self.pair_keys) - 1)
            out[shared] = np.where(self.pair_keys[p] == k, self.pair_ranks[p], np.iinfo(np.int32).max)
        out[b < 0] = np.iinfo(np.int32).max
        return out


class Encoder:
    """Whole-text encoder: splits at ASCII white space and remembers chunks (see CACHE_CHUNKS).

    No pre-token spans white space, and normalisation composes nothing across it, so chunks are independent.
    """

    def __init__(self, path: str) -> None:
        self.bpe = WordBpe(path)
        own = Tokenizer.from_file(path)
        self.normalise, self.pre = own.normalizer.normalize_str, own.pre_tokenizer.pre_tokenize_str
        self.alphabet = byte_level_alphabet()
        self.latin_words = regex.compile(LATIN_PRETOKENS)
        self.specials = regex.compile("|".join(regex.escape(s) for s in self.bpe.special) or r"(?!)")
        self.unusual = regex.compile("|".join([r"[^\x00-\u024F]", *(regex.escape(s) for s in self.bpe.special)]))
        self.forget()

    def forget(self) -> None:
        self.known: dict[bytes, int] = {}
        self.flat = np.zeros(1 << 16, dtype=np.uint32)
        self.starts = np.zeros(1 << 14, dtype=np.int64)
        self.sizes = np.zeros(1 << 14, dtype=np.int64)
        self.used = 0

    def _pretokens(self, chunk: bytes) -> list[bytes | int]:
        """By the library's own rules: words as bytes, special tokens as ids."""
        out: list[bytes | int] = []
        text, at = chunk.decode("utf-8", "replace"), 0
        for m in [*self.specials.finditer(text), None]:
            part = text[at : m.start() if m else len(text)]
            if part:
                out += [bytes(self.alphabet[c] for c in w) for w, _ in self.pre(self.normalise(part))]
            if m:
                out.append(self.bpe.special[m.group()])
                at = m.end()
        return out

    def _learn(self, chunks: list[bytes]) -> None:
        """Encodes new chunks. Those of Latin letters alone are split by one pattern, others by the library."""
        whole = b"\n".join(chunks).decode("utf-8", "replace")
        others: list[bytes] = []
        if self.unusual.search(whole):
            others = [c for c in chunks if self.unusual.search(c.decode("utf-8", "replace"))]
            apart = set(others)
            chunks = [c for c in chunks if c not in apart]
            whole = b"\n".join(chunks).decode("utf-8", "replace")
        found = self.latin_words.findall(whole.lower() + "\n") if chunks else []
        distinct = {w: k for k, w in enumerate(dict.fromkeys(["\n", *found]))}
        marks = np.fromiter(map(distinct.__getitem__, found), dtype=np.int64, count=len(found))
        ends = np.flatnonzero(marks == 0)
        counts = np.diff(ends, prepend=-1) - 1
        uses = marks[marks != 0] - 1
        words = {w.encode(): k for k, w in enumerate(list(distinct)[1:])}
        more, special, rest = [], [], []
        chunks = chunks + others
        for chunk in others:
            pre = self._pretokens(chunk)
            rest.append(len(pre))
            for w in pre:
                if isinstance(w, int):
                    special.append(len(uses) + len(more))
                    more.append(w)
                else:
                    more.append(words.setdefault(w, len(words)))
        uses, counts = np.concatenate([uses, np.asarray(more, dtype=np.int64)]), np.concatenate([counts, np.asarray(rest, dtype=np.int64)])
        ids, bounds = self.bpe.encode_words(list(words))
        is_special = np.zeros(len(uses), dtype=bool)
        is_special[special] = True
        word = np.where(is_special, 0, uses)
        begin = bounds[word]
        size = np.where(is_special, 1, np.append(bounds[1:], bounds[-1])[word] - begin)
        begin[is_special] = 0
        flat = gather(ids, begin, size).astype(np.uint32) if len(ids) else np.zeros(int(size.sum()), dtype=np.uint32)
        flat[(np.cumsum(size) - size)[is_special]] = uses[is_special]
        upto = np.concatenate([[0], np.cumsum(size)])
        edges = np.concatenate([[0], np.cumsum(counts)])
        n = len(self.known)
        self.flat, self.starts, self.sizes = (grown(a, m) for a, m in ((self.flat, self.used + len(flat)), (self.starts, n + len(chunks)), (self.sizes, n + len(chunks))))
        self.flat[self.used : self.used + len(flat)] = flat
        self.starts[n : n + len(chunks)] = self.used + upto[edges[:-1]]
        self.sizes[n : n + len(chunks)] = upto[edges[1:]] - upto[edges[:-1]]
        self.used += len(flat)
        self.known.update(zip(chunks, range(n, n + len(chunks)), strict=True))

    def encode_batch(self, texts: list[bytes]) -> list[np.ndarray]:
        """uint32 ids of each text."""
        out: list[np.ndarray] = []
        group: list[bytes] = []
        size = 0
        for t in texts:
            if group and size + len(t) > BLOCK_BYTES:
                out += self._encode_group(group)
                group, size = [], 0
            group.append(t)
            size += len(t)
        return out + self._encode_group(group)

    def _encode_group(self, texts: list[bytes]) -> list[np.ndarray]:
        if len(self.known) > CACHE_CHUNKS:
            self.forget()
        parts = [t.split() for t in texts]
        # Chunks get numbers within the group first: that table is small, the memory of chunks is not.
        local: defaultdict[bytes, int] = defaultdict()
        local.default_factory = local.__len__
        numbers = np.fromiter(map(local.__getitem__, chain.from_iterable(parts)), dtype=np.int64, count=sum(map(len, parts)))
        missing = [c for c in local if c not in self.known]
        if missing:
            self._learn(missing)
        rows = np.fromiter(map(self.known.__getitem__, local), dtype=np.int64, count=len(local))[numbers]
        sizes = self.sizes[rows]
        flat = gather(self.flat, self.starts[rows], sizes)
        upto = np.concatenate([[0], np.cumsum(sizes)])
        edges = np.cumsum([0, *map(len, parts)])
        return [flat[upto[a] : upto[b]] for a, b in zip(edges[:-1], edges[1:], strict=True)]

    def decode(self, ids: np.ndarray) -> str:
        """The file has no decoder, so token strings are joined with a space, as the library does."""
        return " ".join(map(self.bpe.strings.__getitem__, ids.tolist()))


def gather(flat: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Concatenation of flat[starts[i] : starts[i] + sizes[i]]."""
    total = int(sizes.sum())
    if not total:
        return flat[:0]
    shift = starts - (np.cumsum(sizes) - sizes)
    return flat[np.arange(total) + np.repeat(shift, sizes)]


def grown(a: np.ndarray, n: int) -> np.ndarray:
    if n <= len(a):
        return a
    out = np.zeros(max(n, 2 * len(a)), dtype=a.dtype)
    out[: len(a)] = a
    return out


_ENCODERS: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One for each worker process and file."""
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def default_vocabulary() -> str:
    from shroudset import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def encode(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, ids array<int>) of every row; null or empty text: no ids. Narrow: no shuffle."""
    ddl = f"`{id_col}` {df.schema[id_col].dataType.simpleString()}, ids array<int>"
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for b in slices(batches):
            rows = enc.encode_batch(batch_texts(b.column(1)))
            edges = np.cumsum([0, *map(len, rows)]).astype(np.int32)
            flat = np.concatenate(rows).astype(np.int32)
            ids = pa.ListArray.from_arrays(pa.array(edges), pa.array(flat)).cast(schema[1].type)
            yield pa.RecordBatch.from_arrays([b.column(0).cast(schema[0].type), ids], schema=schema)
        enc.forget()

    return df.select(id_col, text_col).mapInArrow(work, ddl)


def decode(df: DataFrame, path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(id, text) of every row of ids; null ids: empty text."""
    ddl = f"`{id_col}` {df.schema[id_col].dataType.simpleString()}, text string"
    schema = arrow_schema(ddl)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        for b in batches:
            texts = [enc.decode(np.asarray(ids or [], dtype=np.int64)) for ids in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0).cast(schema[0].type), pa.array(texts, pa.string())], schema=schema)

    return df.select(id_col, ids_col).mapInArrow(work, ddl)


DIGEST_DDL = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def encode_digests(df: DataFrame, path: str) -> DataFrame:
    """Encoding and decoding of every whole text, as counts and digests."""
    schema = arrow_schema(DIGEST_DDL)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        numerals = [str(k) for k in range(enc.bpe.size)]
        for b in slices(batches):
            n, of_ids, of_text = [], [], []
            for ids in enc.encode_batch(batch_texts(b.column(1))):
                n.append(len(ids))
                of_ids.append(hashlib.sha256(" ".join(map(numerals.__getitem__, ids.tolist())).encode()).hexdigest())
                of_text.append(hashlib.sha256(enc.decode(ids).encode("utf-8")).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(of_ids, pa.string()), pa.array(of_text, pa.string())], schema=schema)
        enc.forget()

    return df.select(F.col("doc_id").cast("long"), "text").mapInArrow(work, DIGEST_DDL)


def op4_bpe(spark: SparkSession, sf_dir: str, path: str | None = None) -> DataFrame:
    return encode_digests(documents(spark, sf_dir), path or default_vocabulary())
