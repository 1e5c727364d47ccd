"""Pieces of the operators against plain Python."""

import math
import random
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from shroudset.llm import langid, lm_scoring, minhash, packing, quality, suffix_dedup, textops
from shroudset.llm.bpe import default_vocabulary, encoder
from shroudset.llm.fingerprint import canonical, digest, likeness
from shroudset.llm.textops import word_hashes

PATH = default_vocabulary()


@pytest.fixture(scope="module")
def reference():
    return Tokenizer.from_file(PATH)


TEXTS = ["", " ", "a", "don't WE'LL it's 12345 ab12", "<|endoftext|>x<|startoftext|> <|ENDOFTEXT|>", "ÀÉ é é x y", "ΑΣ ΟΔΟΣ İ ß ﬁ", "日本語テキスト 😀😀!!", "\x1cab\x1d \x85z", "a" * 3000, "ab" * 2000, "'S'T''re", "̀abc ́", "x   ", "!?#$%" * 50, "\n\t\r\x0b\x0c", "the the\nthe"]


def test_encoding_is_that_of_the_library(reference):
    enc = encoder(PATH)
    for text, ids in zip(TEXTS, enc.encode_batch([t.encode() for t in TEXTS]), strict=True):
        want = reference.encode(text, add_special_tokens=False).ids
        assert ids.tolist() == want, text
        assert enc.decode(ids) == reference.decode(want, skip_special_tokens=False)


@given(st.lists(st.text(max_size=60), max_size=8))
@settings(max_examples=150, deadline=None)
def test_encoding_of_any_text(texts):
    own = Tokenizer.from_file(PATH) if not hasattr(test_encoding_of_any_text, "t") else test_encoding_of_any_text.t
    test_encoding_of_any_text.t = own
    got = encoder(PATH).encode_batch([t.encode() for t in texts])
    assert [g.tolist() for g in got] == [own.encode(t, add_special_tokens=False).ids for t in texts]


def test_verification_agrees_with_exact_merging():
    bpe = encoder(PATH).bpe
    rng = random.Random(2)
    words = ["".join(rng.choice("aeinorstht") for _ in range(rng.randint(1, 14))).encode() for _ in range(3000)]
    ids, bounds = bpe.encode_words(words)
    for k, w in enumerate(words):
        symbols = [*w[:-1], 256 + w[-1]]
        assert ids[bounds[k] : bounds[k + 1]].tolist() == bpe._exact(symbols)
    assert 0 < bpe.n_exact < bpe.n_words


def test_word_hashes_split_at_ascii_white_space():
    texts = [b"", b"a", b"a b a", "x y z".encode(), b"w " * 10, b"q" * 50_000]
    h, bounds = word_hashes(texts)
    words = [t.split() for t in texts]
    assert np.diff(bounds).tolist() == [len(w) for w in words]
    seen = {}
    for word, value in zip((w for ws in words for w in ws), h.tolist(), strict=True):
        assert seen.setdefault(word, value) == value
    assert len(set(seen.values())) == len(seen)


def test_long_texts_are_cut_at_white_space(monkeypatch):
    from shroudset.llm import textops

    rng = random.Random(0)
    text = b" ".join(bytes(rng.choice(b"abc") for _ in range(rng.randint(1, 30))) for _ in range(4000))
    whole = word_hashes([text, b"a b"])
    monkeypatch.setattr(textops, "BLOCK_BYTES", 1000)
    parts = textops.word_hashes([text, b"a b"])
    assert np.array_equal(whole[0], parts[0]) and np.array_equal(whole[1], parts[1])


def test_canonical_form():
    assert canonical("  Ａb C\n") == canonical("ab c") == "ab c"
    assert canonical("STRASSE") == canonical("straße")
    assert canonical(None) == "" and digest("a") != digest("b") and likeness("a", "a") == 1.0 and likeness("a", "b") == 0.0


@given(st.lists(st.integers(0, 9000), min_size=1, max_size=40))
@settings(max_examples=80, deadline=None)
def test_packing_is_a_partition_without_padding(lengths):
    pieces = packing.assign(np.asarray(lengths), 4096)
    by_doc, by_seq = {}, {}
    for d, start, n, seq, offset in pieces:
        assert n > 0
        by_doc.setdefault(d, []).append((start, n))
        by_seq.setdefault(seq, []).append((offset, n))
    for d, n in enumerate(lengths):
        at = 0
        for start, size in sorted(by_doc.get(d, [])):
            assert start == at
            at += size
        assert at == n
    for parts in by_seq.values():
        at = 0
        for offset, size in sorted(parts):
            assert offset == at
            at += size
        assert at <= 4096 and (at == 4096 or at & (at - 1) == 0)
    assert sorted(by_seq) == list(range(len(by_seq)))


def test_packing_balances_cost():
    rng = np.random.default_rng(0)
    lengths = rng.integers(50, 1500, 800)
    pieces = packing.assign(lengths, 4096)
    cost = {}
    for _, _, n, seq, _ in pieces:
        cost[seq] = cost.get(seq, 0) + n + n * n / 4096
    full = [c for s, c in cost.items()]
    first_fit = np.asarray(full)
    assert first_fit.std() / first_fit.mean() < 0.25


def test_repeated_words_by_brute_force():
    rng = random.Random(3)
    texts = [b" ".join(rng.choice([b"a", b"b", b"c"]) for _ in range(rng.randint(0, 60))) for _ in range(60)]
    h, bounds = word_hashes(texts)
    got = quality.repeated_words(h, bounds)
    for t, n in zip(texts, got.tolist(), strict=True):
        w = t.split()
        windows = [tuple(w[k : k + 8]) for k in range(len(w) - 7)]
        covered = {k + j for k, x in enumerate(windows) if windows.count(x) > 1 for j in range(8)}
        assert n == len(covered)


def test_probability_jaccard_and_its_estimate():
    rng = np.random.default_rng(0)
    for _ in range(15):
        universe = np.sort(rng.choice(1 << 40, 40, replace=False).astype(np.uint64))
        a, b = (np.sort(rng.choice(universe, 25, replace=False)) for _ in range(2))
        wa, wb = rng.integers(1, 6, 25), rng.integers(1, 6, 25)
        da, db = dict(zip(a.tolist(), wa.tolist(), strict=True)), dict(zip(b.tolist(), wb.tolist(), strict=True))
        want = sum(1 / sum(max(da.get(e, 0) / da[d], db.get(e, 0) / db[d]) for e in set(da) | set(db)) for d in set(da) & set(db))
        got = minhash.probability_jaccard(a, wa, b, wb)
        assert got == pytest.approx(want)
        s = minhash.signatures(np.concatenate([a, b]), np.concatenate([wa, wb]), np.asarray([0, 25, 50]), slots=4000)
        assert (s[0] == s[1]).mean() == pytest.approx(want, abs=0.05)


def test_signature_with_early_stop_equals_all_arrivals():
    rng = np.random.default_rng(4)
    shingle, weight = rng.integers(1, 1 << 60, 30).astype(np.uint64), rng.integers(1, 4, 30)
    both = minhash.signatures(np.concatenate([shingle, shingle]), np.concatenate([weight, weight]), np.asarray([0, 30, 60]), 16)
    assert (both[0] == both[1]).all() and (both != 0).all()
    none = minhash.signatures(shingle[:0], weight[:0], np.asarray([0, 0]), 16)
    assert (none == 0).all()


def test_mergesort_orders_suffixes():
    rng = random.Random(5)
    contexts = [bytes(rng.choice(b"ab") for _ in range(rng.randint(3, 30))) for _ in range(77)]
    s = suffix_dedup.Suffixes(contexts)
    group = np.asarray([rng.randint(0, 3) for _ in contexts])
    offset = np.asarray([rng.randint(0, 2) for _ in contexts])
    order = s.mergesort(group, s.begin + offset, s.size - offset)
    keys = [(group[k], contexts[k][offset[k] :], k) for k in range(len(contexts))]
    assert [keys[k] for k in order] == sorted(keys)
    x, y = np.asarray([0, 3, 5]), np.asarray([1, 4, 6])
    most = np.minimum(s.size[x], s.size[y])
    for i, j, n in zip(x, y, s.extension(s.begin[x], s.begin[y], most).tolist(), strict=True):
        a, b = contexts[i], contexts[j]
        assert a[:n] == b[:n] and (n == min(len(a), len(b)) or a[n] != b[n])


def test_anchors_cover_every_string_once():
    rng = random.Random(6)
    texts = [bytes(rng.choice(b"abcd") for _ in range(n)) for n in (0, 19, 20, 21, 300)] + [b"xy" * 100, b"z" * 90]
    seen = {}
    for d, h, place, low, stop in suffix_dedup.anchors(texts, suffix_dedup.Bar("byte", 20, 6)):
        for row in zip(d.tolist(), h.tolist(), place.tolist(), low.tolist(), stop.tolist(), strict=True):
            for p in range(row[3], row[4] - 19):
                assert (row[0], p) not in seen and p <= row[2] <= p + 14
                seen[row[0], p] = (row[1], row[2] - p)
    assert len(seen) == sum(max(0, len(t) - 19) for t in texts)
    by_text = {}
    for (d, p), where in seen.items():
        assert by_text.setdefault(texts[d][p : p + 20], where) == where


def test_language_needs_letters():
    assert not langid.has_letter("12 .,-—") and langid.has_letter("1é") and langid.has_letter("日") and not langid.has_letter("")


def plain_grams(text):
    """Buckets of the n-grams of a text, one by one."""
    out = []
    codes = [ord(c) for c in f" {text.lower()} "]
    for k in range(len(codes)):
        h = 0
        for n in range(1, 4):
            if k + n <= len(codes):
                h = (h ^ codes[k + n - 1]) * 0x9E3779B1 & 0xFFFFFFFF
                h ^= h >> 15
                out.append((h * 0x85EBCA77 & 0xFFFFFFFF) >> 18)
    return out


def test_ngrams_do_not_cross_texts():
    texts = ["abc", "", "xyz", "Ä b"]
    found = {k: [] for k in range(4)}
    for at, n, parts in langid.grams(texts):
        assert (at, n) == (0, 4)
        for owner, bucket in parts:
            for o, b in zip(owner.tolist(), bucket.tolist(), strict=True):
                found[o].append(b)
    assert {k: sorted(v) for k, v in found.items()} == {k: sorted(plain_grams(t)) for k, t in enumerate(texts)}


def test_language_posteriors_against_dictionaries(spark):
    """Counts, smoothing, prior, evidence and argmax, from Python dictionaries."""
    rng = random.Random(3)
    rows = [(k, "".join(rng.choice("abcde " if k % 3 else "cdefg ") for _ in range(rng.randint(0, 90))), ("one" if k % 3 else "two") if k % 7 else None) for k in range(60)] + [(60, None, "one"), (61, "12 3", "two"), (62, "aé" * 40, None)]
    got = {r["doc_id"]: r for r in langid.language_ids(spark.createDataFrame(rows, "doc_id long, text string, lang string")).collect()}
    held = {i for i, _, _ in rows if zlib.crc32(str(i).encode()) % 4 == 2}
    counts, docs = {"one": {}, "two": {}}, {"one": 0, "two": 0}
    for i, t, lang in rows:
        if i not in held and t is not None and lang is not None:
            docs[lang] += 1
            for g in plain_grams(t):
                counts[lang][g] = counts[lang].get(g, 0) + 1
    for i, t, _ in rows:
        assert got[i]["held_out"] == (i in held)
        if t is None or not any(c.isalpha() for c in t):
            assert (got[i]["lang_pred"], got[i]["score"]) == ("und", 0.0)
            continue
        found = plain_grams(t)
        logs = {}
        for lang in counts:
            total = sum(counts[lang].values()) + 0.5 * (1 << 14)
            logs[lang] = sum(math.log((counts[lang].get(g, 0) + 0.5) / total) for g in found) * min(1.0, 40 / len(found)) + math.log(docs[lang] / sum(docs.values()))
        best = max(sorted(logs), key=logs.get)
        assert got[i]["lang_pred"] == best
        assert abs(got[i]["score"] - 1 / sum(math.exp(v - logs[best]) for v in logs.values())) < 1e-3


def test_quality_logits_against_single_features():
    """Words, pairs of words and n-grams, counted one by one; blocks and neighbours change nothing."""
    rng = np.random.default_rng(2)
    weights = rng.normal(0, 1, quality.SIZE + 1)
    texts = [b"One two one two three", b"", b" \n", b"ab", b"x", b"one two " * 30]
    hashes, bounds = textops.word_hashes(texts)
    whole = quality.logits(texts, hashes, bounds, weights)
    for k, t in enumerate(texts):
        h = [int(x) for x in textops.word_hashes([t])[0]]
        want, words = weights[-1], [x >> 49 for x in h]
        words += [int(textops.mix64(np.asarray([(a * 0x9E3779B97F4A7C15 + b) % 2**64], dtype=np.uint64))[0]) >> 49 for a, b in zip(h[:-1], h[1:], strict=True)]
        grams = []
        low = t.lower()
        for j in range(len(low) - 3):
            g = 0
            for c in low[j : j + 4]:
                g = (g * 0x01000193 & 0xFFFFFFFF) ^ (c * 0x9E3779B1 & 0xFFFFFFFF)
            grams.append((g >> 17) + (1 << 15))
        for kind in (words, grams):
            want += 30 * sum(weights[x] for x in kind) / max(len(kind), 1)
        assert abs(whole[k] - want) < 1e-9
        index, value = quality.sparse_features(t)
        assert abs(weights[index] @ value + weights[-1] - want) < 1e-4


def test_quality_blocks(monkeypatch):
    texts = [bytes(range(97, 97 + n)) * 3 for n in (0, 1, 7, 20)]
    hashes, bounds = textops.word_hashes(texts)
    weights = np.random.default_rng(1).normal(0, 1, quality.SIZE + 1)
    whole = quality.logits(texts, hashes, bounds, weights)
    monkeypatch.setattr(quality, "BLOCK_BYTES", 5)
    assert np.allclose(quality.logits(texts, hashes, bounds, weights), whole)


def test_words_of_long_texts_keep_their_places(monkeypatch):
    texts = [b"  one  two\nthree ", b"", b"four five six seven eight", b"x" * 40]
    whole = textops.word_spans(texts)
    monkeypatch.setattr(textops, "BLOCK_BYTES", 6)
    for a, b in zip(whole, textops.word_spans(texts), strict=True):
        assert a.tolist() == b.tolist()
    _, first, last, bounds = whole
    assert [texts[2][x:y] for x, y in zip(first[bounds[2] : bounds[3]], last[bounds[2] : bounds[3]], strict=True)] == texts[2].split()


def test_model_probabilities_are_normalised():
    rng = np.random.default_rng(0)
    rows, many = 9000, lm_scoring.OWN_CONTEXTS + lm_scoring.ENDINGS
    some = lambda n: rng.normal(0, 0.5, (n, lm_scoring.DIMENSIONS)).astype(np.float32)
    m = lm_scoring.Model.of(lm_scoring.Parameters(some(many), some(many), some(rows), some(lm_scoring.ENDINGS), rng.normal(-6, 1, rows).astype(np.float32)), rng.integers(0, lm_scoring.ENDINGS, rows))
    for a, b in ((0, 0), (3, 700), (1000, 9)):
        logs = lm_scoring.log_class(m, np.arange(rows), np.full(rows, a), np.full(rows, b))
        assert np.exp(logs.astype(np.float64)).sum() == pytest.approx(1, abs=1e-3)


def test_classifier_learns_and_calibrates():
    rng = np.random.default_rng(1)
    rows, y = [], []
    for k in range(300):
        good = k % 3 > 0
        idx = rng.choice(500, 30, replace=False) + (0 if good else 400)
        rows.append((np.unique(idx), np.full(len(np.unique(idx)), 1.0)))
        y.append(float(good))
    w = quality.train(rows, np.asarray(y))
    z = np.asarray([w[-2] * (w[i].sum() + w[quality.SIZE]) + w[-1] for i, _ in rows])
    assert ((z > 0) == (np.asarray(y) > 0)).mean() > 0.9
    neutral = quality.train([], np.zeros(0))
    assert neutral[-1] > 0 and (neutral[: quality.SIZE] == 0).all()


def test_bands_miss_few_pairs_at_the_threshold():
    assert (1 - minhash.LEAST**minhash.ROWS) ** minhash.BANDS < 1e-4


def test_quality_is_fitted_on_few_labels_of_both_classes():
    rows = [(np.asarray([k % 2]), np.asarray([quality.SCALE])) for k in range(6)]
    w = quality.train(rows, np.asarray([k % 2 for k in range(6)], dtype=float))
    assert w[1] > 0 > w[0]
