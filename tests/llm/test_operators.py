"""Operators over small tables with every awkward case, against plain Python."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from tokenizers import Tokenizer

from shroudset.llm import bpe, chat, fingerprint, langid, lm_scoring, minhash, packing, quality, suffix_dedup, token_counts

DDL = "doc_id long, text string, lang string, source string, n_chars long, __row string, score string, fingerprint string, kept string, root string, key string"
PATH = bpe.default_vocabulary()


def corpus():
    rng = random.Random(11)
    word = lambda lang: "".join(rng.choice({"en": ["th", "er", "on", "ing", "wh"], "de": ["sch", "ei", "ung", "ge", "ü"]}[lang]) for _ in range(rng.randint(1, 4)))
    texts = []
    for k in range(60):
        lang = "en" if k % 3 else "de"
        texts.append((" ".join(word(lang) for _ in range(rng.randint(25, 160))) + "\n" + " ".join(word(lang) for _ in range(30)), lang))
    passage = " ".join(word("en") for _ in range(110))
    texts += [(texts[0][0], "de"), (texts[1][0], "en"), (texts[1][0], "en")]
    near = texts[5][0].split(" ")
    near[10] = "changed"
    texts += [(" ".join(near), "en")]
    texts += [(f"{texts[k][0]} {passage} {texts[k + 1][0]}", "en") for k in (20, 30, 40)]
    texts += [(None, None), ("", "en"), ("   \n", None), ("12 34 !?", "en"), ("word", "en"), ("é" * 900, "de"), ("ab " * 400, "en"), ("x" * 30000, None), ("same line\n" * 30, "en"), ("#$% <|endoftext|> a&b", "en")]
    rows = [(k, t, lang, "s", 0, "x", "x", "x", "x", "x", "x") for k, (t, lang) in enumerate(texts)]
    rows.append((None, "null id text with some words in it", "en", "s", 0, *"xxxxxx"))
    rows.append((7, texts[7][0], texts[7][1], "s", 0, *"xxxxxx"))  # a repeated row
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), DDL).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DDL)


def texts_of(docs):
    return [(r["doc_id"], r["text"] or "") for r in docs.select("doc_id", "text").collect()]


def test_lm_base_scores(docs):
    got = sorted(((r["doc_id"], r["n_tokens"], r["n_known"], r["train_tokens"], r["held_out"], r["base_score"], r["score"]) for r in lm_scoring.lm_scores(docs).collect()), key=repr)
    counts = Counter()
    for i, t in texts_of(docs):
        if zlib.crc32(("" if i is None else str(i)).encode()) % 10:
            counts.update([*t.encode().lower().split(), b""])
    n, v = sum(counts.values()), len(counts)
    want = []
    for i, t in texts_of(docs):
        w = [*t.encode().lower().split(), b""]
        want.append((i, len(w), sum(counts[x] > 0 for x in w), n, zlib.crc32(("" if i is None else str(i)).encode()) % 10 == 0, sum(math.log10((counts[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w)))
    want.sort(key=repr)
    assert [g[:5] for g in got] == [w[:5] for w in want]
    assert np.allclose([g[5] for g in got], [w[5] for w in want])
    assert all(g[6] < 0 and math.isfinite(g[6]) for g in got)


def test_lm_rare_words_come_from_the_join(docs, monkeypatch):
    full = {(r["doc_id"], r["n_tokens"]): r["base_score"] for r in lm_scoring.lm_scores(docs).collect()}
    monkeypatch.setattr(lm_scoring, "FREQUENT", 20)
    few = {(r["doc_id"], r["n_tokens"]): r["base_score"] for r in lm_scoring.lm_scores(docs).collect()}
    assert full.keys() == few.keys() and all(full[k] == pytest.approx(few[k]) for k in full)


def test_lm_scores_are_those_of_a_plain_softmax(docs, monkeypatch):
    monkeypatch.setattr(lm_scoring, "OWN_MOST", 30)
    training = docs.select("doc_id", "text")
    counts = lm_scoring.count_words(training).cache()
    vocab = lm_scoring.vocabulary(counts)
    p = lm_scoring.train(training, vocab)
    assert np.abs(p.near).max() > 0 and np.abs(p.own).max() > 0
    got = sorted((r["doc_id"] or -1, r["n_tokens"], round(r["score"], 1)) for r in lm_scoring.score(docs, counts, vocab, p).collect())
    c = {bytes(r["word"]): r["c"] for r in counts.collect()}
    mass = dict.fromkeys(range(vocab.own + lm_scoring.ENDINGS), 0.0) | {vocab.own + e: 0.1 for e in range(lm_scoring.ENDINGS)}
    for w, n in c.items():
        mass[vocab.row(w)] += n + 0.1
    target = (p.own + p.ending[vocab.ends]).astype(float)
    want = []
    for i, t in texts_of(docs):
        words, total = [b"", b"", *t.encode().lower().split(), b""], 0.0
        for far, near, w in zip(words, words[1:], words[2:], strict=False):
            logits = target @ (p.near[vocab.contexts[vocab.row(near)]] + p.far[vocab.contexts[vocab.row(far)]]) + p.bias
            total += logits[vocab.row(w)] - np.log(np.exp(logits).sum()) + math.log((c.get(w, 0) + 0.1) / mass[vocab.row(w)])
        want.append((i or -1, len(words) - 2, total / math.log(10)))
    want.sort()
    assert [g[:2] for g in got] == [w[:2] for w in want]
    assert np.allclose([g[2] for g in got], [w[2] for w in want], rtol=1e-4, atol=0.06)


def test_lm_scores_do_not_depend_on_the_layout(docs, monkeypatch):
    monkeypatch.setattr(lm_scoring, "SHARD_TOKENS", 2000)  # several replicas
    one, many = ({(r["doc_id"], r["n_tokens"]): r["score"] for r in lm_scoring.lm_scores(docs.repartition(n)).collect()} for n in (1, 7))
    assert one.keys() == many.keys() and all(one[k] == pytest.approx(many[k], abs=1e-6) for k in one)


def test_lm_beats_the_base_on_held_out_text(spark, medium):
    rows = lm_scoring.op1_lm(spark, medium).filter("held_out").collect()
    assert sum(r["score"] for r in rows) > sum(r["base_score"] for r in rows)


def test_fingerprints(docs):
    got = sorted((tuple(r) for r in fingerprint.edited_fingerprints(docs).collect()), key=repr)
    rows = [(i, t) for i, t in texts_of(docs)]
    assert len(got) == len(rows)
    plain = [(i, t) for i, t in rows if i is not None and i != 7]
    order = sorted(rows, key=lambda r: (r[0] is None, -(r[0] or 0)))
    by_id = {g[0]: g for g in got}
    for i, t in plain:
        at = max(k for k, r in enumerate(order) if r[0] == i)
        after = order[(at + 1) % len(order)][1]
        half = len(t) // 2
        edited = t[: len(t) - half] + after[:half]
        want = (i, len(t), hashlib.sha256(edited.encode()).hexdigest(), fingerprint.digest(fingerprint.canonical(t)), fingerprint.digest(fingerprint.canonical(edited)))
        assert by_id[i][:5] == want
        assert by_id[i][5] == float(fingerprint.canonical(t) == fingerprint.canonical(edited))


def test_exact_groups(docs):
    got = {}
    for r in fingerprint.exact_groups(docs).collect():
        got.setdefault(r["class_id"], []).append(r["doc_id"])
    want = {}
    for i, t in texts_of(docs):
        want.setdefault(fingerprint.canonical(t), []).append(i)
    key = lambda g: sorted(map(repr, g))
    assert sorted(map(key, got.values())) == sorted(map(key, want.values()))


def test_chat(spark):
    rows = [(1, 0, "user", "hi"), (2, 0, "user", "hi"), (2, 1, "assistant", "yes"), (3, 0, "user", "hi"), (3, 1, "assistant", "yes"), (3, 2, "user", None), (4, 0, "user", "hi"), (4, 1, "assistant", "no"), (5, 0, "user", "hi"), (5, 1, "assistant", "no"), (6, None, None, ""), (4, 1, "assistant", "no"), (None, 0, "user", "alone")]
    df = spark.createDataFrame([(*r, "x", "x") for r in rows], "conv_id long, turn long, role string, text string, digest string, rendered string")
    got = {(r["conv_id"], r["n_turns"], r["n_copies"]) for r in chat.maximal_conversations(df).collect()}
    assert got == {(3, 3, 1), (4, 2, 2), (6, 1, 1), (None, 1, 1)}
    assert chat.maximal_conversations(df.limit(0)).count() == 0


def test_chat_against_sql(spark, medium):
    import sys
    from pathlib import Path

    sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
    from compare import database, differences

    assert differences(spark, database(medium), chat.op3_chat, chat.OP3_SQL, medium) == ""


def test_bpe_digests_and_round_trip(docs):
    own = Tokenizer.from_file(PATH)
    got = sorted((tuple(r) for r in bpe.encode_digests(docs, PATH).collect()), key=repr)
    want = []
    for i, t in texts_of(docs):
        ids = own.encode(t, add_special_tokens=False).ids
        want.append((i, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(own.decode(ids, skip_special_tokens=False).encode()).hexdigest()))
    assert got == sorted(want, key=repr)
    back = sorted(((r["doc_id"], r["text"]) for r in bpe.decode(bpe.encode(docs, PATH), PATH).collect()), key=repr)
    assert back == sorted(((i, own.decode(own.encode(t, add_special_tokens=False).ids, skip_special_tokens=False)) for i, t in texts_of(docs)), key=repr)


@pytest.mark.parametrize(("block", "ranged"), [(64, True), (1000, False), (1 << 20, True)])
def test_token_counts(spark, docs, tmp_path, block, ranged):
    token_counts.write_flat_files(docs, PATH, f"{tmp_path}/flat")
    found = token_counts.separators(spark, f"{tmp_path}/flat", block=block, span=200, ranged=ranged)
    got = sorted(r["n_tokens"] for r in token_counts.scan(found, group=3).collect())
    own = Tokenizer.from_file(PATH)
    want = [own.encode(t, add_special_tokens=False).ids for _, t in texts_of(docs)]
    assert got == sorted(map(len, want))
    written = b"".join(f.read_bytes() for f in sorted((tmp_path / "flat").glob("part-*")))
    assert len(written) == 2 * sum(len(ids) + 1 for ids in want)


@pytest.mark.parametrize("ranged", [True, False])
def test_token_counts_of_flat_files(spark, tmp_path, ranged):
    streams = {"a.bin": [5, 9, 9, 7, 8, 9, 3], "b.bin": [9], "c.bin": [], "d e.bin": [1] * 50}
    for name, ids in streams.items():
        (tmp_path / name).write_bytes(np.asarray(ids, dtype="<u2").tobytes())
    (tmp_path / "b.bin").write_bytes(b"\x09\x00\x09")  # half an id at the end
    found = token_counts.separators(spark, str(tmp_path), end_id=9, dtype="<u2", block=4, span=8, ranged=ranged)
    names = {r["file"]: r["name"].rpartition("/")[2] for r in found.select("file", "name").distinct().collect()}
    got = sorted((names[r["file"]], r["document"], r["start"], r["n_tokens"], r["ended"]) for r in token_counts.scan(found, group=2).collect())
    assert got == [("a.bin", 0, 0, 1, True), ("a.bin", 1, 2, 0, True), ("a.bin", 2, 3, 2, True), ("a.bin", 3, 6, 1, False), ("b.bin", 0, 0, 0, True), ("d e.bin", 0, 0, 50, False)]


def test_token_counts_query(spark, small):
    got = {r["doc_id"]: r["n_tokens"] for r in token_counts.op5_token_counts(spark, small).collect()}
    want = {r["doc_id"]: r["n_tokens"] for r in bpe.op4_bpe(spark, small).collect()}
    assert got == want


def test_packing(docs):
    own = Tokenizer.from_file(PATH)
    want = Counter()
    for i, t in texts_of(docs):
        ids = [*own.encode(t, add_special_tokens=False).ids, 2]
        want[i, len(ids)] += 1
    rows = packing.pack(docs, PATH).collect()
    once = {r["doc_id"] for r in rows} - {7}
    ids_of = {i: np.asarray([*own.encode(t, add_special_tokens=False).ids, 2], dtype="<u4") for i, t in texts_of(docs)}
    for r in rows:
        part = ids_of[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert zlib.crc32(part.tobytes()) == r["ids_crc32"] and r["doc_tokens"] == len(ids_of[r["doc_id"]])
    for i in once:
        assert sum(r["length"] for r in rows if r["doc_id"] == i) == len(ids_of[i])
    assert packing.padding(packing.pack(docs, PATH)).first()["padding"] == 0


def test_quality_measures(docs, spark):
    model = quality.fit(docs, spark.createDataFrame([(k, int(k % 4 > 0), 0) for k in range(60)], "doc_id long, quality int, toxic int"))
    got = sorted((tuple(r) for r in quality.quality(docs, model).drop("quality", "kept").collect()), key=repr)
    want = []
    for i, t in texts_of(docs):
        w = t.encode().split()
        windows = Counter(tuple(w[k : k + 8]) for k in range(len(w) - 7))
        covered = {k + j for k in range(len(w) - 7) if windows[tuple(w[k : k + 8])] > 1 for j in range(8)}
        seen, copies = set(), 0
        for line in t.encode().split(b"\n"):
            if line.split():
                copies += line in seen
                seen.add(line)
        want.append((i, len(w), sum(len(x.decode()) for x in w), sum(c in "#*$%&|<>" for c in t), copies, len(covered), len(w) < 20 or 100 * len(covered) > 30 * len(w)))
    assert got == sorted(want, key=repr)
    rows = quality.quality(docs, model).collect()
    assert not any(r["kept"] and r["base_failed"] for r in rows)


def test_quality_on_held_out_labels(spark, medium):
    docs, labels = spark.read.parquet(f"{medium}/documents.parquet"), spark.read.parquet(f"{medium}/labels.parquet")
    half = labels.filter("doc_id % 2 = 0")
    model = quality.fit(docs, half)
    rows = quality.quality(docs, model).join(labels.filter("doc_id % 2 = 1").withColumnRenamed("quality", "label"), "doc_id").collect()
    right = sum((r["quality"] >= 0.5) == (r["label"] == 1) for r in rows)
    assert right / len(rows) > 0.9
    good = [r for r in rows if r["label"] == 1 and not r["base_failed"]]
    assert sum(r["kept"] for r in good) / len(good) > 0.97


def test_language_ids(docs, spark, medium):
    rows = {(r["doc_id"], r["lang_pred"]) for r in langid.language_ids(docs).collect()}
    answers = dict(rows)
    for i, t in texts_of(docs):
        if i is not None and not any(c.isalpha() for c in t):
            assert answers[i] == "und"
    docs2 = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{medium}/documents.parquet").select("doc_id", "lang").collect()}
    held = [r for r in langid.op8_langid(spark, medium).collect() if r["held_out"]]
    assert sum(r["lang_pred"] == docs2[r["doc_id"]] for r in held) / len(held) > 0.97
    assert all(0 <= r["score"] <= 1 for r in held)


def shingles(t):
    w = t.encode().lower().split()
    return Counter(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else Counter()


def similarity(a, b):
    keys = set(a) | set(b)
    return sum(1 / sum(max(a[e] / a[d], b[e] / b[d]) for e in keys) for d in set(a) & set(b))


def test_near_duplicates(docs):
    rows = minhash.near_duplicates(docs).collect()
    listed = [(r["row"], r["id"]) for r in rows]
    text = {}
    for r in docs.selectExpr("monotonically_increasing_id() AS row", "text").collect():
        text[r["row"]] = r["text"] or ""
    sets = {k: shingles(text[k]) for k, _ in listed}
    parent = {k: k for k, _ in listed}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    keys = list(sets)
    for i, a in enumerate(keys):
        for b in keys[i + 1 :]:
            if sets[a] and sets[b] and similarity(sets[a], sets[b]) >= 0.8 - 1e-9:
                parent[find(a)] = find(b)
    want = {}
    for k in keys:
        want.setdefault(find(k), set()).add(k)
    got = {}
    for r in rows:
        got.setdefault((r["class_id"], r["class_size"]) if r["class_size"] > 1 else r["row"], set()).add(r["row"])
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, want.values()))
    assert sum(r["kept"] for r in rows) == len(want)
    assert minhash.keep_one(docs).count() == len(want)
    assert minhash.keep_one(docs).columns == docs.columns


def test_large_buckets_are_not_expanded(spark):
    """A group of near copies beyond the size that is compared in full becomes one class."""
    rng = random.Random(9)
    base = [f"w{rng.randint(0, 99999)}" for _ in range(200)]
    rows = []
    for k in range(120):
        w = list(base)
        w[rng.randrange(200)] = f"edit{k}"
        rows.append((k, " ".join(w)))
    rows += [(1000 + k, " ".join(f"v{rng.randint(0, 99999)}" for _ in range(200))) for k in range(20)]
    got = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    sizes = Counter(r["class_size"] for r in got)
    assert sizes == {120: 120, 1: 20}


def test_similar_texts_that_meet_only_in_a_large_bucket_are_linked(spark):
    """One bucket with a large class, many pairs and texts that are alone: the classes are those of brute force."""
    rng = random.Random(5)
    fresh = lambda n: [f"u{rng.randint(0, 10**9)}" for _ in range(n)]
    changed = lambda w, k: [*w[:k], *fresh(1), *w[k + 1 :]]
    base = fresh(80) + ["again"] * 9
    words = [changed(base, rng.randrange(80)) for _ in range(30)]
    for _ in range(4):
        twin = fresh(80) + ["again"] * rng.randint(0, 9)
        words += [twin, changed(twin, rng.randrange(80)) + ["again"] * rng.randint(0, 2)]
    words += [fresh(80) for _ in range(90)]
    sets = [shingles(" ".join(w)) for w in words]
    roots = list(range(len(words)))
    for a in range(len(words)):
        for b in range(a):
            if roots[a] != roots[b] and similarity(sets[a], sets[b]) >= 0.8 - 1e-9:
                roots = [roots[a] if r == roots[b] else r for r in roots]
    want = {k: min(j for j in range(len(roots)) if roots[j] == roots[k]) for k in range(len(roots)) if roots.count(roots[k]) > 1}
    assert len(want) == 38
    rows = spark.createDataFrame([(k, " ".join(w), k) for k, w in enumerate(words)], "id long, text string, row long")
    sketches = minhash.band_keys(rows).selectExpr("row AS key", "sketch", f"transform(sequence(0, {minhash.BANDS - 1}), k -> if(k = 0, 1L, row * 1000 + k)) AS bands")
    exact = rows.selectExpr("row AS d1", "0L AS d2", "text").transform(minhash.shingle_sets).selectExpr("d1 AS key", "shingles", "weights")
    members = rows.selectExpr("1L AS bucket", "row AS key", f"{len(words)}L AS n", "17L AS leader")
    got = minhash.links(members, sketches, exact, 0.8)
    assert {r["node"]: r["root"] for r in got.collect()} == want


def strip(texts, length):
    starts = Counter(t[k : k + length] for t in texts for k in range(len(t) - length + 1))
    out = []
    for t in texts:
        gone = bytearray(len(t))
        for k in range(len(t) - length + 1):
            if starts[t[k : k + length]] > 1:
                gone[k : k + length] = b"\1" * length
        runs = sum(gone[k] and not (k and gone[k - 1]) for k in range(len(t)))
        out.append((len(t), sum(gone), runs, hashlib.sha256(bytes(b for b, g in zip(t, gone, strict=True) if not g)).hexdigest()))
    return out


def test_suffix_dedup(docs):
    rows = texts_of(docs)
    got = sorted((tuple(r)[:5] for r in suffix_dedup.removed(docs).collect()), key=repr)
    want = sorted(((i, *w) for (i, _), w in zip(rows, strip([t.encode() for _, t in rows], 400), strict=True)), key=repr)
    assert got == want


@pytest.mark.parametrize("together", [0, 5, 10**9])
@pytest.mark.parametrize("seed", range(2))
def test_suffix_dedup_of_random_strings(spark, seed, together):
    rng = random.Random(seed)
    texts = ["".join(rng.choice("ab" if k % 2 else "abcd") for _ in range(rng.randint(0, 200))) for k in range(40)]
    texts += [texts[k][3:90] + texts[k + 1][10:70] for k in range(0, 20, 2)] + ["ab" * 60, "a" * 77, ""]
    bar = suffix_dedup.Bar("byte", 12, 64)
    got = sorted(tuple(r)[:5] for r in suffix_dedup.removed(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4), bar, together=together).collect())
    assert got == [(k, *w) for k, w in enumerate(strip([t.encode() for t in texts], 12))]


def passage_bytes(texts, length):
    """Bytes of each text that lie in a string of `length` words found twice."""
    spans = [[m.span() for m in re.finditer(r"[^\x20\x09-\x0d]+", t)] for t in texts]
    every = Counter(t[w[k][0] : w[k + length - 1][1]] for t, w in zip(texts, spans) for k in range(len(w) - length + 1))
    out = []
    for t, w in zip(texts, spans):
        gone = bytearray(len(t))
        for k in range(len(w) - length + 1):
            x, y = w[k][0], w[k + length - 1][1]
            if every[t[x:y]] > 1:
                gone[x:y] = b"\1" * (y - x)
        out.append((sum(gone), sum(gone[k] and not (k and gone[k - 1]) for k in range(len(t)))))
    return out


@pytest.mark.parametrize("together", [0, 10**9])
@pytest.mark.parametrize("block", [1 << 20, 16])
def test_repeated_passages_of_words(spark, together, block, monkeypatch):
    rng = random.Random(block)
    monkeypatch.setattr(suffix_dedup, "WORD_BLOCK", block)
    texts = [rng.choice(["", " ", "\n"]) + "".join(rng.choice("abc") * rng.randint(1, 2) + rng.choice([" ", "  ", "\n"]) for _ in range(rng.randint(0, 60))) for _ in range(40)]
    texts += [texts[k][3:50] + " " + texts[k + 1][4:60] for k in range(0, 30, 2)] + ["a " * 50, "ab ab " * 30, "word words", ""]
    bar = suffix_dedup.Bar("word", 6, 3)
    got = sorted(tuple(r) for r in suffix_dedup.removed(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4), passages=bar, together=together).collect())
    assert [g[5:] for g in got] == passage_bytes(texts, 6)
    assert any(g[5] for g in got) and not all(g[5] for g in got)


def test_passages_of_the_stage(spark):
    """Fifty words that two documents share go from both, forty-nine stay; other columns and null texts too."""
    words = lambda n, x: " ".join(f"{x}{k}" for k in range(n))
    shared, short = words(50, "p"), words(49, "q")
    rows = [(1, f"{words(30, 'a')} {shared} end", "x"), (2, f"start {shared}\n{words(9, 'b')}", "y"), (3, f"one {short} two", "z"), (4, f"three {short} four", "z"), (5, None, "n"), (6, "", "n")]
    got = {r["doc_id"]: (r["text"], r["__place"]) for r in suffix_dedup.strip_repeats(spark.createDataFrame(rows, "doc_id long, text string, __place string")).collect()}
    assert got == {1: (f"{words(30, 'a')}  end", "x"), 2: (f"start \n{words(9, 'b')}", "y"), 3: (rows[2][1], "z"), 4: (rows[3][1], "z"), 5: (None, "n"), 6: ("", "n")}


def test_collision_falls_back_to_bytes(monkeypatch):
    contexts = [b"0123456789abcdef" + bytes([65 + k]) * 4 for k in range(3)] + [b"0123456789abcdeX" + b"Q" * 4]
    args = (np.zeros(4, dtype=np.int64), np.zeros(4, dtype=np.int64), contexts, suffix_dedup.Bar("byte", 16, 16))
    right = suffix_dedup.repeated_in_groups(*args)
    monkeypatch.setattr(suffix_dedup, "mix64", lambda x: x & np.uint64(0))
    assert suffix_dedup.repeated_in_groups(*args) == right == [[(0, 16)], [(0, 16)], [(0, 16)], []]


def test_stages_keep_columns(docs, empty):
    for stage in (langid.keep_identified, minhash.keep_one, suffix_dedup.strip_repeats):
        assert stage(docs).columns == docs.columns
        assert stage(empty).count() == 0
    kept = {r["doc_id"] for r in langid.keep_identified(docs).collect()}
    assert not any(i in kept for i, t in texts_of(docs) if i is not None and not any(c.isalpha() for c in t))
    assert suffix_dedup.strip_repeats(docs).count() == docs.count()


def test_empty_tables(spark, empty, tmp_path):
    assert lm_scoring.lm_scores(empty).count() == 0
    assert fingerprint.edited_fingerprints(empty).count() == 0
    assert fingerprint.exact_groups(empty).count() == 0
    assert bpe.encode_digests(empty, PATH).count() == 0
    assert packing.pack(empty, PATH).count() == 0
    token_counts.write_flat_files(empty, PATH, f"{tmp_path}/flat")
    assert token_counts.scan(token_counts.separators(spark, f"{tmp_path}/flat")).count() == 0
    assert langid.language_ids(empty).count() == 0
    assert minhash.near_duplicates(empty).count() == 0
    assert suffix_dedup.removed(empty).count() == 0
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert quality.quality(empty, quality.fit(empty, labels)).count() == 0
    assert quality.keep_good(empty, labels).count() == 0


def test_pipeline(spark, small):
    import corpus_pipeline

    docs = spark.read.parquet(f"{small}/documents.parquet")
    out = corpus_pipeline.run(spark, small)
    ids = {r["doc_id"] for r in out.collect()}
    assert len(corpus_pipeline.STAGES) == 5 and 0 < len(ids) < docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, small)
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"], name
    assert {r["doc_id"] for r in docs.select("doc_id").collect()} == ids
