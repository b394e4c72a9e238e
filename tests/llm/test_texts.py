"""Operators on document texts against brute force, on crafted and given rows."""

import hashlib
import random
import re

import numpy as np
import pytest
import tiktoken
import xxhash
from pyspark.sql import functions as F

from flowengine.llm import bpe, exact_dedup, licenses, simhash, substring
from flowengine.llm.exact_dedup import CountingQuotientFilter

LOW = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
SCHEMA = "doc_id long, text string, lang string, source string, fp long, keep_id string"


def frame(spark, texts, ids=None):
    """Documents with extra columns whose names the operators use themselves."""
    ids = range(len(texts)) if ids is None else ids
    return spark.createDataFrame([(i, t, "xx", "s", 7, "k") for i, t in zip(ids, texts, strict=True)], SCHEMA)


def sha(x):
    return hashlib.sha256(x.encode()).hexdigest()


WORDS = [f"w{i}" for i in range(400)]


def prose(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


@pytest.fixture(scope="module")
def odd_texts():
    rng = random.Random(4)
    long_ = prose(rng, 9000)
    texts = [None, "", "   ", "A b C", "a B c", "a b c", "ÀB", "àb", "ÀB", "x\x00y", "one", long_, long_.upper(), "    nbsp", "é" * 70_000, "K kelvin", "K kelvin"]
    return texts + [prose(rng, rng.randrange(1, 300)) for _ in range(20)]


def test_exact_copies(spark, odd_texts):
    docs = frame(spark, odd_texts)
    got = {r.doc_id: r for r in exact_dedup.exact_copies(docs).collect()}
    norm = [(t or "").translate(LOW) for t in odd_texts]
    assert len(got) == len(odd_texts)
    for i, t in enumerate(norm):
        same = [j for j, u in enumerate(norm) if u == t]
        assert (got[i].keep_id, got[i].group_size, got[i].kept, got[i].text_sha256) == (max(same), len(same), i == max(same), sha(t))
    kept = exact_dedup.drop_exact_copies(docs)
    assert kept.columns == docs.columns
    assert sorted(r.doc_id for r in kept.collect()) == sorted(i for i in got if got[i].kept)


def test_exact_copies_of_equal_rows(spark):
    docs = frame(spark, ["a", "A", "a", "b", "b", "c"], [1, 5, 5, 2, 2, None])
    got = exact_dedup.exact_copies(docs).collect()
    assert sorted((r.doc_id or -1, r.kept) for r in got if r.text_sha256 == sha("a")) == [(1, False), (5, False), (5, True)]
    assert sorted(r.kept for r in got if r.text_sha256 == sha("b")) == [False, True]
    assert sorted((r.doc_id or -1) for r in exact_dedup.drop_exact_copies(docs).collect()) == [-1, 2, 5]
    assert exact_dedup.exact_copies(docs.limit(0)).count() == 0
    assert exact_dedup.drop_exact_copies(docs.limit(0)).count() == 0


def test_quotient_filters_merge_without_loss():
    rng = np.random.default_rng(1)
    keys = rng.integers(0, 1 << 20, 5000, dtype=np.uint64)
    parts = [CountingQuotientFilter.load(CountingQuotientFilter.of(x, 8, 12).dump()) for x in np.array_split(keys, 7)]
    whole = CountingQuotientFilter.merge(parts)
    want, n = np.unique(keys, return_counts=True)
    assert (whole.keys() == want).all() and (whole.counts == n).all()
    assert CountingQuotientFilter.load(CountingQuotientFilter.of(keys[:0], 8, 12).dump()).keys().size == 0


def test_filters_grow_with_their_keys():
    rng = np.random.default_rng(2)
    bits = 64 - 14  # as for 10^10 rows: 2^14 blocks of 2^20 slots
    keys = np.sort(rng.integers(0, 1 << 64, 60_000, dtype=np.uint64))
    blocks = np.split(keys, np.flatnonzero(np.diff(keys >> np.uint64(bits))) + 1)
    dumped = [CountingQuotientFilter.of(x & np.uint64((1 << bits) - 1), 20, 30).dump() for x in blocks]
    assert sum(map(len, dumped)) <= 16 * len(keys)
    for x, raw in zip(blocks, dumped, strict=True):
        assert (CountingQuotientFilter.load(raw).keys() == x & np.uint64((1 << bits) - 1)).all()
    full = CountingQuotientFilter.of(np.arange(4096, dtype=np.uint64), 10, 2)
    assert len(full.dump()) < 2 * 4096 and (CountingQuotientFilter.load(full.dump()).keys() == np.arange(4096)).all()


PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}


def base_places(text):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(LOW))
    found = [(k, label) for p, label in PHRASES.items() for k in range(len(words)) if words[k : k + len(p.split())] == p.split()]
    return len(words), sorted(k for k, _ in found), sorted({label for _, label in found})


def test_licenses(spark, odd_texts):
    texts = [
        *odd_texts, "MIT-License, mit license! cc-by", "the GNU General\nPublic  License v3", "gnu general public", "Apache License", "cc by cc by cc by", "mit K license mit licenseK",
        "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and the associated documentation files (the Software), to deal in the Software without any restriction",
        "Redistribution and use in source and binary forms are permitted", "mit license " * 5000,
    ]
    got = {r.doc_id: r for r in licenses.scan_licenses(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        n, places, labels = base_places(t)
        r = got[i]
        assert (r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels) == (n, len(places), places[0] if places else None, places[-1] if places else None, ",".join(labels)), (i, t and t[:50])
        assert set(labels) <= set(r.labels.split(",")) | {""} and 0 <= r.score <= 1
    permission = got[len(texts) - 3]
    assert permission.n_base == 0 and permission.labels == "mit" and permission.score > 0.8
    assert got[len(texts) - 2].score < 1 and got[0].score == 0
    assert licenses.scan_licenses(frame(spark, [])).count() == 0
    plan = licenses.scan_licenses(frame(spark, ["a"]).select("doc_id", "text"))._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", plan.replace("PythonRDD", "")) and "CartesianProduct" not in plan


def slow_simhash(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOW))
    shingles = [" ".join(words[i : i + 3]) for i in range(len(words) - 2)] if len(words) >= 3 else [" ".join(words)] if words else []
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def slow_components(fps, bits=3):
    parent = list(range(len(fps)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= bits:
                a, b = sorted((find(i), find(j)))
                parent[b] = a
    return [find(i) for i in range(len(fps))]


def test_simhash(spark, odd_texts):
    rng = random.Random(9)
    base = prose(rng, 2500).split()
    near = [" ".join(w if rng.random() > 0.001 else "zz" for w in base) for _ in range(12)]
    texts = odd_texts + near
    assert F.xxhash64(F.lit("a b c")) is not None
    assert [r.h for r in spark.sql("SELECT xxhash64('a b c') AS h").collect()] == [int(np.uint64(xxhash.xxh64_intdigest("a b c", 42)).view(np.int64))]
    fps = [slow_simhash(t) for t in texts]
    want = slow_components(fps)
    got = {r.doc_id: r for r in simhash.near_duplicates(frame(spark, texts)).collect()}
    assert [got[i].fingerprint for i in range(len(texts))] == [f"{x:016x}" for x in fps]
    assert [got[i].component_id for i in range(len(texts))] == want
    assert simhash.near_duplicates(frame(spark, [])).count() == 0
    repeated = simhash.near_duplicates(frame(spark, ["a", "a", "b"], [3, 3, None])).collect()
    assert sorted((r.doc_id or -1, r.component_id or -1) for r in repeated) == [(-1, -1), (3, 3), (3, 3)]


@pytest.mark.parametrize("n,spread", [(40, 2), (400, 3), (900, 1)])
def test_trie_join_is_exhaustive(n, spread):
    rng = np.random.default_rng(n)
    flips = lambda: np.bitwise_or.reduce([np.uint64(1) << rng.integers(0, 64, n, dtype=np.uint64) for _ in range(spread)])
    base = rng.integers(0, 1 << 64, n, dtype=np.uint64)
    keys = np.unique(np.r_[base, base ^ flips(), base ^ flips() ^ flips(), base[:1].repeat(n) ^ flips()])
    a, b = simhash.near_forest(keys, None, 0, 0)
    forest = simhash.Forest(len(keys))
    forest.link(np.searchsorted(keys, a), np.searchsorted(keys, b))
    assert forest.parent.tolist() == slow_components([int(k) for k in keys])
    assert len(a) < len(keys)


def test_similar_documents_are_found(spark):
    rng = random.Random(2)
    texts, kin = [], []
    for k in range(30):
        base = prose(rng, 400).split()
        texts += [" ".join(base), " ".join(base[:200] + ["changed"] + base[201:]), " ".join(rng.sample(base, len(base)))]
        kin.append((3 * k, 3 * k + 1))
    docs = frame(spark, [*texts, "", None])
    got = {r.doc_id: r.component_id for r in simhash.similar_documents(docs).collect()}
    assert all(got[b] == a for a, b in kin)  # similarity of about 0.97
    assert all(got[3 * k + 2] == 3 * k + 2 for k in range(30))  # the same words in another order
    kept = simhash.one_of_each(docs)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == set(range(91)) - {b for _, b in kin}
    crowd = [" ".join(base[:i] + ["other"] + base[i + 1 :]) for i in range(0, 400, 1)]
    assert simhash.one_of_each(frame(spark, crowd)).count() == 1
    assert simhash.one_of_each(frame(spark, [])).count() == 0
    assert simhash.one_of_each(frame(spark, ["a", "a"], [None, None])).count() == 2


def test_large_blocks_are_dealt_in_parts(spark, monkeypatch):
    rng = random.Random(3)
    base = prose(rng, 300).split()
    texts = [" ".join(base[:i] + ["other"] + base[i + 1 :]) for i in range(60)] + [prose(rng, 300) for _ in range(20)]
    monkeypatch.setattr(simhash, "PART", 5)
    got = {r.doc_id: r.component_id for r in simhash.similar_documents(frame(spark, texts)).collect()}
    assert [got[i] for i in range(80)] == [0] * 60 + list(range(60, 80))


def test_bpe_round_trip(spark, odd_texts):
    from flowengine import _tokenizer_assets

    enc = bpe.encoding(bpe.default_ranks(), _tokenizer_assets.PATTERN)
    whole = tiktoken.Encoding("t", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=enc._mergeable_ranks, special_tokens={})
    got = {r.doc_id: r for r in bpe.tokenise(frame(spark, odd_texts), with_ids=True, with_decoded=True).collect()}
    for i, t in enumerate(odd_texts):
        ids = whole.encode_ordinary(t or "")
        assert got[i].ids == ids and got[i].n_tokens == len(ids)
        assert bytes(got[i].decoded) == (t or "").encode()
        assert got[i].ids_sha256 == sha(",".join(map(str, ids))) and got[i].decoded_sha256 == sha(t or "")
    assert bpe.tokenise(frame(spark, [])).count() == 0


def test_bpe_cuts_change_nothing():
    from flowengine import _tokenizer_assets

    enc = bpe.encoding(bpe.default_ranks(), _tokenizer_assets.PATTERN)
    rng = random.Random(6)
    parts = ["word", " ", "  ", "\n\n", "'s", "'", "12", "ab3", "...", "é", "中文", "\t \n", "don't", " 's", "'re9", " ", "x1y2"]
    for _ in range(150):
        text = "".join(rng.choice(parts) for _ in range(rng.randrange(400)))
        for most in (1, 7, 50):
            assert "".join(bpe.pieces(text, most)) == text
            assert bpe.encode(text, enc, most) == enc.encode_ordinary(text)


def slow_removal(texts, ids, window=50):
    words = [re.findall(r"[^\x20\x09-\x0D]+", t or "") for t in texts]
    first = {}
    for i, w in zip(ids, words, strict=True):
        for k in range(len(w) - window + 1):
            key = tuple(w[k : k + window])
            first[key] = min(first.get(key, i), i)
    out = []
    for i, w in zip(ids, words, strict=True):
        gone = set()
        for k in range(len(w) - window + 1):
            if first[tuple(w[k : k + window])] < i:
                gone |= set(range(k, k + window))
        kept = " ".join(x for k, x in enumerate(w) if k not in gone)
        out.append((i, len(w), len(gone), sha(kept)))
    return out


@pytest.mark.parametrize("seed,vocabulary", [(1, 400), (2, 3), (3, 2)])
def test_repeated_passages(spark, seed, vocabulary):
    rng = random.Random(seed)
    draw = lambda n: [WORDS[rng.randrange(vocabulary)] for _ in range(n)]
    passage, loop = draw(120), ["a", "b"] * 100
    docs = [draw(rng.randrange(0, 200)) for _ in range(25)]
    docs += [draw(30) + passage[i : i + rng.randrange(45, 80)] + draw(30) for i in range(12)]
    docs += [passage, passage, ["x"] * 170, ["x"] * 49, ["y"] + ["x"] * 60, loop, loop[1:130], draw(20) + loop[:90], docs[3], docs[3]]
    texts = [" ".join(d) for d in docs] + ["", None, "  \t " + "\n".join(passage) + " "]
    ids = list(range(len(texts)))
    rng.shuffle(ids)
    got = sorted(tuple(r) for r in substring.repeated_passages(frame(spark, texts, ids)).select("doc_id", "n_words", "n_removed", "kept_sha256").collect())
    assert got == sorted(slow_removal(texts, ids))


def test_repeated_passages_of_one_id(spark):
    """Many different texts of one doc_id: each text is read by its own row alone, and they do not remove one another."""
    rng = random.Random(9)
    passage = [WORDS[rng.randrange(300)] for _ in range(70)]
    texts = [" ".join(passage)] + [" ".join([f"n{i}", *passage[:60], f"m{i}"]) for i in range(12)]
    ids = [1] + [7] * 12
    docs = frame(spark, texts, ids)
    got = sorted(tuple(r) for r in substring.repeated_passages(docs).select("doc_id", "n_words", "n_removed", "kept_sha256").collect())
    assert got == sorted(slow_removal(texts, ids))
    hashed = docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_hash"))
    assert substring._texts_of(docs, hashed).count() == 13


def test_false_matches_are_found_by_their_words(spark, monkeypatch):
    """With 5 bits of hash most windows match falsely; the words of the passages tell, and the second try is right."""
    rng = random.Random(4)
    passage = [WORDS[rng.randrange(300)] for _ in range(90)]
    texts = [" ".join([f"n{i}", *passage, *[WORDS[rng.randrange(300)] for _ in range(40)]]) for i in range(6)]
    tries, differ = [], substring._differ
    monkeypatch.setattr(substring, "_differ", lambda *a: tries.append(differ(*a)) or tries[-1])
    got = sorted(tuple(r) for r in substring.repeated_passages(frame(spark, texts), bits=5).select("doc_id", "n_words", "n_removed", "kept_sha256").collect())
    assert tries == [True, False]
    assert got == sorted(slow_removal(texts, list(range(6))))


def test_passages_are_covered_by_stretches():
    at = np.r_[np.arange(10, 40), 80, np.arange(200, 203)]
    source, shift = np.r_[np.full(31, 4), np.full(3, 5)], np.r_[np.full(30, 7), 70, np.full(3, 150)]
    covered = {(row, here + k, there + k) for here, row, there, n in substring._passages(at, source, shift, 50) for k in range(n)}
    assert covered == {(s, a + k, a - d + k) for a, s, d in zip(at.tolist(), source.tolist(), shift.tolist(), strict=True) for k in range(50)}


def test_repeated_passages_edges(spark):
    assert substring.repeated_passages(frame(spark, [])).count() == 0
    long_ = " ".join(WORDS[:60])
    got = substring.repeated_passages(frame(spark, [long_, long_, long_, long_ + " tail"], [4, 4, None, 9])).collect()
    assert sorted((r.doc_id or -1, r.n_removed) for r in got) == [(-1, 0), (4, 0), (4, 0), (9, 60)]
    short = substring.repeated_passages(frame(spark, ["a b c d", "b c d e"]), window=3).collect()
    assert sorted((r.doc_id, r.n_removed) for r in short) == [(0, 0), (1, 3)]


# -- similarity of shingle sets --------------------------------------------------------------------------------------


def edited(rng, words, edits):
    """Words with `edits` of them exchanged, far apart, so that each takes five shingles."""
    out = list(words)
    for k in range(edits):
        out[7 * k + 5] = f"z{rng.randrange(1 << 30)}"
    return out


def brute_components(texts):
    sets = {i: {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} if w else set() for i, t in texts.items() for w in [(t or "").encode().lower().split()]}
    root = {i: i for i in sets}

    def top(i):
        return i if root[i] == i else top(root[i])

    for i in sets:
        for j in sets:
            if i < j and 5 * len(sets[i] & sets[j]) >= 4 * len(sets[i] | sets[j]):
                a, b = sorted((top(i), top(j)))
                root[b] = a
    return {i: top(i) for i in sets}


def near_texts(seed, groups):
    """Pairs of a base and one copy, from just below to well above a similarity of 0.8, and a crowd around one base."""
    rng = random.Random(seed)
    texts = {}
    for g in range(groups):
        n = rng.choice([9, 12, 40, 94, 184, 454])
        base = [f"v{rng.randrange(1 << 30)}" for _ in range(n)]
        most = round((n - 4) * 0.28 / 2.28 / 5 * 2)
        texts[2 * g] = " ".join(base)
        texts[2 * g + 1] = " ".join(edited(rng, base, rng.randrange(most + 1)) if n > 40 else base[: n - rng.randrange(4)])
    base = [f"c{i}" for i in range(204)]
    for k in range(60):
        texts[10_000 + k] = " ".join(edited(rng, base, rng.choice([1, 2, 3, 4, 5, 6])))
    return texts | {20_000: None, 20_001: "", 20_002: " ", 20_003: "a b", 20_004: "A  b"}


def test_only_similar_documents_are_linked(spark):
    texts = near_texts(1, 150)
    got = {r.doc_id: r.component_id for r in simhash.similar_documents(frame(spark, texts.values(), texts.keys())).collect()}
    want = brute_components(texts)
    assert got.keys() == want.keys()
    assert got == want


def test_every_pair_at_the_threshold_is_linked(spark):
    rng = random.Random(5)
    texts = {}
    for g in range(400):
        edits = rng.choice([1, 2, 4, 10])  # 5 of 45 shingles each: 40 / 50, 80 / 100, 160 / 200, 400 / 500
        base = [f"v{rng.randrange(1 << 30)}" for _ in range(45 * edits + 4)]
        texts[2 * g], texts[2 * g + 1] = " ".join(base), " ".join(edited(rng, base, edits))
    got = {r.doc_id: r.component_id for r in simhash.similar_documents(frame(spark, texts.values(), texts.keys())).collect()}
    assert got == brute_components(texts)
