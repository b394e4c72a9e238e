"""Classifier, mixing, sharding, vector search, archives and the pipeline."""

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from flowengine.llm import common, mixing, quality, sharding, topk, warc

SF = "/root/testdata/sf0.01"
DOCS = "doc_id long, text string, source string, shard int, score string, slot int"


def frame(spark, rows):
    return spark.createDataFrame([(*r, 1, "x", 2) for r in rows], DOCS)


# -- classifier ------------------------------------------------------------------------------------------------------


def crc(i):
    return zlib.crc32(str(i).encode()) % 3


def test_quality_on_held_out_rows(spark):
    docs, labels = common.documents(spark, SF), spark.read.parquet(f"{SF}/labels.parquet")
    got = quality.score(docs, labels)
    rows = {r.doc_id: r for r in got.collect()}
    assert len(rows) == docs.count()
    assert all(r.held_out == (crc(i) == 1) and 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for i, r in rows.items())
    held = [(rows[r.doc_id].predicted, r.quality) for r in labels.collect() if crc(r.doc_id) == 1]
    assert sum(p == q for p, q in held) / len(held) > 0.93
    assert sum(p == 1 for p, q in held if q == 1) / sum(q == 1 for _, q in held) > 0.97


def plain_features(text):
    """Bucket of every feature of a text, word by word and n-gram by n-gram."""
    mix, mask = 0x9E3779B97F4A7C15, (1 << 64) - 1

    def bucket(h):
        h = (h ^ (h >> 29)) * 0xBF58476D1CE4E5B9 & mask
        return (h ^ (h >> 32)) & (quality.BUCKETS - 1)

    out, last = [], None
    for word in text.split():
        marked = [ord(c) for c in f"<{word}>"]
        grams = [marked[i : i + n] for n in quality.NGRAMS for i in range(len(marked) - n + 1)]
        if word == last:
            out += [quality.REPEAT] * (1 + len(grams))
            continue
        last = word
        out.append(bucket(sum((c + 1) * pow(mix, k, 1 << 64) for k, c in enumerate(marked)) & mask ^ 0x51))
        for g in grams:
            h = 0
            for c in g:
                h = (h * mix + c + len(g)) & mask
            out.append(bucket(h))
    return out


def test_scores_are_the_softmax_of_averaged_vectors(monkeypatch):
    import pyarrow as pa

    rng = random.Random(1)
    good, bad = ["river", "Haus", "été", "walking", "in"], ["!!", "xq#", "zz9", "@", "in"]
    texts = [" ".join(rng.choice(good if i % 2 else bad) for _ in range(rng.randrange(1, 40))) for i in range(60)]
    labels = np.array([i % 2 for i in range(60)])
    vectors, layer, bias = quality.fit_vectors(texts, labels)
    asked = [*texts[:20], "", "  ", "in in in", "river  !!\nriver", "new words 日本", "a"]
    want = []
    for t in asked:
        ids = plain_features(t)
        mean = vectors[ids].astype(np.float64).mean(0) if ids else np.zeros(quality.DIM)
        odds = np.exp(layer @ mean + bias)
        want.append(odds[1] / odds.sum())
    model = quality.fit(texts, labels)
    assert np.allclose(model.scores(pa.array(asked)), want, atol=1e-6)
    monkeypatch.setattr(quality, "PIECE", 10)
    monkeypatch.setattr(quality, "LONG_WORD", 3)
    monkeypatch.setattr(quality.cut_at_space, "__defaults__", (10,))
    monkeypatch.setattr(quality.long_word, "__defaults__", (4,))
    assert np.allclose(model.scores(pa.array(asked)), want, atol=1e-6)


def test_very_long_texts_are_scored_in_bounded_memory():
    import subprocess
    import sys

    code = "import numpy as np, pyarrow as pa, resource; from flowengine.llm import quality, simhash, substring\n"
    code += "m = quality.SubwordModel(np.random.default_rng(1).random(quality.BUCKETS), 0.0)\n"
    code += "x = pa.array([' '.join(f'w{i % 5000} river' for i in range(4_500_000)), 'y' * 20_000_000])\n"
    code += "print(len(x[0].as_py()), m.scores(x), [len(s) for s in simhash.shingle_sets(x, 5)], resource.getrusage(resource.RUSAGE_SELF).ru_maxrss)"
    done = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, timeout=600, check=True)
    assert int(done.stdout.split()[0]) > 50_000_000
    assert int(done.stdout.split()[-1]) < 1_200_000  # kB


def test_held_out_labels_do_not_matter(spark):
    docs, labels = common.documents(spark, SF), spark.read.parquet(f"{SF}/labels.parquet")
    turned = labels.withColumn("quality", F.when(quality.held_out(), 1 - F.col("quality")).otherwise(F.col("quality")))
    a, b = (sorted(tuple(r) for r in quality.score(docs, x).collect()) for x in (labels, turned))
    assert a == b


def test_quality_edges(spark):
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)] + [(None, 1), (3, None)], "doc_id long, quality int")
    texts = [(i, ("GOOD words here" if i % 2 else "bad!! ### $$$") * 5, "s") for i in range(40)] + [(100, None, "s"), (101, "", "s"), (102, "  ", "s"), (103, "é" * 100_000, "s"), (None, "GOOD words here", "s")]
    rows = quality.score(frame(spark, texts), labels).collect()
    assert len(rows) == 45
    got = {r.doc_id: r for r in rows}
    assert got[1].predicted == 1 and got[2].predicted == 0
    assert got[100].score == got[101].score == got[102].score and got[None].held_out is False
    none = quality.score(frame(spark, texts), labels.limit(0)).collect()
    assert {r.score for r in none} == {0.5}
    one = quality.score(frame(spark, texts), labels.where("quality = 1")).collect()
    assert len({r.score for r in one}) == 1 and one[0].predicted == 1
    assert quality.score(frame(spark, []), labels).count() == 0
    kept = quality.keep_good(frame(spark, texts), labels)
    assert kept.columns == DOCS.replace(" long", "").replace(" string", "").replace(" int", "").split(", ")
    assert not {r.doc_id for r in kept.collect()} & {0, 2, 4}


def test_scores_do_not_depend_on_neighbours():
    import pyarrow as pa

    rng = random.Random(1)
    texts = [" ".join(rng.choice("abcdefgh") * rng.randrange(1, 9) for _ in range(rng.randrange(50))) for _ in range(60)]
    model = quality.fit(texts[:30], np.array([len(t) % 2 for t in texts[:30]]))
    together = model.scores(pa.array(texts))
    assert [model.scores(pa.array([t]))[0] for t in texts] == pytest.approx(together.tolist(), abs=1e-12)


# -- mixing ----------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("seed", range(8))
def test_pfair_deviation_below_one_block(seed):
    rng = random.Random(seed)
    blocks = {f"s{i}": rng.randrange(0, 120) for i in range(rng.randrange(1, 9))} | {None: 7}
    weights = {k: rng.randrange(1, 50) for k in blocks}
    schedule = mixing.pfair_schedule(blocks, weights)
    assert Counter(s for s, _, _, _ in schedule) == {k: n for k, n in blocks.items() if n}
    left, begin = dict(Counter(s for s, _, _, _ in schedule)), 0
    seen = Counter()
    for slot, (source, j, release, deadline) in enumerate(schedule):
        assert release <= slot < deadline
        whole = sum(weights[k] for k, n in left.items() if n)
        active = [k for k, n in left.items() if n]
        seen[source] += 1
        steps = slot + 1 - begin
        assert all(abs(seen[k] - steps * weights[k] / whole) < 1 for k in active)
        left[source] -= 1
        if not left[source]:
            begin, seen = slot + 1, Counter()


def test_mixing_places_every_row_once(spark):
    rng = random.Random(3)
    rows = [(i, None if i % 50 == 0 else f"t{i}", rng.choices(["hot", "b", "c", None], [60, 20, 15, 5])[0]) for i in range(1500)] + [(7, "t7", "hot")] * 3
    docs = frame(spark, rows)
    mixed = mixing.mix(docs, {"hot": 1, "b": 1, "c": 2}, block_rows=8)
    got = mixed.orderBy("mix_position").collect()
    assert [r.mix_position for r in got] == list(range(len(rows)))
    assert sorted((r.doc_id, r.text or "", r.source or "") for r in got) == sorted((i, t or "", s or "") for i, t, s in rows)
    assert all(a.mix_slot <= b.mix_slot for a, b in zip(got, got[1:], strict=False))
    counts = Counter(s for _, _, s in rows)
    want = mixing.pfair_schedule({k: -(-n // 8) for k, n in counts.items()}, {"hot": 1, "b": 1, "c": 2})
    assert [(s, j) for s, j, _, _ in want] == list(dict.fromkeys((r.source, r.mix_block) for r in got))
    again = mixing.mix(docs.repartition(7), {"hot": 1, "b": 1, "c": 2}, block_rows=8)
    assert sorted((r.mix_position, r.doc_id) for r in again.collect()) == [(r.mix_position, r.doc_id) for r in got]
    assert mixing.mix(docs.limit(0)).count() == 0


def test_mixed_order_is_the_order_of_files(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(mixing, "FILE_ROWS", 100)
    docs = frame(spark, [(i, "t", f"s{i % 3}") for i in range(500)])
    mixing.in_mixed_order(docs).write.parquet(str(tmp_path / "out"))
    files = sorted((tmp_path / "out").glob("part-*"))
    assert len(files) > 1
    import pyarrow.parquet as pq

    order = [i for f in files for i in pq.ParquetFile(f).read(["doc_id"])["doc_id"].to_pylist()]
    assert order == [r.doc_id for r in mixing.mix(docs).orderBy("mix_position").collect()]


def test_blocks_keep_their_rows_at_any_size(spark):
    n = 1_200_000
    source = F.when(F.col("id") % 10 < 6, "a").when(F.col("id") % 10 < 9, "b").otherwise("c")
    docs = spark.range(n).select(F.col("id").alias("doc_id"), F.lit("t").alias("text"), source.alias("source"))
    mixed = mixing.mix(docs)
    got = mixed.groupBy("mix_slot").agg(F.min("source").alias("s"), F.min("mix_block").alias("j"), F.min("mix_release").alias("r"), F.min("mix_deadline").alias("d"), F.count("*").alias("rows"), F.min("mix_position").alias("at")).orderBy("mix_slot").toPandas()
    assert got["rows"].max() == 16 and got["rows"].sum() == n
    counts = {"a": 720_000, "b": 360_000, "c": 120_000}
    want = mixing.pfair_schedule({k: -(-v // 16) for k, v in counts.items()}, mixing.square_root_weights(counts))
    assert list(zip(got["s"], got["j"], got["r"], got["d"], strict=True)) == want
    assert (got["at"] == np.r_[0, np.cumsum(got["rows"])[:-1]]).all()


# -- sharding --------------------------------------------------------------------------------------------------------


def check_shards(rows, got, shards):
    assert sorted((r.doc_id is None, r.doc_id or 0, r.size, r.text_crc32) for r in got) == sorted((i is None, i or 0, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t, _ in rows)
    by = {s: sorted(r.slot for r in got if r.shard == s) for s in range(shards)}
    assert all(slots == list(range(len(slots))) for slots in by.values())
    order = sorted(got, key=lambda r: (r.shard, r.slot))
    keys = [-(1 << 63) if r.doc_id is None else r.doc_id for r in order]
    assert keys == sorted(keys)
    assert {r.law for r in got} <= {"bytes"} and all(r.grown_shard is None for r in got)
    sizes = [sum(r.size for r in got if r.shard == s) for s in range(shards)]
    return max(sizes) - min(sizes), max((r.size for r in got), default=0)


@pytest.mark.parametrize("parts", [250_000, 40])
def test_shards(spark, monkeypatch, parts):
    monkeypatch.setattr(sharding, "PART_ROWS", parts)
    rng = random.Random(5)
    ids = [rng.choice([rng.randrange(3000), rng.randrange(-(1 << 63), 1 << 63), (1 << 63) - 1 - rng.randrange(9)]) for _ in range(2500)] + [None, None, -(1 << 63)]
    rows = [(i, rng.choice([None, "", "é" * rng.randrange(90), "x" * rng.randrange(60)]), "s") for i in ids]
    spread, largest = check_shards(rows, sharding.shard_by_bytes(frame(spark, rows)).collect(), 16)
    assert spread <= 2 * largest + 2 * 0.001 * sum(len((t or "").encode()) + 1 for _, t, _ in rows) / 16


def test_shards_part_one_heavy_key(spark):
    rows = [(7, "x" * 30, "s")] * 600 + [(i, "y" * 30, "s") for i in range(600)]
    spread, largest = check_shards(rows, sharding.shard_by_bytes(frame(spark, rows)).collect(), 16)
    assert spread <= 2 * largest
    few = [(1, "a", "s"), (2, None, "s")]
    check_shards(few, sharding.shard_by_bytes(frame(spark, few)).collect(), 16)
    assert sharding.shard_by_bytes(frame(spark, [])).count() == 0
    with_text = sharding.shard_by_bytes(frame(spark, few), shards=2, payload=("text", "source"))
    assert {(r.doc_id, r.text) for r in with_text.collect()} == {(1, "a"), (2, None)}


# -- vector search ---------------------------------------------------------------------------------------------------


def slow_top(rows, k=5):
    sound = [(i, [int(np.floor(256.0 * float(np.float32(x)))) for x in v]) for i, v in rows if v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out = []
    for i, q in sound:
        if i % 50 == 0:
            scores = sorted((-sum(a * b for a, b in zip(q, v, strict=False)), j) for j, v in sound if j != i)[:k]
            out += [(i, n + 1, j, -s) for n, (s, j) in enumerate(scores)]
    return sorted(out)


def test_top_k(spark, monkeypatch):
    rng = np.random.default_rng(1)
    rows = [(i, [float(x) for x in np.round(rng.normal(size=24) * (3 if i % 9 == 0 else 1), 1)]) for i in range(400)]
    rows += [(401, None), (402, [None] * 24), (403, [float("nan")] * 24), (404, [float("inf")] * 24), (450, [0.0] * 24), (405, [1.0] * 10), (500, []), (406, rows[3][1]), (407, rows[3][1])]
    df = spark.createDataFrame([(i, v, 1, 2) for i, v in rows], "vec_id long, embedding array<float>, rank int, score int")
    want = slow_top(rows)
    for rows_, most, first in ((65_536, 16_384, 8192), (60, 50, 20), (400, 7, 3)):
        monkeypatch.setattr(topk, "BLOCK_ROWS", rows_)
        monkeypatch.setattr(topk, "CANDIDATES", most)
        monkeypatch.setattr(topk, "FIRST_ROWS", first)
        got = sorted(tuple(r) for r in topk.top_k(df.where("vec_id % 50 = 0"), df.repartition(3)).collect())
        assert got == want
    assert topk.top_k(df.limit(0), df).count() == 0 and topk.top_k(df.where("vec_id = 50"), df.limit(0)).count() == 0


def test_top_k_of_repeated_queries(spark):
    rows = [(50, None), (50, [float("nan"), 1.0]), (50, [2.0, 0.0]), (50, [1.0, 1.0]), (1, [1.0, 0.0]), (2, [0.0, 3.0]), (2, [0.0, 3.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = [tuple(r) for r in topk.top_k(df.where("vec_id = 50"), df.repartition(4)).orderBy("rank").collect()]
    assert got == [(50, 1, 2, 3 << 16), (50, 2, 2, 3 << 16), (50, 3, 1, 1 << 16)]  # asked with [1, 1], the smallest sound vector


def test_top_k_of_large_components(spark):
    rng = np.random.default_rng(2)
    rows = [(i, [float(np.float32(x)) for x in rng.normal(size=6) * 1e6]) for i in range(120)] + [(130, [1e30] * 6), (150, [-1e30] * 6)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    most = (1 << 63) - 1
    got = sorted(tuple(r) for r in topk.top_k(df.where("vec_id % 50 = 0"), df).collect())
    small = sorted(x for x in slow_top(rows) if x[0] != 150)
    cut = [(q, r, v, max(-most - 1, min(most, s))) for q, r, v, s in small]
    assert [x for x in got if x[0] != 150] == cut and len(got) == len(small) + 5


# -- archives --------------------------------------------------------------------------------------------------------


def test_archives(spark, tmp_path):
    rng = random.Random(8)
    big = ["é" * 60, "b" * 100, "c" * 99, "<p>" + "d" * 5000]
    rows = [(i, f"http://x/{i}", rng.choice([None, "", *big, f"page {i} " * rng.randrange(30)])) for i in range(300)]
    rows += [(1000, "bad url\r\nInjected: yes", "x" * 200), (1001, None, "x" * 200), (1001, None, "x" * 200), (None, "u", "y" * 200), (2, "http://x/2b", big[1])]
    pages = spark.createDataFrame([(*r, "z") for r in rows], "page_id long, url string, html string, digest string")
    path = f"file://{tmp_path}/a"
    manifest = warc.write_archive(pages, path, roll_bytes=2000, shard_bytes=8000).collect()
    assert len(manifest) > 5 and sum(m.records for m in manifest) == len(rows)
    got = warc.read_archive(spark, path).collect()
    want = Counter()
    first, seen = {}, set()
    for i, _, h in rows:
        if i is not None:
            first[h or ""] = min(first.get(h or "", i), i)
    for i, _, h in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[2] or "")):
        h = h or ""
        many = len(h.encode()) >= 100 and sum((x or "") == h for _, _, x in rows) > 1
        revisit = many and (i != first.get(h) or (i, h) in seen)
        seen.add((i, h))
        want[(i, len(h.encode()), hashlib.sha256(h.encode()).hexdigest(), "revisit" if revisit else "response", first.get(h) if revisit else None)] += 1
    assert Counter((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in got) == want
    assert {r.url for r in got if r.page_id == 1000} == {"bad%20url%0D%0AInjected:%20yes"}
    names = sorted(p.name for p in (tmp_path / "a").glob("*.warc.gz"))
    assert names == sorted(m.file for m in manifest) and not (tmp_path / "a" / "_temporary").exists()
    again = f"file://{tmp_path}/b"
    warc.write_archive(pages.repartition(5), again, roll_bytes=2000, shard_bytes=8000)
    for name in names:
        assert (tmp_path / "a" / name).read_bytes() == (tmp_path / "b" / name).read_bytes()
    raw = zlib.decompress((tmp_path / "a" / names[0]).read_bytes(), 31)
    assert raw.startswith(b"WARC/1.1\r\nWARC-Type: ")


def test_archives_of_many_shards(spark, tmp_path, monkeypatch):
    """Shards finer than the splitters, one page_id on half of the rows, several shards a task."""
    monkeypatch.setattr(warc, "SPLITTERS", 4)
    monkeypatch.setattr(warc, "MOST_TASKS", 5)
    rows = [(i if i % 2 else 7, f"http://x/{i}", f"page {i} " * 40) for i in range(600)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    manifest = warc.write_archive(pages, f"file://{tmp_path}/a", shard_bytes=16_000).collect()
    shards = {m.file.split("-")[1] for m in manifest}
    assert len(shards) > 10 and max(m.records for m in manifest) <= 60
    ordered = sorted(manifest, key=lambda m: m.file)
    assert all(a.last_page <= b.first_page for a, b in zip(ordered, ordered[1:]))
    got = Counter((r.page_id, r.payload_digest, r.record_type) for r in warc.read_archive(spark, f"file://{tmp_path}/a").collect())
    assert got == Counter((i, hashlib.sha256(h.encode()).hexdigest(), "response") for i, _, h in rows)


def test_empty_archive(spark):
    assert warc.round_trip(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


# -- pipeline --------------------------------------------------------------------------------------------------------


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline

    docs = common.documents(spark, SF)
    columns, before = docs.columns, {r.doc_id: r for r in docs.collect()}
    assert [n for n, _ in corpus_pipeline.STAGES][2] == "simhash near-dedup" and len(corpus_pipeline.STAGES) == 5
    scores = {r.doc_id: r for r in quality.score(docs, spark.read.parquet(f"{SF}/labels.parquet")).collect()}
    want = {i for i in before if scores[i].predicted == 1}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, SF).write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        kept = {r.doc_id for r in docs.select("doc_id").collect()}
        assert docs.count() == len(kept)
        if k == 1:
            last = {}
            for i in want:
                t = before[i].text.encode().lower()
                last[t] = max(last.get(t, i), i)
            want = set(last.values())
        if k == 2:
            # Nothing without a similar text goes, and no two texts of high similarity stay.
            sets = {i: {tuple(w[j : j + 5]) for j in range(max(1, len(w) - 4))} for i in want for w in [before[i].text.encode().lower().split()]}
            places = {}
            for i, s in sets.items():
                for x in s:
                    places.setdefault(x, []).append(i)
            common_ = Counter((a, b) for ids in places.values() if 1 < len(ids) < 50 for a in ids for b in ids if a < b)
            alike = {p: n / (len(sets[p[0]]) + len(sets[p[1]]) - n) for p, n in common_.items()}
            assert all(any(i in p and j >= 0.5 for p, j in alike.items()) for i in want - kept)
            assert not any(j >= 0.9 and a in kept and b in kept for (a, b), j in alike.items())
            want = kept
        assert kept == want, name
        if k < 4:
            assert docs.columns == columns
    assert {"doc_id", "n_tokens", "ids"} <= set(docs.columns)
    assert corpus_pipeline.run(spark, SF).count() == len(want)


def test_result_follows_the_mixture(spark, tmp_path, monkeypatch):
    import corpus_pipeline

    monkeypatch.setattr(mixing, "FILE_ROWS", 100)
    docs = frame(spark, [(i, f"t{i}", f"s{i % 3}") for i in range(500)])
    corpus_pipeline.mix_sources(spark, docs, SF).write.parquet(str(tmp_path / "mixed"))
    written = spark.read.parquet(str(tmp_path / "mixed"))
    got = corpus_pipeline.encode(spark, written, SF).orderBy("position").collect()
    assert [r.position for r in got] == list(range(500))
    assert [r.doc_id for r in got] == [r.doc_id for r in mixing.mix(docs).orderBy("mix_position").collect()]
    written.limit(0).write.parquet(str(tmp_path / "none"))
    assert corpus_pipeline.encode(spark, spark.read.parquet(str(tmp_path / "none")), SF).count() == 0
