"""Quality classifier on supervised subword embeddings.

A text is the average of learned vectors of its features: every white-space word and every character
n-gram of the word between its end marks, each hashed to a bucket. A word that repeats the word before it gives a
feature of its own instead, "the same again", as often as it has features. A softmax layer over the average gives
the two class probabilities. Vectors and layer are trained with stochastic gradient descent in numpy on a
bounded, deterministic sample of labelled rows (`TRAIN_ROWS` rows of at most `TRAIN_BYTES` bytes, smallest
hash of doc_id first); scoring reads every whole text. Since the model is linear behind the average,
scoring needs one number for each bucket only, a table of fixed size that is broadcast.

Defined results: a null or empty text, or one of white space only, gets the score of the layer's bias; with no
training rows, or rows of one class only, every text gets the smoothed share of label 1; equal rows get equal
scores; an empty table gives an empty result; only doc_id (carried along) and text are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from flowengine.llm.common import PIECE, cut_at_space, fresh, only, raw_bytes, slices

TRAIN_ROWS = 2_000
TRAIN_BYTES = 65_536
BUCKETS = 1 << 18
NGRAMS = (3, 4, 5)
DIM = 8
EPOCHS = 4
#: Steps at least: small samples are passed more often.
LEAST_STEPS = 500
BATCH = 16
RATE = 4.0
SEED = 7
#: Characters from which a word's features are added up a stretch at a time.
LONG_WORD = 1 << 16
#: The bucket of "the same again".
REPEAT = 0
_MIX = np.uint64(0x9E3779B97F4A7C15)


def _bucket(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return ((h ^ (h >> np.uint64(32))) & np.uint64(BUCKETS - 1)).astype(np.int32)


def word_features(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Bucket ids of all features of the words, and the number of them for each word."""
    if not words:
        return np.zeros(0, np.int32), np.zeros(0, np.int64)
    chars = np.frombuffer("".join([f"<{w}>" for w in words]).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 2
    ends = np.cumsum(sizes)
    starts = ends - sizes
    owner = np.repeat(np.arange(len(words)), sizes)
    place = np.arange(len(chars)) - starts[owner]
    powers = np.cumprod(np.r_[np.uint64(1), np.full(int(sizes.max()), _MIX)])
    whole = np.add.reduceat((chars + np.uint64(1)) * powers[place], starts)
    ids, owners = [_bucket(whole ^ np.uint64(0x51))], [np.arange(len(words))]
    for n in NGRAMS:
        if len(chars) < n:
            continue
        h = np.zeros(len(chars) - n + 1, np.uint64)
        for k in range(n):
            h = h * _MIX + chars[k : len(chars) - n + 1 + k] + np.uint64(n)
        inside = owner[: len(h)] == owner[n - 1 :]
        ids.append(_bucket(h[inside]))
        owners.append(owner[: len(h)][inside])
    all_owner = np.concatenate(owners)
    order = np.argsort(all_owner, kind="stable")
    return np.concatenate(ids)[order], np.bincount(all_owner, minlength=len(words))


def long_word(word: str, gain: np.ndarray, step: int = 1 << 18) -> tuple[float, int]:
    """Sum of the gains of one word's features, and their number, a stretch of characters at a time."""
    whole, power, total, n_features, tail = np.zeros(1, np.uint64), np.uint64(1), 0.0, 1, np.zeros(0, np.uint64)
    size = len(word) + 2
    for at in range(0, size, step):
        # Characters at .. at + step of the word between its end marks.
        piece = ("<" if at == 0 else "") + word[max(0, at - 1) : at - 1 + step] + (">" if at + step >= size else "")
        chars = np.frombuffer(piece.encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
        powers = np.cumprod(np.r_[power, np.full(len(chars), _MIX)])
        whole += ((chars + np.uint64(1)) * powers[:-1]).sum()
        power = powers[-1]
        joined = np.r_[tail, chars]
        for n in NGRAMS:
            skip = max(0, len(tail) - n + 1)  # n-grams that lie in the stretch before are counted
            part = joined[skip:]
            h = np.zeros(max(0, len(part) - n + 1), np.uint64)
            for k in range(n):
                h = h * _MIX + part[k : k + len(h)] + np.uint64(n)
            total += float(gain[_bucket(h)].sum())
            n_features += len(h)
        tail = joined[-(max(NGRAMS) - 1) :]
    return total + float(gain[_bucket(whole ^ np.uint64(0x51))[0]]), n_features


@dataclass
class SubwordModel:
    """`gain`: each bucket's share in the log odds of label 1; `bias`: that of a text without features."""

    gain: np.ndarray
    bias: float

    def _sums(self, texts: pa.Array, before: str = "") -> tuple[np.ndarray, np.ndarray, str]:
        """Sum of the gains and number of the features of each text, and the last word; `before` stands before the first text's first word."""
        split = pc.utf8_split_whitespace(texts)
        offsets = split.offsets.to_numpy()
        flat = split.flatten().dictionary_encode()
        codes = flat.indices.to_numpy(zero_copy_only=False)
        words = flat.dictionary.to_pylist()
        doc = np.repeat(np.arange(len(texts)), np.diff(offsets))
        real = np.array([bool(w) for w in words], bool)  # white space at an end gives an empty word
        gain, per = np.zeros(len(words)), np.zeros(len(words), np.int64)
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        for i in np.flatnonzero(sizes > LONG_WORD):
            gain[i], per[i] = long_word(words[i], self.gain)
        short = np.flatnonzero(sizes <= LONG_WORD)
        # Some million characters at a time: the steps on the way take many times the room of the words.
        for part in np.split(short, np.flatnonzero(np.diff(np.cumsum(sizes[short]) >> 20)) + 1):
            ids, n = word_features([words[i] for i in part])
            per[part] = n
            gain[part] = np.bincount(np.repeat(np.arange(len(part)), n), self.gain[ids], len(part)) if len(part) else 0
        if not len(codes):
            return np.zeros(len(texts)), np.zeros(len(texts)), before
        codes, doc = codes[real[codes]], doc[real[codes]]
        again = np.r_[False, (codes[1:] == codes[:-1]) & (doc[1:] == doc[:-1])][: len(codes)]
        if len(codes) and words[codes[0]] == before:
            again[0] = True
        share = np.where(again, per[codes] * self.gain[REPEAT], gain[codes])
        return np.bincount(doc, share, len(texts)), np.bincount(doc, per[codes], len(texts)), words[codes[-1]] if len(codes) else before

    def scores(self, texts: pa.Array) -> np.ndarray:
        """Probability of label 1 for each text; a long text is read in pieces, whose sums add up."""
        total, count = np.zeros(len(texts)), np.zeros(len(texts))
        lengths = np.asarray(pc.fill_null(pc.binary_length(texts), 0))
        long_ = np.flatnonzero(lengths > PIECE)
        edges = np.unique(np.r_[0, long_, long_ + 1, len(texts)])
        for lo, hi in zip(edges[:-1], edges[1:], strict=True):
            part = texts.slice(lo, hi - lo)
            if hi - lo > 1 or lengths[lo] <= PIECE:
                total[lo:hi], count[lo:hi], _ = self._sums(pc.fill_null(part.cast(pa.large_string()), ""))
                continue
            before = ""
            for raw in cut_at_space(raw_bytes(part)[0]):
                t, n, before = self._sums(pa.array([raw], pa.large_binary()).cast(pa.large_string()), before)
                total[lo] += t[0]
                count[lo] += n[0]
        return 1 / (1 + np.exp(-np.clip(total / np.maximum(count, 1) + self.bias, -30, 30)))


def fit(texts: list[str], labels: np.ndarray) -> SubwordModel:
    """Train on the given texts; what the softmax of the averaged vectors says is one number a bucket."""
    vectors, layer, bias = fit_vectors(texts, labels)
    return SubwordModel(vectors @ (layer[1] - layer[0]).astype(np.float64), float(bias[1] - bias[0]))


def fit_vectors(texts: list[str], labels: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The buckets' vectors, and the softmax layer and its bias; the order of the rows and the seed fix the result."""
    labels = np.asarray(labels, np.float64)
    share = (labels.sum() + 1) / (len(labels) + 2)
    if not len(labels) or labels.min() == labels.max():
        return np.zeros((BUCKETS, DIM), np.float32), np.zeros((2, DIM)), np.log([1 - share, share]) if len(labels) else np.zeros(2)
    known: dict[str, int] = {}
    coded = [np.fromiter((known.setdefault(w, len(known)) for w in text.split()), np.int64) for text in texts]
    # Features of a few thousand words at a time: the steps on the way take many times the room of their result.
    words = list(known)
    parts = [word_features(words[i : i + 8192]) for i in range(0, len(words), 8192)] or [word_features([])]
    ids, per = (np.concatenate([p[k] for p in parts]) for k in (0, 1))
    del words, parts
    # Rows as distinct words and counts; repeats are counted, by features, for one more word that has the one feature.
    rows = []
    for codes in coded:
        again = np.r_[False, codes[1:] == codes[:-1]][: len(codes)]
        got, n = np.unique(codes[~again], return_counts=True)
        rows.append((np.r_[got, len(per)], np.r_[n, per[codes[again]].sum()]))
    ids, per = np.r_[ids, np.int32(REPEAT)], np.r_[per, 1]
    ends = np.cumsum(per)
    starts = ends - per
    total = np.array([max(1, int((per[w] * n).sum())) for w, n in rows], np.float64)
    rng = np.random.default_rng(SEED)
    vectors = (rng.random((BUCKETS, DIM), np.float32) - 0.5) / DIM
    layer, bias = np.zeros((2, DIM)), np.array([np.log(1 - share), np.log(share)])
    layer[1] = 0.1
    batches = -(-len(rows) // BATCH)
    epochs = max(EPOCHS, -(-LEAST_STEPS // batches))
    steps, step = epochs * batches, 0
    for _ in range(epochs):
        shuffled = rng.permutation(len(rows))
        for lo in range(0, len(rows), BATCH):
            pick = shuffled[lo : lo + BATCH]
            words = np.concatenate([rows[i][0] for i in pick])
            owner = np.repeat(np.arange(len(pick)), [len(rows[i][0]) for i in pick])
            weight = np.concatenate([rows[i][1] / total[i] for i in pick])
            n = per[words]
            feature = ids[np.repeat(starts[words] - np.r_[0, np.cumsum(n)[:-1]], n) + np.arange(int(n.sum()))]
            owner, weight = np.repeat(owner, n), np.repeat(weight, n)
            mean = np.stack([np.bincount(owner, vectors[feature, d] * weight, len(pick)) for d in range(DIM)], 1)
            logits = mean @ layer.T + bias
            odds = np.exp(logits - logits.max(1, keepdims=True))
            slope = odds / odds.sum(1, keepdims=True)
            slope[np.arange(len(pick)), labels[pick].astype(int)] -= 1
            rate = RATE * (1 - step / steps)
            step += 1
            # Both classes' slopes are opposite, so a feature's gradient is one number times the layers' difference.
            pull = np.bincount(feature, weight * slope[owner, 1], BUCKETS)
            touched = np.flatnonzero(pull)
            vectors[touched] -= (rate * np.outer(pull[touched], layer[1] - layer[0])).astype(np.float32)
            layer -= rate * slope.T @ mean / len(pick)
            bias -= 0.1 * rate * slope.mean(0)
    return vectors, layer, bias


def held_out(doc_id: str = "doc_id"):
    """True for rows that training never sees: crc32 of the id's text leaves 1 when divided by three."""
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3 == 1


def train(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS, most_bytes: int = TRAIN_BYTES) -> SubwordModel:
    """Fit on the labelled rows outside the held-out third with the smallest hashes of doc_id."""
    known = only(labels, "doc_id", "quality").where("quality in (0, 1) and doc_id is not null").where(~held_out())
    known = known.groupBy("doc_id").agg(F.max("quality").alias("quality"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    texts = only(docs, "doc_id", "text").where(F.octet_length("text") <= most_bytes)
    # Of texts with one doc_id the smallest, so that no more than `rows` rows come to the driver.
    got = texts.join(F.broadcast(chosen), "doc_id").groupBy("doc_id", "quality").agg(F.min("text").alias("text")).collect()
    got = sorted(got, key=lambda r: r.doc_id)
    return fit([r.text for r in got], np.array([r.quality for r in got], np.int64))


def _scorer(model, at: int, names: list[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = SubwordModel(*model.value)
        for batch in slices(batches, batch_text):
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(found.scores(batch.column(at)), pa.float64())], names=names)

    batch_text = names[at]
    return run


def with_score(docs: DataFrame, model: SubwordModel, name: str = "score") -> DataFrame:
    """`docs` with the model's probability of label 1 for each whole text."""
    held = docs.sparkSession.sparkContext.broadcast((model.gain.astype(np.float32), model.bias))
    schema = T.StructType([*docs.schema.fields, T.StructField(name, T.DoubleType())])
    return docs.mapInArrow(_scorer(held, docs.columns.index("text"), [*docs.columns, name]), schema)


def score(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every row."""
    found = with_score(only(docs, "doc_id", "text"), train(docs, labels)).select("doc_id", "score")
    return found.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of `docs` that the classifier predicts as label 1, with their own columns."""
    name = fresh(docs, "_quality_score")
    return with_score(docs, train(docs, labels), name).where(F.col(name) >= 0.5).drop(name)
