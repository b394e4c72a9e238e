"""Repeated passages of 50 words or more, found by recompression.

The words of a text are rewritten in rounds. A round first names every run of one symbol (by symbol and
length), then splits the symbols into two classes by a hash bit of the round and names every pair of a first-class
symbol and the second-class symbol behind it. A name is a hash of what it stands for, so names are the same
in all tasks without a dictionary, and equal substrings get equal symbols except near their ends. Each symbol
carries the range of words that decided its making: a passage that holds the whole range has the symbol wherever it
stands. So every window is represented by one symbol of the highest level that has symbols with their range inside
the window: the one with the smallest hash of the range's words, which is its key. Equal windows make equal choices;
in the worst case the symbol is a single word.

1. Every text is parsed; whole word sequences that occur before are removed as a whole (the symbol of the whole
   text), and only the first of equal texts goes on.
2. The keys of the representing symbols are counted over the corpus; keys in two documents or more reveal the
   windows that may repeat.
3. Only those windows are compared, as 96-bit hashes of their 50 words; of equal ones the smallest doc_id is the source.
4. Words that a repeated window covers are removed. Neighbouring windows with one source are a passage.
5. The words of every passage are held against those of its source, as SHA-256 of two stretches that cover it (lengths
   are powers of two, so a source is asked for n log n stretches at most, however many documents repeat it). If any
   differ, hashes took different words for equal, and all is done again with another seed.

Hashes and keys move between tasks, never texts of documents without a repeat, and no pairs of documents are made.

Defined results: a null or empty text has no words, and the SHA-256 of the empty string; texts of fewer than 50 words
stay whole; a row without doc_id is neither compared nor changed; rows equal in doc_id do not remove one another;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowengine.llm.common import materialise, only, raw_bytes, slices

WINDOW = 50
ROUNDS = 4
SLICE = 1 << 20
#: Broadcast the ids of documents to read again up to so many; beyond it, shuffle.
BROADCAST_IDS = 1_000_000
_ODD = 0x9E3779B97F4A7C15
_INVERSE = pow(_ODD, -1, 1 << 64)
_EMPTY = hashlib.sha256(b"").digest()


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n + 1, base, np.uint64)
    out[0] = 1
    return np.multiply.accumulate(out)


class Words:
    """The words of several texts as two arrays of hashes, one document behind the other."""

    def __init__(self, texts: pa.Array, seed: int = 0):
        split = pc.ascii_split_whitespace(pc.fill_null(texts, ""))
        offsets = split.offsets.to_numpy()
        offsets = offsets - offsets[0]
        flat = split.flatten()
        coded = flat.dictionary_encode()
        codes = coded.indices.to_numpy(zero_copy_only=False)
        known = raw_bytes(coded.dictionary)
        digests = np.frombuffer(b"".join([xxhash.xxh3_128_digest(w, seed) for w in known]), ">u8").reshape(-1, 2).astype(np.uint64)
        real = np.array([bool(w) for w in known], bool)
        keep = real[codes] if len(codes) else np.zeros(0, bool)
        self.first, self.second = (digests[codes[keep], k] for k in (0, 1))
        self.bounds = np.r_[0, np.cumsum(keep)][offsets]
        self.n = len(self.first)
        owner = np.repeat(np.arange(len(texts)), np.diff(self.bounds))
        self.owner = owner
        self._forward, self._back = _powers(_ODD, self.n), _powers(_INVERSE, self.n)
        self._sums: dict[int, np.ndarray] = {}

    def hashes(self, lo: np.ndarray, hi: np.ndarray, which: int = 0) -> np.ndarray:
        """Hash of the words lo..hi-1 for each pair; equal word sequences give equal hashes."""
        if which not in self._sums:
            self._sums[which] = np.r_[np.uint64(0), np.cumsum((self.second if which else self.first) * self._forward[:-1])]
        sums = self._sums[which]
        return _mix((sums[hi] - sums[lo]) * self._back[lo] + (hi - lo).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))

    def starts(self, window: int) -> np.ndarray:
        """First words of all windows that lie inside one document."""
        at = np.arange(max(0, self.n - window + 1))
        return at[self.owner[at] == self.owner[at + window - 1]]


def levels(words: Words, rounds: int = ROUNDS) -> list[tuple[np.ndarray, np.ndarray]]:
    """Ranges (first word, word behind the last) that decided the symbols of each level, words themselves first.

    A range reaches over its document's edge by one word where the edge took part in the decision."""
    head, tail = words.bounds[:-1][words.owner], words.bounds[1:][words.owner]
    name, doc = words.first, words.owner
    begin, end = np.arange(words.n), np.arange(words.n) + 1
    out = [(begin, end)]
    for k in range(rounds):
        # Runs: a run is known once both neighbours are.
        same_doc = doc[1:] == doc[:-1]
        s = np.flatnonzero(np.r_[True, (name[1:] != name[:-1]) | ~same_doc])
        e = np.r_[s[1:], len(name)] - 1
        b = np.where(np.r_[False, same_doc][s], begin[s - 1], head[s] - 1)
        f = np.where(np.r_[same_doc, False][e], end[np.minimum(e + 1, len(name) - 1)], tail[e] + 1)
        run = e - s + 1
        name = np.where(run > 1, _mix(name[s] * np.uint64(_ODD) + run.astype(np.uint64)), name[s])
        doc, head, tail, begin, end = doc[s], head[s], tail[s], b, f
        # Pairs: a symbol of class 0 takes the symbol of class 1 behind it.
        second = (_mix(name + np.uint64(k + 1)) & np.uint64(1)).astype(bool)
        same_doc = doc[1:] == doc[:-1]
        pair = np.r_[~second[:-1] & second[1:] & same_doc, False]
        stay = np.r_[True, ~pair[:-1]]
        behind = np.minimum(np.arange(1, len(name) + 1), len(name) - 1)
        f = np.where(second, end, np.where(np.r_[same_doc, False], end[behind], tail + 1))
        b = np.where(second, np.where(np.r_[False, same_doc], np.r_[begin[:1], begin[:-1]], head - 1), begin)
        name = np.where(pair, _mix(name * np.uint64(3) + _mix(name[behind] + np.uint64(_ODD))), name)
        name, doc, head, tail, begin, end = (x[stay] for x in (name, doc, head, tail, b, f))
        out.append((begin, end))
    return out


def _least(values: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Place of the smallest value in lo..hi (both inside) of each pair, the leftmost of equal ones."""
    size = hi - lo + 1
    power = np.frexp(size.astype(np.float64))[1] - 1
    out = np.empty(len(lo), np.int64)
    table = np.arange(len(values))
    for j in range(int(power.max(initial=0)) + 1):
        if j:
            x, y = table[: len(table) - (1 << (j - 1))], table[1 << (j - 1) :]
            table = np.where(values[x] <= values[y], x, y)
        mine = np.flatnonzero(power == j)
        x, y = table[lo[mine]], table[hi[mine] - (1 << j) + 1]
        out[mine] = np.where(values[x] <= values[y], x, y)
    return out


def parse(words: Words, window: int = WINDOW, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each window: its first word, and the range of words of the symbol that represents it."""
    at = words.starts(window)
    low, high = at.copy(), at + 1
    todo = np.arange(len(at))
    for begin, end in reversed(levels(words, rounds)) if len(at) else ():
        first = np.cumsum(np.bincount(begin + 1, minlength=words.n + 2))[at[todo]]  # the first symbol decided from here on
        last = np.cumsum(np.bincount(end, minlength=words.n + 2))[at[todo] + window] - 1  # and the last decided in the window
        some = first <= last
        mine, first, last = todo[some], first[some], last[some]
        if len(mine):
            used = np.arange(first[0], last[-1] + 1)
            inside = (begin[used] >= 0) & (end[used] <= words.n)
            values = np.zeros(len(begin), np.uint64)
            values[used[inside]] = words.hashes(begin[used[inside]], end[used[inside]])
            best = _least(values, first, last)
            low[mine], high[mine] = begin[best], end[best]
        todo = todo[~some]
    return at, low, high


def _anchors(words: Words, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First word of each window, key of its symbol, and number of the symbol's occurrence."""
    at, low, high = parse(words, window)
    if not len(at):
        return at, np.zeros(0, np.uint64), at
    new = np.r_[True, (low[1:] != low[:-1]) | (high[1:] != high[:-1])]
    keys = words.hashes(low[new], high[new])
    return at, keys, np.cumsum(new) - 1


def _parsed(window: int, seed: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text", SLICE):
            words = Words(batch.column(1), seed)
            at, keys, number = _anchors(words, window)
            first = np.r_[True, np.diff(number) > 0] if len(at) else np.zeros(0, bool)
            owner = words.owner[at[first]]
            order = np.lexsort((keys, owner))
            keys, owner = keys[order], owner[order]
            new = np.r_[True, (keys[1:] != keys[:-1]) | (owner[1:] != owner[:-1])] if len(keys) else np.zeros(0, bool)
            keys, owner = keys[new], owner[new]
            offsets = np.r_[0, np.cumsum(np.bincount(owner, minlength=batch.num_rows))].astype(np.int32)
            whole = [hashlib.sha256(b" ".join(x.split())).digest() for x in raw_bytes(batch.column(1))]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(2), pa.array(np.diff(words.bounds), pa.int64()), pa.array(whole, pa.binary()), pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys.view(np.int64)))],
                names=["doc_id", "text_hash", "n_words", "whole", "keys"],
            )

    return run


def _windows(window: int, seed: int, bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text", SLICE):
            words = Words(batch.column(1), seed)
            at, keys, number = _anchors(words, window)
            owner = words.owner[at]
            known = np.zeros(len(at), bool)
            edge = np.searchsorted(owner, np.arange(batch.num_rows + 1))
            whole = [hashlib.sha256(b" ".join(x.split())).digest() for x in raw_bytes(batch.column(1))]
            for i, (wanted, is_whole) in enumerate(zip(batch.column(3).to_numpy(zero_copy_only=False), batch.column(4).to_pylist(), strict=True)):
                if whole[i] == is_whole and edge[i] < edge[i + 1]:
                    mine = slice(edge[i], edge[i + 1])
                    lo, hi = number[mine.start], number[mine.stop - 1] + 1
                    known[mine] = np.isin(keys[lo:hi].view(np.int64), wanted)[number[mine] - lo]
            at, owner = at[known], owner[known]
            take = pa.array(owner)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array((words.hashes(at, at + window) >> np.uint64(64 - min(bits, 64))).view(np.int64)),
                    pa.array((words.hashes(at, at + window, 1) >> np.uint64(32) if bits > 64 else np.zeros(len(at))).astype(np.uint32).view(np.int32)),
                    batch.column(0).take(take),
                    batch.column(2).take(take),
                    pa.array((at - words.bounds[owner]).astype(np.int32)),
                ],
                names=["h", "h2", "doc_id", "row", "at"],
            )

    return run


def _digest(words: list[bytes]) -> bytes:
    return hashlib.sha256(b" ".join(words)).digest()


def _passages(at: np.ndarray, source: np.ndarray, shift: np.ndarray, window: int) -> Iterator[tuple[int, int, int, int]]:
    """First word, source, first word in the source and length of two stretches for each run of neighbouring windows."""
    order = np.lexsort((at, shift, source))
    at, source, shift = at[order], source[order], shift[order]
    new = np.r_[True, (np.diff(at) != 1) | (np.diff(shift) != 0) | (np.diff(source) != 0)]
    begin = np.flatnonzero(new)
    n_words = np.diff(np.r_[begin, len(at)]) + window - 1
    for lo, row, away, n in zip(at[begin].tolist(), source[begin].tolist(), shift[begin].tolist(), n_words.tolist(), strict=True):
        size = 1 << (n.bit_length() - 1)
        for first in {lo, lo + n - size}:
            yield first, row, first - away, size


def _lists(column: pa.Array) -> Iterator[list[np.ndarray]]:
    """The fields of each row's list of structs."""
    fields, edges = [x.to_numpy(zero_copy_only=False) for x in column.values.flatten()], column.offsets.to_numpy()
    for lo, hi in zip(edges[:-1], edges[1:], strict=True):
        yield [x[lo:hi] for x in fields]


_STRETCH = pa.struct([("source", pa.int64()), ("at", pa.int32()), ("n", pa.int32()), ("digest", pa.binary())])


def _removed(window: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, "text", SLICE):
            n_removed, kept, use, stretches, edges = [], [], [], [], [0]
            for text, (starts, source, shift), whole in zip(raw_bytes(batch.column(1)), _lists(batch.column(2)), batch.column(3).to_pylist(), strict=True):
                words = text.split()
                use.append(_digest(words) == whole)
                steps = np.zeros(len(words) + window + 1, np.int64)
                if use[-1]:
                    steps[starts] = 1
                    steps[window:] -= steps[:-window].copy()
                    stretches += [(row, there, n, _digest(words[here : here + n])) for here, row, there, n in _passages(starts, source, shift, window)]
                edges.append(len(stretches))
                gone = np.cumsum(steps)[: len(words)] > 0
                n_removed.append(int(gone.sum()))
                kept.append(_digest([w for w, x in zip(words, gone.tolist(), strict=True) if not x]))
            columns = [pa.array(x, t) for x, t in zip(zip(*stretches, strict=True) if stretches else [[]] * 4, [f.type for f in _STRETCH], strict=True)]
            lists = pa.ListArray.from_arrays(pa.array(edges, pa.int32()), pa.StructArray.from_arrays(columns, fields=list(_STRETCH)))
            found = pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(3), pa.array(n_removed, pa.int64()), pa.array(kept, pa.binary()), lists], names=["doc_id", "whole", "n_removed", "kept", "stretches"]
            )
            yield found.filter(pa.array(use, pa.bool_()))

    return run


def _verified(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sources whose stretches have the digests that they are asked for."""
    for batch in slices(batches, "text", SLICE):
        same = []
        for text, (at, n, digest), whole in zip(raw_bytes(batch.column(1)), _lists(batch.column(3)), batch.column(4).to_pylist(), strict=True):
            words = text.split()
            same.append(_digest(words) == whole and all(_digest(words[lo : lo + size]) == d for lo, size, d in zip(at.tolist(), n.tolist(), digest, strict=True)))
        yield pa.RecordBatch.from_arrays([batch.column(2)], names=["row"]).filter(pa.array(same, pa.bool_()))


def _texts(docs: DataFrame) -> DataFrame:
    return only(docs, "doc_id", "text").select(F.col("doc_id").cast("long"), "text", F.xxhash64("text").alias("text_hash"))


def _texts_of(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """Texts joined to the rows of `wanted` by doc_id and a hash of the text, so that different texts of one doc_id do not meet;
    texts of other documents are not shuffled while ids fit a broadcast."""
    texts = _texts(docs)
    ids = wanted.select("doc_id").distinct()
    if wanted.count() <= BROADCAST_IDS:
        texts = texts.join(F.broadcast(ids), "doc_id", "left_semi")
    return texts.join(wanted.hint("shuffle_merge"), ["doc_id", "text_hash"])


def _differ(docs: DataFrame, cut: DataFrame, heads: DataFrame) -> bool:
    """Whether a removed stretch has other words than its source."""
    asked = cut.select(F.explode("stretches").alias("s")).select("s.*").distinct()
    asked = asked.groupBy("source").agg(F.collect_list(F.struct("at", "n", "digest")).alias("asked")).withColumnRenamed("source", "row")
    asked = materialise(asked.join(heads.select("doc_id", "text_hash", "row", "whole"), "row"), "asked-stretches")
    texts = _texts_of(docs, asked).select("doc_id", "text", "row", "asked", "whole")
    sound = texts.mapInArrow(_verified, "row long")
    return not asked.select("row").join(sound, "row", "left_anti").isEmpty()


def repeated_passages(docs: DataFrame, window: int = WINDOW, seed: int = 0, bits: int = 96) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every row.

    `bits` of the hash of a window decide what is compared word by word; few only cost a second try, which has 96."""
    texts = _texts(docs)
    parsed = materialise(texts.mapInArrow(_parsed(window, seed), "doc_id long, text_hash long, n_words long, whole binary, keys array<long>"), "parsed")
    long_ = parsed.where((F.col("n_words") >= window) & F.col("doc_id").isNotNull())
    # Written tables as join sides leave both inputs of a join shuffled, and so open to splitting where a key is hot.
    first = materialise(long_.groupBy("whole").agg(F.min("doc_id").alias("doc_id")), "first-documents")
    heads = long_.join(first, ["whole", "doc_id"], "left_semi").dropDuplicates(["whole", "doc_id"])
    heads = materialise(heads.select("doc_id", "text_hash", "whole", "keys").withColumn("row", F.monotonically_increasing_id()), "heads")
    keys = heads.select("doc_id", "row", F.explode("keys").alias("key"))
    shared = keys.groupBy("key").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).where("lo < hi").select("key")
    shared = materialise(shared, "shared-keys")
    wanted = keys.join(shared, "key").groupBy("row").agg(F.collect_list("key").alias("keys"))
    wanted = materialise(wanted.join(heads.drop("keys"), "row").select("doc_id", "text_hash", "row", "keys", "whole"), "wanted")
    windows = _texts_of(docs, wanted).select("doc_id", "text", "row", "keys", "whole")
    windows = materialise(windows.mapInArrow(_windows(window, seed, bits), "h long, h2 int, doc_id long, row long, at int"), "windows")
    # Of rows that tie, both min_by take the same one: they see the same order and compare the same column.
    source = [F.min_by("row", "doc_id").alias("source"), F.min_by("at", "doc_id").alias("source_at")]
    lowest = windows.groupBy("h", "h2").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), *source).where("lo < hi").drop("hi")
    lowest = materialise(lowest, "lowest-documents")
    hits = windows.join(lowest, ["h", "h2"]).where("doc_id > lo")
    repeats = hits.groupBy("row").agg(F.collect_list(F.struct("at", "source", (F.col("at") - F.col("source_at")).alias("shift"))).alias("hits"))
    repeats = materialise(repeats.join(wanted.drop("keys"), "row").select("doc_id", "text_hash", "hits", "whole"), "repeats")
    cut = _texts_of(docs, repeats).select("doc_id", "text", "hits", "whole")
    cut = cut.mapInArrow(_removed(window), "doc_id long, whole binary, n_removed long, kept binary, stretches array<struct<source:long,at:int,n:int,digest:binary>>")
    cut = materialise(cut, "cut")
    if _differ(docs, cut, heads):
        return repeated_passages(docs, window, seed + 1)
    cut = cut.drop("stretches").dropDuplicates(["doc_id", "whole"])
    every = parsed.select("doc_id", "n_words", "whole").join(first.withColumnRenamed("doc_id", "first"), "whole", "left")
    every = every.join(cut, ["doc_id", "whole"], "left")
    copy = (F.col("n_words") >= window) & (F.col("doc_id") > F.col("first"))
    return every.select(
        "doc_id",
        "n_words",
        F.when(copy, F.col("n_words")).otherwise(F.coalesce("n_removed", F.lit(0))).cast("long").alias("n_removed"),
        F.lower(F.hex(F.when(copy, F.lit(_EMPTY)).otherwise(F.coalesce("kept", "whole")))).alias("kept_sha256"),
    )
