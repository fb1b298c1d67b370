"""Language-model scoring with an n-gram trie in Elias-Fano form.

Level one is the vocabulary: 64-bit hashes of words in sorted shards with their counts; a word's number is
its place. Level k holds what follows each gram of k - 1 words. Levels from two on are cut into shards of like
size by ranges of word pairs, a word with very many successors over several; the longer grams lie with the pair
they begin with, so a shard is a subtree and a gram's number is its place in the shard's level. For each level
a shard keeps, all memory-mapped:

* pointers: where each context's successors begin, a monotone sequence in Elias-Fano form;
* successors: numbers made monotone by their context's offset, in Elias-Fano form, so that a lookup takes
  the few entries with the same high bits inside its context's range and searches their low bits;
* one byte for each successor: the quantised log10 of its discounted share; two bytes for each context: the
  quantised log10 of the weight that it leaves to the level below.

The model interpolates: P(w | h u) = share(h u, w) + weight(h u) * P(w | u), down to (c(w) + 1) / (N + V + 1).
Each level has three discounts, from the counts of counts of all its shards together. A text's end stands before
its first word and after its last; no gram reaches further back. Counts cover every training text; nothing is pruned.

Defined results: a null or empty text has one token, its end; words never seen in training take level
one's share of an unseen word; without training texts the score is the base score.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from signedviews.llm.common import get_buffer, in_fold, new_folder, pack_arrays, put_bytes, shard_frame, slices, unpack_arrays, words

#: Fixed value: stands for the end of a text; no word contains a space.
END = xxhash.xxh3_64_intdigest(b" ")
#: Words of the longest gram.
ORDER = 3
VOCABULARY_SHARD, GRAM_SHARD = 250_000, 2_000_000
SHARE_STEP, WEIGHT_STEP = 8 / 255, 8 / 65535
TOKENS_AT_ONCE, WORDS_AT_ONCE = 2_000_000, 1_000_000
#: Bytes of text looked up together: the more, the fewer lookups.
SLICE = 5_000_000
#: Files that a worker keeps mapped at once.
MOST_MAPPED = 1024


# ---- Elias-Fano ----------------------------------------------------------------------------------------


def select_in_word(word: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """The place of the rank-th set bit (from zero) of each 64-bit word."""
    word, rank, place = word.copy(), rank.astype(np.int64), np.zeros(word.size, dtype=np.int64)
    for step in (32, 16, 8, 4, 2, 1):
        n = np.bitwise_count(word & np.uint64((1 << step) - 1)).astype(np.int64)
        high = rank >= n
        rank -= np.where(high, n, 0)
        place += np.where(high, step, 0)
        word >>= np.where(high, np.uint64(step), np.uint64(0))
    return place


class EliasFano:
    """A sorted sequence of integers below `universe`: about 2 + log2(universe / n) bits each."""

    def __init__(self, arrays: dict[str, np.ndarray], name: str):
        self.low, self.high, self.ones = arrays[f"{name}.low"], arrays[f"{name}.high"], arrays[f"{name}.ones"]
        self.n, self.bits, self.universe = (int(x) for x in arrays[f"{name}.size"])
        self.zeros = np.arange(self.high.size, dtype=np.int64) * 64 - self.ones

    @staticmethod
    def encode(values: np.ndarray, universe: int, name: str) -> dict[str, np.ndarray]:
        v = values.astype(np.uint64)
        n = v.size
        bits = max(0, int(math.floor(math.log2(universe / n)))) if n and universe > n else 0
        place = (v >> np.uint64(bits)).astype(np.int64) + np.arange(n)
        # one word more than needed, so that 64 bits can be read from any place
        raw = np.zeros((n + (max(universe, 1) >> bits) + 2 + 63) // 64 * 64 + 64, dtype=np.uint8)
        raw[place] = 1
        high = np.packbits(raw, bitorder="little").view(np.uint64)
        ones = np.concatenate([[0], np.cumsum(np.bitwise_count(high).astype(np.int64))[:-1]]).astype(np.uint32)
        packed = [np.packbits(((part[:, None] >> np.arange(bits, dtype=np.uint64)) & np.uint64(1)).astype(np.uint8).ravel(), bitorder="little") for part in (v[i : i + 262_144] for i in range(0, n, 262_144))] if bits else []
        low = np.concatenate([*packed, np.zeros(16 + -sum(p.size for p in packed) % 8, dtype=np.uint8)]).view(np.uint64)
        return {f"{name}.low": low, f"{name}.high": high, f"{name}.ones": ones, f"{name}.size": np.array([n, bits, universe], dtype=np.int64)}

    def low_bits(self, i: np.ndarray) -> np.ndarray:
        if not self.bits:
            return np.zeros(i.size, dtype=np.int64)
        at = i * self.bits
        word, shift = at >> 6, (at & 63).astype(np.uint64)
        a = self.low[word] >> shift
        b = np.where(shift > 0, self.low[word + 1] << ((np.uint64(64) - shift) & np.uint64(63)), np.uint64(0))
        return ((a | b) & np.uint64((1 << self.bits) - 1)).astype(np.int64)

    def select(self, k: np.ndarray) -> np.ndarray:
        word = np.searchsorted(self.ones, k.astype(np.uint32), side="right") - 1
        return word * 64 + select_in_word(self.high[word], k - self.ones[word])

    def select_zero(self, k: np.ndarray) -> np.ndarray:
        word = np.searchsorted(self.zeros, k, side="right") - 1
        return word * 64 + select_in_word(~self.high[word], k - self.zeros[word])

    def _bits_from(self, at: np.ndarray) -> np.ndarray:
        """The 64 high bits from each place on."""
        word, shift = at >> 6, (at & 63).astype(np.uint64)
        later = np.where(shift > 0, self.high[np.minimum(word + 1, self.high.size - 1)] << ((np.uint64(64) - shift) & np.uint64(63)), np.uint64(0))
        return self.high[word] >> shift | later

    def access(self, i: np.ndarray) -> np.ndarray:
        return (self.select(i) - i) << self.bits | self.low_bits(i)

    def access_two(self, i: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The i-th number and the next one, which is mostly found a few bits further on."""
        place = self.select(i)
        gap = _first_set(self._bits_from(place + 1))
        after = place + 1 + gap
        far = np.flatnonzero(gap == 64)
        if far.size:
            after[far] = self.select(i[far] + 1)
        return (place - i) << self.bits | self.low_bits(i), (after - i - 1) << self.bits | self.low_bits(i + 1)

    def find(self, values: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Of each value its place within begin to end, where it is its own successor there; -1 else."""
        h = values >> self.bits
        start = np.where(h > 0, self.select_zero(np.maximum(h - 1, 0)) + 1, 0)
        lo = start - h
        run = _first_set(~self._bits_from(start))
        far = np.flatnonzero(run == 64)
        if far.size:
            run[far] = self.select_zero(h[far]) - start[far]
        hi = np.minimum(lo + run, end)
        lo, stop, goal = np.maximum(lo, begin), hi.copy(), values & ((1 << self.bits) - 1)
        open_ = np.flatnonzero(lo < hi)
        while open_.size:
            mid = (lo[open_] + hi[open_]) >> 1
            less = self.low_bits(mid) < goal[open_]
            lo[open_[less]] = mid[less] + 1
            hi[open_[~less]] = mid[~less]
            open_ = open_[lo[open_] < hi[open_]]
        ok = np.flatnonzero(lo < stop)
        out = np.full(values.size, -1, dtype=np.int64)
        ok = ok[self.low_bits(lo[ok]) == goal[ok]]
        out[ok] = lo[ok]
        return out


def _first_set(words: np.ndarray) -> np.ndarray:
    """The place of the lowest set bit of each 64-bit word; 64 without one."""
    return np.bitwise_count((words & (~words + np.uint64(1))) - np.uint64(1)).astype(np.int64)


# ---- words of a slice ----------------------------------------------------------------------------------


def tokens(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of the distinct words (sorted, END among them); each token's place there, texts one after another, each with its end; tokens of each text."""
    split = [words(t) for t in texts]
    sizes = np.array([len(w) + 1 for w in split], dtype=np.int64)
    coded = pa.array([x for w in split for x in (*w, b" ")], pa.binary()).dictionary_encode()
    hashes = np.array([xxhash.xxh3_64_intdigest(w) for w in coded.dictionary.to_pylist()], dtype=np.uint64)
    order = np.argsort(hashes)
    place = np.empty(order.size, dtype=np.int64)
    place[order] = np.arange(order.size)
    return hashes[order], place[coded.indices.to_numpy()], sizes


def combine(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sums of the counts by key, sorted."""
    if not keys.size:
        return keys, counts
    order = np.argsort(keys, kind="stable")
    keys = keys[order]
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return keys[first], np.add.reduceat(counts[order], first)


def pack_sorted(keys: np.ndarray, counts: np.ndarray) -> bytes:
    """Sorted keys as differences, byte by byte, and counts, under zstandard."""
    gaps = np.diff(keys, prepend=np.uint64(0)).view(np.uint8).reshape(-1, 8).T.tobytes()
    large = np.flatnonzero(counts > 254)
    small = np.where(counts > 254, 255, counts).astype(np.uint8).tobytes()
    return zstandard.ZstdCompressor(level=1).compress(np.array([keys.size, large.size], dtype=np.uint64).tobytes() + gaps + small + counts[large].astype(np.int64).tobytes())


def unpack_sorted(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    raw = zstandard.ZstdDecompressor().decompress(data)
    n, large = (int(x) for x in np.frombuffer(raw, np.uint64, 2))
    gaps = np.ascontiguousarray(np.frombuffer(raw, np.uint8, 8 * n, 16).reshape(8, n).T).view(np.uint64).ravel()
    counts = np.frombuffer(raw, np.uint8, n, 16 + 8 * n).astype(np.int64)
    counts[counts == 255] = np.frombuffer(raw[16 + 9 * n :], np.int64, large)
    return np.cumsum(gaps, dtype=np.uint64), counts


def _blobs(shards: list[int], blobs: list[bytes]) -> pa.RecordBatch:
    return pa.record_batch({"shard": pa.array(shards, pa.int32()), "blob": pa.array(blobs, pa.binary())})


def _merged(batches: Iterator[pa.RecordBatch]) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """By shard, the sums of all blobs of the task; folded as they come, so that little stands open."""
    parts: dict[int, list] = {}
    for batch in batches:
        for s, blob in zip(batch.column("shard").to_pylist(), batch.column("blob").to_pylist(), strict=True):
            own = parts.setdefault(s, [])
            own.append(unpack_sorted(blob))
            if len(own) >= 12:
                parts[s] = [combine(np.concatenate([k for k, _ in own]), np.concatenate([c for _, c in own]))]
    return {s: combine(np.concatenate([k for k, _ in own]), np.concatenate([c for _, c in own])) for s, own in parts.items()}


# ---- level one -----------------------------------------------------------------------------------------


def build_vocabulary(training: DataFrame, folder: str, shards: int) -> list[tuple]:
    """(shard, file, words, tokens) in order of hash ranges."""
    cuts = np.array([(i << 64) // shards for i in range(1, shards)], dtype=np.uint64)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)

        def out() -> pa.RecordBatch:
            at = np.concatenate([[0], np.searchsorted(keys, cuts), [keys.size]])
            own = [s for s in range(shards) if at[s] < at[s + 1]]
            return _blobs(own, [pack_sorted(keys[at[s] : at[s + 1]], counts[at[s] : at[s + 1]]) for s in own])

        for batch in batches:
            for part in slices(batch, limit=SLICE):
                h, place, _ = tokens(part.column("text").to_pylist())
                keys, counts = combine(np.concatenate([keys, h]), np.concatenate([counts, np.bincount(place, minlength=h.size)]))
                if keys.size > WORDS_AT_ONCE:
                    yield out()
                    keys, counts = keys[:0], counts[:0]
        if keys.size:
            yield out()

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for s, (keys, counts) in _merged(batches).items():
            put_bytes(f"{folder}/words-{s:05d}.bin", *pack_arrays({"hash": keys, "count": counts.astype(np.uint32 if counts.max() < 1 << 32 else np.uint64)}))
            yield pa.record_batch({"shard": pa.array([s], pa.int32()), "words": pa.array([keys.size], pa.int64()), "tokens": pa.array([int(counts.sum())], pa.int64())})

    placed = training.mapInArrow(count, "shard int, blob binary").repartitionById(shards, F.col("shard"))
    found = {r.shard: r for r in placed.mapInArrow(store, "shard int, words long, tokens long").collect()}
    return [(s, f"{folder}/words-{s:05d}.bin" if s in found else "", found[s].words if s in found else 0, found[s].tokens if s in found else 0) for s in range(shards)]


_mapped: dict[str, dict[str, np.ndarray]] = {}


def mapped(uri: str) -> dict[str, np.ndarray]:
    if uri not in _mapped:
        while len(_mapped) >= MOST_MAPPED:
            _mapped.pop(next(iter(_mapped)))
        _mapped[uri] = unpack_arrays(get_buffer(uri))
    return _mapped[uri]


class Vocabulary:
    def __init__(self, shards: list[tuple]):
        self.shards = shards
        self.cuts = np.array([(i << 64) // len(shards) for i in range(1, len(shards))], dtype=np.uint64)
        self.base = np.concatenate([[0], np.cumsum([s[2] for s in shards])]).astype(np.int64)
        self.size, self.tokens = int(self.base[-1]), sum(s[3] for s in shards)

    def numbers(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(number or -1, count) of sorted hashes."""
        number, count = np.full(hashes.size, -1, dtype=np.int64), np.zeros(hashes.size, dtype=np.int64)
        at = np.concatenate([[0], np.searchsorted(hashes, self.cuts), [hashes.size]])
        for s in range(len(self.shards)):
            a, b = int(at[s]), int(at[s + 1])
            if a < b and self.shards[s][2]:
                m, h = mapped(self.shards[s][1]), hashes[a:b]
                place = np.minimum(np.searchsorted(m["hash"], h), m["hash"].size - 1)
                hit = m["hash"][place] == h
                number[a:b] = np.where(hit, place + self.base[s], -1)
                count[a:b] = np.where(hit, m["count"][place], 0)
        return number, count

    def counts(self, begin: int, end: int) -> np.ndarray:
        """Counts of the words numbered begin to end."""
        parts = []
        for s in range(len(self.shards)):
            a, b = max(begin, int(self.base[s])), min(end, int(self.base[s + 1]))
            if a < b:
                parts.append(np.asarray(mapped(self.shards[s][1])["count"][a - self.base[s] : b - self.base[s]]).astype(np.int64))
        return np.concatenate(parts) if parts else np.zeros(0, np.int64)


# ---- the levels above ----------------------------------------------------------------------------------


def radix(vocabulary: Vocabulary) -> int:
    """A gram's key is its context's number times this plus its last word's number; the largest digit stands for unknown words."""
    if vocabulary.size >= (1 << 32) - 1:
        raise OverflowError("a vocabulary of 2^32 words needs wider keys")
    return vocabulary.size + 1


def pair_cuts(vocabulary: Vocabulary, pieces: int) -> np.ndarray:
    """Keys that cut all pair tokens into like pieces: by the contexts' counts and, inside a context, by the words'."""
    if pieces <= 1 or not vocabulary.tokens:
        return np.zeros(0, dtype=np.uint64)
    total, goals = vocabulary.tokens, [vocabulary.tokens * i // pieces for i in range(1, pieces)]
    sums = np.concatenate([[0], np.cumsum([s[3] for s in vocabulary.shards])]).astype(np.int64)

    def at(goal: int) -> tuple[int, float]:
        """The word at which the running count passes the goal, and how far into its count."""
        s = min(int(np.searchsorted(sums, goal, side="right")) - 1, len(vocabulary.shards) - 1)
        run = np.cumsum(vocabulary.counts(int(vocabulary.base[s]), int(vocabulary.base[s + 1])))
        i = int(np.searchsorted(run, goal - sums[s], side="right"))
        before = int(run[i - 1]) if i else 0
        return int(vocabulary.base[s]) + i, (goal - int(sums[s]) - before) / (int(run[i]) - before)

    out = []
    for goal in goals:
        u, share = at(goal)
        out.append(u * radix(vocabulary) + (at(int(total * share))[0] if share > 0 else 0))
    return np.unique(np.array(out, dtype=np.uint64))


def counts_of_counts(counts: np.ndarray) -> list[int]:
    """How many grams were counted once, twice, three and four times."""
    return np.bincount(np.minimum(counts, 5), minlength=6)[1:5].tolist()


def discounts(n: list[int]) -> np.ndarray:
    """By count 0, 1, 2, 3 and more, from the counts of counts."""
    y = n[0] / (n[0] + 2 * n[1]) if n[0] else 0.5
    return np.array([0.0, *(min(max((i + 1) - (i + 2) * y * n[i + 1] / n[i] if n[i] else 0.5, 0.1), i + 0.9) for i in range(3))])


def gram_counts(seq: np.ndarray, pos: np.ndarray, base: int, order: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """(keys, counts) of each level from two on over word numbers `seq` at places `pos` of their texts, the first of which is the end before it.

    A key from level three on holds the number of its context among the level below's keys.
    """
    number, out = seq.astype(np.uint64), []
    for k in range(2, order + 1):
        at = np.flatnonzero(pos >= k - 1)
        keys, back, counts = np.unique(number[at - 1] * np.uint64(base) + seq[at].astype(np.uint64), return_inverse=True, return_counts=True)
        out.append((keys, counts))
        number = np.zeros(seq.size, dtype=np.uint64)
        number[at] = back.astype(np.uint64)
    return out


def cut_levels(levels: list[tuple[np.ndarray, np.ndarray]], cuts: np.ndarray, base: int) -> Iterator[tuple[int, list[tuple[np.ndarray, np.ndarray]]]]:
    """(shard, its part of each level, contexts numbered anew) of the shards that have any."""
    bounds = [np.concatenate([[0], np.searchsorted(levels[0][0], cuts), [levels[0][0].size]]).astype(np.int64)]
    for keys, _ in levels[1:]:
        bounds.append(np.searchsorted(keys, bounds[-1].astype(np.uint64) * np.uint64(base)))
    for s in range(cuts.size + 1):
        if bounds[0][s] < bounds[0][s + 1]:
            part = [(levels[0][0][bounds[0][s] : bounds[0][s + 1]], levels[0][1][bounds[0][s] : bounds[0][s + 1]])]
            for k in range(1, len(levels)):
                a, b = bounds[k][s], bounds[k][s + 1]
                part.append((levels[k][0][a:b] - np.uint64(int(bounds[k - 1][s]) * base), levels[k][1][a:b]))
            yield s, part


def join_levels(parts: list[list[tuple[np.ndarray, np.ndarray]]], base: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """The sums of several parts of one shard."""
    if len(parts) == 1:
        return parts[0]
    out, renamed = [], [None] * len(parts)
    for k in range(len(parts[0])):
        keys = [p[k][0] if r is None else r[(p[k][0] // np.uint64(base)).astype(np.int64)] * np.uint64(base) + p[k][0] % np.uint64(base) for p, r in zip(parts, renamed, strict=True)]
        out.append(combine(np.concatenate(keys), np.concatenate([p[k][1] for p in parts])))
        renamed = [np.searchsorted(out[-1][0], x).astype(np.uint64) for x in keys]
    return out


def pack_levels(levels: list[tuple[np.ndarray, np.ndarray]]) -> bytes:
    blobs = [pack_sorted(*x) for x in levels]
    return np.array([len(b) for b in blobs], dtype=np.uint64).tobytes() + b"".join(blobs)


def unpack_levels(data: bytes, levels: int) -> list[tuple[np.ndarray, np.ndarray]]:
    ends = 8 * levels + np.concatenate([[0], np.cumsum(np.frombuffer(data, np.uint64, levels))]).astype(int)
    return [unpack_sorted(data[a:b]) for a, b in zip(ends, ends[1:], strict=False)]


def extended(place: np.ndarray, sizes: np.ndarray, end: int) -> tuple[np.ndarray, np.ndarray]:
    """The texts' tokens with the end before each text too, and each token's place in its text."""
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]]).astype(np.int64)
    own = np.insert(place, starts, end)
    return own, np.arange(own.size) - np.repeat(starts + np.arange(sizes.size), sizes + 1)


def count_grams(training: DataFrame, vocabulary: Vocabulary, folder: str, pieces: int, order: int) -> tuple[list[int], list[list[int]]]:
    """Counts of all levels in a file for each shard; returns the shards' first keys by number, None for empty ones, and each level's counts of counts over all shards."""
    cuts, base = pair_cuts(vocabulary, pieces), radix(vocabulary)
    shards, levels = cuts.size + 1, order - 1

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def out() -> Iterator[pa.RecordBatch]:
            seq, pos = (np.concatenate(x) for x in zip(*held, strict=True))
            for s, part in cut_levels(gram_counts(seq, pos, base, order), cuts, base):
                yield _blobs([s], [pack_levels(part)])

        for batch in batches:
            for part in slices(batch, limit=SLICE):
                h, place, sizes = tokens(part.column("text").to_pylist())
                number, _ = vocabulary.numbers(h)
                own, pos = extended(place, sizes, int(np.searchsorted(h, np.uint64(END))))
                held.append((number[own], pos))
                if sum(len(x) for x, _ in held) > TOKENS_AT_ONCE:
                    yield from out()
                    held.clear()
        if held:
            yield from out()

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts: dict[int, list] = {}
        for batch in batches:
            for s, blob in zip(batch.column("shard").to_pylist(), batch.column("blob").to_pylist(), strict=True):
                own = parts.setdefault(s, [])
                own.append(unpack_levels(blob, levels))
                if len(own) >= 8:
                    parts[s] = [join_levels(own, base)]
        for s in sorted(parts):
            whole = join_levels(parts.pop(s), base)
            put_bytes(f"{folder}/counts-{s:05d}.bin", pack_levels(whole))
            yield pa.record_batch({"shard": pa.array([s], pa.int32()), "n": pa.array([[x for _, c in whole for x in counts_of_counts(c)]], pa.list_(pa.int64()))})

    placed = training.mapInArrow(count, "shard int, blob binary").repartitionById(shards, F.col("shard"))
    rows = sorted(placed.mapInArrow(store, "shard int, n array<long>").collect())
    total = np.sum([r.n for r in rows], axis=0).reshape(levels, 4).tolist() if rows else [[0] * 4] * levels
    starts = [0, *cuts.tolist()]
    return [(r.shard, starts[r.shard]) for r in rows], total


def write_levels(spark, counted: list[tuple[int, int]], vocabulary: Vocabulary, folder: str, totals: list[list[int]]) -> list[tuple]:
    """The tries of all shards; (first key, file, first context, its mass, last context, its mass) in key order."""
    base, cut = radix(vocabulary), [discounts(n) for n in totals]

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for s in batch.column("shard").to_pylist():
                levels, arrays = unpack_levels(get_buffer(f"{folder}/counts-{s:05d}.bin").tobytes(), len(cut)), {}
                for k, ((keys, counts), d) in enumerate(zip(levels, cut, strict=True), 2):
                    context = (keys // np.uint64(base)).astype(np.int64)
                    if k == 2:
                        first, last = int(context[0]), int(context[-1])
                        context, contexts = context - first, last - first + 1
                        total = vocabulary.counts(first, last + 1)
                    else:
                        contexts = levels[k - 3][0].size
                        total = np.bincount(context, counts, contexts)
                    own = d[np.minimum(counts, 3)]
                    n, mass = np.bincount(context, minlength=contexts), np.bincount(context, own, contexts)
                    if k == 2:
                        ends = float(mass[0]), float(mass[-1])
                    share = np.log10((counts - own) / total[context])
                    with np.errstate(divide="ignore", invalid="ignore"):
                        weight = np.log10(mass / total)
                    arrays |= EliasFano.encode(context.astype(np.uint64) * np.uint64(base) + keys % np.uint64(base), contexts * base, f"next{k}")
                    arrays |= EliasFano.encode(np.concatenate([[0], np.cumsum(n)]), keys.size + 1, f"pointer{k}")
                    arrays |= {f"share{k}": np.clip(np.round(-share / SHARE_STEP), 0, 255).astype(np.uint8), f"weight{k}": np.where(n > 0, np.clip(np.round(-np.where(n > 0, weight, 0.0) / WEIGHT_STEP), 0, 65534), 65535).astype(np.uint16)}
                put_bytes(f"{folder}/trie-{s:05d}.bin", *pack_arrays(arrays))
                yield pa.record_batch({"shard": pa.array([s], pa.int32()), "first": pa.array([first]), "last": pa.array([last]), "first_mass": pa.array([ends[0]]), "last_mass": pa.array([ends[1]])})

    rows = shard_frame(spark, [(i, s) for i, (s, _) in enumerate(counted)], "place int, shard int", "place")
    starts = dict(counted)
    done = sorted(rows.select("shard").mapInArrow(encode, "shard int, first long, last long, first_mass double, last_mass double").collect())
    return [(starts[r.shard], f"{folder}/trie-{r.shard:05d}.bin", r.first, r.first_mass, r.last, r.last_mass) for r in done]


class Trie:
    def __init__(self, vocabulary: Vocabulary, shards: list[tuple], order: int = ORDER):
        self.vocabulary, self.shards, self.order, self.base = vocabulary, shards, order, radix(vocabulary)
        self.starts = np.array([s[0] for s in shards[1:]], dtype=np.uint64)
        parts: dict[int, list[float]] = {}
        for _, _, first, a, last, b in shards:
            parts.setdefault(first, []).append(a)
            if last != first:
                parts.setdefault(last, []).append(b)
        #: Words whose successors lie in several shards, few by construction: log10 of their whole weight.
        self.split = {u: math.log10(sum(m) / int(vocabulary.counts(u, u + 1)[0])) for u, m in parts.items() if len(m) > 1}
        self.open: dict[tuple[int, int], tuple] = {}

    def _level(self, i: int, k: int) -> tuple:
        if (i, k) not in self.open:
            arrays = mapped(self.shards[i][1])
            self.open[i, k] = EliasFano(arrays, f"next{k}"), EliasFano(arrays, f"pointer{k}"), arrays[f"share{k}"], arrays[f"weight{k}"]
        return self.open[i, k]

    def lookup(self, k: int, keys: np.ndarray, bounds: np.ndarray, below: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of sorted distinct grams of k words: share (zero where unseen), weight of the context, number in the shard or -1.

        bounds: where each shard's grams begin; below: numbers of the level below's grams, which the keys' contexts count.
        """
        share, weight, number = np.zeros(keys.size), np.ones(keys.size), np.full(keys.size, -1, dtype=np.int64)
        for i in range(len(self.shards)):
            a, b = int(bounds[i]), int(bounds[i + 1])
            if a >= b:
                continue
            successors, pointer, shares, weights = self._level(i, k)
            u, w = (keys[a:b] // np.uint64(self.base)).astype(np.int64), (keys[a:b] % np.uint64(self.base)).astype(np.int64)
            u = u - self.shards[i][2] if below is None else below[u]
            ok = np.flatnonzero((u >= 0) & (u < pointer.n - 1))
            if not ok.size:
                continue
            context, back = np.unique(u[ok], return_inverse=True)
            begin, end = (x[back] for x in pointer.access_two(context))
            found = np.full(ok.size, -1, dtype=np.int64)
            some = np.flatnonzero(begin < end)
            found[some] = successors.find(u[ok[some]] * self.base + w[ok[some]], begin[some], end[some])
            hit = found >= 0
            share[a + ok[hit]] = 10 ** (-SHARE_STEP * shares[found[hit]].astype(float))
            code = weights[u[ok]]
            weight[a + ok] = np.where(code < 65535, 10 ** (-WEIGHT_STEP * code.astype(float)), 1.0)
            number[a + ok] = found
        return share, weight, number

    def score(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """n_tokens, n_known, base score and score of each text."""
        h, place, sizes = tokens(texts)
        number, count = self.vocabulary.numbers(h)
        base = (count + 1) / (self.vocabulary.tokens + self.vocabulary.size + 1)
        own, pos = extended(place, sizes, int(np.searchsorted(h, np.uint64(END))))
        # an unknown word is looked up as a number that no word has, for its context's weight alone
        word = np.where(number < 0, self.base - 1, number)[own]
        text, p = np.repeat(np.arange(sizes.size), sizes + 1), base[own]
        logs, known = np.log10(p), number[own]
        bounds = below = None
        for k in range(2, self.order + 1 if self.shards else 2):
            at = np.flatnonzero((pos >= k - 1) & np.concatenate([[False], known[:-1] >= 0]))
            keys, back = np.unique(known[at - 1].astype(np.uint64) * np.uint64(self.base) + word[at].astype(np.uint64), return_inverse=True)
            if bounds is None:
                bounds = np.concatenate([[0], np.searchsorted(keys, self.starts), [keys.size]])
            else:
                bounds = np.searchsorted(keys, bounds.astype(np.uint64) * np.uint64(self.base))
            share, weight, below = self.lookup(k, keys, bounds, below)
            if k == 2:
                for u, log in self.split.items():
                    a, b = np.searchsorted(keys, np.array([u * self.base, (u + 1) * self.base], dtype=np.uint64))
                    weight[a:b] = 10**log
            p[at] = share[back] + weight[back] * p[at]
            known = np.full(own.size, -1, dtype=np.int64)
            known[at] = np.where(below >= 0, np.arange(keys.size), -1)[back]
        told = pos > 0
        sums = lambda x: np.bincount(text[told], x[told], sizes.size)
        return sizes, sums((count > 0)[own]).astype(np.int64), sums(logs), sums(np.log10(p))


# ---- the operator --------------------------------------------------------------------------------------


def train(training: DataFrame, folder: str, text_bytes: int, order: int = ORDER) -> tuple[list[tuple], list[tuple]]:
    """Builds all levels; the numbers of shards follow the amount of text, the model does not depend on them."""
    shards = build_vocabulary(training, folder, max(1, -(-text_bytes // (VOCABULARY_SHARD * 120))))
    vocabulary = Vocabulary(shards)
    if not vocabulary.tokens:
        return shards, []
    counted, totals = count_grams(training, vocabulary, folder, max(1, -(-vocabulary.tokens // GRAM_SHARD)), order)
    return shards, write_levels(training.sparkSession, counted, vocabulary, folder, totals)


def scored(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score for `docs` (doc_id, text); `order`: words of the longest gram."""
    if order < 2:
        raise ValueError("a trie has at least two levels")
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    training = docs.where(~in_fold(7, 2)).select("text")
    size = training.agg(F.sum(F.octet_length("text") + 1)).first()[0] or 0
    vocabulary, shards = train(training, new_folder(docs.sparkSession, "trie"), size, order)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        trie = Trie(Vocabulary(vocabulary), shards, order)
        for batch in batches:
            for part in slices(batch, limit=SLICE):
                n, known, base, score = trie.score(part.column("text").to_pylist())
                yield pa.record_batch({"doc_id": part.column("doc_id"), "n_tokens": pa.array(n), "n_known": pa.array(known), "train_tokens": pa.array(np.full(n.size, trie.vocabulary.tokens)), "base_score": pa.array(base), "score": pa.array(score)})

    out = docs.mapInArrow(work, "doc_id long, n_tokens long, n_known long, train_tokens long, base_score double, score double")
    return out.select("doc_id", in_fold(7, 2).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
