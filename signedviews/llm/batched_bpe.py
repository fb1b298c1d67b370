"""Byte-level BPE in numpy: merge rounds over the symbols of many words at once.

The symbols of all words of a batch lie in one flat array. A round looks every neighbouring pair up by
binary search over the sorted pair keys, finds the lowest rank of each word, and replaces that word's
occurrences of the winning pair, left to right. Words without a mergeable pair leave the array, so a
round costs what is still open. Each distinct word is merged once while it stays cached. A word of more than LONG
bytes (a run without any break) would stay open for as many rounds as it has ranks; it goes through a heap of its own
pairs instead, in the same order of merges.

Defined results: a null text is the empty text (no ids); special tokens that stand in a text are one id
each, as the tokenizers library treats them; any text, however long, is encoded whole.
"""

from __future__ import annotations

import hashlib
import heapq
import json

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from signedviews.llm.binary_ids import cut, fill, looked_up
from signedviews.llm.common import map_slices

NONE = np.iinfo(np.int64).max
_models: dict[str, "BatchedBpe"] = {}


def printable_bytes() -> dict[str, int]:
    """The characters by which byte-level vocabularies spell bytes: printable ones stand for themselves, the others follow from code point 256 on."""
    own = [*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out = {chr(b): b for b in own}
    return out | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(own))}


class BatchedBpe:
    CACHE, LONG = 250_000, 2_000

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab, spell = spec["model"]["vocab"], printable_bytes()
        merges = [m.split(" ") if isinstance(m, str) else m for m in spec["model"]["merges"]]
        self.size = max(vocab.values()) + 1
        left, right, made = (np.array([vocab[x] for x in side], dtype=np.int64) for side in (*zip(*merges, strict=True), [a + b for a, b in merges]))
        keys = left * self.size + right
        order = np.argsort(keys, kind="stable")
        self.pair_keys, self.pair_rank, self.pair_made = keys[order], order.astype(np.int64), made[order]
        self.byte_id = np.zeros(256, dtype=np.int64)
        for ch, b in spell.items():
            self.byte_id[b] = vocab[ch]
        self.token_bytes = [b""] * max(self.size, 1 + max((t["id"] for t in spec.get("added_tokens", [])), default=0))
        for token, i in vocab.items():
            self.token_bytes[i] = bytes(spell[c] for c in token) if all(c in spell for c in token) else token.encode()
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        for token, i in self.special.items():
            self.token_bytes[i] = token.encode()
        self.special_cut = regex.compile("(" + "|".join(regex.escape(t) for t in sorted(self.special, key=len, reverse=True)) + ")") if self.special else None
        self.seen: dict[str, bytes] = {}
        self.pair_place: dict[int, int] | None = None

    def _rank(self, sym: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of each symbol and its right neighbour: the pair's rank (NONE without one) and its place in the tables."""
        keys = sym[:-1] * self.size + sym[1:]
        at = np.minimum(np.searchsorted(self.pair_keys, keys), self.pair_keys.size - 1)
        rank = np.where((self.pair_keys[at] == keys) & inside[:-1], self.pair_rank[at], NONE)
        return np.append(rank, NONE), np.append(at, 0)

    def merge(self, words: list[bytes]) -> list[np.ndarray]:
        """ids of each word, by rounds over all of them."""
        out: list[np.ndarray | None] = [None] * len(words)
        sizes = np.array([len(w) for w in words], dtype=np.int64)
        for i in np.flatnonzero(sizes == 0).tolist():
            out[i] = np.zeros(0, dtype="<u4")
        live = np.flatnonzero(sizes)
        sym, sizes = self.byte_id[np.frombuffer(b"".join(words), dtype=np.uint8)], sizes[live]
        while live.size:
            starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
            inside = np.ones(sym.size, dtype=bool)
            inside[starts + sizes - 1] = False
            rank, at = self._rank(sym, inside)
            best = np.minimum.reduceat(rank, starts)
            open_ = best != NONE
            if not open_.all():
                flat = sym.astype("<u4")
                for i, s, n in zip(live[~open_].tolist(), starts[~open_].tolist(), sizes[~open_].tolist(), strict=True):
                    out[i] = flat[s : s + n]
                keep = np.repeat(open_, sizes)
                at, rank, sym = at[keep], rank[keep], sym[keep]
                live, sizes, best = live[open_], sizes[open_], best[open_]
                if not live.size:
                    break
            hit = rank == np.repeat(best, sizes)
            if (hit[1:] & hit[:-1]).any():
                # of a run of equal overlapping pairs, every second one counts
                place = np.flatnonzero(hit)
                new_run = np.concatenate([[True], np.diff(place) != 1])
                first = np.maximum.accumulate(np.where(new_run, np.arange(place.size), 0))
                hit[place[(np.arange(place.size) - first) % 2 == 1]] = False
            pos = np.flatnonzero(hit)
            sym[pos] = self.pair_made[at[pos]]
            stay = np.ones(sym.size, dtype=bool)
            stay[pos + 1] = False
            word_of = np.repeat(np.arange(sizes.size), sizes)
            sizes = sizes - np.bincount(word_of[pos], minlength=sizes.size)
            sym = sym[stay]
        return out

    def merge_long(self, word: bytes) -> np.ndarray:
        """ids of one word, pair by pair from the lowest rank on, the leftmost first."""
        sym = self.byte_id[np.frombuffer(word, dtype=np.uint8)]
        inside = np.ones(sym.size, dtype=bool)
        inside[-1] = False
        rank, at = self._rank(sym, inside)
        heap = [(r, i, a) for i, (r, a) in enumerate(zip(rank.tolist(), at.tolist(), strict=True)) if r != NONE]
        heapq.heapify(heap)
        if self.pair_place is None:
            self.pair_place = {k: i for i, k in enumerate(self.pair_keys.tolist())}
        find, ranks, made, keys, size = self.pair_place.get, self.pair_rank.tolist(), self.pair_made, self.pair_keys, self.size
        own, n = sym.tolist(), sym.size
        after, before = [*range(1, n), -1], [-1, *range(n - 1)]

        def push(i: int, j: int) -> None:
            if i >= 0 and j >= 0 and (place := find(own[i] * size + own[j])) is not None:
                heapq.heappush(heap, (ranks[place], i, place))

        while heap:
            _, i, place = heapq.heappop(heap)
            j = after[i]
            # a pair that a neighbour's merge has taken apart is passed over
            if own[i] < 0 or j < 0 or own[i] * size + own[j] != keys[place]:
                continue
            own[i], own[j] = int(made[place]), -1
            after[i] = after[j]
            if after[j] >= 0:
                before[after[j]] = i
            push(before[i], i)
            push(i, after[i])
        return np.array([x for x in own if x >= 0], dtype="<u4")

    def encode(self, texts: list[str]) -> list[bytes]:
        """Each text's ids as little-endian unsigned 32-bit integers."""
        split = [self._split(t) for t in texts]
        found, new = looked_up(self.seen, split)
        for i in range(0, len(new), 50_000):
            part = new[i : i + 50_000]
            raw = [p.encode("utf-8", "surrogatepass") for p in part]
            short = [i for i, r in enumerate(raw) if len(r) <= self.LONG]
            self.seen.update(zip([part[i] for i in short], (ids.tobytes() for ids in self.merge([raw[i] for i in short])), strict=True))
            self.seen.update((p, self.merge_long(r).tobytes()) for p, r in zip(part, raw, strict=True) if len(r) > self.LONG)
        fill(self.seen, split, found)
        out = [b"".join(f) for f in found]
        if len(self.seen) > self.CACHE:
            for p in new:
                del self.seen[p]
        return out

    def _split(self, text: str) -> list[str]:
        if self.special_cut and any(t in text for t in self.special):
            for t, i in self.special.items():
                self.seen[t] = np.array([i], dtype="<u4").tobytes()
            return [p for part in self.special_cut.split(text) for p in ([part] if part in self.special else cut(part))]
        return cut(text)

    def decode(self, ids: np.ndarray) -> str:
        return b"".join(map(self.token_bytes.__getitem__, ids.tolist())).decode("utf-8", "replace")


def model(path: str) -> BatchedBpe:
    if path not in _models:
        _models[path] = BatchedBpe(path)
    return _models[path]


def encode_decode(docs: DataFrame, tokenizer: str, texts: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of `docs` (doc_id, text); with `texts` also ids (array) and decoded."""
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>, decoded string" * texts

    def work(batch: pa.RecordBatch) -> pa.RecordBatch:
        bpe = model(tokenizer)
        ids = bpe.encode([t or "" for t in batch.column("text").to_pylist()])
        arrays = [np.frombuffer(x, dtype="<u4") for x in ids]
        decoded = [bpe.decode(x) for x in arrays]
        out = {"doc_id": batch.column("doc_id"), "n_tokens": pa.array([x.size for x in arrays], pa.int64()), "ids_sha256": pa.array([hashlib.sha256(x).hexdigest() for x in ids]), "decoded_sha256": pa.array([hashlib.sha256(t.encode("utf-8")).hexdigest() for t in decoded])}
        return pa.record_batch(out | ({"ids": pa.array([x.astype(np.int32) for x in arrays], pa.list_(pa.int32())), "decoded": pa.array(decoded)} if texts else {}))

    return map_slices(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), work, schema, limit=1_000_000)
