"""Benchmark decontamination: training passages as queries against a BM25 index of the test items.

The index holds, for each word, the items it occurs in with its impact: BM25 weight divided by the item's
own score, so that a passage with all words of an item scores one. Impacts lie in blocks of BLOCK items
with the block's largest one. A passage is a window of whole chunks of STRIDE words, one window from each
chunk on, wide enough that any item lies whole in one. Words whose impacts cannot add up to the threshold
in any item by themselves are not essential. The windows of a slice are first bounded at once, for each
block of items, by the essential words' block maxima; what may reach THRESHOLD in some block is searched by
block-max WAND for every item above it. Last, item and passage are compared by
word 5-shingles: OVERLAP of the item's and PART of its question's and of its answer's must be there. The
answer is the item's last sentence, or its last quarter where it has one sentence.

Defined results: null or empty texts and items match nothing; an item shorter than a shingle is compared
whole; equal items are all reported; an empty benchmark leaves every document clean.
"""

from __future__ import annotations

import pickle
import re
from bisect import bisect_left
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from signedviews.llm.common import get_buffer, map_slices, new_folder, put_bytes, stage_table

K1, B, BLOCK, THRESHOLD = 1.2, 0.75, 8, 0.6
SHINGLE, OVERLAP, PART, STRIDE = 5, 0.8, 0.5, 32
#: Items in one part of the index; each passage searches all parts. Statistics are those of all items together.
ITEMS = 20_000
#: Lower case, and ASCII punctuation as a space.
PLAIN = bytes(range(65)).translate(None) + bytes(range(97, 123)) + bytes(range(91, 256))
PLAIN = bytes(32 if chr(b) in "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~" else PLAIN[b] for b in range(256))


def plain_words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(PLAIN).split()


def shingles(w: list[bytes]) -> set[bytes]:
    return {b" ".join(w[i : i + SHINGLE]) for i in range(max(1, len(w) - SHINGLE + 1))} if w else set()


def parts(text: str) -> tuple[list[bytes], list[bytes]]:
    """Words of the question and of the answer."""
    sentences = [x for s in re.split(r"(?<=[.!?])\s+", text) if (x := plain_words(s))]
    if len(sentences) > 1:
        return [w for s in sentences[:-1] for w in s], sentences[-1]
    w = plain_words(text)
    cut = len(w) - len(w) // 4
    return w[:cut], w[cut:]


@dataclass
class Index:
    """Postings by word number: item places (ascending), impacts, and blocks of them."""

    ids: list[int]
    vocabulary: list[bytes]
    starts: np.ndarray
    items: np.ndarray
    impacts: np.ndarray
    most: np.ndarray
    essential: np.ndarray
    rest: np.ndarray
    shingles: list[tuple[set, set, set]]
    window: int

    def __post_init__(self):
        self.value_set = pa.array(self.vocabulary, pa.binary())
        self.blocks = []
        for t in range(len(self.vocabulary)):
            s, e = self.starts[t], self.starts[t + 1]
            block, first = np.unique(self.items[s:e] // BLOCK, return_index=True)
            self.blocks.append((block, np.maximum.reduceat(self.impacts[s:e], first)))
        cut = self.starts.tolist()
        self.posts = [self.items[s:e].tolist() for s, e in zip(cut, cut[1:], strict=False)]
        self.weights = [self.impacts[s:e].tolist() for s, e in zip(cut, cut[1:], strict=False)]
        self.tops = [dict(zip(b.tolist(), m.tolist(), strict=True)) for b, m in self.blocks]
        self.peaks = self.most.tolist()
        self.block_starts = np.concatenate([[0], np.cumsum([b.size for b, _ in self.blocks])]).astype(np.int64)
        self.block_of = np.concatenate([b for b, _ in self.blocks]) if self.blocks else np.zeros(0, np.int64)
        self.block_most = np.concatenate([m for _, m in self.blocks]) if self.blocks else np.zeros(0)
        self.block_rest = np.maximum.reduceat(self.rest, np.arange(0, self.rest.size, BLOCK)) if self.rest.size else np.zeros(1)


@dataclass(frozen=True)
class Statistics:
    """Of all items: how many, words in all, and for each word the items that hold it (those that this part asks for at least)."""

    items: int
    words: int
    holding: dict[bytes, int]


def statistics(rows: list[tuple[int, str]]) -> Statistics:
    texts = [w for _, t in rows if (w := plain_words(t))]
    return Statistics(len(texts), sum(map(len, texts)), Counter(w for t in texts for w in set(t)))


def build(rows: list[tuple[int, str]], whole: Statistics | None = None) -> Index:
    """The index of these items; impacts by the statistics of the whole benchmark, of which they may be a part."""
    whole = whole or statistics(rows)
    rows = sorted((i, t) for i, t in rows if plain_words(t))
    texts = [plain_words(t) for _, t in rows]
    df, total, mean = whole.holding, whole.items, whole.words / max(1, whole.items)
    n, vocabulary = len(rows), sorted({w for t in texts for w in t})
    number = {w: i for i, w in enumerate(vocabulary)}
    posts: list[list[tuple[int, float]]] = [[] for _ in vocabulary]
    for i, t in enumerate(texts):
        tf = Counter(t)
        raw = {w: np.log(1 + (total - df[w] + 0.5) / (df[w] + 0.5)) * c * (K1 + 1) / (c + K1 * (1 - B + B * len(t) / mean)) for w, c in tf.items()}
        whole = sum(raw.values())
        for w, x in raw.items():
            posts[number[w]].append((i, x / whole))
    most = np.array([max(x for _, x in p) for p in posts])
    mass, essential = np.zeros(n), np.ones(len(vocabulary), dtype=bool)
    for t in sorted(range(len(vocabulary)), key=lambda t: (-len(posts[t]), most[t])):
        more = mass.copy()
        for i, x in posts[t]:
            more[i] += x
        if more.max() > THRESHOLD - 0.2:
            break
        mass, essential[t] = more, False
    flat = [(i, x) for p in posts for i, x in p]
    sh = []
    for (_, text), w in zip(rows, texts, strict=True):
        q, a = parts(text)
        sh.append((shingles(w), shingles(q), shingles(a)))
    return Index([i for i, _ in rows], vocabulary, np.concatenate([[0], np.cumsum([len(p) for p in posts])]).astype(int), np.array([i for i, _ in flat], dtype=np.int64), np.array([x for _, x in flat]), most, essential, mass, sh, -(-(max(map(len, texts), default=1) + STRIDE - 1) // STRIDE) * STRIDE)


def block_max_wand(index: Index, terms: list[int], threshold: float = THRESHOLD) -> list[tuple[int, float]]:
    """(item place, score) of every item whose score over the distinct terms reaches the threshold."""
    # an open list: its next item, place in the postings, number
    lists, end = [(index.posts[t][0], 0, t) for t in terms], 1 << 62
    out, need, most = [], threshold - 1e-9, index.peaks
    while lists:
        lists.sort()
        bound, pivot = 0.0, -1
        for k, (_, _, t) in enumerate(lists):
            bound += most[t]
            if bound >= need:
                pivot = k
                break
        if pivot < 0:
            break
        item = lists[pivot][0]
        while pivot + 1 < len(lists) and lists[pivot + 1][0] == item:
            pivot += 1
        block, ahead = item // BLOCK, lists[: pivot + 1]
        if sum(index.tops[t].get(block, 0.0) for _, _, t in ahead) < need:
            goal = min((block + 1) * BLOCK, lists[pivot + 1][0] if pivot + 1 < len(lists) else end)
        else:
            if lists[0][0] == item:
                total = sum(index.weights[t][at] for _, at, t in ahead)
                if total >= need:
                    out.append((item, total))
                goal = item + 1
            else:
                goal = item
        moved = []
        for x in ahead:
            if x[0] < goal:
                post = index.posts[x[2]]
                at = bisect_left(post, goal, x[1])
                if at == len(post):
                    continue
                x = (post[at], at, x[2])
            moved.append(x)
        lists[: pivot + 1] = moved
    return out


def _bounded(index: Index, number: np.ndarray, chunk: np.ndarray, first: np.ndarray) -> np.ndarray:
    """The chunks at which a window begins that some block of items could match.

    number: the word's number at each place, -1 for others; chunk: its chunk; first: of each chunk, the first of its text.
    """
    at = np.flatnonzero(np.append(index.essential, False)[number])
    t = number[at]
    n = index.block_starts[t + 1] - index.block_starts[t]
    flat = np.repeat(index.block_starts[t] - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(int(n.sum()))
    width = index.block_rest.size
    key, back = np.unique(np.repeat(chunk[at], n) * width + index.block_of[flat], return_inverse=True)
    mass = np.bincount(back, index.block_most[flat], key.size)
    own, block = key // width, key % width
    keys, masses = [], []
    for j in range(index.window // STRIDE):
        ok = own - j >= first[own]
        keys.append((own[ok] - j) * width + block[ok])
        masses.append(mass[ok])
    key, back = np.unique(np.concatenate(keys), return_inverse=True)
    mass = np.bincount(back, np.concatenate(masses), key.size)
    return np.unique(key[mass >= THRESHOLD - index.block_rest[key % width] - 1e-6] // width)


def search(index: Index, texts: list[str | None]) -> list[set[int]]:
    """The ids of the items found in each text."""
    out: list[set[int]] = [set() for _ in texts]
    split = [plain_words(t) for t in texts]
    sizes = np.array([len(w) for w in split], dtype=np.int64)
    if not index.ids or not sizes.sum():
        return out
    flat = pa.array([w for s in split for w in s], pa.binary())
    number = pc.fill_null(pc.index_in(flat, value_set=index.value_set), -1).to_numpy(zero_copy_only=False).astype(np.int64)
    begin = np.concatenate([[0], np.cumsum(sizes)])
    chunks = -(-sizes // STRIDE)
    base = np.concatenate([[0], np.cumsum(chunks)])
    doc_of = np.repeat(np.arange(sizes.size), sizes)
    chunk = base[doc_of] + (np.arange(int(sizes.sum())) - begin[doc_of]) // STRIDE
    chunk_doc = np.repeat(np.arange(sizes.size), chunks)
    for c in _bounded(index, number, chunk, base[chunk_doc]).tolist():
        d = int(chunk_doc[c])
        s = int(begin[d] + (c - base[d]) * STRIDE)
        e = min(s + index.window, int(begin[d + 1]))
        terms = np.unique(number[s:e])
        found = block_max_wand(index, terms[terms >= 0].tolist())
        if found:
            own = split[d][s - begin[d] : e - begin[d]]
            out[d].update(index.ids[i] for i, _ in found if verified(index.shingles[i], own))
    return out


def verified(item: tuple[set, set, set], passage: list[bytes]) -> bool:
    """Whether enough of the item, its question and its answer stand in the passage; a part of fewer words than a shingle is looked for as it is."""
    own, text = shingles(passage), b" %b " % b" ".join(passage)
    held = lambda s: s in own or (s.count(b" ") < SHINGLE - 1 and b" %b " % s in text)
    share = lambda part: sum(map(held, part)) / len(part) if part else 1.0
    whole, question, answer = item
    return share(whole) >= OVERLAP and share(question) >= PART and share(answer) >= PART


_indexes: dict[str, Index] = {}
#: Parts of indexes that a worker keeps at once.
OPEN_PARTS = 4


def _index(uri: str) -> Index:
    if uri not in _indexes:
        while len(_indexes) >= OPEN_PARTS:
            _indexes.pop(next(iter(_indexes)))
        _indexes[uri] = build(*pickle.loads(get_buffer(uri).tobytes()))
    return _indexes[uri]


def write_parts(items: DataFrame, folder: str, most: int = ITEMS) -> list[str]:
    """The benchmark in files of about `most` items, each with the statistics of all items for its own words; the driver sees the list of files only."""
    items = items.select(F.col("item_id").cast("long").alias("item_id"), "text").where("item_id is not null and text is not null")
    parts = max(1, -(-items.count() // most))
    placed = items.withColumn("_part", F.pmod(F.xxhash64("item_id", "text"), F.lit(parts)).cast("int"))

    def words_of(batch: pa.RecordBatch) -> pa.RecordBatch:
        split = [(p, w) for p, t in zip(batch.column("_part").to_pylist(), batch.column("text").to_pylist(), strict=True) if (w := plain_words(t))]
        # the empty word carries an item and its length
        rows = [(p, b"", len(w)) for p, w in split] + [(p, x, 1) for p, w in split for x in set(w)]
        return pa.record_batch({"_part": pa.array([p for p, _, _ in rows], pa.int32()), "word": pa.array([w for _, w, _ in rows], pa.binary()), "n": pa.array([n for _, _, n in rows], pa.int64())})

    found = map_slices(placed.select("_part", "text"), words_of, "_part int, word binary, n long")
    sums = found.groupBy("_part", "word").agg(F.count("*").alias("items"), F.sum("n").alias("n"))
    sums = stage_table(sums, f"{folder}/words", parts)
    over_all = sums.groupBy("word").agg(F.sum("items").alias("items"), F.sum("n").alias("n"))
    own = sums.select("_part", "word").join(over_all, "word")
    if parts > 1:
        # every part needs the number of items and words of all
        size = over_all.where("octet_length(word) = 0").first()
        own = own.where("octet_length(word) > 0").unionByName(items.sparkSession.range(parts).select(F.col("id").cast("int").alias("_part"), F.lit(b"").alias("word"), F.lit(size.items if size else 0).cast("long").alias("items"), F.lit(size.n if size else 0).cast("long").alias("n")))

    def store(key, texts: pa.Table, known: pa.Table) -> pa.Table:
        holding = dict(zip(known.column("word").to_pylist(), known.column("items").to_pylist(), strict=True))
        total = sum(n for w, n in zip(known.column("word").to_pylist(), known.column("n").to_pylist(), strict=True) if not w)
        rows = list(zip(texts.column("item_id").to_pylist(), texts.column("text").to_pylist(), strict=True))
        uri = f"{folder}/items-{key[0].as_py():06d}.bin"
        put_bytes(uri, pickle.dumps((rows, Statistics(holding.pop(b"", 0), total, holding))))
        return pa.table({"uri": [uri]})

    return sorted(r.uri for r in placed.groupBy("_part").cogroup(own.groupBy("_part")).applyInArrow(store, "uri string").collect())


def _search_all(uris: list[str], texts: list[str | None]) -> list[set[int]]:
    found: list[set[int]] = [set() for _ in texts]
    for uri in uris:
        for a, b in zip(found, search(_index(uri), texts), strict=True):
            a |= b
    return found


def contaminated(docs: DataFrame, items: DataFrame, folder: str | None = None, most: int = ITEMS) -> DataFrame:
    """doc_id, contaminated, n_items, item_ids (ascending) of every document; items: item_id, text."""
    uris = write_parts(items, folder or new_folder(docs.sparkSession, "benchmark"), most)

    def work(batch: pa.RecordBatch) -> pa.RecordBatch:
        found = _search_all(uris, batch.column("text").to_pylist())
        return pa.record_batch({"doc_id": batch.column("doc_id"), "contaminated": pa.array([bool(f) for f in found]), "n_items": pa.array([len(f) for f in found], pa.int64()), "item_ids": pa.array([sorted(f) for f in found], pa.list_(pa.int64()))})

    return map_slices(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), work, "doc_id long, contaminated boolean, n_items long, item_ids array<long>")


def clean(docs: DataFrame, items: DataFrame, most: int = ITEMS) -> DataFrame:
    """The rows of `docs` without contamination, each judged by its own text, in one pass that moves no row."""
    uris = write_parts(items, new_folder(docs.sparkSession, "clean"), most)

    def work(batch: pa.RecordBatch) -> pa.RecordBatch:
        return batch.filter(pa.array([not f for f in _search_all(uris, batch.column("text").to_pylist())], pa.bool_()))

    return map_slices(docs, work, docs.schema)
