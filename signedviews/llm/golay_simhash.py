"""SimHash near-duplicates found by Golay-code fuzzy hashing.

A 64-bit fingerprint is cut into three segments of 22, 21 and 21 bits, each a word of the perfect (23, 12)
Golay code's space. A word's fuzzy keys are the indices of all codewords within distance four: one, or six
where the nearest codeword is three bits away. Words at most two bits apart share a key. With at most four
bits of error over three segments, one of these holds (the pigeonhole):

* a segment is equal and another one has at most two errors: its exact bits with the other's fuzzy key;
* two segments have at most one error each, so one half of each is equal, and the third at most two:
  the two halves with the third's fuzzy key.

Either way both fingerprints post a common key of 33 bits or more, so the candidates are complete. Rows of
a key meet sorted in one task, which compares them and hands on spanning links only, never all pairs; a key
with more than HOT rows is left to a second job that deals its blocks out by pairs.

`similar` is the wider form for stages that look for similar shingle sets. Its mark is a 128-bit SimHash over
five-word shingles; marks link when their differing bits say a Jaccard similarity of 0.8 or more (a similarity s
of sets is a cosine of 2s / (1 + s), a cosine is an angle and each bit differs with the angle's share). At such
distances no key of five-word bits would be shared often, so the keys come from two 64-bit fingerprints over word
pairs, which an edit disturbs less; every link is verified on the mark. What keys leave out is measured in the README.

Defined results: a text without words has fingerprint zero and links like any other; a null doc_id takes
part but never names a component unless all its members are null; copies get one component; an empty table
gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import partial

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from signedviews.llm.common import HOT_ROWS, by_bytes, drop_folder, join_unique, map_slices, new_folder, stage_table, words
from signedviews.llm.components import components
from signedviews.llm.lookup import keep_rows

#: Fixed value: the generator polynomial of the (23, 12) Golay code, x^11 + x^10 + x^6 + x^5 + x^4 + x^2 + 1.
GENERATOR = 0b110001110101
SEGMENTS = ((0, 22), (22, 21), (43, 21))
SHINGLE, MOST_BITS = 4, 4
#: The wider form: words of a shingle, similarity, words of what the keys are made of.
WIDE_SHINGLE, SIMILARITY, KEY_SHINGLE = 5, 0.8, 2
#: Keys that a fingerprint posts, about, and rows of them in a task.
POSTS, POSTS_IN_TASK = 96, 1_500_000
#: A key with more rows than this is compared by blocks in a job of its own.
HOT = 50_000
#: Groups of up to so many rows are compared by shifted columns, larger ones by a search from row to row.
FLAT = 16


def parts_of(w: list[bytes], shingle: int) -> list[bytes]:
    """The word shingles, repeats included; the whole sequence where it is shorter."""
    return [b" ".join(w)] if len(w) < shingle else list(map(b" ".join, zip(*(w[i:] for i in range(shingle)), strict=False)))


def majority(parts: list[bytes], digest, width: int) -> np.ndarray:
    """Of `width` bits those set in over half the parts' digests, as unsigned 64-bit words."""
    ones = np.zeros(width, dtype=np.int64)
    for i in range(0, len(parts), 100_000):
        raw = np.frombuffer(b"".join(map(digest, parts[i : i + 100_000])), dtype=np.uint8).reshape(-1, width // 8)
        ones += np.unpackbits(raw, axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return np.packbits(2 * ones > len(parts), bitorder="little").view("<u8")


def _little(part: bytes) -> bytes:
    return xxhash.xxh64_intdigest(part, seed=42).to_bytes(8, "little")


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """Unsigned 64-bit SimHash over the text's word shingles."""
    w = words(text)
    return int(majority(parts_of(w, shingle), _little, 64)[0]) if w else 0


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, node (the fingerprint's bits as a signed long)."""

    def work(batch: pa.RecordBatch) -> pa.RecordBatch:
        fps = np.array([fingerprint(t, shingle) for t in batch.column("text").to_pylist()], dtype=np.uint64)
        return pa.record_batch({"doc_id": batch.column("doc_id"), "node": pa.array(fps.view(np.int64))})

    return map_slices(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), work, "doc_id long, node long")


def marks(text: str | None, shingle: int = WIDE_SHINGLE) -> np.ndarray:
    """Four words: a 128-bit SimHash over shingles, and two 64-bit ones over word pairs to be found by."""
    w = words(text)
    if not w:
        return np.zeros(4, dtype=np.uint64)
    return np.concatenate([majority(parts_of(w, shingle), xxhash.xxh3_128_digest, 128), majority(parts_of(w, KEY_SHINGLE), xxhash.xxh3_128_digest, 128)])


def most_bits(similarity: float, width: int = 128) -> int:
    """The most bits by which marks of sets with this Jaccard similarity differ on average."""
    return int(math.acos(2 * similarity / (1 + similarity)) / math.pi * width)


def node_of(high: np.ndarray, low: np.ndarray) -> np.ndarray:
    """One long for a 128-bit mark, zero for zero."""
    x = high ^ (low * np.uint64(0x9E3779B97F4A7C15))
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    return (x ^ (x >> np.uint64(31))).view(np.int64)


def marked_texts(docs: DataFrame, shingle: int) -> DataFrame:
    """doc_id, row, node, m0, m1 (the mark), k0, k1 (what it is found by)."""

    def work(batch: pa.RecordBatch) -> pa.RecordBatch:
        m = np.array([marks(t, shingle) for t in batch.column("text").to_pylist()], dtype=np.uint64).reshape(-1, 4)
        return pa.record_batch({"doc_id": batch.column("doc_id"), "row": batch.column("row"), "node": pa.array(node_of(m[:, 0], m[:, 1]))} | {n: pa.array(m[:, i].copy().view(np.int64)) for i, n in enumerate(("m0", "m1", "k0", "k1"))})

    return map_slices(docs.select(F.col("doc_id").cast("long").alias("doc_id"), row_key().alias("row"), "text"), work, "doc_id long, row long, node long, m0 long, m1 long, k0 long, k1 long")


class Golay:
    """For each 23-bit word: the indices of all codewords within distance four."""

    def __init__(self):
        basis = np.zeros(23, dtype=np.int64)
        for i in range(23):
            r = 1 << i
            for top in range(i, 10, -1):
                if r >> top & 1:
                    r ^= GENERATOR << (top - 11)
            basis[i] = r
        self.basis = basis
        patterns: list[list[int]] = [[] for _ in range(2048)]
        bits = range(23)
        from itertools import combinations

        for weight in range(4):
            for c in combinations(bits, weight):
                patterns[int(np.bitwise_xor.reduce(basis[list(c)])) if c else 0].append(sum(1 << b for b in c))
        far = {s for s, p in enumerate(patterns) if p[0].bit_count() == 3}
        for c in combinations(bits, 4):
            if (s := int(np.bitwise_xor.reduce(basis[list(c)]))) in far:
                patterns[s].append(sum(1 << b for b in c))
        self.counts = np.array([len(p) for p in patterns])
        self.patterns = np.array([p + [-1] * (6 - len(p)) for p in patterns], dtype=np.int64)

    def keys(self, word: np.ndarray) -> np.ndarray:
        """(n, 6) codeword indices, -1 where there are fewer."""
        syndrome = np.zeros(word.shape, dtype=np.int64)
        for i in range(23):
            syndrome ^= self.basis[i] * (word >> i & 1)
        p = self.patterns[syndrome]
        return np.where(p < 0, -1, (word[:, None] ^ p) >> 11)


_golay: list[Golay] = []


def golay() -> Golay:
    if not _golay:
        _golay.append(Golay())
    return _golay[0]


def posting_keys(fps: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(key, row) of all keys that the fingerprints (unsigned) post, each pair once."""
    seg = [(fps >> np.uint64(at) & np.uint64((1 << n) - 1)).astype(np.int64) for at, n in SEGMENTS]
    fuzzy = [golay().keys(s) for s in seg]
    half = [(s >> 11, s & 2047) for s in seg]
    keys, rows, kind = [], [], 0
    row = np.arange(fps.size)

    def post(exact: np.ndarray, near: np.ndarray) -> None:
        nonlocal kind
        ok = near >= 0
        keys.append((np.int64(kind) << 56 | (exact[:, None] << 12 | near))[ok])
        rows.append(np.broadcast_to(row[:, None], near.shape)[ok])
        kind += 1

    for i in range(3):
        for j in range(3):
            if i != j:
                post(seg[i], fuzzy[j])
    for k in range(3):
        i, j = (x for x in range(3) if x != k)
        for a in half[i]:
            for b in half[j]:
                post(a << 11 | b, fuzzy[k])
    return np.concatenate(keys), np.concatenate(rows)


class Forest:
    """Union-find over the links a task has handed on, to leave out those that join nothing new."""

    MOST = 400_000

    def __init__(self):
        self.up: dict[int, int] = {}

    def root(self, x: int) -> int:
        while (y := self.up.get(x, x)) != x:
            self.up[x] = z = self.up.get(y, y)
            x = z
        return x

    def joins(self, a: int, b: int) -> bool:
        if len(self.up) > self.MOST:
            self.up.clear()
        a, b = self.root(a), self.root(b)
        self.up[max(a, b)] = min(a, b)
        return a != b


def differing(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Differing bits of marks (rows of unsigned words)."""
    return np.bitwise_count(x ^ y).sum(axis=-1, dtype=np.int64) if x.shape[-1] > 1 else np.bitwise_count(x ^ y)[..., 0]


def spanning_links(nodes: np.ndarray, marks_: np.ndarray, most: int) -> list[tuple[int, int]]:
    """Links that connect just what all links of at most `most` bits among these marks connect."""
    open_, left, out = np.arange(len(nodes)), marks_, []
    while open_.size:
        front, open_, left = [(open_[0], left[0])], open_[1:], left[1:]
        while front and open_.size:
            x, mark = front.pop()
            near = differing(left, mark) <= most
            if near.any():
                out += [(int(nodes[x]), int(nodes[y])) for y in open_[near]]
                front += list(zip(open_[near], left[near], strict=True))
                open_, left = open_[~near], left[~near]
    return out


def cross_links(nodes: np.ndarray, marks_: np.ndarray, side: np.ndarray, most: int) -> list[tuple[int, int]]:
    """The same between two sides, without links inside a side."""
    out, open_ = [], [np.flatnonzero(~side), np.flatnonzero(side)]
    while open_[0].size and open_[1].size:
        front, open_[0] = [(open_[0][0], 0)], open_[0][1:]
        while front:
            x, own = front.pop()
            other = open_[1 - own]
            near = differing(marks_[other], marks_[x]) <= most
            if near.any():
                out += [(int(nodes[x]), int(nodes[y])) for y in other[near]]
                front += [(y, 1 - own) for y in other[near]]
                open_[1 - own] = other[~near]
    return out


def _emit(links: list[tuple[int, int]], forest: Forest) -> list[tuple[int, int]]:
    return [x for x in links if forest.joins(*x)]


def _link_batch(links: list[tuple[int, int]], hot: list[int] | None = None) -> pa.RecordBatch:
    if hot is not None:
        none = pa.nulls(len(hot), pa.int64())
        return pa.record_batch({"a": none, "b": none, "hot": pa.array(hot, pa.int64())})
    return pa.record_batch({"a": pa.array([a for a, _ in links], pa.int64()), "b": pa.array([b for _, b in links], pa.int64()), "hot": pa.nulls(len(links), pa.int64())})


def _columns(batch, names: tuple[str, ...]) -> np.ndarray:
    return np.stack([batch.column(n).to_numpy().view(np.uint64) for n in names], axis=1)


def link_sorted(batches: Iterator[pa.RecordBatch], names: tuple[str, ...] = ("node",), most: int = MOST_BITS, hot: int = HOT) -> Iterator[pa.RecordBatch]:
    """Over rows (key, node, mark columns) sorted by key: spanning links of each key's marks, and the keys left for later."""
    forest, skipped = Forest(), None
    rest: tuple = (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros((0, len(names)), np.uint64))

    def done(key: np.ndarray, node: np.ndarray, mark: np.ndarray) -> list[tuple[int, int]]:
        cut = np.flatnonzero(np.diff(key)) + 1
        starts = np.concatenate([[0], cut])
        sizes = np.diff(np.concatenate([starts, [key.size]]))
        links = []
        small = np.repeat((sizes > 1) & (sizes <= FLAT), sizes)
        k, n, m = key[small], node[small], mark[small]
        for d in range(1, FLAT):
            if k.size <= d:
                break
            near = np.flatnonzero(k[d:] == k[:-d])
            near = near[differing(m[near + d], m[near]) <= most]
            links += zip(n[near].tolist(), n[near + d].tolist(), strict=True)
        for s, size in zip(starts[sizes > FLAT].tolist(), sizes[sizes > FLAT].tolist(), strict=True):
            links += spanning_links(node[s : s + size], mark[s : s + size], most)
        return _emit(links, forest)

    for batch in batches:
        now = batch.column("key").to_numpy(), batch.column("node").to_numpy(), _columns(batch, names)
        if skipped is not None:
            now = tuple(x[now[0] != skipped] for x in now)
            if not now[0].size:
                continue
            skipped = None
        now = tuple(np.concatenate(x) for x in zip(rest, now, strict=True))
        last = int(np.searchsorted(now[0], now[0][-1])) if now[0].size else 0
        if now[0].size - last > hot:
            skipped = int(now[0][-1])
            yield _link_batch([], [skipped])
            rest = tuple(x[:0] for x in now)
        else:
            rest = tuple(x[last:] for x in now)
        if last and (links := done(*(x[:last] for x in now))):
            yield _link_batch(links)
    if rest[0].size and (links := done(*rest)):
        yield _link_batch(links)


def _post(batches: Iterator[pa.RecordBatch], names: tuple[str, ...], found_by: tuple[str, ...]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        own = {n: batch.column(n).to_numpy() for n in dict.fromkeys(("node", *names, *found_by))}
        for i in range(0, batch.num_rows, 4096):
            for f in found_by:
                key, row = posting_keys(own[f][i : i + 4096].view(np.uint64))
                yield pa.record_batch({"key": pa.array(key if f == found_by[0] else key | np.int64(1 << 62))} | {n: pa.array(own[n][i : i + 4096][row]) for n in dict.fromkeys(("node", *names))})


def _hot_links(posts: DataFrame, keys: DataFrame, names: tuple[str, ...], most: int, hot: int) -> DataFrame:
    """The keys of `keys`: blocks of about hot / 2 rows, each pair of blocks compared in a group of its own."""
    keys, n = keys.distinct(), keys.distinct().count()
    small = F.broadcast if n <= 1_000_000 else (lambda df: df)
    rows = posts.join(small(keys), "key")
    blocks = rows.groupBy("key").agg(F.ceil(F.count("*") / F.lit(max(1, hot // 2))).cast("int").alias("blocks"))
    placed = rows.join(small(blocks), "key").withColumn("own", F.pmod(F.xxhash64("node", F.lit(7)), F.col("blocks")).cast("int"))
    pairs = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).select("key", *dict.fromkeys(("node", *names)), "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))

    def compare(table: pa.Table) -> pa.Table:
        node, own, mark = table.column("node").to_numpy(), table.column("own").to_numpy(), _columns(table, names)
        i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
        links = _emit(spanning_links(node, mark, most) if i == j else cross_links(node, mark, own == j, most), Forest())
        return pa.table({"a": pa.array([a for a, _ in links], pa.int64()), "b": pa.array([b for _, b in links], pa.int64())})

    return pairs.groupBy("key", "i", "j").applyInArrow(compare, "a long, b long")


def fewer_links(links: DataFrame, parts: int, folder: str, together: int = 16, most: int = 1_000_000) -> DataFrame:
    """Links that connect the same, in rounds that leave out what others of up to `together` partitions connect already.

    Every task hands on a spanning forest of what it saw, so a large cluster comes once from each. A round ends where
    a partition would hold more than `most` links.
    """

    def spanning(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forest = Forest()
        for batch in batches:
            keep = _emit(list(zip(batch.column("a").to_pylist(), batch.column("b").to_pylist(), strict=True)), forest)
            if keep:
                yield pa.record_batch({"a": pa.array([a for a, _ in keep], pa.int64()), "b": pa.array([b for _, b in keep], pa.int64())})

    for i in range(60):
        fewer = max(-(-parts // together), -(-links.count() // most), 1)
        if fewer >= parts:
            break
        links, parts = stage_table(links.coalesce(fewer).mapInArrow(spanning, "a long, b long"), f"{folder}/forest-{i}", fewer), fewer
    return links


def near_duplicate_links(distinct: DataFrame, folder: str, names: tuple[str, ...] = ("node",), found_by: tuple[str, ...] = ("node",), most: int = MOST_BITS, hot: int = HOT) -> DataFrame:
    """(a, b): links among distinct nodes whose components are those of all links between marks that share a key.

    distinct: node, the mark's columns `names`, the fingerprints `found_by` that post the keys. The tasks follow the rows.
    """
    columns = list(dict.fromkeys(("node", *names)))
    posts = distinct.mapInArrow(partial(_post, names=names, found_by=found_by), ", ".join(f"{c} long" for c in ("key", *columns)))
    parts = max(1, -(-distinct.count() * POSTS * len(found_by) // POSTS_IN_TASK))
    by_key = posts.repartition(parts, "key").sortWithinPartitions("key")
    found = stage_table(by_key.mapInArrow(partial(link_sorted, names=names, most=most, hot=hot), "a long, b long, hot long"), f"{folder}/found", parts)
    links = fewer_links(found.where("a is not null").select("a", "b"), parts, folder)
    keys = found.where("hot is not null").select(F.col("hot").alias("key"))
    return links if keys.isEmpty() else links.unionByName(_hot_links(posts, keys, names, most, hot))


def _named(marked: DataFrame, distinct: DataFrame, links: DataFrame, folder: str, least: str = "least") -> DataFrame:
    """`marked` with component_id, the smallest `least` of its node's component."""
    spark, parts = marked.sparkSession, max(1, -(-distinct.count() // HOT_ROWS))
    roots = components(links, folder)
    rooted = stage_table(distinct.join(roots, distinct.node == roots.u, "left").select("node", least, F.coalesce("root", "node").alias("root")), f"{folder}/rooted", parts)
    smallest = rooted.groupBy("root").agg(F.min(least).alias("component_id"))
    named = stage_table(join_unique(rooted, smallest, "root", F.xxhash64("node")).select("node", "component_id"), f"{folder}/named", parts)
    for name in ("distinct", "found", "rooted"):
        drop_folder(spark, f"{folder}/{name}")
    return join_unique(marked, named, "node", F.xxhash64("doc_id", F.spark_partition_id()))


def near_duplicates(docs: DataFrame, hot: int = HOT, shingle: int = SHINGLE, most: int = MOST_BITS) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (smallest doc_id that links reach) for `docs` (doc_id, text).

    With more than four differing bits a common key is likely but not certain.
    """
    folder = new_folder(docs.sparkSession, "simhash")
    marked = stage_table(fingerprints(docs, shingle), f"{folder}/marked")
    distinct = stage_table(marked.groupBy("node").agg(F.min("doc_id").alias("least")), f"{folder}/distinct")
    out = _named(marked, distinct, near_duplicate_links(distinct, folder, most=most, hot=hot), folder)
    return by_bytes(out.select("doc_id", F.lower(F.lpad(F.hex("node"), 16, "0")).alias("fingerprint"), "component_id"))


def _similar(docs: DataFrame, shingle: int, similarity: float, hot: int, first: Column, folder: str) -> DataFrame:
    """The marked rows with component_id, the smallest `first` (an expression over doc_id and row) of each component."""
    marked = stage_table(marked_texts(docs, shingle), f"{folder}/marked")
    distinct = stage_table(marked.groupBy("node").agg(F.min(first).alias("least"), *(F.min(c).alias(c) for c in ("m0", "m1", "k0", "k1"))), f"{folder}/distinct")
    links = near_duplicate_links(distinct, folder, ("m0", "m1"), ("k0", "k1"), most_bits(similarity), hot)
    return _named(marked.select("doc_id", "row", "node"), distinct.select("node", "least"), links, folder)


def similar(docs: DataFrame, shingle: int = WIDE_SHINGLE, similarity: float = SIMILARITY, hot: int = HOT) -> DataFrame:
    """doc_id, component_id (smallest doc_id that links reach) for `docs` (doc_id, text): links are marks that say at least this similarity."""
    return _similar(docs, shingle, similarity, hot, F.col("doc_id"), new_folder(docs.sparkSession, "similar")).select("doc_id", "component_id")


def row_key() -> Column:
    """A long for a row's id and text."""
    return F.xxhash64(F.col("doc_id").cast("long"), F.col("text"))


def one_of_each(docs: DataFrame, shingle: int = WIDE_SHINGLE, similarity: float = SIMILARITY, hot: int = HOT) -> DataFrame:
    """Of each group of similar texts one row, all columns as they were, in one pass that moves no row that stays.

    The row with the smallest doc_id stays (a null one only where all are null), of different texts under that id the
    one with the smaller row key, of equal rows any one. Different texts under one id that are not similar all stay.
    """
    folder = new_folder(docs.sparkSession, "one-of-each")
    # a null id comes last
    first = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")
    rows = _similar(docs, shingle, similarity, hot, first, folder).where(F.col("row") == F.col("component_id.row")).where(F.col("doc_id").eqNullSafe(F.col("component_id.doc_id")))
    chosen = stage_table(rows.groupBy("row").agg(F.count("*").alias("copies")), f"{folder}/chosen")
    out = keep_rows(docs, row_key(), chosen.select("row"), f"{folder}/rows")
    if chosen.where("copies > 1").isEmpty():
        return out
    again = chosen.where("copies > 1").select("row")
    twice = keep_rows(docs, row_key(), again, f"{folder}/twice").withColumn("_row", row_key()).dropDuplicates(["_row"]).drop("_row")
    return keep_rows(docs, row_key(), chosen.where("copies = 1").select("row"), f"{folder}/once").unionByName(twice)
