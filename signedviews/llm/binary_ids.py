"""Token ids on disk: one zstandard frame for each document under a dictionary that all frames share.

A dataset is a folder with one dictionary file and numbered shard files in ascending document order.
A shard holds the frames, then an index (document ids, token counts, frame offsets), so one short
document is read with two small reads: the index once, then its frame. Each shard carries the hash of
the dictionary it needs; a reader refuses another dictionary.

The dictionary is trained on id arrays of DICTIONARY_SAMPLE documents, chosen by a hash of id and text; of a longer
one a run of SAMPLE_IDS ids from a place that the hash gives. It affects size only, never content.

Defined results: a null text is the empty text (the end id alone); a null doc_id sorts first; rows with
the same doc_id stand next to each other, ordered by their ids' checksum where they share a shard; a doc_id with
more rows than a shard holds is dealt out over as many as its share; an empty table gives no shard.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from signedviews.llm.common import filesystem, get_buffer, new_folder, put_bytes, shard_frame, slices

#: Fixed value: the pattern of byte-level BPE that splits a text before the merges.
PIECES = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: The same cuts by Python's faster engine, for texts of ASCII and the Latin letters up to U+017F only.
OTHER_CHARACTER = re.compile(r"[^\t\n\r -~À-ÖØ-öø-ſ]")
LATIN_PIECES = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?[A-Za-zÀ-ÖØ-öø-ſ]+| ?[0-9]+| ?[^\t\n\r 0-9A-Za-zÀ-ÖØ-öø-ſ]+|\s+(?!\S)|\s+")
ANY_PIECES = regex.compile(PIECES)
MAGIC = b"ZIDS0001"
TAIL = struct.Struct("<QQ8s")
DICTIONARY_SAMPLE, SAMPLE_IDS, DICTIONARY_BYTES, LEVEL = 800, 4096, 64 * 1024, 1
SHARD_DOCUMENTS = 8192
#: Stands for a null id in cuts: it sorts before all others.
NO_ID = -(1 << 63)
_encoders: dict[str, "LibraryEncoder"] = {}


def cut(text: str) -> list[str]:
    return (ANY_PIECES if OTHER_CHARACTER.search(text) else LATIN_PIECES).findall(text)


def looked_up(seen: dict[str, bytes], split: list[list[str]]) -> tuple[list[list[bytes | None]], list[str]]:
    """Of each text's pieces their ids, None for those not seen yet, and the distinct ones of these."""
    found = [list(map(seen.get, pieces)) for pieces in split]
    new: set[str] = set()
    for pieces, ids in zip(split, found, strict=True):
        new.update(pieces[i] for i in gaps(ids))
    return found, list(new)


def gaps(ids: list[bytes | None]) -> list[int]:
    out, at = [], -1
    try:
        while True:
            out.append(at := ids.index(None, at + 1))
    except ValueError:
        return out


def fill(seen: dict[str, bytes], split: list[list[str]], found: list[list[bytes | None]]) -> None:
    for pieces, ids in zip(split, found, strict=True):
        for i in gaps(ids):
            ids[i] = seen[pieces[i]]


class LibraryEncoder:
    """ids by the tokenizers library, which sees each distinct piece of text once while it stays cached."""

    CACHE = 900_000

    def __init__(self, path: str):
        import json
        import os

        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        pre = spec.get("pre_tokenizer") or {}
        self.by_piece = pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space") and not spec.get("normalizer")
        self.added = [t["content"] for t in spec.get("added_tokens", [])]
        self.seen: dict[str, bytes] = {}
        end = self.tokenizer.encode("\n", add_special_tokens=False).ids
        self.end = end[0] if len(end) == 1 else None

    def _encode_pieces(self, pieces: list[str]) -> None:
        """Words that follow a space go to the library a thousand at a time, with line ends between them: those are pieces of their own and one id."""
        joined = [p for p in pieces if p[0] == " " and p[1:].isalpha()] if self.end is not None else []
        for i in range(0, len(joined), 20_000):
            groups = [joined[j : j + 1000] for j in range(i, min(i + 20_000, len(joined)), 1000)]
            for group, e in zip(groups, self.tokenizer.encode_batch_fast(["\n".join(g) for g in groups], add_special_tokens=False), strict=True):
                ids = np.array(e.ids, dtype="<u4")
                ends = np.flatnonzero(ids == self.end)
                starts, stops, raw = [0, *(4 * ends + 4).tolist()], [*(4 * ends).tolist(), 4 * ids.size], ids.tobytes()
                self.seen.update(zip(group, [raw[a:b] for a, b in zip(starts, stops, strict=True)], strict=True))
        rest = [p for p in pieces if p not in self.seen] if joined else pieces
        for i in range(0, len(rest), 20_000):
            part = rest[i : i + 20_000]
            self.seen.update(zip(part, (array("I", e.ids).tobytes() for e in self.tokenizer.encode_batch_fast(part, add_special_tokens=False)), strict=True))

    def encode(self, texts: list[str]) -> list[bytes]:
        """Each text's ids as little-endian unsigned 32-bit integers."""
        whole = [not self.by_piece or any(a in t for a in self.added) for t in texts]
        split = [[] if w else cut(t) for t, w in zip(texts, whole, strict=True)]
        found, new = looked_up(self.seen, split)
        self._encode_pieces(new)
        fill(self.seen, split, found)
        out = [np.array(self.tokenizer.encode(t, add_special_tokens=False).ids, dtype="<u4").tobytes() if w else b"".join(f) for t, w, f in zip(texts, whole, found, strict=True)]
        if len(self.seen) > self.CACHE:
            for p in new:
                del self.seen[p]
        return out


def encoder(path: str) -> LibraryEncoder:
    if path not in _encoders:
        _encoders[path] = LibraryEncoder(path)
    return _encoders[path]


def train_dictionary(samples: list[bytes]) -> bytes:
    """A zstandard dictionary over serialized id arrays; raw content where there are too few to train on."""
    samples = [s for s in samples if s]
    try:
        return zstandard.train_dictionary(DICTIONARY_BYTES, samples).as_bytes()
    except (zstandard.ZstdError, ValueError):
        return b"".join(samples)[-DICTIONARY_BYTES:]


def dictionary_hash(data: bytes) -> bytes:
    return hashlib.sha256(data).digest()[:16]


def _dictionary(data: bytes) -> zstandard.ZstdCompressionDict | None:
    return zstandard.ZstdCompressionDict(data) if len(data) >= 8 else None


class ShardWriter:
    """Appends frames to a shard; close() adds the index and gives the file its name."""

    def __init__(self, uri: str, dictionary: bytes, width: int):
        import os
        import uuid

        self.files, self.path = filesystem(uri)
        self.files.create_dir(os.path.dirname(self.path), recursive=True)
        self.own = f"{self.path}.{uuid.uuid4().hex[:8]}.tmp"
        self.out = self.files.open_output_stream(self.own)
        self.at = self.out.write(MAGIC + dictionary_hash(dictionary) + struct.pack("<II", width, 0)) or 32
        self.at = 32
        self.ids, self.known, self.counts, self.offsets = [], [], [], [32]

    def add(self, doc_id: int | None, n_tokens: int, frame: bytes) -> None:
        self.out.write(frame)
        self.at += len(frame)
        self.ids.append(doc_id or 0)
        self.known.append(doc_id is not None)
        self.counts.append(n_tokens)
        self.offsets.append(self.at)

    def close(self) -> tuple[int, int]:
        for values, kind in ((self.ids, "<i8"), (self.counts, "<u8"), (self.offsets, "<u8"), (self.known, "u1")):
            self.out.write(np.array(values, dtype=kind).tobytes())
        self.out.write(TAIL.pack(len(self.ids), self.at, MAGIC))
        self.out.close()
        self.files.move(self.own, self.path)
        return len(self.ids), sum(self.counts)


class ShardReader:
    """A shard's index and, on demand, single documents' ids."""

    def __init__(self, uri: str, dictionary: bytes):
        self.data = get_buffer(uri)
        n, at, magic = TAIL.unpack(self.data[-TAIL.size :].tobytes())
        if magic != MAGIC or self.data[:8].tobytes() != MAGIC:
            raise ValueError(f"{uri} is no shard of token ids")
        if self.data[8:24].tobytes() != dictionary_hash(dictionary):
            raise ValueError(f"{uri} needs another dictionary")
        self.width = struct.unpack("<I", self.data[24:28].tobytes())[0]
        part = lambda start, kind, size: np.frombuffer(self.data[start : start + size * np.dtype(kind).itemsize].tobytes(), dtype=kind)
        self.ids, self.counts, self.offsets, self.known = part(at, "<i8", n), part(at + 8 * n, "<u8", n), part(at + 16 * n, "<u8", n + 1), part(at + 24 * n + 8, "u1", n)
        self.unpack = zstandard.ZstdDecompressor(dict_data=_dictionary(dictionary))

    def __len__(self) -> int:
        return len(self.ids)

    def get(self, i: int) -> np.ndarray:
        """ids of the i-th document of the shard, end id included."""
        frame = self.data[int(self.offsets[i]) : int(self.offsets[i + 1])].tobytes()
        return np.frombuffer(self.unpack.decompress(frame, max_output_size=max(1, int(self.counts[i]) * self.width)), dtype=f"<u{self.width}").astype("<u4")


def dictionary_samples(docs: DataFrame, rows: int, tokenizer: str, width: int) -> list[bytes]:
    """Runs of ids of about DICTIONARY_SAMPLE distinct documents, the first by a hash; rows that stand in the sample are encoded where they are read, and only their runs reach the driver."""
    bound = 1 << 31
    most = min(bound, int(bound * 1.3 * DICTIONARY_SAMPLE / max(1, rows)) + 1)
    place = F.xxhash64("doc_id", "text")
    # the place decides, so that equal rows are sampled together and told apart from none
    chosen = docs.where(F.col("text").isNotNull()).select(place.alias("place"), "text").where(F.pmod("place", F.lit(bound)) < most)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            new = [i for i, x in enumerate(batch.column("place").to_pylist()) if x not in seen and not seen.add(x)]
            for part in slices(batch.take(pa.array(new, pa.int64()))):
                own = part.column("place").to_pylist()
                ids = [np.frombuffer(x, "<u4") for x in encoder(tokenizer).encode(part.column("text").to_pylist())]
                starts = [x % max(1, len(i) - SAMPLE_IDS + 1) for x, i in zip(own, ids, strict=True)]
                yield pa.record_batch({"place": pa.array(own, pa.int64()), "ids": pa.array([i[s : s + SAMPLE_IDS].astype(f"<u{width}").tobytes() for s, i in zip(starts, ids, strict=True)], pa.binary())})

    found = {r.place: bytes(r.ids) for r in chosen.mapInArrow(run, "place long, ids binary").collect()}
    order = sorted(found, key=lambda x: (x % bound, x))
    return [found[x] for x in order[:DICTIONARY_SAMPLE]]


def placed_at(cuts: np.ndarray, ids: np.ndarray, counter: int) -> np.ndarray:
    """Each id's shard; the rows of an id that stands at several cuts are dealt out over all shards that those leave it, by their place in the task."""
    left, right = np.searchsorted(cuts, ids, side="left"), np.searchsorted(cuts, ids, side="right")
    mixed = (np.arange(counter, counter + ids.size, dtype=np.uint64) * np.uint64(2654435761)) % np.uint64(1 << 32)
    # one cut alone divides the ids below from this one on
    dealt = left + (mixed.astype(np.int64) * (right - left + 1) >> 32)
    return np.where(right - left > 1, dealt, right)


def write_ids(docs: DataFrame, folder: str, tokenizer: str, end_id: int = 2, width: int = 2) -> list[tuple[int, str, int, int]]:
    """Encodes `docs` (doc_id, text) into a dataset under `folder`; returns (shard, file, documents, tokens) in order.

    The driver sees the shard list and the dictionary sample only. Documents are encoded and compressed
    where they are read; the one shuffle moves compressed frames to their place in document order.
    `width` is the bytes of a stored id: 2 holds vocabularies of up to 65,536 ids.
    """
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text"))
    # one pass over the ids alone
    own = F.coalesce("doc_id", F.lit(NO_ID))
    rows = docs.count()
    n_shards = max(1, -(-rows // SHARD_DOCUMENTS))
    marks = docs.agg(F.percentile_approx(own, [i / n_shards for i in range(1, n_shards)], 10 * n_shards)).first()[0] if n_shards > 1 else []
    cuts = np.array(marks, dtype=np.int64)
    samples = dictionary_samples(docs, rows, tokenizer, width)
    dictionary = train_dictionary(samples)
    put_bytes(f"{folder}/dictionary.zdict", dictionary)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack, counter = zstandard.ZstdCompressor(level=LEVEL, dict_data=_dictionary(dictionary), write_content_size=True), 0
        for batch in batches:
            for part in slices(batch):
                ids = [x + struct.pack("<I", end_id) for x in encoder(tokenizer).encode([t or "" for t in part.column("text").to_pylist()])]
                narrow = [np.frombuffer(x, "<u4") for x in ids]
                if narrow and width == 2 and max(int(x.max()) for x in narrow) > 65535:
                    raise ValueError("the vocabulary needs width=4")
                doc_id = part.column("doc_id")
                place = placed_at(cuts, doc_id.fill_null(NO_ID).to_numpy(zero_copy_only=False), counter)
                counter += part.num_rows
                yield pa.record_batch({"_shard": pa.array(place, pa.int32()), "doc_id": doc_id, "_n": pa.array([x.size for x in narrow], pa.int64()), "_crc": pa.array([zlib.crc32(x) for x in ids], pa.int64()), "_frame": pa.array([pack.compress(x.astype(f"<u{width}").tobytes()) for x in narrow], pa.binary())})

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        writer, shard, done = None, None, []
        for batch in batches:
            for s, d, n, frame in zip(*(batch.column(c).to_pylist() for c in ("_shard", "doc_id", "_n", "_frame")), strict=True):
                if s != shard:
                    if writer:
                        done.append((shard, *writer.close()))
                    shard, writer = s, ShardWriter(f"{folder}/shard-{s:06d}.zids", dictionary, width)
                writer.add(d, n, frame)
        if writer:
            done.append((shard, *writer.close()))
        if done:
            s, d, t = zip(*done, strict=True)
            yield pa.record_batch({"shard": pa.array(s, pa.int32()), "docs": pa.array(d, pa.int64()), "tokens": pa.array(t, pa.int64())})

    frames = docs.mapInArrow(encode, "_shard int, doc_id long, _n long, _crc long, _frame binary")
    placed = frames.repartitionById(n_shards, F.col("_shard")).sortWithinPartitions("_shard", F.col("doc_id").asc_nulls_first(), "_crc")
    written = placed.mapInArrow(store, "shard int, docs long, tokens long").collect()
    return [(r.shard, f"{folder}/shard-{r.shard:06d}.zids", r.docs, r.tokens) for r in sorted(written)]


def read_ids(spark: SparkSession, folder: str, shards: list[tuple[int, str, int, int]]) -> DataFrame:
    """The dataset's documents in rows of doc_id, start, n_tokens, ids (binary, unsigned 32-bit)."""
    return _read(spark, folder, shards, lambda ids: ids.tobytes(), "ids", "binary")


def ids_digest(spark: SparkSession, folder: str, shards: list[tuple[int, str, int, int]]) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the files."""
    return _read(spark, folder, shards, lambda ids: zlib.crc32(ids.tobytes()), "ids_crc32", "long")


def _read(spark: SparkSession, folder: str, shards: list, value, name: str, kind: str) -> DataFrame:
    starts = np.concatenate([[0], np.cumsum([s[3] for s in shards])]).astype(int).tolist()
    rows = [(i, uri, starts[i]) for i, (_, uri, _, _) in enumerate(shards)]
    arrow = {"binary": pa.binary(), "long": pa.int64()}[kind]

    def load(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dictionary = None
        for batch in batches:
            for uri, start in zip(batch.column("uri").to_pylist(), batch.column("start").to_pylist(), strict=True):
                dictionary = get_buffer(f"{folder}/dictionary.zdict").tobytes() if dictionary is None else dictionary
                shard = ShardReader(uri, dictionary)
                begin = start + np.concatenate([[0], np.cumsum(shard.counts.astype(np.int64))])
                for i in range(0, len(shard), 2000):
                    at = range(i, min(i + 2000, len(shard)))
                    yield pa.record_batch({"doc_id": pa.array(shard.ids[at.start : at.stop], pa.int64(), mask=shard.known[at.start : at.stop] == 0), "start": pa.array(begin[at.start : at.stop], pa.int64()), "n_tokens": pa.array(shard.counts[at.start : at.stop].astype(np.int64), pa.int64()), name: pa.array([value(shard.get(j)) for j in at], arrow)})

    return shard_frame(spark, rows, "shard int, uri string, start long", "shard").mapInArrow(load, f"doc_id long, start long, n_tokens long, {name} {kind}")


def token_files(docs: DataFrame, tokenizer: str, end_id: int = 2) -> DataFrame:
    """Writes a dataset in the shared folder and returns what its files hold, as digests."""
    folder = new_folder(docs.sparkSession, "token-ids")
    return ids_digest(docs.sparkSession, folder, write_ids(docs, folder, tokenizer, end_id))
