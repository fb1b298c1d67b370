"""Language identification by a byte convolutional network, trained and applied in numpy.

Bytes are embedded, filters of several widths run over a window of WINDOW bytes, the largest response of
each filter feeds a softmax. A text is cut into consecutive windows, the last one padded with zero bytes;
its class probabilities are the means of its windows' by their lengths, so every byte counts.

Fitting sees about SAMPLE labelled documents of the training folds, dealt out evenly over the languages and at
least LEAST_EACH of each (the first by a hash of id and text), and of each at most WINDOWS_EACH windows, drawn by
the same hash. Prediction reads every byte of every text.

Defined results: `und` with score zero for a null text or one without a letter; of equal probabilities the
language first by name; without labelled documents every text is `und`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from signedviews.llm.common import in_fold, map_slices

WINDOW, EMBED, WIDTHS, FILTERS = 256, 8, (2, 3, 4), 16
SAMPLE, LEAST_EACH, WINDOWS_EACH, EPOCHS, BATCH, RATE = 3000, 40, 3, 4, 64, 0.004
LETTER = regex.compile(r"\p{L}")
WIDE = max(WIDTHS)


def windows(text: str) -> np.ndarray:
    """(n, WINDOW) bytes of the whole text."""
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), dtype=np.uint8)
    n = max(1, -(-raw.size // WINDOW))
    out = np.zeros(n * WINDOW, dtype=np.uint8)
    out[: raw.size] = raw
    return out.reshape(n, WINDOW)


class Network:
    """All widths as one bank of filters of the largest width, with zeros where a filter is shorter."""

    def __init__(self, classes: list[str], seed: int = 7):
        rng = np.random.default_rng(seed)
        self.classes = classes
        size = FILTERS * len(WIDTHS)
        self.embed = rng.normal(0, 0.3, (256, EMBED)).astype(np.float32)
        self.mask = np.concatenate([np.repeat((np.arange(WIDE) < w).astype(np.float32), EMBED)[:, None].repeat(FILTERS, 1) for w in WIDTHS], axis=1)
        self.bank = (rng.normal(0, 0.3, (WIDE * EMBED, size)) * self.mask).astype(np.float32)
        self.bias = np.zeros(size, dtype=np.float32)
        self.out = rng.normal(0, 0.1, (size, len(classes))).astype(np.float32)
        self.out_bias = np.zeros(len(classes), dtype=np.float32)

    def spread(self, x: np.ndarray) -> np.ndarray:
        """(n * positions, WIDE * EMBED): the embedded bytes under each filter position."""
        e = self.embed[x].reshape(x.shape[0], -1)
        n, positions = x.shape[0], WINDOW - WIDE + 1
        view = np.lib.stride_tricks.as_strided(e, (n, positions, WIDE * EMBED), (e.strides[0], EMBED * e.itemsize, e.itemsize))
        return view.reshape(n * positions, WIDE * EMBED)

    def pooled(self, x: np.ndarray) -> np.ndarray:
        return (self.spread(x) @ self.bank).reshape(x.shape[0], -1, self.bank.shape[1]).max(axis=1)

    def probabilities(self, x: np.ndarray) -> np.ndarray:
        out = np.empty((x.shape[0], len(self.classes)), dtype=np.float32)
        for i in range(0, x.shape[0], 32):
            z = np.maximum(self.pooled(x[i : i + 32]) + self.bias, 0) @ self.out + self.out_bias
            e = np.exp(z - z.max(axis=1, keepdims=True))
            out[i : i + 32] = e / e.sum(axis=1, keepdims=True)
        return out

    def gradients(self, x: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
        s = self.spread(x)
        n, positions, size = x.shape[0], WINDOW - WIDE + 1, self.bank.shape[1]
        r = (s @ self.bank).reshape(n, positions, size)
        at = r.argmax(axis=1)
        top = np.take_along_axis(r, at[:, None, :], 1)[:, 0] + self.bias
        h = np.maximum(top, 0)
        z = h @ self.out + self.out_bias
        p = np.exp(z - z.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        p[np.arange(n), y] -= 1
        p /= n
        dh = (p @ self.out.T) * (top > 0)
        rows = (np.arange(n)[:, None] * positions + at).ravel()
        under = s[rows].reshape(n, size, -1)
        bank = np.einsum("nf,nfd->df", dh, under) * self.mask
        de = np.einsum("nf,df->nfd", dh, self.bank).reshape(n, size, WIDE, EMBED)
        embed = np.zeros_like(self.embed)
        bytes_at = x[np.arange(n)[:, None, None], at[:, :, None] + np.arange(WIDE)]
        np.add.at(embed, bytes_at.ravel(), de.reshape(-1, EMBED))
        return {"out": h.T @ p, "out_bias": p.sum(0), "bank": bank, "bias": dh.sum(0), "embed": embed}

    def train(self, x: np.ndarray, y: np.ndarray, epochs: int = EPOCHS, seed: int = 11) -> None:
        rng, state, step = np.random.default_rng(seed), {}, 0
        for _ in range(epochs):
            order = rng.permutation(len(x))
            for i in range(0, len(order), BATCH):
                step += 1
                for name, g in self.gradients(x[order[i : i + BATCH]], y[order[i : i + BATCH]]).items():
                    m, v = state.get(name, (0.0, 0.0))
                    m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
                    state[name] = m, v
                    getattr(self, name)[...] -= (RATE * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)).astype(np.float32)


def predict(network: Network | None, texts: list[str | None]) -> list[tuple[str, float]]:
    out = [("und", 0.0)] * len(texts)
    if network is None:
        return out
    rows = [i for i, t in enumerate(texts) if t and LETTER.search(t)]
    if not rows:
        return out
    cut = [windows(texts[i]) for i in rows]
    n = np.array([len(c) for c in cut])
    p = network.probabilities(np.concatenate(cut))
    starts = np.concatenate([[0], np.cumsum(n)[:-1]])
    weight = np.ones(len(p), dtype=np.float64)
    weight[starts + n - 1] = [max(1, (len(texts[i].encode("utf-8", "surrogatepass")) - 1) % WINDOW + 1) / WINDOW for i in rows]
    mean = np.add.reduceat(p * weight[:, None], starts) / np.add.reduceat(weight, starts)[:, None]
    for i, row in zip(rows, mean, strict=True):
        k = int(row.argmax())
        out[i] = (network.classes[k], float(min(1.0, max(0.0, row[k]))))
    return out


def drawn(text: str, place: int) -> np.ndarray:
    """At most WINDOWS_EACH of the text's windows, by its place."""
    w = windows(text)
    return w[np.random.default_rng(place & (1 << 63) - 1).permutation(len(w))[:WINDOWS_EACH]]


def fit(x: np.ndarray, langs: list[str]) -> Network | None:
    """From windows and the language of each."""
    classes = sorted(set(langs))
    if not classes:
        return None
    network = Network(classes)
    network.train(x, np.array([classes.index(lang) for lang in langs]))
    return network


def training_sample(docs: DataFrame, most: int = SAMPLE) -> tuple[np.ndarray, list[str]]:
    """Windows and their languages; the driver gets windows only, in bounded number for each language."""
    bound = 1 << 31
    known = docs.where("lang is not null and text is not null and text <> ''").where(~in_fold(4, 2)).select(F.xxhash64("doc_id", "text").alias("place"), "text", "lang")
    counts = docs.where("lang is not null and text is not null and text <> ''").where(~in_fold(4, 2)).groupBy("lang").agg(F.count("*").alias("n"))
    languages = counts.count()
    each = max(LEAST_EACH, most // max(1, languages))
    # somewhat more than needed, then the first by hash; a small language comes whole
    shares = counts.select(F.col("lang").alias("_lang"), F.least(F.lit(bound), F.ceil(F.lit(bound * 1.3 * each) / F.col("n")) + 1).alias("most"))
    shares = F.broadcast(shares) if languages <= 100_000 else shares
    chosen = known.join(shares, F.col("lang") == F.col("_lang")).where(F.pmod("place", F.lit(bound)) < F.col("most")).select("place", "text", "lang")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            new = [i for i, x in enumerate(batch.column("place").to_pylist()) if x not in seen and not seen.add(x)]
            part = batch.take(pa.array(new, pa.int64()))
            yield pa.record_batch({"place": part.column("place"), "lang": part.column("lang"), "bytes": pa.array([drawn(t, x).tobytes() for t, x in zip(part.column("text").to_pylist(), part.column("place").to_pylist(), strict=True)], pa.binary())})

    by_lang: dict[str, dict[int, bytes]] = {}
    for r in chosen.mapInArrow(cut, "place long, lang string, bytes binary").collect():
        by_lang.setdefault(r.lang, {})[r.place] = bytes(r.bytes)
    x, langs = [], []
    for lang in sorted(by_lang):
        own = by_lang[lang]
        for place in sorted(own, key=lambda p: (p % bound, p))[:each]:
            w = np.frombuffer(own[place], dtype=np.uint8).reshape(-1, WINDOW)
            x.append(w)
            langs += [lang] * len(w)
    return (np.concatenate(x) if x else np.zeros((0, WINDOW), np.uint8)), langs


def identified(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score for `docs` (doc_id, text, lang)."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col("lang").cast("string").alias("lang"))
    network = fit(*training_sample(docs))

    def work(batch: pa.RecordBatch) -> pa.RecordBatch:
        found = predict(network, batch.column("text").to_pylist())
        return pa.record_batch({"doc_id": batch.column("doc_id"), "lang_pred": pa.array([a for a, _ in found], pa.string()), "score": pa.array([b for _, b in found], pa.float64())})

    out = map_slices(docs.select("doc_id", "text"), work, "doc_id long, lang_pred string, score double")
    return out.select("doc_id", in_fold(4, 2).alias("held_out"), "lang_pred", "score")
