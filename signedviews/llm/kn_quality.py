"""Text quality as perplexity under an interpolated modified Kneser-Ney model of trusted text.

The model's grams are ORDER bytes of UTF-8 (a text is padded in front by zero bytes and ends with one
byte 1). Gram counts of all trusted documents are summed per task, then by key; every lower order holds
continuation counts. Each order has three discounts from its counts of counts. The probabilities of seen
grams and the back-off weights of seen contexts come from joins of the sharded count tables; they are
written as sorted shard files, against which a task joins the distinct grams of a slice of documents.
Count tables are read back in as few partitions as their rows need, so small ones are joined in place.

A document's perplexity is 10 to minus the mean log10 probability of its bytes. Its surprise is that mean with
PRIOR_BYTES bytes at the trusted mean added, so that a few characters alone do not decide. A document is kept if
its surprise is at most the QUANTILE of its language's trusted documents, read from counts in steps of STEP, so
that it does not depend on the order in which tasks finish. One trusted
document in CALIBRATE, by crc32 of its id, is not counted: the means and quantiles come from those, since
a model finds what it has counted less surprising than new text of the same kind.

Defined results: a null or empty text has the surprise of its end byte; a null language is a group of its
own; another language's quantile never judges it: with fewer than LEAST trusted documents set aside there is
too little to tell its clean text by, its threshold is null and all its documents are kept (a quantile of 1 asks
for no more than the largest seen, so one will do); where none was set aside in any language, the counted ones
serve; without any trusted document everything is kept.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from signedviews.llm.common import drop_folder, in_fold, new_folder, slices, stage_packed, stage_table
from signedviews.llm.golay_simhash import row_key
from signedviews.llm.lookup import Lookup, keep_rows, write_lookup

ORDER, QUANTILE, PRIOR_BYTES, SYMBOLS = 5, 0.995, 64, 257
CALIBRATE, LEAST, STEP = 5, 50, 1e-4
#: A document's part: not trusted, counted, set aside.
COUNTED, ASIDE = 1, 2
SLICE = 1_000_000


def grams(texts: list[str | None], order: int = ORDER) -> tuple[np.ndarray, np.ndarray]:
    """The keys of all grams of the texts, text after text, and how many each text has."""
    raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    pad = b"\0" * (order - 1)
    flat = np.frombuffer(b"".join(x for r in raw for x in (pad, r, b"\1")), dtype=np.uint8)
    sizes = np.array([len(r) + 1 for r in raw], dtype=np.int64)
    if not flat.size:
        return np.zeros(0, np.int64), sizes
    n = flat.size - order + 1
    keys = np.zeros(n, dtype=np.int64)
    for i in range(order):
        keys <<= 8
        keys |= flat[i : n + i]
    starts = np.concatenate([[0], np.cumsum(sizes + order - 1)[:-1]])
    own = np.arange(int(sizes.sum())) + np.repeat(starts - np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes)
    return keys[own], sizes


def discounts(n1: int, n2: int, n3: int, n4: int) -> list[float]:
    """Of grams counted once, twice, and more often."""
    y = n1 / (n1 + 2 * n2) if n1 else 0.5
    ratio = [(n2, n1), (n3, n2), (n4, n3)]
    return [min(max((i + 1) - (i + 2) * y * a / b if b else 0.5, 0.05), i + 0.95) for i, (a, b) in enumerate(ratio)]


def gram_counts(docs: DataFrame, trusted: Lookup, order: int = ORDER) -> DataFrame:
    """(key, c): counts of all grams of the trusted documents of `docs` (doc_id, text)."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, counts = np.zeros(0, np.int64), np.zeros(0, np.int64)
        for batch in batches:
            ids = batch.column("doc_id")
            known, _ = trusted.find(0, ids.fill_null(0).to_numpy(zero_copy_only=False))
            batch = batch.filter(pa.array(known & ids.is_valid().to_numpy(zero_copy_only=False)))
            for part in slices(batch, limit=SLICE):
                k, c = np.unique(grams(part.column("text").to_pylist(), order)[0], return_counts=True)
                both = np.concatenate([keys, k])
                keys, back = np.unique(both, return_inverse=True)
                counts = np.bincount(back, np.concatenate([counts, c]), keys.size).astype(np.int64)
                if keys.size > 4_000_000:
                    yield pa.record_batch({"key": pa.array(keys), "c": pa.array(counts)})
                    keys, counts = keys[:0], counts[:0]
        if keys.size:
            yield pa.record_batch({"key": pa.array(keys), "c": pa.array(counts)})

    return docs.mapInArrow(count, "key long, c long").groupBy("key").agg(F.sum("c").alias("c"))


def build(counts: DataFrame, folder: str, order: int = ORDER) -> list[tuple]:
    """The model's shard files: level 2k holds probabilities of k-grams, level 2k + 1 back-off weights of their contexts."""
    levels, sizes = {}, {}
    levels[order], sizes[order] = stage_packed(counts, f"{folder}/level-{order}")
    for k in range(order - 1, 0, -1):
        suffix = F.col("key").bitwiseAND(F.lit((1 << 8 * k) - 1))
        levels[k], sizes[k] = stage_packed(levels[k + 1].groupBy(suffix.alias("key")).agg(F.count("*").alias("c")), f"{folder}/level-{k}", parts=sizes[k + 1])
    lower, parts = None, []
    for k in range(1, order + 1):
        n = levels[k].agg(*(F.count(F.when(F.col("c") == i, 1)).alias(f"n{i}") for i in range(1, 5))).first()
        d1, d2, d3 = discounts(*n)
        d = F.when(F.col("c") == 1, d1).when(F.col("c") == 2, d2).otherwise(d3)
        rows = levels[k].select("key", "c", F.shiftright("key", 8).alias("context"), d.alias("d"))
        # counts by discount, not a sum of discounts: the same whatever the order of rows
        seen = [F.count(F.when(x, 1)) for x in (F.col("c") == 1, F.col("c") == 2, F.col("c") > 2)]
        contexts = rows.groupBy("context").agg(F.sum("c").alias("total"), (seen[0] * d1 + seen[1] * d2 + seen[2] * d3).alias("mass")).select("context", "total", (F.col("mass") / F.col("total")).alias("weight"))
        rows = rows.join(contexts, "context").withColumn("suffix", F.col("key").bitwiseAND(F.lit((1 << 8 * (k - 1)) - 1)))
        rows = rows.withColumn("below", F.lit(1.0 / SYMBOLS)) if lower is None else rows.join(lower.select(F.col("key").alias("suffix"), F.col("p").alias("below")), "suffix")
        lower = stage_packed(rows.select("key", ((F.col("c") - F.col("d")) / F.col("total") + F.col("weight") * F.col("below")).alias("p")), f"{folder}/p-{k}", parts=sizes[k])[0]
        parts += [lower.select(F.lit(2 * k).alias("level"), "key", F.col("p").alias("val")), contexts.select(F.lit(2 * k + 1).alias("level"), F.col("context").alias("key"), F.col("weight").alias("val"))]
    table = parts[0]
    for p in parts[1:]:
        table = table.unionByName(p)
    return write_lookup(stage_table(table, f"{folder}/model", sum(sizes.values())), f"{folder}/shards")


def probabilities(model: Lookup, keys: np.ndarray, order: int = ORDER) -> np.ndarray:
    """Of the last byte of each gram given those before it."""
    out = np.full(keys.size, 1.0 / SYMBOLS)
    for k in range(1, order + 1):
        own = keys & ((1 << 8 * k) - 1)
        hit, p = model.find(2 * k, own)
        seen, weight = model.find(2 * k + 1, own >> 8)
        out = np.where(hit, p, np.where(seen, weight, 1.0) * out)
    return out


def log_sums(model: Lookup, texts: list[str | None], order: int = ORDER) -> tuple[np.ndarray, np.ndarray]:
    """Each text's sum of log10 probabilities, and how many bytes it has with the end."""
    keys, sizes = grams(texts, order)
    distinct, back = np.unique(keys, return_inverse=True)
    logs = np.log10(probabilities(model, distinct, order))[back]
    return np.bincount(np.repeat(np.arange(sizes.size), sizes), logs, sizes.size), sizes


def perplexities(docs: DataFrame, files: list[tuple], trusted: Lookup, order: int = ORDER) -> DataFrame:
    """doc_id, row, lang, n_bytes, log10_sum, part for `docs` (doc_id, row, text, lang)."""
    model = Lookup(files)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, limit=SLICE):
                sums, sizes = log_sums(model, part.column("text").to_pylist(), order)
                ids = part.column("doc_id")
                keys, valid = ids.fill_null(0).to_numpy(zero_copy_only=False), ids.is_valid().to_numpy(zero_copy_only=False)
                part_of = np.where(valid, COUNTED * trusted.find(0, keys)[0] + ASIDE * trusted.find(1, keys)[0], 0)
                yield pa.record_batch({"doc_id": ids, "row": part.column("row"), "lang": part.column("lang"), "n_bytes": pa.array(sizes), "log10_sum": pa.array(sums), "part": pa.array(part_of, pa.int32())})

    return docs.mapInArrow(score, "doc_id long, row long, lang string, n_bytes long, log10_sum double, part int")


def thresholds(judges: DataFrame, quantile: float) -> DataFrame:
    """(_lang, threshold): by language the upper end of the first step of surprise up to which at least this share of the judges lies."""
    steps = judges.groupBy("lang", F.floor(F.col("surprise") / STEP).alias("_step")).agg(F.count("*").alias("_n"))
    by = Window.partitionBy("lang")
    run = steps.withColumn("_upto", F.sum("_n").over(by.orderBy("_step"))).withColumn("_all", F.sum("_n").over(by))
    enough = run.where((F.col("_all") >= (LEAST if quantile < 1 else 1)) & (F.col("_upto") >= F.col("_all") * quantile))
    return enough.groupBy(F.col("lang").alias("_lang")).agg(((F.min("_step") + 1) * STEP).alias("threshold"))


def _judged(docs: DataFrame, labels: DataFrame, quantile: float, order: int, folder: str) -> DataFrame:
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), row_key().alias("row"), "text", F.col("lang").cast("string").alias("lang"))
    ids = labels.where("quality = 1 and doc_id is not null").select(F.when(in_fold(CALIBRATE, 0), 1).otherwise(0).alias("level"), F.col("doc_id").cast("long").alias("key"), F.lit(0.0).alias("val")).distinct()
    trusted = Lookup(write_lookup(ids, f"{folder}/trusted"))
    files = build(gram_counts(docs.select("doc_id", "text"), trusted, order), folder, order)
    scored = stage_table(perplexities(docs, files, trusted, order), f"{folder}/scored")
    exact = F.sum(F.round("log10_sum", 6).cast("decimal(38,6)"))
    sums = {r.part: r for r in scored.where("part > 0").groupBy("part").agg(exact.alias("l"), F.sum("n_bytes").alias("n")).collect()}
    judge = ASIDE if ASIDE in sums else COUNTED
    mean = float(sums[judge].l) / sums[judge].n if judge in sums else 0.0
    scored = scored.withColumn("surprise", -(F.col("log10_sum") + F.lit(PRIOR_BYTES * mean)) / (F.col("n_bytes") + F.lit(PRIOR_BYTES)))
    out = scored.join(thresholds(scored.where(F.col("part") == judge), quantile), F.col("lang").eqNullSafe(F.col("_lang")), "left")
    for k in range(1, order + 1):
        drop_folder(spark, f"{folder}/p-{k}")
        drop_folder(spark, f"{folder}/level-{k}")
    return out.select("doc_id", "row", "lang", "surprise", F.pow(F.lit(10.0), -F.col("log10_sum") / F.col("n_bytes")).alias("perplexity"), "threshold", F.coalesce(F.col("surprise") <= F.col("threshold"), F.lit(True)).alias("keep"))


def judged(docs: DataFrame, labels: DataFrame, quantile: float = QUANTILE, order: int = ORDER) -> DataFrame:
    """doc_id, lang, surprise, perplexity, threshold, keep of every document; labels: doc_id, quality (1: trusted text)."""
    return _judged(docs, labels, quantile, order, new_folder(docs.sparkSession, "quality")).drop("row")


def kept(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of `docs` that are kept, all columns as they were. Rows of one doc_id are judged each by its own text; equal rows in several languages stay if one of them is kept."""
    folder = new_folder(docs.sparkSession, "kept")
    return keep_rows(docs, row_key(), _judged(docs, labels, QUANTILE, ORDER, folder).where("keep").select("row"), folder)
