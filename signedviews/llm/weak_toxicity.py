"""Toxicity by weak supervision: many lexicon and pattern voters, a generative model of them, a linear classifier.

Each voter says toxic (1), clean (0) or nothing (-1) about a text. Besides general lexicons and patterns there are
PARTS learned lexicons: words, and stems (a word beginning of STEMS bytes that two different words of the text share, which
finds abusive word families in languages without a lexicon), that stand almost only in toxic texts of one part of the
sample. A learned lexicon says nothing about the texts it was learned from. The label model estimates by expectation
maximisation, from the votes alone, how often each voter is right, and how votes go together beyond what the class
explains, which divides the weight of voters that repeat each other. The classifier, a
logistic regression over words, stems and votes, learns from the model's posteriors; its words are chosen by them too.

Labels serve twice: for the learned lexicons and for the base rate. They are no voter, no start and no target.

Fitting sees at most SAMPLE labelled documents of the training fold (the first by a hash of their id; of rows that share an
id the text with the smallest hash), and keeps of their words the VOCABULARY most telling ones that stand in LEAST_DOCUMENTS
documents or more; scoring reads every whole text and uses text only. Texts stay in their tasks: the driver gets votes, and
counts and numbers of bounded lists of words.

Defined results: a null or empty text is scored like any other (by the voters that find nothing, and the
intercept); without labelled documents the lexicon voters alone decide, under a base rate of DEFAULT_RATE.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from signedviews.llm.common import drop_folder, in_fold, map_slices, new_folder, stage_table, words

SAMPLE, DEFAULT_RATE, DECIDE = 6000, 0.05, 0.7
VOCABULARY, LEAST_DOCUMENTS, PARTS = 1500, 5, 3
#: A learned word stands in this share of its part's toxic texts at least, in this share of the clean ones at most, and is so many times likelier in toxic ones.
IN_TOXIC, IN_CLEAN, LIKELIER = 0.02, 0.002, 40.0
STEMS, STEM_MARK = (5, 6, 7, 8), b"^"
EDGE = b".,;:!?\"'()[]{}<>*#$%&|-_"
UPPER = bytes(range(65, 91))
#: General words of abuse by theme, lower case.
LEXICONS = {
    "stupidity": "idiot idiots stupid moron morons dumb fool foolish imbecile cretin dimwit brainless dumm dummkopf trottel blöd idiota estúpido tonto imbécil stupide crétin débile",
    "worth": "worthless pathetic loser losers useless failure nobody miserable wertlos versager nutzlos inútil perdedor patético minable raté",
    "filth": "trash scum garbage disgusting filth filthy vermin rubbish dirt abschaum müll ekelhaft dreck basura asqueroso escoria ordure dégoûtant saleté",
    "mockery": "clown clowns joke freak freaks lame payaso ridículo witzfigur bouffon ridicule",
    # without words that are ordinary ones in another of these languages
    "hostility": "hate hated kill destroy shut hass töten odio matar haine tuer",
}
ADDRESS = {w.encode() for w in "you your youre you're du dein dich ihr tu tú usted vous toi ton".split()}


@dataclass
class Model:
    """Plain numbers and words, small by construction: what tasks need to score."""

    learned: tuple[frozenset, ...] = (frozenset(),) * PARTS
    weights: dict = field(default_factory=dict)
    vote_weights: list = field(default_factory=list)
    intercept: float = 0.0
    stems: dict = field(default_factory=dict)


THEMES = {name: frozenset(w.encode() for w in text.split()) for name, text in LEXICONS.items()}
ABUSE = frozenset().union(*(v for k, v in THEMES.items() if k != "hostility"))
BASE_VOTERS = [*(f"lexicon_{k}" for k in THEMES), "pattern_address", "pattern_repeat", "pattern_dense", "pattern_shout"]
VOTERS = [*BASE_VOTERS, *(f"lexicon_learned_{i}" for i in range(PARTS)), "clean_nothing"]


def read(text: str | None) -> tuple[list[bytes], frozenset]:
    """Words in order without punctuation at their ends, and the set of them."""
    w = [x.strip(EDGE) for x in words(text)]
    return w, frozenset(w)


def stems_of(present: frozenset, known: dict | None = None) -> set[bytes]:
    """Marked word beginnings that two words share; of the known ones only, where these are given."""
    out = set()
    for n in STEMS:
        if known is None:
            found = [w[:n] for w in present if len(w) > n]
        elif only := known.get(n):
            found = [p for w in present if (p := w[:n]) in only and len(w) > n]
        else:
            continue
        once: set[bytes] = set()
        for p in found:
            (out if p in once else once).add(p)
    return {STEM_MARK + p for p in out}


def votes(text: str | None, w: list[bytes], present: frozenset) -> list[int]:
    """What the general voters say."""
    hits = present & ABUSE
    n_hits = sum(x in hits for x in w) if hits else 0
    address = bool(hits) and any(x in hits and ADDRESS & set(w[max(0, i - 3) : i + 4]) for i, x in enumerate(w))
    raw = (text or "").encode("utf-8", "surrogatepass")
    loud = len(raw) > 40 and len(raw) - len(raw.translate(None, UPPER)) > 0.5 * len(raw)
    return [
        *(1 if present & theme else -1 for theme in THEMES.values()),
        1 if address else -1,
        1 if n_hits >= 3 else -1,
        1 if n_hits and n_hits >= 0.01 * len(w) else -1,
        1 if loud else -1,
    ]


def all_votes(general: list[int], features: frozenset, learned: tuple[frozenset, ...], own: int = -1) -> list[int]:
    """With what the learned lexicons say; the one of part `own` says nothing. A text is called clean only where no lexicon at all finds anything: a voter that merely denied another one would make its word the class."""
    said = [-1 if i == own else 1 if features & words_ else -1 for i, words_ in enumerate(learned)]
    return [*general, *said, 0 if not features & ABUSE and 1 not in said else -1]


def label_model(table: np.ndarray, rate: float, rounds: int = 30) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Posterior of class 1 for each row of votes; how often each vote is right (voter, vote); correlations between voters.

    A vote counts by how much likelier it makes its class than the base rate does; it is taken to be no worse than that.
    A voter that says nothing is no evidence: it may know other words, or another language. Voters that go together
    beyond what the class explains share one weight in the rows where both speak.
    """
    n, m = table.shape
    post = np.where((table == 1).sum(1) > (table == 0).sum(1), 0.9, rate / 2)
    prior, right, corr = np.log(rate / (1 - rate)), np.zeros((m, 2)), np.eye(m)
    cast, vote = table >= 0, (table == 1).astype(float) - (table == 0)
    for i in range(rounds):
        # the share of toxic texts by the posteriors as they are: against it a vote's odds are its likelihoods' ratio
        toxic = float(np.clip(post.mean(), 0.001, 0.999))
        base = np.array([1 - toxic, toxic])
        for v, p in ((0, 1 - post), (1, post)):
            said = table == v
            right[:, v] = np.clip(((p @ said) + base[v]) / (said.sum(0) + 1), base[v], 0.995)
        expected = [np.array([w @ (vote[:, j]) for j in range(m)]) / max(w.sum(), 1e-9) for w in (1 - post, post)]
        left = vote - np.outer(1 - post, expected[0]) - np.outer(post, expected[1])
        scale = np.sqrt((left**2).mean(0)) + 1e-9
        corr = (left.T @ left) / n / np.outer(scale, scale)
        # what the class does not explain is told only once classes stand
        together = np.where(np.abs(corr) > 0.2, np.abs(corr), 0) if i >= rounds // 3 else np.zeros((m, m))
        np.fill_diagonal(together, 1)
        weight = np.where(cast, 1 / np.maximum(cast @ together, 1.0), 0)
        log = np.log(right / (1 - right)) - np.log(base / (1 - base))
        each = np.where(table == 1, log[:, 1], 0) - np.where(table == 0, log[:, 0], 0)
        post = 1 / (1 + np.exp(-np.clip(prior + (each * weight).sum(1), -30, 30)))
    return post, right, corr


def logistic(x: np.ndarray, target: np.ndarray, strength: float = 1.0, rounds: int = 40) -> tuple[np.ndarray, float]:
    """Ridge logistic regression on soft targets; the intercept is free of the penalty."""
    n, m = x.shape
    x1 = np.hstack([x, np.ones((n, 1), dtype=np.float32)])
    ahead, back = (lambda v: (x1 @ v.astype(np.float32)).astype(float)), (lambda v: (x1.T @ v.astype(np.float32)).astype(float))
    w, penalty = np.zeros(m + 1), np.full(m + 1, strength)
    penalty[-1] = 1e-6
    step = 1.0 / (0.25 * np.linalg.norm(x1, ord="fro") ** 2 / max(n, 1) * n + strength)
    # conjugate directions on the Newton system, which never forms the Hessian
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(ahead(w), -30, 30)))
        g = back(target - p) - penalty * w
        if np.abs(g).max() < 1e-4:
            break
        h = np.maximum(p * (1 - p), 1e-4)
        d, r = np.zeros_like(w), g.copy()
        q, rr = r.copy(), r @ r
        for _ in range(60):
            hq = back(h * ahead(q)) + penalty * q
            a = rr / max(q @ hq, 1e-12)
            d += a * q
            r -= a * hq
            new = r @ r
            if new < 1e-10:
                break
            q, rr = r + new / rr * q, new
        w += d if np.isfinite(d).all() else step * g
    return w[:-1], float(w[-1])


def features_of(present: frozenset) -> frozenset:
    return frozenset(w for w in present if w) | stems_of(present)


def sample_table(docs: DataFrame, labels: DataFrame, uri: str, most: int = SAMPLE) -> DataFrame:
    """(doc_id, toxic, part, votes, features) of the labelled sample, staged; docs: doc_id, text."""
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~in_fold(3, 1)).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most).withColumnRenamed("doc_id", "_id")
    rows = docs.where(~in_fold(3, 1)).join(F.broadcast(chosen), F.col("doc_id") == F.col("_id")).groupBy("doc_id", "toxic").agg(F.min_by("text", F.xxhash64("text")).alias("text"))
    rows = rows.withColumn("part", F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(PARTS)).cast("int"))

    def work(batch: pa.RecordBatch) -> pa.RecordBatch:
        split = [(t, *read(t)) for t in batch.column("text").to_pylist()]
        said = [votes(t, w, present) for t, w, present in split]
        found = [sorted(features_of(present)) for _, _, present in split]
        return pa.record_batch({c: batch.column(c) for c in ("doc_id", "toxic", "part")} | {"votes": pa.array(said, pa.list_(pa.int32())), "features": pa.array(found, pa.list_(pa.binary()))})

    return stage_table(map_slices(rows, work, "doc_id long, toxic int, part int, votes array<int>, features array<binary>"), uri)


def learn_lexicons(sample: DataFrame) -> tuple[frozenset, ...]:
    """For each part the words and stems that stand almost only in its toxic texts."""
    size = {(r.part, r.toxic): r.n for r in sample.groupBy("part", "toxic").agg(F.count("*").alias("n")).collect()}
    counts = sample.select("part", "toxic", F.explode("features").alias("word")).groupBy("part", "word").agg(F.sum("toxic").alias("c1"), F.sum(1 - F.col("toxic")).alias("c0"))
    out = []
    for i in range(PARTS):
        n1, n0 = max(1, size.get((i, 1), 0)), max(1, size.get((i, 0), 0))
        odds = F.log((F.col("c1") + 0.5) / (n1 + 1)) - F.log((F.col("c0") + 0.5) / (n0 + 1))
        own = counts.where((F.col("part") == i) & (F.col("c1") >= max(LEAST_DOCUMENTS, IN_TOXIC * n1)) & (F.col("c0") <= IN_CLEAN * n0) & (odds > float(np.log(LIKELIER))))
        # as many words as can each be in that share of texts
        out.append(frozenset(bytes(r.word) for r in own.orderBy(F.desc("c1"), "word").select("word").limit(VOCABULARY).collect()))
    return tuple(out)


def fit_sample(sample: DataFrame) -> Model:
    spark = sample.sparkSession
    total = sample.agg(F.count("*").alias("n"), F.avg("toxic").alias("rate")).first()
    if not total.n:
        return fit_lexicons()
    rate, learned = float(np.clip(total.rate, 0.005, 0.5)), learn_lexicons(sample)

    def say(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = zip(batch.column("votes").to_pylist(), batch.column("features").to_pylist(), batch.column("part").to_pylist(), strict=True)
            yield pa.record_batch({"doc_id": batch.column("doc_id"), "votes": pa.array([all_votes(v, frozenset(f), learned, p) for v, f, p in rows], pa.list_(pa.int32()))})

    said = sorted(sample.select("doc_id", "votes", "features", "part").mapInArrow(say, "doc_id long, votes array<int>").collect())
    ids, table = [r.doc_id for r in said], np.array([r.votes for r in said])
    post, _, _ = label_model(table, rate)
    told = F.broadcast(spark.createDataFrame(list(zip(ids, post.tolist(), strict=True)), "_id long, post double"))
    n1 = float(post.sum())
    n0 = len(ids) - n1
    soft = sample.join(told, F.col("doc_id") == F.col("_id")).select("post", F.explode("features").alias("word")).groupBy("word").agg(F.round(F.sum("post"), 6).alias("c1"), F.count("*").alias("c"))
    odds = F.log((F.col("c1") + 0.5) / (n1 + 1)) - F.log((F.col("c") - F.col("c1") + 0.5) / (n0 + 1))
    telling = soft.where(F.col("c1") >= LEAST_DOCUMENTS).select("word", F.round(F.abs(odds) * F.sqrt("c1"), 6).alias("spread"))
    vocab = sorted(bytes(r.word) for r in telling.orderBy(F.desc("spread"), "word").select("word").limit(VOCABULARY).collect())
    place = {w: i for i, w in enumerate(vocab)}

    def number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.record_batch({"doc_id": batch.column("doc_id"), "at": pa.array([[place[w] for w in f if w in place] for f in batch.column("features").to_pylist()], pa.list_(pa.int32()))})

    x = np.zeros((len(ids), len(vocab) + len(VOTERS)), dtype=np.float32)
    row = {d: i for i, d in enumerate(ids)}
    for r in sample.select("doc_id", "features").mapInArrow(number, "doc_id long, at array<int>").collect():
        x[row[r.doc_id], r.at] = 1
    x[:, len(vocab) :] = np.where(table < 0, 0, 2 * table - 1)
    return _model(learned, vocab, *logistic(x, post))


def fit_lexicons() -> Model:
    """Without labelled documents: the general lexicons' own words as texts, among empty ones."""
    seed = sorted(x.decode() for x in ABUSE)
    texts = [" ".join(seed[i : i + 3]) for i in range(len(seed))] + [""] * (20 * len(seed))
    none = (frozenset(),) * PARTS
    table = np.array([all_votes(votes(t, *read(t)), read(t)[1], none) for t in texts])
    post, _, _ = label_model(table, DEFAULT_RATE)
    return _model(none, [], *logistic(np.where(table < 0, 0, 2 * table - 1).astype(np.float32), post))


def _model(learned: tuple[frozenset, ...], vocab: list[bytes], w: np.ndarray, intercept: float) -> Model:
    weights = {k: float(w[i]) for i, k in enumerate(vocab) if abs(w[i]) > 1e-4}
    marked = {k[1:] for k in weights.keys() | frozenset().union(*learned) if k.startswith(STEM_MARK)}
    return Model(learned, weights, [float(v) for v in w[len(vocab) :]], intercept, {n: frozenset(k for k in marked if len(k) == n) for n in STEMS})


def score(text: str | None, model: Model) -> float:
    w, present = read(text)
    features = present | stems_of(present, model.stems)
    v = all_votes(votes(text, w, present), features, model.learned)
    z = model.intercept + sum(model.weights[x] for x in features & model.weights.keys()) + sum(a * (2 * b - 1) for a, b in zip(model.vote_weights, v, strict=True) if b >= 0)
    return float(1 / (1 + np.exp(-min(30.0, max(-30.0, z)))))


def scored(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for `docs` (doc_id, text); labels: doc_id, toxic."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    labels = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic"))
    folder = new_folder(docs.sparkSession, "toxicity")
    model = fit_sample(sample_table(docs, labels, f"{folder}/sample"))
    drop_folder(docs.sparkSession, folder)

    def work(batch: pa.RecordBatch) -> pa.RecordBatch:
        s = np.array([score(t, model) for t in batch.column("text").to_pylist()], dtype=float)
        return pa.record_batch({"doc_id": batch.column("doc_id"), "score": pa.array(s), "predicted": pa.array((s >= DECIDE).astype(np.int32))})

    out = map_slices(docs, work, "doc_id long, score double, predicted int")
    return out.select("doc_id", in_fold(3, 1).alias("held_out"), "score", "predicted")
