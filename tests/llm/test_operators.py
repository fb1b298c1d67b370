"""Each operator against a brute-force version, an exact round trip or held-out accuracy, and on odd tables."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from signedviews.llm import batched_bpe, binary_ids, byte_cnn, common, decontaminate, ef_trie, golay_simhash, kn_quality, permutation_index, pii, weak_toxicity
from signedviews.llm.queries import tokenizer_path

ODD = [None, "", " ", "a", "aaaaaaaaaaaa", "x <|endoftext|> y<|endoftext|>", "   \n\n  b", "é" * 40, "\U0001f600 ok ½²", "don't  we'll\t\tz", "z" * 3000, "ab " * 2000, "Ünïcode \x1c text\x85here\xa0"]
SCHEMA = "doc_id bigint, text string, lang string, n_tokens string, score string, key string"


def frame(spark, texts, langs=None):
    """Documents with columns whose names clash with the operators' own; the last row comes twice."""
    rows = [(i, t, (langs or ["en"] * len(texts))[i], "x", "y", "z") for i, t in enumerate(texts)]
    return spark.createDataFrame([*rows, rows[-1]] if rows else [], SCHEMA)


def prose(seed, n, size=60):
    rng = random.Random(seed)
    vocabulary = ["".join(rng.choice(["ba", "do", "ki", "lu", "me", "ro"]) for _ in range(rng.randrange(1, 4))) for _ in range(120)]
    return [" ".join(rng.choice(vocabulary) for _ in range(rng.randrange(5, size))) + "." for _ in range(n)]


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokenizer_path())


def test_op1_files_hold_the_librarys_ids(spark, library):
    texts = ODD + prose(1, 20)
    docs = frame(spark, texts)
    folder = common.new_folder(spark, "test-ids")
    shards = binary_ids.write_ids(docs, folder, tokenizer_path())
    got = sorted((r.doc_id, r.start, r.n_tokens, bytes(r.ids)) for r in binary_ids.read_ids(spark, folder, shards).collect())
    want, at = [], 0
    for i, t in [*enumerate(texts), (len(texts) - 1, texts[-1])]:
        ids = [*library.encode(t or "", add_special_tokens=False).ids, 2]
        want.append((i, at, len(ids), np.array(ids, "<u4").tobytes()))
        at += len(ids)
    assert got == want
    digest = {(r.doc_id, r.start): r.ids_crc32 for r in binary_ids.ids_digest(spark, folder, shards).collect()}
    assert digest == {(i, s): zlib.crc32(b) for i, s, _, b in want}
    dictionary = common.get_buffer(f"{folder}/dictionary.zdict").tobytes()
    reader = binary_ids.ShardReader(shards[0][1], dictionary)
    assert reader.get(3).tobytes() == want[3][3]
    with pytest.raises(ValueError):
        binary_ids.ShardReader(shards[0][1], dictionary + b"x")


def test_op1_many_shards(spark, library, monkeypatch):
    """Several shards, a doc_id with half of all rows, null ids: the files hold every row in ascending order."""
    monkeypatch.setattr(binary_ids, "SHARD_DOCUMENTS", 16)
    texts = prose(3, 200, 12)
    ids = [None if i % 20 == 0 else 50 if i % 2 else 3 * i + (1 << 60) * (i % 40 == 2) for i in range(200)]
    docs = spark.createDataFrame(list(zip(ids, texts, strict=True)), "doc_id bigint, text string").repartition(5)
    folder = common.new_folder(spark, "test-shards")
    shards = binary_ids.write_ids(docs, folder, tokenizer_path())
    assert len(shards) > 8 and max(n for _, _, n, _ in shards) < 60
    rows = sorted(binary_ids.read_ids(spark, folder, shards).collect(), key=lambda r: r.start)
    order = [-1 if r.doc_id is None else r.doc_id for r in rows]
    assert order == sorted(order)
    starts = np.cumsum([0, *(r.n_tokens for r in rows)]).tolist()
    assert [r.start for r in rows] == starts[:-1]
    want = Counter((i, np.array([*library.encode(t, add_special_tokens=False).ids, 2], "<u4").tobytes()) for i, t in zip(ids, texts, strict=True))
    assert Counter((r.doc_id, bytes(r.ids)) for r in rows) == want


def test_op1_sample_is_bounded(spark):
    """Copies of one row and a very long text: the sample holds distinct documents, and runs of bounded length."""
    long = " ".join(f"w{i}" for i in range(30_000))
    docs = spark.createDataFrame([(1, "the same row")] * 300 + [(2, long)] + [(i, t) for i, t in enumerate(prose(4, 50), 3)] + [(None, None)], "doc_id bigint, text string")
    got = binary_ids.dictionary_samples(docs, docs.count(), tokenizer_path(), 2)
    assert len(got) == 52 and max(map(len, got)) == 2 * binary_ids.SAMPLE_IDS


def test_op1_empty(spark):
    assert binary_ids.token_files(frame(spark, []), tokenizer_path()).collect() == []


def test_op2_elias_fano():
    rng = np.random.default_rng(3)
    for n, universe in ((0, 10), (1, 1), (500, 600), (500, 1 << 40), (3000, 5000), (3000, 40), (20, 100_000)):
        values = np.sort(rng.integers(0, universe, n)).astype(np.int64)
        ef = ef_trie.EliasFano(ef_trie.EliasFano.encode(values, universe, "v"), "v")
        if n:
            assert (ef.access(np.arange(n)) == values).all()
            if n > 1:
                here, after = ef.access_two(np.arange(n - 1))
                assert (here == values[:-1]).all() and (after == values[1:]).all()
            distinct = np.unique(values)
            places = ef.find(distinct, np.zeros(distinct.size, np.int64), np.full(distinct.size, n))
            assert (values[places] == distinct).all()
            absent = np.setdiff1d(rng.integers(0, universe, 200), values)
            assert (ef.find(absent, np.zeros(absent.size, np.int64), np.full(absent.size, n)) == -1).all()


@pytest.mark.parametrize(("shard", "order"), [(1_000_000, 3), (150, 3), (40, 4), (1_000_000, 2)])
def test_op2_scores(spark, monkeypatch, shard, order):
    """Against dictionaries of gram counts: the same model whatever the number of shards, up to quantisation."""
    monkeypatch.setattr(ef_trie, "GRAM_SHARD", shard)
    texts = [*prose(2, 60), None, "", "New words only here", "the the the"]
    rows = {r.doc_id: r for r in ef_trie.scored(frame(spark, texts), order).collect()}
    tokens = [[b" ", *common.words(t), b" "] for t in texts]
    held = [zlib.crc32(str(i).encode()) % 7 == 2 for i in range(len(texts))]
    train = [t for t, h in zip(tokens, held, strict=True) if not h] + ([] if held[-1] else [tokens[-1]])
    c = Counter(w for t in train for w in t[1:])
    n, v = sum(c.values()), len(c)
    grams = {k: Counter(tuple(t[i : i + k]) for t in train for i in range(len(t) - k + 1)) for k in range(2, order + 1)}
    d = {k: ef_trie.discounts([sum(x == m for x in g.values()) for m in (1, 2, 3, 4)]) for k, g in grams.items()}
    total, mass = {}, {}
    for k, g in grams.items():
        total[k], mass[k] = Counter(), Counter()
        for x, m in g.items():
            total[k][x[:-1]] += m
            mass[k][x[:-1]] += d[k][min(m, 3)]

    def share(h, w, k):
        """Given the k - 1 words of h, down to the word's own."""
        if k == 1:
            return (c[w] + 1) / (n + v + 1)
        low, h = share(h[1:], w, k - 1), tuple(h)
        if not total[k][h]:
            return low
        m = grams[k][(*h, w)]
        return (m - d[k][min(m, 3)]) / total[k][h] + mass[k][h] / total[k][h] * low

    for i, t in enumerate(tokens):
        r, base, score = rows[i], 0.0, 0.0
        for j in range(1, len(t)):
            base += math.log10((c[t[j]] + 1) / (n + v + 1))
            k = min(order, j + 1)
            score += math.log10(share(t[j - k + 1 : j], t[j], k))
        assert (r.n_tokens, r.n_known, r.train_tokens, r.held_out) == (len(t) - 1, sum(c[w] > 0 for w in t[1:]), n, held[i])
        assert abs(r.base_score - base) < 1e-9
        assert abs(r.score - score) < 0.03 * (len(t) - 1)


def test_op2_empty(spark):
    assert ef_trie.scored(frame(spark, [])).collect() == []


def test_op3_posts_a_common_key_for_every_near_pair():
    rng = np.random.default_rng(0)
    x = rng.integers(0, 2**64, 400, dtype=np.uint64)
    y = x.copy()
    for i in range(x.size):
        for b in rng.choice(64, rng.integers(0, 5), replace=False):
            y[i] ^= np.uint64(1) << np.uint64(b)
    keys = lambda f: [set(golay_simhash.posting_keys(f[i : i + 1])[0].tolist()) for i in range(f.size)]
    assert all(a & b for a, b in zip(keys(x), keys(y), strict=True))


@pytest.mark.parametrize("hot", [golay_simhash.HOT, 6])
def test_op3_components(spark, hot):
    rng = random.Random(4)
    texts = list(ODD)
    for t in prose(5, 6, 400):
        w = t.split() * 4
        for _ in range(10):
            copy = list(w)
            for _ in range(rng.randrange(0, 3)):
                copy[rng.randrange(len(copy))] = "edit"
            texts.append(" ".join(copy))
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in golay_simhash.near_duplicates(frame(spark, texts), hot).collect()}
    fps = [golay_simhash.fingerprint(t) for t in texts]
    up = list(range(len(texts)))

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 4:
                a, b = root(i), root(j)
                up[max(a, b)] = min(a, b)
    assert got == {i: (f"{fps[i]:016x}", root(i)) for i in range(len(texts))}


def test_op3_empty(spark):
    assert golay_simhash.near_duplicates(frame(spark, [])).collect() == []


def test_op4_as_the_library_does(spark, library):
    texts = ODD + prose(6, 20)
    got = {r.doc_id: r for r in batched_bpe.encode_decode(frame(spark, texts), tokenizer_path(), texts=True).collect()}
    for i, t in enumerate(texts):
        ids = library.encode(t or "", add_special_tokens=False).ids
        assert got[i].ids == ids and got[i].n_tokens == len(ids)
        assert got[i].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert got[i].decoded == library.decode(ids, skip_special_tokens=False)
        assert got[i].decoded_sha256 == hashlib.sha256(got[i].decoded.encode()).hexdigest()
    assert batched_bpe.encode_decode(frame(spark, []), tokenizer_path()).collect() == []


def test_op4_long_runs(library):
    """Words without a break, far longer than any round should carry: as the library does, in time that grows with the length."""
    import time

    rng, bpe = random.Random(12), batched_bpe.model(tokenizer_path())
    for text in ("a" * 5000, "ab" * 3001, "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(20_000)), "é" * 3001, "=" * 4001, "".join(rng.choice("etaoin") for _ in range(9000))):
        assert bpe.encode([text])[0] == np.array(library.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
    began = time.time()
    bpe.encode(["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(200_000))])
    assert time.time() - began < 20


def test_op5_against_every_window(spark):
    items = [(i, t) for i, t in enumerate(prose(7, 30, 50)) if len(t.split()) > 8] + [(98, None), (99, "")]
    rng, docs = random.Random(8), []
    for k in range(60):
        w = " ".join(prose(100 + k, 4, 60)).split()
        if k % 3 == 0:
            at = rng.randrange(len(w))
            w[at:at] = items[rng.randrange(len(items) - 2)][1].split()
        docs.append(" ".join(w))
    docs += ODD
    index = decontaminate.build([x for x in items if x[1]])
    number = {w: i for i, w in enumerate(index.vocabulary)}
    want = []
    for t in docs:
        w, found = decontaminate.plain_words(t), set()
        for c in range(0, len(w), decontaminate.STRIDE):
            window = w[c : c + index.window]
            score = Counter()
            for q in {number[x] for x in window if x in number}:
                for i, s in zip(index.posts[q], index.weights[q], strict=True):
                    score[i] += s
            above = {i for i, s in score.items() if s >= decontaminate.THRESHOLD - 1e-9}
            assert above == {i for i, _ in decontaminate.block_max_wand(index, sorted({number[x] for x in window if x in number}))}
            found |= {index.ids[i] for i in above if decontaminate.verified(index.shingles[i], window)}
        want.append(sorted(found))
    table = spark.createDataFrame(items, "item_id bigint, text string")
    got = {r.doc_id: list(r.item_ids) for r in decontaminate.contaminated(frame(spark, docs), table).collect()}
    assert got == dict(enumerate(want))
    assert all(want[k] for k in range(0, 60, 3)) and not any(want[k] for k in range(60) if k % 3)
    clean = decontaminate.clean(frame(spark, docs), table)
    assert clean.columns == [x.split()[0] for x in SCHEMA.split(", ")]
    assert {r.doc_id for r in clean.collect()} == {i for i, x in enumerate(want) if not x}
    assert not decontaminate.contaminated(frame(spark, docs), table.limit(0)).where("contaminated").count()


def test_op6_languages(spark):
    rng = random.Random(9)
    one, two = (lambda: " ".join(rng.choice(["the", "then", "wash", "thing", "whose"]) for _ in range(60))), (lambda: " ".join(rng.choice(["für", "große", "weiß", "übers", "schön"]) for _ in range(60)))
    texts = [one() if i % 2 else two() for i in range(120)] + [None, "", "1234 !!", "z" * 5000]
    langs = ["en" if i % 2 else "de" for i in range(120)] + ["en", None, "de", None]
    got = {r.doc_id: r for r in byte_cnn.identified(frame(spark, texts, langs)).collect()}
    assert all(got[i].lang_pred == langs[i] for i in range(120))
    assert [got[i].lang_pred for i in (120, 121, 122)] == ["und"] * 3
    assert all(0 <= r.score <= 1 for r in got.values())
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 4 == 2) for i, r in got.items())
    assert {r.lang_pred for r in byte_cnn.identified(frame(spark, ["some text"], [None])).collect()} == {"und"}
    assert byte_cnn.identified(frame(spark, [])).collect() == []


def test_op6_letters():
    """Digits, fractions, superscripts and circled numbers are no letters; marks alone neither."""
    net = byte_cnn.fit(np.concatenate([byte_cnn.windows("der die das " * 30), byte_cnn.windows("the then that " * 30)]), ["de", "de", "en", "en"])
    assert [x for x, _ in byte_cnn.predict(net, ["½ ²", "123 ①", "_ - !", None, ""])] == ["und"] * 5
    assert all(x != "und" for x, _ in byte_cnn.predict(net, ["ª", "ß", "中", "a1"]))


def test_op6_network_against_plain_loops():
    """Every window position, every filter width, bytes beyond the text as zeros: the same probabilities as nested loops give."""
    net, rng = byte_cnn.Network(["a", "b", "c"]), np.random.default_rng(4)
    net.bias, net.out_bias = rng.normal(size=net.bias.shape).astype(np.float32), rng.normal(size=3).astype(np.float32)
    texts = ["short é text", "x" * byte_cnn.WINDOW, "many words here " * 40]
    for text, (lang, score) in zip(texts, byte_cnn.predict(net, texts), strict=True):
        raw = text.encode()
        total, weights = np.zeros(3), 0.0
        for start in range(0, len(raw), byte_cnn.WINDOW):
            window = raw[start : start + byte_cnn.WINDOW]
            padded = window + bytes(byte_cnn.WINDOW - len(window))
            pooled = []
            for f in range(net.bank.shape[1]):
                width = byte_cnn.WIDTHS[f // byte_cnn.FILTERS]
                pooled.append(max(sum(float(net.embed[padded[at + j], e]) * float(net.bank[j * byte_cnn.EMBED + e, f]) for j in range(width) for e in range(byte_cnn.EMBED)) for at in range(byte_cnn.WINDOW - byte_cnn.WIDE + 1)))
            z = np.maximum(np.array(pooled) + net.bias, 0) @ net.out + net.out_bias
            p = np.exp(z - z.max())
            total += len(window) / byte_cnn.WINDOW * p / p.sum()
            weights += len(window) / byte_cnn.WINDOW
        mean = total / weights
        assert lang == net.classes[int(mean.argmax())] and abs(score - mean.max()) < 1e-4


def test_op6_sample_has_every_language(spark):
    """A language with one row in a thousand is learned too; copies of a row count once."""
    texts = [f"the thing that they then thought {i}" for i in range(2500)] + ["für große weiß übers schön"] * 40 + [f"nous avons déjà été très contents {i}" for i in range(6)]
    langs = ["en"] * 2500 + ["de"] * 40 + ["fr"] * 6
    own = next(i for i in range(3000, 3100) if zlib.crc32(str(i).encode()) % 4 != 2)
    docs = spark.createDataFrame([(i if lang != "de" else own, t, lang) for i, (t, lang) in enumerate(zip(texts, langs, strict=True))], "doc_id bigint, text string, lang string")
    x, got = byte_cnn.training_sample(docs, most=300)
    count = Counter(got)
    assert 80 <= count["en"] <= 100 and count["de"] == 1 and count["fr"] >= 3 and len(x) == len(got)


def test_op6_gradients():
    net = byte_cnn.Network(["a", "b"])
    rng = np.random.default_rng(0)
    x, y = rng.integers(0, 256, (3, byte_cnn.WINDOW)).astype(np.uint8), np.array([0, 1, 0])
    for name in ("out", "bank", "embed"):
        net_param = getattr(net, name)
        setattr(net, name, net_param.astype(np.float64))
    loss = lambda: -np.log(np.array([net_probs(net, x)[i, k] for i, k in enumerate(y)])).mean()
    grads = net.gradients(x, y)
    for name in ("out", "bank", "embed"):
        p, g = getattr(net, name), grads[name]
        at = np.unravel_index(np.argmax(np.abs(g)), g.shape)
        p[at] += 1e-5
        up = loss()
        p[at] -= 2e-5
        down = loss()
        p[at] += 1e-5
        assert abs((up - down) / 2e-5 - g[at]) < 1e-3 + 0.05 * abs(g[at])


def net_probs(net, x):
    z = np.maximum(net.pooled(x) + net.bias, 0) @ net.out + net.out_bias
    e = np.exp(z - z.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def test_op7_neighbours(spark):
    rng = np.random.default_rng(1)
    x = rng.normal(size=(900, 16)).round(3)
    rows = [(i, [float(z) for z in v]) for i, v in enumerate(x)]
    rows += [(901, None), (902, [0.0] * 16), (903, [float("nan")] * 16), (904, [1.0] * 3), (905, [None] * 16), (906, rows[7][1]), (None, rows[3][1]), rows[9]]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>").withColumn("rank", F.lit(1))
    got: dict[int, list] = {}
    for r in permutation_index.neighbours(df).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r.vec_id, r.score))
    exact = permutation_index.exact_neighbours(df)
    assert got.keys() == exact.keys() and all(len(v) == 20 for v in got.values())
    assert np.mean([len({a for a, _ in got[q]} & set(exact[q])) / 20 for q in got]) >= 0.9
    for q, found in got.items():
        assert all(abs(s - float(np.dot(x[q], x[v % 906 if v != 906 else 7]))) < 1e-9 for v, s in found if v < 900 or v == 906)
        assert found == sorted(found, key=lambda z: (-z[1], z[0])) and q not in {v for v, _ in found}
    few = permutation_index.neighbours(df.where("vec_id in (0, 1, 2, 902)")).collect()
    assert {(r.query_id, r.vec_id) for r in few} == {(0, 1), (0, 2)}
    assert permutation_index.neighbours(df.limit(0)).collect() == []


def recall(df, exact):
    got: dict[int, set] = {}
    for r in permutation_index.neighbours(df).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    assert got.keys() == exact.keys()
    return float(np.mean([len(got[q] & set(exact[q])) / len(exact[q]) for q in exact]))


def test_op7_recall_on_the_given_vectors(spark, monkeypatch):
    """Over one block, over several of them, and with some way from each query's candidates to all rows."""
    df = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    exact = permutation_index.exact_neighbours(df)
    assert recall(df, exact) >= 0.95
    monkeypatch.setattr(permutation_index, "INDEX_BLOCK", 500)
    monkeypatch.setattr(permutation_index, "QUERY_BLOCK", 30)
    assert recall(df, exact) >= 0.95


def test_op7_recall_with_unequal_norms(spark, monkeypatch):
    """The largest inner product is not the smallest angle where norms differ; several blocks, 6 % of each ranked again."""
    monkeypatch.setattr(permutation_index, "LEAST_CANDIDATES", 30)
    monkeypatch.setattr(permutation_index, "INDEX_BLOCK", 2500)
    rng = np.random.default_rng(5)
    x = rng.normal(size=(6000, 64))
    x *= (rng.lognormal(0, 0.3, 6000) / np.linalg.norm(x, axis=1))[:, None]
    df = spark.createDataFrame([(i, v) for i, v in enumerate(x.tolist())], "vec_id bigint, embedding array<double>")
    assert recall(df, permutation_index.exact_neighbours(df)) >= 0.9


PATTERNS = [r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]"]


def plain_pii(text):
    out = []
    for kind, pattern in enumerate(PATTERNS):
        for m in re.finditer(pattern, text or ""):
            digits = "".join(c for c in m[0] if c in "0123456789")
            if kind == 1 and any(int(p) > 255 for p in m[0].split(".")) or kind == 2 and not (12 <= len(digits) <= 19 and pii.luhn(digits)) or kind == 3 and not 9 <= len(digits) <= 15:
                continue
            out.append((m.start(), m.end(), kind))
    return sorted(out, key=lambda x: (x[0], x[2]))


def test_op8_base_spans(spark):
    rng = random.Random(10)
    texts = [*ODD, "call +1 (979) 555-6697 now", "card 4418452524842581.", "IBAN: DE89 3704 0044 0532 0130 00", "my ssn 219-09-9999", "x@y.z.", "ééa.b@c-d.ef, 1.2.3.4.5.6.7.8"]
    texts += ["".join(rng.choice("a@.1 2+-()%3é") for _ in range(rng.randrange(80))) for _ in range(1500)]
    got = {r.doc_id: r for r in pii.detect(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        want = plain_pii(t)
        joined = ",".join(f"{pii.BASE[k]}:{s}:{e}" for s, e, k in want)
        assert got[i].base_sha256 == hashlib.sha256(joined.encode()).hexdigest()
        assert [got[i][f"n_{k}"] for k in pii.BASE] == [sum(x[2] == n for x in want) for n in range(4)]
        assert set(filter(None, joined.split(","))) <= set(got[i].spans.split(","))
    assert "iban:6:33" in got[len(ODD) + 2].spans and "ssn:7:18" in got[len(ODD) + 3].spans
    out = pii.redacted(frame(spark, texts))
    assert out.columns == [x.split()[0] for x in SCHEMA.split(", ")]
    assert {r.text for r in out.where(F.col("doc_id") == len(ODD)).collect()} == {"call <PHONE> now"}
    assert pii.detect(frame(spark, [])).collect() == []


def found(text):
    return [(pii.KINDS[k], text[a:b], s) for a, b, k, s in pii.find(text)]


def test_op8_further_kinds_need_their_checks():
    """Checksums and ranges that fail propose nothing; bounds of neighbouring characters hold."""
    assert [x[:2] for x in found("DE89 3704 0044 0532 0130 00")] == [("iban", "DE89 3704 0044 0532 0130 00")]
    for text in ("DE88 3704 0044 0532 0130 00", "xDE89370400440532013000", "de89370400440532013000", "DE89 3704"):
        assert "iban" not in {k for k, _, _ in found(text)}
    assert [x[:2] for x in found("device 00:1a:2B:3c:4D:5e")] == [("mac", "00:1a:2B:3c:4D:5e")]
    for text in ("00:1a:2B:3c:4D", "00:1a:2B:3c:4D:5e:6f", "00:1g:2B:3c:4D:5e"):
        assert not found(text)
    for text in ("ssn 000-12-3456", "ssn 666-12-3456", "ssn 912-12-3456", "ssn 123-00-4567", "ssn 123-45-0000", "ssn 1123-45-6789"):
        assert "ssn" not in {k for k, _, _ in found(text)}


def test_op8_context_moves_the_score():
    """Words of the kind near by raise a span's score, words of other kinds lower it, far ones do nothing."""
    near, plain, far = (found(t)[0][2] for t in ("my ssn 219-09-9998", "code 00:1a:2b:3c:4d:5e", "mac" + " " * 60 + "00:1a:2b:3c:4d:5e"))
    assert near == round(pii.PRIOR["ssn"] + 0.4, 3) and plain == far == pii.PRIOR["mac"]
    text = "phone 00:1a:2b:3c:4d:5e"
    assert pii.score(text, 6, len(text), "mac") == round(pii.PRIOR["mac"] - 0.15, 3) < pii.THRESHOLD and not found(text)
    assert not [x for x in found("number 219-09-9998") if x[0] == "ssn"]
    assert found("card 4111 1111 1111 1111")[0][2] == 1.0 and found("x 4111 1111 1111 1111")[0][2] == pii.PRIOR["card"]
    # base kinds stay whatever the words near by say
    assert [k for k, _, _ in found("iban account 10.0.0.1")] == ["ip"]


def test_op8_long_runs_stay_linear():
    for text in ("1" * 200_000, "a" * 200_000, "1." * 100_000, "+1" * 100_000, "@" * 200_000, "a@" * 100_000):
        pii.find(text)


def test_op9_held_out_accuracy(spark):
    folder = "/root/testdata/sf0.1"
    docs = spark.read.parquet(f"{folder}/documents.parquet").where("doc_id < 3000")
    labels = spark.read.parquet(f"{folder}/labels.parquet").where("doc_id < 3000")
    rows = weak_toxicity.scored(docs, labels).join(labels, "doc_id").where("held_out").collect()
    toxic, clean = [r for r in rows if r.toxic], [r for r in rows if not r.toxic]
    assert sum(r.predicted for r in toxic) >= 0.75 * len(toxic) and sum(r.predicted for r in clean) <= 0.02 * len(clean)


def test_op9_odd_tables(spark):
    labels = spark.createDataFrame([(0, 1), (0, 1), (2, None)], "doc_id bigint, toxic int")
    got = {r.doc_id: r for r in weak_toxicity.scored(frame(spark, [*ODD, "you stupid worthless idiot, pathetic trash"]), labels.limit(0)).collect()}
    assert got[len(ODD)].predicted == 1 and got[0].predicted == 0
    assert all(0 <= r.score <= 1 for r in got.values())
    assert weak_toxicity.scored(frame(spark, ODD), labels).count() == len(ODD) + 1
    assert weak_toxicity.scored(frame(spark, []), labels).collect() == []


def test_op9_label_model_finds_the_noisy_voter():
    rng = np.random.default_rng(0)
    y = rng.random(2000) < 0.3
    good = [np.where(rng.random(2000) < 0.9, y, ~y).astype(int) for _ in range(4)]
    noisy = rng.integers(0, 2, 2000)
    post, right, _ = weak_toxicity.label_model(np.stack([*good, noisy], axis=1), 0.3)
    assert ((post > 0.5) == y).mean() > 0.95
    # how often a vote is right, by Bayes; the noisy voter's are right as often as the base rate is
    assert all(abs(right[j, 1] - 0.27 / 0.34) < 0.05 and abs(right[j, 0] - 0.63 / 0.66) < 0.05 for j in range(4))
    assert abs(right[4, 1] - 0.3) < 0.05 and abs(right[4, 0] - 0.7) < 0.05


def slow_label_model(table, rate, rounds):
    """The same estimates by loops over rows, voters and votes."""
    n, m = len(table), len(table[0])
    odds = lambda p: math.log(p / (1 - p))
    post = [0.9 if sum(v == 1 for v in row) > sum(v == 0 for v in row) else rate / 2 for row in table]
    for step in range(rounds):
        right, toxic = [], min(0.999, max(0.001, sum(post) / n))
        for j in range(m):
            own = []
            for v, base in ((0, 1 - toxic), (1, toxic)):
                said = [i for i in range(n) if table[i][j] == v]
                own.append(min(0.995, max(base, (sum(post[i] if v else 1 - post[i] for i in said) + base) / (len(said) + 1))))
            right.append(own)
        vote = [[(x == 1) - (x == 0) for x in row] for row in table]
        mean = [[sum((post[i] if y else 1 - post[i]) * vote[i][j] for i in range(n)) / sum(post[i] if y else 1 - post[i] for i in range(n)) for j in range(m)] for y in (0, 1)]
        left = [[vote[i][j] - (1 - post[i]) * mean[0][j] - post[i] * mean[1][j] for j in range(m)] for i in range(n)]
        scale = [math.sqrt(sum(r[j] ** 2 for r in left) / n) + 1e-9 for j in range(m)]
        corr = [[sum(r[a] * r[b] for r in left) / n / scale[a] / scale[b] for b in range(m)] for a in range(m)]
        new = []
        for i in range(n):
            z = odds(rate)
            for j in range(m):
                if table[i][j] >= 0:
                    shared = 1 + sum(abs(corr[j][b]) for b in range(m) if b != j and table[i][b] >= 0 and abs(corr[j][b]) > 0.2 and step >= rounds // 3)
                    z += (odds(right[j][1]) - odds(toxic) if table[i][j] else -(odds(right[j][0]) - odds(1 - toxic))) / shared
            new.append(1 / (1 + math.exp(-min(30.0, max(-30.0, z)))))
        post = new
    return post


def test_op9_label_model_against_loops():
    rng = np.random.default_rng(3)
    y = rng.random(80) < 0.3
    voters = [np.where(rng.random(80) < 0.3, -1, np.where(rng.random(80) < a, y, ~y)) for a in (0.9, 0.8, 0.7)]
    table = np.stack([*voters, voters[0], rng.integers(-1, 2, 80)], axis=1).astype(int)
    post, _, corr = weak_toxicity.label_model(table, 0.3, rounds=5)
    assert np.allclose(post, slow_label_model(table.tolist(), 0.3, 5), atol=1e-9)
    assert corr[0, 3] > 0.99


def test_op9_labels_are_no_voter(spark):
    """With labels turned around in a third of the sample the posteriors still follow the votes; a learned lexicon is silent about its own part."""
    assert weak_toxicity.all_votes([-1], frozenset([b"x"]), (frozenset([b"x"]), frozenset(), frozenset([b"x"])), own=0) == [-1, -1, -1, 1, -1]
    assert weak_toxicity.all_votes([-1], frozenset([b"y"]), (frozenset([b"x"]),) * 3, own=1) == [-1, -1, -1, -1, 0]
    assert weak_toxicity.all_votes([1], frozenset([b"idiot"]), (frozenset(),) * 3) == [1, -1, -1, -1, -1]
    rng = random.Random(3)
    bad, good = [f"you stupid worthless idiot number {rng.randrange(999)} pathetic trash" for _ in range(60)], prose(51, 240)
    texts, toxic = bad + good, [1] * 60 + [0] * 240
    wrong = [1 - t if i % 3 == 0 else t for i, t in enumerate(toxic)]
    labels = spark.createDataFrame(list(enumerate(wrong)), "doc_id bigint, toxic int")
    got = {r.doc_id: r for r in weak_toxicity.scored(frame(spark, texts), labels).collect()}
    assert sum(got[i].score > 0.5 for i in range(60)) >= 57 and sum(got[i].score > 0.5 for i in range(60, 300)) <= 12


def slow_kn(trusted, order):
    """Counts, discounts and probabilities by dictionaries."""
    levels = {order: Counter(k for t in trusted for k in kn_quality.grams([t], order)[0].tolist())}
    for k in range(order - 1, 0, -1):
        levels[k] = Counter(g & ((1 << 8 * k) - 1) for g in levels[k + 1])
    d = {}
    for k, c in levels.items():
        n = Counter(c.values())
        d[k] = [0.0, *kn_quality.discounts(n[1], n[2], n[3], n[4])]
    totals = {k: Counter() for k in levels}
    mass = {k: Counter() for k in levels}
    for k, c in levels.items():
        for g, m in c.items():
            totals[k][g >> 8] += m
            mass[k][g >> 8] += d[k][min(m, 3)]

    def p(g, k=order):
        if k == 0:
            return 1 / kn_quality.SYMBOLS
        g &= (1 << 8 * k) - 1
        h, low, m = g >> 8, p(g, k - 1), levels[k][g]
        return (m - d[k][min(m, 3)] * (m > 0)) / totals[k][h] + mass[k][h] / totals[k][h] * low if totals[k][h] else low

    return p


def test_op10_perplexity(spark):
    texts = [*prose(11, 50), *ODD, "QQQ XXX | %%% ||| @@@ JJJ VVV WWW ### ~~~ ^^^ {{{ }}} ;;; ::: === +++ ((( )))"]
    labels = spark.createDataFrame([(i, 1) for i in range(40)] + [(3, 1), (None, 1), (45, 0)], "doc_id bigint, quality int")
    got = {r.doc_id: r for r in kn_quality.judged(frame(spark, texts), labels, quantile=1.0).collect()}
    aside = {i for i in range(40) if zlib.crc32(str(i).encode()) % kn_quality.CALIBRATE == 0}
    assert 3 < len(aside) < 20
    p = slow_kn([t for i, t in enumerate(texts[:40]) if i not in aside], kn_quality.ORDER)
    sums = {i: (sum(math.log10(p(g)) for g in kn_quality.grams([t])[0].tolist()), len((t or "").encode()) + 1) for i, t in enumerate(texts)}
    mean = sum(sums[i][0] for i in aside) / sum(sums[i][1] for i in aside)
    for i, (total, n) in sums.items():
        want = -(total + kn_quality.PRIOR_BYTES * mean) / (n + kn_quality.PRIOR_BYTES)
        assert abs(got[i].surprise - want) < 1e-6
        assert abs(math.log10(got[i].perplexity) + total / n) < 1e-9
    assert sum(got[i].keep for i in range(50)) >= 42 and not got[len(texts) - 1].keep
    most = max(got[i].surprise for i in aside)
    assert all(r.keep == (r.surprise <= most) or 0 < r.surprise - most <= kn_quality.STEP for r in got.values())
    assert all(r.keep for r in kn_quality.judged(frame(spark, ["x", None]), labels.limit(0)).collect())
    assert kn_quality.judged(frame(spark, []), labels).collect() == []


def test_op10_no_language_is_judged_by_another(spark):
    rng = random.Random(41)
    other = lambda: " ".join("".join(rng.choice("qxzwvj") for _ in range(rng.randrange(2, 9))) for _ in range(40))
    texts = [*prose(42, 400), *(other() for _ in range(60)), "\u2603\u00a7\u00b6#%&" * 60]
    langs = ["en"] * 400 + ["xx"] * 60 + ["en"]
    labels = spark.createDataFrame([(i, 1) for i in range(420)], "doc_id bigint, quality int")
    got = {r.doc_id: r for r in kn_quality.judged(frame(spark, texts, langs), labels).collect()}
    assert got[0].threshold is not None and not got[460].keep
    assert all(got[i].keep and got[i].threshold is None for i in range(400, 460))


COLUMNS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def mark_groups(texts):
    """Component of each text by brute force: marks that share a key and differ by no more bits than the similarity allows."""
    m = np.array([golay_simhash.marks(t) for t in texts], dtype=np.uint64)
    keys = [set().union(*({(c, k) for k in golay_simhash.posting_keys(x[c : c + 1])[0].tolist()} for c in (2, 3))) for x in m]
    most, root = golay_simhash.most_bits(golay_simhash.SIMILARITY), list(range(len(texts)))
    for j in range(len(texts)):
        for i in range(j):
            if root[i] != root[j] and int(np.bitwise_count(m[i, :2] ^ m[j, :2]).sum()) <= most and ((m[i, :2] == m[j, :2]).all() or keys[i] & keys[j]):
                old, new = max(root[i], root[j]), min(root[i], root[j])
                root = [new if r == old else r for r in root]
    return root


def test_pipeline_on_real_rows(spark):
    """Every stage's decisions against the stage's own rules, on a whole small table."""
    import corpus_pipeline

    folder = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    columns = docs.columns
    quality = corpus_pipeline.STAGES[0][1](spark, docs, folder)
    assert quality.columns == columns and quality.count() > 0.6 * docs.count()
    kept = {r.doc_id: r.text for r in quality.collect()}
    single = corpus_pipeline.STAGES[1][1](spark, spark.createDataFrame([(i, t, "en", "s", 1) for i, t in kept.items()], docs.schema), folder)
    ids = sorted(kept)
    left = {r.doc_id for r in single.collect()}
    assert left == {ids[r] for r in mark_groups([kept[i] for i in ids])}
    clean = corpus_pipeline.STAGES[2][1](spark, single, folder)
    benchmark = decontaminate.build([(r.item_id, r.text) for r in spark.read.parquet(f"{folder}/benchmark.parquet").collect()])
    found = decontaminate.search(benchmark, [kept[i] for i in sorted(left)])
    assert {r.doc_id for r in clean.collect()} == {i for i, f in zip(sorted(left), found, strict=True) if not f}
    masked = {r.doc_id: r.text for r in corpus_pipeline.STAGES[3][1](spark, clean, folder).collect()}
    assert all(t == pii.redact(kept[i], pii.find(kept[i])) for i, t in masked.items())
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality", "near_duplicates", "decontamination", "personal_data", "token_ids"]


def test_pipeline_on_odd_tables(spark, tmp_path):
    """Null, empty and very long texts, null and repeated ids, a clashing extra column, an empty table: all stages run, and every row is accounted for."""
    import corpus_pipeline

    long = " ".join(f"word{i % 977}x{i}" for i in range(60_000))
    rows = [(i, t, None if i == 3 else "en", "s", 1, "keep me") for i, t in enumerate([*ODD, long])]
    rows += [(None, "a null id and a text of its own that nobody else has", "en", None, 1, None), (None, ODD[-2], "en", "s", 1, None), (0, "another text under an id that is taken", "en", "s", 1, None), rows[6]]
    docs = spark.createDataFrame(rows, COLUMNS + ", row string")
    labels, items = spark.createDataFrame([(0, 1), (None, 1)], "doc_id bigint, quality int"), spark.createDataFrame([(1, None)], "item_id bigint, text string")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    items.write.parquet(f"{tmp_path}/benchmark.parquet")
    now = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        now = stage(spark, now, str(tmp_path))
        assert now.columns == docs.columns, name
    got = [(r.doc_id, r.text) for r in now.collect()]
    texts = [r[1] for r in rows]
    alike = mark_groups([t or "" for t in texts])
    # of each group the smallest id; null ids last
    want = {min((rows[i][0] is None, rows[i][0] or 0) for i in range(len(rows)) if alike[i] == g) for g in set(alike)}
    assert len(got) == len(set(alike)) and {(i is None, i or 0) for i, _ in got} == want
    assert (0, "another text under an id that is taken") in got and any(i == len(ODD) and len(t) > 500_000 for i, t in got)
    ids = corpus_pipeline.STAGES[-1][1](spark, now, str(tmp_path)).collect()
    assert len(ids) == len(got)
    empty = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        empty = stage(spark, empty, str(tmp_path)) if "text" in empty.columns else empty
    assert empty.collect() == []


def test_repeated_ids_leave_one_row(spark):
    import corpus_pipeline

    docs = spark.createDataFrame([(1, "a b c d e", "en", "s", 9), (1, "a b c d e", "en", "s", 9), (2, "a b c d e", "en", "s", 9)], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    assert [r.doc_id for r in corpus_pipeline.one_of_each_group(spark, docs, "").collect()] == [1]


def jaccard_groups(texts):
    """Component of each text by brute force over all pairs of five-word shingle sets."""
    def shingles(t):
        w = common.words(t)
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()

    sets, root = [shingles(t) for t in texts], list(range(len(texts)))
    for j, b in enumerate(sets):
        for i, a in enumerate(sets[:j]):
            if len(a & b) >= 0.8 * len(a | b) and root[i] != root[j]:
                old, new = max(root[i], root[j]), min(root[i], root[j])
                root = [new if r == old else r for r in root]
    return root


@pytest.mark.parametrize("hot", [golay_simhash.HOT, 12])
def test_op3_similar_texts(spark, hot):
    """The wider form against brute force over its own rule; and how it agrees with the sets themselves."""
    rng = random.Random(31)
    texts = [*prose(32, 40, 400), *ODD]
    for t in texts[:20]:
        for _ in range(4):
            w = t.split()
            for _ in range(max(1, len(w) // 90)):
                w[rng.randrange(len(w))] = f"new{rng.randrange(1000)}"
            texts.append(" ".join(w))
    want = mark_groups(texts)
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in enumerate(texts)], COLUMNS)
    assert {r.doc_id: r.component_id for r in golay_simhash.similar(docs, hot=hot).collect()} == dict(enumerate(want))
    assert {r.doc_id for r in golay_simhash.one_of_each(docs, hot=hot).collect()} == set(want)
    exact = jaccard_groups(texts)
    joined = [i for i in range(len(texts)) if exact[i] != i]
    assert len(joined) > 60 and sum(want[i] != i for i in joined) >= 0.85 * len(joined)
    assert all(want[i] == i for i in range(40))
    assert golay_simhash.similar(docs.limit(0)).collect() == [] and golay_simhash.one_of_each(docs.limit(0)).collect() == []


def test_op3_hot_keys_join_whole(spark, monkeypatch):
    """A key with more rows than a task should get is dealt out, and no row is lost."""
    many = spark.createDataFrame([(i, 7 if i % 2 else i) for i in range(300)], "doc_id bigint, node bigint")
    one = many.groupBy("node").agg(F.min("doc_id").alias("least"))
    got = common.join_unique(many, one, "node", F.xxhash64("doc_id"), hot=20).collect()
    assert sorted((r.doc_id, r.least) for r in got) == [(i, 1 if i % 2 or i == 7 else i) for i in range(300)]


def test_op5_parts_of_the_index_change_nothing(spark):
    """Statistics are those of all items, so any number of parts finds the same."""
    items = [(i, t) for i, t in enumerate(prose(7, 60, 50)) if len(t.split()) > 8] + [(1000, None), (1001, "")]
    items.append((3, items[5][1]))
    rng, docs = random.Random(9), list(ODD)
    for k in range(60):
        w = " ".join(prose(200 + k, 3, 60)).split()
        if k % 2 == 0:
            own = items[rng.randrange(len(items) - 3)][1].split()
            for _ in range(rng.randrange(0, 4)):
                own[rng.randrange(len(own))] = "edited"
            w[rng.randrange(len(w)) : 0] = own
        docs.append(" ".join(w))
    table = spark.createDataFrame(items, "item_id bigint, text string")
    found = [{r.doc_id: list(r.item_ids) for r in decontaminate.contaminated(frame(spark, docs), table, most=most).collect()} for most in (1000, 20, 5)]
    assert found[0] == found[1] == found[2] and sum(map(bool, found[0].values())) > 15
    assert {r.doc_id for r in decontaminate.clean(frame(spark, docs), table, most=5).collect()} == {i for i, x in found[0].items() if not x}
    twice = spark.createDataFrame([(1, items[0][1]), (1, "something else that is clean"), (None, items[0][1]), (None, "clean as well")], "doc_id bigint, text string")
    assert sorted(r.text for r in decontaminate.clean(twice, table).collect()) == ["clean as well", "something else that is clean"]


def test_op10_thresholds_are_quantiles(spark):
    rng = random.Random(6)
    values = [(lang, rng.uniform(0.2, 3)) for lang in ("en", "de", None) for _ in range(400)]
    got = {r._lang: r.threshold for r in kn_quality.thresholds(spark.createDataFrame(values, "lang string, surprise double"), 0.9).collect()}
    for lang, cut in got.items():
        own = sorted(v for x, v in values if x == lang)
        assert own[359] <= cut <= own[359] + 2 * kn_quality.STEP
    assert len(got) == 3
