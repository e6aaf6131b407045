"""SimHash, tokenizers, quality, language and mixing against plain code."""

import collections
import itertools
import math
import random

import numpy as np
import pyarrow as pa
import pytest
import tokenizers
import xxhash
from pyspark.sql import functions as F

from blindgraph.llm import importance, mixing, pieces, ppm, sentencepiece_codec, shared, simhash, token_count

DIR = "/root/testdata/sf0.01"
EDGE = [None, "", " ", "  two  spaces ", "a\nb\n\n c", "日本語 émoji 🙂🙂 x", "\x00\x01 tab\there", "WORD", "x" * 3000, "one two", "one two three"]


@pytest.fixture(scope="module")
def texts(spark):
    return EDGE + [r["text"] for r in spark.read.parquet(f"{DIR}/documents.parquet").select("text").collect()]


@pytest.fixture(scope="module")
def docs(spark, texts):
    rows = [(i, t, "en", 0, 1) for i, t in enumerate(texts)] + [(None, "no id", "en", 0, 1), (12, texts[12], "en", 0, 1)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, fp int, n int").repartition(3)


def _fingerprint(text):
    w = (text or "").encode().lower().split()
    shingles = [b" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or ([b" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0


def test_fingerprints(texts):
    for t in texts[:80]:
        assert simhash.fingerprint(None if t is None else t.encode()) == _fingerprint(t)


def test_fingerprints_in_pieces(texts, monkeypatch):
    want = [simhash.fingerprint((t or "").encode()) for t in texts[:60]]
    monkeypatch.setattr(simhash, "PIECE", 50)
    assert [simhash.fingerprint((t or "").encode()) for t in texts[:60]] == want


def test_simhash_components(docs, texts):
    got = simhash.near_duplicates(docs).collect()
    assert len(got) == len(texts) + 2
    fp = {i: _fingerprint(t) for i, t in enumerate(texts)}
    root = dict.fromkeys(fp)
    for i in fp:
        if root[i] is None:
            todo, root[i] = [i], i
            while todo:
                x = todo.pop()
                for j in fp:
                    if root[j] is None and (fp[x] ^ fp[j]).bit_count() <= 3:
                        root[j] = i
                        todo.append(j)
    for r in got:
        if r["doc_id"] is None:
            assert r["component_id"] is None
        else:
            assert (r["fingerprint"], r["component_id"]) == (f"{fp[r['doc_id']]:016x}", root[r["doc_id"]])


def test_tiles_lose_no_link(spark, monkeypatch):
    rng = random.Random(1)
    base = [rng.getrandbits(64) for _ in range(40)]
    fps = {b for x in base for b in [x] + [x ^ sum(1 << k for k in rng.sample(range(64), rng.randrange(1, 5))) for _ in range(12)]}
    df = spark.createDataFrame([(x - (1 << 64) if x >> 63 else x,) for x in fps], "fp long")

    def classes():
        got = shared.connected_components(simhash.tile_links(df, 3), "x", "y").collect()
        groups = collections.defaultdict(set)
        for r in got:
            groups[r["component"]].add(r["node"] % (1 << 64))
        return sorted(map(sorted, groups.values()))

    want, left = [], set(fps)
    while left:
        todo = [left.pop()]
        group = set(todo)
        while todo:
            x = todo.pop()
            near = {y for y in left if (x ^ y).bit_count() <= 3}
            left -= near
            group |= near
            todo += near
        if len(group) > 1:
            want.append(sorted(group))
    assert classes() == sorted(want)
    monkeypatch.setattr(simhash, "TILE", 3)
    assert classes() == sorted(want)


def test_components_of_long_chains(spark):
    chain = [(i, i + 1) for i in range(100, 160)] + [(5, 4), (4, 4), (None, 3), (7, 5), (7, 5)]
    got = {r["node"]: r["component"] for r in shared.connected_components(spark.createDataFrame(chain, "a long, b long"), "a", "b").collect()}
    assert got == {i: 100 for i in range(100, 161)} | {4: 4, 5: 4, 7: 4}
    assert shared.connected_components(spark.createDataFrame([], "a long, b long"), "a", "b").count() == 0


@pytest.fixture(scope="module")
def vocabulary():
    return pieces.load()


def test_tokens_against_a_library(docs, texts, vocabulary):
    library = tokenizers.Tokenizer(tokenizers.models.Unigram([(p, s if k == pieces.NORMAL else -5e8) for p, s, k in zip(vocabulary.pieces, vocabulary.scores, vocabulary.kinds, strict=True)], unk_id=0, byte_fallback=True))
    want = {i: library.encode(vocabulary.normalized(t or "")).ids if t else [] for i, t in enumerate(texts)}
    for r in sentencepiece_codec.encode_documents(docs, vocabulary, keep=("lang",)).collect():
        if r["doc_id"] is not None:
            assert (r["ids"] or []) == want[r["doc_id"]] and r["round_trip"] and r["lang"] == "en"
            assert (r["ids"] is None) == (texts[r["doc_id"]] is None)
    for r in token_count.count_tokens(docs, vocabulary).collect():
        if r["doc_id"] is not None:
            assert r["n_tokens"] == len(want[r["doc_id"]])


def test_decoding_many_texts_at_once(vocabulary):
    """The pieces of all texts are taken together and read as each text's own decoding does."""
    codec = sentencepiece_codec.Codec(vocabulary)
    texts = [None, "", " ", "  two  spaces ", "a\tb\n", "\u2581", "\U00010348 \u00e9\x01", "x" * 200, "plain words", None]
    ids = [x or [] for x in codec.encode_batch(texts)]
    ends = [0, *itertools.accumulate(map(len, ids))]
    flat = pa.array([i for x in ids for i in x], pa.int32())
    assert [x.decode("utf-8", "replace") for x in codec.decode_batch(flat, ends)] == [codec.decode(x) for x in ids]
    assert [codec.words([w]) for w in ("\U00010348a", "a", "")] == [[codec.word(w)] for w in ("\U00010348a", "a", "")]
    assert list(codec.decode_batch(flat[:0], [0, 0])) == [b""]


def test_ties_take_the_longest_last_piece():
    """Scores that tie: the library's rule, on a vocabulary of few pieces."""
    vocab = pieces.Vocabulary(("<unk>", "a", "b", "aa", "ab", "aab", "ba", "▁", "▁a"), (0.0, -2.0, -2.0, -4.0, -4.0, -6.0, -4.0, -1.0, -3.0), (2, 1, 1, 1, 1, 1, 1, 1, 1))
    library = tokenizers.Tokenizer(tokenizers.models.Unigram([(p, s if k == 1 else -5e8) for p, s, k in zip(vocab.pieces, vocab.scores, vocab.kinds, strict=True)], unk_id=0))
    codec, counter, rng = sentencepiece_codec.Codec(vocab), token_count.Counter(vocab), random.Random(2)
    for _ in range(300):
        t = "".join(rng.choice("ab ") for _ in range(rng.randrange(1, 14)))
        ids = codec.encode(t)
        assert ids == library.encode(vocab.normalized(t)).ids, t
        assert [i for w in codec.find(vocab.normalized(t)) for i in codec.word(w)] == ids
        assert counter.text(t) == (len(ids), sum(vocab.scores[i] for i in ids))


def test_quality(spark):
    docs, labels = spark.read.parquet(f"{DIR}/documents.parquet"), spark.read.parquet(f"{DIR}/labels.parquet")
    got = {r["doc_id"]: r["kept"] for r in importance.resample(docs, labels).collect()}
    seen = [(r["quality"], got[r["doc_id"]]) for r in labels.collect()]
    good, bad = [k for q, k in seen if q == 1], [k for q, k in seen if q == 0]
    assert len(got) == docs.count() and np.mean(good) > 0.98 and np.mean(bad) < 0.2
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert importance.resample(docs.limit(20), none).where("not kept").count() == 0
    odd = spark.createDataFrame([(None, "x"), (1, None), (2, ""), (2, "")], "doc_id long, text string")
    assert importance.resample(odd, labels).count() == 4 and importance.resample(odd.limit(0), labels).count() == 0
    assert importance.keep_sample(odd, labels).columns == odd.columns


def test_weights_are_ratios_of_counts():
    raw, target = np.array([100.0, 100, 800]), np.array([50.0, 10, 40])
    r = importance.log_ratios(raw, target, 0.5)
    assert r[0] == pytest.approx(math.log(50.5 / 10.5)) and r[1] == pytest.approx(0)
    assert importance.log_ratios(raw, np.zeros(3), 5).tolist() == [0, 0, 0]


def test_kth_largest(spark):
    rng = random.Random(3)
    values = [rng.gauss(0, 1) ** 3 for _ in range(5000)] + [0.5] * 3000
    df = spark.createDataFrame([(v,) for v in values], "x double")
    for k in (1, 700, 2600, 8000):
        assert importance.kth_largest(df, "x", k) == sorted(values, reverse=True)[k - 1]


def test_language(spark):
    docs = spark.read.parquet(f"{DIR}/documents.parquet")
    model = ppm.fit(docs, per_lang=40)
    got = ppm.predict(docs, model).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").toPandas()
    assert len(got) > 100 and (got["lang"] == got["lang_pred"]).mean() > 0.98 and got["score"].between(0, 1).all()
    odd = spark.createDataFrame([(1, None), (2, "123 !"), (None, "the of and"), (4, "")], "doc_id long, text string")
    pred = {r["doc_id"]: r["lang_pred"] for r in ppm.predict(odd, model).collect()}
    assert pred[1] == pred[2] == pred[4] == "und" and pred[None] != "und"
    assert ppm.fit(docs.limit(0)) is None and ppm.predict(odd, None).where("lang_pred != 'und'").count() == 0


def test_context_costs_are_probabilities():
    counts = {k: tuple(map(np.asarray, np.unique(np.concatenate(list(ppm.grams_of(t))), return_counts=True))) for k, t in (("x", "abracadabra abra " * 3), ("y", "banana band \xe9t\xe9 "))}
    m = ppm.train(counts)
    p = np.exp2(-m.cost.reshape(-1, len(m.sizes), 2)) * m.sizes[None, :, None]
    assert np.allclose(p.sum(axis=1), 1, atol=1e-4)
    # one text by hand: sum of single steps
    bits = ppm.code_lengths(m, ["abra", ""])
    assert bits[0, 0] < bits[0, 1] and bits[1].tolist() == [0, 0]


def test_mixing(spark):
    rows = [(i, "w " * (i % 7 + 1), "big" if i % 3 else None, 1) for i in range(3000)] + [(None, "x", "small", 1), (5, None, "empty", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, copy int")
    got = mixing.mix(docs, weights={"big": 1.0, "small": 0.0}, size=2.0).toPandas()
    assert got["source"].unique().tolist() == ["big"]  # a null source has no given weight
    chars = sum(len(t or "") for _, t, _, _ in rows)
    assert abs(got["text"].str.len().sum() / (2 * chars) - 1) < 0.05
    n = got.groupby("doc_id").size()
    rate = 2 * chars / sum(len(t) for _, t, s, _ in rows if s == "big")
    drawn = n.reindex([r[0] for r in rows if r[2] == "big"], fill_value=0)
    assert abs(drawn.mean() - rate) < 0.1 and abs(drawn.var() - rate) < 0.3
    assert got.groupby("doc_id")["copy"].max().eq(n).all() and got["place"].nunique() == len(got)
    assert mixing.mix(docs.limit(0)).count() == 0


def test_mixing_at_high_rates(spark):
    """No rate is cut: a tiny source reaches its share, and draws are Poisson."""
    rows = [(i, "x" * 10_000, "big", "a", 2) for i in range(200)] + [(1000 + i, "ab", "tiny", "b", 3) for i in range(20)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, _mix_cdf string, place int")
    got = mixing.mix(docs, weights={"big": 1.0, "tiny": 1.0}, size=1.0)
    assert got.columns == ["doc_id", "text", "source", "copy", "place"]
    n = got.where("source = 'tiny'").groupBy("doc_id").count().toPandas()["count"].to_numpy()
    rate = 2_000_040 / 2 / 40
    assert rate > 20_000 and len(n) == 20 and abs(n - rate).max() < 5 * rate**0.5 and 0.3 < n.var() / rate < 2.5
    rates = {r["source"]: r["rate"] for r in mixing.rates(docs, {"big": 1.0, "tiny": 1.0}).collect()}
    assert rates["tiny"] == pytest.approx(rate)


class Coder:
    """Bits of a text by the method's rules, with dictionaries and one byte at a time."""

    def __init__(self, texts, rare=2):
        self.counts = {}
        together = collections.Counter()
        for lang, many in texts.items():
            c = self.counts[lang] = collections.defaultdict(collections.Counter)
            for t in many:
                data = b"   " + t.lower().encode()
                for at in range(3, len(data)):
                    for d in range(4):
                        c[data[at - d : at]][data[at]] += 1
                    together[data[at - 3 : at]] += 1
        self.known = {ctx for c in self.counts.values() for ctx in c if len(ctx) < 3} | {ctx for ctx, n in together.items() if n >= rare}

    def after(self, c, ctx, byte):
        """Bits after an escape from ctx: the next shorter one, without what ctx has seen."""
        if not ctx:
            return math.log2(max(1, 256 - len(c[ctx])))
        left = {b: n for b, n in c[ctx[1:]].items() if b not in c[ctx]}
        t, k = sum(left.values()), len(left)
        if byte in left:
            return -math.log2(left[byte] / (t + k))
        up = ctx[1:]
        while up and not c[up]:
            up = up[1:]
        return (-math.log2(k / (t + k)) if k else 0) + self.after(c, up, byte)

    def bits(self, lang, text):
        c, total, data = self.counts[lang], 0.0, b"   " + text.lower().encode()
        for at in range(3, len(data)):
            ctx = data[at - 3 : at]
            while ctx and (ctx not in self.known or not c[ctx]):
                ctx = ctx[1:]
            t, k = sum(c[ctx].values()), len(c[ctx])
            n = c[ctx][data[at]]
            total += -math.log2(n / (t + k)) if n else -math.log2(k / (t + k)) + self.after(c, ctx, data[at])
        return total


def test_code_lengths_against_a_plain_coder(spark):
    rows = spark.read.parquet(f"{DIR}/documents.parquet").where("lang is not null and length(text) between 200 and 1500").select("lang", "text").collect()
    texts = {}
    for r in rows:
        texts.setdefault(r["lang"], []).append(r["text"])
    train = {k: v[:6] for k, v in sorted(texts.items())[:3]}
    counts = {k: tuple(map(np.asarray, np.unique(np.concatenate([x for t in v for x in ppm.grams_of(t)]), return_counts=True))) for k, v in train.items()}
    model, coder = ppm.train(counts), Coder(train)
    held = [v[k][:300] for v in texts.values() for k in (7, 8)] + ["", "a", "\x00\x01 z\u00e9\u4e00", "zzzzqqqq"]
    got = ppm.code_lengths(model, held)
    for r, t in enumerate(held):
        assert got[r].tolist() == pytest.approx([coder.bits(k, t) for k in model.langs], rel=1e-4, abs=1e-6)
    small = ppm.train(counts, cells=len(model.sizes) * len(model.langs) * 400)  # a smaller table, still probabilities
    assert small.cost.size <= len(model.sizes) * len(model.langs) * (400 + 1) < model.cost.size
    p = np.exp2(-small.cost.reshape(-1, len(small.sizes), len(small.langs))) * small.sizes[None, :, None]
    assert np.allclose(p.sum(axis=1), 1, atol=1e-3)


def _buckets(text):
    words = importance._TOKEN.findall((text or "").lower())
    h = [xxhash.xxh64_intdigest(w.encode("utf-8", "replace"), 1) for w in words]
    pair = [((a * 0x9E3779B97F4A7C15 % 2**64) ^ b) * 0xC2B2AE3D27D4EB4F % 2**64 for a, b in zip(h, h[1:], strict=False)]
    return [x >> 48 for x in h + pair]


def test_importance_sample_against_plain_code(spark):
    """Weights, keys, the sample's size and the sample, from plain counts; only the hashes that
    draw sets and noise are Spark's."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet("/root/testdata/sf0.001/labels.parquet")
    sample, weighed = importance.fit(docs, labels)
    got = {r["doc_id"]: r for r in weighed.collect()}
    drawn = docs.select("doc_id", importance.gumbel(F.col("doc_id"), 11).alias("noise"), (F.pmod(F.xxhash64(F.lit(12), "doc_id"), F.lit(2)) == 1).alias("spare")).collect()
    noise, spare = {r["doc_id"]: r["noise"] for r in drawn}, {r["doc_id"]: r["spare"] for r in drawn}
    quality = {}
    for r in labels.collect():
        if r["quality"] is not None:
            quality[r["doc_id"]] = max(quality.get(r["doc_id"], False), r["quality"] == 1)
    text = {r["doc_id"]: r["text"] for r in docs.collect()}
    raw, target = collections.Counter(), collections.Counter()
    for i, t in text.items():
        raw.update(_buckets(t))
        if quality.get(i) and not spare[i]:
            target.update(_buckets(t))
    a, b = sum(target.values()), sum(raw.values())
    ratio = {x: math.log((target[x] + 5) / (n * a / b + 5)) for x, n in raw.items()}
    weight = {i: sum(ratio[x] for x in _buckets(t)) for i, t in text.items()}
    for i, w in weight.items():
        assert got[i]["log_weight"] == pytest.approx(w, abs=1e-6) and got[i]["key"] == pytest.approx(w + noise[i], abs=1e-6)
    judged = [(weight[i], g) for i, g in quality.items() if i in weight and (not g or spare[i])]
    n_good = sum(g for _, g in judged)
    values = sorted(w for w, _ in judged)
    cuts = [-math.inf, *((x + y) / 2 for x, y in zip(values, values[1:], strict=False)), values[-1] + 1]

    def balance(cut):
        return sum(g for w, g in judged if w >= cut) / n_good + sum(not g for w, g in judged if w < cut) / (len(judged) - n_good)

    top = max(map(balance, cuts))
    sizes = {sum(w >= c for w in weight.values()) for c in cuts if balance(c) >= top - 1e-9}
    kept = [i for i in weight if got[i]["key"] >= sample.least]
    assert len(kept) in sizes
    assert set(kept) == set(sorted(weight, key=lambda i: -(weight[i] + noise[i]))[: len(kept)])
