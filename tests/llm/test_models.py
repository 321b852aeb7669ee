import collections
import math
import zlib

import numpy as np
import pandas as pd
import pytest
from fixtures import docs, labels
from pyspark.sql import functions as F

from refaudit.llm import language_id, language_model, quality_model, quality_rules, toxicity
from refaudit.llm.words import WordTable, blocks

SF = "/root/testdata/sf0.01"
held = lambda i: zlib.crc32(str(i).encode()) % 5 == 0


@pytest.fixture(scope="module")
def given_docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def given_labels(spark):
    return spark.read.parquet(f"{SF}/labels.parquet")


def auc(score, label):
    rank, one = np.argsort(np.argsort(score)) + 1, label == 1
    return (rank[one].sum() - one.sum() * (one.sum() + 1) / 2) / (one.sum() * (~one).sum())


def test_blocks_and_words():
    texts = ["a b", None, "", "C\x0bd e", "x" * 50]
    got = [x for _, part in blocks(texts, 4) for x in part]
    assert got == [(t or "").encode() for t in texts]
    table = WordTable(lambda words: np.array([len(w) for w in words]), limit=2)
    for _ in range(3):
        ids, ends = table.encode(got)
        assert table.features(ids).tolist() == [1, 1, 1, 4, 50] and ends.tolist() == [0, 2, 2, 2, 4, 5]


# --- quality rules ----------------------------------------------------------------------------


def base_counts(text):
    import re

    text = text or ""
    words = re.findall("[^\x20\x09-\x0d]+", text)
    lines = [x for x in text.split("\n") if re.search("[^\x20\x09-\x0d]", x)]
    windows = [tuple(words[k : k + 3]) for k in range(len(words) - 2)]
    seen = collections.Counter(windows)
    covered = {k + j for k, w in enumerate(windows) if seen[w] > 1 for j in range(3)}
    return len(words), sum(map(len, words)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered)


def test_rules_base_equals_brute_force(spark, given_docs):
    extra = [(500, "a a a a a a"), (501, "x y z x y z q"), (502, "# a|b\n# a|b\n \n"), (503, "é ü ß <é>")]
    for table in (docs(spark, extra), given_docs.limit(200)):
        got = quality_rules.judge(table, np.zeros(quality_rules.BINS)).collect()
        want = collections.Counter((r.doc_id, *base_counts(r.text)) for r in table.collect())
        assert collections.Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) for r in got) == want
        for r in got:
            assert r.base_failed == (r.n_words < 50 or 100 * r.n_repeat_words > 50 * r.n_words)
            assert r.kept == (not r.base_failed and r.score >= quality_rules.THRESHOLD)


def test_rules_ratio_equals_brute_force(spark):
    table, known = docs(spark), labels(spark)
    ratio = quality_rules.fit(table, known)
    grams = lambda t: (lambda w: w + [(a, b) for a, b in zip(w, w[1:], strict=False)])((t or "").encode().split())

    def bin_of(g):
        table_ = WordTable(quality_rules._describe)
        words = list(g) if isinstance(g, tuple) else [g]
        ids, ends = table_.encode([b" ".join(words)], lower=False)
        one, two, _ = quality_rules.gram_bins(table_.features(ids)[:, 0], ends)
        return int(two[0] if isinstance(g, tuple) else one[0])

    trusted = {r.doc_id for r in known.collect() if r.quality == 1 and r.doc_id is not None}
    raw, target = np.zeros(quality_rules.BINS), np.zeros(quality_rules.BINS)
    memo = {}
    for r in table.where("length(text) < 1000 or text is null").collect():
        for g in grams(r.text):
            b = memo.setdefault(g, bin_of(g))
            raw[b] += 1
            target[b] += r.doc_id in trusted
    small = quality_rules.count_grams(table.where("length(text) < 1000 or text is null"))
    assert (small == raw).all()
    assert ratio.shape == (quality_rules.BINS,) and np.isfinite(ratio).all()
    short = table.where("length(text) < 1000 or text is null")
    smooth = lambda c: np.log((c + 0.5) / (c.sum() + 0.5 * len(c)))
    assert np.allclose(quality_rules.fit(short, known), smooth(target) - smooth(raw))
    assert (quality_rules.fit(table, known.limit(0)) == 0).all()
    assert quality_rules.judge(table.limit(0), ratio).count() == 0


def test_rules_target_counts_every_trusted_document(spark):
    table = spark.range(40_000).select(F.col("id").alias("doc_id"), F.concat(F.lit("common w"), F.col("id").cast("string")).alias("text"))
    known = spark.range(-5, 36_000).select(F.col("id").alias("doc_id"), F.lit(1).alias("quality")).unionByName(spark.range(10).select(F.col("id").alias("doc_id"), F.lit(1).alias("quality")))
    raw, target = quality_rules.count_grams(table), quality_rules.count_grams(table.where("doc_id < 36000"))
    smooth = lambda c: np.log((c + 0.5) / (c.sum() + 0.5 * len(c)))
    want = smooth(target) - smooth(raw)
    assert np.allclose(quality_rules.fit(table, known), want)
    assert np.allclose(quality_rules.fit(table, known, block_ids=10_000), want)


def test_rules_keep_clean_documents(given_docs, given_labels):
    got = quality_rules.judge(given_docs, quality_rules.fit(given_docs, given_labels)).join(given_labels, "doc_id").where("not base_failed").toPandas()
    assert got[got.quality == 1].kept.mean() > 0.98 and got[got.quality == 0].kept.mean() < 0.2


# --- quality classifier -----------------------------------------------------------------------


def test_quality_on_held_out(given_docs, given_labels):
    got = quality_model.score(given_docs, quality_model.fit(given_docs, given_labels)).join(given_labels, "doc_id").toPandas()
    out = got[got.held_out]
    assert (got.held_out == got.doc_id.map(held)).all()
    assert auc(out.score.to_numpy(), out.quality.to_numpy()) > 0.95
    assert ((out.score >= 0.3).astype(int) == out.predicted).all() and out.score.between(0, 1).all()


def test_meaning_vectors_equal_brute_force(spark):
    table = spark.createDataFrame([(1, "a b c a"), (2, "b"), (3, None), (4, "c c")], "doc_id long, text string")
    got = quality_model.meaning_vectors(table)
    want = np.zeros((quality_model.BINS, quality_model.WIDTH))
    for text in ("a b c a", "b", "c c"):
        rows = quality_model._describe([w.encode() for w in text.split()])[:, 0]
        for i, x in enumerate(rows):
            for j, y in enumerate(rows):
                if i != j and abs(i - j) <= quality_model.REACH:
                    np.add.at(want[x], quality_model.PLACES[y], quality_model.SIGNS[y])
    norm = np.linalg.norm(want, axis=1, keepdims=True)
    assert np.allclose(got, want / np.maximum(norm, 1e-9), atol=1e-6)


@pytest.mark.parametrize("module,label", [(quality_model, "quality"), (toxicity, "toxic")])
def test_classifiers_take_awkward_rows(spark, module, label):
    table, known = docs(spark), labels(spark)
    model = module.fit(table, known)
    got = module.score(table, model).collect()
    assert len(got) == table.count() and all(0 <= r.score <= 1 for r in got)
    assert not any(r.held_out for r in got if r.doc_id is None)
    for empty in (known.limit(0), known.where(f"{label} = 1")):
        assert module.score(table, module.fit(table, empty)).count() == table.count()
    assert module.score(table.limit(0), model).count() == 0
    assert module.score(table, module.fit(table.limit(0), known)).count() == table.count()


def test_labels_of_the_held_out_fold_do_not_matter(spark, given_docs, given_labels):
    fold = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    turned = given_labels.withColumn("quality", F.when(fold, 1 - F.col("quality")).otherwise(F.col("quality"))).withColumn("toxic", F.when(fold, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    a, b = (quality_model.score(given_docs, quality_model.fit(given_docs, k)).toPandas().set_index("doc_id").score for k in (given_labels, turned))
    assert np.allclose(a, b.reindex(a.index))


# --- toxicity ---------------------------------------------------------------------------------


def small_net(rng):
    init = lambda *s: rng.normal(0, 0.5, s).astype(np.float32)
    k = toxicity.STATE
    p = {"words": init(8, toxicity.WORD_WIDTH), "w": init(3 + toxicity.WORD_WIDTH, 6 * k), "b": init(6 * k), "att": init(2 * k), "out": init(2 * k), "bias": init(1)}
    return toxicity.Network(p=p | {f"u{d}": init(k, 2 * k) for d in (0, 1)} | {f"c{d}": init(k, k) for d in (0, 1)})


def test_toxicity_gradients():
    rng = np.random.default_rng(2)
    net = small_net(rng)
    bins = rng.integers(0, 8, (6, 3))
    fixed = rng.normal(size=(6, 3, 3)).astype(np.float32)
    mask = np.ones((6, 3, 1), np.float32)
    mask[4:, 1] = 0
    y, weigh = np.array([1, 0, 1], np.float32), np.array([1, 2, 1], np.float32)

    def loss():
        x = np.concatenate([fixed, net.p["words"][bins]], axis=2)
        z = net.logits(x @ net.p["w"] + net.p["b"], mask)
        return float((weigh * np.logaddexp(0, -(2 * y - 1) * z)).mean())

    grads = toxicity._step(net, np.concatenate([fixed, net.p["words"][bins]], axis=2), bins, mask, y, weigh)
    for name, g in grads.items():
        for at in rng.integers(0, g.size, 4):
            flat = net.p[name].reshape(-1)
            was = flat[at]
            flat[at] = was + 1e-2
            up = loss()
            flat[at] = was - 1e-2
            down = loss()
            flat[at] = was
            assert abs((up - down) / 2e-2 - g.reshape(-1)[at]) < 2e-3 + 0.05 * abs(g.reshape(-1)[at]), name


def test_windows_cover_whole_texts():
    for n in range(1, 400):
        starts = list(toxicity.window_starts(n))
        assert {k for s in starts for k in range(s, min(n, s + toxicity.WINDOW))} == set(range(n))
    assert list(toxicity.window_starts(0)) == []


def test_worst_window_equals_one_by_one():
    rng = np.random.default_rng(3)
    net = small_net(rng)
    net.p["words"] = rng.normal(size=(toxicity.WORD_BINS, toxicity.WORD_WIDTH)).astype(np.float32)
    net.word_odds, net.gram_odds = rng.normal(size=toxicity.WORD_BINS).astype(np.float32), rng.normal(size=toxicity.GRAM_BINS).astype(np.float32)
    texts = ["", "one", " ".join(f"w{k % 37}" for k in range(200)), None, " ".join(f"v{k % 11}" for k in range(77))]
    got, windows = toxicity.worst_windows(net, texts, WordTable(net.project))
    for text, worst, n in zip(texts, got, windows, strict=True):
        words = (text or "").encode().split()
        starts = list(toxicity.window_starts(len(words)))
        assert n == len(starts)
        if starts:
            each = [net.logits(net.project(words[s : s + toxicity.WINDOW])[:, None], np.ones((len(words[s : s + toxicity.WINDOW]), 1, 1), np.float32))[0] for s in starts]
            assert worst == pytest.approx(max(each), abs=1e-4)


def test_toxicity_learns_words_and_prefixes(spark):
    rng = np.random.default_rng(4)
    word = lambda: "".join(rng.choice(list("aeioumnrst"), rng.integers(3, 8)))
    rows, known = [], []
    for i in range(600):
        bad = i % 4 == 0
        words = [word() for _ in range(rng.integers(20, 150))]
        if bad:
            for _ in range(3):
                words[rng.integers(len(words))] = rng.choice(["vile", "grub"]) if i % 8 else "zork" + word()
        rows.append((i, " ".join(words)))
        known.append((i, 1, int(bad)))
    table = spark.createDataFrame(rows, "doc_id long, text string")
    got = toxicity.score(table, toxicity.fit(table, spark.createDataFrame(known, "doc_id long, quality int, toxic int"))).toPandas()
    got["label"] = (got.doc_id % 4 == 0).astype(int)
    out = got[got.held_out]
    assert out[out.label == 1].predicted.mean() > 0.85 and out[out.label == 0].predicted.mean() < 0.1


def test_toxicity_trains_on_all_windows_of_few_long_texts(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(toxicity, "train", lambda sample: seen.append(sample))
    words = [f"w{k}" for k in range(2000)]
    table = spark.createDataFrame([(i, " ".join(words)) for i in range(8)], "doc_id long, text string")
    toxicity.fit(table, spark.createDataFrame([(i, 1, i % 2) for i in range(8)], "doc_id long, quality int, toxic int"))
    for _, rows in seen[0].groupby("doc_id"):
        assert {w for text in rows["words"] for w in text.decode().split()} == set(words)
    rng = np.random.default_rng(9)
    for _ in range(50):
        n, total = rng.integers(0, 200, rng.integers(1, 60)), int(rng.integers(1, 4000))
        most = toxicity.windows_per_row(n.tolist(), total)
        best = max([c for c in range(n.max() + 1) if np.minimum(n, c).sum() <= total])
        assert most == max(toxicity.WINDOWS_PER_ROW, best)


def test_reject_keeps_columns(spark):
    table = docs(spark)
    net = toxicity.Network(base=0.0)
    assert toxicity.reject(table, net).columns == table.columns and toxicity.reject(table, net).count() == table.count()
    assert toxicity.reject(table, toxicity.Network(base=1.0)).count() == 0


# --- language model ---------------------------------------------------------------------------


def make_vocabulary(tokens=4000, seed=1):
    rng = np.random.default_rng(seed)
    words = [f"w{k}" for k in range(300)]
    counts = collections.Counter(words[min(299, int(rng.exponential(60)))] for _ in range(tokens))
    frame = pd.DataFrame({"hash": [language_model.word_hash(w.encode()) for w in counts], "kind": [language_model.open_class(w.encode()) for w in counts], "n": list(counts.values())})
    return frame


def test_lm_is_a_distribution(spark, monkeypatch):
    monkeypatch.setattr(language_model, "CLOSED", 128)
    monkeypatch.setattr(language_model, "CLOSED_CLASSES", 2)
    monkeypatch.setattr(language_model, "CLASSES", 2 + language_model.OPEN)
    monkeypatch.setattr(language_model, "START", 128 + language_model.OPEN)
    frame = make_vocabulary()
    vocab = language_model.vocabulary(spark.createDataFrame(frame))
    p = language_model.fresh(vocab)
    rng = np.random.default_rng(0)
    for k in ("wc", "wo"):
        p[k] = rng.normal(size=p[k].shape).astype(np.float32)
    state = rng.normal(size=(1, language_model.STATE)).astype(np.float32)
    every = np.arange(128 + language_model.OPEN)
    mass = np.exp(language_model.log_probs(p, np.repeat(state, len(every), 0), every))
    assert mass.sum() == pytest.approx(1, abs=1e-4)
    # Within an open class the counted words and one unseen word fill the class.
    rows = vocab.describe([f"w{k}".encode() for k in range(300)])
    rest = np.zeros(language_model.OPEN)
    seen = np.isin(rows["hash"], frame["hash"])
    np.add.at(rest, rows["kind"][(rows["id"] >= 128) & seen], 10 ** rows["inner"][(rows["id"] >= 128) & seen])
    unseen = 0.5 / (vocab.open_tokens + 0.5 * (vocab.open_distinct + 1))
    assert np.allclose(rest + unseen, 1)


def test_lm_gradients(spark):
    vocab = language_model.vocabulary(spark.createDataFrame(make_vocabulary()))
    rng = np.random.default_rng(1)
    p = {k: v + rng.normal(0, 0.2, v.shape).astype(np.float32) for k, v in language_model.fresh(vocab).items()}
    target = rng.integers(0, language_model.CLOSED + language_model.OPEN, (5, 3))
    target[:2] = rng.integers(0, 100, (2, 3))
    target[4, 2] = -1
    before = np.vstack([np.full((1, 3), language_model.START), np.maximum(0, target[:-1])])
    h = rng.normal(size=(3, language_model.STATE)).astype(np.float32)
    g, _, loss = language_model.gradients(p, before, target, h)

    def value():
        return language_model.gradients(p, before, target, h)[2]

    assert value() == pytest.approx(loss)
    for name in ("wx", "b", "u", "uc", "wc", "bc"):
        for at in rng.integers(0, g[name].size, 4):
            flat = p[name].reshape(-1)
            was = flat[at]
            flat[at] = was + 1e-2
            up = value()
            flat[at] = was - 1e-2
            down = value()
            flat[at] = was
            assert abs((up - down) / 2e-2 - g[name].reshape(-1)[at]) < 3e-3 + 0.05 * abs(g[name].reshape(-1)[at]), name


def test_lm_state_is_carried_through_windows(spark):
    vocab = language_model.vocabulary(spark.createDataFrame(make_vocabulary()))
    p = language_model.fresh(vocab)
    rng = np.random.default_rng(2)
    p["wc"] = rng.normal(size=p["wc"].shape).astype(np.float32)
    texts = [" ".join(f"w{k}" for k in rng.integers(0, 400, n)) for n in (0, 1, 47, 48, 49, 300)]
    got = pd.concat(language_model._scorer(vocab, p)(iter([pd.DataFrame({"doc_id": range(6), "held_out": [False] * 6, "text": texts})])))
    table = WordTable(vocab.describe)
    for text, row in zip(texts, got.itertuples(), strict=True):
        rows, _ = language_model.encode(table, [text.encode()])
        ids = rows["id"].astype(np.int64)
        before = np.append(language_model.START, ids[:-1])[:, None]
        states, _ = language_model.advance(p, p["e"] @ p["wx"] + p["b"], before, np.zeros((1, language_model.STATE), np.float32))
        want = language_model.log_probs(p, states[:, 0], ids).sum() / math.log(10) + rows["inner"][rows["known"]].sum()
        assert row.model == pytest.approx(want, rel=1e-4, abs=1e-3) and row.n_tokens == len(ids)


def lm_brute(rows):
    counts = collections.Counter()
    for i, t in rows:
        if i is not None and zlib.crc32(str(i).encode()) % 5 != 1:
            counts.update((t or "").encode().lower().split())
            counts[b" "] += 1
    n, v = sum(counts.values()), len(counts)
    out = collections.Counter()
    for i, t in rows:
        words = [*(t or "").encode().lower().split(), b" "]
        out[(i, len(words), sum(counts[w] > 0 for w in words), n, round(sum(math.log10((counts[w] + 0.5) / (n + 0.5 * (v + 1))) for w in words), 4))] += 1
    return out


@pytest.mark.parametrize("known", [40, language_model.KNOWN])
def test_lm_base_equals_brute_force(spark, monkeypatch, known):
    monkeypatch.setattr(language_model.vocabulary, "__defaults__", (known,))
    table = docs(spark)
    got = language_model.score(table, every=64).collect()
    rows = [(r.doc_id, r.text) for r in table.collect()]
    assert collections.Counter((r.doc_id, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 4)) for r in got) == lm_brute(rows)
    assert all(math.isfinite(r.score) and r.score < 0 for r in got)
    assert language_model.score(table.limit(0)).count() == 0
    untrained = language_model.score(table.where("doc_id is null")).collect()
    assert {(r.base_score, r.score, r.train_tokens) for r in untrained} == {(0.0, 0.0, 0)}


def test_lm_beats_its_base_on_held_out(given_docs):
    got = language_model.score(given_docs).toPandas()
    out = got[got.held_out]
    assert out.score.sum() / out.n_tokens.sum() > out.base_score.sum() / out.n_tokens.sum() + 0.1
    assert (out.score > out.base_score).mean() > 0.9


def test_lm_learns_from_the_ends_of_long_texts(spark):
    rng = np.random.default_rng(6)
    texts = {i: [f"w{k}" for k in rng.integers(0, 50, 400)] for i in range(12)}
    ids = spark.createDataFrame([(i,) for i in texts], "doc_id long").where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 1)
    seed = ids.orderBy(F.xxhash64("doc_id"), "doc_id").first().doc_id
    out = []
    for turned in (False, True):
        # The same words, in another order from the 101st on, in texts that the seed does not see.
        rows = [(i, " ".join(w if i == seed or not turned else w[:100] + sorted(w[100:]))) for i, w in texts.items()]
        got = language_model.score(spark.createDataFrame(rows, "doc_id long, text string"), seed_documents=1).collect()
        out.append({r.doc_id: r.score for r in got}[seed])
    assert out[0] != out[1]


def test_lm_training_carries_state_over_all_tokens(spark):
    vocab = language_model.vocabulary(spark.createDataFrame(make_vocabulary()))
    p = language_model.fresh(vocab)
    p["wc"] = np.random.default_rng(7).normal(size=p["wc"].shape).astype(np.float32)
    text = " ".join(f"w{k}" for k in np.random.default_rng(8).integers(0, 300, 500))
    coded = pd.concat(language_model._encoder(vocab)(iter([pd.DataFrame({"doc_id": [1], "held_out": [False], "text": [text]})])))
    got = {r.name: np.array(r.v) / r.weight for r in pd.concat(language_model._local_trainer(p, language_model.TRAIN_EVERY)(iter([coded]))).itertuples(index=False)}
    ids = language_model.encode(WordTable(vocab.describe), [text.encode()])[0]["id"].astype(np.int64)
    trainer, h = language_model.Trainer(p, 0.002), np.zeros((1, language_model.STATE), np.float32)
    for at in range(0, len(ids), language_model.STEPS):
        before = np.array([ids[k - 1] if k else language_model.START for k in range(at, min(len(ids), at + language_model.STEPS))])
        h, _ = trainer.window(before[:, None], ids[at : at + language_model.STEPS, None], h)
    assert trainer.tokens == len(ids) == 501
    assert all(np.allclose(got[k], trainer.p[k].ravel(), atol=1e-4) for k in p)


# --- language id ------------------------------------------------------------------------------


def test_language_on_held_out(given_docs):
    got = language_id.identify(given_docs, language_id.fit(given_docs)).join(given_docs.select("doc_id", "lang"), "doc_id").toPandas()
    out = got[got.held_out]
    assert (out.lang_pred == out.lang).mean() > 0.97 and out.score.between(0, 1).all()


def test_language_edges(spark):
    table = docs(spark, [(600, "12345 !!"), (601, "Ünï"), (602, "z")])
    model = language_id.fit(table)
    got = {(r.doc_id, r.lang_pred, r.score) for r in language_id.identify(table, model).collect()}
    assert {(100, "und", 0.0), (101, "und", 0.0), (102, "und", 0.0), (600, "und", 0.0), (None, "und", 0.0)} <= got
    assert all(p in ("en", "de", "und") for _, p, _ in got) and {p for i, p, _ in got if i in (601, 602)} <= {"en", "de"}
    assert language_id.identify(table, None).where("lang_pred <> 'und'").count() == 0
    assert language_id.fit(table.limit(0)) is None and language_id.identify(table.limit(0), model).count() == 0
    one = table.where("lang = 'en'")
    assert {r.lang_pred for r in language_id.identify(table, language_id.fit(one)).collect()} == {"en", "und"}


def test_unknown_languages_are_their_own_family():
    assert language_id.family_of("en-GB") == language_id.family_of("de") == "germanic"
    assert language_id.family_of("xx") == "own:xx"


def test_gram_sums_equal_frequencies():
    rng = np.random.default_rng(5)
    w = rng.normal(size=(language_id.BINS, 3))
    raw = [b"", b"a", "Größe é".encode(), b"12 3", b"hello world " * 50]
    sums, counts = language_id.gram_sums(raw, w)
    for k, text in enumerate(raw):
        f = language_id.gram_frequencies(text)
        assert np.allclose(sums[k] / max(1, counts[k]), f @ w)
