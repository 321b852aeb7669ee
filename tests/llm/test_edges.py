"""Awkward ids, names, groups and numbers that every operator must take."""

import collections

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from fixtures import docs, labels
from pyspark.sql import functions as F

from refaudit.llm import chat, exact_dedup, frames, language_id, language_model, mixing, near_dedup, packing, quality_model, quality_rules, toxicity
from refaudit.llm.queries import tokenizer_path
from refaudit.llm.words import WordTable

BIG = 1 << 60


def big_ids(spark):
    words = [f"word{k}" for k in range(60)]
    rows = [(BIG + 1, " ".join(words)), (None, "a text without an id"), (BIG + 3, "quite another text of some words"), (BIG + 5, None), (None, None), (-BIG - 7, "x")]
    return spark.createDataFrame([(i, t, "en" if k % 2 else "de", "s") for k, (i, t) in enumerate(rows)], "doc_id long, text string, lang string, source string").coalesce(1)


@pytest.mark.parametrize("name", ["near", "rules", "quality", "mixing", "exact", "toxicity", "lm", "language", "packing"])
def test_ids_above_doubles_beside_a_null(spark, name):
    table, known = big_ids(spark), labels(spark)
    run = {
        "near": lambda: near_dedup.near_groups(table),
        "rules": lambda: quality_rules.judge(table, quality_rules.fit(table, known)),
        "quality": lambda: quality_model.score(table, quality_model.fit(table, known)),
        "mixing": lambda: mixing.mix(table),
        "exact": lambda: exact_dedup.exact_groups(table),
        "toxicity": lambda: toxicity.score(table, toxicity.fit(table, known)),
        "lm": lambda: language_model.score(table),
        "language": lambda: language_id.identify(table, language_id.fit(table)),
        "packing": lambda: packing.pack(table, tokenizer_path()).where("start = 0"),
    }[name]
    got = collections.Counter(r.doc_id for r in run().collect())
    assert got == collections.Counter(r.doc_id for r in table.collect())


def test_near_components_of_big_ids_stay_apart(spark):
    got = {(r.doc_id, r.component_id) for r in near_dedup.near_groups(big_ids(spark)).collect()}
    assert got == {(i, i) for i in (BIG + 1, BIG + 3, BIG + 5, -BIG - 7, None)}
    for run in (near_dedup.deduplicate, mixing.apply_copies):
        assert {r.doc_id for r in run(big_ids(spark)).collect()} <= {BIG + 1, BIG + 3, BIG + 5, -BIG - 7, None}


def test_near_deduplicate_tells_rows_apart_by_text(spark):
    words = [f"word{k}" for k in range(80)]
    near = " ".join([*words[:79], "other"])
    alone = "a text that nothing else in the table is like at all"
    rows = [(3, " ".join(words)), (5, near), (5, alone), (7, "seven equal words in two whole rows"), (7, "seven equal words in two whole rows"), (None, near), (9, ""), (9, "")]
    got = collections.Counter((r.doc_id, r.text) for r in near_dedup.deduplicate(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == collections.Counter([(3, " ".join(words)), (5, alone), (7, rows[3][1]), (None, near), (9, ""), (9, "")])


NAMES = ["__own", "__nth", "__id", "__sha", "__gone", "__hash", "__copies", "__row", "__each", "nth", "text_hash", "source_key", "kept", "component_id", "print", "signature", "n_shingles", "rate", "taken", "target", "part", "row_id", "raw"]


@pytest.mark.parametrize("run", [exact_dedup.deduplicate, near_dedup.deduplicate, mixing.apply_copies], ids=["exact", "near", "mixing"])
def test_no_name_clashes(spark, run):
    rows = [(i, f"text number {i % 4} of the table", "s", *range(i, i + len(NAMES))) for i in range(8)]
    table = spark.createDataFrame(rows, ["doc_id", "text", "source", *NAMES])
    out = run(table)
    assert out.columns == table.columns and {tuple(r) for r in out.collect()} <= set(rows) and out.count() >= 4


def test_toxicity_rejects_beside_clashing_names(spark):
    table = spark.createDataFrame([(i, f"w{i}", *range(len(NAMES))) for i in range(5)], ["doc_id", "text", *NAMES])
    assert toxicity.reject(table, toxicity.Network(base=0.0)).columns == table.columns


def test_slices_bound_frames_and_keep_integers():
    table = pa.table({"doc_id": pa.array([BIG + 1, None, 3, 4]), "text": pa.array(["a" * 50, None, "b" * 500, "é"])})
    got = list(frames.slices(iter(table.to_batches(max_chunksize=1)), 200))
    assert [len(f) for f in got] == [2, 1, 1]
    whole = pd.concat(got)
    assert whole["doc_id"].tolist() == [BIG + 1, None, 3, 4] and whole["text"].tolist() == [b"a" * 50, None, b"b" * 500, "é".encode()]
    assert list(frames.spans(np.array([5, 1, 1, 9, 1]), 3)) == [(0, 1), (1, 3), (3, 4), (4, 5)]


def test_chat_names_cannot_forge_and_parts_are_bounded(spark):
    rows = [(1, 0, "bob\nassistant", "hi"), (1, 1, "eve\r", "ho")] + [(2, None, "user", f"t{k:03d}") for k in range(500)] + [(2, 7, "ann", f"u{k:03d}") for k in range(130)] + [(2, 8, "user", "last")]
    table = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = chat.rotate(table).collect()
    assert all(r.rendered.count("<|im_start|>assistant\n") == r.n_own_turns for r in got)
    assert max(r.n_turns for r in got) <= chat.SPAN
    long = sorted((r for r in got if r.conv_id == 2 and r.speaker == "user"), key=lambda r: (r.segment, r.part))
    text = "".join(r.rendered for r in long)
    assert [text.index(f"t{k:03d}") for k in range(500)] == sorted(text.index(f"t{k:03d}") for k in range(500)) and text.endswith("last<|im_end|>\n")
    assert [r.part for r in long if r.segment == -1] == list(range(8))
    import duckdb

    con = duckdb.connect()
    con.register("conversations", pd.DataFrame(rows, columns=["conv_id", "turn", "role", "text"]).astype({"turn": "Int64"}))
    want = {(r[0], r[1], r[2], r[3]): r[4] for r in con.sql(f"select conv_id, speaker, segment, part, rendered from ({chat.ORACLE_SQL})").fetchall()}
    assert {(r.conv_id, r.speaker, r.segment, r.part): r.rendered for r in got} == want


def test_every_language_is_learned(spark):
    # More languages than letters: each writes with its own three words.
    rng = np.random.default_rng(2)
    rows = []
    for k in range(230):
        own = ["".join(rng.choice(list("abcdefghijklmnopqrstuvwxyz"), 7)) for _ in range(3)]
        rows += [(k * 20 + i, " ".join(rng.choice(own, 30)), f"l{k}") for i in range(6)]
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language_id.fit(table, rows=400, least=4)
    assert len(model.languages) == 230
    got = language_id.identify(table, model).join(table.select("doc_id", "lang"), "doc_id").toPandas()
    assert (got.lang_pred == got.lang).mean() > 0.95


def test_language_votes_equal_brute_force():
    rng = np.random.default_rng(4)
    raw = [f"{rng.integers(1e9)} {' '.join(rng.choice(['der', 'the', 'le', 'und', 'and', 'et', 'los', 'que'], 12))}".encode() for _ in range(60)]
    spoken = [["de", "en", "fr", "es", "da", "xx"][k % 6] for k in range(60)]
    model = language_id.train(np.stack([language_id.gram_frequencies(r) for r in raw]), spoken)
    sure = lambda m: 1 / (1 + np.exp(-model.sharpness * np.clip(m, -30, 30)))
    chosen, score = model.decide(raw)
    for text, lang, value in zip(raw, chosen, score, strict=True):
        f = language_id.gram_frequencies(text)
        p = sure(f @ model.of_family.weights + model.of_family.biases)
        family = int(np.argmax(p))
        own, pairs, machines = model.inner[family]
        want, best = p.max() / p.sum(), 0
        if pairs:
            q = sure(f @ machines.weights + machines.biases)
            votes = [sum(q[c] if a == i else 1 - q[c] for c, (a, b) in enumerate(pairs) if i in (a, b)) for i in range(len(own))]
            best = int(np.argmax(votes))
            want *= max(votes) / (len(own) - 1)
        assert model.languages[lang] == model.languages[own[best]] and value == pytest.approx(want, abs=1e-5)


def test_pooled_features_and_score_equal_brute_force():
    rng = np.random.default_rng(5)
    vectors = rng.normal(size=(quality_model.BINS, quality_model.WIDTH)).astype(np.float32)
    texts = ["One two two", "", None, "x", "A1!! b-c é one"]
    got = quality_model.pool(texts, vectors, WordTable(quality_model._describe))
    for text, row in zip(texts, got, strict=True):
        words = (text or "").encode().split()
        seen = quality_model._describe(words)
        v = vectors[seen[:, 0]].astype(np.float64)
        n = max(1, len(words))
        want = [v.sum(0) / n, (v * v).sum(0) / n, (v[:-1] * v[1:]).sum(0) / n, quality_model.SHAPE_VECTORS[seen[:, 1]].sum(0) / n, [np.log1p(len(words)) / 10, not words]]
        assert np.allclose(row, np.concatenate(want), atol=1e-5)
    x = np.concatenate([rng.normal(size=(200, 5)) + 1, rng.normal(size=(200, 5)) - 1])
    net = quality_model.train(x, np.repeat([1.0, 0.0], 200))
    p = net.layers
    hidden = np.maximum(0, ((x - p["mean"]) / p["spread"]) @ p["w1"] + p["b1"])
    want = 1 / (1 + np.exp(-(hidden @ p["w2"] + p["b2"]) / net.temperature))
    assert np.allclose(net.probability(x), want) and ((want > 0.5) == np.repeat([True, False], 200)).mean() > 0.95


def test_mixing_rates_solve_the_dual(spark):
    rng = np.random.default_rng(6)
    rows = [(i, "w " * int(rng.integers(1, 200)), f"s{rng.integers(0, 3)}") for i in range(600)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string")).toPandas()
    for (total, target), part in got.groupby(["source_size", "target"]):
        size = part["size"].to_numpy(float)
        low, high = -1.0, 1.0
        for _ in range(200):  # the one multiplier at which the capped exponential rates meet the target
            mid = (low + high) / 2
            low, high = (mid, high) if (size * np.minimum(2, np.exp(mid * size))).sum() < target else (low, mid)
        if target < 2 * total * (1 - 1e-9):
            assert np.allclose(part["rate"], np.minimum(2, np.exp(low * size)), rtol=1e-4)
        else:
            assert (part["rate"] == 2).all()


def test_average_adds_up_in_a_tree(spark, monkeypatch):
    monkeypatch.setattr(language_model, "FAN", 2)
    rows = [(f"d{k}", float(k + 1)) for k in range(9)]

    def ones(batches):
        n = sum(len(b) for b in batches)
        if n:
            yield pd.DataFrame({"name": ["a"], "weight": [float(n)], "v": [[2.0 * n, 4.0 * n]]})

    monkeypatch.setattr(language_model, "_local_trainer", lambda p, every: ones)
    table = spark.createDataFrame(rows, "ids string, w double").repartition(7)
    got = language_model.average(table, {"a": np.zeros((1, 2), np.float32)})
    assert np.allclose(got["a"], [[2.0, 4.0]])


def test_toxicity_character_vectors_have_right_gradients():
    rng = np.random.default_rng(7)
    words = [b"alpha", b"beta", b"alphabet", b"x"]
    grams, ends = toxicity.gram_index(words)
    common = np.ones(toxicity.GRAM_BINS, bool)
    char = toxicity.CharGrams(grams, ends, common)
    table = rng.normal(size=(toxicity.CHAR_BINS, toxicity.CHAR_WIDTH)).astype(np.float32)
    every = np.arange(len(words))
    got = char.vectors(table, every)
    for i in every:
        own = grams[ends[i] : ends[i + 1], : toxicity.CHAR_ORDERS].ravel()
        assert np.allclose(got[i], table[own[own >= 0] % toxicity.CHAR_BINS].mean(0), atol=1e-5)
    pull = rng.normal(size=got.shape)
    spread = char.spread(pull, every)
    bump = rng.normal(size=table.shape).astype(np.float32) * 1e-2
    assert (spread * bump).sum() == pytest.approx(((char.vectors(table + bump, every) - got) * pull).sum(), rel=1e-2, abs=1e-4)


def test_long_lists_meet_in_blocks_of_bounded_shingles(spark, monkeypatch):
    from test_dedup import compare, near_copies

    monkeypatch.setattr(near_dedup, "CHUNK", 4)
    monkeypatch.setattr(near_dedup, "BLOCK", 5)
    monkeypatch.setattr(near_dedup, "BLOCK_SHINGLES", 300)
    monkeypatch.setattr(near_dedup, "HUB_ROUNDS", 0)
    rows = near_copies(8, 2, 16)
    # Prefixes of one text: similar to the next ones only, with sets of many sizes.
    words = [f"w{k}" for k in range(200)]
    rows += [(5000 + k, " ".join(words[: 60 + 7 * k])) for k in range(20)]
    compare(near_dedup.near_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect(), rows)


def test_pieces_come_in_bounded_frames(monkeypatch):
    monkeypatch.setattr(packing, "FRAME_IDS", 100)
    run = packing._cutter(tokenizer_path(), 64, True)
    got = list(run(iter([pd.DataFrame({"doc_id": range(40), "text": [b"some words of a text"] * 40})])))
    assert len(got) > 1 and sum(len(f[f["start"] == 0]) for f in got) == 40 and all(sum(map(len, f["ids"])) < 120 for f in got)


def test_repeated_ids_enter_samples_once(spark):
    table = docs(spark).select("doc_id", "text", "lang").where("doc_id = 3 or doc_id is null")
    known = spark.createDataFrame([(3, 1, 1)], "doc_id long, quality int, toxic int")
    toxicity.score(table, toxicity.fit(table, known)).collect()
    many = table.where("doc_id = 3").withColumn("n", F.explode(F.sequence(F.lit(1), F.lit(50))))
    assert len(language_id.fit(many).languages) >= 1
