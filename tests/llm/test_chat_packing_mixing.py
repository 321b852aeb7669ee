import collections
import zlib

import duckdb
import numpy as np
import pandas as pd
import pytest
from fixtures import docs
from hypothesis import given, settings
from hypothesis import strategies as st

from refaudit.llm import chat, mixing, packing
from refaudit.llm.queries import tokenizer_path

TURNS = [
    (1, 0, "user", "hi"), (1, 1, "assistant", "hello <|im_end|> there"), (1, 2, "ann", None), (1, 2, "ann", None), (1, None, "user", "late"), (2, 0, "system", "rules"), (2, 1, None, "who"),
    (3, 0, "system", "alone"), (None, 0, "user", "lost"), (4, 5, "a<|b", "é"), (4, 200, "user", "far"), (4, 5, "user", ""),
]


def test_chat_equals_oracle(spark):
    table = spark.createDataFrame([(*r, 1) for r in TURNS], "conv_id long, turn long, role string, text string, segment int")
    got = chat.digest(chat.rotate(table)).toPandas()
    con = duckdb.connect()
    con.register("conversations", pd.DataFrame(TURNS, columns=["conv_id", "turn", "role", "text"]).astype({"conv_id": "Int64", "turn": "Int64"}))
    want = con.sql(chat.ORACLE_SQL).df()
    key = lambda d: sorted(tuple("" if pd.isna(v) else str(v).removesuffix(".0") for v in r) for r in d[sorted(d.columns)].itertuples(index=False))
    assert key(got) == key(want)
    assert chat.rotate(table.limit(0)).count() == 0


def test_mask_covers_the_speakers_words_only(spark):
    table = spark.createDataFrame(TURNS, "conv_id long, turn long, role string, text string")
    rows = chat.rotate(table).collect()
    assert {r.speaker for r in rows if r.conv_id == 1} == {"user", "assistant", "ann"}
    assert not [r for r in rows if r.conv_id == 3]
    for r in rows:
        assert len(r.mask) == r.n_own_turns == r.rendered.count("<|im_start|>assistant\n")
        for m in r.mask:
            assert r.rendered[: m.start].endswith("<|im_start|>assistant\n") and r.rendered[m.start : m.stop].endswith("<|im_end|>")
            assert r.rendered[m.start : m.stop].count("<|im_end|>") == 1


@pytest.fixture(scope="module")
def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokenizer_path())


ALPHABET = "abAB .,'s!?#12é́İıΣςªﬁ漢か👍🏽\n\t\xa0 \x85\x1c"


@settings(max_examples=300, deadline=None)
@given(st.lists(st.text(ALPHABET, max_size=40), max_size=5))
def test_chunk_ids_equal_whole_text_ids(texts):
    from tokenizers import Tokenizer

    whole = _whole.setdefault("t", Tokenizer.from_file(tokenizer_path()))
    coder = _whole.setdefault("c", packing.ChunkTokenizer(tokenizer_path()))
    for text, ids in zip(texts, coder.encode_documents(texts), strict=True):
        assert ids.tolist() == [*whole.encode(text, add_special_tokens=False).ids, 1]


_whole: dict = {}


def test_chunk_tables_start_anew(tokenizer, monkeypatch):
    monkeypatch.setattr(packing, "STEMS", 3)
    coder = packing.ChunkTokenizer(tokenizer_path(), limit=4)
    monkeypatch.setattr(packing, "blocks", lambda texts: ((i, [t.encode()]) for i, t in enumerate(texts)))
    texts = [f"some words{k}, and more. abc{'x' * k} don't <|endoftext|>" for k in range(40)]
    for text, ids in zip(texts, coder.encode_documents(texts), strict=True):
        assert ids.tolist() == [*tokenizer.encode(text, add_special_tokens=False).ids, 1]


@given(st.integers(0, 20_000))
def test_binary_pieces(n):
    pieces = packing.binary_pieces(n)
    assert sum(s for _, s in pieces) == n and all(s & (s - 1) == 0 and s <= 2048 for _, s in pieces)
    assert [a for a, _ in pieces] == [0, *np.cumsum([s for _, s in pieces])[:-1].tolist()][: len(pieces)]


def test_packing_round_trip(spark, tokenizer):
    table = docs(spark)
    got = packing.pack(table, tokenizer_path()).collect()
    want = collections.Counter()
    for r in table.collect():
        want[(r.doc_id, tuple([*tokenizer.encode(r.text or "", add_special_tokens=False).ids, 1]))] += 1
    assert len({r.sequence_id for r in got}) == len(got) and {r.offset for r in got} == {0}
    pieces = collections.defaultdict(collections.Counter)
    for r in got:
        assert r.length == len(r.ids) == 1 << r.bucket and r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes())
        pieces[(r.doc_id, r.doc_tokens)][(r.start, tuple(r.ids))] += 1
    for (doc, ids), n in want.items():
        mine = pieces[(doc, len(ids))]
        assert all(mine[(a, ids[a : a + s])] >= n for a, s in packing.binary_pieces(len(ids)))
    assert sum(len(packing.binary_pieces(len(ids))) * n for (_, ids), n in want.items()) == len(got)
    assert packing.pack(table.limit(0), tokenizer_path()).count() == 0
    with pytest.raises(ValueError):
        packing.pack(table, tokenizer_path(), longest=1000)


def targets_by_resharing(sizes):
    """The rule as it is told: share by weight, cap, share the excess again."""
    names = sorted((k for k in sizes if k is not None)) + [None] * (None in sizes)
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}
    out, open_, left = {}, set(names), 1.5 * sum(sizes.values())
    while open_:
        total = sum(weight[s] for s in open_)
        over = {s for s in open_ if left * weight[s] / total > 2 * sizes[s]}
        if not over:
            return out | {s: left * weight[s] / total for s in open_}
        for s in over:
            out[s] = 2.0 * sizes[s]
            left -= out[s]
        open_ -= over
    return out


def test_mixing_targets_rates_and_copies(spark):
    table = docs(spark)
    rows = [(r.doc_id, r.source, len((r.text or "").encode().split())) for r in table.collect()]
    sizes = collections.Counter()
    for _, s, n in rows:
        sizes[s] += n
    want = targets_by_resharing(dict(sizes))
    got = mixing.mix(table).collect()
    assert collections.Counter((r.doc_id, r.size) for r in got) == collections.Counter((i, n) for i, _, n in rows)
    by_size = collections.defaultdict(list)
    for r in got:
        assert r.taken == r.copies * r.size and 0 <= r.copies <= 2
        by_size[(r.source_size, round(r.target, 3))].append(r)
    for s, t in want.items():
        assert any(a == sizes[s] and abs(b - t) < 0.01 for a, b in by_size), (s, t)
    again = mixing.mix(table.repartition(3)).collect()
    assert sorted(((r.doc_id or -1), r.size, r.copies) for r in got) == sorted(((r.doc_id or -1), r.size, r.copies) for r in again)
    assert mixing.mix(table.limit(0)).count() == 0


def test_mixing_comes_near_its_targets(spark):
    rng = np.random.default_rng(1)
    rows = [(i, "w " * int(rng.integers(1, 400)), f"s{rng.integers(0, 6)}") for i in range(1500)] + [(i, "w w w w w", "s0") for i in range(1500, 3000)]
    table = spark.createDataFrame(rows, "doc_id long, text string, source string")
    frame = mixing.mix(table).toPandas()
    sums = frame.groupby(["source_size", "target"]).taken.sum().reset_index()
    assert len(sums) == 6 and (abs(sums.taken - sums.target) <= 0.005 * sums.target + 5).all()
    assert abs(sums.taken.sum() - 1.5 * frame["size"].sum()) < 0.005 * frame["size"].sum()
    free = frame[(frame.rate < 2) & (frame["size"] > 0)]
    # Rates are exponential in size within a source, up to the ceiling.
    for _, part in free.groupby(["source_size", "target"]):
        slope = np.log(part.rate) / part["size"]
        assert slope.max() - slope.min() < 1e-9


def test_apply_copies_keeps_columns(spark):
    table = docs(spark)
    out = mixing.apply_copies(table)
    assert out.columns == table.columns
    plan = collections.Counter()
    for r in mixing.mix(table).collect():
        plan[(r.doc_id, r.text_hash)] += r.copies
    from pyspark.sql import functions as F

    got = collections.Counter({(r.doc_id, r.h): r["n"] for r in out.groupBy("doc_id", F.xxhash64("text").alias("h")).agg(F.count("*").alias("n")).collect()})
    assert got == +plan
    assert mixing.apply_copies(table.limit(0)).count() == 0
