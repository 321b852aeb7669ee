import collections
import hashlib
import random

import pytest
from fixtures import docs
from pyspark.sql import functions as F

from refaudit.llm import exact_dedup, near_dedup


@pytest.mark.parametrize("block", [3, 16, 8192])
def test_exact_groups_equal_brute_force(spark, block):
    table = docs(spark)
    got = exact_dedup.exact_groups(table, block_bytes=block).collect()
    rows = [(r.doc_id, r.text or "") for r in table.collect()]
    assert len(got) == len(rows)
    groups = collections.defaultdict(list)
    for i, t in rows:
        groups[hashlib.sha256(t.encode()).hexdigest()].append(i)
    assert collections.Counter((r.doc_id, r.text_sha256) for r in got) == collections.Counter((i, hashlib.sha256(t.encode()).hexdigest()) for i, t in rows)
    for r in got:
        ids = [i for i in groups[r.text_sha256] if i is not None]
        assert r.group_size == len(groups[r.text_sha256]) and r.keep_id == (max(ids) if ids else None)
    kept = collections.Counter(r.text_sha256 for r in got if r.kept)
    assert set(kept) == set(groups) and set(kept.values()) == {1}


def test_exact_is_right_when_every_block_shares_one_hash(spark, monkeypatch):
    monkeypatch.setattr(exact_dedup.F, "xxhash64", lambda *c: F.lit(7).cast("long"))
    table = spark.createDataFrame([(1, "abcdef"), (2, "abcdeg"), (3, "abcdef"), (4, "ab"), (5, None), (6, "")], "doc_id long, text string")
    got = {r.doc_id: r.keep_id for r in exact_dedup.exact_groups(table, block_bytes=2).collect()}
    assert got == {1: 3, 2: 2, 3: 3, 4: 4, 5: 6, 6: 6}


def test_exact_deduplicate_keeps_columns(spark):
    table = docs(spark)
    out = exact_dedup.deduplicate(table)
    assert out.columns == table.columns
    texts = [r.text or "" for r in out.collect()]
    assert len(texts) == len(set(texts)) == len({r.text or "" for r in table.collect()})
    assert exact_dedup.exact_groups(table.limit(0)).count() == 0 and exact_dedup.deduplicate(table.limit(0)).count() == 0


def sets_of(rows):
    out = []
    for i, t in rows:
        w = (t or "").encode().lower().split()
        out.append((i, frozenset(zip(*[w[k:] for k in range(5)], strict=False)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])))
    return out


def brute(rows):
    known = [(i, s) for i, s in sets_of(rows) if i is not None and s]
    parent = list(range(len(known)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(known)):
        for b in range(a):
            x, y = known[a][1], known[b][1]
            if 100 * len(x & y) >= 85 * len(x | y):
                parent[find(a)] = find(b)
    least = {}
    for k, (i, _) in enumerate(known):
        least[find(k)] = min(i, least.get(find(k), i))
    return collections.Counter((i, len(s), least[find(k)]) for k, (i, s) in enumerate(known)) + collections.Counter((i, len(s), i) for i, s in sets_of(rows) if i is None or not s)


def near_copies(seed, groups, size, start=1000):
    """Groups whose members have more and more words replaced, so chains, stragglers and strangers occur."""
    rnd = random.Random(seed)
    out = []
    for _ in range(groups):
        base = ["".join(rnd.choice("ijklmnop") for _ in range(5)) for _ in range(rnd.randint(60, 160))]
        for _ in range(size):
            words = list(base)
            for _ in range(rnd.choice([0, 1, 1, 2, 3, 4, 6])):
                words[rnd.randrange(len(words))] = "".join(rnd.choice("qrstuv") for _ in range(6))
            out.append((start + len(out), " ".join(words)))
    return out


def compare(got, rows):
    want = brute(rows)
    mine = collections.Counter((r.doc_id, r.n_shingles, r.component_id) for r in got)
    assert mine == want
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)


def test_near_groups_equal_brute_force(spark):
    table = docs(spark, near_copies(2, 4, 12))
    compare(near_dedup.near_groups(table).collect(), [(r.doc_id, r.text) for r in table.collect()])


def test_near_groups_with_long_lists(spark, monkeypatch):
    monkeypatch.setattr(near_dedup, "CHUNK", 4)
    monkeypatch.setattr(near_dedup, "BLOCK", 8)
    rows = near_copies(3, 2, 40)
    table = spark.createDataFrame(rows, "doc_id long, text string")
    compare(near_dedup.near_groups(table).collect(), rows)


def test_near_chain_is_one_component(spark):
    words = [f"w{k}" for k in range(120)]
    rows = [(k, " ".join(words[k : k + 100])) for k in range(0, 20, 2)]
    compare(near_dedup.near_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect(), rows)
    assert {r.component_id for r in near_dedup.near_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()} == {0}


def test_near_deduplicate_keeps_columns_and_takes_an_empty_table(spark):
    table = docs(spark, near_copies(4, 2, 5))
    out = near_dedup.deduplicate(table)
    assert out.columns == table.columns and 0 < out.count() < table.count()
    assert near_dedup.near_groups(table.limit(0)).count() == 0 and near_dedup.deduplicate(table.limit(0)).count() == 0


def test_components_of_random_graphs(spark):
    rnd = random.Random(5)
    edges = [(rnd.randrange(60), rnd.randrange(60)) for _ in range(45)]
    edges = [(a, b) for a, b in edges if a != b]
    got = {r.node: r.root for r in near_dedup.components(spark.createDataFrame(edges, "a long, b long"), near_dedup.Scratch(spark, "t")).collect()}
    label = {n: n for e in edges for n in e}
    for _ in label:
        for a, b in edges:
            label[a] = label[b] = min(label[a], label[b])
    assert got == label
