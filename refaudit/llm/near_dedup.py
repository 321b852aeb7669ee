"""Near-duplicates by an inverted join of MinHash signature coordinates.

Every document has a set of hashed five-word shingles and a signature of 64 coordinates. A document
is posted under each (coordinate, value) pair. Two documents are candidates if they collide in at
least `min_match` coordinates; with the default, a pair at the similarity threshold is missed with a
probability of about 1e-4 and a more similar one with less. Every candidate is then decided on the
full shingle sets.

Merging the postings:

* equal sets are one node, the rest are never posted twice;
* pairs posted by one node only are skipped, and so is each node with fewer than `min_match` shared
  pairs, since nothing can reach the threshold with it;
* prefix: of its t shared pairs a node keeps the t - min_match + 1 rarest in one global order; two
  nodes that collide in `min_match` coordinates still meet in at least one list;
* skip: a list whose nodes are already in one component is closed, and a pair whose nodes are in
  one component is not compared.

Only connectivity is asked for, so lists of near copies need no pairs of all their nodes: each round
deals every node's most shared list at random into chunks, compares the nodes of a chunk with one
hub, and merges what is linked; dense groups shrink by the chunk size in each round. Whatever lists
are then still open are compared in full, all nodes outside a list's largest component against the
others, so no link between different components is lost; long lists in blocks.

Work at scale: signatures are made in one pass over the texts; 64 narrow rows per distinct set are
shuffled to find shared pairs, partial counts first; shingle sets are made again only for nodes
that are still candidates. Joins on hot values are left to the adaptive skew join, and hubs serve a
bounded chunk. Components stay distributed.

Edge cases: a text without words (null, empty, white space) has an empty set and is linked with
nothing. Fewer than five words count as one shingle. Rows with a null doc_id are linked with
nothing: component_id is null and kept is true. Rows that repeat a doc_id are linked each by its own
text. `deduplicate` keeps exactly one row of each component, of its smallest doc_id (of several texts
under that id the one with the smallest hash, of rows that repeat that text too any one), and all
rows that are linked with nothing. An empty table gives an empty result; `deduplicate` carries all
other columns.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from refaudit.llm.frames import map_frames
from refaudit.llm.names import own
from refaudit.llm.scratch import Scratch
from refaudit.llm.words import WordTable, blocks

SHINGLE_WORDS = 5
COORDINATES = 64
MIN_MATCH = 42
#: Links need 100 * intersection >= PERCENT * union.
PERCENT = 85
CHUNK = 64
HUB_ROUNDS = 3
#: Nodes of a long list, and shingles of theirs, that meet in one task on each side, on average (a larger set is met whole).
BLOCK, BLOCK_SHINGLES = 256, 1 << 19
#: Node ids up to this many (8 bytes each) may be broadcast to pick their texts; more are joined by shuffle.
BROADCAST_NODES = 1_000_000


def _describe(words: list[bytes]) -> np.ndarray:
    return np.fromiter((xxhash.xxh64_intdigest(w) for w in words), np.uint64, len(words))


def _stir(x: np.ndarray) -> np.ndarray:
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def shingle_hashes(hashes: np.ndarray, ends: np.ndarray, k: int = SHINGLE_WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of all shingles, offsets of the texts in them); texts of 1 to k - 1 words have one shingle."""
    n = np.diff(ends)
    sizes = np.where(n >= k, n - k + 1, np.minimum(n, 1))
    out_ends = np.concatenate([[0], np.cumsum(sizes)])
    starts = np.repeat(ends[:-1], sizes) + (np.arange(out_ends[-1]) - np.repeat(out_ends[:-1], sizes))
    last = np.repeat(ends[1:], sizes)
    mixed = np.zeros(len(starts), np.uint64)
    padded = np.concatenate([hashes, np.zeros(k, np.uint64)])
    for j in range(k):
        word = padded[starts + j]
        word[starts + j >= last] = j + 1
        mixed = _stir(mixed * np.uint64(0x9E3779B97F4A7C15) + word)
    return mixed, out_ends


def _multipliers(coordinates: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20)
    return rng.integers(1, 1 << 63, coordinates, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, coordinates, dtype=np.uint64)


def signatures(shingles: np.ndarray, ends: np.ndarray, coordinates: int = COORDINATES) -> np.ndarray:
    """Signature of each text as rows of 32-bit integers; texts without shingles have zeros."""
    out = np.zeros((len(ends) - 1, coordinates), np.int32)
    held = np.flatnonzero(np.diff(ends))
    if not len(held):
        return out
    times, plus = _multipliers(coordinates)
    high = shingles >> np.uint64(32) ^ shingles
    value = np.empty_like(high)
    for c in range(coordinates):
        np.multiply(high, times[c], out=value)
        value += plus[c]
        least = np.minimum.reduceat(value, ends[held])
        out[held, c] = (_stir(least) >> np.uint64(32)).astype(np.uint32).view(np.int32)
    return out


def _each_set(texts: list, table: WordTable) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    for _, raw in blocks(texts):
        ids, ends = table.encode(raw)
        words = table.features(ids) if len(ids) else np.empty(0, np.uint64)
        yield shingle_hashes(words.astype(np.uint64), ends)


def _sign(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    table = WordTable(_describe)
    for batch in batches:
        counts, prints, rows = [], [], []
        for shingles, ends in _each_set(list(batch["text"]), table):
            rows.append(signatures(shingles, ends))
            for a, b in zip(ends[:-1], ends[1:], strict=True):
                own = np.unique(shingles[a:b])
                counts.append(len(own))
                prints.append(xxhash.xxh3_128_digest(own.tobytes()))
        if len(batch):
            yield pd.DataFrame({"doc_id": batch["doc_id"].to_numpy(), "text_hash": batch["text_hash"].to_numpy(), "n_shingles": counts, "print": prints, "signature": list(np.concatenate(rows))})


def _sets(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    table = WordTable(_describe)
    for batch in batches:
        held = []
        for shingles, ends in _each_set(list(batch["text"]), table):
            held += [np.unique(shingles[a:b]) for a, b in zip(ends[:-1], ends[1:], strict=True)]
        if held:
            yield pd.DataFrame({"print": [xxhash.xxh3_128_digest(x.tobytes()) for x in held], "shingles": [x.view(np.int64) for x in held]})


def components(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """node, root: the smallest node reachable over `edges` (a, b), for the nodes in them.

    Each step gives every node the least label next to it and then the label of that label, so the
    number of steps grows with the logarithm of the longest chain.
    """
    both = scratch.keep(edges.select("a", "b").unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    label = scratch.keep(both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("root")).select(F.col("a").alias("node"), "root"))
    while True:
        near = both.join(label.select(F.col("node").alias("b"), "root"), "b").groupBy(F.col("a").alias("node")).agg(F.min("root").alias("near"))
        least = label.join(near, "node").select("node", F.col("root").alias("was"), F.least("root", "near").alias("root"))
        up = label.select(F.col("node").alias("root"), F.col("root").alias("upper"))
        stepped = scratch.keep(least.join(up, "root", "left").select("node", "was", F.least("root", F.coalesce("upper", "root")).alias("root")))
        changed = not stepped.where("root <> was").isEmpty()
        scratch.drop(label)
        label = scratch.stand_in(stepped.select("node", "root"), stepped)
        if not changed:
            return label


def _verified(pairs: DataFrame, sets: DataFrame, percent: int, min_match: int) -> DataFrame:
    """The pairs (a, b) that collide in enough coordinates and are similar enough on their full sets."""
    left = sets.select(F.col("node").alias("a"), F.col("signature").alias("sig_a"), F.col("shingles").alias("set_a"))
    right = sets.select(F.col("node").alias("b"), F.col("signature").alias("sig_b"), F.col("shingles").alias("set_b"))
    both = pairs.join(left, "a").join(right, "b")
    match = F.size(F.filter(F.zip_with("sig_a", "sig_b", lambda x, y: x == y), lambda same: same))
    fits = (match >= min_match) & (100 * F.least(F.size("set_a"), F.size("set_b")) >= percent * F.greatest(F.size("set_a"), F.size("set_b")))
    shared = F.size(F.array_intersect("set_a", "set_b"))
    return both.where(fits).where(100 * shared >= percent * (F.size("set_a") + F.size("set_b") - shared)).select("a", "b")


def _relabel(current: DataFrame, links: DataFrame, scratch: Scratch) -> DataFrame:
    """`current` (node, root) after merging the components that `links` (roots a, b) connect."""
    if links.isEmpty():
        return current
    merged = components(links, scratch)
    moved = current.join(merged.select(F.col("node").alias("root"), F.col("root").alias("upper")), "root", "left")
    out = scratch.keep(moved.select("node", F.coalesce("upper", "root").alias("root")))
    scratch.drop(current)
    return out


def _root_links(links: DataFrame, current: DataFrame, scratch: Scratch) -> DataFrame:
    a, b = (current.select(F.col("node").alias(x), F.col("root").alias(f"root_{x}")) for x in "ab")
    return scratch.keep(links.join(a, "a").join(b, "b").select(F.col("root_a").alias("a"), F.col("root_b").alias("b")).where("a <> b").distinct())


def link_nodes(posts: DataFrame, sets: DataFrame, scratch: Scratch, percent: int, min_match: int) -> DataFrame:
    """node, root of every node in `posts` (key, n, node): the components of all verified links."""
    current = scratch.keep(posts.groupBy("node").agg(F.min("node").alias("root")))
    main = scratch.keep(posts.groupBy("node").agg(F.max(F.struct("n", "key")).alias("top")).select("node", F.col("top.key").alias("key"), F.col("top.n").alias("n")))
    for turn in range(HUB_ROUNDS):
        toss = F.xxhash64("node", F.lit(turn))
        dealt = main.join(current, "node").withColumn("chunk", F.pmod(toss, F.ceil(F.col("n") / CHUNK).cast("long"))).withColumn("toss", toss)
        hubs = dealt.groupBy("key", "chunk").agg(F.min(F.struct("toss", "node", "root")).alias("hub"), F.min("root").alias("low"), F.max("root").alias("high")).where("low < high")
        pairs = dealt.join(hubs, ["key", "chunk"]).where("root <> hub.root").select(F.least("node", "hub.node").alias("a"), F.greatest("node", "hub.node").alias("b"))
        links = scratch.keep(_verified(pairs, sets, percent, min_match))
        roots = _root_links(links, current, scratch)
        if roots.isEmpty():
            break
        current = _relabel(current, roots, scratch)
    held = posts.join(current, "node")
    sizes = held.groupBy("key", "root").agg(F.count("*").alias("k"))
    open_lists = sizes.groupBy("key").agg(F.max(F.struct("k", "root")).alias("top"), F.count("*").alias("parts"), F.sum("k").alias("posted"))
    open_lists = open_lists.where("parts > 1").select("key", "posted", F.col("top.root").alias("main"))
    still = scratch.keep(held.join(open_lists, "key").select("key", "node", "root", "main", "posted"))
    short, long = still.where(F.col("posted") <= CHUNK), still.where(F.col("posted") > CHUNK)
    asks = short.where("root <> main").select("key", F.col("node").alias("ask"), F.col("root").alias("ask_root"))
    met = asks.join(short, "key").where("root <> ask_root and (root = main or ask < node)")
    pairs = met.select(F.least("ask", "node").alias("a"), F.greatest("ask", "node").alias("b")).distinct()
    links = scratch.keep(_verified(pairs, sets, percent, min_match))
    if not long.isEmpty():
        links = scratch.keep(links.unionByName(_long_lists(long, sets, percent)))
    return _relabel(current, _root_links(links, current, scratch), scratch)


def _long_lists(long: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Verified links (a, b) that join the components of each long list.

    A list's nodes are dealt by a hash into blocks of bounded size, by their number and by their
    shingles. The nodes outside the list's main component meet all its nodes block by block; a block's
    task holds the sets of two blocks and gives back no more links than it has nodes.
    """
    rows = long.join(sets.select("node", "shingles"), "node")
    shape = rows.groupBy("key").agg(F.greatest(F.ceil(F.count("*") / BLOCK), F.ceil(F.sum(F.size("shingles")) / BLOCK_SHINGLES)).cast("long").alias("parts"))
    rows = rows.join(shape, "key").withColumn("part", F.pmod(F.xxhash64("node", F.lit("block")), F.col("parts")))
    asks = rows.where("root <> main")
    each = asks.select("key", F.col("part").alias("ask_part"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"), F.lit(True).alias("asks"), "node", "root", "main", "shingles")
    turns = asks.select("key", F.col("part").alias("ask_part")).distinct()
    met = rows.join(turns, "key").select("key", "ask_part", "part", F.lit(False).alias("asks"), "node", "root", "main", "shingles")
    return each.unionByName(met).groupBy("key", "ask_part", "part").applyInPandas(_block(percent), "a long, b long")


def _block(percent: int):
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        asks, members = rows[rows["asks"]], rows[~rows["asks"]]
        out: list[tuple[int, int]] = []
        parent: dict[int, int] = {}

        def find(x: int) -> int:
            while parent.setdefault(x, x) != x:
                x = parent[x]
            return x

        if len(asks) and len(members):
            nodes, roots, main = members["node"].to_numpy(), members["root"].to_numpy(), members["main"].iloc[0]
            sizes = np.fromiter(map(len, members["shingles"]), np.int64, len(members))
            flat = np.concatenate(list(members["shingles"]))
            order = np.argsort(flat, kind="stable")
            flat, holder = flat[order], np.repeat(np.arange(len(members)), sizes)[order]
            for node, root, own in zip(asks["node"], asks["root"], asks["shingles"], strict=True):
                own = np.asarray(own)
                low, high = np.searchsorted(flat, own), np.searchsorted(flat, own, side="right")
                n = high - low
                at = np.repeat(low - (np.cumsum(n) - n), n) + np.arange(n.sum())
                shared = np.bincount(holder[at], minlength=len(members))
                near = (100 * shared >= percent * (len(own) + sizes - shared)) & (roots != root) & ((roots == main) | (node < nodes))
                for k in np.flatnonzero(near):
                    x, y = find(root), find(roots[k])
                    if x != y:
                        parent[x] = y
                        out.append((min(node, nodes[k]), max(node, nodes[k])))
        return pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return run


def near_groups(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", percent: int = PERCENT, min_match: int = MIN_MATCH, scratch: Scratch | None = None) -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id, kept."""
    return _grouped(docs, text_col, id_col, percent, min_match, scratch or Scratch(docs.sparkSession, "near")).drop("text_hash")


def _grouped(docs: DataFrame, text_col: str, id_col: str, percent: int, min_match: int, scratch: Scratch) -> DataFrame:
    held = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"), F.xxhash64(text_col).alias("text_hash"))
    signed = scratch.keep(map_frames(held, _sign, "doc_id long, text_hash long, n_shingles long, print binary, signature array<int>"))
    usable = signed.where("doc_id is not null and n_shingles > 0")
    # Nodes are numbered once, in a written table, so that no later recomputation renumbers them.
    nodes = scratch.keep(usable.groupBy("print").agg(F.min("doc_id").alias("doc_id"), F.first("signature").alias("signature")).withColumn("node", F.monotonically_increasing_id()))

    key = F.col("at").cast("long") * F.lit(1 << 32) + (F.col("value").cast("long") + F.lit(1 << 31))
    keyed = nodes.select("node", F.posexplode("signature").alias("at", "value")).select("node", key.alias("key"))
    shared = keyed.groupBy("key").agg(F.count("*").alias("n")).where("n > 1")
    tokens = keyed.join(shared, "key").groupBy("node").agg(F.sort_array(F.collect_list(F.struct("n", "key"))).alias("tokens")).where(F.size("tokens") >= min_match)
    prefix = tokens.select("node", F.explode(F.slice("tokens", F.lit(1), F.size("tokens") - min_match + 1)).alias("token"))
    posts = scratch.keep(prefix.select(F.col("token.key").alias("key"), F.col("token.n").alias("n"), "node"))

    live = scratch.keep(nodes.join(posts.select("node").distinct(), "node"))
    ids = live.select("doc_id").distinct()
    ids = F.broadcast(ids) if live.count() <= BROADCAST_NODES else ids
    made = map_frames(held.join(ids, "doc_id", "left_semi").select("text"), _sets, "print binary, shingles array<long>")
    # A set is found by its print, so other texts under a repeated doc_id do no harm.
    sets = scratch.keep(live.select("print", "node", "signature").join(made.dropDuplicates(["print"]), "print").select("node", "signature", "shingles"))
    roots = link_nodes(posts, sets, scratch, percent, min_match)

    rooted = nodes.select("print", "doc_id", "node").join(roots, "node", "left").select("print", "doc_id", F.coalesce("root", "node").alias("root"))
    least = rooted.groupBy("root").agg(F.min("doc_id").alias("component_id"))
    named = rooted.join(least, "root").select("print", "component_id")
    alone = signed.where("doc_id is null or n_shingles = 0").select("doc_id", "text_hash", "n_shingles", F.col("doc_id").alias("component_id"))
    linked = usable.select("doc_id", "text_hash", "n_shingles", "print").join(named, "print").select("doc_id", "text_hash", "n_shingles", "component_id")
    return linked.unionByName(alone).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def deduplicate(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", percent: int = PERCENT, min_match: int = MIN_MATCH, scratch: Scratch | None = None) -> DataFrame:
    """The rows of `docs` that stay, with all their columns: one of each component, and all that are linked with nothing."""
    scratch = scratch or Scratch(docs.sparkSession, "near")
    groups = scratch.keep(_grouped(docs, text_col, id_col, percent, min_match, scratch))
    # Rows are told apart by id and text; rows with both in common lie in one component.
    texts = groups.where("doc_id is not null and n_shingles > 0").groupBy("component_id", "doc_id", "text_hash").agg(F.count("*").alias("n"))
    top = texts.where("doc_id = component_id").groupBy(F.col("component_id").alias("top_id")).agg(F.min("text_hash").alias("top_hash"))
    judged = texts.join(top, F.col("component_id") == F.col("top_id"))
    stays = (F.col("doc_id") == F.col("top_id")) & (F.col("text_hash") == F.col("top_hash"))
    gone_id, gone_hash, nth = own("id", "hash", "nth")
    gone = judged.where(~stays).select(F.col("doc_id").alias(gone_id), F.col("text_hash").alias(gone_hash))
    again = judged.where(stays & (F.col("n") > 1)).select(F.col("doc_id").alias(gone_id), F.col("text_hash").alias(gone_hash))
    at = (F.col(id_col).cast("long") == F.col(gone_id)) & (F.xxhash64(text_col) == F.col(gone_hash))
    left = docs.join(gone.unionByName(again), at, "left_anti")
    # Only rows that repeat both id and text of a row that stays are numbered.
    once = docs.join(again, at, "left_semi").withColumn(nth, F.row_number().over(Window.partitionBy(F.col(id_col).cast("long"), F.xxhash64(text_col)).orderBy(F.lit(1))))
    return left.unionByName(once.where(F.col(nth) == 1).drop(nth))
