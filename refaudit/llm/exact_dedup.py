"""Exact duplicates by deterministic block naming, in DataFrame operations only.

Each text is cut into blocks of a fixed number of bytes. Equal blocks get one integer name, unequal
ones never share a name: distinct blocks are dealt to numbered shelves by a hash and sorted on their
shelf, and the shelf number with the place on it is the name. Then adjacent names are paired and the
pairs named in the same way until each text has one name. No step trusts a hash to tell blocks
apart: where two distinct blocks share a 64-bit hash, the block itself decides.

Work at scale: a distinct block of text crosses the network twice, to be merged and to be put on its
shelf; equal blocks are merged in each task before they do, so a text with a third of all rows costs one row per task. Only hashes and names
travel after that. The number of rounds is the logarithm of the blocks in the longest text.

Edge cases: a null text equals the empty text, which is a group like any other. Rows that share a
doc_id stay apart rows. Of rows with the same text and the same largest doc_id exactly one is kept.
A group whose doc_ids are all null has a null keep_id and keeps one row. An empty table gives an
empty result. Other columns are carried by `deduplicate` and ignored otherwise.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from refaudit.llm.names import own
from refaudit.llm.scratch import Scratch

BLOCK_BYTES = 8192
SHELVES = 1 << 20
#: A name is shelf * PLACES + place.
PLACES = 1 << 42


def _name(hashed: Column, *order: str) -> Column:
    shelf = F.pmod(hashed, F.lit(SHELVES))
    place = F.row_number().over(Window.partitionBy("shelf").orderBy(*order))
    return (shelf * PLACES + place).alias("name")


def _cut(block_bytes: int) -> Column:
    raw = F.col("raw")
    parts = F.greatest(F.lit(1), F.ceil(F.octet_length(raw) / block_bytes)).cast("int")
    return F.transform(F.sequence(F.lit(0), parts - 1), lambda i: F.substring(raw, i * block_bytes + 1, F.lit(block_bytes)))


def name_texts(docs: DataFrame, scratch: Scratch, text_col: str = "text", id_col: str = "doc_id", block_bytes: int = BLOCK_BYTES) -> tuple[DataFrame, DataFrame]:
    """(rows: row_id, doc_id, text_sha256; identities: row_id, level, name). Equal (level, name) iff equal text."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), text.cast("binary").alias("raw"))
    # Rows get their number once, in a written table, so that no later recomputation renumbers them.
    rows = scratch.keep(
        source.select("doc_id", F.sha2("raw", 256).alias("text_sha256"), F.transform(_cut(block_bytes), lambda b: F.xxhash64(b)).alias("hashes")).withColumn("row_id", F.monotonically_increasing_id())
    )
    blocks = source.select(F.explode(_cut(block_bytes)).alias("block")).select(F.xxhash64("block").alias("hash"), "block")
    distinct = blocks.groupBy("hash", "block").agg(F.lit(1).alias("one")).withColumn("shelf", F.pmod("hash", F.lit(SHELVES)))
    distinct = distinct.repartition("shelf")
    named = distinct.select("hash", "block", _name(F.col("hash"), "hash", "block"), F.count("*").over(Window.partitionBy("shelf", "hash")).alias("sharers"))
    names = scratch.keep(named.select("hash", "name", F.when(F.col("sharers") > 1, F.col("block")).alias("block")))

    pieces = rows.select("row_id", F.size("hashes").alias("parts"), F.posexplode("hashes").alias("pos", "hash"))
    level = pieces.join(names.where("block is null").select("hash", "name"), "hash").select("row_id", "parts", "pos", "name")
    clashing = names.where("block is not null")
    if not clashing.isEmpty():
        # Distinct blocks under one hash: compare the bytes, for the rows that hold such a block.
        again = docs.select(F.col(id_col).cast("long").alias("doc_id"), text.cast("binary").alias("raw"))
        again = again.select(F.sha2("raw", 256).alias("text_sha256"), F.posexplode(_cut(block_bytes)).alias("pos", "block")).dropDuplicates(["text_sha256", "pos", "block"])
        exact = again.join(clashing.select("block", "name"), "block").select("text_sha256", "pos", "name")
        level = level.unionByName(pieces.join(rows.select("row_id", "text_sha256"), "row_id").join(exact, ["text_sha256", "pos"]).select("row_id", "parts", "pos", "name"))
    level = scratch.keep(level)
    done = [level.where("parts = 1").select("row_id", F.lit(0).alias("level"), "name")]
    depth, open_rows = 0, level.where("parts > 1")
    most = level.agg(F.max("parts")).first()[0] or 1
    while most > 1:
        depth += 1
        side = F.col("pos") % 2
        pairs = open_rows.groupBy("row_id", "parts", F.expr("pos div 2").cast("int").alias("pos")).agg(
            F.max(F.when(side == 0, F.col("name"))).alias("left"), F.coalesce(F.max(F.when(side == 1, F.col("name"))), F.lit(-1)).alias("right")
        )
        pairs = pairs.withColumn("hash", F.xxhash64("left", "right"))
        named = pairs.groupBy("hash", "left", "right").agg(F.lit(1).alias("one")).withColumn("shelf", F.pmod("hash", F.lit(SHELVES)))
        named = named.select("left", "right", _name(F.col("hash"), "hash", "left", "right"))
        joined = pairs.join(named, ["left", "right"]).select("row_id", F.ceil(F.col("parts") / 2).cast("int").alias("parts"), "pos", "name")
        level = scratch.keep(joined)
        done.append(level.where("parts = 1").select("row_id", F.lit(depth).alias("level"), "name"))
        open_rows, most = level.where("parts > 1"), (most + 1) // 2
    out = done[0]
    for part in done[1:]:
        out = out.unionByName(part)
    return rows.select("row_id", "doc_id", "text_sha256"), out


def exact_groups(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", block_bytes: int = BLOCK_BYTES, scratch: Scratch | None = None) -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256."""
    scratch = scratch or Scratch(docs.sparkSession, "exact")
    rows, identities = name_texts(docs, scratch, text_col, id_col, block_bytes)
    members = rows.join(identities, "row_id")
    groups = members.groupBy("level", "name").agg(F.max(F.struct("doc_id", "row_id")).alias("top"), F.count("*").alias("group_size"))
    found = members.join(groups, ["level", "name"])
    return found.select("doc_id", F.col("top.doc_id").alias("keep_id"), "group_size", (F.col("row_id") == F.col("top.row_id")).alias("kept"), "text_sha256")


def deduplicate(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """The rows of `docs` that stay, with all their columns; rows that repeat a kept doc_id with the same text go too."""
    scratch = Scratch(docs.sparkSession, "exact")
    groups = scratch.keep(exact_groups(docs, text_col, id_col, scratch=scratch))
    key_id, key_sha, nth = own("id", "sha", "nth")
    sha = F.sha2(F.coalesce(F.col(text_col), F.lit("")).cast("binary"), 256)
    at = F.col(id_col).cast("long").eqNullSafe(F.col(key_id)) & (sha == F.col(key_sha))
    rows = groups.groupBy(F.col("doc_id").alias(key_id), F.col("text_sha256").alias(key_sha)).agg(F.max("kept").alias("kept"), F.count("*").alias("n"))
    keys = [key_id, key_sha]
    left = docs.join(rows.where("not kept or n > 1").select(*keys), at, "left_anti")
    # Only rows that repeat both id and text of a row that stays are numbered.
    once = docs.join(rows.where("kept and n > 1").select(*keys), at, "left_semi").withColumn(nth, F.row_number().over(Window.partitionBy(F.col(id_col).cast("long"), sha).orderBy(F.lit(1))))
    return left.unionByName(once.where(F.col(nth) == 1).drop(nth))
