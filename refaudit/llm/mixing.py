"""Mixing sources to target weights by entropy balancing.

Every document gets the rate closest in relative entropy to 1 under one token constraint per source
and a ceiling on the rate: min(ceiling, exp(lambda_source * size / mean size)). The multipliers
solve the convex dual by Newton steps kept inside a bracket; each step is one distributed
aggregation of a (source, size) histogram, and the multipliers stay in a table. Rates are then
rounded into whole copies: the copies of each histogram cell are rounded systematically along the
sizes, a few single copies are moved to close what is left of each source's budget, and within a
cell the rows with the smallest hashes of their doc_id get the odd copies.

Work at scale: after one pass over the texts only (doc_id, source, size) travels, and the histogram
has at most one row per source and distinct size. A window runs over one source's distinct sizes
(bounded by the longest text) and over the table of sources; cells with many rows are split by a
hash of doc_id before their rows are ranked.

Edge cases: a null text has size 0; documents of size 0 get one copy and take no words; a null
source is a source of its own, the last; a source without words has target 0; repeated rows are
rows of their own; null doc_ids rank first. An empty table gives an empty result. `apply_copies`
carries all other columns.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from refaudit.llm.names import own
from refaudit.llm.scratch import Scratch

WEIGHTS = (5, 2, 1)
SHARE = 1.5
CEILING = 2
#: Rows of a histogram cell that are ranked together at most, on average.
CELL_ROWS = 512
NEWTON_STEPS = 60
MOVES = 8


def text_size(text_col: str = "text") -> Column:
    return F.coalesce(F.regexp_count(F.col(text_col), F.lit("[^\\x20\\x09-\\x0D]+")), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, ceiling: int = CEILING) -> DataFrame:
    """source_key, source_size, target of each source; `sizes` has source, source_key and size.

    Sharing by weight with a cap, the excess shared again among the rest, ends where every uncapped
    source gets the same multiple of its weight: sources are capped in the order of cap / weight.
    """
    per = sizes.groupBy("source_key").agg(F.first("source").alias("source"), F.sum("size").alias("source_size"), F.count("*").alias("n"))
    place = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weighed = per.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), (place % len(weights) + 1).cast("int")).cast("double"))
    weighed = weighed.withColumn("cap", F.col("source_size").cast("double") * ceiling)
    by_ratio = Window.orderBy(F.col("cap") / F.col("weight"), "source_key")
    all_rows = by_ratio.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    budget = F.sum("source_size").over(all_rows) * share
    capped = F.coalesce(F.sum("cap").over(before), F.lit(0.0))
    open_weight = F.sum("weight").over(all_rows) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    level = weighed.withColumn("level", (budget - capped) / open_weight).withColumn("fits", F.col("level") * F.col("weight") <= F.col("cap"))
    level = level.withColumn("place", F.row_number().over(by_ratio)).withColumn("common", F.min(F.when(F.col("fits"), F.struct("place", "level"))).over(all_rows)["level"])
    return level.select(
        "source_key", "source_size", "n", F.least(F.col("cap"), F.coalesce(F.col("common") * F.col("weight"), F.col("cap"))).alias("target")
    )


def balance(cells: DataFrame, targets: DataFrame, scratch: Scratch, ceiling: int = CEILING) -> DataFrame:
    """source_key, scale, multiplier, free: the dual's solution for each source; free is false where the ceiling alone meets the target."""
    size, n = F.col("size").cast("double"), F.col("n_cell").cast("double")
    scale = F.greatest(F.col("source_size").cast("double") / F.col("n"), F.lit(1.0))
    state = targets.withColumn("scale", scale).withColumn("free", (F.col("source_size") > 0) & (F.col("target") < F.col("source_size") * ceiling * (1 - 1e-12)))
    ratio = F.col("source_size") / F.when(F.col("target") > 0, F.col("target"))
    state = state.select(
        "source_key", "source_size", "target", "scale", "free",
        F.lit(0.0).alias("multiplier"),
        (-F.col("scale") * F.log(F.coalesce(ratio, F.lit(1.0)) + 1)).alias("low"),
        (F.col("scale") * F.log(F.lit(float(ceiling)))).alias("high"),
    )
    state = scratch.keep(state)
    for _ in range(NEWTON_STEPS):
        joined = cells.join(state.where("free"), "source_key")
        tilt = F.col("multiplier") * size / F.col("scale")
        rate = F.least(F.lit(float(ceiling)), F.exp(tilt))
        sums = joined.groupBy("source_key").agg(
            F.sum(n * size * rate).alias("taken"), F.sum(F.when(rate < ceiling, n * size * size / F.col("scale") * rate).otherwise(0.0)).alias("slope")
        )
        gap = F.coalesce(F.col("taken") - F.col("target"), F.lit(0.0))
        both = state.join(sums, "source_key", "left").withColumn("gap", gap)
        both = both.withColumn("low", F.when(F.col("gap") < 0, F.col("multiplier")).otherwise(F.col("low"))).withColumn("high", F.when(F.col("gap") > 0, F.col("multiplier")).otherwise(F.col("high")))
        step = F.col("multiplier") - F.col("gap") / F.when(F.col("slope") > 0, F.col("slope"))
        inside = step.isNotNull() & (step > F.col("low")) & (step < F.col("high"))
        moved = F.when(F.col("gap") == 0, F.col("multiplier")).when(inside, step).otherwise((F.col("low") + F.col("high")) / 2)
        stepped = scratch.keep(both.withColumn("multiplier", F.when(F.col("free"), moved).otherwise(F.col("multiplier"))))
        left = stepped.agg(F.max(F.abs("gap") / (F.col("target") * 1e-7 + 0.25))).first()[0]
        scratch.drop(state)
        state = scratch.stand_in(stepped.select("source_key", "source_size", "target", "scale", "free", "multiplier", "low", "high"), stepped)
        if left is None or left <= 1:
            break
    return state


def _close(cells: DataFrame, targets: DataFrame, scratch: Scratch, ceiling: int) -> DataFrame:
    """Moves single copies, at most MOVES for a source, each time the one that leaves the least of its budget open."""
    for _ in range(MOVES):
        left = cells.groupBy("source_key").agg(F.sum(F.col("size") * F.col("copies")).alias("taken")).join(targets.select("source_key", "target"), "source_key")
        left = left.select("source_key", (F.col("target") - F.col("taken")).alias("open"))
        gap = F.abs("open")
        able = F.when(F.col("open") > 0, F.col("copies") < F.col("n_cell") * ceiling).otherwise(F.col("copies") > 0)
        fit = cells.join(left, "source_key").where(able & (F.col("size") > 0) & (F.col("size") < 2 * gap))
        best = fit.groupBy("source_key").agg(F.min(F.struct(F.abs(gap - F.col("size")).alias("rest"), "size", F.signum("open").cast("long").alias("sign"))).alias("best"))
        best = scratch.keep(best.select("source_key", F.col("best.size").alias("size"), F.col("best.sign").alias("sign")))
        if best.isEmpty():
            break
        cells = scratch.keep(cells.join(best, ["source_key", "size"], "left").withColumn("copies", F.col("copies") + F.coalesce("sign", F.lit(0))).drop("sign"))
    return cells


def _source_key(source_col: str) -> Column:
    source = F.col(source_col).cast("string")
    return F.when(source.isNull(), F.lit("-")).otherwise(F.concat(F.lit("+"), source))


def mix(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", source_col: str = "source", weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, ceiling: int = CEILING, scratch: Scratch | None = None) -> DataFrame:
    """One row per document: doc_id, size, source_size, target, rate, copies, taken, text_hash."""
    return _mixed(docs, text_col, id_col, source_col, scratch or Scratch(docs.sparkSession, "mix"), weights, share, ceiling).drop("source_key")


def _mixed(docs: DataFrame, text_col: str, id_col: str, source_col: str, scratch: Scratch, weights: tuple[int, ...] = WEIGHTS, share: float = SHARE, ceiling: int = CEILING) -> DataFrame:
    rows = scratch.keep(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).cast("string").alias("source"), _source_key(source_col).alias("source_key"), text_size(text_col).alias("size"), F.xxhash64(text_col).alias("text_hash")))
    targets = scratch.keep(source_targets(rows, weights, share, ceiling))
    cells = scratch.keep(rows.groupBy("source_key", "size").agg(F.count("*").alias("n_cell")))
    solved = balance(cells, targets, scratch, ceiling)

    tilted = F.least(F.lit(float(ceiling)), F.exp(F.col("multiplier") * F.col("size") / F.col("scale")))
    rate = F.when(F.col("size") == 0, F.lit(1.0)).when(F.col("free"), tilted).otherwise(F.lit(float(ceiling)))
    rated = cells.join(solved.select("source_key", "scale", "multiplier", "free"), "source_key").select("source_key", "size", "n_cell", rate.alias("rate"))
    wanted = F.col("n_cell") * F.col("rate") + 1e-9
    along = Window.partitionBy("source_key").orderBy(F.col("size").desc())
    rated = rated.withColumn("whole", F.floor(wanted)).withColumn("upto", F.sum(F.greatest(wanted - F.floor(wanted) - 1e-9, F.lit(0.0))).over(along))
    carried = F.floor(F.col("upto") + 0.5) - F.floor(F.coalesce(F.lag("upto").over(along), F.lit(0.0)) + 0.5)
    copies = F.least(F.col("n_cell") * ceiling, F.col("whole") + carried).cast("long")
    cells = _close(scratch.keep(rated.select("source_key", "size", "n_cell", "rate", copies.alias("copies"))), targets, scratch, ceiling)

    placed = rows.join(cells, ["source_key", "size"]).withColumn("parts", F.ceil(F.col("n_cell") / CELL_ROWS).cast("long"))
    placed = scratch.keep(placed.withColumn("part", F.pmod(F.xxhash64("doc_id", F.lit("part")), F.col("parts"))))
    counts = placed.where("parts > 1").groupBy("source_key", "size", "part").agg(F.count("*").alias("n_part"))
    earlier = Window.partitionBy("source_key", "size").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    skips = counts.select("source_key", "size", "part", F.coalesce(F.sum("n_part").over(earlier), F.lit(0)).alias("skip"))
    ranked = placed.withColumn("rank", F.row_number().over(Window.partitionBy("source_key", "size", "part").orderBy(F.xxhash64("doc_id", F.lit("rank")), "doc_id", "text_hash")))
    ranked = ranked.join(skips, ["source_key", "size", "part"], "left")
    odd = F.col("copies") % F.col("n_cell")
    own = F.floor(F.col("copies") / F.col("n_cell")) + F.when(F.col("rank") + F.coalesce("skip", F.lit(0)) <= odd, 1).otherwise(0)
    out = ranked.join(targets.select("source_key", "source_size", "target"), "source_key").withColumn("copies", own.cast("long"))
    return out.select("doc_id", "source_key", "size", "source_size", "target", "rate", "copies", (F.col("size") * F.col("copies")).alias("taken"), "text_hash")


def apply_copies(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id", source_col: str = "source", scratch: Scratch | None = None, **options) -> DataFrame:
    """`docs` with each row as often as the mix takes it; all columns are carried."""
    scratch = scratch or Scratch(docs.sparkSession, "mix")
    key_id, key_hash, key_source, n_rows, copies, nth = own("id", "hash", "source", "rows", "copies", "nth")
    by = {"doc_id": key_id, "text_hash": key_hash, "source_key": key_source}
    # Rows with the same id, text and source share their copies evenly; almost all are alone.
    plan = _mixed(docs, text_col, id_col, source_col, scratch, **options).groupBy(*(F.col(a).alias(b) for a, b in by.items())).agg(F.count("*").alias(n_rows), F.sum("copies").alias(copies))
    plan = scratch.keep(plan.where(F.col(copies) > 0))
    own_id, own_hash, own_source = F.col(id_col).cast("long"), F.xxhash64(text_col), _source_key(source_col)
    at = own_id.eqNullSafe(F.col(key_id)) & (own_hash == F.col(key_hash)) & (own_source == F.col(key_source))
    single = docs.join(plan.where(F.col(n_rows) == 1), at).select(*(docs[_quoted(c)] for c in docs.columns), F.col(copies).alias(copies))
    several = docs.join(plan.where(F.col(n_rows) > 1), at).withColumn(nth, F.row_number().over(Window.partitionBy(key_id, key_hash, key_source).orderBy(F.lit(1))))
    share = F.floor(F.col(copies) / F.col(n_rows)) + F.when(F.col(nth) <= F.col(copies) % F.col(n_rows), 1).otherwise(0)
    several = several.select(*(docs[_quoted(c)] for c in docs.columns), share.cast("long").alias(copies)).where(F.col(copies) > 0)
    taken = single.unionByName(several)
    return taken.select(*(F.col(_quoted(c)) for c in docs.columns), F.explode(F.sequence(F.lit(1).cast("long"), F.col(copies))).alias(nth)).drop(nth)


def _quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"
