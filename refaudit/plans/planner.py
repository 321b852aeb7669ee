"""Choice of the order of evaluation from table statistics."""

from __future__ import annotations

from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from refaudit.operators.evidence import GROUP_FIRST, JOIN_FIRST, KEY, STATUS, Evidence
from refaudit.operators.model import StarQuery

#: Costs of one row, set by hand from benchmark figures on one machine: a probe of a broadcast table, a row put into few or into
#: many groups, a byte through a shuffle, and a further stage.
PROBE, AGG_FEW, AGG_MANY, BYTE, STAGE = 1.0, 1.0, 2.5, 0.03, 60_000.0
#: Groups up to which a task's table stays in its caches.
FEW = 1 << 16
#: Partial states that reach the shuffle for each group: tasks see the same key again.
STATES = 4


@dataclass(frozen=True)
class Stats:
    """Rows of the fact, distinct compound keys, average bytes of a needed fact row and of a summary row, and each key's dimension bytes."""

    rows: int
    distinct_keys: int
    row_bytes: float
    summary_bytes: float
    dim_bytes: dict[str, int]

    @property
    def group_size(self) -> float:
        return self.rows / self.distinct_keys if self.distinct_keys else 0.0

    def save(self, spark: SparkSession, path: str) -> None:
        spark.createDataFrame([tuple(asdict(self).values())], "rows long, distinct_keys long, row_bytes double, summary_bytes double, dim_bytes map<string,long>").write.mode("overwrite").parquet(path)


def load_stats(spark: SparkSession, path: str) -> Stats:
    return Stats(**spark.read.parquet(path).first().asDict())


@dataclass(frozen=True)
class Plan:
    order: str
    broadcast: tuple[str, ...]
    join_first_cost: float
    group_first_cost: float
    reason: str


def plan_bytes(df: DataFrame) -> int:
    """Catalyst's own estimate of a plan's size, without running it."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def _stats(star: StarQuery, rows: int, distinct: int) -> Stats:
    width = 8 * (len(star.fks) + 2 * len(star.measures) + len(star.group)) + 16
    return Stats(rows, min(distinct, rows), float(width), float(width + 8 * len(star.measures)), {f.name: plan_bytes(star.dim_rows(f)) for f in star.fks})


def stats(star: StarQuery) -> Stats:
    """One pass over the key columns of the fact with a distinct-count sketch; sizes come from Catalyst."""
    keys = star.fact_rows().select(*(f"fk_{f.name}" for f in star.fks))
    by = F.struct(*keys.columns) if len(keys.columns) > 1 else F.struct(keys.columns[0])
    got = keys.agg(F.count("*").alias("n"), F.approx_count_distinct(by, 0.02).alias("g")).first()
    return _stats(star, got.n, got.g)


def stats_of(e: Evidence) -> Stats:
    """The same from KEY evidence that is kept, without a pass over the fact; all bad values count as one."""
    got = e.df.agg(F.coalesce(F.sum("n_rows"), F.lit(0)).alias("n"), F.count_distinct(F.struct(*(F.coalesce(F.col(k).cast("string"), F.lit("")) for k in e.keys))).alias("g")).first()
    return _stats(e.star, got.n, got.g)


def _aggregated(rows: float, groups: float) -> float:
    return rows * (AGG_FEW if groups <= FEW else AGG_MANY)


def choose_order(star: StarQuery, known: Stats | None = None, broadcast_limit: int | None = None, grain: str = KEY) -> Plan:
    """Compares what each order computes and sends: fact rows or summary rows through the joins, and one stage more for grouping first."""
    s = known or stats(star)
    if broadcast_limit is None:
        broadcast_limit = int(star.fact.sparkSession._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold())
    small = tuple(f.name for f in star.fks if s.dim_bytes[f.name] <= broadcast_limit)
    joins, shuffled = len(star.fks), len(star.fks) - len(small)
    n, g = float(s.rows), float(s.distinct_keys)
    # STATUS evidence has few rows however many keys there are.
    out = min(g, FEW) if grain == STATUS else g
    sent = min(n, STATES * g)
    join_first = n * PROBE * joins + n * s.row_bytes * BYTE * shuffled + _aggregated(n, out) + (0 if grain == STATUS else min(n, STATES * out)) * s.summary_bytes * BYTE
    group_first = _aggregated(n, g) + sent * s.summary_bytes * BYTE + g * PROBE * joins + g * s.summary_bytes * BYTE * max(shuffled - 1, 0) + _aggregated(g, out) + (0 if grain == STATUS else g) * s.summary_bytes * BYTE + STAGE
    order = GROUP_FIRST if group_first < join_first else JOIN_FIRST
    return Plan(order, small, join_first, group_first, f"{s.rows} rows, {s.distinct_keys} distinct keys ({s.group_size:.1f} rows each), {len(small)} of {joins} dimensions broadcast, by {grain}")
