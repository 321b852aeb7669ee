"""One call: answer, total, report, warnings and estimate from a single evidence pass."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from refaudit.operators import answers, diagnostics, estimate, evidence
from refaudit.operators.evidence import AUTO, KEY, STATUS, Evidence
from refaudit.operators.model import ForeignKey, StarQuery, assert_parent_keys, check_types
from refaudit.plans.planner import Stats
from refaudit.plans.sqlfront import NotApplicable, rewrite


@dataclass
class Bundle:
    """What was asked for. `together`, if present, holds answer, total and report in one frame, for one job.

    Frames that were kept in executor memory are given back by `release`, or at the end of a `with`.
    """

    evidence: Evidence
    answer: DataFrame | None = None
    total: DataFrame | None = None
    report: DataFrame | None = None
    warnings: DataFrame | None = None
    estimate: DataFrame | None = None
    together: DataFrame | None = None
    kept: list[DataFrame] = field(default_factory=list)

    def release(self) -> None:
        for df in self.kept:
            df.unpersist()
        self.kept.clear()

    def __enter__(self) -> Bundle:
        return self

    def __exit__(self, *_) -> None:
        self.release()


@dataclass(frozen=True)
class Engine:
    spark: SparkSession
    constraints: tuple[ForeignKey, ...] = ()

    def run(self, star: StarQuery, want: tuple[str, ...] = ("answer", "report"), order: str = AUTO, placeholder: str = "keep", check_parents: bool = False, keep: bool = True, known: Stats | None = None) -> Bundle:
        """Answer, total and report come from one aggregation over STATUS evidence, kept once unless `keep` is off.

        Estimates need the keys themselves, and their evidence is written once to the shared folder.
        `known` are statistics from an earlier call, which spare AUTO its pass.
        """
        check_types(star)
        if check_parents:
            assert_parent_keys(star)
        grain = KEY if "estimate" in want else STATUS
        e = evidence.build(star, order, grain, known=known)
        if set(want) == {"answer"}:
            # Alone, the answer may as well be computed by inner joins, which Catalyst makes of this plan.
            return Bundle(e, answer=answers.consistent(e, placeholder))
        if "estimate" in want:
            e = e.store()
        found = answers.together(e, placeholder)
        out = Bundle(e, together=found.df)
        if keep:
            out.kept.append(found.df.persist())
        if "answer" in want:
            out.answer = found.answer
        if "total" in want:
            out.total = found.total
        if "report" in want:
            out.report, out.warnings = found.report, found.warnings
        if "estimate" in want:
            out.estimate = estimate.distribute_star(e)
        return out

    def from_evidence(self, e: Evidence, placeholder: str = "keep") -> Bundle:
        """Answer, total, report and, of KEY grain, estimate from evidence that was saved before; the fact is not read."""
        found = answers.together(e, placeholder)
        out = Bundle(e, found.answer, found.total, found.report, found.warnings, together=found.df)
        if e.grain == KEY:
            out.estimate = estimate.distribute_star(e)
        return out

    def sql(self, text: str, want: tuple[str, ...] = ("answer", "report"), **options) -> Bundle | DataFrame:
        """A generated query, rewritten if it is a star join on declared keys; any other query runs as it is."""
        found = rewrite(self.spark, text, self.constraints)
        if isinstance(found, NotApplicable):
            return self.spark.sql(text)
        if found.labels:
            # Rows are labelled in a pass of their own; the report needs no attribute.
            e = evidence.build(found.star.with_(group=()), AUTO, STATUS, known=options.get("known"))
            out = Bundle(e, answer=found.finish(answers.labelled_rows(found.star)))
            if "report" in want:
                out.report, out.warnings = diagnostics.key_report(e), diagnostics.warnings(e)
            return out
        bundle = self.run(found.star, want, **options)
        if bundle.answer is not None:
            bundle.answer = found.finish(bundle.answer)
        return bundle

    def explain_rewrite(self, text: str) -> str:
        found = rewrite(self.spark, text, self.constraints)
        if isinstance(found, NotApplicable):
            return f"not rewritten: {found.reason}"
        keys = ", ".join(f"{f.columns} -> {f.parent}" for f in found.star.fks)
        what = "labels" if found.labels else f"measures {[(m.kind, m.column) for m in found.star.measures]}"
        return f"rewritten: outer joins on {keys}; columns {[a.column for a in found.star.group]}; {what}"
