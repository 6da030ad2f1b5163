"""The builder: ``approx(table, map, segments).where(ship_mode="MAIL").sum("price_c").ratio(0.1).run()``."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import draws as D
from ..operators import estimators as E
from ..operators import inclusion as I
from ..operators.layout import Segmented, drawn_rows
from ..operators.occurrence_map import mapped_columns
from ..sources.workspace import written

#: Draws of a pilot, and top-ups before the exact run.
PILOT, TOP_UPS = 30, 3


class approx:  # noqa: N801
    """An approximate query over a segmented table.

    ``rows`` is a ``Segmented`` table, of which only drawn segments are read, or any DataFrame with seg_id, which is
    scanned and joined with the drawn segments.
    """

    def __init__(self, rows: DataFrame | Segmented, occ: DataFrame, segments: DataFrame):
        self.rows, self.occ, self.segments = rows, occ, segments
        self.predicates: list[tuple[str, str | None]] = []
        self.literals: list = []
        self.agg, self.measure, self.keys = "COUNT", None, []
        self.share, self.target, self.confidence = 0.1, None, 0.99
        self.dependent_columns: list[str] = []
        self.start = "0"

    def where(self, **equal) -> approx:
        """Equalities; None stands for NULL."""
        for c, v in equal.items():
            self.predicates.append((c, None if v is None else str(v)))
            self.literals.append(F.col(c).isNull() if v is None else F.col(c) == F.lit(v))
        return self

    def sum(self, measure: str) -> approx:
        self.agg, self.measure = "SUM", measure
        return self

    def count(self) -> approx:
        self.agg, self.measure = "COUNT", None
        return self

    def avg(self, measure: str) -> approx:
        self.agg, self.measure = "AVG", measure
        return self

    def proportion(self, condition: str) -> approx:
        self.agg, self.measure = "AVG", f"case when {condition} then 1 else 0 end"
        return self

    def group_by(self, *keys: str) -> approx:
        """Grouping columns, none of them named as a result column is."""
        if clash := {"subset_id", "draws", "estimate", "std_err", "bound", "lower", "upper"}.intersection(keys):
            raise ValueError(f"result columns have the names {sorted(clash)}")
        self.keys = list(keys)
        return self

    def ratio(self, ratio: float) -> approx:
        """The share of the subset to draw, exact to a millionth."""
        if not 0 < ratio:
            raise ValueError("a ratio above 0 is needed")
        self.share, self.target = ratio, None
        return self

    def error(self, error: float, confidence: float = 0.99) -> approx:
        """The relative bound that the answer, and with keys every key's answer, must hold."""
        self.target, self.confidence = error, confidence
        return self

    def dependent(self, *columns: str) -> approx:
        self.dependent_columns = list(columns)
        return self

    def seed(self, seed: str) -> approx:
        self.start = seed
        return self

    def inclusion(self) -> DataFrame:
        """(subset_id, seg_id, weight); columns that the map lacks are constant factors and drop out."""
        mapped = mapped_columns(self.occ)
        known = [p for p in self.predicates if p[0] in mapped]
        if not known:
            w = I.equal_inclusion(self.segments)
        elif self.dependent_columns:
            w = I.dependent(self.occ, known, self.dependent_columns)
            w = w.withColumn("weight", F.ceil(F.col("q") * 2.0**40).cast("decimal(38,0)"))
        else:
            w = I.independent(self.occ, known)
        return w.select(F.lit("q").alias("subset_id"), "seg_id", "weight")

    def _condition(self):
        return reduce(lambda a, b: a & b, self.literals, F.lit(True))

    def _totals(self, drawn: DataFrame) -> DataFrame:
        value = F.expr(self.measure) if self.measure else F.lit(1)
        return E.segment_totals(drawn_rows(self.rows, drawn), self._condition(), {"y": value}, self.keys)

    def _estimate(self, drawn: DataFrame, totals: DataFrame) -> DataFrame:
        measure = "m" if self.agg == "COUNT" else "y"
        if self.keys:
            return E.estimate_grouped(drawn, totals, self.keys, measure, self.confidence, "m" if self.agg == "AVG" else None)
        z = E.expanded(drawn, totals, ["y"])
        return E.estimate_ratio(z, "y", "m", self.confidence) if self.agg == "AVG" else E.estimate_sum(z, measure, self.confidence)

    def run(self) -> DataFrame:
        """(subset_id, keys, draws, estimate, std_err, bound, lower, upper)."""
        if self.target is not None:
            return self._to_error()
        drawn = D.draw_segments(self.inclusion(), 100 * self.share, self.start)
        return self._estimate(drawn, self._totals(drawn))

    def _to_error(self) -> DataFrame:
        """Pilot, then top-ups with fresh draws until the bound holds; an exact run where more draws than segments are needed or the last top-up misses.

        With keys the bound must hold for every key seen; a key that no drawn segment holds is not in the answer, as with a ratio.
        """
        incl, g, n = written(self.inclusion(), "weights"), self.segments.count(), PILOT
        drawn = written(D.draw_many(incl, n, self.start), "draws")
        totals = written(self._totals(drawn), "totals")
        for more in range(TOP_UPS, -1, -1):
            out = written(self._estimate(drawn, totals), "estimate")
            missed = F.coalesce(~(F.col("bound") <= self.target * F.abs("estimate")) | (F.col("estimate") == 0), F.lit(True))
            r = out.agg(F.count("*").alias("n"), F.sum(missed.cast("int")).alias("missed")).first()
            if r.n and not r.missed:
                return out
            need = E.draws_for_error(out, self.target, self.confidence) if r.n and more else None
            if need is None or max(n + 1, need) > g:
                break
            need = max(n + 1, need)
            new = written(D.draw_many(incl, need - n, self.start, n), "draws")
            unread = new.join(drawn.select("seg_id").distinct(), "seg_id", "left_anti")
            totals = totals.unionByName(written(self._totals(written(unread, "draws")), "totals"))
            drawn, n = drawn.unionByName(new), need
        return self._exact(g)

    def _exact(self, g: int) -> DataFrame:
        rows = self.rows.rows if isinstance(self.rows, Segmented) else self.rows
        value = {"SUM": lambda: F.coalesce(F.sum(F.expr(self.measure)), F.lit(0)), "COUNT": lambda: F.count("*"), "AVG": lambda: F.avg(F.expr(self.measure))}[self.agg]()
        out = rows.where(self._condition()).groupBy(*self.keys).agg(value.cast("double").alias("estimate"))
        return out.select(F.lit("q").alias("subset_id"), *self.keys, F.lit(g).cast("long").alias("draws"), "estimate", F.lit(0.0).alias("std_err"), F.lit(0.0).alias("bound"), F.col("estimate").alias("lower"), F.col("estimate").alias("upper"))
