"""The methods as SQL functions: table functions over ordered input, and scalar functions."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..functions.metrics import metric
from ..operators.engine import names_of, table_of
from ..operators.kcenter import BudgetRung, KCenterRun, budget_choice
from ..operators.kmedian import KMedianRun
from ..operators.maxerr import MaxErrorRun
from ..operators.vopt import VOptRun

_HIST = "series string, piece int, lo long, hi long, n long, rep double, err_claim double"
_CENTER = "series string, center int, id string, n long, radius_claim double"
_CHOSEN = "series string, guess double, pivot string, id string, cost double"


def _rows(found: list[dict], schema: str) -> pa.RecordBatch:
    names = names_of(schema)
    return table_of([{n: r.get(n) for n in names} for r in found], schema)


class _Table:
    """One partition of the input, batch by batch in the query's order; rows without a value are left out."""

    def __init__(self):
        self.run, self.series = None, None

    def _take(self, batch: pa.RecordBatch, value: str, make) -> pa.RecordBatch:
        if self.run is None:
            self.run, self.series = make(), str(batch.column("series")[0].as_py())
        return batch.filter(batch.column(value).is_valid())

    def _histogram(self, batch: pa.RecordBatch, make) -> None:
        kept = self._take(batch, "x", make)
        if kept.num_rows:
            self.run.feed(np.asarray(kept.column("x").to_numpy(zero_copy_only=False), dtype=float), kept.column("pos").to_numpy(zero_copy_only=False))

    def _points(self, batch: pa.RecordBatch, make, *more: str) -> None:
        kept = self._take(batch, "payload", make)
        if kept.num_rows:
            self.run.feed(list(map(str, kept.column("id").to_pylist())), kept.column("payload").to_pylist(), *[kept.column(c).to_pylist() for c in more])

    def _out(self, found: list[dict], schema: str):
        yield _rows([r | {"series": self.series} for r in found], schema)


class MaxErrHist(_Table):
    def eval(self, batch: pa.RecordBatch, buckets: pa.Array, eps: pa.Array):
        self._histogram(batch, lambda: MaxErrorRun(buckets[0].as_py(), eps[0].as_py()))
        return iter(())

    def terminate(self):
        yield from self._out(self.run.pieces() if self.run else [], _HIST)


class VOptHist(_Table):
    def eval(self, batch: pa.RecordBatch, buckets: pa.Array, eps: pa.Array):
        self._histogram(batch, lambda: VOptRun(buckets[0].as_py(), eps[0].as_py()))
        return iter(())

    def terminate(self):
        yield from self._out(self.run.pieces() if self.run else [], _HIST)


class KCenterTable(_Table):
    def eval(self, batch: pa.RecordBatch, k: pa.Array, eps: pa.Array, distance: pa.Array):
        self._points(batch, lambda: KCenterRun(k[0].as_py(), eps[0].as_py(), metric(distance[0].as_py())))
        return iter(())

    def terminate(self):
        yield from self._out(self.run.centers() if self.run else [], _CENTER)


class KCenterBudgetTable(_Table):
    def eval(self, batch: pa.RecordBatch, k: pa.Array, eps: pa.Array, distance: pa.Array, budget: pa.Array):
        self.budget = float(budget[0].as_py())
        self._points(batch, lambda: KCenterRun(k[0].as_py(), eps[0].as_py(), metric(distance[0].as_py()), kind=BudgetRung), "cost")
        return iter(())

    def terminate(self):
        yield from self._out(budget_choice(self.run, self.budget) if self.run else [], _CHOSEN)


class KMedianTable(_Table):
    def eval(self, batch: pa.RecordBatch, k: pa.Array, eps: pa.Array, distance: pa.Array, n_hint: pa.Array):
        self._points(batch, lambda: KMedianRun(k[0].as_py(), eps[0].as_py(), metric(distance[0].as_py()), n_hint=max(2, n_hint[0].as_py())))
        return iter(())

    def terminate(self):
        found = self.run.medians() if self.run else []
        yield from self._out([{"center": i, "id": str(m[0]), "n": int(m[2]), "radius_claim": 0.0} for i, m in enumerate(found)], _CENTER)


_TABLES = {"maxerr_hist": (MaxErrHist, _HIST), "vopt_hist": (VOptHist, _HIST), "kcenter": (KCenterTable, _CENTER), "kcenter_budget": (KCenterBudgetTable, _CHOSEN), "kmedian": (KMedianTable, _CENTER)}
#: Scalar functions stay expressions: they are expanded into the plan. half_range and sse
#: take the aggregates that Spark combines before the shuffle.
_SCALARS = {
    "half_range(low DOUBLE, high DOUBLE) RETURNS DOUBLE": "(high - low) / 2",
    "sse(n BIGINT, total DOUBLE, squares DOUBLE) RETURNS DOUBLE": "CASE WHEN n > 0 THEN greatest(0D, squares - total * total / n) ELSE 0D END",
    "edit_distance(a STRING, b STRING) RETURNS INT": "levenshtein(a, b)",
    "metric_distance(kind STRING, a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": """CASE kind
        WHEN 'l1' THEN aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0D, (s, v) -> s + v)
        WHEN 'l2' THEN sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, v) -> s + v))
        WHEN 'linf' THEN array_max(zip_with(a, b, (x, y) -> abs(x - y))) END""",
    "nearest_center(payload DOUBLE, centers ARRAY<DOUBLE>) RETURNS INT": "CAST(array_position(transform(centers, c -> abs(c - payload)), array_min(transform(centers, c -> abs(c - payload)))) - 1 AS INT)",
}


def register(spark: SparkSession) -> None:
    """Makes the table functions maxerr_hist, vopt_hist, kcenter, kcenter_budget and kmedian and the
    scalar functions half_range, sse, edit_distance, metric_distance and nearest_center known to SQL."""
    for name, (of, schema) in _TABLES.items():
        spark.udtf.register(name, F.arrow_udtf(of, returnType=schema))
    for head, body in _SCALARS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
