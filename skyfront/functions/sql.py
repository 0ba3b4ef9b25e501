"""SQL functions: dominates(array, array), zone_of(...), frontier_agg(rows, text) and the table function skyline_tvf."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from ..operators.local import frontier
from ..plans.space import GridZones
from ..runtime import ship
from .prefs import parse_prefs


#: Arrays up to this length are compared place by place, in compiled code; longer ones by higher-order functions, which are interpreted.
PLACES = 8


def dominates_text(p: str, q: str) -> str:
    """SQL for arrays of equal length, smaller being better; JVM only."""
    worse = " ".join(f"WHEN get({p}, {i}) > get({q}, {i}) THEN false" for i in range(PLACES))
    both = lambda n, o, word: f" {word} ".join(f"get({p}, {i}) {o} get({q}, {i})" for i in range(n))
    rest = " ".join(f"WHEN size({p}) = {n} AND size({q}) = {n} THEN ({both(n, '<=', 'AND')}) AND ({both(n, '<', 'OR')})" for n in range(1, PLACES + 1))
    whole = f"forall(zip_with({p}, {q}, (a, b) -> a <= b), x -> x) AND exists(zip_with({p}, {q}, (a, b) -> a < b), x -> x)"
    return f"CASE {worse} {rest} ELSE {whole} END"


def dominates_arrays(p: Column, q: Column) -> Column:
    """:func:`dominates_text` of two columns."""
    at = lambda i: (F.get(p, F.lit(i)), F.get(q, F.lit(i)))
    out = F.when(at(0)[0] > at(0)[1], False)
    for a, b in map(at, range(1, PLACES)):
        out = out.when(a > b, False)
    no_worse, better = F.lit(True), F.lit(False)
    for n, (a, b) in enumerate(map(at, range(PLACES)), 1):
        no_worse, better = no_worse & (a <= b), better | (a < b)
        out = out.when((F.size(p) == n) & (F.size(q) == n), no_worse & better)
    return out.otherwise(F.forall(F.zip_with(p, q, lambda a, b: a <= b), lambda x: x) & F.exists(F.zip_with(p, q, lambda a, b: a < b), lambda x: x))


def _senses(prefs: str) -> tuple[list[str], np.ndarray]:
    p = parse_prefs(prefs)
    return [x.col for x in p], np.array([1 if x.sense == "min" else -1 for x in p])


def frontier_agg_function():
    """A grouped aggregate: arrays of doubles (smaller better) to the frontier's arrays."""
    import pyarrow as pa

    def run(v: pa.Array) -> list:
        x = np.array(v.to_pylist(), float).reshape(len(v), -1)
        x = x[~np.isnan(x).any(axis=1)]
        return sorted(x[frontier(list(x.T))].tolist()) if len(x) else []

    run.__annotations__ = {"v": pa.Array, "return": list}
    return F.arrow_udf(run, "array<array<double>>", functionType=F.ArrowUDFType.GROUPED_AGG) if hasattr(F, "ArrowUDFType") else _pandas_agg()


def _pandas_agg():
    import pandas as pd

    def run(v: pd.Series) -> list:
        x = np.array(v.tolist(), float).reshape(len(v), -1)
        x = x[~np.isnan(x).any(axis=1)]
        return sorted(x[frontier(list(x.T))].tolist()) if len(x) else []

    run.__annotations__ = {"v": pd.Series, "return": list}
    return F.pandas_udf(run, "array<array<double>>", functionType=F.PandasUDFType.GROUPED_AGG)


class _Skyline:
    """skyline_tvf(TABLE t PARTITION BY ..., 'a min, b max'): the frontier of each partition."""

    def __init__(self):
        self.rows, self.prefs, self.names = [], None, None

    @staticmethod
    def analyze(rows, prefs):
        from pyspark.sql.udtf import AnalyzeResult

        return AnalyzeResult(schema=rows.dataType)

    def eval(self, row, prefs: str):
        self.prefs = prefs
        self.rows.append(row)
        if len(self.rows) >= 20_000:
            self._reduce()

    def _reduce(self) -> None:
        names, sign = _senses(self.prefs)
        ok = [r for r in self.rows if all(r[n] is not None and r[n] == r[n] for n in names)]
        cols = [np.array([r[n] for r in ok]) for n in names]
        cols = [x if s > 0 else (~x if x.dtype.kind == "i" else -x) for x, s in zip(cols, sign)]
        self.rows = [ok[i] for i in frontier(cols)] if ok else []

    def terminate(self) -> Iterator:
        if self.rows:
            self._reduce()
        for r in self.rows:
            yield tuple(r)


def register(spark: SparkSession, zones: GridZones | None = None) -> None:
    """Make the functions known to SQL in this session."""
    ship(spark)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION dominates(p ARRAY<DOUBLE>, q ARRAY<DOUBLE>) RETURNS BOOLEAN RETURN {dominates_text('p', 'q')}")
    spark.udf.register("frontier_agg", frontier_agg_function())
    spark.udtf.register("skyline_tvf", F.udtf(_Skyline))
    if zones is not None:
        import pyarrow as pa

        def zone_of(*cols: pa.Array) -> pa.Array:
            return pa.array(zones.assign(np.stack([c.to_numpy(zero_copy_only=False).astype(float) for c in cols], axis=1)))

        zone_of.__annotations__ = {"cols": pa.Array, "return": pa.Array}
        spark.udf.register("zone_of", F.arrow_udf(zone_of, "long"))
