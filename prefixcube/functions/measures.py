"""Measures as mergeable columns: partial, merge, final.

Every partial column is a non-null long or double merged by sum, min or max, so
the JVM engines and the Arrow kernel treat all measures alike.  Decimals of up
to 18 digits are kept exact: their unscaled values travel as longs, sums as
digits of base 10**6, so that no sum of fewer than 9 * 10**12 rows overflows.
Sketches are binary and stay on the JVM engines.
"""

from __future__ import annotations

from dataclasses import dataclass
from decimal import Decimal

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..spec import HOLISTIC, CubeSpec, Measure

LONG = ("tinyint", "smallint", "int", "bigint")
_TOP, _BOTTOM = (1 << 63) - 1, -(1 << 63)


@dataclass(frozen=True)
class Partial:
    name: str
    merge: str  # sum, min, max or sketch
    first: Column  # aggregate over raw rows
    kind: str  # bigint, double or binary


def _digits(kind: str) -> tuple[int, int] | None:
    """(precision, scale) of a decimal type that is kept exact."""
    if not kind.startswith("decimal"):
        return None
    precision, scale = map(int, kind[8:-1].split(","))
    if precision > 18 or scale > 9:
        raise ValueError(f"{kind} has more than 18 digits, or 9 after the point; cast it, or use naive_cube")
    return precision, scale


def _values(column: str, kind: str) -> tuple[Column, str]:
    c = F.col(column)
    if d := _digits(kind):
        return (c * F.lit(Decimal(10 ** d[1]))).cast("bigint"), "bigint"
    return (c.cast("bigint"), "bigint") if kind in LONG else (c.cast("double"), "double")


def _limbs(v: Column, precision: int) -> list[Column]:
    """Digits of base 10**6 of whole numbers, lowest first, each with the number's sign."""
    out = [v % 10**6]
    if precision > 6:
        out.append(F.call_function("div", v, F.lit(10**6).cast("bigint")) % 10**6)
    if precision > 12:
        out.append(F.call_function("div", v, F.lit(10**12).cast("bigint")))
    return out


def partials(spec: CubeSpec, types: dict[str, str]) -> list[Partial]:
    """The partial columns of a spec's measures; ``types`` has the columns' simple type names."""
    out: list[Partial] = []
    for i, m in enumerate(spec.measures):
        if m.fn in HOLISTIC:
            raise ValueError(f"{m.fn} has no mergeable state; use naive_cube for {m.name!r}")
        p = f"_p{i}"
        if m.column is None:
            continue  # count of rows is the support column's twin, see final()
        one = F.count(F.col(m.column))
        if m.fn == "count":
            out.append(Partial(f"{p}_c", "sum", one, "bigint"))
            continue
        if m.fn == "distinct_approx":
            out.append(Partial(f"{p}_h", "sketch", F.hll_sketch_agg(F.col(m.column)), "binary"))
            continue
        exact = _digits(types[m.column])
        v, kind = _values(m.column, types[m.column])
        out.append(Partial(f"{p}_c", "sum", one, "bigint"))
        if m.fn in ("sum", "avg") and exact:
            out += [Partial(f"{p}_s{k}", "sum", F.coalesce(F.sum(x), F.lit(0).cast("bigint")), "bigint") for k, x in enumerate(_limbs(v, exact[0]))]
        elif m.fn in ("sum", "avg", "var"):
            if exact:
                v, kind = F.col(m.column).cast("double"), "double"
            out.append(Partial(f"{p}_s", "sum", F.coalesce(F.sum(v), F.lit(0).cast(kind)), kind))
        if m.fn == "var":
            out.append(Partial(f"{p}_q", "sum", F.coalesce(F.sum(v.cast("double") * v), F.lit(0.0)), "double"))
        if m.fn in ("min", "max"):
            edge = F.lit(float("inf") if m.fn == "min" else float("-inf")) if kind == "double" else F.lit(_TOP if m.fn == "min" else _BOTTOM)
            out.append(Partial(f"{p}_m", m.fn, F.coalesce(F.min(v) if m.fn == "min" else F.max(v), edge), kind))
    return out


def merged(p: Partial) -> Column:
    """The aggregate that merges partial columns."""
    c = F.col(p.name)
    return {"sum": F.sum, "min": F.min, "max": F.max, "sketch": F.hll_union_agg}[p.merge](c).alias(p.name)


def final(spec: CubeSpec, types: dict[str, str]) -> list[Column]:
    """The measures, from support and partial columns, of the types that Spark's aggregates have; null where a cell has no non-null value."""

    def one(i: int, m: Measure) -> Column:
        p = f"_p{i}"
        if m.column is None:
            return F.col("support").alias(m.name)
        if m.fn == "count":
            return F.col(f"{p}_c").alias(m.name)
        if m.fn == "distinct_approx":
            return F.hll_sketch_estimate(f"{p}_h").alias(m.name)
        n, exact = F.col(f"{p}_c"), _digits(types[m.column])
        unit = F.lit(Decimal(1).scaleb(-exact[1])) if exact else None
        if m.fn in ("sum", "avg") and exact:
            precision, scale = exact
            total = F.col(f"{p}_s0").cast("decimal(28,0)")
            for k in range(1, -(-precision // 6)):
                total = total + F.col(f"{p}_s{k}").cast("decimal(28,0)") * F.lit(Decimal(10 ** (6 * k)))
            value = (total.cast("decimal(28,0)") * unit).cast(f"decimal({precision + 10},{scale})")
            if m.fn == "avg":
                value = F.try_divide(value, n.cast("decimal(20,0)")).cast(f"decimal({precision + 4},{scale + 4})")
        elif m.fn == "sum":
            value = F.col(f"{p}_s")
        elif m.fn == "avg":
            value = F.try_divide(F.col(f"{p}_s").cast("double"), n)
        elif m.fn == "var":
            mean = F.try_divide(F.col(f"{p}_s").cast("double"), n)
            value = F.greatest(F.try_divide(F.col(f"{p}_q"), n) - mean * mean, F.lit(0.0))
        elif exact:
            value = F.when(n > 0, F.col(f"{p}_m").cast("decimal(19,0)") * unit).cast(f"decimal({exact[0]},{exact[1]})")
        else:
            value = F.col(f"{p}_m")
        return F.when(n > 0, value).alias(m.name)

    return [one(i, m) for i, m in enumerate(spec.measures)]


def direct(m: Measure) -> Column:
    """The measure as one aggregate over raw rows, for the declarative cube."""
    c = F.col(m.column) if m.column else F.lit(1)
    return {
        "count": F.count, "sum": F.sum, "min": F.min, "max": F.max, "avg": F.avg, "var": F.var_pop, "distinct_exact": F.countDistinct, "median": F.median,
        "distinct_approx": lambda x: F.hll_sketch_estimate(F.hll_sketch_agg(x)),
    }[m.fn](c).alias(m.name)
