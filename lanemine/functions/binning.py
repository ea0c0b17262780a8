"""Interval bins: equal width, equal frequency, explicit cuts; all closed on the right."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Bins:
    """Upper bounds of the bins of one attribute but the last, ascending; values at or below ``cuts[k]`` and above ``cuts[k - 1]`` are in bin k."""

    attr: str
    cuts: tuple[float, ...]
    lo: float | None = None
    width: int | None = None
    n: int = 0


def width_bins(attr: str, lo: int, hi: int, n: int) -> Bins:
    """n bins of one integer width that cover lo..hi."""
    w = max(1, -(-(hi - lo) // n))
    return Bins(attr, tuple(lo + w * (k + 1) for k in range(n - 1)), lo, w, n)


def fit_bins(df: DataFrame, attrs: dict[str, int], method: str = "width", cuts: dict[str, list[float]] | None = None, error: float = 0.0) -> dict[str, Bins]:
    """attr -> Bins; attrs: attr -> number of bins. One aggregate for all attributes, so one pass.

    method 'frequency' takes exact percentiles (error > 0: a bounded quantile sketch, for very large inputs).
    """
    if method == "cuts":
        return {a: Bins(a, tuple(sorted(cuts[a])), n=len(cuts[a]) + 1) for a in attrs}
    if method == "width":
        row = df.agg(*[f(a).alias(f"{a}_{k}") for a in attrs for k, f in (("lo", F.min), ("hi", F.max))]).first()
        return {a: width_bins(a, int(row[f"{a}_lo"] or 0), int(row[f"{a}_hi"] or 0), n) for a, n in attrs.items()}
    shares = {a: [k / n for k in range(1, n)] for a, n in attrs.items()}
    if error:
        found = {a: df.stat.approxQuantile(a, q, error) for a, q in shares.items()}
    else:
        row = df.agg(*[F.expr(f"percentile_disc({q}) WITHIN GROUP (ORDER BY {a})").alias(f"{a}_{k}") for a, qs in shares.items() for k, q in enumerate(qs)]).first()
        found = {a: [row[f"{a}_{k}"] for k in range(len(qs))] for a, qs in shares.items()}
    return {a: Bins(a, tuple(dict.fromkeys(v)), n=len(set(v)) + 1) for a, v in found.items()}


def bin_of(bins: Bins, col: Column | None = None) -> Column:
    """The bin number as an expression inside code generation."""
    x = F.col(bins.attr) if col is None else col
    if bins.width is not None:
        return F.least(F.greatest(F.floor((x - F.lit(int(bins.lo)) + (bins.width - 1)) / bins.width) - 1, F.lit(0)), F.lit(bins.n - 1)).cast("int")
    out = F.lit(len(bins.cuts))
    for k in range(len(bins.cuts) - 1, -1, -1):
        out = F.when(x <= bins.cuts[k], k).otherwise(out)
    return F.when(x.isNotNull(), out).cast("int")


def apply_bins(df: DataFrame, bins: dict[str, Bins], suffix: str = "_bin") -> DataFrame:
    return df.withColumns({f"{a}{suffix}": bin_of(b) for a, b in bins.items()})


def bin_text(bins: Bins) -> list[str]:
    """Interval notation of each bin, open-ended at both sides: (-inf-20], (20-40], (40-inf)."""
    ends = ["-inf", *[f"{c:g}" for c in bins.cuts], "inf"]
    return [f"({a}-{b}" + (")" if b == "inf" else "]") for a, b in zip(ends, ends[1:], strict=False)]


def bin_label(bins: Bins, number: Column) -> Column:
    return F.element_at(F.array(*[F.lit(t) for t in bin_text(bins)]), number + 1)


def bins_table(spark, bins: dict[str, Bins]) -> DataFrame:
    """attr, bin, label: the small table of all intervals."""
    return spark.createDataFrame([(a, k, t) for a, b in bins.items() for k, t in enumerate(bin_text(b))], "attr string, bin int, label string")


def discretize(df: DataFrame, cols: list[str], n: int = 10, method: str = "width") -> DataFrame:
    """Each column replaced by the text of its interval."""
    bins = fit_bins(df, dict.fromkeys(cols, n), method)
    return df.withColumns({c: bin_label(b, bin_of(b)) for c, b in bins.items()})


#: Bounds fitted on the full view, so that slices stay comparable.
WEIGHT_7 = width_bins("wt", 20, 50_000, 7)
WEIGHT_10 = width_bins("wt", 20, 50_000, 10)


def width_sql(x: str, lo: int | str, w: int | str, n: int) -> str:
    return f"CAST(least(greatest(({x} - {lo} + {w} - 1) // {w} - 1, 0), {n - 1}) AS INTEGER)"
