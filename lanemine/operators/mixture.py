"""Mixture clustering by expectation-maximisation over numeric and nominal attributes."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.sources.tables import settled

FLOOR = 1e-3


@dataclass
class Mixture:
    """Weights, and for each cluster the mean and deviation of numeric attributes (standardised) and shares of nominal values."""

    numeric: list[str]
    nominal: dict[str, list[str]]
    centre: dict[str, float]
    scale: dict[str, float]
    weight: list[float]
    mean: list[dict[str, float]]
    std: list[dict[str, float]]
    share: list[dict[str, dict[str, float]]]
    loglik: list[float]


def _arrays(batch, m: Mixture):
    """Of an Arrow batch: rows x numeric attributes (standardised; nan where null), and for each nominal attribute the place of each row's value, -1 for others."""
    import numpy as np
    import pyarrow as pa
    import pyarrow.compute as pc

    x = np.empty((batch.num_rows, len(m.numeric)))
    for j, a in enumerate(m.numeric):
        x[:, j] = (pc.cast(batch.column(a), pa.float64()).to_numpy(zero_copy_only=False) - m.centre[a]) / m.scale[a]
    kinds = {a: pc.fill_null(pc.index_in(batch.column(a), pa.array(v, batch.column(a).type)), -1).to_numpy(zero_copy_only=False) for a, v in m.nominal.items()}
    return x, kinds


def _likelihoods(x, kinds, m: Mixture):
    """Log-likelihood of each row, and rows x clusters memberships, by log-sum-exp; nan for a row with a null number."""
    import numpy as np

    t = np.empty((len(x), len(m.weight)))
    for k, w in enumerate(m.weight):
        s = np.array([m.std[k][a] for a in m.numeric])
        z = (x - [m.mean[k][a] for a in m.numeric]) / s
        t[:, k] = math.log(max(w, 1e-300)) - np.log(s).sum() - 0.5 * math.log(2 * math.pi) * len(s) - 0.5 * np.einsum("ij,ij->i", z, z)
        for a, values in m.nominal.items():  # a value that was not there when fitting says nothing: the last place, which -1 reaches
            t[:, k] += np.array([*[math.log(m.share[k][a][v]) for v in values], 0.0])[kinds[a]]
    top = t.max(axis=1, keepdims=True)
    e = np.exp(t - top)
    total = e.sum(axis=1, keepdims=True)
    return top[:, 0] + np.log(total[:, 0]), e / total


def _totals(df: DataFrame, m: Mixture, members, weight: str | None = None, extra: tuple[str, ...] = ()):
    """Sums over the rows: number, log-likelihood, and for each cluster the memberships, and them times numbers, squares and nominal values.

    ``members`` gives log-likelihoods and memberships of a batch. Plain sums of so many products make code that Spark doesn't compile, so they are matrix
    products of batches in Python; a task hands one row of k x attributes sums to the driver."""
    cols = [*m.numeric, *m.nominal, *([weight] if weight else []), *extra]

    def run(batches):
        import numpy as np
        import pyarrow as pa

        sums, n, ll = 0.0, 0.0, 0.0
        for batch in batches:
            x, kinds = _arrays(batch, m)
            w = batch.column(weight).to_numpy(zero_copy_only=False).astype(float) if weight else np.ones(len(x))
            each, r = members(batch, x, kinds)
            n, known = n + w.sum(), ~np.isnan(x).any(axis=1)
            x, r, w, each = x[known], r[known] * w[known, None], w[known], each[known]
            ll += float(each @ w)
            flags = [(kinds[a][known, None] == np.arange(len(v))).astype(float) for a, v in m.nominal.items()]
            sums = sums + r.T @ np.hstack([np.ones((len(x), 1)), x, x * x, *flags])
        if n:
            yield pa.RecordBatch.from_pydict({"n": [n], "ll": [ll], "sums": [np.ravel(sums).tolist()]})

    import numpy as np

    got = df.select(*cols).mapInArrow(run, "n double, ll double, sums array<double>").collect()  # a row a task
    width = 1 + 2 * len(m.numeric) + sum(map(len, m.nominal.values()))
    return sum(r.n for r in got), math.fsum(r.ll for r in got), sum((np.array(r.sums) for r in got), np.zeros(len(m.weight) * width)).reshape(len(m.weight), width)


def _maximised(df: DataFrame, m: Mixture, weight: str | None = None, start: str | None = None) -> Mixture:
    """New parameters from memberships: one pass over the data. start: a column of clusters to begin with, instead of ``m``."""

    def members(batch, x, kinds):
        import numpy as np

        if start is None:
            return _likelihoods(x, kinds, m)
        return np.zeros(len(x)), (batch.column(start).to_numpy(zero_copy_only=False)[:, None] == np.arange(len(m.weight))).astype(float)

    n, ll, sums = _totals(df, m, members, weight, (start,) if start else ())
    d, n = len(m.numeric), max(1, n)
    out = Mixture(m.numeric, m.nominal, m.centre, m.scale, [], [], [], [], m.loglik + ([] if start else [ll]))
    for row in sums.tolist():
        out.weight.append(max(row[0] / n, 1e-12))
        nk = max(row[0], 1e-9)
        mu = [s / nk for s in row[1 : 1 + d]]
        out.mean.append(dict(zip(m.numeric, mu, strict=True)))
        out.std.append({a: max(FLOOR, math.sqrt(max(0.0, q / nk - c * c))) for a, c, q in zip(m.numeric, mu, row[1 + d : 1 + 2 * d], strict=True)})
        at, share = 1 + 2 * d, {}
        for a, values in m.nominal.items():
            share[a] = {v: (c + 1) / (nk + len(values)) for v, c in zip(values, row[at : at + len(values)], strict=True)}
            at += len(values)
        out.share.append(share)
    return out


def _cuts(df: DataFrame, attr: str, k: int) -> list[float]:
    return df.select(attr).stat.approxQuantile(attr, [i / k for i in range(1, k)], 0.01)


def em_cluster(df: DataFrame, numeric: list[str], nominal: list[str] = (), k: int = 9, max_iter: int = 30, tol: float = 1e-4, init: str = "hash", key: str = "tid", seed: int = 0, weight: str | None = None, cuts: list[float] | None = None) -> Mixture:
    """Soft clusters of diagonal normal densities and nominal shares. E and M steps are one pass; the driver holds k x attributes numbers.

    Every pass reads ``df``, so it should be settled. weight: how many equal rows a row stands for; ``cuts`` are then the bounds of a quantile start."""
    times = F.col(weight) if weight else F.lit(1)
    centre, scale = {}, {}
    row = df.agg(*[F.sum(F.when(F.col(a).isNotNull(), times)).alias(f"n_{a}") for a in numeric], *[F.sum(F.col(a) * times).alias(f"m_{a}") for a in numeric], *[F.collect_set(a).alias(f"v_{a}") for a in nominal]).first()
    centre = {a: (row[f"m_{a}"] or 0.0) / (row[f"n_{a}"] or 1) for a in numeric}
    off = df.agg(*[F.sum((F.col(a) - centre[a]) * (F.col(a) - centre[a]) * times).alias(a) for a in numeric]).first()
    scale = {a: math.sqrt((off[a] or 0.0) / (row[f"n_{a}"] or 1)) or 1.0 for a in numeric}
    m = Mixture(list(numeric), {a: sorted(row[f"v_{a}"]) for a in nominal}, centre, scale, [1 / k] * k, [{}] * k, [{}] * k, [{}] * k, [])
    if init == "kmeans":
        from pyspark.ml.clustering import KMeans
        from pyspark.ml.feature import VectorAssembler

        z = df.select(*df.columns, *[((F.col(a) - centre[a]) / scale[a]).alias(f"_z_{a}") for a in numeric])
        vec = VectorAssembler(inputCols=[f"_z_{a}" for a in numeric], outputCol="_v").transform(z)
        start = KMeans(k=k, seed=seed, featuresCol="_v", predictionCol="_k", **({"weightCol": weight} if weight else {})).fit(vec).transform(vec)
    elif init == "quantile" and k > 1:
        start = df.withColumn("_k", sum((F.when(F.col(numeric[0]) > c, 1).otherwise(0) for c in cuts or _cuts(df, numeric[0], k)), F.lit(0)))
    else:
        start = df.withColumn("_k", F.pmod(F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(seed), key)), 1, 8), 16, 10).cast("long"), F.lit(k)))
    m = _maximised(start, m, weight, "_k")
    for _ in range(max_iter):
        m = _maximised(df, m, weight)
        if len(m.loglik) > 1 and abs(m.loglik[-1] - m.loglik[-2]) < tol * abs(m.loglik[-2]):
            break
    return m


def memberships(df: DataFrame, m: Mixture) -> DataFrame:
    """+p (array of memberships), cluster (of the largest one); null for a row with a null number."""
    from pyspark.sql.types import ArrayType, DoubleType, IntegerType, StructField, StructType

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            x, kinds = _arrays(batch, m)
            _, r = _likelihoods(x, kinds, m)
            known = ~np.isnan(x).any(axis=1)
            flat = pa.array(np.ravel(r), mask=np.repeat(~known, r.shape[1]))
            p = pa.ListArray.from_arrays(pa.array(np.arange(0, r.size + 1, r.shape[1]), pa.int32()), flat)
            cluster = pa.array(np.where(known, np.nan_to_num(r).argmax(axis=1), 0).astype("int32"), mask=~known)
            yield pa.RecordBatch.from_arrays([*batch.columns, p, cluster], names=[*batch.schema.names, "p", "cluster"])

    return df.mapInArrow(run, StructType([*df.schema.fields, StructField("p", ArrayType(DoubleType())), StructField("cluster", IntegerType())]))


def log_likelihood(df: DataFrame, m: Mixture, weight: str | None = None) -> float:
    return _totals(df, m, lambda batch, x, kinds: _likelihoods(x, kinds, m), weight)[1]


def choose_k(df: DataFrame, numeric: list[str], nominal: list[str] = (), ks: tuple[int, ...] = (2, 3), folds: int = 3, key: str = "tid", **options) -> DataFrame:
    """k, held_out_loglik per row: cross-validated over hashed folds."""
    marked = settled(df.select(F.pmod(F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long"), F.lit(folds)).alias("_f"), *numeric, *nominal))
    # rows that are alike in all attributes count as one with a weight, which changes no sum
    alike = settled(marked.groupBy("_f", *numeric, *nominal).agg(F.count("*").alias("_n")))
    size = {r["_f"]: r.n for r in alike.groupBy("_f").agg(F.sum("_n").alias("n")).collect()}
    hashed = options.get("init", "hash") == "hash"
    rows = []
    for k in ks:
        total = 0.0
        for f in range(folds):
            other = marked.where(F.col("_f") != f)
            if hashed:  # starts by the key of each row, so rows stay apart
                m = em_cluster(df.where(F.pmod(F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long"), F.lit(folds)) != f), list(numeric), list(nominal), k, key=key, **options)
            else:
                cuts = _cuts(other, numeric[0], k) if options["init"] == "quantile" and k > 1 else None
                m = em_cluster(alike.where(F.col("_f") != f), list(numeric), list(nominal), k, weight="_n", cuts=cuts, **options)
            total += log_likelihood(alike.where(F.col("_f") == f), m, "_n")
        rows.append((k, total / max(sum(size.values()), 1)))
    return df.sparkSession.createDataFrame(rows, "k int, held_out_loglik double")


def cluster_profile(clustered: DataFrame, attrs: list[str]) -> DataFrame:
    """cluster, n, mean_*, std_*: rows of the most likely cluster."""
    aggs = [f(a).alias(f"{n}_{a}") for a in attrs for n, f in (("mean", F.avg), ("std", F.stddev_pop))]
    return clustered.groupBy("cluster").agg(F.count("*").alias("n"), *aggs)


def outlier_clusters(profile: DataFrame, min_miles: float = 3000, max_hours: float = 24) -> DataFrame:
    """Clusters that are far and fast on average."""
    return profile.where((F.col("mean_dist") > min_miles) & (F.col("mean_hours") < max_hours))


def haul_groups(profile: DataFrame, cut: float) -> DataFrame:
    """+haul: short or long by mean distance."""
    return profile.withColumn("haul", F.when(F.col("mean_dist") <= cut, "short").otherwise("long"))


def ml_mixture(df: DataFrame, numeric: list[str], k: int = 9, seed: int = 0) -> DataFrame:
    """cluster, n of the library's full-covariance mixture on the same attributes."""
    from pyspark.ml.clustering import GaussianMixture
    from pyspark.ml.feature import VectorAssembler

    # rows that are alike count as one with a weight: the likelihood that is fitted is the same, and a pass costs as many rows as there are different ones
    alike = settled(df.groupBy(*numeric).agg(F.count("*").alias("_n")))
    n = alike.agg(F.sum("_n")).first()[0] or 0
    mean = alike.agg(*[(F.sum(F.col(a) * F.col("_n")) / n).alias(a) for a in numeric]).first()
    dev = alike.agg(*[F.sqrt(F.sum((F.col(a) - mean[a]) * (F.col(a) - mean[a]) * F.col("_n")) / (n - 1)).alias(a) for a in numeric]).first()
    scaled = alike.select("_n", *[((F.col(a) - mean[a]) / (dev[a] or 1.0)).alias(a) for a in numeric])
    vec = VectorAssembler(inputCols=numeric, outputCol="_z").transform(scaled)
    got = GaussianMixture(k=k, seed=seed, featuresCol="_z", predictionCol="cluster", weightCol="_n").fit(vec).transform(vec)
    return got.groupBy("cluster").agg(F.sum("_n").alias("n"))
