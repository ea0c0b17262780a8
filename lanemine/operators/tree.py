"""Classification trees by gain ratio, and how attributes relate."""

from __future__ import annotations

import math
from collections import defaultdict
from statistics import NormalDist

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def stacked(df: DataFrame, features: list[str], *keep: str) -> DataFrame:
    """keep..., attr, value: one row for each feature of a row, inside the scan's stage."""
    return df.select(*keep, F.inline(F.array(*[F.struct(F.lit(f).alias("attr"), F.col(f).cast("string").alias("value")) for f in features])))


def _h(counts) -> float:
    n = sum(counts)
    return -sum(c / n * math.log2(c / n) for c in counts if c) if n else 0.0


def scores_of(table: dict[str, dict[str, dict[str, int]]]) -> dict[str, tuple[float, float, float]]:
    """attr -> (gain, split information, gain ratio), from attr -> value -> class -> rows."""
    out = {}
    for attr, values in table.items():
        total: dict[str, int] = defaultdict(int)
        for classes in values.values():
            for c, k in classes.items():
                total[c] += k
        n = sum(total.values())
        gain = _h(total.values()) - sum(sum(c.values()) / n * _h(c.values()) for c in values.values())
        info = _h([sum(c.values()) for c in values.values()])
        out[attr] = (gain, info, gain / info if info > 1e-12 else 0.0)
    return out


def attribute_scores(df: DataFrame, cls: str, features: list[str]) -> DataFrame:
    """attr, gain, split_info, gain_ratio of every attribute for the whole table: one aggregate, all inside the engine."""
    c = stacked(df, features, F.col(cls).cast("string").alias("c")).groupBy("attr", "value", "c").agg(F.count("*").alias("n"))
    total = df.groupBy(F.col(cls).cast("string").alias("c")).agg(F.count("*").alias("n")).agg(F.sum("n").alias("t"), F.sum(F.col("n") * F.log2("n")).alias("s"))
    by_value = c.groupBy("attr", "value").agg(F.sum("n").alias("m"), F.sum(F.col("n") * F.log2("n")).alias("s"))
    # H = log2(t) - sum(n log2 n) / t
    each = by_value.groupBy("attr").agg(F.sum(F.col("m") * F.log2("m")).alias("mm"), F.sum("s").alias("ss"))
    out = each.join(total)  # total is one row
    gain = (F.log2("t") - F.col("s") / F.col("t")) - (F.col("mm") - F.col("ss")) / F.col("t")
    info = F.log2("t") - F.col("mm") / F.col("t")
    return out.select("attr", F.round(gain, 6).alias("gain"), F.round(info, 6).alias("split_info"), F.round(F.when(info > 1e-9, gain / info).otherwise(0.0), 6).alias("gain_ratio"))


def threshold_scores(df: DataFrame, cls: str, attr: str) -> DataFrame:
    """value, gain of every binary split attr <= value: cumulative class counts over the sorted distinct values, of which a table has far fewer than rows."""
    from pyspark.sql import Window

    c = df.groupBy(F.col(attr).alias("value"), F.col(cls).cast("string").alias("c")).agg(F.count("*").alias("n"))
    classes = c.select("c").distinct()
    grid = c.select("value").distinct().join(classes).join(c, ["value", "c"], "left").fillna(0, ["n"])
    below = grid.withColumn("b", F.sum("n").over(Window.partitionBy("c").orderBy("value"))).withColumn("t", F.sum("n").over(Window.partitionBy("c")))
    xlog = lambda x: F.when(x > 0, x * F.log2(x)).otherwise(0.0)
    g = below.withColumn("a", F.col("t") - F.col("b")).groupBy("value").agg(F.sum("b").alias("nb"), F.sum("a").alias("na"), F.sum("t").alias("nt"), F.sum(xlog(F.col("b"))).alias("sb"), F.sum(xlog(F.col("a"))).alias("sa"), F.sum(xlog(F.col("t"))).alias("st"))
    parts = (xlog(F.col("nb")) - F.col("sb") + xlog(F.col("na")) - F.col("sa")) / F.col("nt")
    return g.where("na > 0").select("value", F.round(F.log2("nt") - F.col("st") / F.col("nt") - parts, 6).alias("gain"))


def _extra_errors(n: int, e: int, cf: float) -> float:
    """Errors added to e of n by the upper limit of the binomial error at confidence cf (normal approximation with the exact case of no error)."""
    if n == 0:
        return 0.0
    if e == 0:
        return n * (1 - cf ** (1 / n))
    if e + 0.5 >= n:
        return n - e
    z = NormalDist().inv_cdf(1 - cf)
    f = (e + 0.5) / n
    r = (f + z * z / (2 * n) + z * math.sqrt(f / n - f * f / n + z * z / (4 * n * n))) / (1 + z * z / n)
    return r * n - e


def grow_tree(df: DataFrame, cls: str, features: list[str], max_depth: int = 3, min_leaf: int = 2, prune_cf: float | None = 0.25, measure: str = "gain_ratio") -> list[dict]:
    """Nodes of a multiway tree: node, parent, attr (split here, or None), value (of the parent's split), cls, n, err.

    Each level is one aggregate over (node, attribute, value, class); rows are routed by a lookup of the small split table. Splits need at least two branches of min_leaf rows;
    among attributes of at least average gain the best ratio wins; pruning replaces a subtree when its expected errors are no fewer than a leaf's.
    """
    rows = df.select(*[F.col(f).cast("string").alias(f) for f in features], F.col(cls).cast("string").alias("_c"), F.lit(0).alias("_n"))
    nodes: dict[int, dict] = {}
    open_nodes, used = {0}, {0: set()}
    for depth in range(max_depth + 1):
        counts = stacked(rows, features, "_n", "_c").groupBy("_n", "attr", "value", "_c").agg(F.count("*").alias("k")).collect()  # nodes x bins x classes
        by: dict = defaultdict(lambda: defaultdict(lambda: defaultdict(lambda: defaultdict(int))))
        for r in counts:
            by[r._n][r.attr][r.value][r._c] += r.k
        splits = []
        for node in sorted(open_nodes):
            total: dict[str, int] = defaultdict(int)
            for classes in by[node][features[0]].values():
                for c, k in classes.items():
                    total[c] += k
            best = min(total, key=lambda c: (-total[c], c)) if total else None
            n = sum(total.values())
            me = nodes.setdefault(node, {"node": node, "parent": None, "value": None})
            me |= {"attr": None, "cls": best, "n": n, "err": n - total.get(best, 0), "children": []}
            if depth == max_depth or len(total) < 2:
                continue
            fit = {a: v for a, v in by[node].items() if a not in used[node] and sum(sum(c.values()) >= min_leaf for c in v.values()) >= 2}
            scores = {a: s for a, s in scores_of(fit).items() if s[0] > 1e-9}
            if not scores:
                continue
            mean = sum(s[0] for s in scores.values()) / len(scores)
            pick = max((a for a, s in scores.items() if s[0] >= mean - 1e-9), key=lambda a: (scores[a][2 if measure == "gain_ratio" else 0], a))
            me["attr"] = pick
            for value in sorted(fit[pick], key=str):
                child = 1 + max([*nodes, *(s[3] for s in splits)])
                splits.append((node, pick, value, child))
                nodes[child] = {"node": child, "parent": node, "value": value}
                me["children"].append(child)
                used[child] = used[node] | {pick}
        if not splits:
            break
        open_nodes = {s[3] for s in splits}
        rows = _routed(rows, splits, "_n")
    if prune_cf:
        _prune(nodes, 0, prune_cf)
    return [{k: v for k, v in nodes[i].items() if k != "children"} for i in _reachable(nodes)]


def _routed(rows: DataFrame, splits: list[tuple], node_col: str) -> DataFrame:
    """Rows moved to their child; the map from (node, value) to child is a literal, as large as the tree."""
    cases = None
    by_node: dict[int, list] = defaultdict(list)
    for node, attr, value, child in splits:
        by_node[node].append((attr, value, child))
    for node, branches in by_node.items():
        pairs = F.create_map(*[F.lit(x) for attr, value, child in branches for x in (str(value), child)])
        hit = F.when(F.col(node_col) == node, F.coalesce(pairs[F.coalesce(F.col(branches[0][0]), F.lit("None"))], F.col(node_col)))
        cases = hit if cases is None else cases.when(F.col(node_col) == node, F.coalesce(pairs[F.coalesce(F.col(branches[0][0]), F.lit("None"))], F.col(node_col)))
    return rows.withColumn(node_col, cases.otherwise(F.col(node_col)))


def _prune(nodes: dict[int, dict], at: int, cf: float) -> float:
    me = nodes[at]
    leaf = me["err"] + _extra_errors(me["n"], me["err"], cf)
    if not me["children"]:
        return leaf
    below = sum(_prune(nodes, c, cf) for c in me["children"])
    if leaf <= below + 0.1:
        me["attr"], me["children"] = None, []
        return leaf
    return below


def _reachable(nodes: dict[int, dict]) -> list[int]:
    out, todo = [], [0]
    while todo:
        n = todo.pop(0)
        out.append(n)
        todo += nodes[n]["children"]
    return out


def predict(tree: list[dict], df: DataFrame, features: list[str]) -> DataFrame:
    """+predicted: rows walk down the tree by expressions; a value no branch has stops at its node."""
    rows = df.withColumn("_node", F.lit(0))
    children: dict[int, list[dict]] = defaultdict(list)
    for n in tree:
        if n["parent"] is not None:
            children[n["parent"]].append(n)
    attr = {n["node"]: n["attr"] for n in tree}
    level = [0]
    casts = {f: F.col(f).cast("string") for f in features}
    plain = rows.withColumns({f"_s_{f}": c for f, c in casts.items()})
    while level:
        splits = [(p, f"_s_{attr[p]}", c["value"], c["node"]) for p in level for c in children[p]]
        if not splits:
            break
        plain = _routed(plain, splits, "_node")
        level = [s[3] for s in splits]
    names = F.create_map(*[F.lit(x) for n in tree for x in (n["node"], n["cls"])])
    return plain.withColumn("predicted", names[F.col("_node")]).drop("_node", *[f"_s_{f}" for f in features])


def accuracy(pred: DataFrame, cls: str) -> DataFrame:
    """n, correct, accuracy."""
    return pred.agg(F.count("*").alias("n"), F.count_if(F.col(cls) == F.col("predicted")).alias("correct")).withColumn("accuracy", F.round(F.try_divide("correct", "n"), 6))


def confusion(pred: DataFrame, cls: str) -> DataFrame:
    return pred.groupBy(F.col(cls).alias("actual"), "predicted").agg(F.count("*").alias("n"))


def evaluate(df: DataFrame, cls: str, features: list[str], protocol: str = "train", key: str = "tid", seed: int = 0, **options) -> DataFrame:
    """protocol, n, correct, accuracy: on the training rows, on a hashed third, or over ten hashed folds."""
    part = F.pmod(F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(seed), key)), 1, 8), 16, 10).cast("long"), F.lit(30))
    marked = df.withColumn("_f", part)
    if protocol == "train":
        runs = [(marked, marked)]
    elif protocol == "holdout":
        runs = [(marked.where("_f >= 10"), marked.where("_f < 10"))]
    else:
        runs = [(marked.where(F.pmod("_f", F.lit(10)) != k), marked.where(F.pmod("_f", F.lit(10)) == k)) for k in range(10)]
    out = None
    for train, test in runs:
        got = predict(grow_tree(train, cls, features, **options), test, features).select(F.col(cls), "predicted")
        out = got if out is None else out.union(got)
    return accuracy(out, cls).select(F.lit(protocol).alias("protocol"), "*")


def tree_table(spark, tree: list[dict]) -> DataFrame:
    return spark.createDataFrame([(n["node"], n["parent"], n["attr"], n["value"], n["cls"], n["n"], n["err"]) for n in tree], "node int, parent int, attr string, value string, cls string, n long, err long")


def attribute_dependence(df: DataFrame, a: str, b: str) -> DataFrame:
    """a, b, symmetric_uncertainty, pearson: how far two attributes tell of each other."""
    counts = df.groupBy(F.col(a).alias("x"), F.col(b).alias("y")).agg(F.count("*").alias("n"))
    xlog = F.sum(F.col("n") * F.log2("n"))
    both = counts.agg(F.sum("n").alias("t"), xlog.alias("xy"))
    x = counts.groupBy("x").agg(F.sum("n").alias("n")).agg(xlog.alias("sx"))
    y = counts.groupBy("y").agg(F.sum("n").alias("n")).agg(xlog.alias("sy"))
    r = df.agg(F.corr(F.col(a).cast("double"), F.col(b).cast("double")).alias("r"))
    one = both.join(x).join(y).join(r)  # one row each
    hx, hy, hxy = (F.log2("t") - F.col(c) / F.col("t") for c in ("sx", "sy", "xy"))
    return one.select(F.lit(a).alias("a"), F.lit(b).alias("b"), F.round(F.when(hx + hy > 0, 2 * (hx + hy - hxy) / (hx + hy)).otherwise(0.0), 6).alias("symmetric_uncertainty"), F.round("r", 6).alias("pearson"))


def ml_tree(df: DataFrame, cls: str, features: list[str], depth: int = 3) -> DataFrame:
    """n, correct, accuracy of the library's binary tree on the same discretized attributes."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import StringIndexer, VectorAssembler

    stages = [StringIndexer(inputCols=features, outputCols=[f"{f}_i" for f in features]), StringIndexer(inputCol=cls, outputCol="_y"), VectorAssembler(inputCols=[f"{f}_i" for f in features], outputCol="_x"), DecisionTreeClassifier(labelCol="_y", featuresCol="_x", impurity="entropy", maxDepth=depth)]
    got = Pipeline(stages=stages).fit(df).transform(df)
    return accuracy(got.select(F.col("_y").alias("y"), F.col("prediction").alias("predicted")), "y")
