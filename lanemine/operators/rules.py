"""Association rules over discretized rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.sources.tables import settled


def items_of(df: DataFrame, cols: list[str]) -> DataFrame:
    """items: sorted array of 'attribute=value', nulls left out."""
    return df.select(F.array_sort(F.array_compact(F.array(*[F.when(F.col(c).isNotNull(), F.concat(F.lit(f"{c}="), F.col(c))) for c in cols]))).alias("items"))


_BITS, _PACKED = 15, 4


def _packed(ids, k: int):
    """All k-subsets of a sorted array of item numbers, each packed in one long, inside the row."""
    if k == 1:
        return F.transform(ids, lambda x: x.cast("long"))
    return F.flatten(F.transform(ids, lambda x, i: F.transform(_packed(F.slice(ids, i + 2, F.size(ids)), k - 1), lambda s: F.shiftleft(x.cast("long"), _BITS * (k - 1)) + s)))


def _listed(ids, k: int):
    """All k-subsets of a sorted array of item numbers as arrays, inside the row."""
    if k == 1:
        return F.transform(ids, lambda x: F.array(x))
    return F.flatten(F.transform(ids, lambda x, i: F.transform(_listed(F.slice(ids, i + 2, F.size(ids)), k - 1), lambda s: F.concat(F.array(x), s))))


def joined_candidates(level: list[tuple[int, ...]]) -> list[tuple[int, ...]]:
    """Sets of one item more whose every subset of one item less is in ``level`` (sorted tuples)."""
    known, by_head, out = set(level), {}, []
    for s in sorted(level):
        by_head.setdefault(s[:-1], []).append(s[-1])
    for head, tails in by_head.items():
        for i, x in enumerate(tails):
            for y in tails[i + 1 :]:
                new = (*head, x, y)
                if all(new[:j] + new[j + 1 :] in known for j in range(len(new))):
                    out.append(new)
    return out


#: Up to so many candidates, a level is counted as columns of one aggregate without a shuffle of sets.
COUNTED_AT_ONCE = 400
_WORD = 62
#: Pairs of rows with up to so many items are written out, which is compiled; a loop over an array is interpreted.
_WIDEST = 24


def _counts_by_mask(kept: DataFrame, words: int, sets: list[tuple[int, ...]]) -> list[int]:
    """How many rows hold each set, by bit masks over the items, a hundred sets an aggregate."""
    out: list[int] = []
    for k in range(0, len(sets), 100):
        tests = []
        for items in sets[k : k + 100]:
            test = F.lit(True)
            for w in range(words):
                bits = sum(1 << (i % _WORD) for i in items if i // _WORD == w)
                if bits:
                    test &= F.col(f"m{w}").bitwiseAND(F.lit(bits)) == bits
            tests.append(F.count_if(test))
        out += list(kept.agg(*[t.alias(f"c{j}") for j, t in enumerate(tests)]).first())
    return out


def apriori(rows: DataFrame, min_support: float, max_len: int | None = None) -> DataFrame:
    """items, support: sets that at least that share of rows holds. rows: items (sorted). None: until a level is empty.

    Frequent items are numbered. Pairs, and levels of very many candidates, are counted as subsets made inside the row and packed in a long (kept as
    an array beyond four items or 32,767 frequent items): one hash aggregate with map-side sums and no self-join. From level 3 on, candidates are joined from the level
    below (the pattern table) and, up to ``COUNTED_AT_ONCE``, counted by bit masks in one aggregate that shuffles a row a task.
    """
    rows = settled(rows.select("items"))  # several passes read it; the view behind it is several joins
    n = rows.count()
    least = int(-(-round(min_support * n, 9) // 1))
    one = rows.select(F.explode("items").alias("i")).groupBy("i").agg(F.count("*").alias("support")).where(F.col("support") >= least)
    known = sorted((r.i, r.support) for r in one.collect())  # at most the number of bins
    spark = rows.sparkSession
    out = spark.createDataFrame([([i], s) for i, s in known], "items array<string>, support long")
    if len(known) < 2:
        return out
    label = [i for i, _ in known]
    names = F.array(*[F.lit(i) for i in label])
    kept = settled(rows.select(F.filter(F.transform("items", lambda x: F.array_position(names, x)), lambda p: p > 0).alias("ids")))
    widest = kept.agg(F.max(F.size("ids"))).first()[0]
    words, fits = -(-len(label) // _WORD), len(label) < 1 << _BITS
    masked = None
    level: list[tuple[int, ...]] = [(i,) for i in range(len(label))]
    k = 1
    while level and (max_len is None or k < max_len):
        k += 1
        wanted = joined_candidates(level) if k > 2 else None
        if wanted is not None and len(wanted) <= COUNTED_AT_ONCE:
            if not wanted:
                break
            if masked is None:
                bit = lambda w: F.aggregate("ids", F.lit(0).cast("long"), lambda a, p: a.bitwiseOR(F.when(F.floor((p - 1) / _WORD) == w, F.expr("1L") * F.pow(F.lit(2.0), (p - 1) % _WORD).cast("long")).otherwise(F.lit(0).cast("long"))))
                masked = settled(kept.select(*[bit(w).alias(f"m{w}") for w in range(words)]))
            found = [(s, c) for s, c in zip(wanted, _counts_by_mask(masked, words, wanted), strict=True) if c >= least]
        else:
            packed = k <= _PACKED and fits
            if k == 2 and packed and widest <= _WIDEST:
                subsets = F.array_compact(F.array(*[F.shiftleft(F.get("ids", F.lit(i)).cast("long"), _BITS) + F.get("ids", F.lit(j)) for j in range(widest) for i in range(j)]))
            else:
                subsets = _packed(F.col("ids"), k) if packed else _listed(F.col("ids"), k)
            sets = kept.where(F.size("ids") >= k).select(F.explode(subsets).alias("set"))
            counted = sets.groupBy("set").agg(F.count("*").alias("support")).where(F.col("support") >= least)
            at = F.array(*[F.shiftright("set", _BITS * j).bitwiseAND(F.lit((1 << _BITS) - 1)).cast("int") for j in range(k - 1, -1, -1)]) if packed else F.col("set")
            found = [(tuple(p - 1 for p in r.items_), r.support) for r in counted.select(at.alias("items_"), "support").collect()]
        if not found:
            break
        out = out.union(spark.createDataFrame([([label[i] for i in s], c) for s, c in found], "items array<string>, support long"))
        level = [s for s, _ in found]
    return out


def fp_itemsets(rows: DataFrame, min_support: float, max_len: int | None = None) -> DataFrame:
    """The same sets from the library's FP-growth."""
    from pyspark.ml.fpm import FPGrowth

    found = FPGrowth(itemsCol="items", minSupport=min_support).fit(rows).freqItemsets
    return (found if max_len is None else found.where(F.size("items") <= max_len)).select(F.array_sort("items").alias("items"), F.col("freq").alias("support"))


def rules(itemsets: DataFrame, min_conf: float) -> DataFrame:
    """lhs (array), rhs (one item), support, lhs_support, rhs_support, confidence."""
    s = itemsets
    split = s.where(F.size("items") > 1).select("items", "support", F.explode("items").alias("rhs")).withColumn("lhs", F.array_remove("items", F.col("rhs")))
    found = split.join(s.select(F.col("items").alias("lhs"), F.col("support").alias("lhs_support")), "lhs").join(s.where(F.size("items") == 1).select(F.col("items")[0].alias("rhs"), F.col("support").alias("rhs_support")), "rhs")
    return found.withColumn("confidence", F.col("support") / F.col("lhs_support")).where(F.col("confidence") >= min_conf).select("lhs", "rhs", "support", "lhs_support", "rhs_support", "confidence")


def rule_measures(found: DataFrame, n: int) -> DataFrame:
    """+lift, leverage, conviction."""
    p = F.col("rhs_support") / F.lit(n)
    return found.withColumns({"lift": F.col("confidence") / p, "leverage": F.col("support") / F.lit(n) - F.col("lhs_support") / F.lit(n) * p, "conviction": F.try_divide(1 - p, 1 - F.col("confidence"))})
