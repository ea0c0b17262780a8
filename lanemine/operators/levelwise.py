"""Frequent connected subgraphs over a set of graph transactions, level by level."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lanemine.operators import growth
from lanemine.operators.canon import canonical_code, matches, parse, name_shapes, pattern_columns, to_text, with_codes
from lanemine.operators.support import Support, support_mni, support_transactions
from lanemine.sources.tables import settled


def undirected(edges: DataFrame) -> DataFrame:
    return edges.withColumns({"src": F.least("src", "dst"), "dst": F.greatest("src", "dst")})


def frequent_edges(edges: DataFrame, support: int, gid: list[str], vertex_label: str = "uniform", by: list[str] | None = None) -> DataFrame:
    """by..., key columns, support: labelled edges that enough graph transactions hold."""
    key = ["elabel"] if vertex_label == "uniform" else ["src", "dst", "elabel"]
    return edges.select(*(by or []), *key, *gid).distinct().groupBy(*(by or []), *key).agg(F.count("*").alias("support")).where(F.col("support") >= support)


def candidates(codes: list[str], labels: list[int], directed: bool) -> dict[str, set[str]]:
    """Codes of one edge more whose every connected sub-pattern of one edge less is frequent, with these. Works on the small pattern table."""
    known, out, failed = set(codes), {}, set()
    for code in codes:
        edges = parse(code)
        n = 1 + max(max(s, d) for s, d, _ in edges)
        for s, d in itertools.permutations(range(n + 1), 2):
            for label in labels:
                if (s, d, label) in edges:
                    continue
                grown = [*edges, (s, d, label)]
                new = canonical_code(to_text(grown), directed)
                if new in out or new in failed:
                    continue
                subs = {canonical_code(to_text(sub), directed) for sub in _connected_parts(grown)}
                if subs <= known:
                    out[new] = subs
                else:
                    failed.add(new)
    return out


def transaction_lists(held: DataFrame, wanted: dict[str, set[str]], scope: list[str], by: list[str], least: int) -> DataFrame:
    """scope..., code: graph transactions that hold all sub-patterns of a candidate, where they are enough for it to be frequent.

    The intersection of the sub-patterns' transaction lists, as a join with the candidate table and a count. held: scope..., code."""
    spark = held.sparkSession
    table = spark.createDataFrame([(c, s, len(subs)) for c, subs in sorted(wanted.items()) for s in sorted(subs)], "candidate string, code string, parts int")
    both = held.select(*scope, "code").distinct().join(table, "code").groupBy(*scope, "candidate", "parts").agg(F.count("*").alias("n")).where("n = parts")
    both = settled(both.select(*scope, F.col("candidate").alias("code")))
    enough = both.groupBy(*by, "code").agg(F.count("*").alias("n")).where(F.col("n") >= least).select(*by, "code")
    return both.join(enough, [*by, "code"], "left_semi")


def _connected_parts(edges: list) -> list[list]:
    """The connected sub-patterns of one edge less, renumbered."""
    out = []
    for i in range(len(edges)):
        rest = edges[:i] + edges[i + 1 :]
        seen, todo = {rest[0][0]}, [rest[0][0]]
        while todo:
            v = todo.pop()
            for s, d, _ in rest:
                for a, b in ((s, d), (d, s)):
                    if a == v and b not in seen:
                        seen.add(b)
                        todo.append(b)
        used = sorted({x for s, d, _ in rest for x in (s, d)})
        if len(seen) == len(used):
            out.append([(used.index(s), used.index(d), label) for s, d, label in rest])
    return out


def two_edge_counts(edges: DataFrame, scope: list[str], directed: bool = True) -> DataFrame:
    """scope..., code, n: embeddings of every pattern of two edges, counted from degrees and not listed: a hub of n spokes holds n (n - 1) / 2 of them.

    edges: simple, without loops. Pairs that meet at a vertex are products of its degrees by direction and label; pairs that share both ends were counted at each
    of them, so they are taken off there and counted as patterns of their own."""
    ends = growth.adjacency(edges, scope).withColumn("t", F.struct("out", "elabel"))
    degree = settled(ends.groupBy(*scope, "v", "t").agg(F.count("*").alias("c")))
    here, there = (degree.withColumnsRenamed({"t": f"t{i}", "c": f"c{i}"}) for i in (1, 2))
    met = here.join(there, [*scope, "v"]).where("t1 <= t2").withColumn("n", F.when(F.col("t1") == F.col("t2"), F.expr("c1 * (c1 - 1) div 2")).otherwise(F.col("c1") * F.col("c2")))
    both = edges.select(*scope, F.least("src", "dst").alias("u"), F.greatest("src", "dst").alias("w"), F.struct((F.col("src") < F.col("dst")).alias("out"), "elabel").alias("t"))
    twice = both.join(both.groupBy(*scope, "u", "w").agg(F.count("*").alias("k")).where("k > 1").drop("k"), [*scope, "u", "w"], "left_semi")
    first, second = (twice.withColumnRenamed("t", f"t{i}") for i in (1, 2))
    twice = settled(first.join(second, [*scope, "u", "w"]).where("t1 < t2").select(*scope, "t1", "t2"))
    # seen from the other end each direction is the other one
    turned = twice.select(*scope, *[F.struct((~F.col(f"{t}.out")).alias("out"), F.col(f"{t}.elabel").alias("elabel")).alias(t) for t in ("t1", "t2")])
    off = twice.union(turned).select(*scope, F.least("t1", "t2").alias("t1"), F.greatest("t1", "t2").alias("t2"), F.lit(-1).cast("long").alias("n"))
    lane = lambda t, far: F.when(F.col(f"{t}.out"), F.concat(F.lit(f"0-{far}-"), F.col(f"{t}.elabel"))).otherwise(F.concat(F.lit(f"{far}-0-"), F.col(f"{t}.elabel")))
    raw = lambda far: F.concat_ws(";", lane("t1", 1), lane("t2", far)).alias("raw")
    meet = met.select(*scope, "t1", "t2", "n").union(off).groupBy(*scope, "t1", "t2").agg(F.sum("n").alias("n")).where("n > 0").select(*scope, raw(2), "n")
    counts = settled(meet.union(twice.select(*scope, raw(1), F.lit(1).cast("long").alias("n"))))
    return name_shapes(counts, directed).groupBy(*scope, "code").agg(F.sum("n").alias("n"))


#: Patterns of two edges are counted with whole graph transactions in a task, up to so many edges in one and so many labels in all; a task takes some ``TASK_ROWS`` edges.
TASK_EDGES, TASK_LABELS, TASK_ROWS = 1_000_000, 64, 250_000


def _packed(*cols):
    """One long for each row of several columns (values from 0 on, how many there are), in the order of the rows, and their bound."""
    import numpy as np

    out, size = cols[0]
    for x, n in cols[1:]:
        if size * n >= 1 << 62:
            out = np.unique(out, return_inverse=True)[1]
            size = len(out)
        out, size = out * n + x, size * n
    return out, size


def _pairs_of(at, step: int):
    """Rows i, j of each pair of rows of one place, j at least ``step`` after i; rows of a place lie together."""
    import numpy as np

    i = np.arange(len(at))
    while len(i):
        i = i[i + step < len(at)]
        i = i[at[i] == at[i + step]]
        yield i, i + step
        step += 1


def _small_patterns(part, scope: list[str], by: list[str], directed: bool, max_embeddings: int | None):
    """by..., code, support, truncated: patterns of one and two edges of whole graph transactions (a pandas table), by the sums of ``two_edge_counts``."""
    import numpy as np
    import pandas as pd

    g = part.groupby(scope, sort=False, dropna=False).ngroup().to_numpy()
    ng, first = int(g.max()) + 1, np.unique(g, return_index=True)[1]
    ids, names = pd.factorize(np.concatenate([part["src"].to_numpy(), part["dst"].to_numpy()]))
    lab, labels = pd.factorize(part["elabel"])
    nv, nl = len(names), len(labels)
    s, d = ids[: len(part)].astype(np.int64), ids[len(part) :].astype(np.int64)
    # each edge once
    key = _packed((g, ng), (s + 1, nv + 1), (d + 1, nv + 1), (lab.astype(np.int64), nl))[0]
    once = np.unique(key, return_index=True)[1]
    g, s, d, lab = g[once], s[once], d[once], lab[once].astype(np.int64)
    kinds = 2 * nl  # out by label, then in by label
    codes: dict[str, int] = {}
    number = lambda raw: codes.setdefault(canonical_code(raw, directed), len(codes))
    lane = lambda t, far: f"0-{far}-{labels[t]}" if t < nl else f"{far}-0-{labels[t - nl]}"

    def summed(rows: list):
        """Distinct values of the first column and the sums of the second over them."""
        x, n = (np.concatenate(c) if c else np.zeros(0, np.int64) for c in (list(zip(*rows, strict=True)) or [(), ()]))
        x, at = np.unique(x, return_inverse=True)
        out = np.zeros(len(x), np.int64)
        np.add.at(out, at, n)
        return x, out

    def coded(rows: list, of):
        """graph transaction, code, n from keys of a graph transaction and two kinds of ends."""
        x, n = summed(rows)
        x, n = x[n > 0], n[n > 0]
        two, at = np.unique(x % (kinds * kinds), return_inverse=True)
        named = np.array([number(of(int(t) // kinds, int(t) % kinds)) for t in two], np.int64)
        return x // (kinds * kinds), named[at], n

    pair = lambda g, t, u: (g * kinds + np.minimum(t, u)) * kinds + np.maximum(t, u)
    # degrees by kind, and their products at each vertex
    eg, ev, et = np.concatenate([g, g]), np.concatenate([s, d]), np.concatenate([lab, lab + nl])
    known = ev >= 0
    eg, ev, et = eg[known], ev[known], et[known]
    _, at, c = np.unique(_packed((eg, ng), (ev, nv), (et, kinds))[0], return_index=True, return_counts=True)
    place, eg, et = _packed((eg[at], ng), (ev[at], nv))[0], eg[at], et[at]
    met = []
    for i, j in _pairs_of(place, 0):
        met.append(summed([(pair(eg[i], et[i], et[j]), np.where(i == j, c[i] * (c[i] - 1) // 2, c[i] * c[j]))]))
    # pairs that share both ends were counted at each of them
    known = (s >= 0) & (d >= 0)
    eg, u, w, et = g[known], np.minimum(s, d)[known], np.maximum(s, d)[known], np.where(s < d, lab, lab + nl)[known]
    at = np.argsort(_packed((eg, ng), (u, nv), (w, nv), (et, kinds))[0])
    place, eg, et = _packed((eg[at], ng), (u[at], nv), (w[at], nv))[0], eg[at], et[at]
    twice = []
    for i, j in _pairs_of(place, 1):
        one = np.ones(len(i), np.int64)
        twice.append((pair(eg[i], et[i], et[j]), one))
        met += [(twice[-1][0], -one), (pair(eg[i], (et[i] + nl) % kinds, (et[j] + nl) % kinds), -one)]
    single = np.array([number(f"0-1-{x}") for x in labels], np.int64)
    found = [(g, single[lab], np.ones(len(g), np.int64)), coded(met, lambda t, u: f"{lane(t, 1)};{lane(u, 2)}"), coded(twice, lambda t, u: f"{lane(t, 1)};{lane(u, 1)}")]
    x, n = summed([(gid * len(codes) + code, n) for gid, code, n in found])
    out = part.iloc[first[x // len(codes)]][by].assign(code=np.array(list(codes))[x % len(codes)], truncated=n > max_embeddings if max_embeddings else False)
    return out.groupby([*by, "code"], sort=False, dropna=False).agg(support=("truncated", "size"), truncated=("truncated", "any")).reset_index()


def _two_edge_patterns(edges: DataFrame, support: Support | int, gid: list[str], by: list[str], directed: bool, max_embeddings: int | None) -> DataFrame | None:
    """by..., code, support, truncated of frequent patterns of one and two edges, counted with whole graph transactions in a task: one shuffle of the edges.

    None where a graph transaction or the labels are too many for a task, or where there are loops."""
    scope = [*by, *gid]
    held = settled(edges.groupBy(*scope, "elabel").agg(F.count("*").alias("n"), F.coalesce(F.bool_or(F.col("src") == F.col("dst")), F.lit(False)).alias("loop")))
    size = held.groupBy(*scope).agg(F.sum("n").alias("n")).agg(F.max("n").alias("most"), F.sum("n").alias("total"), F.count("*").alias("graphs")).first()
    base = held.select(*gid).distinct().count() if isinstance(support, Support) and support.abs is None else 0
    least = support.of(base) if isinstance(support, Support) else support
    frequent = settled(held.groupBy(*by, "elabel").agg(F.count("*").alias("support"), F.bool_or("loop").alias("loop")).where(F.col("support") >= least))
    kinds = frequent.agg(F.count_distinct("elabel").alias("n"), F.bool_or("loop").alias("loop")).first()
    if (size.most or 0) > TASK_EDGES or kinds.n > TASK_LABELS or kinds.loop:
        return None
    kept = edges.select(*scope, "src", "dst", "elabel").join(frequent.select(*by, "elabel"), [*by, "elabel"], "left_semi")

    def count(batches):
        import pyarrow as pa

        batches = [b for b in batches if b.num_rows]
        if batches:
            table = pa.Table.from_batches(batches)
            shape = pa.schema([*(table.schema.field(c) for c in by), ("code", pa.string()), ("support", pa.int64()), ("truncated", pa.bool_())])
            yield pa.RecordBatch.from_pandas(_small_patterns(table.to_pandas(), scope, by, directed, max_embeddings), shape, preserve_index=False)

    types = {f.name: f.dataType.simpleString() for f in edges.schema.fields}
    schema = ", ".join([*(f"`{c}` {types[c]}" for c in by), "code string, support long, truncated boolean"])
    parts = kept.repartition(max(1, -(-(size.total or 0) // TASK_ROWS)), *scope).mapInArrow(count, schema)
    return settled(parts.groupBy(*by, "code").agg(F.sum("support").alias("support"), F.bool_or("truncated").alias("truncated")).where(F.col("support") >= least))


def frequent_subgraphs(edges: DataFrame, support: Support | int, max_edges: int = 3, gid: list[str] | None = None, by: list[str] | None = None, directed: bool = True, strategy: str = "grow", vertex_label: str = "uniform", max_embeddings: int | None = None, keep_embeddings: bool = False):
    """by..., code, nv, ne, support, truncated: connected patterns up to ``max_edges`` edges; with keep_embeddings also the last level's embeddings.

    edges: by..., gid..., src, dst, elabel. 'grow' extends every embedding. 'join' merges patterns of the level below to candidates, intersects the transaction
    lists of their sub-patterns, and extends embeddings only in graph transactions that some candidate may still be frequent by. ``max_embeddings`` bounds embeddings for each graph transaction and code and sets ``truncated``
    instead of failing; None keeps all. Pairs as the last level are counted and not listed, so their bound cuts nothing and only names what is above it. Between levels only the pattern table comes to the driver.
    """
    gid, by = gid or ["gid"], by or []
    scope = [*by, *gid]
    if vertex_label == "location" and 1 < max_edges < 4 and not (by or max_embeddings or keep_embeddings):
        simple = settled((edges if directed else undirected(edges)).select(*gid, "src", "dst", "elabel").distinct())
        n = simple.select(*gid).distinct().count()
        least = support.of(n) if isinstance(support, Support) else support
        key = ["src", "dst", "elabel"]
        kept = settled(simple.groupBy(*key).agg(F.count("*").alias("support")).where(F.col("support") >= least))
        if _masks_pay(simple, kept, gid, n):
            found = _by_masks(simple.join(kept.select(*key), key, "left_semi"), gid, n, least, max_edges, F.concat_ws("-", "src", "dst", "elabel"))
            return pattern_columns(found.select(F.array_join("lanes", ";").alias("code"), "support", F.lit(False).alias("truncated")))
    if max_edges == 2 and strategy == "grow" and vertex_label == "uniform" and not keep_embeddings:
        found = _two_edge_patterns(edges if directed else undirected(edges), support, gid, by, directed, max_embeddings)
        if found is not None:
            return pattern_columns(found)
    edges = growth.with_ids(edges if directed else undirected(edges), scope).dropDuplicates([*scope, "eid"])
    base = edges.select(*gid).distinct().count() if isinstance(support, Support) and support.abs is None else 0
    least = support.of(base) if isinstance(support, Support) else support
    frequent = frequent_edges(edges, least, gid, vertex_label, by)
    key = [*by, *(["elabel"] if vertex_label == "uniform" else ["src", "dst", "elabel"])]
    edges = settled(edges.join(frequent, key, "left_semi"))
    counts_pairs = max_edges == 2 and strategy == "grow" and vertex_label == "uniform" and not keep_embeddings and edges.where("src = dst").isEmpty()
    adj, emb = growth.adjacency(edges, scope), growth.seed(edges, scope)
    levels: list[DataFrame] = []
    for size in range(1, max_edges + 1):
        lists = None
        if strategy == "join" and size > 1 and vertex_label == "uniform":
            labels = [r.elabel for r in frequent.select("elabel").distinct().collect()]
            wanted = candidates([r.code for r in levels[-1].select("code").distinct().collect()], labels, directed)
            if not wanted:
                break
            lists = settled(transaction_lists(emb, wanted, scope, by, least))
            emb = emb.join(lists.select(*scope).distinct(), scope, "left_semi")
        if size == 2 and counts_pairs:
            cut = F.col("n") > max_embeddings if max_embeddings else F.lit(False)
            pairs = two_edge_counts(edges, scope, directed).groupBy(*by, "code").agg(F.count("*").alias("support"), F.bool_or(cut).alias("truncated"))
            levels.append(settled(pairs.where(F.col("support") >= least)))
            break
        if size > 1:
            emb = growth.extend(emb, adj, scope)
        coded = with_codes(emb, directed, vertex_label)
        if lists is not None:
            coded = coded.join(lists, [*scope, "code"], "left_semi")
        cut = F.lit(False)
        if max_embeddings:
            w = Window.partitionBy(*scope, "code")
            coded = coded.withColumn("k", F.row_number().over(w.orderBy("eids"))).withColumn("n", F.count("*").over(w)).where(F.col("k") <= max_embeddings)
            cut = F.col("n") > max_embeddings
        coded = settled(coded.withColumn("cut", cut).select(*scope, "eids", "vids", "shape", "code", "cut"))
        counted = support_transactions(coded, gid, by).where(F.col("support") >= least)
        flags = coded.groupBy(*by, "code").agg(F.bool_or("cut").alias("truncated"))
        counted = settled(counted.join(flags, [*by, "code"]))
        if counted.isEmpty():
            break
        levels.append(counted)
        emb = coded.join(counted, [*by, "code"], "left_semi")
    if not levels:
        levels = [counted]
    out = levels[0]
    for level in levels[1:]:
        out = out.union(level)
    out = pattern_columns(out)
    return (out, emb) if keep_embeddings else out


#: Up to so many graph transactions, a lane may carry a bit for each.
MASK_BITS = 4096


def _by_masks(simple: DataFrame, gid: list[str], n: int, least: int, max_edges: int, name) -> DataFrame:
    """lanes, ne, support, hub of connected sets of up to three lanes. A lane carries a bit for each graph transaction that holds it, so the support of a set is the
    number of bits its lanes share: sets are made once over the whole table instead of once a transaction, and nothing is grouped.

    Lanes are numbered in the order of their names. A triple is made from the least of its connected pairs; that pair is frequent if the triple is."""
    words = max(1, -(-n // 64))
    bits = simple.select(*gid).distinct().withColumn("g", F.row_number().over(Window.orderBy(*gid)) - 1)  # at most MASK_BITS rows
    word = lambda i: F.coalesce(F.bit_or(F.when(F.expr(f"g div 64 = {i}"), F.expr("shiftleft(1L, cast(g % 64 as int))"))), F.lit(0).cast("long")).alias(f"m{i}")
    kept = simple.join(F.broadcast(bits), gid).groupBy("src", "dst", "elabel").agg(F.count("*").alias("support"), *[word(i) for i in range(words)]).where(F.col("support") >= least)
    lanes = settled(kept.withColumn("lane", name).orderBy("lane").withColumn("id", F.monotonically_increasing_id()))
    out = lanes.select(F.array("lane").alias("lanes"), F.lit(1).alias("ne"), "support", F.lit(True).alias("hub"))
    if max_edges < 2:
        return out
    few = F.broadcast if lanes.count() <= 100_000 else lambda df: df

    def named(x: str) -> DataFrame:
        return lanes.select(F.col("id").alias(x), F.col("src").alias(f"{x}s"), F.col("dst").alias(f"{x}d"), F.col("lane").alias(f"{x}l"), *[F.col(f"m{i}").alias(f"{x}{i}") for i in range(words)])

    def shared(x: str, y: str):
        return sum((F.bit_count(F.col(f"{x}{i}").bitwiseAND(F.col(f"{y}{i}"))) for i in range(1, words)), F.bit_count(F.col(f"{x}0").bitwiseAND(F.col(f"{y}0")))).cast("long")

    def touch(x: str, y: str):
        return F.col(f"{x}s").isin(F.col(f"{y}s"), F.col(f"{y}d")) | F.col(f"{x}d").isin(F.col(f"{y}s"), F.col(f"{y}d"))

    def at_ends(df: DataFrame, *cols: str) -> DataFrame:
        return df.withColumn("v", F.explode(F.array_distinct(F.array(*cols))))

    def first_at(x: str, *near: str):
        """v is the least of the vertices ``near`` that lane x touches."""
        far = F.when(F.col(f"{x}s") == F.col("v"), F.col(f"{x}d")).otherwise(F.col(f"{x}s"))
        return ~((far < F.col("v")) & far.isin(*[F.col(c) for c in near]))

    tasks = lambda df, rows: df.repartition(max(1, -(-df.count() // rows)))
    pairs = at_ends(tasks(named("a"), 200), "as", "ad").join(few(at_ends(named("b"), "bs", "bd")), "v").where((F.col("a") < F.col("b")) & first_at("b", "as", "ad"))
    pairs = pairs.withColumn("support", shared("a", "b")).where(F.col("support") >= least)
    pairs = settled(pairs.select("a", "b", "as", "ad", "bs", "bd", "al", "bl", "support", *[F.col(f"a{i}").bitwiseAND(F.col(f"b{i}")).alias(f"p{i}") for i in range(words)]))
    same = lambda *cols: sum(((F.col(cols[0]) == F.col(c)).cast("int") for c in cols[2:]), (F.col(cols[0]) == F.col(cols[1])).cast("int")) == len(cols) - 1
    out = out.union(pairs.select(F.array("al", "bl"), F.lit(2), "support", same("as", "bs") | same("ad", "bd")))
    if max_edges < 3:
        return out
    grown = at_ends(tasks(pairs, 20_000).drop("support"), "as", "ad", "bs", "bd").join(few(at_ends(named("c"), "cs", "cd")), "v")
    grown = grown.where((F.col("c") > F.col("a")) & (F.col("c") != F.col("b")) & first_at("c", "as", "ad", "bs", "bd") & ((F.col("c") > F.col("b")) | ~touch("a", "c")))
    grown = grown.withColumn("support", shared("p", "c")).where(F.col("support") >= least)
    in_order = F.when(F.col("c") > F.col("b"), F.array("al", "bl", "cl")).otherwise(F.array("al", "cl", "bl"))
    return out.union(grown.select(in_order, F.lit(3), "support", same("as", "bs", "cs") | same("ad", "bd", "cd")))


def _masks_pay(simple: DataFrame, kept: DataFrame, gid: list[str], n: int) -> bool:
    """Whether pairs of frequent lanes, by all words of a mask, are fewer than such pairs in each graph transaction."""
    pairs = lambda df, scope: df.withColumn("v", F.explode(F.array_distinct(F.array("src", "dst")))).groupBy(*scope, "v").agg(F.count("*").alias("c")).agg(F.sum(F.col("c") * F.col("c"))).first()[0] or 0
    return n <= MASK_BITS and pairs(kept, []) * max(1, -(-n // 64)) <= pairs(simple.join(kept.select("src", "dst", "elabel"), ["src", "dst", "elabel"], "left_semi"), gid)


def lane_sets_with_hubs(edges: DataFrame, support: Support | int, max_edges: int = 3, gid: list[str] | None = None) -> DataFrame:
    """lanes, ne, support of ``frequent_lane_sets``, and hub: whether all lanes leave, or all reach, one place."""
    got = frequent_lane_sets(edges, support, max_edges, gid, hubs=True)
    if "hub" in got.columns:
        return got
    ends = lambda sep, at: F.size(F.array_distinct(F.transform("lanes", lambda x: F.split(F.split(x, "#")[0], sep)[at])))
    return got.withColumn("hub", (ends(">", 0) == 1) | (ends(">", 1) == 1))


def frequent_lane_sets(edges: DataFrame, support: Support | int, max_edges: int = 3, gid: list[str] | None = None, connected: bool = True, count: list[str] | None = None, hubs: bool = False) -> DataFrame:
    """lanes (sorted array of 'src>dst#label'), ne, support: the fast path where every vertex is its own label, so patterns are itemsets.

    ``count`` names the columns whose distinct values are the support (days rather than pieces). Sets grow only along shared ends.
    Sets of two or three lanes are counted by masks where that is less work (``_by_masks``). Else frequent lanes are numbered, so sets are arrays of longs. A pair is made at the least vertex that both its lanes touch, hence once, and
    is counted with no distinct before; larger sets grow along frequent pairs alone, as every set holds a lane that makes such a pair with the new one.
    """
    gid = gid or ["gid"]
    count = count or gid
    base = edges.select(*count).distinct().count() if isinstance(support, Support) and support.abs is None else 0
    least = support.of(base) if isinstance(support, Support) else support
    key = ["src", "dst", "elabel"]
    simple = settled(edges.select(*gid, *key).distinct())
    held = simple if set(count) == set(gid) else simple.select(*count, *key).distinct()
    kept = held.groupBy(*key).agg(F.count("*").alias("support")).where(F.col("support") >= least)
    kept = settled(kept.withColumn("id", F.monotonically_increasing_id()))
    name = F.concat(F.col("src"), F.lit(">"), F.col("dst"), F.lit("#"), F.col("elabel"))
    if connected and held is simple and 1 < max_edges < 4:
        n = simple.select(*gid).distinct().count()
        if _masks_pay(simple, kept, gid, n):
            found = _by_masks(simple, gid, n, least, max_edges, name)
            return found if hubs else found.drop("hub")
    names = kept.select("id", name.alias("lane"))
    out = kept.select(F.array(name).alias("lanes"), F.lit(1).alias("ne"), "support")
    if max_edges < 2:
        return out

    def counted(sets: DataFrame, of: list[str]) -> DataFrame:
        rows = sets if set(count) == set(gid) else sets.select(*count, *of).distinct()
        return settled(rows.groupBy(*of).agg(F.count("*").alias("support")).where(F.col("support") >= least))

    def named(found: DataFrame, size: int) -> DataFrame:
        by = found.select("ids", "support", F.explode("ids").alias("id")).join(names, "id")
        return by.groupBy("ids").agg(F.array_sort(F.collect_list("lane")).alias("lanes"), F.lit(size).alias("ne"), F.first("support").alias("support")).drop("ids")

    lanes = settled(simple.join(kept.select(*key, "id"), key).select(*gid, "id", F.array_distinct(F.array("src", "dst")).alias("vids")))
    ends = lanes.withColumn("v", F.explode("vids")) if connected else lanes
    left, right = (ends.withColumnsRenamed({"id": x, "vids": f"{x}_vids"}) for x in ("a", "b"))
    pairs = left.join(right, [*gid, "v"] if connected else gid).where("a < b")
    if connected:
        pairs = pairs.where(F.col("v") == F.array_min(F.array_intersect("a_vids", "b_vids")))
    pairs = pairs.select(*gid, "a", "b")
    found = counted(pairs, ["a", "b"])
    out = out.union(named(found.select(F.array("a", "b").alias("ids"), "support"), 2))
    if max_edges < 3 or found.isEmpty():
        return out
    pairs = settled(pairs.join(found, ["a", "b"], "left_semi"))
    sets = pairs.select(*gid, F.array("a", "b").alias("ids"))
    steps = pairs.select(*gid, F.inline(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))))
    for size in range(3, max_edges + 1):
        grown = sets.withColumn("a", F.explode("ids")).join(steps, [*gid, "a"]).where(~F.array_contains("ids", F.col("b")))
        grown = settled(grown.select(*gid, F.array_sort(F.array_append("ids", F.col("b"))).alias("ids")).distinct())
        found = counted(grown, ["ids"])
        if found.isEmpty():
            break
        out = out.union(named(found, size))
        sets = grown.join(found, "ids", "left_semi")
    return out


def whole_graph_patterns(edges: DataFrame, support: int, max_edges: int | None = 3, directed: bool = True) -> DataFrame:
    """code, nv, ne, support: all connected patterns of one graph whose minimum-image support reaches the threshold.

    That support never grows with the pattern, so a level is mined from the embeddings of the frequent patterns below it and nothing is lost.
    max_edges None: until a level is empty. edges: src, dst, elabel."""
    edges = settled(growth.with_ids(edges if directed else undirected(edges), []).dropDuplicates(["eid"]))
    emb, size, out = growth.seed(edges, []), 1, None
    adj = None
    while max_edges is None or size <= max_edges:
        coded = settled(with_codes(emb, directed, orbits=True))
        counted = settled(support_mni(coded).where(F.col("support") >= support))
        out = counted if out is None else out.union(counted)
        if counted.isEmpty():
            break
        emb = coded.join(counted, "code", "left_semi").drop("code", "orbit")
        if adj is None:  # only edges that are frequent alone can extend anything
            edges = settled(edges.join(emb.select(F.col("eids")[0].alias("eid")), "eid", "left_semi"))
            adj = growth.adjacency(edges, [])
        emb, size = growth.extend(emb, adj, []), size + 1
    return pattern_columns(out)


def contains_pattern(big: str, small: str, directed: bool = True) -> bool:
    """Whether a pattern holds another: some injective map sends every edge to an edge."""
    return next(matches(parse(small), parse(big), directed), None) is not None


def sub_patterns(patterns: DataFrame, directed: bool = True) -> DataFrame:
    """code, support of every connected pattern of one edge less that a pattern of the table holds, with that pattern's support."""

    def shrink(batches):
        import pandas as pd

        for batch in batches:
            rows = [(canonical_code(to_text(sub), directed), n) for code, n in zip(batch["code"], batch["support"], strict=True) if ";" in code for sub in _connected_parts(parse(code))]
            yield pd.DataFrame(rows, columns=["code", "support"])

    return patterns.select("code", "support").mapInPandas(shrink, "code string, support long").distinct()


def maximal_only(patterns: DataFrame, directed: bool = True) -> DataFrame:
    """Patterns that no other frequent pattern of one edge more holds; supports are anti-monotone, so one edge more suffices."""
    return patterns.join(sub_patterns(patterns, directed).select("code").distinct(), "code", "left_anti")


def closed_only(patterns: DataFrame, directed: bool = True) -> DataFrame:
    """Patterns that no pattern of one edge more holds with the same support."""
    return patterns.join(sub_patterns(patterns, directed), ["code", "support"], "left_anti")


def pattern_instances(edges: DataFrame, code: str, gid: list[str] | None = None) -> DataFrame:
    """gid..., v0, v1, ...: where a pattern stands, by a chain of joins, one an edge; instances of the same edges are one."""
    gid = gid or ["gid"]
    shape, out, seen = parse(code), None, set()
    for i, (s, d, label) in enumerate(shape):
        e = edges.where(F.col("elabel") == label).select(*gid, F.col("src").alias(f"v{s}"), F.col("dst").alias(f"v{d}"), F.xxhash64("src", "dst", "elabel").alias(f"e{i}"))
        on = [*gid, *[f"v{x}" for x in (s, d) if x in seen]]
        out = e if out is None else out.join(e, on)
        seen |= {s, d}
    names = [f"v{x}" for x in sorted(seen)]
    for a, b in itertools.combinations(names, 2):
        out = out.where(F.col(a) != F.col(b))
    out = out.withColumn("edges", F.array_sort(F.array(*[f"e{i}" for i in range(len(shape))])))
    return out.dropDuplicates([*gid, "edges"]).select(*gid, *names)


def pattern_summary(patterns: DataFrame) -> DataFrame:
    """ne, patterns, max_nv, max_support: the histogram of pattern sizes; its last row is the largest."""
    return patterns.groupBy("ne").agg(F.count("*").alias("patterns"), F.max("nv").alias("max_nv"), F.max("support").alias("max_support"))
