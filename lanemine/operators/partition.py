"""Partition-and-mine: cut one graph into edge-disjoint pieces, several times, and mine the pieces as graph transactions.

The contract of a split: every edge lies in one piece of a repetition (overlap aside), pieces hold at most their budget of edges (what is free over
the pieces still to make, rounded up), and a piece grows from a seeded random start, breadth first (which keeps hubs) or depth
first (which keeps chains).
"""

from __future__ import annotations

import hashlib
import heapq
from collections import defaultdict, deque

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lanemine.operators.levelwise import frequent_subgraphs
from lanemine.operators.network import hash_order
from lanemine.sources.tables import settled


def ranked(src: list[int], dst: list[int], seed: int, rep: int, start: str = "hash") -> tuple[list[list[int]], list[list[int]], list[int]]:
    """What walks of one repetition share, whatever their order and budgets: for each vertex (numbered by its id) its edges in hash order and their other ends, and the vertices as
    starts in their order."""
    import numpy as np

    def mix(kind: str, texts) -> np.ndarray:
        head = f"({seed!r}, {rep!r}, '{kind}', "
        return np.frombuffer(b"".join(hashlib.blake2b(f"{head}{x})".encode(), digest_size=8).digest() for x in texts), ">u8").astype(np.uint64)

    n = len(src)
    rank = mix("e", (f"{a}, {b}, {e}" for e, (a, b) in enumerate(zip(src, dst, strict=True))))
    ids, flat = np.unique(np.array([*src, *dst], np.int64), return_inverse=True)
    own, other = flat[:n], flat[n:]
    two = np.flatnonzero(own != other)  # a loop is at its vertex once
    v, far, e = np.concatenate([own, other[two]]), np.concatenate([other, own[two]]), np.concatenate([np.arange(n), two])
    at = np.lexsort((rank[e], v))
    cuts = np.searchsorted(v[at], np.arange(len(ids) + 1)).tolist()
    e, far = e[at].tolist(), far[at].tolist()
    near, ends = [e[i:j] for i, j in zip(cuts, cuts[1:], strict=False)], [far[i:j] for i, j in zip(cuts, cuts[1:], strict=False)]
    by = {"hash": lambda: mix("v", ids.tolist()), "degree": lambda: -np.diff(cuts), "smallest": lambda: ids}[start]()
    return near, ends, np.argsort(by, kind="stable").tolist()


def walk(src: list[int], dst: list[int], k: int, order: str, seed: int, rep: int, start: str = "hash", expand: str = "all", leftover: str = "extra_pieces", overlap: bool = False, most: int | None = None, shared: tuple | None = None) -> tuple[list[int], list[int]]:
    """Piece and visiting position of every edge; piece -1: dropped. With ``overlap`` edges are never taken out, and the last piece to use an edge names it.

    A vertex taken from the queue (bf) or stack (df) gives all its free edges while the budget lasts; expand='one' gives one and
    puts it back below the vertex it led to. ``most`` bounds every budget; what is left then makes extra pieces. ``shared``: what ``ranked`` gives, where several walks use it.
    """
    near, far, starts = shared or ranked(src, dst, seed, rep, start)
    piece, visit, made, at = [-1] * len(src), [0] * len(src), 0, 0
    free, budget = len(src), 0
    taken, passed = bytearray(len(src)), [0] * len(near)  # how many of a vertex's edges, in their order, are known to be taken

    def spent(v: int) -> bool:
        """Whether all edges of v are taken. A place once passed is never looked at again, so that a hub costs its degree and no more."""
        edges, i = near[v], passed[v]
        while i < len(edges) and taken[edges[i]]:
            i += 1
        passed[v] = i
        return i == len(edges)

    while free and (made < k or leftover == "extra_pieces"):
        if made < k:
            budget = -(-free // (k - made))
            budget = budget if most is None else min(budget, most)
        if overlap and made:
            taken, passed = bytearray(len(src)), [0] * len(near)
        while at < len(starts) and spent(starts[at]):
            at += 1
        if at == len(starts):
            break
        first = starts[(at + made) % len(starts)] if overlap else starts[at]
        todo, step = deque([first]), 0
        take = todo.popleft if order == "bf" else todo.pop
        while todo and step < budget:
            v = take()
            edges, ends, i = near[v], far[v], passed[v]
            while i < len(edges) and step < budget:
                e = edges[i]
                if not taken[e]:
                    piece[e], visit[e], taken[e] = made, step, 1
                    step += 1
                    if expand == "one":
                        if not spent(v):
                            todo.append(v)
                        todo.append(ends[i])
                        break
                    todo.append(ends[i])
                i += 1
            else:
                passed[v] = i
        if not overlap:
            free -= step
        made += 1
        if overlap and made >= k:
            break
    return piece, visit


def repetitions(edges: DataFrame, m: int) -> DataFrame:
    """+rep: every edge m times, as a narrow step, so all repetitions are one job."""
    return edges.withColumn("rep", F.explode(F.sequence(F.lit(0), F.lit(m - 1))))


#: Regions of a repetition with up to so many edges are merged in one task.
TASK_LINKS = 2_000_000


def _xxhash(*cols):
    """F.xxhash64 of longs (numpy arrays) and of ints (Python numbers), as numpy's signed longs."""
    import numpy as np

    u = np.uint64
    p1, p2, p3, p4, p5 = (u(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
    turn = lambda x, n: (x << u(n)) | (x >> u(64 - n))
    h = np.array([42], u)
    for x in cols:
        if isinstance(x, np.ndarray) or not -(1 << 31) <= x < 1 << 31:
            x = np.asarray(x, np.int64).reshape(-1).view(u)
            h = turn((h + p5 + u(8)) ^ (turn(x * p2, 31) * p1), 27) * p1 + p4
        else:
            h = turn((h + p5 + u(4)) ^ (np.array([x & 0xFFFFFFFF], u) * p1), 23) * p2 + p3
        h = (h ^ (h >> u(33))) * p2
        h = (h ^ (h >> u(29))) * p3
        h = h ^ (h >> u(32))
    return h.view(np.int64)


def _regions_in_tasks(edges: DataFrame, most: int, seed: int, rounds: int) -> DataFrame:
    """``regions``, a task a repetition. Links are those between regions, once each, so that a round costs no more than the regions that are left.

    Rounds end when no repetition moves any vertex, so a task gives what stood still over rounds ``since`` to ``until`` as well as its last state."""

    def merge(part):
        import numpy as np
        import pandas as pd

        rep, e = int(part["rep"].iloc[0]), len(part)
        ids, flat = np.unique(np.concatenate([part["src"], part["dst"]]), return_inverse=True)
        v = len(ids)
        n, region = np.bincount(flat[:e], minlength=v), np.arange(v)
        links, since, kept = np.unique(np.concatenate([flat[:e] * v + flat[e:], flat[e:] * v + flat[:e]])), -1, []
        for turn in range(rounds):
            a, b = links // v, links % v
            head = _xxhash(ids, rep, seed, turn) & 1 == 0
            wish = np.flatnonzero((a != b) & ~head[a] & head[b])
            a, b = a[wish], b[wish]
            at = np.lexsort((b, _xxhash(ids[a], ids[b], seed), a)) if len(a) else wish
            at = at[np.flatnonzero(np.diff(a[at], prepend=-1))]
            a, b = a[at], b[at]
            fits = n[a] + n[b] <= most
            a, b = a[fits], b[fits]
            at = np.lexsort((a, n[a], b))
            a, b = a[at], b[at]
            run = np.cumsum(n[a])
            first = np.flatnonzero(np.diff(b, prepend=-1))
            before = np.repeat((run - n[a])[first], np.diff(first, append=len(b)))
            won = run - before + n[b] <= most
            a, b = a[won], b[won]
            if len(a):
                if turn - 1 > since:
                    kept.append((since, turn - 1, region))
                to = np.arange(v)
                to[a] = b
                np.add.at(n, b, n[a])
                region, since = to[region], turn
                links = np.unique(to[links // v] * v + to[links % v])
        kept.append((since, rounds - 1, region))
        return pd.concat([pd.DataFrame({"rep": rep, "v": ids, "region": ids[r], "since": i, "until": j}) for i, j, r in kept])

    found = settled(edges.select("rep", "src", "dst").groupBy("rep").applyInPandas(merge, "rep int, v long, region long, since int, until int"))
    still: dict[int, set[int]] = defaultdict(set)
    for r in found.select("rep", "since", "until").distinct().collect():  # a few rows a repetition
        still[r.rep] |= set(range(max(1, r.since + 1), r.until + 1))
    end = min(set.intersection(*still.values()), default=rounds - 1) if still else 0
    return found.where(F.lit(end).between(F.col("since"), F.col("until"))).select("rep", "v", "region")


def regions(edges: DataFrame, most: int, seed: int = 0, rounds: int = 14) -> DataFrame:
    """rep, v, region: connected vertex sets with at most ``most`` edges each, as far as ``rounds`` of merging take them.

    In a round, regions are heads or tails by hash; a tail joins the head across its first edge in hash order, and a head takes tails up to its budget.
    So regions grow by whole neighbourhoods, a hub takes its spokes at once, and chains stay together; a round is a few shuffles of region links.
    Repetitions of up to ``TASK_LINKS`` edges are merged in one task each, to the same regions."""
    if (edges.groupBy("rep").count().agg(F.max("count")).first()[0] or 0) <= TASK_LINKS:
        return _regions_in_tasks(edges, most, seed, rounds)
    both = settled(edges.select("rep", F.inline(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("far")), F.struct(F.col("dst").alias("v"), F.col("src").alias("far"))))))
    label = both.select("rep", "v").distinct().withColumn("region", F.col("v"))
    own = edges.groupBy("rep", F.col("src").alias("v")).agg(F.count("*").alias("n"))
    for turn in range(rounds):
        size = label.join(own, ["rep", "v"], "left").groupBy("rep", "region").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
        links = both.join(label, ["rep", "v"]).withColumnRenamed("region", "a").join(label.select("rep", F.col("v").alias("far"), F.col("region").alias("b")), ["rep", "far"]).where("a <> b")
        head = lambda c: F.pmod(F.xxhash64(c, "rep", F.lit(seed), F.lit(turn)), F.lit(2)) == 0  # noqa: B023, E731
        wish = links.where(~head("a") & head("b")).groupBy("rep", "a").agg(F.min(F.struct(F.xxhash64("a", "b", F.lit(seed)), "b")).alias("x")).select("rep", "a", "x.b")
        sized = wish.join(size.withColumnsRenamed({"region": "a", "n": "na"}), ["rep", "a"]).join(size.withColumnsRenamed({"region": "b", "n": "nb"}), ["rep", "b"])
        room = Window.partitionBy("rep", "b").orderBy("na", "a").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        won = sized.where(F.col("na") + F.col("nb") <= most).withColumn("sum", F.sum("na").over(room) + F.col("nb")).where(F.col("sum") <= most).select("rep", F.col("a").alias("region"), "b")
        moved = settled(label.join(won, ["rep", "region"], "left").select("rep", "v", F.coalesce("b", "region").alias("region"), F.col("b").isNotNull().alias("moved")))
        label = moved.select("rep", "v", "region")
        if turn and moved.where("moved").isEmpty():  # nothing fits any more
            break
    return label


def shares(edges: dict[int, int], k: int) -> dict[int, int]:
    """Pieces of each block, at least one, k in all: one after another goes to the block with most edges a piece, so that the largest such number is
    the least possible. Rounding k by edges instead may leave one piece to a block of nearly two."""
    out = dict.fromkeys(edges, 1)
    heap = [(-n, b) for b, n in edges.items()]
    heapq.heapify(heap)
    for _ in range(k - len(edges)):
        b = heap[0][1]
        out[b] += 1
        heapq.heapreplace(heap, (-edges[b] / out[b], b))
    return out


def _blocks(edges: DataFrame, n: int, total: int, seed: int) -> tuple[DataFrame, dict[int, dict[int, int]]]:
    """edges + block: ``n`` blocks of whole regions in a repetition; and the edges of each block of each repetition."""
    size = max(1, total // n)
    label = regions(edges, max(1, size // 2), seed)
    placed = edges.join(label.select("rep", F.col("v").alias("src"), "region"), ["rep", "src"])
    parts = placed.groupBy("rep", "region").agg(F.count("*").alias("e"))
    # regions are laid end to end in an order of their own and cut every `size` edges: totals by salt keep each sort small
    salted = parts.withColumn("salt", F.pmod(F.xxhash64("region", F.lit(seed)), F.lit(max(1, n))))
    before = salted.groupBy("rep", "salt").agg(F.sum("e").alias("t")).withColumn("before", F.sum("t").over(Window.partitionBy("rep").orderBy("salt")) - F.col("t")).drop("t")
    at = F.sum("e").over(Window.partitionBy("rep", "salt").orderBy("region")) - F.col("e")
    dealt = salted.join(before, ["rep", "salt"]).withColumn("block", F.least(F.lit(n - 1), F.floor((F.col("before") + at) / size)).cast("int")).select("rep", "region", "block", "e")
    dealt = settled(dealt)
    sums: dict[int, dict[int, int]] = defaultdict(dict)
    for r in dealt.groupBy("rep", "block").agg(F.sum("e").alias("e")).collect():  # a row a block
        sums[r.rep][r.block] = r.e
    return placed.join(dealt.drop("e"), ["rep", "region"]).drop("region"), sums


def _in_tasks(edges: DataFrame, runs: list[tuple], groups: int, seed: int, options: dict) -> DataFrame:
    """run, rep, gid, ord, src, dst, elabel. A task walks a block of a repetition once for each of ``runs`` (run, order, share of each block of each repetition, most): they share the
    shuffle and the ranks of edges."""

    def run(part):
        import numpy as np
        import pandas as pd

        part = part.sort_values(["src", "dst", "elabel"], ignore_index=True)
        rep, block = int(part["rep"].iloc[0]), int(part["block"].iloc[0])
        src, dst = part["src"].tolist(), part["dst"].tolist()
        shared, out = ranked(src, dst, seed, rep, options["start"]), []
        for i, order, share, most in runs:
            piece, visit = walk(src, dst, share[rep][block], order, seed, rep, most=most, shared=shared, **options)
            piece, visit = np.array(piece, np.int64), np.array(visit, np.int64)
            made = part[["src", "dst", "elabel"]].assign(run=i, rep=rep, gid=block * 1_000_000_000 + piece, ord=visit)
            out.append(made.loc[piece >= 0, ["run", "rep", "gid", "ord", "src", "dst", "elabel"]])
        return pd.concat(out)

    # many more partitions than groups, so that hardly a task gets two of them
    dealt = edges.select("rep", "block", "src", "dst", "elabel").repartition(16 * groups, "rep", "block")
    return dealt.groupBy("rep", "block").applyInPandas(run, "run int, rep int, gid long, ord long, src long, dst long, elabel int")


def split_graph(edges: DataFrame, k: int | list[int], order: str | list[str] = "bf", m: int = 1, seed: int = 0, engine: str = "auto", max_block_edges: int = 200_000, overlap: bool = False, start: str = "hash", expand: str = "all", leftover: str = "extra_pieces") -> DataFrame:
    """rep, gid, ord, src, dst, elabel.

    order: bf, df, random (a hash split), lpa (balanced label propagation).
    engine: 'local' walks a whole repetition in one task, exactly; 'blocked' first cuts the graph in blocks of connected regions that fit a task and walks
    each with its share of k, so that pieces are edge-disjoint at any size and only chains across a block's rim are cut; 'auto' takes the first
    up to ``max_block_edges`` edges; 'waves' grows all pieces of all repetitions at once by joins, with no Python.

    ``k`` and ``order`` may be lists (bf and df walks only): a split for each pair of them, as alone, with its place in column ``run``, all in one job.
    """
    base = edges.select(F.col("src").cast("long"), F.col("dst").cast("long"), F.col("elabel").cast("int"))
    all_reps = repetitions(base, m).withColumn("rep", F.col("rep").cast("int"))
    if order == "random":
        h = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(seed), "rep", "src", "dst", "elabel")), 1, 8), 16, 10).cast("long")
        return all_reps.select("rep", F.pmod(h, F.lit(k)).alias("gid"), F.lit(0).cast("long").alias("ord"), "src", "dst", "elabel")
    if order == "lpa":
        return _label_propagation(all_reps, base.count(), k, seed)
    if engine == "waves":
        return _waves(all_reps, base.count(), k, order, seed)
    options = {"start": start, "expand": expand, "leftover": leftover, "overlap": overlap}
    splits = [(order, k)] if isinstance(order, str) else list(zip(order, k, strict=True))
    total = base.count()
    if engine == "local" or (engine == "auto" and total <= max_block_edges):
        out = _in_tasks(all_reps.withColumn("block", F.lit(0)), [(i, o, {rep: {0: n} for rep in range(m)}, None) for i, (o, n) in enumerate(splits)], m, seed, options)
    else:
        all_reps, out = settled(all_reps), None
        # at most one block for each two pieces; the same blocks for all splits that have pieces enough
        count = [max(1, min(-(-total // max_block_edges), n // 2)) for _, n in splits]
        for blocks in sorted(set(count)):
            placed, own = _blocks(all_reps, blocks, total, seed)
            # shares sum to k over a repetition and keep the largest number of edges a piece as small as whole shares can; a block in many components
            # makes small pieces first, and must not leave the rest to its last
            runs = [(i, o, {rep: shares(e, n) for rep, e in own.items()}, 3 * total // (2 * n) + 1 if leftover == "extra_pieces" else None) for i, (o, n) in enumerate(splits) if count[i] == blocks]
            part = _in_tasks(placed, runs, m * blocks, seed, options)
            out = part if out is None else out.union(part)
    return out.drop("run") if isinstance(order, str) else out


def _waves(edges: DataFrame, total: int, k: int, order: str, seed: int) -> DataFrame:
    """All pieces grow at once: a frontier vertex claims its free edges, the piece first in hash order wins an edge, budgets cut by row number."""
    budget = max(1, -(-total // k))
    free = settled(edges.select("rep", "src", "dst", "elabel", F.xxhash64("src", "dst", "elabel").alias("e")))
    done, wave, born = [], 0, 0
    while not free.isEmpty():
        v = settled(free.select("rep", F.explode(F.array("src", "dst")).alias("v")).distinct().withColumn("h", F.md5(F.concat_ws("|", F.lit(seed + born), "rep", "v"))))
        # the first k in hash order of a repetition: some 4 k of them stand below a bound on the hash, so that no task sorts all vertices
        least = v.groupBy("rep").agg(F.count("*").alias("n")).agg(F.min("n")).first()[0]
        few = v.where(F.conv(F.substring("h", 1, 7), 16, 10).cast("long") < int(min(1.0, (4 * k + 100) / least) * (1 << 28)))
        if least > 4 * k + 100 and few.groupBy("rep").count().where(F.col("count") >= k).count() == v.select("rep").distinct().count():
            v = few
        pick = Window.partitionBy("rep").orderBy("h", "v")
        front = settled(v.withColumn("t", F.row_number().over(pick)).where(F.col("t") <= k).select("rep", "v", (F.col("t") + F.lit(born)).cast("long").alias("gid"), F.lit(0).cast("long").alias("have")))
        while not front.isEmpty():
            wave += 1
            both = free.select("rep", "e", F.inline(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("far")), F.struct(F.col("dst").alias("v"), F.col("src").alias("far")))))
            claim = front.join(both, ["rep", "v"])
            prio = F.md5(F.concat_ws("|", F.lit(seed), "rep", "gid", "e"))
            won = claim.withColumn("w", F.row_number().over(Window.partitionBy("rep", "e").orderBy(prio, "v"))).where("w = 1")
            place = F.row_number().over(Window.partitionBy("rep", "gid").orderBy(F.md5(F.concat_ws("|", F.lit(seed), "e")), "e"))
            taken = settled(won.withColumn("ord", F.col("have") + place).where(F.col("ord") <= budget).select("rep", "gid", "e", "far", "ord"))
            if taken.isEmpty():
                break
            got = free.join(taken.select("rep", "e", "gid", "ord"), ["rep", "e"]).select("rep", "gid", "ord", "src", "dst", "elabel")
            done.append(settled(got))
            free = settled(free.join(taken, ["rep", "e"], "left_anti"))
            size = taken.groupBy("rep", "gid").agg(F.max("ord").alias("have"), F.max_by("far", "ord").alias("newest"))
            if order == "df":  # only the newest vertex goes on
                front = settled(size.where(F.col("have") < budget).select("rep", F.col("newest").alias("v"), "gid", "have"))
            else:
                front = settled(taken.select("rep", "gid", F.col("far").alias("v")).distinct().join(size.where(F.col("have") < budget), ["rep", "gid"]).select("rep", "v", "gid", "have"))
        born += k
    out = done[0]
    for part in done[1:]:
        out = out.union(part)
    return out


def _label_propagation(edges: DataFrame, total: int, k: int, seed: int, rounds: int = 4) -> DataFrame:
    """Vertices take their neighbours' most frequent label; an edge goes to its source's piece while that has room, and the rest fill
    the room that other pieces have left, so no piece is above its share rounded up."""
    cap = max(1, -(-total // k))
    both = edges.select("rep", F.col("src").alias("v"), F.col("dst").alias("n")).union(edges.select("rep", "dst", "src"))
    label = both.select("rep", "v").distinct().withColumn("lab", F.pmod(F.xxhash64("v", "rep", F.lit(seed)), F.lit(k)))
    for _ in range(rounds):
        votes = both.join(label.withColumnRenamed("v", "n"), ["rep", "n"]).groupBy("rep", "v", "lab").agg(F.count("*").alias("c"))
        label = settled(votes.groupBy("rep", "v").agg(F.max_by("lab", F.struct("c", -F.col("lab"))).alias("lab")))
    put = edges.join(label.withColumnRenamed("v", "src"), ["rep", "src"])
    rank = F.row_number().over(Window.partitionBy("rep", "lab").orderBy(hash_order("src", "dst", "elabel", seed=seed), "src", "dst", "elabel"))
    put = settled(put.withColumn("ord", rank.cast("long")))
    # k rows a repetition: how many rows each piece has too many, and where its room begins among all room
    reps = edges.select("rep").distinct()
    pieces = reps.select("rep", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(k - 1).cast("long"))).alias("lab")).join(put.groupBy("rep", F.col("lab").cast("long").alias("lab")).agg(F.count("*").alias("n")), ["rep", "lab"], "left").fillna(0, ["n"])
    w = Window.partitionBy("rep").orderBy("lab")
    over, room = F.greatest(F.col("n") - cap, F.lit(0)), F.greatest(F.lit(cap) - F.col("n"), F.lit(0))
    pieces = settled(pieces.select("rep", "lab", "n", room.alias("room"), (F.sum(over).over(w) - over).alias("over_before"), (F.sum(room).over(w) - room).alias("room_before")))
    late = put.where(F.col("ord") > cap).join(pieces.select("rep", "lab", "over_before"), ["rep", "lab"]).withColumn("slot", F.col("over_before") + F.col("ord") - cap - 1)
    slots = pieces.where("room > 0").select("rep", F.col("lab").alias("gid"), F.explode(F.sequence(F.col("room_before"), F.col("room_before") + F.col("room") - 1)).alias("slot"), "n", "room_before")
    moved = late.join(slots, ["rep", "slot"]).select("rep", "gid", (F.col("n") + F.col("slot") - F.col("room_before") + 1).alias("ord"), "src", "dst", "elabel")
    return put.where(F.col("ord") <= cap).select("rep", F.col("lab").cast("long").alias("gid"), "ord", "src", "dst", "elabel").union(moved)


def mine_by_partition(edges: DataFrame, k: int, m: int, support: int, order: str = "bf", seed: int = 0, engine: str = "auto", max_edges: int = 2, directed: bool = True, strategy: str = "grow", max_embeddings: int | None = None, **options) -> DataFrame:
    """code, nv, ne, support_max, reps_found, truncated: the union over m repetitions of what is frequent among the pieces."""
    pieces = settled(split_graph(edges, k, order, m, seed, engine, **options))
    found = frequent_subgraphs(pieces, support, max_edges, gid=["gid"], by=["rep"], directed=directed, strategy=strategy, max_embeddings=max_embeddings)
    return merge_repetitions(found)


def recall_curve(edges: DataFrame, truth: set[str], k: int, m: int, support: int, order: str = "bf", seed: int = 0, max_edges: int = 3) -> list[tuple[int, float]]:
    """(repetitions, recall of the patterns in ``truth``) for 1 to m repetitions of one run: what a repetition misses another may find."""
    pieces = settled(split_graph(edges, k, order, m, seed))
    found = frequent_subgraphs(pieces, support, max_edges, gid=["gid"], by=["rep"]).select("rep", "code").collect()
    return [(n, len(truth & {r.code for r in found if r.rep < n}) / max(1, len(truth))) for n in range(1, m + 1)]


def merge_repetitions(found: DataFrame) -> DataFrame:
    return found.groupBy("code", "nv", "ne").agg(F.max("support").alias("support_max"), F.count("*").alias("reps_found"), F.bool_or("truncated").alias("truncated"))
