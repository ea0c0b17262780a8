"""Benchmark decontamination: size-partitioned MinHash containment search for short items in long documents, in DataFrame functions only.

An item is contaminated by a document that holds at least 0.8 of the item's distinct 5-word shingles. What a sketch
must hold depends on an item's size (number of distinct shingles): an item of n shingles may miss at most
n - ceil(0.8 n) of them, so of its n - ceil(0.8 n) + 1 smallest hashes one at least stands in every document that contains it. These minimum hashes are the
item's sketch. Unlike a signature of the document, whose chance to agree with a short item falls with the document's length, this loses nothing.

Partitions. Items whose sizes have one power of two below them form a partition; its least number of needed shingles is its threshold.
A document searches the partitions up to the last whose threshold its own number of shingles reaches, which is a condition of the hash join,
so large items cost short documents nothing.

Candidates are verified by exact containment over shingles as words: only texts of candidates are read again, their distinct shingles are
matched once with those of all items, and counted for each candidate pair. Texts are lower-cased; words are cut at white space. An item under
five words is one shingle of all its words, looked up by its own length.

Sketches and candidates are broadcast up to ``FILTER_HASHES`` and ``FEW_PAIRS`` rows, counted before; beyond that, they are joined by a shuffle. Both ways give the same rows.

Nulls: null and empty texts and items match nothing. A document row that repeats has its rows as often; an item id that repeats with other text counts
as items of their own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.llm.common import NO_ID, Scratch, public_id, table

SHINGLE = 5
CONTAINMENT = 0.8
FILTER_HASHES = 1_000_000
FEW_PAIRS = 1_000_000


def words(text):
    """Lower-cased words. Trimming leaves empty strings only for a text without words."""
    trimmed = F.btrim(F.lower(F.coalesce(text.cast("string"), F.lit(""))), F.lit(" \t\n\x0b\x0c\r"))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, r"[\x20\x09-\x0D]+"))


def _of_each_run(ws, width: int, make, kind: str):
    """make(word, ...) for every run of ``width`` words. Words are fetched by index: a slice in here would copy the whole array each time."""
    at = F.sequence(F.lit(0), F.size(ws) - width)
    return F.when(F.size(ws) >= width, F.transform(at, lambda i: make(*[F.get(ws, i + k) for k in range(width)]))).otherwise(F.array().cast(f"array<{kind}>"))


def runs(ws, width: int):
    """Every run of ``width`` words, joined by a space, which no word holds; none for fewer."""
    return _of_each_run(ws, width, lambda *w: F.concat_ws(" ", *w), "string")


def hashes(ws, width: int):
    return _of_each_run(ws, width, lambda *w: F.xxhash64(*w), "bigint")


def item_sketches(items: DataFrame, item_col: str = "item_id", text_col: str = "text", containment: float = CONTAINMENT) -> DataFrame:
    """item, shingles, n, need, width, size_class, sketch: a row for each item that has words."""
    ws = items.select(F.coalesce(F.col(item_col).cast("long"), F.lit(NO_ID)).alias("item"), words(F.col(text_col)).alias("ws")).where(F.size("ws") > 0)
    split = None
    for width in range(1, SHINGLE + 1):
        own = ws.where(F.size("ws") >= SHINGLE if width == SHINGLE else F.size("ws") == width)
        part = own.select("item", F.lit(width).alias("width"), F.array_distinct(runs(F.col("ws"), width)).alias("shingles"), F.array_sort(F.array_distinct(hashes(F.col("ws"), width))).alias("hashes"))
        split = part if split is None else split.union(part)
    n = F.size("shingles")
    out = split.withColumn("n", n).withColumn("need", F.ceil(F.round(F.col("n") * containment, 6)).cast("int"))
    out = out.withColumn("size_class", F.floor(F.log2(F.col("n").cast("double"))).cast("int"))
    return out.withColumn("sketch", F.slice("hashes", 1, F.col("n") - F.col("need") + 1)).drop("hashes")


def last_partition(n_shingles, thresholds: dict[int, int]):
    """The largest size class whose threshold a document of ``n_shingles`` reaches; thresholds grow with the class."""
    out = F.lit(-1)
    for size_class, least in sorted(thresholds.items()):
        out = F.when(n_shingles >= least, size_class).otherwise(out)
    return out


def contaminated(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", containment: float = CONTAINMENT, filter_hashes: int = FILTER_HASHES, few_pairs: int = FEW_PAIRS) -> DataFrame:
    """_id, _th, item, n_shingles, n_shared: a row for each document row and item that it contains."""
    scratch = Scratch(docs.sparkSession, "sketches")
    sketches = item_sketches(items, containment=containment).withColumn("key", F.xxhash64("item", "shingles"))
    alike = ["key", "item", "width", "size_class", "n", "need", "shingles", "sketch"]
    sketches = scratch.save(sketches.groupBy(*alike).agg(F.count("*").cast("int").alias("times")))  # item rows that repeat are searched once
    posted = sketches.select("key", "width", "size_class", F.explode("sketch").alias("h"))
    shape = posted.groupBy("width", "size_class").agg(F.count("*").alias("hashes"))
    need = sketches.groupBy("width", "size_class").agg(F.min("need").alias("need"))  # a row for each width and power of two
    shapes = shape.join(need, ["width", "size_class"]).collect()
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    base = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("_id"), F.xxhash64(text).alias("_th"), text.alias("_text"))
    found = None
    for width in sorted({r.width for r in shapes}):
        thresholds = {r.size_class: r.need for r in shapes if r.width == width}
        few = F.broadcast if sum(r.hashes for r in shapes if r.width == width) <= filter_hashes else (lambda x: x)
        ws = base.select("_id", "_th", words(F.col("_text")).alias("ws"))
        # the number first, or the explode would carry all words along with each hash; the hashes inside it, or a filter on
        # their number would be pushed below the words and make these anew for each run
        sized = ws.select("_id", "_th", "ws", last_partition(F.size("ws") - (width - 1), thresholds).alias("last"))
        each = sized.select("_id", "_th", "last", F.explode(hashes(F.col("ws"), width)).alias("h"))
        own = posted.where(F.col("width") == width).select(F.col("h").alias("ih"), "key", "size_class")
        pairs = each.join(few(own), (F.col("h") == F.col("ih")) & (F.col("size_class") <= F.col("last"))).select("_id", "_th", F.lit(width).alias("width"), "key").distinct()
        found = pairs if found is None else found.union(pairs)
    if found is None:
        return base.where("false").select("_id", "_th", F.lit(0).cast("long").alias("item"), F.lit(0).cast("long").alias("n_shingles"), F.lit(0).cast("long").alias("n_shared"))
    found = scratch.save(found)
    near = F.broadcast if found.count() <= few_pairs else (lambda x: x)
    rows = base.join(near(found.select("_id", "_th").distinct()), ["_id", "_th"], "left_semi")
    texts = scratch.save(rows.groupBy("_id", "_th").agg(F.first("_text").alias("_text"), F.count("*").cast("int").alias("copies")))
    wanted = sketches.select("key", "item", "width", "n", "need", "times", F.explode("shingles").alias("shingle"))
    checked = None
    for width in sorted({r.width for r in shapes}):
        few = F.broadcast if sum(r.hashes for r in shapes if r.width == width) <= filter_hashes // 10 else (lambda x: x)
        ws = texts.select("_id", "_th", "copies", words(F.col("_text")).alias("ws"))
        held = ws.select("_id", "_th", "copies", F.explode(F.array_distinct(runs(F.col("ws"), width))).alias("shingle"))
        hit = held.join(few(wanted.where(F.col("width") == width).drop("width")), "shingle")
        hit = hit.join(near(found.where(F.col("width") == width).drop("width")), ["_id", "_th", "key"], "left_semi")
        shared = hit.groupBy("_id", "_th", "copies", "key", "item", "n", "need", "times").agg(F.count("*").alias("n_shared")).where("n_shared >= need")
        checked = shared if checked is None else checked.union(shared)
    each = checked.withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies") * F.col("times"))))
    return each.select("_id", "_th", "item", F.col("n").cast("long").alias("n_shingles"), "n_shared")


def op8_benchmark_decontamination(spark, sf_dir: str) -> DataFrame:
    out = contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return out.select(public_id(name="doc_id"), public_id("item", "item_id"), "n_shingles", "n_shared", F.round(F.col("n_shared") / F.col("n_shingles"), 6).alias("containment"))


SQL = r"""
WITH dw AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS ws FROM documents),
iw AS (SELECT item_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS ws FROM benchmark),
i AS (SELECT item_id, ws, least(len(ws), 5) AS k FROM iw WHERE len(ws) > 0),
ish AS (SELECT DISTINCT item_id, k, array_to_string(ws[p:p + k - 1], ' ') AS s FROM (SELECT item_id, ws, k, unnest(range(1, len(ws) - k + 2)) AS p FROM i)),
ks AS (SELECT DISTINCT k FROM i),
dsh AS (SELECT DISTINCT doc_id, k, array_to_string(ws[p:p + k - 1], ' ') AS s FROM (SELECT doc_id, ws, k, unnest(range(1, len(ws) - k + 2)) AS p FROM dw, ks WHERE len(ws) >= k)),
n AS (SELECT item_id, count(*) AS n FROM ish GROUP BY item_id),
m AS (SELECT doc_id, item_id, count(*) AS m FROM ish JOIN dsh USING (k, s) GROUP BY ALL)
SELECT doc_id, item_id, n AS n_shingles, m AS n_shared, round(m / n, 6) AS containment FROM m JOIN n USING (item_id) WHERE m >= ceil(round(n * 0.8, 6))
"""
