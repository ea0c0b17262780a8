"""What the training-data operators share: scratch tables, Arrow access to texts, words, ids.

Identity. Operators address a row by its integer id. A null id is read as the largest long
(``NO_ID``), so such rows stay in the result, sort after all others and come back as null.
Rows that share an id are told apart by the hash of their text.
"""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NO_ID = (1 << 63) - 1


class Scratch:
    """Parquet tables in the shared folder of ``spark.checkpoint.dir``; they cut lineage and survive lost executors.

    Results read them, so they stay until ``sources.tables.drop_scratch`` deletes all that an application has made, once its results are written.
    A local folder is made only in local mode and where the session names none, as in tests; on a cluster that is an error.
    """

    def __init__(self, spark: SparkSession, name: str) -> None:
        self.spark = spark
        base = spark.conf.get("spark.checkpoint.dir", None)
        if not base:
            found = spark.sparkContext._jsc.sc().getCheckpointDir()
            base = found.get() if found.isDefined() else None
        if not base:
            if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            base = tempfile.mkdtemp(prefix="lanemine-")
            spark.sparkContext.setCheckpointDir(base)
        self.root = f"{base.rstrip('/')}/lanemine-{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"
        self.made = 0

    def save(self, df: DataFrame) -> DataFrame:
        """Write ``df`` once and read it back; later plans start from the files."""
        self.made += 1
        path = f"{self.root}/{self.made}"
        df.write.option("compression", "zstd").parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._scratch = path
        return out

    def drop(self, df: DataFrame) -> None:
        """Delete the files of a table that no later plan reads."""
        path = getattr(df, "_scratch", None)
        if path:
            at = self.spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


#: A key that holds more than one row in ``HOT_SHARE`` is hot, so there are at most as many hot keys.
HOT_SHARE = 2_000


def join_hot(big: DataFrame, small: DataFrame, key: str | list[str], scratch: Scratch, how: str = "inner", hot: DataFrame | None = None) -> DataFrame:
    """``big`` joined to ``small`` (one row a key; how: inner or left) where a few keys may hold most rows of ``big``.

    Rows of hot keys meet their match by broadcast, of ``HOT_SHARE`` rows at most; all others by the planner's choice.
    ``big`` and ``small`` are read more than once: hand in saved tables or cheap plans."""
    hot = hot_keys(big, key, scratch) if hot is None else hot
    if not hot.count():
        return big.join(small, key, how)
    match = small.join(F.broadcast(hot), key, "left_semi")
    cold = big.join(F.broadcast(hot), key, "left_anti").join(small, key, how)
    return cold.unionByName(big.join(F.broadcast(hot), key, "left_semi").join(F.broadcast(match), key, how))


def hot_keys(big: DataFrame, key: str | list[str], scratch: Scratch) -> DataFrame:
    """The keys, at most ``HOT_SHARE``, that hold more than one row in ``HOT_SHARE`` and 64 at least."""
    most = max(64, big.count() // HOT_SHARE)
    keys = [key] if isinstance(key, str) else key
    return scratch.save(big.dropna(subset=keys).groupBy(*keys).agg(F.count("*").alias("_n")).where(F.col("_n") > most).select(*keys).coalesce(1))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def identified(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``_id`` (null id: NO_ID), ``_text`` (null: empty), ``_th`` (hash of the text), under names that clash with nothing."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    return df.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("_id"), text.alias("_text"), F.xxhash64(text).alias("_th"))


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, str, str]:
    """``docs`` with the id and the text's hash added under names that none of its columns has, and these names."""
    taken, names = {c.lower() for c in docs.columns}, []
    for name in ("_id", "_th"):
        while name in taken:
            name += "_"
        names.append(name)
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    return docs.withColumns({names[0]: F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)), names[1]: F.xxhash64(text)}), *names


def public_id(col: str = "_id", name: str = "doc_id"):
    return F.when(F.col(col) != NO_ID, F.col(col)).alias(name)


def utf8(column) -> list[bytes]:
    """The UTF-8 bytes of each value of an Arrow string column; null reads as empty."""
    import pyarrow as pa

    return [x or b"" for x in column.cast(pa.binary() if column.type != pa.large_string() else pa.large_binary()).to_pylist()]


def longs(column) -> np.ndarray:
    return column.to_numpy(zero_copy_only=False).astype(np.int64, copy=False)


def words_of(text: bytes) -> list[bytes]:
    """Runs of bytes outside \\x20 and \\x09-\\x0D: bytes.split() cuts at exactly these."""
    return text.split()


class WordHash(dict):
    """64-bit hash of a word, remembered; forgets all at ``limit`` words, so memory stays bounded."""

    def __init__(self, limit: int = 150_000) -> None:
        super().__init__()
        self.limit = limit

    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) >= self.limit:
            self.clear()
        out = self[word] = xxhash.xxh64_intdigest(word, 7)
        return out

    def of(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), dtype=np.uint64, count=len(words))


def odd_constants(n: int, seed: int) -> np.ndarray:
    """n odd 64-bit multipliers from a seeded generator, the same in every process."""
    return np.random.default_rng(seed).integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def mixed(h: np.ndarray) -> np.ndarray:
    """A bijective finaliser: high and low bits both depend on all input bits."""
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xD6E8FEB86659FD93)
    return h ^ (h >> np.uint64(32))


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` consecutive values, in log(width) passes."""
    out, have = x, 1
    while have * 2 <= width:
        out = np.minimum(out[:-have], out[have:])
        have *= 2
    rest = width - have
    return np.minimum(out[: len(out) - rest], out[rest:]) if rest else out


def text_bytes(df: DataFrame, text_col: str = "_text") -> int:
    """Total bytes of a text column: one narrow scan."""
    return int(df.agg(F.coalesce(F.sum(F.octet_length(text_col)), F.lit(0))).first()[0])
