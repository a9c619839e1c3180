"""Helpers that the training-data operators share: scratch tables, word hashing, connected components."""

from __future__ import annotations

import contextlib
import gc
import os
import re
import sys
import tempfile
import uuid
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Word separators of every word count here: ASCII blank, tab, line feed, vertical tab, form feed, carriage return.
SPACES = " \t\n\x0b\x0c\r"
#: Java pattern of one separator.
SPACE_CLASS = r"[\x20\x09-\x0D]"


def process_cache() -> dict:
    """A dictionary that lives as long as the Python process, whatever way this module got there."""
    return sys.__dict__.setdefault("_segmdl_cache", {})


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder; a folder of our own only where the session names none and one machine does all (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if not re.match(r"local(\[|$)", master):
        raise ValueError(f"set spark.checkpoint.dir to a folder that all executors of {master} share: intermediate tables are written there")
    cache = process_cache()
    if "scratch" not in cache:
        cache["scratch"] = "file://" + tempfile.mkdtemp(prefix="segmdl_")
    return cache["scratch"]


def bounded_batches(spark: SparkSession) -> None:
    """Arrow batches of at most so many rows and bytes: texts can be long. Tighter bounds of the session stay."""
    for name, most in (("maxRecordsPerBatch", 1000), ("maxBytesPerBatch", 16 << 20)):
        now = re.fullmatch(r"(\d+)b?", spark.conf.get(f"spark.sql.execution.arrow.{name}"))
        if not now or not 0 < int(now[1]) <= most:
            spark.conf.set(f"spark.sql.execution.arrow.{name}", str(most))


def give_back() -> None:
    """Memory that this Python process no longer uses goes back to the machine."""
    import ctypes

    import pyarrow

    process_cache().pop("powers", None)
    pyarrow.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        return


def released(run):
    """A function over Arrow batches that gives its memory back when its partition ends: workers are used again by other stages."""

    def wrapped(batches):
        yield from run(batches)
        give_back()

    return wrapped


class Scratch:
    """Parquet tables in the shared folder that cut lineage: executors may be lost at any time, the tables stay.

    An operator's last tables must live as long as its lazy result; `cleaned` deletes them once a result is written."""

    roots: list[str] = []

    def __init__(self, spark: SparkSession, owner: str):
        self.spark = spark
        bounded_batches(spark)
        self.root = f"{shared_dir(spark)}/segmdl-{owner}-{uuid.uuid4().hex}"
        Scratch.roots.append(self.root)
        self.saved = 0

    def save(self, df: DataFrame, name: str, *by: str) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").partitionBy(*by).parquet(path)
        self.saved += 1
        if self.saved % 8 == 0:  # plans that only dead frames hold go, here and in the JVM
            gc.collect()
            give_back()
        return self.read(name, df.schema)

    def read(self, name: str, schema) -> DataFrame:
        return self.spark.read.schema(schema).parquet(f"{self.root}/{name}")

    def drop(self, *names: str) -> None:
        for name in names:
            deleted(self.spark, f"{self.root}/{name}")


def deleted(spark: SparkSession, where: str) -> None:
    path = spark._jvm.org.apache.hadoop.fs.Path(where)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


@contextlib.contextmanager
def cleaned(spark: SparkSession):
    """Deletes at the end all scratch tables that were begun inside: write what shall stay elsewhere."""
    before = len(Scratch.roots)
    try:
        yield
    finally:
        for root in Scratch.roots[before:]:
            deleted(spark, root)
        del Scratch.roots[before:]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def range_bits(df: DataFrame, range_bytes: int, least: int, most: int) -> int:
    """First bits of a hash that number the ranges of a table: more for larger inputs, by the optimizer's estimate of their bytes."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return min(most, max(least, (size // range_bytes).bit_length()))


def clean_columns(df: DataFrame, *names: str) -> DataFrame:
    """Only the named columns, by position free of clashes with extra ones; a missing one is null."""
    have = set(df.columns)
    return df.select(*[df[n] if n in have else F.lit(None).alias(n) for n in names])


#: Bits of the table that says which rows a join can concern.
TABLE_BITS = 23


def fresh(df: DataFrame, *names: str) -> list[str]:
    """Column names like these that df does not have, in any case."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        new, k = f"_{name}", 0
        while new.lower() in taken:
            k += 1
            new = f"_{name}_{k}"
        taken.add(new.lower())
        out.append(new)
    return out


def marked(rows: DataFrame, key, ids: DataFrame, hit: str = "_hit") -> DataFrame:
    """rows with a column hit: false where key is surely none of ids (one column of longs), so that only the others travel to a join.

    The bit table has 2**TABLE_BITS bits, at most 131,072 rows of a broadcast, whatever the input; when it fills up, all rows travel."""
    at, word, bits = fresh(rows, "slot", "word", "bits")
    slot = lambda c: F.pmod(F.xxhash64(c), F.lit(1 << TABLE_BITS))
    s = ids.select(slot(F.col(f"`{ids.columns[0]}`")).alias("s"))
    words = s.groupBy(F.shiftright("s", 6).alias(word)).agg(F.expr("bit_or(shiftleft(1L, cast(s & 63 as int)))").alias(bits))
    out = rows.withColumn(at, slot(key))
    out = out.join(F.broadcast(words), F.shiftright(at, 6) == F.col(word), "left")
    found = F.expr(f"coalesce(shiftright({bits}, cast({at} & 63 as int)) & 1L, 0L) = 1L")
    return out.withColumn(hit, found).drop(at, word, bits)


def without_ids(rows: DataFrame, column: str, ids: DataFrame) -> DataFrame:
    """rows whose column is none of ids; a null is none. Rows that the bit table clears stay where they are."""
    name, hit = fresh(rows, "id", "hit")
    ids = ids.select(F.col(ids.columns[0]).alias(name)).distinct()
    m = marked(rows, rows[column], ids, hit)
    rest = m.where(F.col(hit)).join(ids, F.col(column) == F.col(name), "left_anti")
    return m.where(~F.col(hit)).unionByName(rest).drop(hit)


def word_count(text) -> F.Column:
    """Number of maximal runs of non-separators; null counts as none. One linear pass in the JVM."""
    squeezed = F.trim(F.translate(F.coalesce(text, F.lit("")), "\t\n\x0b\x0c\r", "     "))
    return F.when(squeezed == "", F.lit(0).cast("long")).otherwise(F.size(F.split(squeezed, " +")).cast("long"))


# --- hashing in numpy -------------------------------------------------------------------------------------------

_BASE = 0x9E3779B97F4A7C15 | 1
_MIX1, _MIX2 = 0xBF58476D1CE4E5B9, 0x94D049BB133111EB
_ROLES = (0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2**64, at least n of each; grown by doubling."""
    cache = process_cache()
    have = cache.get("powers")
    if have is None or len(have[0]) < n:
        size = 1 << max(16, (n - 1).bit_length())
        inverse = pow(_BASE, -1, 1 << 64)
        up, down = np.full(size, _BASE, np.uint64), np.full(size, inverse, np.uint64)
        up[0] = down[0] = 1
        cache["powers"] = have = (np.multiply.accumulate(up), np.multiply.accumulate(down))
    return have


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finalizer on 64-bit words."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(_MIX1)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(_MIX2)
    return x ^ (x >> np.uint64(31))


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """Running polynomial sums h with h[i] over data[:i]; any slice then hashes in constant time."""
    up, _ = powers(len(data) + 1)
    out = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=out[1:])
    return out


def slice_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of data[start:end], equal for equal bytes wherever they stand."""
    _, down = powers(len(prefix))
    return mix((prefix[end] - prefix[start]) * down[start] + (end - start).astype(np.uint64))


_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True


def word_edges(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the words of UTF-8 bytes begin and end."""
    inside = np.zeros(len(raw) + 2, bool)
    np.logical_not(_SPACE[raw], out=inside[1:-1])
    edge = np.flatnonzero(inside[1:] != inside[:-1])
    return edge[::2], edge[1::2]


def word_hashes(text: str) -> np.ndarray:
    """64-bit hashes of the words of a text, A-Z lower-cased, in order."""
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass").lower(), np.uint8)
    start, end = word_edges(raw)
    return slice_hash(prefix_hash(raw), start, end) if len(start) else np.zeros(0, np.uint64)


def shingle_set(words: np.ndarray, width: int = 5) -> np.ndarray:
    """Sorted distinct hashes of the word shingles; fewer words than width make one shingle, none make an empty set."""
    n = len(words)
    if not n:
        return words
    span = min(n, width)
    total = words[: n - span + 1] * np.uint64(_ROLES[0])
    for j in range(1, span):
        total += words[j : n - span + 1 + j] * np.uint64(_ROLES[j % 5] + 2 * (j // 5))
    total = np.sort(mix(total + np.uint64(span)))
    new = np.ones(len(total), bool)
    np.not_equal(total[1:], total[:-1], out=new[1:])
    return total[new]


# --- connected components ---------------------------------------------------------------------------------------


def components(edges: DataFrame, scratch: Scratch, name: str, rounds: int = 200) -> DataFrame:
    """(node, comp): the smallest node reachable over edges (a, b) of longs, for every node that has an edge.

    Alternates the two star contractions: larger neighbours move to the smallest neighbour, then each node to its smallest.
    The edge list never grows and it halves chains each round; every round is a written table."""
    now = scratch.save(
        edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), f"{name}-0"
    )
    last = None
    for k in range(1, rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")
        small = small.unionByName(least.select("u", F.col("m").alias("v")))
        new = scratch.save(small.distinct(), f"{name}-{k}")
        mark = new.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        scratch.drop(f"{name}-{k - 1}")
        now = new
        if mark == last:
            break
        last = mark
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    stars = now.groupBy("u").agg(F.min("v").alias("comp"))
    roots = now.select(F.col("v").alias("u")).distinct().join(stars.select("u"), "u", "left_anti")
    return stars.select(F.col("u").alias("node"), "comp").unionByName(roots.select(F.col("u").alias("node"), F.col("u").alias("comp")))


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def quiet_tokenizers() -> None:
    """One thread per task: the cluster's task slots are the parallelism."""
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    os.environ.setdefault("RAYON_NUM_THREADS", "1")
