"""Shared helpers of the training-data operators: storage of intermediate tables and vectorised text hashing."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes that separate words: space and the controls 9 to 13.
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
_BASE = 0x9E3779B97F4A7C15


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share; a temporary one only where the session names none (tests, local mode)."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        folder = getattr(shared_dir, "own", None)
        if folder is None:
            folder = shared_dir.own = tempfile.mkdtemp(prefix="gridjoin-")
            atexit.register(shutil.rmtree, folder, True)
    return folder.rstrip("/")


def stored(df: DataFrame, partitions: int | None = None) -> DataFrame:
    """Write df to the shared folder as Parquet and read it again: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/table-{uuid.uuid4().hex}"
    (df.coalesce(partitions) if partitions else df).write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored_path = path
    return out


def numbered(df: DataFrame) -> DataFrame:
    """df with columns named by place, so that no other column's name (in any case) can clash."""
    return df.toDF(*(f"c{i}" for i in range(len(df.columns))))


def place(df: DataFrame, name: str) -> str:
    return f"c{df.columns.index(name)}"


def picked(df: DataFrame, **kinds: str) -> DataFrame:
    """The named columns, cast to the given types; all others go."""
    flat = numbered(df)
    return flat.select(*(F.col(place(df, n)).cast(k).alias(n) for n, k in kinds.items()))


def thinned(df: DataFrame, deal, limit: int) -> DataFrame:
    """df cut by a hash to little more than `limit` rows (all of them if there are fewer), so that taking the first `limit` in
    some order sends about that many rows to the driver however many tasks there are."""
    rows = df.count()
    share = min(1.0, 1.2 * (limit + 50) / max(rows, 1))
    return df if share >= 1 else df.where(F.pmod(F.xxhash64(deal, F.lit(29)), F.lit(1 << 30)) < int(share * (1 << 30)))


def discard(df: DataFrame) -> None:
    """Delete a table written by stored() that no later plan reads."""
    path = getattr(df, "stored_path", None)
    if path:
        jvm = df.sparkSession._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        with contextlib.suppress(Exception):
            where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(where, True)


def text_bytes(docs: DataFrame) -> int:
    """Bytes of all texts: sizes the numbers of buckets, which therefore grow with the data."""
    return int(docs.agg(F.coalesce(F.sum(F.octet_length("text").cast("long")), F.lit(0))).first()[0])


def parts(total: int, each: int, least: int = 1) -> int:
    return max(least, -(-total // each))


def mix64(x: np.ndarray) -> np.ndarray:
    """Bijective finaliser of 64-bit values."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def powers(n: int) -> np.ndarray:
    """_BASE**0 .. _BASE**(n-1) modulo 2**64, grown on demand."""
    have = getattr(powers, "have", None)
    if have is None or len(have) < n:
        have = np.full(max(n, 1024), _BASE, np.uint64)
        have[0] = 1
        powers.have = have = np.multiply.accumulate(have)
    return have[:n]


def word_hashes(buffer: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words of many texts at once.

    buffer: bytes of texts laid end to end, each followed by a space byte; starts: first byte of each text.
    Returns word hashes (64 bits), word start and end offsets, and the number of words of each text.
    """
    space = SPACE[buffer]
    word = ~space
    edge = np.diff(word.astype(np.int8), prepend=np.int8(0))
    first = np.flatnonzero(edge == 1)
    last = np.flatnonzero(edge == -1)
    if len(last) < len(first):
        last = np.append(last, len(buffer))
    if not len(first):
        return np.zeros(0, np.uint64), first, last, np.zeros(len(starts), np.int64)
    lengths = last - first
    letters = buffer[word].astype(np.uint64) + np.uint64(1)
    begin = np.cumsum(lengths) - lengths
    place = np.arange(len(letters), dtype=np.int64) - np.repeat(begin, lengths)
    hashes = np.add.reduceat(letters * powers(int(lengths.max()))[place], begin)
    hashes = mix64(hashes + lengths.astype(np.uint64))
    counts = np.diff(np.append(np.searchsorted(first, starts), len(first)))
    return hashes, first, last, counts


def lay_out(texts: list, lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Buffer and starts for word_hashes(); only A-Z are lower-cased, null counts as empty."""
    raw = [(t or "").encode("utf-8", "surrogatepass") for t in texts]
    joined = b" ".join(raw) + b" "
    sizes = np.fromiter((len(r) + 1 for r in raw), np.int64, len(raw))
    return np.frombuffer(joined.lower() if lower else joined, np.uint8), np.cumsum(sizes) - sizes


def shingle_sets(texts: list, words: int = 5) -> list[np.ndarray]:
    """Sorted distinct 64-bit hashes of each text's word shingles; fewer words: the whole sequence; none: empty."""
    buffer, starts = lay_out(texts)
    hashes, _, _, counts = word_hashes(buffer, starts)
    ends = np.cumsum(counts)
    if len(hashes) >= words:
        rolled = hashes[: len(hashes) - words + 1].copy()
        for k in range(1, words):
            rolled *= np.uint64(_BASE)
            rolled += hashes[k : len(hashes) - words + 1 + k]
        rolled = mix64(rolled)
    else:
        rolled = np.zeros(0, np.uint64)
    out = []
    for n, end in zip(counts.tolist(), ends.tolist()):
        if n >= words:
            own = np.sort(rolled[end - n : end - words + 1])
            keep = np.ones(len(own), bool)
            np.not_equal(own[1:], own[:-1], out=keep[1:])
            out.append(own[keep])
        elif n:
            one = np.zeros(1, np.uint64)
            for h in hashes[end - n : end]:
                one = one * np.uint64(_BASE) + h
            out.append(mix64(one + np.uint64(n)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def slices(batch, column: str = "text", size: int = 8 << 20):
    """Consecutive parts of an Arrow batch with about `size` bytes of text each, at least one row: bounds a worker's memory."""
    import pyarrow.compute as pc

    ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
    at = 0
    while at < batch.num_rows:
        done = int(ends[at - 1]) if at else 0
        stop = max(at + 1, int(np.searchsorted(ends, done + size, side="right")))
        yield batch.slice(at, stop - at)
        at = stop
