"""Shared pieces: shared-folder cuts, size-checked broadcasts, word rules, packed blocks."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The six ASCII white-space characters that separate words.
SPACES = " \t\n\x0b\x0c\r"
WORD = r"[^\x20\x09-\x0D]+"
A_Z = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
DOC_COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: spark.checkpoint.dir. Where it is unset, a temporary one in local mode
    (tests); on a cluster that is an error, since executors would not see it."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        where = held.get() if held.isDefined() else None
    if not where:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        where = tempfile.mkdtemp(prefix="wideappeal-ckpt-")
    if spark.sparkContext._jsc.sc().getCheckpointDir().isEmpty():
        spark.sparkContext.setCheckpointDir(where)
    return where.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Compute df once and cut its lineage with a reliable checkpoint."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stash(df: DataFrame, label: str) -> DataFrame:
    """Write df as Parquet in the shared folder and read it back (smaller than a checkpoint, columns prunable)."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "snappy").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def forget(*tables: DataFrame) -> None:
    """Delete stashed tables that no later step reads: what was computed from them has been written down."""
    for df in tables:
        for path in {p.rsplit("/", 1)[0] for p in df.inputFiles()}:
            spark = df.sparkSession
            if path.startswith(shared_dir(spark)) or shared_dir(spark).split(":", 1)[-1].rstrip("/") in path:
                where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
                where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def free_shuffles(spark: SparkSession) -> None:
    """Let Spark drop the shuffle files of finished jobs now instead of at the next garbage collection.

    The session holds on to its latest execution, so an empty one comes first.
    """
    import gc

    spark.range(1).write.format("noop").mode("overwrite").save()
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def trim() -> None:
    """Give freed memory of a Python worker back: workers live on between tasks."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def small(df: DataFrame, most_rows: int) -> DataFrame:
    """df marked for broadcast if it has at most most_rows rows, else as it is (a shuffled join, split by AQE)."""
    return F.broadcast(df) if df.limit(most_rows + 1).count() <= most_rows else df


def unused(df: DataFrame, name: str) -> str:
    """A column name like name that df has not (Spark names match in any case)."""
    have = {c.lower() for c in df.columns}
    while f"__{name}".lower() in have:
        name += "_"
    return f"__{name}"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def word_count(text: Column) -> Column:
    """Number of words of a text, 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def ascii_lower(c: Column) -> Column:
    return F.translate(c, A_Z, A_Z.lower())


def unit_hash(*cols: Column) -> Column:
    """Uniform double in [0, 1) from a hash of cols."""
    return F.shiftrightunsigned(F.xxhash64(*cols), 11).cast("double") / F.lit(float(1 << 53))


def parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def words_of(text: str | None) -> list[bytes]:
    """Lower-cased words; bytes.split() and bytes.lower() follow exactly the ASCII rules of the contracts."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


class WordHash(dict):
    """Word -> 64-bit hash, remembered; the memory is bounded by starting anew."""

    most = 100_000

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.most:
            self.clear()
        h = xxhash.xxh3_64_intdigest(word)
        self[word] = h
        return h


def hashed(cache: WordHash, words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(cache.__getitem__, words), dtype=np.uint64, count=len(words))


#: For hashes of all words of a text at once: a number for each byte (A-Z as a-z), a base, and its inverse modulo 2^64.
_BYTES = np.random.default_rng(1).integers(0, 1 << 64, 256, np.uint64)
_BYTES[65:91] = _BYTES[97:123]
_SOLID = np.ones(256, bool)
_SOLID[list(SPACES.encode())] = False
_BASE = 0x9E3779B97F4A7C15
_POWERS: list[np.ndarray] = []


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _POWERS or len(_POWERS[0]) < n:
        _POWERS[:] = [np.multiply.accumulate(np.concatenate([np.ones(1, np.uint64), np.full(n - 1, x, np.uint64)])) for x in (_BASE, pow(_BASE, -1, 1 << 64))]
    return _POWERS[0], _POWERS[1]


def word_hashes(body: bytes, sizes: np.ndarray, piece: int = 1 << 20) -> tuple[np.ndarray, np.ndarray]:
    """(64-bit hash of every word, A-Z lower-cased, words of each text) of texts of these sizes that stand behind each other.
    A word is a polynomial in its bytes' numbers; sums over all bytes so far give all words of a piece at once."""
    b = np.frombuffer(body, np.uint8)
    at = np.concatenate([[0], np.cumsum(np.maximum(sizes, 0))]).astype(np.int64)
    edge = np.zeros(len(b) + 1, bool)
    edge[at] = True
    solid = np.append(_SOLID[b], False)
    starts = np.flatnonzero(solid[:-1] & (edge[:-1] | ~np.append(False, solid[:-2])))
    ends = np.flatnonzero(solid[:-1] & (edge[1:] | ~solid[1:])) + 1
    out, i = np.empty(len(starts), np.uint64), 0
    while i < len(starts):
        s = starts[i]
        j = max(i + 1, int(np.searchsorted(ends, s + piece, "right")))
        up, down = _powers(max(piece, int(ends[j - 1] - s)))
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(_BYTES[b[s : ends[j - 1]]] * up[: ends[j - 1] - s])])
        out[i:j] = (total[ends[i:j] - s] - total[starts[i:j] - s]) * down[starts[i:j] - s]
        i = j
    return mix(out + (ends - starts).astype(np.uint64)), np.diff(np.searchsorted(starts, at))


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def planes(x: np.ndarray, width: int) -> bytes:
    """The low `width` bytes of each number, one byte plane after the other: sorted numbers then compress well."""
    return np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width].T).tobytes()


def from_planes(b: bytes, n: int, width: int) -> np.ndarray:
    out = np.zeros((n, 8), np.uint8)
    out[:, :width] = np.frombuffer(b, np.uint8, n * width).reshape(width, n).T
    return out.reshape(-1).view("<u8")


def pack(*arrays: tuple[np.ndarray, int]) -> bytes:
    """Compressed block of number columns, each with the bytes it needs per value."""
    head = np.array([len(arrays), *[k for a, w in arrays for k in (len(a), w)]], "<i8").tobytes()
    return zstandard.ZstdCompressor(level=1).compress(head + b"".join(planes(a, w) for a, w in arrays))


def unpack(blob: bytes) -> list[np.ndarray]:
    raw = zstandard.ZstdDecompressor().decompress(blob)
    k = int(np.frombuffer(raw, "<i8", 1)[0])
    shape = np.frombuffer(raw, "<i8", 2 * k, 8).reshape(k, 2)
    at, out = 8 + 16 * k, []
    for n, w in shape.tolist():
        out.append(from_planes(raw[at : at + n * w], n, w))
        at += n * w
    return out


CHUNK = "chunk long, ids binary, sizes binary, body binary"


def chunked(docs: DataFrame, chunk_bytes: int = 2_000_000) -> DataFrame:
    """Documents (doc_id, text) as compressed blocks of about chunk_bytes of text, cut in the shared folder.

    A block is chosen by a hash of doc_id, so rows of one doc_id share a block. ids: int64 in ascending order,
    sizes: int64 bytes of each text (-1: null), body: zstd of all texts. Later steps join on the block number and
    move these few rows instead of documents.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    total = docs.agg(F.coalesce(F.sum(F.octet_length("text") + 200), F.lit(0)).alias("b")).first()["b"]
    n = max(parts(docs.sparkSession), int(total // chunk_bytes) + 1)
    key = F.pmod(F.xxhash64("doc_id"), F.lit(n)).alias("chunk")

    def block(pdf):
        import pandas as pd

        pdf = pdf.sort_values("doc_id", kind="stable", na_position="first")
        raw = [None if t is None else t.encode("utf-8", "surrogatepass") for t in pdf["text"]]
        ids = np.array([-(1 << 63) if x is None or x != x else int(x) for x in pdf["doc_id"]], "<i8")
        sizes = np.array([-1 if r is None else len(r) for r in raw], "<i8")
        body = zstandard.ZstdCompressor(level=3).compress(b"".join(r for r in raw if r))
        return pd.DataFrame({"chunk": [pdf["chunk"].iloc[0]], "ids": [ids.tobytes()], "sizes": [sizes.tobytes()], "body": [body]})

    keyed = docs.select(key, "doc_id", "text")
    return stash(keyed.groupBy("chunk").applyInPandas(block, CHUNK), "chunks")


def unblock(ids: bytes, sizes: bytes, body: bytes) -> tuple[np.ndarray, np.ndarray, bytes]:
    return np.frombuffer(ids, "<i8"), np.frombuffer(sizes, "<i8"), zstandard.ZstdDecompressor().decompress(body)


def bucket_of(h: np.ndarray, n: int) -> np.ndarray:
    """Bucket 0..n-1 by the high bits, so buckets are ranges of the hash."""
    return ((h >> np.uint64(32)) * np.uint64(n) >> np.uint64(32)).astype(np.int64)
