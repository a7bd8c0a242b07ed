"""What the corpus operators share: shipping of the package, staged tables, word and
window hashing on Arrow buffers, and connected components.

Staged tables live in the folder of ``spark.checkpoint.dir`` (shared by driver and
executors), so a lost executor never costs a finished stage.
"""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import os
import tempfile
import uuid
import zipfile

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Bytes of text that the vectorised kernels take at once (a longer text goes alone).
SLICE_BYTES = 4 << 20
#: Bytes of text in a chunk: the unit in which a corpus join exchanges packed hashes.
CHUNK_BYTES = 4 << 20
#: Hashes that one packed bucket holds on average.
BUCKET_HASHES = 1 << 18

_shipped: set[str] = set()
_stages: list = []


# ---------------------------------------------------------------- session


def ship(spark: SparkSession) -> None:
    """Makes this package importable on the executors, once per application."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    top = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    path = os.path.join(tempfile.mkdtemp(), "thriftsort.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, names in os.walk(top):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.relpath(full, os.path.dirname(top)))
    spark.sparkContext.addPyFile(path)
    _shipped.add(app)


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share; a temporary one only where none is named."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        named = "file://" + tempfile.mkdtemp(prefix="thriftsort-")
        spark.sparkContext.setCheckpointDir(named)
        named = spark.sparkContext.getCheckpointDir()
    return named.rstrip("/")


@contextlib.contextmanager
def shuffle_cleanup(spark: SparkSession):
    """Within it, the shuffle files of an execution go when the execution ends."""
    before = spark.conf.get(CLEANUP, None)
    spark.conf.set(CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.unset(CLEANUP) if before is None else spark.conf.set(CLEANUP, before)


def staged(df: DataFrame) -> DataFrame:
    """Writes df as Parquet to the shared folder and returns the table read again.

    It cuts lineage durably; the shuffles that made it are removed at once.
    The folder goes when the driver's Python ends.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/staged-{uuid.uuid4().hex}"
    with shuffle_cleanup(spark):
        df.write.parquet(path)
    _stages.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def _remove(spark: SparkSession, path: str) -> None:
    with contextlib.suppress(Exception):
        jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(conf).delete(p, True)


def discard(df: DataFrame) -> None:
    """Removes the files of a staged table that nothing reads any more."""
    for path in {os.path.dirname(f) for f in df.inputFiles()}:
        _remove(df.sparkSession, path)


@atexit.register
def _drop_stages() -> None:
    for spark, path in _stages:
        _remove(spark, path)


def release() -> None:
    """Gives memory that this Python worker has freed back to the system.

    Workers live on from stage to stage, so what their allocators keep adds up.
    """
    pa.default_memory_pool().release_unused()
    # Only the C library of Linux has it.
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# ---------------------------------------------------------------- words


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64 bits."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_SPACE = np.zeros(256, bool)
_SPACE[[32, *range(9, 14)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Bytes of a span from which on it is hashed by itself.
_LONG = 64
#: What of eight bytes belongs to a span with 0 to 8 bytes left.
_KEEP = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
#: Spans that are hashed at once.
SPANS = 1 << 17


def span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, seed: int = 0) -> np.ndarray:
    """A 64-bit hash of each span data[start:end]; seeds give independent ones.

    Eight bytes at a time go through a bijective mixer, so that no structure of the bytes
    cancels out (as it does in polynomials modulo 2^64); long spans take xxh3.
    """
    out = np.empty(len(start), np.uint64)
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    eight = np.ndarray(len(data) + 1, "<u8", padded, strides=(1,))
    for at in range(0, len(start), SPANS):
        lo, n = start[at : at + SPANS], end[at : at + SPANS] - start[at : at + SPANS]
        h = mix(n.astype(np.uint64) + np.uint64((0x9E3779B97F4A7C15 * (2 * seed + 1)) % (1 << 64)))
        live, k = np.flatnonzero(n <= _LONG), 0
        while len(live):
            left = n[live] - k
            h[live] = mix(h[live] ^ (eight[lo[live] + k] & _KEEP[np.minimum(left, 8)])) + np.uint64(0x632BE59BD9B4E019)
            k += 8
            live = live[left > 8]
        for i in np.flatnonzero(n > _LONG).tolist():
            h[i] = xxhash.xxh3_64_intdigest(data[lo[i] : lo[i] + n[i]], seed)
        out[at : at + SPANS] = h
    return out


def same_spans(a: np.ndarray, a_start: np.ndarray, a_end: np.ndarray, b: np.ndarray, b_start: np.ndarray, b_end: np.ndarray) -> np.ndarray:
    """Whether spans of bytes a[a_start:a_end] and b[b_start:b_end] are the same, pair by pair."""
    n = a_end - a_start
    out = n == b_end - b_start
    eight = lambda v: np.ndarray(len(v) + 1, "<u8", np.concatenate([v, np.zeros(8, np.uint8)]), strides=(1,))
    x = eight(a)
    y = x if b is a else eight(b)
    live, k = np.flatnonzero(out & (n <= _LONG)), 0
    while len(live):
        left = n[live] - k
        out[live] &= ((x[a_start[live] + k] ^ y[b_start[live] + k]) & _KEEP[np.minimum(left, 8)]) == 0
        k += 8
        live = live[left > 8]
    for r in np.flatnonzero(out & (n > _LONG)).tolist():
        out[r] = a[a_start[r] : a_end[r]].tobytes() == b[b_start[r] : b_end[r]].tobytes()
    return out


def text_slices(texts: pa.Array, size: int = SLICE_BYTES):
    """(first row, rows) of runs of rows with at most size bytes of text, or one row."""
    lens = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    at, n = 0, len(lens)
    ends = np.cumsum(lens)
    while at < n:
        base = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, base + size, "right")))
        yield at, to - at
        at = to


class Words:
    """The words ``[^\\x20\\x09-\\x0D]+`` of a few texts, as spans of their UTF-8 bytes.

    buf: the bytes; start, end: of each word; first: index of each text's first word,
    with one entry more at the end. Null texts have no words.
    """

    def __init__(self, texts: pa.Array):
        if isinstance(texts, pa.ChunkedArray):
            texts = texts.combine_chunks()
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        n = len(texts)
        _, offsets, data = texts.buffers()
        off = np.frombuffer(offsets, np.int64, n + 1 + texts.offset)[texts.offset :]
        self.buf = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None and n else np.zeros(0, np.uint8)
        self.text_at = off - off[0]
        word = ~_SPACE[self.buf]
        begins, ends = word.copy(), word.copy()
        begins[1:] &= ~word[:-1]
        ends[:-1] &= ~word[1:]
        cut = self.text_at[(self.text_at > 0) & (self.text_at < len(self.buf))]
        begins[cut] |= word[cut]
        ends[cut - 1] |= word[cut - 1]
        self.start, self.end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        self.first = np.searchsorted(self.start, self.text_at)

    def __len__(self) -> int:
        return len(self.start)

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def hashes(self, lower: bool = False, seed: int = 0) -> np.ndarray:
        """A 64-bit hash of each word, of its A-Z lower-cased bytes if asked."""
        return span_hashes(_LOWER[self.buf] if lower else self.buf, self.start, self.end, seed)

    def same(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Whether words i[k] and j[k] are the same bytes."""
        return same_spans(self.buf, self.start[i], self.end[i], self.buf, self.start[j], self.end[j])

    def word_bytes(self, i: int) -> bytes:
        return self.buf[self.start[i] : self.end[i]].tobytes()


def windows(g: np.ndarray, w: int, seed: int = 1) -> np.ndarray:
    """Hashes of all runs of w neighbours in g (also across texts: the caller masks).

    Runs of 1, 2, 4, ... are combined and mixed, so w costs its logarithm.
    """
    n = len(g) - w + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    q = np.uint64((0xD6E8FEB86659FD93 * (2 * seed + 1)) % (1 << 64) | 1)
    out, power, size, have = None, g, 1, 0
    while True:
        if w & size:
            part = power[have : have + n]
            out = part if out is None else mix(out * q + part)
            have += size
        if 2 * size > w:
            return mix(out + np.uint64(w * 7919 + seed))
        power = mix(power[:-size] * q + power[size:])
        size *= 2


def ranges(starts: np.ndarray, lens: np.ndarray) -> np.ndarray:
    """The indices starts[i], ..., starts[i] + lens[i] - 1 of all i, one after the other."""
    total = int(lens.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lens)
    return np.arange(total, dtype=np.int64) + np.repeat(starts - (ends - lens), lens)


# ---------------------------------------------------------------- packed exchange


def chunk_of(id_col, text_hash, n: int) -> Column:
    """The chunk of a row: rows that share an id, or have none, are spread by their texts."""
    return F.pmod(F.xxhash64(id_col, text_hash), F.lit(n)).cast("int")


def with_chunk(docs: DataFrame, id_col: str, text_col: str, keep: list[str] | None = None) -> tuple[DataFrame, int, int]:
    """(id_col, text_col, keep, chunk), number of chunks, bytes of text.

    A chunk is a pseudo-random share of the rows with CHUNK_BYTES of text on average, so its
    size doesn't depend on sources, ids or copies (but for rows alike in id and text). The
    number follows the input.
    """
    size = docs.agg(F.sum(F.octet_length(text_col))).head()[0] or 0
    n = int(size // CHUNK_BYTES) + 1
    return docs.select(id_col, text_col, *(keep or [])).withColumn("chunk", chunk_of(id_col, F.xxhash64(text_col), n)), n, size


def buckets_for(hashes: float) -> int:
    return int(hashes // BUCKET_HASHES) + 1


def by_bucket(h: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Order that sorts by (bucket, hash), and where each of n buckets begins."""
    b = (h >> np.uint64(40)) % np.uint64(n)
    order = np.lexsort((h, b))
    return order, np.searchsorted(b[order], np.arange(n + 1, dtype=np.uint64))


def u64(blob) -> np.ndarray:
    return np.frombuffer(blob, np.uint64)


def packed(column) -> np.ndarray:
    """The 64-bit hashes of all blobs of a column, one after the other."""
    return np.frombuffer(b"".join(column.to_pylist()), np.uint64)


def shared_hashes(chunks: DataFrame, hashes, n_buckets: int, told: DataFrame | None = None, kind: type = np.uint64) -> DataFrame:
    """(chunk, blob): for each chunk, those of its hashes that another chunk has as well.

    hashes: a function from a chunk's rows (and its rows of told, if given) to an array. Each chunk sends its distinct
    hashes in packed blobs to buckets of the hash space; a bucket answers each chunk. A hash that
    fills a third of all rows thus comes once from each chunk. With np.uint32 as kind only the lower halves of
    hashes travel; then a few are told as shared that aren't.
    """

    def send(t: pa.Table, *more: pa.Table) -> pa.Table:
        release()
        h = np.unique(hashes(t, *more))
        order, cut = by_bucket(h, n_buckets)
        some = np.flatnonzero(np.diff(cut))
        h = h[order].astype(kind)
        return pa.table({"bucket": pa.array(some.astype(np.int32)), "chunk": pa.array(np.full(len(some), t.column("chunk")[0].as_py(), np.int32)), "blob": pa.array([h[cut[b] : cut[b + 1]].tobytes() for b in some], pa.binary())})

    def answer(t: pa.Table) -> pa.Table:
        release()
        blobs = t.column("blob").to_pylist()
        h, lens = np.frombuffer(b"".join(blobs), kind), np.array([len(x) for x in blobs]) // np.dtype(kind).itemsize
        order = np.argsort(h)
        ranked = h[order]
        again = np.zeros(len(h), bool)
        same = ranked[1:] == ranked[:-1]
        again[order[1:][same]] = True
        again[order[:-1][same]] = True
        cut = np.append(0, np.cumsum(lens))
        blobs = [h[a:b][again[a:b]].tobytes() for a, b in zip(cut[:-1], cut[1:], strict=True)]
        return pa.table({"chunk": t.column("chunk"), "blob": pa.array(blobs, pa.binary())}).filter(pa.array([bool(x) for x in blobs], pa.bool_()))

    kinds = "bucket int, chunk int, blob binary"
    if told is None:
        sent = chunks.groupBy("chunk").applyInArrow(send, kinds)
    else:
        sent = chunks.groupBy("chunk").cogroup(told.groupBy("chunk")).applyInArrow(lambda t, more: send(t, more) if t.num_rows else pa.table({"bucket": pa.array([], pa.int32()), "chunk": pa.array([], pa.int32()), "blob": pa.array([], pa.binary())}), kinds)
    return sent.groupBy("bucket").applyInArrow(answer, "chunk int, blob binary")


# ---------------------------------------------------------------- components


def components(edges: DataFrame) -> DataFrame:
    """(node, root) of each node of the undirected edges (u, v): root is the smallest
    node that can be reached.

    Contraction: each node hooks to its smallest neighbour, chains of hooks are halved by
    pointer doubling, and edges are rewritten to their roots until none is left. Every
    round is a staged table; no group of edges is gathered, only minima are.
    """
    edges = staged(edges.select("u", "v").where("u <> v").distinct())
    labels = None
    while True:
        if edges.isEmpty():
            break
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        hook = staged(both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("node"), F.least("u", "m").alias("root")))
        while True:
            up = hook.select(F.col("node").alias("root"), F.col("root").alias("above"))
            hook = staged(hook.join(up, "root").select("node", F.col("above").alias("root"), (F.col("root") != F.col("above")).alias("moved")))
            done = hook.where("moved").isEmpty()
            hook = hook.select("node", "root")
            if done:
                break
        if labels is None:
            labels = hook
        else:
            far = hook.select(F.col("node").alias("root"), F.col("root").alias("above"))
            labels = staged(labels.join(far, "root", "left").select("node", F.coalesce("above", "root").alias("root")))
        a = hook.select(F.col("node").alias("u"), F.col("root").alias("ru"))
        b = hook.select(F.col("node").alias("v"), F.col("root").alias("rv"))
        edges = staged(edges.join(a, "u").join(b, "v").where("ru <> rv").select(F.least("ru", "rv").alias("u"), F.greatest("ru", "rv").alias("v")).distinct())
    if labels is None:
        labels = edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return labels
