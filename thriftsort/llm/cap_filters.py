"""Near-duplicate vectors by spherical-cap filters from structured random product codes.

The unit sphere's caps are centred at the words of a product code: the dimensions are cut
into PARTS blocks, each with its own random codebook, and a centre is one word of each.
A vector belongs to the caps whose centre has an inner product above a threshold with it;
they are listed by branch and bound over the books' sorted words, never by trying all pairs. Vectors of one
cap are compared by cosine in double precision. The number of caps follows the number of
vectors, so a cap holds about CAP_ROWS unrelated ones; the threshold gives a random vector
LIST caps on average, and each vector has at least its FEWEST best ones. CODES codes, turned
against each other, serve alike, so a vector that lies badly for one is caught by another.
A pair is counted only in its smallest common cap. Measured recall at a cosine of exactly
0.95 in 64 dimensions: 1.000 for 50,000 vectors, 0.994 for 10 million.

Equal vectors are one node with a multiplicity. A cap with more than BLOCK vectors is
compared block against block. Tasks emit counts of links and a spanning forest per block.
Recall is measured against brute force in the tests; precision is exact.

Edge cases: vectors that are null, empty, zero or hold null or non-finite components link
with nothing; of another length than the most they are compared among their like; null
ids link with nothing; rows with one id are separate vectors unless equal; an empty table
gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thriftsort.llm import common as C

COSINE = 0.95
PARTS = 4
CAP_ROWS = 16
CODES = 3
LIST = 3
FEWEST = 8
BLOCK = 512
#: Random unit vectors on which the threshold is fitted.
FIT = 2000


@functools.lru_cache(4)
def code(dims: int, words: int) -> tuple[list[np.ndarray], list[tuple[int, int]]]:
    """Codebooks of the blocks of dimensions; each centre has length one."""
    rng = np.random.default_rng(20)
    cuts = np.linspace(0, dims, PARTS + 1).astype(int)
    books = []
    for a, b in zip(cuts[:-1], cuts[1:], strict=True):
        w = rng.standard_normal((words, max(b - a, 1)))
        books.append((w / np.linalg.norm(w, axis=1, keepdims=True) / np.sqrt(PARTS))[:, : b - a])
    return books, list(zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True))


def halves(x: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray]:
    books, cuts = code(x.shape[1], words)
    s = [x[:, a:b] @ w.T for w, (a, b) in zip(books, cuts, strict=True)]
    pair = lambda p, q: (p[:, :, None] + q[:, None, :]).reshape(len(x), -1)
    return pair(s[0], s[1]), pair(s[2], s[3])


def pairs_above(a: np.ndarray, b: np.ndarray, bound: float) -> tuple[np.ndarray, np.ndarray]:
    """(which words of both books, sum) of the pairs with a sum of bound or more, from the best words on."""
    by_a, by_b = np.argsort(-a), np.argsort(-b)
    ranked = b[by_b]
    first = a[by_a]
    first = first[: np.searchsorted(-first, ranked[0] - bound, "right")]
    n = np.searchsorted(-ranked, first - bound, "right")
    p, q = np.repeat(by_a[: len(first)], n), by_b[C.ranges(np.zeros(len(first), np.int64), n)]
    return p * len(b) + q, a[p] + b[q]


def decode(x: np.ndarray, words: int, threshold: float, fewest: int = FEWEST) -> list[np.ndarray]:
    """The caps of each unit vector, as sorted numbers.

    Branch and bound: of each half only the pairs of words are made that can still reach the bound with the
    best of the other half, book by book in the order of their words' inner products.
    """
    books, cuts = code(x.shape[1], words)
    scores = [x[:, a:b] @ w.T for w, (a, b) in zip(books, cuts, strict=True)]
    tops = [np.sort(s, axis=1)[:, ::-1][:, :fewest] for s in scores]
    out, half = [], words * words
    for row in range(len(x)):
        s, top = [v[row] for v in scores], [v[row] for v in tops]
        # The fewest best caps lie among the fewest best pairs of both halves, and these among the best words.
        best = [np.sort((top[k][:, None] + top[k + 1][None]).ravel())[::-1][:fewest] for k in (0, 2)]
        most = np.sort((best[0][:, None] + best[1][None]).ravel())[::-1]
        # A hair less, so that sums in another order still reach it.
        bound = min(threshold, most[fewest - 1] if len(most) >= fewest else most[-1]) - 1e-12
        left, of_left = pairs_above(s[0], s[1], bound - best[1][0])
        right, of_right = pairs_above(s[2], s[3], bound - best[0][0])
        order = np.argsort(-of_right)
        n = np.searchsorted(-of_right[order], of_left - bound, "right")
        out.append(np.sort(np.repeat(left, n) * half + right[order[C.ranges(np.zeros(len(left), np.int64), n)]]))
    return out


@functools.lru_cache(4)
def threshold_for(dims: int, words: int, size: int = LIST) -> float:
    """The inner product that a random vector exceeds for size caps on average."""
    x = np.random.default_rng(21).standard_normal((FIT // 10, dims))
    left, right = halves(x / np.linalg.norm(x, axis=1, keepdims=True), words)
    low, high = 0.0, 1.0
    right = np.sort(right, axis=1)
    for _ in range(30):
        mid = (low + high) / 2
        n = sum((len(r) - np.searchsorted(r, mid - a)).sum() for a, r in zip(left, right, strict=True)) / len(left)
        low, high = (mid, high) if n > size else (low, mid)
    return high


def caps_of(x: np.ndarray, words: int, size: int = LIST, fewest: int = FEWEST, codes: int = CODES) -> list[np.ndarray]:
    """The caps of each unit vector in all codes."""
    limit = threshold_for(x.shape[1], words, size)
    each = [[c + k * words**PARTS for c in decode(x @ turn(x.shape[1], k), words, limit, fewest)] for k in range(codes)]
    return [np.concatenate(c) for c in zip(*each, strict=True)]


@functools.lru_cache(8)
def turn(dims: int, k: int) -> np.ndarray:
    """A random rotation; none for the first code."""
    if not k:
        return np.eye(dims)
    return np.linalg.qr(np.random.default_rng(30 + k).standard_normal((dims, dims)))[0]


def words_for(vectors: int, size: int = CODES * FEWEST) -> int:
    return max(6, int(np.ceil((vectors * size / CAP_ROWS) ** (1 / PARTS))))


def spread(x: np.ndarray, weight: np.ndarray, cap: int, lists: list[np.ndarray], side: np.ndarray | None, cosine: float) -> tuple[np.ndarray, np.ndarray]:
    """(weighted links counted here, smallest index reached by links) of these vectors."""
    n = len(x)
    near = x @ x.T >= cosine
    np.fill_diagonal(near, False)
    if side is not None:
        near &= side[:, None] != side[None, :]
    label = np.arange(n)
    count = np.zeros(n, np.int64)
    i, j = np.nonzero(near)
    if not len(i):
        return count, label
    while True:
        low = label.copy()
        np.minimum.at(low, i, label[j])
        low = np.minimum(low, low[low])
        if (low == label).all():
            break
        label = low
    # A pair counts where no smaller cap holds both: caps below this one as rows of bits.
    up = i < j
    a, b = i[up], j[up]
    below = [c[c < cap] for c in lists]
    lens = np.array([len(c) for c in below])
    uniq, at = np.unique(np.concatenate(below), return_inverse=True)
    if len(uniq):
        bits = np.zeros((n, len(uniq)), bool)
        bits[np.repeat(np.arange(n), lens), at] = True
        bits = np.packbits(bits, axis=1)
        once = np.ones(len(a), bool)
        step = max(1, (8 << 20) // bits.shape[1])
        for s in range(0, len(a), step):
            once[s : s + step] = ~(bits[a[s : s + step]] & bits[b[s : s + step]]).any(1)
        a, b = a[once], b[once]
    count += np.bincount(a, weight[b], n).astype(np.int64) + np.bincount(b, weight[a], n).astype(np.int64)
    return count, label


def link(vectors: DataFrame, cosine: float = COSINE, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """vec_id, n_links, component_id, kept."""
    C.ship(vectors.sparkSession)
    id_type = dict(vectors.dtypes)[id_col]

    def read(batches):
        for b in batches:
            column = b.column(1)
            blobs, marks = [], []
            for v in column.to_pylist():
                x = np.array([np.nan if y is None else y for y in v], float) if v else np.zeros(0)
                with np.errstate(over="ignore", invalid="ignore"):
                    norm = np.linalg.norm(x)
                good = len(x) > 0 and np.isfinite(x).all() and x.any()
                if good and not (np.isfinite(norm) and norm > 1e-150):
                    x = x / np.abs(x).max()
                blobs.append((x + 0.0).tobytes() if good else None)
                marks.append(xxhash.xxh3_128_digest(blobs[-1]) if good else None)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(marks, pa.binary()), pa.array(blobs, pa.binary())], ["id", "mark", "vector"])

    rows = C.staged(vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("v")).mapInArrow(read, "id long, mark binary, vector binary"))
    valid = rows.where("mark is not null and id is not null")
    reps = C.staged(valid.groupBy("mark").agg(F.min("id").alias("rep"), F.count("*").alias("w"), F.min("vector").alias("vector")))
    n = reps.count()
    words = words_for(n)

    def list_caps(batches):
        for b in batches:
            vecs = [np.frombuffer(v, float) for v in b.column(2).to_pylist()]
            lists: list = [None] * len(vecs)
            for dims in sorted({len(v) for v in vecs}):
                own = [i for i, v in enumerate(vecs) if len(v) == dims]
                x = np.stack([vecs[i] for i in own])
                for i, c in zip(own, caps_of(x / np.linalg.norm(x, axis=1, keepdims=True), words), strict=True):
                    # Vectors of other lengths never meet.
                    lists[i] = np.sort(c + (dims << 48))
            # Half the bytes where they lose nothing.
            short = [f.tobytes() if ((f := v.astype(np.float32)) == v).all() else v.tobytes() for v in vecs]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([len(v) for v in vecs], pa.int32()), pa.array(short, pa.binary()), pa.array(lists, pa.list_(pa.int64()))], ["rep", "w", "dims", "vector", "caps"])

    listed = C.staged(reps.select("rep", "w", "vector").repartition(int(n // 1000) + 1, "rep").mapInArrow(list_caps, "rep long, w long, dims int, vector binary, caps array<long>"))
    # Only numbers are counted; the vectors move once.
    crowded = C.staged(listed.select(F.explode("caps").alias("cap")).groupBy("cap").agg(F.count("*").alias("m")).where(F.col("m") > BLOCK))
    in_caps = listed.select("rep", "w", "dims", "vector", "caps", F.explode("caps").alias("cap")).join(crowded, "cap", "left")
    n_cells = int(n * CODES * FEWEST // 4000) + 1
    block = in_caps.withColumn("nb", F.coalesce(F.ceil(F.col("m") / BLOCK).cast("int"), F.lit(1))).withColumn("block", F.pmod(F.xxhash64("rep"), F.col("nb")).cast("int"))
    placed = block.withColumn("o", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)))
    cell = F.when(F.col("nb") > 1, F.col("cap")).otherwise(F.pmod(F.xxhash64("cap"), F.lit(n_cells)))
    placed = placed.select("nb", cell.alias("g"), F.least("block", "o").alias("i"), F.greatest("block", "o").alias("j"), "cap", "rep", "w", "dims", "vector", "caps", "block")

    def compare(t: pa.Table) -> pa.Table:
        t = t.sort_by([("cap", "ascending"), ("rep", "ascending")])
        cap, rep, w, block = (t.column(c).to_numpy() for c in ("cap", "rep", "w", "block"))
        x = [np.frombuffer(v, np.float32 if len(v) == 4 * d else float).astype(float) for v, d in zip(t.column("vector").to_pylist(), t.column("dims").to_pylist(), strict=True)]
        caps = t.column("caps").combine_chunks()
        flat, at = caps.values.to_numpy(), caps.offsets.to_numpy()
        lists = [flat[a:b] for a, b in zip(at[:-1], at[1:], strict=True)]
        across = t.column("i")[0].as_py() != t.column("j")[0].as_py()
        cut = np.append(np.flatnonzero(np.append(True, cap[1:] != cap[:-1])), len(cap)).tolist()
        out = []
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            v = np.stack(x[a:b])
            v = v / np.linalg.norm(v, axis=1, keepdims=True)
            count, label = spread(v, w[a:b], int(cap[a]), lists[a:b], block[a:b] if across else None, cosine)
            some = (count > 0) | (label != np.arange(b - a))
            out.append(np.stack([rep[a:b][some], rep[a:b][label[some]], count[some]]))
        u, v, k = np.concatenate(out, 1) if out else np.zeros((3, 0), np.int64)
        return pa.table({"u": pa.array(u), "v": pa.array(v), "n": pa.array(k)})

    found = C.staged(placed.groupBy("nb", "g", "i", "j").applyInArrow(compare, "u long, v long, n long"))
    degree = found.groupBy(F.col("u").alias("rep")).agg(F.sum("n").alias("n"))
    root = C.components(found.select("u", "v")).select(F.col("node").alias("rep"), "root")
    per = C.staged(reps.select("rep", "mark", "w").join(degree, "rep", "left").join(root, "rep", "left").select("mark", (F.coalesce("n", F.lit(0)) + F.col("w") - 1).alias("n_links"), F.coalesce("root", "rep").alias("component_id")))
    out = rows.withColumn("mark", F.when(F.col("id").isNotNull(), F.col("mark"))).join(per, "mark", "left")
    component = F.coalesce("component_id", "id")
    return out.select(F.col("id").cast(id_type).alias("vec_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.cast(id_type).alias("component_id"), F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"))
