"""Removes repeated runs of words, found by anchors on a difference cover.

A difference cover D modulo p holds, for each shift, two members that differ by it. So if
the same `window` words start at i and at j, some k < p has i + k and j + k in D modulo p,
and the `window - p + 1` words there agree. Only runs at such positions are hashed
(len(D) of p); windows over a shared anchor are extended to whole windows, whose 128-bit
hashes decide (two of 64 bits, each over word hashes of its own). Chunks of documents exchange packed distinct hashes by hash space, so no
passage, however frequent, gathers in a task more than once per chunk, and nothing is
paired.

Windows are judged on the input. Documents rank by doc_id, null ids first; rows with one id
count as one document in the order of a hash of their texts, so a repeated row loses what
it repeats. Rows without an id, or with one that many share, are spread over chunks by text.

Edge cases: null and empty texts have no words; texts shorter than a window stay; very
long texts go whole; an empty table gives an empty table; other columns are ignored but for
those in keep, whose values stay with their rows. In `kept` a null text stays null.
"""

from __future__ import annotations

import hashlib
from itertools import compress

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thriftsort.llm import common as C

WINDOW = 20
#: Fixed: perfect difference covers by their period.
COVERS = {1: (0,), 3: (0, 1), 7: (0, 1, 3), 13: (0, 1, 3, 9), 21: (0, 1, 4, 14, 16), 31: (0, 1, 3, 8, 12, 18)}
#: Words that an anchor has at least, where the window allows it.
ANCHOR = 8
_PAIR = np.dtype([("a", "<u8"), ("b", "<u8")])
#: Bits of a place that count words, and what of a text's hash ranks it before them.
_POSITION, _RANKS = 40, (1 << 23) - 1


def cover_for(window: int) -> tuple[int, tuple[int, ...]]:
    period = max(p for p in COVERS if p == 1 or window - p + 1 >= ANCHOR)
    return period, COVERS[period]


class Chunk:
    """A chunk's rows in order of their documents, with their windows' hashes."""

    def __init__(self, t: pa.Table, window: int):
        ids, texts = t.column("doc_id"), pc.fill_null(t.column("text"), "")
        rank = pa.array([xxhash.xxh3_64_intdigest(x.as_buffer()) & _RANKS for x in texts], pa.int64())
        order = pc.sort_indices(pa.table({"i": ids, "r": rank}), sort_keys=[("i", "ascending"), ("r", "ascending")], null_placement="at_start")
        self.order, self.ids, self.rank, self.texts = order, ids.take(order), rank.take(order).to_numpy(), texts.take(order).combine_chunks()
        self.x = C.Words(self.texts)
        self.g = self.x.hashes()
        self.window = window
        n = len(self.g)
        self.row = np.repeat(np.arange(len(self.ids)), self.x.counts)
        self.at = np.arange(n) - self.x.first[self.row] if n else np.zeros(0, np.int64)
        self.left = self.x.first[1:][self.row] - np.arange(n)

    def anchors(self) -> tuple[np.ndarray, np.ndarray]:
        """(index of the first word, hash) of each anchor."""
        period, cover = cover_for(self.window)
        width = self.window - period + 1
        on = np.zeros(period, bool)
        on[list(cover)] = True
        j = np.flatnonzero(on[self.at % period] & (self.left >= width)) if len(self.g) else np.zeros(0, np.int64)
        return j, C.windows(self.g, width)[j] if len(j) else np.zeros(0, np.uint64)

    def suspects(self, shared: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(index of the first word, hash pair) of each window over a shared anchor."""
        j, h = self.anchors()
        uniq, back, n = np.unique(h, return_inverse=True, return_counts=True)
        some = (n > 1) | np.isin(uniq, shared)
        j = j[some[back]]
        period, _ = cover_for(self.window)
        step = np.zeros(len(self.g) + 1, np.int64)
        np.add.at(step, np.maximum(j - period + 1, self.x.first[self.row[j]]), 1)
        np.add.at(step, j + 1, -1)
        i = np.flatnonzero((np.cumsum(step)[:-1] > 0) & (self.left >= self.window))
        pair = np.empty(len(i), _PAIR)
        if len(i):
            pair["a"] = C.windows(self.g, self.window, 2)[i]
            pair["b"] = C.windows(self.x.hashes(seed=1), self.window, 3)[i]
        return i, pair

    def places(self, i: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(id, place) of words: order of the row among those of its id, then position over rows alike in both."""
        ids = pc.fill_null(self.ids, np.iinfo(np.int64).min).to_numpy().astype(np.int64)
        base = np.zeros(len(ids), np.int64)
        if len(ids):
            start = np.flatnonzero(np.append(True, (ids[1:] != ids[:-1]) | (self.rank[1:] != self.rank[:-1])))
            base = np.repeat(self.x.first[start], np.diff(np.append(start, len(ids))))
        row = self.row[i]
        return ids[row], (self.rank[row] << _POSITION) + i - base[row]

    def first_here(self, pair: np.ndarray) -> np.ndarray:
        """Which windows are the chunk's first of their words."""
        first = np.zeros(len(pair), bool)
        order = np.lexsort((pair["b"], pair["a"]))
        ranked = pair[order]
        new = np.ones(len(pair), bool)
        new[1:] = (ranked["a"][1:] != ranked["a"][:-1]) | (ranked["b"][1:] != ranked["b"][:-1])
        first[order[new]] = True
        return first


def _shared(t: pa.Table, kind: int) -> list[bytes]:
    return t.filter(pc.equal(t.column("kind"), kind)).column("blob").to_pylist() if t.num_rows else []


def dedup(docs: DataFrame, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text", keep_text: bool = False, keep: list[str] | None = None) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 (and kept, the text that is left; and the columns in keep)."""
    C.ship(docs.sparkSession)
    id_type = dict(docs.dtypes)[id_col]
    carried = keep or []
    plain = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), *carried)
    rows, _, size = C.with_chunk(plain, "doc_id", "text", carried)
    chunks = rows.select("doc_id", "text", "chunk")
    n_buckets = C.buckets_for(size / 16)
    anchors = C.staged(C.shared_hashes(chunks, lambda t: Chunk(t, window).anchors()[1], n_buckets))

    def windows(key, docs_: pa.Table, told: pa.Table) -> pa.Table:
        C.release()
        c = Chunk(docs_, window)
        i, pair = c.suspects(C.packed(told.column("blob")))
        first = c.first_here(pair)
        i, pair = i[first], pair[first]
        order, cut = C.by_bucket(pair["a"], n_buckets)
        i, pair = i[order], pair[order]
        ids, place = c.places(i)
        some = np.flatnonzero(np.diff(cut))
        cols = {"bucket": pa.array(some.astype(np.int32)), "chunk": pa.array(np.full(len(some), key[0].as_py(), np.int32))}
        for name, v in (("a", pair["a"]), ("b", pair["b"]), ("doc", ids), ("place", place)):
            v = np.ascontiguousarray(v)
            cols[name] = pa.array([v[cut[k] : cut[k + 1]].tobytes() for k in some], pa.binary())
        return pa.table(cols)

    def losers(t: pa.Table) -> pa.Table:
        """For each chunk the windows that start earlier in another chunk."""
        C.release()
        a, b = C.packed(t.column("a")), C.packed(t.column("b"))
        doc, place = C.packed(t.column("doc")).view(np.int64), C.packed(t.column("place")).view(np.int64)
        lens = np.array([len(x) // 8 for x in t.column("a").to_pylist()])
        order = np.lexsort((place, doc, b, a))
        lost = np.zeros(len(a), bool)
        lost[order[1:]] = (a[order[1:]] == a[order[:-1]]) & (b[order[1:]] == b[order[:-1]])
        cut = np.append(0, np.cumsum(lens))
        pair = np.empty(len(a), _PAIR)
        pair["a"], pair["b"] = a, b
        blobs = [pair[x:y][lost[x:y]].tobytes() for x, y in zip(cut[:-1], cut[1:], strict=True)]
        return pa.table({"chunk": t.column("chunk"), "blob": pa.array(blobs, pa.binary())}).filter(pa.array([bool(x) for x in blobs], pa.bool_()))

    def remove(key, docs_: pa.Table, told: pa.Table) -> pa.Table:
        C.release()
        c = Chunk(docs_, window)
        i, pair = c.suspects(np.frombuffer(b"".join(_shared(told, 0)), np.uint64))
        gone = ~c.first_here(pair)
        lost = np.frombuffer(b"".join(_shared(told, 1)), _PAIR)
        if len(lost) and len(pair):
            both = np.concatenate([lost, pair])
            order = np.lexsort((both["b"], both["a"]))
            ranked = both[order]
            new = np.append(True, (ranked["a"][1:] != ranked["a"][:-1]) | (ranked["b"][1:] != ranked["b"][:-1]))
            group = np.empty(len(both), np.int64)
            group[order] = np.cumsum(new) - 1
            hit = np.zeros(len(both), bool)
            hit[group[: len(lost)]] = True
            gone |= hit[group[len(lost) :]]
        step = np.zeros(len(c.g) + 1, np.int64)
        np.add.at(step, i[gone], 1)
        np.add.at(step, i[gone] + window, -1)
        keep = np.cumsum(step)[:-1] == 0
        n_words, first = c.x.counts, c.x.first
        removed = n_words - np.diff(np.append(0, np.cumsum(keep))[first]) if len(keep) else np.zeros(len(n_words), np.int64)
        kept = []
        for r, (text, cut) in enumerate(zip(c.texts.to_pylist(), removed.tolist(), strict=True)):
            words = text.encode().split()
            kept.append(b" ".join(compress(words, keep[first[r] : first[r + 1]].tolist()) if cut else words))
        out = {"doc_id": c.ids, "n_words": pa.array(n_words, pa.int64()), "n_removed": pa.array(removed, pa.int64()), "kept_sha256": pa.array([hashlib.sha256(k).hexdigest() for k in kept], pa.string())}
        if keep_text:
            null = pc.is_null(docs_.column("text")).take(c.order).to_pylist()
            out["kept"] = pa.array([None if z else k.decode() for k, z in zip(kept, null, strict=True)], pa.string())
        return pa.table(out | {k: docs_.column(k).take(c.order) for k in carried})

    grouped = chunks.groupBy("chunk")
    sent = grouped.cogroup(anchors.groupBy("chunk")).applyInArrow(windows, "bucket int, chunk int, a binary, b binary, doc binary, place binary")
    lost = C.staged(sent.groupBy("bucket").applyInArrow(losers, "chunk int, blob binary"))
    told = anchors.withColumn("kind", F.lit(0)).unionByName(lost.withColumn("kind", F.lit(1)))
    schema = f"doc_id {id_type}, n_words long, n_removed long, kept_sha256 string" + ", kept string" * keep_text
    schema += "".join(f", `{k}` {dict(docs.dtypes)[k]}" for k in carried)
    return rows.groupBy("chunk").cogroup(told.groupBy("chunk")).applyInArrow(remove, schema)
