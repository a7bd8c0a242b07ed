"""Best-fit packing of token pieces under several capacities at once.

A document's ids end with a separator and are cut only where longer than a sequence. Each
bin has capacities of tokens, documents and attention cost (the sum of squared lengths).
Pieces go longest first into the open bin that has room in every dimension and scores
least: by the weighted dot-product of the piece's demand with the bin's residual, or by
the weighted norm of the residual it would leave. All are shares of the capacities.

Pieces are dealt by a hash into groups of about `group` pieces, so every task is bounded
and alike whatever the sources; each group wastes part of a few sequences. The pieces
that lie in sequences less full than `refill` are then dealt and packed once more.

Edge cases: null and empty texts are one piece with the separator; repeated rows are
packed each; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import functools
import os
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thriftsort.llm import common as C

CAPACITY = 4096
SEPARATOR = 1
#: Documents of a sequence, and what a step of each residual (tokens, documents, cost) weighs.
MAX_DOCS = 256
WEIGHTS = (1.0, 1.0, 1.0)
GROUP = 4096
REFILL = 0.98
#: Distinct words whose ids a Python worker remembers; beyond it, it starts anew.
REMEMBERED = 2_000_000
#: Words that the tokenizer takes in a call.
AT_ONCE = 4096


class WordIds:
    """Ids of words by the public tokenizer, each distinct word encoded once.

    The tokenizer's normaliser and pre-tokenizer never look across ASCII white space, so
    a text's ids are those of its words in order. Words are grouped by hash and then compared
    by their bytes, with each other and with those of remembered words.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.forget()

    def forget(self) -> None:
        self.key, self.at, self.n = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.flat = np.zeros(0, np.uint32)
        # The bytes of remembered words, and where each one's begin and end.
        self.bytes, self.start, self.end = np.zeros(0, np.uint8), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def _encode(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        # The library's records of a word are far larger than its ids, so few exist at once.
        got = [e.ids for k in range(0, len(words), AT_ONCE) for e in self.tokenizer.encode_batch([w.decode() for w in words[k : k + AT_ONCE]], add_special_tokens=False)]
        n = np.fromiter(map(len, got), np.int64, len(got))
        return np.fromiter((i for g in got for i in g), np.uint32, int(n.sum())), n

    def __call__(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, ids of each)."""
        x = C.Words(texts)
        h = x.hashes()
        order = np.argsort(h)
        new = np.append(True, h[order][1:] != h[order][:-1])[: len(h)]
        back = np.empty(len(h), np.int64)
        back[order] = np.cumsum(new) - 1
        one, uniq = order[new], h[order[new]]
        if len(self.key) > REMEMBERED:
            self.forget()
        at = np.searchsorted(self.key, uniq)
        seen = np.zeros(len(uniq), bool)
        if len(self.key):
            seen = self.key[np.minimum(at, len(self.key) - 1)] == uniq
        old = at[seen]
        alike = C.same_spans(x.buf, x.start[one[seen]], x.end[one[seen]], self.bytes, self.start[old], self.end[old])
        if not (alike.all() and x.same(np.arange(len(x)), one[back]).all()):
            # Words that differ share a hash: each word by its bytes then, without what is remembered.
            place: dict[bytes, int] = {}
            back = np.fromiter((place.setdefault(x.word_bytes(i), len(place)) for i in range(len(x))), np.int64, len(x))
            ids, n = self._encode(list(place))
            begin = np.cumsum(n) - n
            lens = n[back]
            return ids[C.ranges(begin[back], lens)], np.diff(np.append(0, np.cumsum(lens))[x.first])
        if not seen.all():
            fresh = np.flatnonzero(~seen)
            words = [x.word_bytes(i) for i in one[fresh].tolist()]
            ids, n = self._encode(words)
            size = np.fromiter(map(len, words), np.int64, len(words))
            put = lambda a, v: np.insert(a, at[fresh], v)
            end = len(self.bytes) + np.cumsum(size)
            self.key, self.at, self.n = put(self.key, uniq[fresh]), put(self.at, len(self.flat) + np.cumsum(n) - n), put(self.n, n)
            self.start, self.end = put(self.start, end - size), put(self.end, end)
            self.bytes = np.concatenate([self.bytes, np.frombuffer(b"".join(words), np.uint8)])
            self.flat = np.concatenate([self.flat, ids])
            at = np.searchsorted(self.key, uniq)
        which = at[back] if len(uniq) else np.zeros(0, np.int64)
        lens = self.n[which]
        cut = np.append(0, np.cumsum(lens))
        return self.flat[C.ranges(self.at[which], lens)], np.diff(cut[x.first])


@functools.lru_cache(2)
def word_ids(path: str) -> WordIds:
    return WordIds(path)


def pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 (and ids): each document cut to capacity."""
    C.ship(docs.sparkSession)
    schema = f"doc_id {dict(docs.dtypes)[id_col]}, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * keep_ids

    def run(batches):
        encode = word_ids(path)
        for batch in batches:
            C.release()
            for at, n in C.text_slices(batch.column(1)):
                part = batch.slice(at, n)
                ids, lens = encode(part.column(1))
                ends = np.cumsum(lens)
                ids = np.insert(ids, ends, SEPARATOR).astype("<u4")
                lens = lens + 1
                begin = np.cumsum(lens) - lens
                cuts = -(-lens // capacity)
                row, piece = np.repeat(np.arange(n), cuts), C.ranges(np.zeros(n, np.int64), cuts)
                start = piece * capacity
                length = np.minimum(lens[row] - start, capacity)
                lo = begin[row] + start
                data = memoryview(ids).cast("B")
                crc = [zlib.crc32(data[4 * a : 4 * b]) for a, b in zip(lo.tolist(), (lo + length).tolist(), strict=True)]
                out = [part.column(0).take(pa.array(row)), pa.array(piece.astype(np.int32)), pa.array(start), pa.array(length), pa.array(crc, pa.int64())]
                if keep_ids:
                    out.append(pa.ListArray.from_arrays(pa.array(np.append(lo, len(ids)).astype(np.int32)), pa.array(ids.astype(np.int32))))
                yield pa.RecordBatch.from_arrays(out, ["doc_id", "piece", "start", "length", "ids_crc32", "ids"][: len(out)])

    return docs.select(id_col, text_col).mapInArrow(run, schema)


def best_fit(lengths: np.ndarray, capacity: tuple[float, float, float], rule: str = "dot", weights: tuple[float, float, float] = WEIGHTS) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset in tokens) of each piece; capacity: tokens, documents, attention cost."""
    cap = np.array(capacity, float)
    if (lengths > cap[0]).any() or (lengths.astype(float) ** 2 > cap[2]).any() or cap[1] < 1:
        raise ValueError("a piece exceeds a capacity")
    where, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    order = np.argsort(-lengths, kind="stable")
    wt = np.array(weights, float)
    left = np.zeros((64, 3))  # residuals of open bins
    name, n, bins = np.zeros(64, np.int64), 0, 0
    least = int(lengths.min()) if len(lengths) else 0
    for i in order.tolist():
        need = np.array([lengths[i], 1.0, float(lengths[i]) ** 2])
        k = -1
        if n:
            rest = left[:n] - need
            room = rest.min(1) >= 0
            if rule == "dot":
                score = (left[:n] / cap) @ (wt * need / cap)
            elif rule == "norm":
                score = ((rest / cap) ** 2) @ wt
            else:
                raise ValueError(f"unknown rule {rule}")
            score = np.where(room, score, np.inf)
            k = int(score.argmin())
            if not room[k]:
                k = -1
        if k < 0:
            if n == len(left):
                left, name = np.vstack([left, np.zeros_like(left)]), np.append(name, np.zeros_like(name))
            left[n], name[n] = cap, bins
            k, n, bins = n, n + 1, bins + 1
        where[i], offset[i] = name[k], cap[0] - left[k, 0]
        left[k] -= need
        if left[k, 0] < least or left[k, 1] < 1:
            n -= 1
            left[k], name[k] = left[n], name[n]
    return where, offset


def pack(parts: DataFrame, capacity: int = CAPACITY, max_docs: int = MAX_DOCS, max_cost: float = float(CAPACITY) ** 2, rule: str = "dot", weights: tuple[float, float, float] = WEIGHTS, group: int = GROUP, refill: float = REFILL) -> DataFrame:
    """Adds sequence_id and offset to pieces with doc_id, piece and length.

    All three residuals weigh in the choice of a sequence. A cost of capacity^2 is the least
    that holds a whole piece; where sequences are only to be as few as can be, max_docs =
    capacity leaves tokens as the one limit that can bind.
    """
    C.ship(parts.sparkSession)
    parts = C.staged(parts)
    names = parts.columns
    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in parts.schema]

    def deal(df: DataFrame, seed: int, base: int) -> DataFrame:
        n = df.count() // group + 1

        def run(t: pa.Table) -> pa.Table:
            own = t.column("__group")[0].as_py()
            where, offset = best_fit(t.column("length").to_numpy(), (capacity, max_docs, max_cost), rule, weights)
            used = np.bincount(where, t.column("length").to_numpy())
            t = t.select(names).append_column("sequence_id", pa.array(where + (np.int64(base + own) << 32))).append_column("offset", pa.array(offset))
            return t.append_column("__used", pa.array(used[where].astype(np.int64)))

        dealt = df.select(*names).withColumn("__group", F.pmod(F.xxhash64(F.lit(seed), "doc_id", "piece"), F.lit(n)))
        return dealt.groupBy("__group").applyInArrow(run, ", ".join([*fields, "sequence_id long", "offset long", "__used long"]))

    first = C.staged(deal(parts, 1, 0))
    full = F.col("__used") >= int(refill * capacity)
    done = first.where(full).drop("__used")
    again = deal(first.where(~full), 2, 1 << 24)
    return done.unionByName(again.drop("__used"))
