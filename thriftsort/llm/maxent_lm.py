"""Hashed maximum-entropy language model with a class-factored softmax.

P(word | history) = P(class | history) * P(part | class) * P(word | part, last word).

Classes: the most frequent words are classes of their own, the end of a text is one, and the
rest share a few by hash. P(class | history) is a softmax with weights on hashed features:
the last word, the word before it (a skip), and both. Their slots follow the training tokens
up to MOST_SLOTS, so that the weights may be broadcast. Training is one epoch of ROUNDS
mini-batches: the rows of a batch give, in parallel, observed and expected counts of
features; their difference, the gradient, is scaled per feature by the logarithmic mean of
both, so that a step is log(observed / expected), spread over the types.

Words: a shared class is cut by hash into parts that follow the bytes of text. In a part,
P(word | last word) is a softmax over all its words, known ones and one for all unknown, with
a prior weight for each word (its add-one share) and a weight for each pair (last word, word)
that the training rows hold. Its sum over the part is that of the prior weights, which is
one, plus what the pairs seen after this last word change, so it is exact and sparse. The
number of pairs grows with the input; they lie in buckets by a hash of (last word, part), where rounds
of gradient steps fit them to their counts less DISCOUNT (which leaves mass to the unseen).

Counts of words and pairs cover all training rows: chunks send packed distinct words, then
packed distinct pairs, with counts; buckets of the hash space answer each chunk with totals
and with the log shares of its pairs. A word that a third of all tokens are comes once from
each chunk.

Edge cases: null and empty texts have the end token only; with no training rows every
score is that of a uniform model; repeated rows count each; null ids are training rows;
an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from thriftsort.llm import common as C

SINGLES = 16
SHARED = 7
#: Slots of a feature type: at least, at most, and training tokens for each between them.
LEAST_SLOTS, MOST_SLOTS, SLOT_TOKENS = 4096, 32768, 65536
#: Bytes of text for each part of a class, and parts at most (their totals are broadcast).
PART_BYTES, MOST_PARTS = 1 << 30, 4096
ROUNDS = 2
KAPPA = 4.0
TYPES = 3
#: Turns in which pairs are asked for, so that half of them are on the way at a time.
PASSES = 2
#: What a chunk sends of its pairs.
SENT = ("groups", "sizes", "parts", "keys", "n", "counts")
#: Rounds and discount of the weights of pairs.
PAIR_ROUNDS, DISCOUNT = 12, 0.7
#: Tokens that the dense part of a step takes at once.
BLOCK = 50_000
_START = np.uint64(0x6A09E667F3BCC909)
#: Bits of a pair that are its word's.
_WORD = np.uint64(24)


def held_out(id_col: str, folds: int = 7, fold: int = 2) -> Column:
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit(""))) % folds == fold


def slots_for(tokens: int) -> int:
    return min(MOST_SLOTS, max(LEAST_SLOTS, 1 << max(0, int(tokens) // SLOT_TOKENS - 1).bit_length()))


def parts_for(size: int) -> int:
    return min(MOST_PARTS, size // PART_BYTES + 1)


def part_of(g: np.ndarray, parts: int) -> np.ndarray:
    """The part of a word among those of all shared classes, class by class."""
    return (g % np.uint64(SHARED)).astype(np.int64) * parts + ((g >> np.uint64(24)) % np.uint64(parts)).astype(np.int64)


@dataclass
class Setup:
    singles: np.ndarray  # sorted word hashes
    rank: np.ndarray  # class of each
    prior: np.ndarray  # log of class shares
    total: np.ndarray  # of the parts of shared classes: tokens and kinds, plus one
    weights: np.ndarray  # [types * slots, classes]

    @property
    def slots(self) -> int:
        return len(self.weights) // TYPES

    @property
    def parts(self) -> int:
        return len(self.total) // SHARED

    @property
    def classes(self) -> int:
        return len(self.prior)

    def class_of(self, g: np.ndarray) -> np.ndarray:
        c = SINGLES + (g % np.uint64(SHARED)).astype(np.int64)
        if len(self.singles):
            at = np.minimum(np.searchsorted(self.singles, g), len(self.singles) - 1)
            c = np.where(self.singles[at] == g, self.rank[at], c)
        return c


@dataclass
class Tokens:
    """Words and ends of texts, one after the other."""

    g: np.ndarray
    first: np.ndarray
    cls: np.ndarray
    last: np.ndarray  # the word before
    features: np.ndarray | None  # [types, tokens]

    @classmethod
    def of(cls, texts: pa.Array, setup: Setup, features: bool = True) -> Tokens:
        x = C.Words(texts)
        n = len(x.first) - 1
        ends = x.first[1:]
        g = np.insert(x.hashes(lower=True), ends, 0)
        first = x.first + np.arange(n + 1)
        kind = np.insert(setup.class_of(np.delete(g, first[1:] - 1)), ends, SINGLES + SHARED)
        one = np.append(_START, g[:-1])
        one[first[:-1][first[:-1] < len(g)]] = _START
        if not features:
            return cls(g, first, kind, one, None)
        two = np.append(_START, one[:-1])
        two[first[:-1][first[:-1] < len(g)]] = _START
        f = np.stack([C.mix(one + np.uint64(1)), C.mix(two + np.uint64(2)), C.mix(one * np.uint64(3) + C.mix(two))])
        f &= np.uint64(setup.slots - 1)
        return cls(g, first, kind, one, f.astype(np.int32) + setup.slots * np.arange(TYPES, dtype=np.int32)[:, None])


def shares(setup: Setup, features: np.ndarray) -> np.ndarray:
    """P(class | history) of each column of features: of histories."""
    z = setup.prior + setup.weights[features[0]]
    for f in features[1:]:
        z += setup.weights[f]
    z -= z.max(1, keepdims=True)
    np.exp(z, out=z)
    z /= z.sum(1, keepdims=True)
    return z


def _step(docs: DataFrame, setup: Setup) -> np.ndarray:
    """The scaled gradient of the rows (text) of docs."""
    sent, k, size = docs.sparkSession.sparkContext.broadcast(setup), setup.classes, len(setup.weights)

    def run(batches):
        s = sent.value
        seen, due = np.zeros((size, k)), np.zeros((size, k))
        for batch in batches:
            for at, n in C.text_slices(batch.column(0)):
                t = Tokens.of(batch.column(0).slice(at, n), s)
                for row in t.features:
                    seen += np.bincount(row * k + t.cls, minlength=size * k).reshape(-1, k)
                for a in range(0, len(t.g), BLOCK):
                    f = t.features[:, a : a + BLOCK]
                    p = shares(s, f)
                    for row in f:
                        order = np.argsort((row & (s.slots - 1)).astype(np.uint16), kind="stable")
                        ranked = row[order]
                        begin = np.flatnonzero(np.append(True, ranked[1:] != ranked[:-1]))
                        due[ranked[begin]] += np.add.reduceat(p[order], begin)
        some = np.flatnonzero(due.any(1))
        yield pa.RecordBatch.from_arrays([pa.array(some), *(pa.array(x[some, i]) for x in (seen, due) for i in range(k))], ["f", *(f"{x}{i}" for x in "od" for i in range(k))])

    names = [f"{x}{i}" for x in "od" for i in range(k)]
    rows = docs.mapInArrow(run, "f long, " + ", ".join(f"{x} double" for x in names))
    with C.shuffle_cleanup(docs.sparkSession):
        # Bounded: a row for each slot.
        got = rows.groupBy("f").agg(*(F.sum(x).alias(x) for x in names)).toArrow()
    out = np.zeros((size, k), np.float32)
    if got.num_rows:
        seen, due = (np.stack([got.column(f"{x}{i}").to_numpy() for i in range(k)], 1) for x in "od")
        out[got.column("f").to_numpy()] = np.log((seen + KAPPA) / (due + KAPPA)) / TYPES
    return out


@dataclass
class Pairs:
    """The distinct pairs (last word, word) of texts, for words of shared classes.

    A pair is 40 bits for its group (last word and part) and 24 that tell the words of a
    group apart; the buckets are ranges of the first ones.
    """

    tokens: np.ndarray  # those that pairs are made of
    place: np.ndarray  # pair of each of them
    x: np.ndarray  # rising
    part: np.ndarray
    n: np.ndarray  # training tokens here
    count: np.ndarray  # training tokens of the word, anywhere

    @classmethod
    def of(cls, t: Tokens, setup: Setup, learn: np.ndarray, counted, n_buckets: int = 1, turn: int | None = None) -> Pairs:
        """counted: from words to how many training tokens they are; turn: only of buckets with it as remainder."""
        i = np.flatnonzero((t.cls >= SINGLES) & (t.cls < SINGLES + SHARED))
        part = part_of(t.g[i], setup.parts)
        x = C.mix(t.last[i] + (part + 1).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        if turn is not None:
            own = np.flatnonzero(bucket_of(x, n_buckets) % np.uint64(PASSES) == turn)
            i, part, x = i[own], part[own], x[own]
        x = x >> _WORD << _WORD | C.mix(t.g[i]) >> np.uint64(40)
        order = np.argsort(x)
        x = x[order]
        new = np.ones(len(x), bool)
        new[1:] = x[1:] != x[:-1]
        place = np.empty(len(x), np.int64)
        place[order] = np.cumsum(new) - 1
        one = order[new]
        if counted is None:
            return cls(i, place, x[new], None, None, None)
        n = np.bincount(place, learn[i], len(one)).astype(np.uint32)
        return cls(i, place, x[new], part[one].astype(np.uint16), n, np.minimum(counted(t.g[i[one]]), (1 << 32) - 1).astype(np.uint32))

    def cut(self, n_buckets: int) -> np.ndarray:
        """Where each bucket begins."""
        return np.searchsorted(bucket_of(self.x, n_buckets), np.arange(n_buckets + 1, dtype=np.uint64))

    def packed(self, a: int, b: int) -> dict[str, bytes]:
        """Pairs a to b with each group once."""
        x = self.x[a:b]
        group = x >> _WORD
        begin = np.flatnonzero(np.append(True, group[1:] != group[:-1]))
        sizes = np.diff(np.append(begin, len(x))).astype(np.uint32)
        return {"groups": planes(group[begin], 5), "sizes": planes(sizes), "parts": planes(self.part[a:b][begin]), "keys": planes(x, 3), "n": planes(self.n[a:b]), "counts": planes(self.count[a:b])}


def bucket_of(x: np.ndarray, n_buckets: int) -> np.ndarray:
    return (x >> np.uint64(32)) * np.uint64(n_buckets) >> np.uint64(32)


def planes(v: np.ndarray, size: int = 0) -> bytes:
    """The lowest bytes of all numbers, then the second ones, and so on: those that are alike lie together and compress."""
    return np.ascontiguousarray(v.view(np.uint8).reshape(len(v), v.itemsize).T[: size or v.itemsize]).tobytes()


def from_planes(blobs: list[bytes], kind, size: int = 0) -> np.ndarray:
    full = np.dtype(kind).itemsize
    size = size or full
    out = np.zeros((sum(map(len, blobs)) // size, full), np.uint8)
    at = 0
    for x in blobs:
        n = len(x) // size
        out[at : at + n, :size] = np.frombuffer(x, np.uint8).reshape(size, n).T
        at += n
    return out.view(kind).ravel()


def fit_pairs(group: np.ndarray, n: np.ndarray, share: np.ndarray) -> np.ndarray:
    """log10 P(word | part, last word) of distinct pairs with the groups, training tokens and prior shares given."""
    _, at = np.unique(group, return_inverse=True)
    total = np.bincount(at, n)
    seen = n > 0
    weight = np.zeros(len(n))
    target = np.where(seen, n - DISCOUNT, 1.0)
    for _ in range(PAIR_ROUNDS + 1):
        raised = share * np.exp(weight)
        z = 1 + np.bincount(at, raised - share)
        p = raised / z[at]
        step = np.log(target / np.where(seen, total[at] * p, 1.0))
        before, weight = weight, weight + step
    # The last step isn't taken: p is that of the weights before it.
    return np.log10(share) + before / np.log(10) - np.log10(z)[at]


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rounds: int = ROUNDS) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    spark = docs.sparkSession
    C.ship(spark)
    id_type = dict(docs.dtypes)[id_col]
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), held_out(id_col).alias("held_out"))
    ends = rows.where(~F.col("held_out")).count()
    chunks, _, size = C.with_chunk(rows, "doc_id", "text", ["held_out"])
    n_buckets, pair_buckets, parts = C.buckets_for(size / 24), C.buckets_for(size / 16), parts_for(size)
    packs = lambda v, cut, some: pa.array([v[cut[b] : cut[b + 1]].tobytes() for b in some], pa.binary())

    def count(t: pa.Table) -> pa.Table:
        C.release()
        x = C.Words(t.column("text"))
        g = x.hashes(lower=True)
        uniq, back = np.unique(g, return_inverse=True)
        learn = np.repeat(~np.array(t.column("held_out").to_pylist(), bool), x.counts)
        n = np.bincount(back[learn], minlength=len(uniq)).astype(np.uint64)
        order, cut = C.by_bucket(uniq, n_buckets)
        uniq, n = uniq[order], n[order]
        some = np.flatnonzero(np.diff(cut))
        return pa.table({"bucket": pa.array(some.astype(np.int32)), "chunk": pa.array(np.full(len(some), t.column("chunk")[0].as_py(), np.int32)), "words": packs(uniq, cut, some), "n": packs(n.astype(np.uint32), cut, some)})

    def total(t: pa.Table) -> pa.Table:
        """Totals for each chunk; and under chunk -1 what the bucket adds to the statistics."""
        C.release()
        h = C.packed(t.column("words"))
        lens = np.array([len(x) // 8 for x in t.column("words").to_pylist()])
        uniq, back = np.unique(h, return_inverse=True)
        n = np.bincount(back, np.frombuffer(b"".join(t.column("n").to_pylist()), np.uint32), len(uniq)).astype(np.int64)
        cut = np.append(0, np.cumsum(lens))
        mine = n[back]
        known = mine > 0
        words, counts = [], []
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            k = known[a:b]
            words.append(h[a:b][k].tobytes())
            counts.append(planes(mine[a:b][k]))
        top = np.lexsort((uniq, -n))[:SINGLES]
        top = top[n[top] > 0]
        some, own = n > 0, part_of(uniq, parts)
        stat = np.concatenate([np.bincount(own, n, SHARED * parts), np.bincount(own[some], minlength=SHARED * parts)]).astype(np.int64)
        return pa.table({"chunk": pa.concat_arrays([*t.column("chunk").chunks, pa.array([-1], pa.int32())]), "words": pa.array([*words, uniq[top].tobytes()], pa.binary()), "counts": pa.array([*counts, planes(n[top])], pa.binary()), "stat": pa.array([None] * len(words) + [stat.tolist()], pa.list_(pa.int64()))})

    told = C.staged(chunks.groupBy("chunk").applyInArrow(count, "bucket int, chunk int, words binary, n binary").groupBy("bucket").applyInArrow(total, "chunk int, words binary, counts binary, stat array<long>"))
    stats = told.where("chunk < 0")
    # Bounded: two rows for each part.
    sums = np.zeros(2 * SHARED * parts, np.int64)
    for r in stats.select(F.posexplode("stat").alias("at", "n")).groupBy("at").agg(F.sum("n").alias("n")).collect():
        sums[r["at"]] = r["n"]
    tokens, kinds = sums.reshape(2, -1)

    def leaders(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array(C.packed(b.column(0)).view(np.int64)), pa.array(from_planes(b.column(1).to_pylist(), np.int64))], ["word", "n"])

    top = stats.select("words", "counts").mapInArrow(leaders, "word long, n long").orderBy(F.desc("n"), "word").limit(SINGLES).collect()
    setup, n_total, v_total = prepare(np.array([r["word"] for r in top], np.int64).view(np.uint64), np.array([r["n"] for r in top], np.int64), tokens, kinds, ends)
    learn = rows.where(~F.col("held_out")).select("text", F.pmod(F.xxhash64("doc_id", F.xxhash64("text")) / 4096, F.lit(rounds)).cast("int").alias("batch"))
    for k in range(rounds):
        setup.weights += _step(learn.where(F.col("batch") == k).select("text"), setup)
    sent = spark.sparkContext.broadcast(setup)

    def counts_in(told_: pa.Table):
        """How often the training rows hold words, as the chunk was told."""
        words, counts = C.packed(told_.column("words")), from_planes(told_.column("counts").to_pylist(), np.int64)
        by = np.argsort(words)
        words, counts = words[by], counts[by]

        def counted(g: np.ndarray) -> np.ndarray:
            if not len(words):
                return np.zeros(len(g), np.int64)
            hit = np.minimum(np.searchsorted(words, g), len(words) - 1)
            return np.where(words[hit] == g, counts[hit], 0)

        return counted

    def ask(turn: int):
        def run(key, docs_: pa.Table, told_: pa.Table) -> pa.Table:
            C.release()
            t = Tokens.of(docs_.column("text").combine_chunks(), sent.value, features=False)
            learns = np.repeat(~np.array(docs_.column("held_out").to_pylist(), bool), np.diff(t.first))
            pairs = Pairs.of(t, sent.value, learns, counts_in(told_), pair_buckets, turn)
            cut = pairs.cut(pair_buckets)
            some = np.flatnonzero(np.diff(cut)).tolist()
            got = [pairs.packed(*cut[b : b + 2]) for b in some]
            cols = {c: pa.array([x[c] for x in got], pa.binary()) for c in SENT}
            return pa.table({"bucket": pa.array(some, pa.int32()), "chunk": pa.array([key[0].as_py()] * len(some), pa.int32())} | cols)

        return run

    def answer(t: pa.Table) -> pa.Table:
        """For each chunk the log shares of its pairs, in the order they came."""
        C.release()
        blob = {c: t.column(c).to_pylist() for c in SENT}
        size = from_planes(blob["sizes"], np.uint32)
        x = np.repeat(from_planes(blob["groups"], np.uint64, 5), size) << _WORD | from_planes(blob["keys"], np.uint64, 3)
        uniq, one, back = np.unique(x, return_index=True, return_inverse=True)
        part = np.repeat(from_planes(blob["parts"], np.uint16), size)[one]
        n = np.bincount(back, from_planes(blob["n"], np.uint32), len(uniq))
        share = (from_planes(blob["counts"], np.uint32)[one] + 1.0) / sent.value.total[part]
        # Groups that share their bits still have a softmax for each part.
        log = fit_pairs(uniq >> _WORD | part.astype(np.uint64) << np.uint64(40), n, share).astype(np.float32)[back]
        cut = np.append(0, np.cumsum([len(x) // 3 for x in blob["keys"]]))
        return pa.table({"chunk": t.column("chunk"), "bucket": t.column("bucket"), "logs": pa.array([log[a:b].tobytes() for a, b in zip(cut[:-1], cut[1:], strict=True)], pa.binary())})

    answers = told.where("chunk >= 0").select("chunk", "words", "counts")
    shares_ = None
    for turn in range(PASSES):
        asked = chunks.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(ask(turn), "bucket int, chunk int, " + ", ".join(f"{c} binary" for c in SENT))
        some = C.staged(asked.groupBy("bucket").applyInArrow(answer, "chunk int, bucket int, logs binary"))
        shares_ = some if shares_ is None else shares_.unionByName(some)

    def judge(key, docs_: pa.Table, told_: pa.Table) -> pa.Table:
        C.release()
        s, n = sent.value, docs_.num_rows
        t = Tokens.of(docs_.column("text").combine_chunks(), s)
        c = counts_in(told_.filter(pc.is_valid(told_.column("words"))))(t.g)
        c[t.first[1:] - 1] = ends
        pairs = Pairs.of(t, s, None, None)
        logs = told_.filter(pc.is_valid(told_.column("logs"))).sort_by("bucket")
        log = np.empty(len(t.g))
        for a in range(0, len(t.g), BLOCK):
            p = shares(s, t.features[:, a : a + BLOCK])
            log[a : a + BLOCK] = np.log10(p[np.arange(len(p)), t.cls[a : a + BLOCK]])
        if len(pairs.tokens):
            of_pair = np.frombuffer(b"".join(logs.column("logs").to_pylist()), np.float32)
            part = s.total.reshape(SHARED, -1)
            log[pairs.tokens] += np.log10(part / part.sum(1, keepdims=True)).ravel()[part_of(t.g[pairs.tokens], s.parts)] + of_pair[pairs.place]
        begin = t.first[:-1]
        add = lambda v: pa.array(np.add.reduceat(v, begin) if n else np.zeros(0))
        known = np.add.reduceat((c > 0).astype(np.int64), begin) if n else np.zeros(0, np.int64)
        return pa.table({"doc_id": docs_.column("doc_id"), "held_out": docs_.column("held_out"), "n_tokens": pa.array(np.diff(t.first)), "n_known": pa.array(known), "train_tokens": pa.array(np.full(n, n_total)), "base_score": add(np.log10((c + 1) / (n_total + 1 * (v_total + 1)))), "score": add(log)})

    told_all = answers.unionByName(shares_, allowMissingColumns=True)
    return chunks.groupBy("chunk").cogroup(told_all.groupBy("chunk")).applyInArrow(judge, f"doc_id {id_type}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def prepare(single: np.ndarray, single_n: np.ndarray, tokens: np.ndarray, kinds: np.ndarray, ends: int) -> tuple[Setup, int, int]:
    """(model before training, training tokens, kinds of token): from the most frequent words and the parts' tokens and kinds."""
    n_total, v_total = int(tokens.sum()) + ends, int(kinds.sum()) + (ends > 0)
    parts = len(tokens) // SHARED
    own = part_of(single, parts)
    rest = tokens - np.bincount(own, single_n, len(tokens)).astype(np.int64)
    rest_kinds = kinds - np.bincount(own, minlength=len(tokens))
    by_class = np.concatenate([np.append(single_n, np.zeros(SINGLES - len(single_n))), rest.reshape(SHARED, -1).sum(1), [ends]]) + 1.0
    order = np.argsort(single)
    weights = np.zeros((TYPES * slots_for(n_total), len(by_class)), np.float32)
    return Setup(single[order], order, np.log(by_class / by_class.sum()).astype(np.float32), (rest + rest_kinds + 1).astype(float), weights), n_total, v_total
