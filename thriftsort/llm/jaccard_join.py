"""Similarity join of shingle sets by parity sketches.

Each shingle flips one bit of its document's sketch, so the Hamming distance of two
sketches is at most the size of the sets' symmetric difference. Sets of sizes a and b
with a Jaccard similarity of t or more differ in at most (a + b)(1 - t)/(1 + t) shingles.
Sizes are cut into bands such that linked sets lie in one band or two neighbouring ones; for each pair of
bands the sketch has more parts than the largest such difference, so (pigeonhole) two
linked sets agree in whole parts: in at least one more than the parts to spare. Parts with
few bits are left out where a document has no more of them than parts to spare. Documents
that share (bands, part, bits) with others in as many parts as then remain are candidates.

Below a similarity of LOOSE such a part would hold too few shingles to tell sets apart. There
the sketch has about half as many groups of SUBS parts as linked sets may differ in: in some
group they differ in one shingle at most, so in all parts but one. The keys are then a group's
parts without each of them in turn. There are some groups to spare, for which each document
leaves out its emptiest keys. Documents that share a key are compared by their folded sketches
(several words a set, by its size), and only those that these let pass are candidates. Keys of the
same documents are one, and keys of the same smallest document are dealt together.
There too, sets with so many shingles of their own that they can't link get no sketch: of a set of
n or more in a union, those that no other set has are never common. A packed exchange tells them.

Equal sets are one node from the start. Shared parts are found by a packed exchange; each
joins its documents to the smallest. In a group of candidates up to GROUP documents all
pairs are tested in one task. In larger ones each document is first tested against the
smallest of a shared part. Where the documents of a smallest one's parts are then still in several
components, these are tested, all of its parts at once or part by part, whichever sends fewer sets.
Of more than BLOCK documents those outside the largest component are tested block against block
with all, so the work follows what is left apart and not the square of the group. A test compares
sketches in numpy and, where these allow a link, whole sets of 64-bit hashes (of lower-cased
words, hashed byte by byte). Tasks emit a spanning forest of links, never all pairs.

Edge cases: texts without words, null texts and null ids link with nothing (their own id
is their component); with fewer words than a shingle the whole sequence is the shingle;
rows that share an id are one node; an empty table gives an empty table; other columns
are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from thriftsort.llm import common as C

PERCENT = 90
SHINGLE = 3
GROUP = 256
BLOCK = 512
#: One part to spare for so many differences that linked sets may have.
SPARE = 2
#: Bits that a part has at most to be left out.
WEAK = 3
#: Similarity in percent from which a single part is a key, and below it the parts of a group.
LOOSE = 85
SUBS = 4
#: One group to spare for so many in which linked sets may differ twice.
GROUPS_SPARE = 8
#: 64-bit words of the sketch that a test compares first.
SKETCH = 32
#: Of the sketches that keys carry: shingles for each word, and the fewest and most words (powers of two).
MARK_SHARE, MARK_LEAST, MARK_MOST = 64, 8, 256
#: Keys in a task's group, about, and from how many on those of one smallest document are dealt to several.
MARK_ROWS, CENTER_ROWS = 100_000, 10_000


def bands(percent: int, top: int) -> np.ndarray:
    """Smallest size of each band, as far as top; linked sizes lie in neighbouring bands."""
    out = [1]
    while out[-1] <= top:
        out.append(100 * out[-1] // percent + 1)
    return np.array([*out, 100 * out[-1] // percent + 1, 1 << 62])


def most_apart(m, percent: int):
    """Largest symmetric difference of linked sets whose sizes add up to m."""
    return (100 - percent) * m // (100 + percent)


class Sets:
    """The shingle sets of texts: sorted distinct hashes, text by text."""

    def __init__(self, texts: pa.Array, shingle: int = SHINGLE):
        x = C.Words(texts)
        g, n = x.hashes(lower=True), x.counts
        row = np.repeat(np.arange(len(n)), n)
        left = x.first[1:][row] - np.arange(len(g)) if len(g) else np.zeros(0, np.int64)
        i = np.flatnonzero(left >= shingle)
        h, who = [C.windows(g, shingle)[i] if len(i) else np.zeros(0, np.uint64)], [row[i]]
        for k in range(1, shingle):
            i = x.first[:-1][n == k]
            if len(i):
                h.append(C.windows(g, k)[i])
                who.append(row[i])
        h, who = np.concatenate(h), np.concatenate(who)
        order = np.lexsort((h, who))
        h, who = h[order], who[order]
        new = np.ones(len(h), bool)
        new[1:] = (h[1:] != h[:-1]) | (who[1:] != who[:-1])
        self.h, self.who = h[new], who[new]
        self.cut = np.searchsorted(self.who, np.arange(len(n) + 1))
        self.n = np.diff(self.cut)

    @classmethod
    def of(cls, blobs) -> Sets:
        """The sets of a column of hashes, sorted and distinct in each row."""
        s = cls.__new__(cls)
        s.h = C.packed(blobs)
        s.n = np.array([len(x) // 8 for x in blobs.to_pylist()], np.int64)
        s.who = np.repeat(np.arange(len(s.n)), s.n)
        s.cut = np.append(0, np.cumsum(s.n))
        return s

    def blobs(self, texts: np.ndarray) -> pa.Array:
        return pa.array([self.h[self.cut[i] : self.cut[i + 1]].tobytes() for i in texts.tolist()], pa.binary())

    def may_link(self, shared: np.ndarray, percent: int) -> np.ndarray:
        """Which texts don't have too many shingles that neither shared nor another text here has."""
        uniq, back, n = np.unique(self.h, return_inverse=True, return_counts=True)
        common = ((n > 1) | np.isin(uniq.astype(shared.dtype), shared))[back]
        return (self.n > 0) & (100 * np.bincount(self.who, common, len(self.n)).astype(np.int64) >= percent * self.n)

    def sums(self, v: np.ndarray) -> np.ndarray:
        total = np.append(np.uint64(0), np.cumsum(v, dtype=np.uint64))
        return total[self.cut[1:]] - total[self.cut[:-1]]

    def parts(self, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(text, key, sketch, parts needed) of each part of each text's sketches."""
        starts = bands(percent, int(self.n.max(initial=1)))
        band = np.searchsorted(starts, self.n, "right") - 1
        who, keys, which, needed = [], [], [], []
        for side, low in enumerate((band - 1, band)):
            low = np.where(self.n > 0, low, -2)
            m = 2 * (starts[np.clip(low, -1, None) + 2] - 1)
            apart = most_apart(m, percent)
            spare = apart // SPARE
            count = np.where(self.n > 0, apart + 1 + spare, 0)
            base = np.append(0, np.cumsum(count))
            k = count[self.who].astype(np.uint64)
            slot = base[self.who] + (self.h % k).astype(np.int64)
            bits = np.zeros(base[-1], np.uint64)
            np.bitwise_xor.at(bits, slot, np.uint64(1) << (C.mix(self.h) >> np.uint64(58)))
            text = np.repeat(np.arange(len(count)), count)
            part = C.ranges(np.zeros(len(count), np.int64), count)
            weak = np.bitwise_count(bits) <= WEAK
            n_weak = np.bincount(text, weak, len(count)).astype(np.int64)
            # Who can't leave its weak parts out sends them all; others may not answer them.
            need = np.where(n_weak <= spare, spare + 1 - n_weak, 1)
            kept = np.flatnonzero(~weak | (n_weak > spare)[text])
            bits, text, part = bits[kept], text[kept], part[kept]
            who.append(text)
            which.append(2 * text + side)
            needed.append(need[text])
            keys.append(C.mix(C.mix(bits + np.uint64(1)) + (low[text] + 2).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + part.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)))
        return tuple(np.concatenate(x) for x in (who, keys, which, needed))

    def groups(self, percent: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(text, key, sketch, 1) of each group of parts without one of them."""
        starts = bands(percent, int(self.n.max(initial=1)))
        band = np.searchsorted(starts, self.n, "right") - 1
        who, keys, which = [], [], []
        for side, low in enumerate((band - 1, band)):
            low = np.where(self.n > 0, low, -2)
            twice = most_apart(2 * (starts[np.clip(low, -1, None) + 2] - 1), percent) // 2
            spare = twice // GROUPS_SPARE
            count = np.where(self.n > 0, twice + 1 + spare, 0)
            base = np.append(0, np.cumsum(count))
            k = count[self.who].astype(np.uint64)
            slot = (base[self.who] + (self.h % k).astype(np.int64)) * SUBS + (C.mix(self.h ^ np.uint64(0x3C3C3C3C3C3C3C3C)) % np.uint64(SUBS)).astype(np.int64)
            bits = np.zeros(base[-1] * SUBS, np.uint64)
            np.bitwise_xor.at(bits, slot, np.uint64(1) << (C.mix(self.h) >> np.uint64(58)))
            bits = bits.reshape(-1, SUBS)
            text = np.repeat(np.arange(len(count)), count)
            group = C.ranges(np.zeros(len(count), np.int64), count)
            full = np.bitwise_count(bits).astype(np.int64)
            full = full.sum(1)[:, None] - full
            # Linked sets agree on a key in more groups than are to spare. Who leaves out what is
            # emptier than this keeps whole groups but for those to spare; the other, if it leaves out less, has their keys too.
            least = full.min(1) if len(full) else np.zeros(0, np.int64)
            some = np.flatnonzero(count)
            limit = np.zeros(len(count), np.int64)
            limit[some] = least[np.lexsort((least, text))][base[:-1][some] + spare[some]]
            mixed = C.mix(C.mix(bits + np.uint64(1)) + np.arange(SUBS, dtype=np.uint64) * np.uint64(0xD6E8FEB86659FD93))
            mixed = mixed.sum(1, dtype=np.uint64)[:, None] - mixed
            place = (low[text] + 2).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + group.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)
            i, without = np.nonzero(full >= limit[text][:, None])
            who.append(text[i])
            which.append(2 * text[i] + side)
            keys.append(C.mix(C.mix(mixed[i, without] + without.astype(np.uint64)) + place[i]))
        who, keys, which = (np.concatenate(x) for x in (who, keys, which))
        return who, keys, which, np.ones(len(who), np.int64)


def marked(h: np.ndarray) -> np.ndarray:
    """A sketch with as many words as the set's size asks for."""
    words = 1 << int(np.clip(len(h) // MARK_SHARE, MARK_LEAST, MARK_MOST) - 1).bit_length()
    out = np.zeros(words, np.uint64)
    m = C.mix(h + np.uint64(77))
    np.bitwise_xor.at(out, (m % np.uint64(words)).astype(np.int64), np.uint64(1) << (m >> np.uint64(58)))
    return out


def folded(mark: np.ndarray, words: int) -> np.ndarray:
    """The sketch of fewer words of the same set."""
    return np.bitwise_xor.reduce(mark.reshape(-1, words), 0)


def passing(key: np.ndarray, ids: np.ndarray, n: np.ndarray, marks: list[np.ndarray], percent: int) -> tuple[np.ndarray, np.ndarray]:
    """(root, id): pairs that join the ids that share a key, directly or by others, and that sizes and sketches allow to be linked."""
    order = np.lexsort((ids, key))
    key, ids, n, marks = key[order], ids[order], n[order], [marks[i] for i in order.tolist()]
    small = np.array([folded(m, MARK_LEAST) for m in marks]).reshape(-1, MARK_LEAST)
    nodes, at = np.unique(ids, return_inverse=True)
    up = np.arange(len(nodes))
    i = np.arange(len(key))
    step = 1
    while len(i):
        i = i[i + step < len(key)]
        i = i[key[i] == key[i + step]]
        a, b = i, i + step
        near = (up[at[a]] != up[at[b]]) & (100 * np.minimum(n[a], n[b]) >= percent * np.maximum(n[a], n[b]))
        a, b = a[near], b[near]
        most = most_apart(n[a] + n[b], percent)
        near = np.bitwise_count(small[a] ^ small[b]).sum(1) <= most
        for x, y, most_xy in zip(a[near].tolist(), b[near].tolist(), most[near].tolist(), strict=True):
            r, t = up[at[x]], up[at[y]]
            w = min(len(marks[x]), len(marks[y]))
            if r != t and int(np.bitwise_count(folded(marks[x], w) ^ folded(marks[y], w)).sum()) <= most_xy:
                up[up == max(r, t)] = min(r, t)
        step += 1
    far = up != np.arange(len(nodes))
    return nodes[up[far]], nodes[far]


def sketch(h: np.ndarray) -> np.ndarray:
    out = np.zeros(SKETCH, np.uint64)
    m = C.mix(h + np.uint64(77))
    np.bitwise_xor.at(out, (m % np.uint64(SKETCH)).astype(np.int64), np.uint64(1) << (m >> np.uint64(58)))
    return out


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether sets of distinct hashes are alike enough."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (len(a) + len(b) - both)


def forest(ids: np.ndarray, label: np.ndarray, sets: list[np.ndarray], side: np.ndarray | None, percent: int) -> list[tuple[int, int]]:
    """Links that join the labels of these sets; side: only pairs across its values."""
    n = len(ids)
    _, up = np.unique(label, return_inverse=True)
    up = up.astype(np.int64)
    sizes = np.array([len(s) for s in sets])
    marks = np.stack([sketch(s) for s in sets])
    out = []
    for i in range(n - 1):
        j = np.arange(i + 1, n)
        if side is not None:
            j = j[side[j] != side[i]]
        j = j[up[j] != up[i]]
        small, large = np.minimum(sizes[j], sizes[i]), np.maximum(sizes[j], sizes[i])
        j = j[100 * small >= percent * large]
        if not len(j):
            continue
        apart = np.bitwise_count(marks[j] ^ marks[i]).sum(1)
        for k in j[apart <= most_apart(sizes[j] + sizes[i], percent)].tolist():
            if up[k] != up[i] and linked(sets[i], sets[k], percent):
                out.append((int(ids[i]), int(ids[k])))
                up[up == up[k]] = up[i]
    return out


def _apart(parts: DataFrame, first: DataFrame, labelled: DataFrame) -> DataFrame:
    """What is to be compared of the labelled documents: kind, g (a part, or the smallest document of several), id,
    label, main (the label that most have), and the numbers of blocks of those and of the others.

    Parts with one label have nothing to compare.
    """
    cost = lambda m: m * F.ceil(m / BLOCK)
    mixed = lambda by, c: C.staged(by.join(by.groupBy(c).agg(F.min("label").alias("l"), F.max("label").alias("h")).where("l < h").select(c), c, "left_semi"))
    by_center = mixed(parts.select("center", "id").distinct().join(labelled, "id"), "center")
    # The parts of a document hold much the same documents, or quite different ones.
    each = first.groupBy("center").agg(F.sum(cost(F.col("m"))).alias("each"))
    at_once = by_center.groupBy("center").agg(F.count("*").alias("m")).join(each, "center")
    at_once = C.staged(at_once.select("center", (cost(F.col("m")) <= F.col("each")).alias("at_once")))
    by_key = mixed(parts.join(at_once.where("not at_once"), "center", "left_semi").select("key", "id").distinct().join(labelled, "id"), "key")
    both = by_center.join(at_once.where("at_once"), "center", "left_semi").select(F.lit(2).alias("kind"), F.col("center").alias("g"), "id", "label")
    both = both.unionByName(by_key.select(F.lit(1).alias("kind"), F.col("key").alias("g"), "id", "label"))
    counts = both.groupBy("kind", "g", "label").agg(F.count("*").alias("n"))
    m, most = F.sum("n"), F.max("n")
    blocks = counts.groupBy("kind", "g").agg(
        F.max_by("label", F.struct("n", "label")).alias("main"),
        F.when(m > BLOCK, F.ceil(most / BLOCK)).otherwise(0).cast("int").alias("mains"),
        F.when(m > BLOCK, F.ceil((m - most) / BLOCK)).otherwise(1).cast("int").alias("others"),
    )
    return both.join(blocks, ["kind", "g"])


def join(docs: DataFrame, percent: int = PERCENT, shingle: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id."""
    loose = percent < LOOSE
    keys_of, kind = (Sets.groups, np.uint32) if loose else (Sets.parts, np.uint64)
    C.ship(docs.sparkSession)
    id_type = dict(docs.dtypes)[id_col]
    docs = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))

    def digest(batches):
        for b in batches:
            C.release()
            for at, n in C.text_slices(b.column(1)):
                part = b.slice(at, n)
                s = Sets(part.column(1), shingle)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(s.n, pa.int64()), pa.array(s.sums(C.mix(s.h)).view(np.int64)), pa.array(s.sums(C.mix(s.h ^ np.uint64(0xA5A5A5A5A5A5A5A5))).view(np.int64))], ["id", "mark", "n", "d1", "d2"])

    members = C.staged(docs.select("id", "text", F.xxhash64("text").alias("mark")).mapInArrow(digest, "id long, mark long, n long, d1 long, d2 long"))
    reps = C.staged(members.where("n > 0 and id is not null").groupBy("d1", "d2", "n").agg(F.min("id").alias("rep"), F.min_by("mark", "id").alias("mark")))
    chunks, n_chunks, size = C.with_chunk(docs, "id", "text")
    own = reps.select(C.chunk_of("rep", "mark", n_chunks).alias("chunk"), F.col("rep").alias("id"), F.lit(None).cast("binary").alias("blob"))

    def sets_of(t: pa.Table, told: pa.Table) -> tuple[pa.Table, Sets]:
        """Of rows that share an id, what isn't a representative's text only adds true links."""
        t = t.filter(pc.is_in(t.column("id"), told.column("id").combine_chunks()))
        return t, Sets(t.column("text"), shingle)

    def with_own(blobs: DataFrame) -> DataFrame:
        return blobs.select("*", F.lit(None).cast("long").alias("id")).unionByName(own, allowMissingColumns=True)

    def told_here(told: pa.Table) -> np.ndarray:
        return np.frombuffer(b"".join(told.column("blob").drop_null().to_pylist()), kind)

    if loose:
        # Most documents have too many shingles of their own to link with any.
        shared = C.staged(C.shared_hashes(chunks, lambda t, told: sets_of(t, told)[1].h, C.buckets_for(size / 7), own, kind))

        def not_alone(key, t: pa.Table, told: pa.Table) -> pa.Table:
            C.release()
            t, s = sets_of(t, told.filter(pc.is_valid(told.column("id"))))
            some = np.flatnonzero(s.may_link(told_here(told), percent))
            sets = s.blobs(some)
            marks = pa.array([marked(C.u64(x)).tobytes() for x in sets.to_pylist()], pa.binary())
            return pa.table({"chunk": pa.array(np.full(len(some), key[0].as_py(), np.int32)), "id": t.column("id").take(pa.array(some)), "n": s.n[some], "set": sets, "mark": marks})

        kept = chunks.groupBy("chunk").cogroup(with_own(shared).groupBy("chunk")).applyInArrow(not_alone, "chunk int, id long, n long, set binary, mark binary")
        kept = C.staged(kept.withColumn("d", F.xxhash64("set")))
        n_keys = 1.2 * (kept.agg(F.sum("n")).head()[0] or 0)
        shared = C.staged(C.shared_hashes(kept.select("chunk", "set"), lambda t: Sets.of(t.column("set")).groups(percent)[1], C.buckets_for(n_keys), kind=kind))
    else:
        shared = C.staged(C.shared_hashes(chunks, lambda t, told: sets_of(t, told)[1].parts(percent)[1], C.buckets_for(size / 24), own))

    def in_parts(s: Sets, known: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        who, k, which, needed = keys_of(s, percent)
        uniq, back, n = np.unique(k, return_inverse=True, return_counts=True)
        some = ((n > 1) | np.isin(uniq.astype(kind), known))[back]
        # Linked sets share more parts than are to spare.
        some &= np.bincount(which, some)[which] >= needed if len(which) else some
        who, k, which, needed = who[some], k[some], which[some], needed[some]
        # So the smallest key that two share is left if both drop all but one of the needed, largest keys first.
        order = np.lexsort((k, which))
        which = which[order]
        last = np.searchsorted(which, which, "right")
        left = order[last - np.arange(len(which)) >= needed[order]]
        return who[left], k[left]

    def rows(key, t: pa.Table, told: pa.Table) -> pa.Table:
        """(key, id) of shared keys, and once (id, set) for each document with one."""
        C.release()
        t, s = sets_of(t, told.filter(pc.is_valid(told.column("id"))))
        who, k = in_parts(s, told_here(told))
        with_set = np.unique(who)
        ids = t.column("id").take(pa.array(np.append(who, with_set)))
        return pa.table({"key": pa.array(k.view(np.int64).tolist() + [None] * len(with_set), pa.int64()), "id": ids, "set": pa.concat_arrays([pa.nulls(len(k), pa.binary()), s.blobs(with_set)])})

    def keyed(key, t: pa.Table, told: pa.Table) -> pa.Table:
        """(key, id, d) of shared keys."""
        C.release()
        who, k = in_parts(Sets.of(t.column("set")), told_here(told))
        return t.select(["id", "d"]).take(pa.array(who)).add_column(0, "key", pa.array(k.view(np.int64)))

    if loose:
        parts = C.staged(kept.select("chunk", "id", "d", "set").groupBy("chunk").cogroup(shared.groupBy("chunk")).applyInArrow(keyed, "key long, id long, d long"))
        sets = kept.select("id", "set")
        # Keys that the same documents share say the same: one of them is left.
        h = F.xxhash64("id", "d")
        every = parts.groupBy("key").agg(F.min("id").alias("center"), F.count("*").alias("m"), F.sum(F.shiftrightunsigned(h, 32)).alias("a"), F.sum(h.bitwiseAND(F.lit(0xFFFFFFFF))).alias("b"))
        first = C.staged(every.where("m > 1").groupBy("center", "m", "a", "b").agg(F.min("key").alias("key")).select("key", "center", "m"))
    else:
        found = C.staged(chunks.groupBy("chunk").cogroup(with_own(shared).groupBy("chunk")).applyInArrow(rows, "key long, id long, set binary"))
        parts, sets = found.where("key is not null").select("key", "id"), found.where("set is not null").select("id", "set")
        first = C.staged(parts.groupBy("key").agg(F.min("id").alias("center"), F.count("*").alias("m")))
    parts = parts.join(first, "key")
    stars = parts.where((F.col("id") != F.col("center")) & (F.col("m") > (BLOCK if loose else 1))).select(F.col("center").alias("u"), F.col("id").alias("v"))
    if loose:
        # What few share is compared by sketches; of what many share all are candidates.
        few = first.where(F.col("m") <= BLOCK)
        n_cells = int(few.agg(F.sum("m")).head()[0] or 0) // MARK_ROWS + 1
        ways = few.groupBy("center").agg(F.ceil(F.sum("m") / CENTER_ROWS).alias("ways")).where("ways > 1")
        way = F.pmod(F.xxhash64("key"), F.coalesce("ways", F.lit(1)))
        few = few.join(ways, "center", "left").select("key", F.pmod(F.xxhash64("center", way), F.lit(n_cells)).alias("cell"))
        cells = C.staged(parts.select("key", "id", "d").join(few, "key"))
        marks = kept.select("id", "d", "n", "mark").distinct().join(cells.select(F.col("cell").alias("at"), "id", "d").distinct(), ["id", "d"])

        def alike(key, t: pa.Table, known: pa.Table) -> pa.Table:
            C.release()
            at = {x: i for i, x in enumerate(zip(known.column("id").to_pylist(), known.column("d").to_pylist(), strict=True))}
            row = np.array([at[x] for x in zip(t.column("id").to_pylist(), t.column("d").to_pylist(), strict=True)], np.int64)
            sketches = [C.u64(x) for x in known.column("mark").to_pylist()]
            u, v = passing(t.column("key").to_numpy(), t.column("id").to_numpy(), known.column("n").to_numpy()[row], [sketches[i] for i in row.tolist()], percent)
            return pa.table({"u": u, "v": v})

        stars = stars.unionByName(cells.groupBy("cell").cogroup(marks.groupBy("at")).applyInArrow(alike, "u long, v long"))
    stars = C.staged(stars.distinct())
    groups = C.components(stars)
    sizes = C.staged(groups.groupBy("root").agg(F.count("*").alias("m")))
    large = C.staged(sizes.where(F.col("m") > GROUP))
    links, label = None, None
    if not large.isEmpty():
        # Test the stars of large groups first.
        inside = C.staged(groups.join(large, "root", "left_semi").select("node"))
        near = C.staged(sets.join(inside.select(F.col("node").alias("id")), "id", "left_semi"))
        # One test for each document is enough here; what stays apart is compared in blocks.
        pairs = stars.join(inside.select(F.col("node").alias("v")), "v", "left_semi").groupBy("v").agg(F.min("u").alias("u"))
        with_u = pairs.join(near.select(F.col("id").alias("u"), F.col("set").alias("a")), "u")
        both = with_u.join(near.select(F.col("id").alias("v"), F.col("set").alias("b")), "v").select("u", "v", "a", "b")

        def test(batches):
            for b in batches:
                a, z = b.column(2).to_pylist(), b.column(3).to_pylist()
                yield b.select([0, 1]).filter(pa.array([linked(C.u64(x), C.u64(y), percent) for x, y in zip(a, z, strict=True)], pa.bool_()))

        links = C.staged(both.mapInArrow(test, "u long, v long"))
        label = C.components(links).select(F.col("node"), F.col("root").alias("label"))
    small = groups.join(sizes.where(F.col("m") <= GROUP), "root").select(F.lit(0).alias("kind"), F.col("root").alias("g"), F.col("node").alias("id"), F.col("node").alias("label"), F.lit(None).cast("long").alias("main"), F.lit(0).alias("mains"), F.lit(1).alias("others"))
    nodes = small
    if links is not None:
        labelled = inside.join(label, "node", "left").select(F.col("node").alias("id"), F.coalesce("label", "node").alias("label"))
        nodes = small.unionByName(_apart(parts.select("key", "center", "id"), first, labelled))
    is_main = (F.col("mains") > 0) & (F.col("label") == F.col("main"))
    block = F.when(is_main, F.pmod(F.xxhash64("id"), F.col("mains"))).otherwise(F.col("mains") + F.pmod(F.xxhash64("id"), F.col("others")))
    nodes = C.staged(nodes.select("kind", "g", "id", "label", (F.col("mains") + F.col("others")).alias("nb"), block.cast("int").alias("block"), F.when(is_main, F.col("mains")).otherwise(0).alias("least")))
    # Small groups share tasks; of a large one each pair of blocks that isn't of the main component is a task.
    n_cells = int(nodes.where("nb = 1").count() // 1000) + 1
    cell = F.when(F.col("nb") > 1, F.col("g")).otherwise(F.pmod(F.xxhash64("g"), F.lit(n_cells)))
    tested = nodes.join(sets, "id").withColumn("o", F.explode(F.sequence(F.col("least"), F.col("nb") - 1)))
    tested = tested.select("kind", "nb", cell.alias("cell"), F.least("block", "o").alias("i"), F.greatest("block", "o").alias("j"), "g", "id", "label", "block", "set")

    def compare(t: pa.Table) -> pa.Table:
        C.release()
        t = t.sort_by([("g", "ascending"), ("id", "ascending")])
        g, ids, label, block = (t.column(c).to_numpy() for c in ("g", "id", "label", "block"))
        sets = [C.u64(x) for x in t.column("set").to_pylist()]
        across = t.column("i")[0].as_py() != t.column("j")[0].as_py()
        cut = np.append(np.flatnonzero(np.append(True, g[1:] != g[:-1])), len(g))
        out = []
        for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            if b - a > 1:
                out += forest(ids[a:b], label[a:b], sets[a:b], block[a:b] if across else None, percent)
        u, v = zip(*out, strict=True) if out else ((), ())
        return pa.table({"u": pa.array(u, pa.int64()), "v": pa.array(v, pa.int64())})

    found = C.staged(tested.groupBy("kind", "nb", "cell", "i", "j").applyInArrow(compare, "u long, v long"))
    # The labels stand for the links already found.
    if links is not None:
        found = found.unionByName(links)
    root = C.components(found)
    rep_root = C.staged(reps.join(root.select(F.col("node").alias("rep"), "root"), "rep", "left").select("d1", "d2", "n", F.coalesce("root", "rep").alias("component_id")))
    out = members.join(rep_root, ["d1", "d2", "n"], "left")
    return out.select(F.col("id").cast(id_type).alias("doc_id"), F.col("n").alias("n_shingles"), F.when(F.col("id").isNotNull(), F.coalesce("component_id", "id")).cast(id_type).alias("component_id"))
