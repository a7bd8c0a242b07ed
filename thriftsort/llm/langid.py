"""Language identification, word first with backoff to ever shorter character n-grams.

A word (a run of letters, lower-cased) that the training rows hold scores by its log
frequency in each language. An unseen word takes the longest order of character n-grams,
with word-boundary marks, of which it holds a known one, and scores by their mean log
frequency. A text's language has the largest sum; the score is its posterior share.

The model is fitted on about `sample` labelled rows of each language (all, where there are
fewer; chosen by a hash of id and text, so the choice doesn't depend on partitions), which
bounds it, so it may be broadcast. All their words and n-grams are kept. Scoring covers
every whole text.

Edge cases: a null text or one without letters gives ('und', 0); ties go to the language
first by name; rows with a null id are held out; with no training rows all is 'und'; an
empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import functools
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from thriftsort.llm import common as C

#: Labelled rows of a language that the model is fitted on, on average.
SAMPLE = 2000
ORDERS = (4, 3, 2, 1)
EDGE = 0x110000


@functools.lru_cache(1)
def _letters() -> tuple[np.ndarray, np.ndarray]:
    """For each code point: 0 if no letter, else the value of its lower case."""
    low = np.zeros(EDGE + 1, np.uint32)
    points = [c for c in range(EDGE) if chr(c).isalpha()]
    low[points] = [ord(x) if len(x := chr(c).lower()) == 1 else c for c in points]
    low[EDGE] = EDGE
    return low, np.where(low > 0, C.mix(low.astype(np.uint64) + np.uint64(0x51ED2701)) | np.uint64(1), np.uint64(0))


class Letters:
    """Words of texts as runs of letters, by code point."""

    def __init__(self, texts: list[str]):
        low, value = _letters()
        joined = " ".join(texts) + " "
        cp = np.frombuffer(joined.encode("utf-32-le", "replace"), np.uint32)
        v = value[cp]
        inside = v != 0
        begins, ends = inside.copy(), inside.copy()
        begins[1:] &= ~inside[:-1]
        ends[:-1] &= ~inside[1:]
        self.start, self.end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        at = np.cumsum([0, *(len(t) + 1 for t in texts)])
        self.first = np.searchsorted(self.start, at)
        self.value = v
        self.hash = C.span_hashes(low[cp].view(np.uint8), 4 * self.start, 4 * self.end)

    def grams(self, words: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(which of words, hash) of the n-grams of these words with their edges."""
        lens = self.end[words] - self.start[words] + 2
        edge = _letters()[1][EDGE]
        place = C.ranges(self.start[words] - 1, lens)
        v = self.value[np.clip(place, 0, len(self.value) - 1)].copy()
        stop = np.cumsum(lens)
        v[stop - 1] = edge
        v[stop - lens] = edge
        who = np.repeat(np.arange(len(words)), lens)
        h = C.windows(v, n, seed=n)
        fits = who[: len(h)] == who[n - 1 :][: len(h)]
        return who[: len(h)][fits], h[fits]


@dataclass
class Model:
    langs: list[str]
    keys: dict[int, np.ndarray]  # by order, 0 for words
    logs: dict[int, np.ndarray]

    def scores(self, x: Letters) -> np.ndarray:
        """A row of log scores for each distinct word, in the order of np.unique."""
        uniq, one = np.unique(x.hash, return_index=True)
        out = np.zeros((len(uniq), len(self.langs)))
        open_ = np.ones(len(uniq), bool)
        hit, at = self.find(0, uniq)
        out[hit] = self.logs[0][at]
        open_[hit] = False
        for n in ORDERS:
            left = np.flatnonzero(open_)
            if not len(left):
                break
            who, h = x.grams(one[left], n)
            hit, at = self.find(n, h)
            if not len(hit):
                continue
            total, known = np.zeros((len(left), len(self.langs))), np.bincount(who[hit], minlength=len(left))
            for k in range(len(self.langs)):
                total[:, k] = np.bincount(who[hit], self.logs[n][at, k], len(left))
            got = known > 0
            out[left[got]] = total[got] / known[got, None]
            open_[left[got]] = False
        return out

    def find(self, order: int, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        keys = self.keys[order]
        if not len(keys) or not len(h):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        at = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
        hit = np.flatnonzero(keys[at] == h)
        return hit, at[hit]

    def predict(self, texts: list[str]) -> tuple[list[str], list[float]]:
        x = Letters(texts)
        if not self.langs or not len(x.hash):
            return ["und"] * len(texts), [0.0] * len(texts)
        per = self.scores(x)[np.unique(x.hash, return_inverse=True)[1]]
        sums = np.vstack([np.zeros(len(self.langs)), np.cumsum(per, 0)])
        total = sums[x.first[1:]] - sums[x.first[:-1]]
        share = np.exp(total - total.max(1, keepdims=True))
        share /= share.sum(1, keepdims=True)
        best = share.argmax(1)
        some = np.diff(x.first) > 0
        return [self.langs[b] if s else "und" for b, s in zip(best, some, strict=True)], [float(share[i, b]) if s else 0.0 for i, (b, s) in enumerate(zip(best, some, strict=True))]


def unnamed() -> Model:
    """A model of one language '' that knows no word: it tells texts with letters from others."""
    orders = (0, *ORDERS)
    return Model([""], {n: np.zeros(0, np.uint64) for n in orders}, {n: np.zeros((0, 1)) for n in orders})


def held_out(id_col: str, folds: int = 5, fold: int = 0) -> Column:
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit(""))) % folds == fold


def train(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample: int = SAMPLE) -> Model:
    """Fits the model on rows of docs (id, text, lang) that aren't held out."""
    C.ship(docs.sparkSession)
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).where(~held_out("id") & F.col("text").isNotNull() & F.col("lang").isNotNull())
    # A row for each language.
    share = {r.lang: min(1.0, sample / r.n) for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    langs = sorted(share)
    limit = F.lit(1.0)
    for lang in langs:
        if share[lang] < 1:
            limit = F.when(F.col("lang") == lang, F.lit(share[lang])).otherwise(limit)
    rows = rows.withColumn("mark", F.xxhash64("id", F.xxhash64("text"))).where(F.pmod("mark", F.lit(1 << 30)) / (1 << 30) < limit)
    # A repeated row counts once.
    rows = rows.dropDuplicates(["lang", "mark"]).select("lang", "text")

    def count(batches):
        for batch in batches:
            C.release()
            out: dict[str, list] = {"lang": [], "gram": [], "key": [], "n": []}
            langs = np.array(batch.column(0).to_pylist(), object)
            texts = batch.column(1).to_pylist()
            for lang in sorted(set(langs)):
                x = Letters([t for t, k in zip(texts, langs, strict=True) if k == lang])
                uniq, one, n = np.unique(x.hash, return_index=True, return_counts=True)
                found = [(0, uniq, n)]
                for order in ORDERS:
                    who, h = x.grams(one, order)
                    keys, back = np.unique(h, return_inverse=True)
                    found.append((order, keys, np.bincount(back, n[who]).astype(np.int64) if len(h) else np.zeros(0, np.int64)))
                for order, keys, k in found:
                    out["lang"] += [lang] * len(keys)
                    out["gram"] += [order] * len(keys)
                    out["key"].append(keys.view(np.int64))
                    out["n"].append(k)
            if out["key"]:
                yield pa.RecordBatch.from_arrays([pa.array(out["lang"], pa.string()), pa.array(out["gram"], pa.int32()), pa.array(np.concatenate(out["key"])), pa.array(np.concatenate(out["n"]).astype(np.int64))], list(out))

    counts = C.staged(rows.mapInArrow(count, "lang string, gram int, key long, n long").groupBy("lang", "gram", "key").agg(F.sum("n").alias("n")))
    totals = {(r.lang, r.gram): (r.total, r.kinds) for r in counts.groupBy("lang", "gram").agg(F.sum("n").alias("total"), F.count("*").alias("kinds")).collect()}
    keys, logs = {}, {}
    for order in (0, *ORDERS):
        # Bounded by the sample.
        t = counts.where(F.col("gram") == order).select("lang", "key", "n").toArrow()
        keys[order], at = np.unique(t.column("key").to_numpy().view(np.uint64), return_inverse=True)
        c = np.zeros((len(keys[order]), len(langs)))
        if t.num_rows:
            c[at, np.searchsorted(langs, t.column("lang").to_pylist())] = t.column("n").to_numpy()
        both = [totals.get((lang, order), (0, 0)) for lang in langs]
        logs[order] = np.log((c + 0.5) / np.array([n + 0.5 * kinds + 1 for n, kinds in both])) if langs else c
    return Model(langs, keys, logs)


def identify(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """id_col, held_out, lang_pred, score; and the columns in keep."""
    C.ship(docs.sparkSession)
    keep = keep or []
    sent = docs.sparkSession.sparkContext.broadcast(model)
    rows = docs.select(F.col(text_col).alias("__text"), F.col(id_col), held_out(id_col).alias("held_out"), *keep)
    kinds = rows.drop("__text").schema
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kinds) + ", lang_pred string, score double"

    def run(batches):
        for batch in batches:
            C.release()
            for at, n in C.text_slices(batch.column(0), 1 << 20):
                part = batch.slice(at, n)
                langs, scores = sent.value.predict([t or "" for t in part.column(0).to_pylist()])
                yield pa.RecordBatch.from_arrays([*part.columns[1:], pa.array(langs, pa.string()), pa.array(scores, pa.float64())], [*part.schema.names[1:], "lang_pred", "score"])

    return rows.mapInArrow(run, schema)
