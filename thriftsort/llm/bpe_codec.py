"""Byte-level BPE by speculation: greedy longest match proposes, pair checks verify.

For each distinct pre-token of a slice of texts the longest vocabulary entry is taken
again and again. The proposal is the BPE result if and only if every token stands for
itself and no merge would have crossed any boundary of two neighbours first. That test
undoes the merges on both sides of a boundary from the last to the first and looks
whether the two parts then adjacent have a merge that would have come earlier. All of it
runs in numpy over many words at once; only words that fail are merged exactly.

Edge cases: null and empty texts have no tokens; repeated rows give repeated results; an
empty table gives an empty table; other columns are ignored. The special token's string
in a text is one token, as in the library. Words over LONG bytes are merged exactly.
"""

from __future__ import annotations

import functools
import hashlib
import heapq
import json

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from thriftsort.llm import common as C

#: Fixed pattern of the public vocabulary's pre-tokenizer.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
LONG = 256
#: Distinct words whose results a Python worker remembers; beyond it, it starts anew.
REMEMBERED = 300_000
NEVER = np.int64(1 << 40)


def byte_alphabet() -> dict[str, int]:
    """The printable stand-in of each byte in the vocabulary file."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(rest)}


class Codec:
    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab, merges = spec["model"]["vocab"], spec["model"]["merges"]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in merges]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.size = max([*vocab.values(), *self.special.values()]) + 1
        alphabet = byte_alphabet()
        self.raw = [b""] * self.size
        for token, i in vocab.items():
            self.raw[i] = bytes(alphabet[c] for c in token)
        for token, i in self.special.items():
            self.raw[i] = token.encode()
        self.of_byte = [vocab[c] for c, _ in sorted(alphabet.items(), key=lambda x: x[1])]
        self.left, self.right = np.zeros(self.size, np.int64), np.zeros(self.size, np.int64)
        self.rank = np.full(self.size, -1, np.int64)
        self.merge: dict[tuple[int, int], tuple[int, int]] = {}
        for r, (a, b) in enumerate(merges):
            i, j, k = vocab[a], vocab[b], vocab[a + b]
            self.merge[i, j] = r, k
            if self.rank[k] < 0 and len(self.raw[k]) > 1:
                self.left[k], self.right[k], self.rank[k] = i, j, r
        self.merged = np.array([vocab[a + b] for a, b in merges], np.int64)
        pairs = sorted((i * self.size + j, r) for (i, j), (r, _) in self.merge.items())
        self.pair_key, self.pair_rank = (np.array(x, np.int64) for x in zip(*pairs, strict=True))
        self.stands = self._stands()
        self._trie(i for t, i in vocab.items() if self.stands[i])
        self.split = regex.compile(PATTERN)
        self.specials = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.known: dict[str, tuple[str, bytes, int]] = {}

    def rank_of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = a * self.size + b
        at = np.minimum(np.searchsorted(self.pair_key, key), len(self.pair_key) - 1)
        return np.where(self.pair_key[at] == key, self.pair_rank[at], NEVER)

    def compatible(self, a: np.ndarray, b: np.ndarray, merged: bool = False) -> np.ndarray:
        """For each pair of neighbours: no merge crosses their boundary too early.

        merged: the pair itself has just been merged, so only earlier states count.
        """
        ok = np.ones(len(a), bool)
        rows, a, b = np.arange(len(a)), a.copy(), b.copy()
        limit = np.full(len(a), NEVER)
        first = merged
        while len(rows):
            good = np.ones(len(rows), bool) if first else self.rank_of(a, b) >= limit
            first = False
            ok[rows[~good]] = False
            go = good & ((self.rank[a] >= 0) | (self.rank[b] >= 0))
            rows, a, b = rows[go], a[go], b[go]
            on_left = self.rank[a] > self.rank[b]
            # At equal ranks what lies further left is merged first.
            limit = np.where(on_left, self.rank[a], self.rank[b] + 1)
            a, b = np.where(on_left, self.right[a], a), np.where(on_left, b, self.left[b])
        return ok

    def _stands(self) -> np.ndarray:
        """Which tokens are the encoding of their own bytes."""
        made = np.flatnonzero(self.rank >= 0)
        fine = np.array([len(x) == 1 for x in self.raw])
        clean = dict(zip(made.tolist(), self.compatible(self.left[made], self.right[made], merged=True).tolist(), strict=True))
        for i in made[np.argsort(self.rank[made])].tolist():
            fine[i] = clean[i] and fine[self.left[i]] and fine[self.right[i]]
        return fine

    def _trie(self, tokens) -> None:
        step: dict[int, int] = {}
        token_at = [-1]
        for i in tokens:
            node = 0
            for byte in self.raw[i]:
                key = node << 8 | byte
                node = step.get(key)
                if node is None:
                    node = step[key] = len(token_at)
                    token_at.append(-1)
            token_at[node] = i
        keys = np.array(sorted(step), np.int64)
        self.step_key, self.step_to = keys, np.array([step[k] for k in keys.tolist()], np.int64)
        self.token_at = np.array(token_at, np.int64)
        self.length = np.array([len(x) for x in self.raw], np.int64)
        # The first byte decides at once.
        self.from_root = np.zeros(256, np.int64)
        for b in range(256):
            self.from_root[b] = step[b]

    def propose(self, buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Greedy longest matches of the words buf[start:end]: (word, token), in order."""
        out_w, out_t, out_n = [], [], []
        w, pos, stop = np.arange(len(start)), start.astype(np.int64), end.astype(np.int64)
        node = self.from_root[buf[pos]]
        at, best, turn = pos + 1, self.token_at[node], np.zeros(len(w), np.int64)
        top = len(self.step_key) - 1
        while len(w):
            inside = at < stop
            key = node << 8 | buf[np.minimum(at, len(buf) - 1)]
            found = np.minimum(np.searchsorted(self.step_key, key), top)
            go = inside & (self.step_key[found] == key)
            node = np.where(go, self.step_to[found], node)
            at = at + go
            token = self.token_at[node]
            best = np.where(go & (token >= 0), token, best)
            if not go.all():
                halt = np.flatnonzero(~go)
                out_w.append(w[halt])
                out_t.append(best[halt])
                out_n.append(turn[halt])
                pos[halt] += self.length[best[halt]]
                turn[halt] += 1
                again = halt[pos[halt] < stop[halt]]
                node[again] = self.from_root[buf[pos[again]]]
                at[again] = pos[again] + 1
                best[again] = self.token_at[node[again]]
                keep = pos < stop
                w, pos, stop, node, at, best, turn = (x[keep] for x in (w, pos, stop, node, at, best, turn))
        if not out_w:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        w, t, n = map(np.concatenate, (out_w, out_t, out_n))
        order = np.lexsort((n, w))
        return w[order], t[order]

    def exact(self, word: bytes) -> list[int]:
        """Merges by rank, leftmost first, with a heap: linear but for a logarithm."""
        ids = [self.of_byte[b] for b in word]
        after = [*range(1, len(ids)), -1]
        before = [-1, *range(len(ids) - 1)]
        heap = [(m[0], i, ids[i], ids[i + 1]) for i in range(len(ids) - 1) if (m := self.merge.get((ids[i], ids[i + 1])))]
        heapq.heapify(heap)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = after[i] if ids[i] == a else -1
            if j < 0 or ids[j] != b:
                continue
            ids[i], ids[j] = self.merge[a, b][1], -1
            after[i] = k = after[j]
            if k >= 0:
                before[k] = i
                if m := self.merge.get((ids[i], ids[k])):
                    heapq.heappush(heap, (m[0], i, ids[i], ids[k]))
            if (p := before[i]) >= 0 and (m := self.merge.get((ids[p], ids[i]))):
                heapq.heappush(heap, (m[0], p, ids[p], ids[i]))
        return [x for x in ids if x >= 0]

    def exact_many(self, words: list[bytes]) -> list[list[int]]:
        """The same for many short words at once: a row each, one merge a row and turn."""
        n, width = len(words), max(map(len, words))
        lens = np.array([len(w) for w in words])
        inside = np.arange(width) < lens[:, None]
        ids = np.full((n, width), -1, np.int64)
        ids[inside] = np.array(self.of_byte, np.int64)[np.frombuffer(b"".join(words), np.uint8)]
        ranks = np.full((n, width), NEVER)
        pair = inside[:, 1:]
        ranks[:, :-1][pair] = self.rank_of(ids[:, :-1][pair], ids[:, 1:][pair])
        out: list = [None] * n
        rows, columns = np.arange(n), np.arange(width)
        while len(rows):
            j = ranks.argmin(1)
            least = ranks[np.arange(len(rows)), j]
            if (over := least == NEVER).any():
                for i, x, k in zip(rows[over].tolist(), ids[over].tolist(), lens[over].tolist(), strict=True):
                    out[i] = x[:k]
                rows, ids, ranks, lens, j, least = (x[~over] for x in (rows, ids, ranks, lens, j, least))
                if not len(rows):
                    break
            each = np.arange(len(rows))
            ids[each, j] = self.merged[least]
            source = np.minimum(columns + (columns > j[:, None]), width - 1)
            ids, ranks = np.take_along_axis(ids, source, 1), np.take_along_axis(ranks, source, 1)
            lens = lens - 1
            ranks[each, lens - 1] = NEVER
            for at in (j - 1, j):
                near = np.flatnonzero((at >= 0) & (at < lens - 1))
                ranks[near, at[near]] = self.rank_of(ids[near, at[near]], ids[near, at[near] + 1])
        return out

    def words(self, words: list[bytes]) -> tuple[list[list[int]], int]:
        """Tokens of each word, and how many words had to be merged exactly."""
        out: list = [None] * len(words)
        short = [i for i, x in enumerate(words) if 0 < len(x) <= LONG]
        failed = [i for i, x in enumerate(words) if len(x) > LONG]
        if short:
            lens = np.array([len(words[i]) for i in short])
            buf = np.frombuffer(b"".join(words[i] for i in short), np.uint8).astype(np.int64)
            end = np.cumsum(lens)
            w, t = self.propose(buf, end - lens, end)
            near = np.flatnonzero(w[1:] == w[:-1])
            bad = near[~self.compatible(t[near], t[near + 1])]
            wrong = np.zeros(len(short), bool)
            wrong[w[bad]] = True
            tokens, cuts = t.tolist(), np.searchsorted(w, np.arange(len(short) + 1)).tolist()
            for k, i in enumerate(short):
                out[i] = tokens[cuts[k] : cuts[k + 1]]
            failed += [short[k] for k in np.flatnonzero(wrong)]
        for low, high in ((0, 8), (8, 16), (16, 32)):
            some = [i for i in failed if low < len(words[i]) <= high]
            if some:
                for i, x in zip(some, self.exact_many([words[i] for i in some]), strict=True):
                    out[i] = x
        for i in failed:
            if len(words[i]) > 32:
                out[i] = self.exact(words[i])
        return [x or [] for x in out], len(failed)

    def pieces(self, text: str) -> list[str]:
        if self.specials is None or not self.specials.search(text):
            return self.split.findall(text)
        out = []
        for part in self.specials.split(text):
            out += [part] if part in self.special else self.split.findall(part)
        return out

    def learn(self, lists: list[list[str]]) -> None:
        """Encodes what isn't known of these words."""
        if len(self.known) > REMEMBERED:
            self.known.clear()
        new = list({w for x in lists for w in x}.difference(self.known))
        for s in [w for w in new if w in self.special]:
            self.known[s] = str(self.special[s]), s.encode(), 1
        new = [w for w in new if w not in self.special]
        ids, _ = self.words([w.encode() for w in new])
        raw = self.raw
        for w, x in zip(new, ids, strict=True):
            self.known[w] = ",".join(map(str, x)), b"".join([raw[i] for i in x]), len(x)

    def encode(self, text: str) -> list[int]:
        words = self.pieces(text)
        self.learn([words])
        return [int(i) for w in words for i in self.known[w][0].split(",")]

    def decode(self, ids: list[int]) -> str:
        return b"".join([self.raw[i] for i in ids]).decode("utf-8", "replace")


@functools.lru_cache(2)
def codec(path: str) -> Codec:
    return Codec(path)


def encode_documents(docs: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """Encodes and decodes whole texts; ids (if kept) as an array beside the digests."""
    C.ship(docs.sparkSession)
    source = dict(docs.dtypes)[id_col]
    schema = f"doc_id {source}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>, decoded string" * keep_ids

    def run(batches):
        c = codec(path)
        for batch in batches:
            for at, n in C.text_slices(batch.column(1)):
                part = batch.slice(at, n)
                texts = [x or "" for x in part.column(1).to_pylist()]
                lists = [c.pieces(x) for x in texts]
                c.learn(lists)
                known, rows = c.known, []
                for words in lists:
                    got = [known[w] for w in words]
                    ids = ",".join([g[0] for g in got])
                    decoded = b"".join([g[1] for g in got]).decode("utf-8", "replace")
                    rows.append((sum([g[2] for g in got]), hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(decoded.encode()).hexdigest(), *(([int(i) for i in ids.split(",") if i], decoded) if keep_ids else ())))
                cols = list(zip(*rows, strict=True))
                kinds = [pa.int64(), pa.string(), pa.string(), pa.list_(pa.int32()), pa.string()]
                names = ["n_tokens", "ids_sha256", "decoded_sha256", "ids", "decoded"]
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(x, k) for x, k in zip(cols, kinds, strict=False))], ["doc_id", *names[: len(cols)]])

    return docs.select(id_col, text_col).mapInArrow(run, schema)
