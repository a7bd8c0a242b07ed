"""Personal data: exact patterns, and a character BiLSTM with CRF transitions beside them.

The patterns find e-mail addresses, IPv4 addresses, card numbers and phone numbers; their
spans always stay. The model, trained here in numpy from generated labelled spans, reads
overlapping windows of WINDOW characters, STEP apart. Where windows overlap, their emission
scores are blended by how far a character lies from each window's edge, and each text has one
best path over all its characters, wherever windows were cut. What it finds in addition
(phones without a plus sign, cards with other separators, addresses with blanks) is added
unless it meets a base span.

The best path is exact but isn't searched where it is known. If every stretch through a
character loses more against "no span" in its emissions than the transitions can give back,
the path has no span there. Such characters cut a text into short regions, which are decoded
in step with each other. And as no span that counts is without a digit or an @, only windows
around these are read, as many as it takes until a stretch of characters that no best path
runs through lies on either side of each region with one: the spans are those that reading
every window gives (the tests hold one against the other).

Edge cases: null and empty texts have no spans; offsets are code points, ends exclusive;
very long texts go whole (some 10 bytes a character, whatever the emissions take); repeated
rows give repeated results; an empty table gives an empty table; other columns are ignored.
"""

from __future__ import annotations

import functools
import hashlib
import pickle
import random
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from thriftsort.llm import common as C

KINDS = ("email", "ip", "card", "phone")
WINDOW, STEP = 128, 64
EMBED, HIDDEN = 12, 20
STEPS, BATCH, RATE = 700, 64, 0.02
#: Characters of a line that the model is trained on.
LINE = 64
#: Log odds of the best path against no span that an added span needs.
SURE = 2.0
#: Characters around a mark that are read at least.
BUFFER = 24
#: Windows that the network reads at once, characters whose emissions exist at once.
ROWS, CHARS = 1024, 1 << 18
TAGS = 1 + 2 * len(KINDS)

# ---------------------------------------------------------------- patterns

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_MARK = re.compile(r"[0-9@]")
_MARKS = re.compile(r"[0-9@]+(?:.{1,40}?[0-9@]+)*", re.DOTALL)
Span = tuple[int, int, str]


def luhn(digits: str) -> bool:
    n = [int(d) for d in reversed(digits)]
    return (sum(n[::2]) + sum(sum(divmod(2 * d, 10)) for d in n[1::2])) % 10 == 0


def _digits(s: str) -> str:
    return "".join(c for c in s if c in "0123456789")


def base_spans(text: str) -> list[Span]:
    """(start, end, kind) of the exact patterns, by start, then in the order of KINDS."""
    out: list[Span] = []
    if not _MARK.search(text):
        return out
    last = 0
    at = text.find("@")
    while at >= 0:
        # The leftmost match before this @ begins with the run of characters that may stand there.
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            out.append((start, m.end(), "email"))
            last = m.end()
        at = text.find("@", at + 1)
    out += [(*m.span(), "ip") for m in _IP.finditer(text) if all(len(p.lstrip("0")) <= 3 and int(p[-4:]) <= 255 for p in m[0].split("."))]
    out += [(*m.span(), "card") for m in _CARD.finditer(text) if 12 <= len(d := _digits(m[0])) <= 19 and luhn(d)]
    out += [(*m.span(), "phone") for m in _PHONE.finditer(text) if 9 <= len(_digits(m[0])) <= 15]
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))


def joined(spans: list[Span]) -> str:
    return ",".join([f"{k}:{a}:{b}" for a, b, k in spans])


# ---------------------------------------------------------------- symbols

_SYMBOLS = "abcdefghijklmnopqrstuvwxyz0@.+-_()%/:, \n"
_OTHER_LETTER, _OTHER = len(_SYMBOLS), len(_SYMBOLS) + 1
_PAD = len(_SYMBOLS) + 2


@functools.lru_cache(1)
def _symbol_table() -> np.ndarray:
    t = np.full(0x110000, _OTHER, np.int8)
    for c in range(0x3000):
        s = chr(c).lower()
        s = "0" if s in "0123456789" else s
        t[c] = _SYMBOLS.index(s) if len(s) == 1 and s in _SYMBOLS else _OTHER_LETTER if s.isalpha() else _OTHER
    t[0x3000:0x110000] = _OTHER_LETTER
    return t


def symbols(text: str) -> np.ndarray:
    return _symbol_table()[np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)]


# ---------------------------------------------------------------- the model


class Tagger:
    """BiLSTM emissions and CRF transitions; parameters in one dictionary."""

    def __init__(self, seed: int = 7):
        rng = np.random.default_rng(seed)
        r = lambda *s: (rng.standard_normal(s) / np.sqrt(s[0])).astype(np.float32)
        self.p = {"E": r(_PAD + 1, EMBED) * 3, "O": r(2 * HIDDEN, TAGS), "ob": np.zeros(TAGS, np.float32), "A": np.zeros((TAGS, TAGS), np.float32), "S": np.zeros(TAGS, np.float32)}
        for d in "fb":
            self.p |= {d + "x": r(EMBED, 4 * HIDDEN), d + "h": r(HIDDEN, 4 * HIDDEN), d + "b": np.repeat(np.array([0, 1, 0, 0], np.float32), HIDDEN)}

    def _lstm(self, x: np.ndarray, d: str, keep: list | None = None) -> np.ndarray:
        """x: [time, rows, EMBED]. The gates are input, forget, output, candidate."""
        n, rows, _ = x.shape
        h, c = np.zeros((rows, HIDDEN), np.float32), np.zeros((rows, HIDDEN), np.float32)
        out = np.empty((n, rows, HIDDEN), np.float32)
        z_all = x @ self.p[d + "x"] + self.p[d + "b"]
        for t in range(n):
            z = z_all[t] + h @ self.p[d + "h"]
            gates = 1 / (1 + np.exp(-z[:, : 3 * HIDDEN]))
            g = np.tanh(z[:, 3 * HIDDEN :])
            before, h_before = c, h
            c = gates[:, HIDDEN : 2 * HIDDEN] * before + gates[:, :HIDDEN] * g
            tc = np.tanh(c)
            h = gates[:, 2 * HIDDEN :] * tc
            out[t] = h
            if keep is not None:
                keep.append((gates, g, before, h_before, tc))
        return out

    def emissions(self, s: np.ndarray) -> np.ndarray:
        """[rows, time] symbols to [rows, time, TAGS] scores."""
        x = self.p["E"][s.T]
        h = np.concatenate([self._lstm(x, "f"), self._lstm(x[::-1], "b")[::-1]], 2)
        return (h @ self.p["O"] + self.p["ob"]).transpose(1, 0, 2)

    def gradient(self, s: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean negative log-likelihood of tags y and its gradient."""
        p, (rows, n) = self.p, s.shape
        x = p["E"][s.T]
        kept = {"f": [], "b": []}
        hs = {"f": self._lstm(x, "f", kept["f"]), "b": self._lstm(x[::-1], "b", kept["b"])}
        h = np.concatenate([hs["f"], hs["b"][::-1]], 2)
        e = h @ p["O"] + p["ob"]
        # Forward and backward sums of the CRF.
        a, b = np.empty_like(e), np.zeros_like(e)
        a[0] = e[0] + p["S"]
        for t in range(1, n):
            m = a[t - 1].max(1, keepdims=True)
            a[t] = e[t] + m + np.log(np.exp(a[t - 1] - m) @ np.exp(p["A"]) + 1e-30)
        for t in range(n - 2, -1, -1):
            v = e[t + 1] + b[t + 1]
            m = v.max(1, keepdims=True)
            b[t] = m + np.log(np.exp(v - m) @ np.exp(p["A"]).T + 1e-30)
        m = a[-1].max(1, keepdims=True)
        z = m + np.log(np.exp(a[-1] - m).sum(1, keepdims=True))
        yt = y.T
        gold = e[np.arange(n)[:, None], np.arange(rows), yt].sum(0) + p["A"][yt[:-1], yt[1:]].sum(0) + p["S"][yt[0]]
        de = np.exp(a + b - z)
        g = {k: np.zeros_like(v) for k, v in p.items()}
        g["S"] = de[0].sum(0) - np.bincount(yt[0], minlength=TAGS)
        for t in range(1, n):
            left, right = a[t - 1] - z, e[t] + b[t]
            m = right.max(1, keepdims=True)
            g["A"] += np.exp(p["A"]) * (np.exp(left + m).T @ np.exp(right - m))
        np.subtract.at(g["A"], (yt[:-1].ravel(), yt[1:].ravel()), 1)
        de[np.arange(n)[:, None], np.arange(rows), yt] -= 1
        g["O"], g["ob"] = np.einsum("trh,trk->hk", h, de), de.sum((0, 1))
        dh = de @ p["O"].T
        dx = np.zeros_like(x)
        for d, dd, xs in (("f", dh[:, :, :HIDDEN], x), ("b", dh[::-1, :, HIDDEN:], x[::-1])):
            up, cell = np.zeros((rows, HIDDEN), np.float32), np.zeros((rows, HIDDEN), np.float32)
            dzs = np.empty((n, rows, 4 * HIDDEN), np.float32)
            for t in range(n - 1, -1, -1):
                gates, cand, before, h_before, tc = kept[d][t]
                up = up + dd[t]
                i, f, o = gates[:, :HIDDEN], gates[:, HIDDEN : 2 * HIDDEN], gates[:, 2 * HIDDEN :]
                cell = cell + up * o * (1 - tc * tc)
                dz = np.concatenate([cell * cand, cell * before, up * tc], 1) * gates * (1 - gates)
                dzs[t] = np.concatenate([dz, cell * i * (1 - cand * cand)], 1)
                g[d + "h"] += h_before.T @ dzs[t]
                cell, up = cell * f, dzs[t] @ p[d + "h"].T
            g[d + "x"], g[d + "b"] = np.einsum("tre,trk->ek", xs, dzs), dzs.sum((0, 1))
            back = dzs @ p[d + "x"].T
            dx += back if d == "f" else back[::-1]
        np.add.at(g["E"], s.T, dx)
        return float((z[:, 0] - gold).mean()), {k: v / rows for k, v in g.items()}

    def read(self, s: np.ndarray) -> np.ndarray:
        """emissions(), faster: inputs by table, one tanh for all gates, no new arrays in the loop."""
        rows, n = s.shape
        half = np.repeat(np.array([0.5, 0.5, 0.5, 1], np.float32), HIDDEN)
        h_all = np.empty((n, rows, 2 * HIDDEN), np.float32)
        z, tmp, tc = (np.empty((rows, k * HIDDEN), np.float32) for k in (4, 4, 1))
        a, b, d3 = HIDDEN, 2 * HIDDEN, 3 * HIDDEN
        for d, order, at in (("f", range(n), slice(0, a)), ("b", range(n - 1, -1, -1), slice(a, b))):
            table = (self.p["E"] @ self.p[d + "x"] + self.p[d + "b"]) * half
            w = self.p[d + "h"] * half
            h, c = np.zeros((rows, HIDDEN), np.float32), np.zeros((rows, HIDDEN), np.float32)
            for t in order:
                np.take(table, s[:, t], 0, out=z)
                np.matmul(h, w, out=tmp)
                z += tmp
                np.tanh(z, out=z)
                g = z[:, :d3]
                g *= 0.5
                g += 0.5
                c *= z[:, a:b]
                np.multiply(z[:, :a], z[:, d3:], out=tc)
                c += tc
                np.tanh(c, out=tc)
                np.multiply(tc, z[:, b:d3], out=h)
                h_all[t, :, at] = h
        return (h_all @ self.p["O"] + self.p["ob"]).transpose(1, 0, 2)

    def blended(self, s: np.ndarray, first: int, last: int, n: int) -> np.ndarray:
        """Emissions of characters first * STEP to (last + 1) * STEP of a text of n, from all windows over them.

        s: the text's symbols, padded to whole windows; window w starts at w * STEP.
        """
        n_windows = _windows(n)
        lo, hi = max(0, first - WINDOW // STEP + 1), min(last, n_windows - 1)
        wins = np.lib.stride_tricks.sliding_window_view(s, WINDOW)[lo * STEP : hi * STEP + 1 : STEP]
        near = np.minimum(np.arange(WINDOW) + 1, WINDOW - np.arange(WINDOW)).astype(np.float32)[:, None]
        score, weight = np.zeros(((hi - lo) * STEP + WINDOW, TAGS), np.float32), np.zeros(((hi - lo) * STEP + WINDOW, 1), np.float32)
        for at in range(0, len(wins), ROWS):
            for k, e in enumerate(self.read(wins[at : at + ROWS]), at):
                score[k * STEP : k * STEP + WINDOW] += e * near
                weight[k * STEP : k * STEP + WINDOW] += near
        score /= weight
        return score[(first - lo) * STEP : min((last + 1) * STEP, n) - lo * STEP]

    def bounds(self) -> tuple[float, float]:
        """(c, k): no best path has a stretch of tags whose margins add up to more than k over c each.

        The margin of a character is the emission of "no span" less the best other one. Inside a
        stretch a transition gains at most c over staying outside, to enter and to leave it at most c + k.
        """
        a = self.p["A"] - self.p["A"][0, 0]
        c = float(a[1:, 1:].max())
        enter = max(float(a[0, 1:].max()), float((self.p["S"][1:] - self.p["S"][0]).max()))
        return c, enter + max(float(a[1:, 0].max()), 0.0) - c

    def regions(self, margin: np.ndarray) -> np.ndarray:
        """[begin, end) of the stretches of a text where its best path may have a span."""
        c, k = self.bounds()
        least = np.empty(len(margin), np.float32)
        # The least sum of a stretch that ends at a character, then of one that holds it.
        carry = 0.0
        for at in range(0, len(margin), CHARS):
            total = np.cumsum(margin[at : at + CHARS].astype(float) - c)
            before = np.maximum.accumulate(np.append(max(0.0, -carry), total[:-1]))
            least[at : at + CHARS] = ends = total - before
            carry = min(0.0, float(ends[-1]))
        carry = 0.0
        for at in range((len(margin) - 1) // CHARS * CHARS, -1, -CHARS):
            total = np.cumsum(margin[at : at + CHARS][::-1].astype(float) - c)
            before = np.maximum.accumulate(np.append(max(0.0, -carry), total[:-1]))
            starts = total - before
            least[at : at + CHARS] += (starts - np.diff(np.append(0, total)))[::-1]
            carry = min(0.0, float(starts[-1]))
        # A little more than the bound, for rounding.
        edges = np.flatnonzero(np.diff(np.concatenate([[False], least <= k + 1e-3, [False]])))
        return edges.reshape(-1, 2)

    def viterbi(self, e: np.ndarray) -> np.ndarray:
        """The best tags of one run [time, TAGS] that starts a text."""
        return self.paths([e], np.array([True]), np.array([True]))[0]

    def paths(self, runs: list[np.ndarray], starts: np.ndarray, ends: np.ndarray) -> list[np.ndarray]:
        """The best tags of runs, decoded in step; before one that starts no text, and after one that ends none, there is no span."""
        by = np.argsort([-len(e) for e in runs], kind="stable")
        a = self.p["A"]
        lens = np.array([len(runs[i]) for i in by])
        first = np.stack([runs[i][0] for i in by])
        best = first + np.where(starts[by][:, None], self.p["S"], a[0])
        back, last = [], np.empty(len(by), np.int64)
        leave = np.where(ends[by][:, None], np.float32(0), a[:, 0])
        live = len(by)
        for t in range(1, int(lens[0]) + 1):
            done = int(np.searchsorted(-lens, -t, "left"))
            last[done:live] = (best[done:live] + leave[done:live]).argmax(1)
            live = done
            if not live:
                break
            v = best[:live, :, None] + a
            back.append(v.argmax(1).astype(np.int8))
            best = v.max(1) + np.stack([runs[i][t] for i in by[:live]])
        out: list = [None] * len(runs)
        tags = [np.empty(n, np.int64) for n in lens]
        now = last.copy()
        for t in range(int(lens[0]) - 1, -1, -1):
            n = int(np.searchsorted(-lens, -t, "left"))
            for r in range(n):
                tags[r][t] = now[r]
            if t:
                now[: len(back[t - 1])] = back[t - 1][np.arange(len(back[t - 1])), now[: len(back[t - 1])]]
        for r, i in enumerate(by.tolist()):
            out[i] = tags[r]
        return out

    def runs(self, texts: list[str]) -> list[list[Span]]:
        """Spans that the model reads in each text: those that reading all windows would give.

        No plausible span is without a digit or an @, so areas around these are read first; an area
        grows until what lies between its edge and a region with a mark keeps any path apart.
        """
        found: list[set[Span]] = [set() for _ in texts]
        padded: dict[int, np.ndarray] = {}
        todo = []
        for k, text in enumerate(texts):
            last, own = _windows(len(text)) - 1, []
            for m in _MARKS.finditer(text):
                w0, w1 = max(0, (m.start() - BUFFER - WINDOW) // STEP + 1), min(last, (m.end() + BUFFER) // STEP)
                if own and w0 <= own[-1][1] + 1:
                    own[-1][1] = max(w1, own[-1][1])
                else:
                    own.append([w0, w1])
            todo += [(k, *w) for w in own]
            if own:
                padded[k] = _padded(text)
        c, _ = self.bounds()
        apart = self.barrier()
        while todo:
            again, wait, where = [], [], []
            for area, margin, e in self._areas(todo, texts, padded):
                k, w0, w1 = area
                text, s = texts[k], padded[k]
                last = _windows(len(text)) - 1
                lo = (w0 - 1) * STEP + WINDOW if w0 else 0
                marked = [(a, b) for a, b in self.regions(margin).tolist() if _MARK.search(text, lo + a, lo + b)]
                if not marked:
                    continue
                left = w0 and _most(margin[: marked[0][0]] - c) <= apart
                right = w1 < last and _most(margin[marked[-1][1] :] - c) <= apart
                if left or right:
                    again.append((k, max(0, w0 - 2) if left else w0, min(last, w1 + 2) if right else w1))
                    continue
                for a, b in marked:
                    if e is None:
                        one = (lo + a) // STEP
                        part = self.blended(s, one, (lo + b - 1) // STEP, len(text))[lo + a - one * STEP : lo + b - one * STEP]
                    else:
                        part = e[a:b]
                    wait.append(part)
                    where.append((k, lo + a))
                if sum(map(len, wait)) > CHARS:
                    self._settle(wait, where, texts, found)
                    wait, where = [], []
            self._settle(wait, where, texts, found)
            todo = again
        return [sorted(x) for x in found]

    def _settle(self, wait: list[np.ndarray], where: list[tuple[int, int]], texts: list[str], found: list[set[Span]]) -> None:
        if not wait:
            return
        starts = np.array([lo == 0 for _, lo in where])
        ends = np.array([lo + len(e) == len(texts[k]) for (k, lo), e in zip(where, wait, strict=True)])
        for (k, lo), e, tags in zip(where, wait, self.paths(wait, starts, ends), strict=True):
            found[k].update(self.spans(texts[k], lo, e, tags))

    def barrier(self) -> float:
        """No best path runs without a break through characters whose margins add up to more than this over c each.

        "No span" in their place costs two transitions out of and into tags at worst.
        """
        a = self.p["A"] - self.p["A"][0, 0]
        c = float(a[1:, 1:].max())
        enter = max(float(a[0, 1:].max()), float((self.p["S"][1:] - self.p["S"][0]).max()))
        return max(c, enter) + max(c, float(a[1:, 0].max())) - c - min(0.0, float(a[1:, 0].min())) - min(0.0, float(a[0, 1:].min()))

    def _areas(self, todo: list[tuple[int, int, int]], texts: list[str], padded: dict[int, np.ndarray]):
        """(area, margins, emissions) of the characters that only windows of an area cover; emissions of a long one are left out."""
        near = np.minimum(np.arange(WINDOW) + 1, WINDOW - np.arange(WINDOW)).astype(np.float32)[:, None]
        part = WINDOW // STEP

        def span(k: int, w0: int, w1: int) -> tuple[int, int]:
            n = len(texts[k])
            return (w0 - 1) * STEP + WINDOW if w0 else 0, n if w1 == _windows(n) - 1 else (w1 + 1) * STEP

        def read(group: list) -> list:
            wins = np.concatenate([np.lib.stride_tricks.sliding_window_view(padded[k], WINDOW)[w0 * STEP : w1 * STEP + 1 : STEP] for k, w0, w1 in group])
            e = np.concatenate([self.read(wins[at : at + ROWS]) for at in range(0, len(wins), ROWS)]) * near
            done, at = [], 0
            for area in group:
                k, w0, w1 = area
                m = w1 - w0 + 1
                score, weight = np.zeros((m - 1 + part, STEP, TAGS), np.float32), np.zeros((m - 1 + part, STEP, 1), np.float32)
                own = e[at : at + m].reshape(m, part, STEP, TAGS)
                for j in range(part):
                    score[j : j + m] += own[:, j]
                    weight[j : j + m] += near[j * STEP : (j + 1) * STEP]
                lo, hi = span(*area)
                score = (score / weight).reshape(-1, TAGS)[lo - w0 * STEP : hi - w0 * STEP]
                done.append((area, score[:, 0] - score[:, 1:].max(1), score))
                at += m
            return done

        group, size = [], 0
        for area in todo:
            k, w0, w1 = area
            lo, hi = span(*area)
            if hi - lo > CHARS:
                margin = np.empty(hi - lo, np.float32)
                for a in range(lo, hi, CHARS):
                    b = min(a + CHARS, hi)
                    e = self.blended(padded[k], a // STEP, (b - 1) // STEP, len(texts[k]))[a - a // STEP * STEP :][: b - a]
                    margin[a - lo : b - lo] = e[:, 0] - e[:, 1:].max(1)
                yield area, margin, None
                continue
            if size and size + w1 - w0 + 1 > ROWS:
                yield from read(group)
                group, size = [], 0
            group.append(area)
            size += w1 - w0 + 1
        if group:
            yield from read(group)

    def spans(self, text: str, lo: int, e: np.ndarray, tags: np.ndarray) -> list[Span]:
        """The spans of tagged characters from lo on that are whole, sure and plausible."""
        out, at, p = [], 0, self.p["A"] - self.p["A"][0, 0]
        while at < len(tags):
            if not tags[at]:
                at += 1
                continue
            k = (tags[at] + 1) // 2
            end = at + 1
            while end < len(tags) and tags[end] == 2 * k:
                end += 1
            own = tags[at:end]
            odds = (e[np.arange(at, end), own] - e[at:end, 0]).sum() + p[0, own[0]] + p[own[:-1], own[1:]].sum() + p[own[-1], 0]
            a, b = lo + at, lo + end
            while b > a and text[b - 1] in " \n.,;:(":
                b -= 1
            while b > a and text[a] in " \n.,;:)":
                a += 1
            whole = not (text[a - 1 : a].isalnum() or text[b : b + 1].isalnum() or re.match("[.-][0-9]", text[b : b + 2]))
            if whole and b - a >= 6 and odds >= SURE and _plausible(text[a:b], KINDS[k - 1]):
                out.append((a, b, KINDS[k - 1]))
            at = end
        return out


def _most(gain: np.ndarray) -> float:
    """The largest sum of a stretch."""
    if not len(gain):
        return 0.0
    total = np.cumsum(gain, dtype=float)
    return float((total - np.minimum.accumulate(np.append(0.0, total[:-1]))).max())


def _windows(n: int) -> int:
    """How many windows cover n characters."""
    return max(0, -(-(n - WINDOW) // STEP)) + 1


def _padded(text: str) -> np.ndarray:
    s = np.full((_windows(len(text)) - 1) * STEP + WINDOW, _PAD, np.int8)
    s[: len(text)] = symbols(text)
    return s


def _plausible(s: str, kind: str) -> bool:
    """What any span of this kind has: an @, four parts up to 255, a check digit, a number of digits."""
    if kind == "email":
        return "@" in s
    if kind == "ip":
        parts = re.findall("[0-9]+", s)
        return len(parts) == 4 and all(len(x) <= 3 and int(x) <= 255 for x in parts)
    d = _digits(s)
    return 12 <= len(d) <= 19 and luhn(d) if kind == "card" else 7 <= len(d) <= 15


# ---------------------------------------------------------------- labelled spans


def _labelled(rng: random.Random) -> tuple[str, list[Span]]:
    """A random line with labelled spans of many shapes, and numbers that are none."""
    num = lambda n: f"{rng.randrange(10**n):0{n}d}"
    word = lambda: "".join(rng.choices("eeettaaoinshrdluéüñcmwfgypbvk", k=rng.randrange(1, 9)))
    name_ = lambda: "".join(rng.choices("eeettaaoinshrdlucmwfgypbvk", k=rng.randrange(1, 9)))
    pick = lambda *x: x[rng.randrange(len(x))]

    def span(kind: str) -> str:
        if kind == "email":
            name = name_() + pick("", ".", "_", "-", "+") + pick(name_(), num(2))
            host = name_() + pick("", num(1)) + "." + pick("", name_() + ".") + pick("com", "org", "net", "de", "fr", "es")
            return pick(f"{name}@{host}", f"{name}@{host}", f"{name} @ {host}", f"{name}[@]{host}")
        if kind == "ip":
            q = [str(rng.randrange(256)) for _ in range(4)]
            return pick(".".join(q), ".".join(q), " . ".join(q), "-".join(q))
        if kind == "card":
            d = pick("4", "5", "3") + num(14)
            d += next(c for c in "0123456789" if luhn(d + c))
            sep = pick("", "", " ", "-", ".", "/")
            return sep.join([d[i : i + 4] for i in range(0, 16, 4)])
        if rng.random() < 0.4:
            a, b, c = num(3), num(3), num(4)
            return pick(f"+1 ({a}) {b}-{c}", f"+{num(2)} {a} {b}{c}", f"({a}) {b}-{c}", f"{a}-{b}-{c}", f"{a}.{b}.{c}", f"00{num(2)} {num(2)} {b}{c}")
        # An area, then groups with one separator.
        sep = pick(" ", " ", "-", ".", "/")
        area = pick("0" + num(rng.randrange(1, 5)), "0" + num(rng.randrange(1, 5)), "00" + num(2) + sep + num(rng.randrange(1, 4)), num(3))
        if rng.random() < 0.2:
            return sep.join([pick("0" + num(1), "00" + num(2), num(2)), *[num(2) for _ in range(rng.randrange(3, 5))]])
        rest = [num(rng.randrange(2, 5)) for _ in range(2)] + [num(2)] * rng.randrange(0, 2) if rng.random() < 0.7 else [num(rng.randrange(5, 8))]
        return pick(area, area, f"({area})") + sep + sep.join(rest)

    def other() -> str:
        year = f"{pick(17, 18, 19, 20)}{num(2)}"
        return pick(num(4), num(2), year, f"{num(1)}.{num(2)}", f"{num(2)}:{num(2)}", f"{year}-{num(2)}-{num(2)}", f"{num(2)}/{num(2)}/{year}", f"{num(2)}.{num(2)}.{year}", f"v{num(1)}.{num(1)}.{num(1)}", f"{num(3)}%", f"@{word()}", f"#{num(5)}", f"{year}-{year}", f"{num(1)},{num(3)},{num(3)}", f"{num(3)}.{num(3)}", f"{num(2)} {word()} {num(2)}", f"{pick('$', '€')}{num(3)}.{num(2)}", f"{num(1)}, {num(2)}, {num(2)} {word()} {num(1)}", f"{word()}{num(3)}", f"{num(6)}", f"{num(2)}:{num(2)}:{num(2)}", f"{num(2)}-{num(2)}", f"{num(3)} {num(3)}")

    text, spans = "", []
    while len(text) < LINE:
        dice = rng.random()
        if dice < 0.2:
            kind = pick(*KINDS, "phone")
            s = span(kind)
            spans.append((len(text), len(text) + len(s), kind))
            text += s
        elif dice < 0.32:
            text += other()
        else:
            text += " ".join([pick(word(), word(), word().capitalize()) for _ in range(rng.randrange(1, 5))])
        text += pick(" ", " ", " ", ", ", ". ", ".\n", "\n", ": ")
    return text, spans


def examples(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """n lines of symbols and tags, cut anywhere; every fourth one ends a text."""
    rng = random.Random(seed)
    s, y = np.full((n, LINE), _PAD, np.int8), np.zeros((n, LINE), np.int64)
    for i in range(n):
        text, spans = "", []
        while len(text) < 2 * LINE:
            t, some = _labelled(rng)
            spans += [(a + len(text), b + len(text), k) for a, b, k in some]
            text += t
        tags = np.zeros(len(text), np.int64)
        for a, b, k in spans:
            tags[a:b] = 2 * KINDS.index(k) + 2
            tags[a] -= 1
        size = rng.randrange(8, LINE) if i % 4 == 0 else LINE
        at = len(text) - size if i % 4 == 0 else rng.randrange(0, len(text) - LINE + 1)
        s[i, :size], y[i, :size] = symbols(text[at : at + size]), tags[at : at + size]
    return s, y


@functools.lru_cache(2)
def trained(steps: int = STEPS, seed: int = 7) -> Tagger:
    """Adam on the generated spans; always the same for the same arguments."""
    model = Tagger(seed)
    s, y = examples(min(steps, 200) * BATCH, seed)
    m, v = ({k: np.zeros_like(x) for k, x in model.p.items()} for _ in range(2))
    for t in range(steps):
        at = t * BATCH % len(s)
        _, g = model.gradient(s[at : at + BATCH], y[at : at + BATCH])
        rate = RATE * min(1.0, 2 * (1 - t / steps))
        for k, x in g.items():
            m[k] = 0.9 * m[k] + 0.1 * x
            v[k] = 0.99 * v[k] + 0.01 * x * x
            model.p[k] -= (rate * m[k] / (1 - 0.9 ** (t + 1)) / (np.sqrt(v[k] / (1 - 0.99 ** (t + 1))) + 1e-6)).astype(np.float32)
    return model


def trained_on(spark) -> Tagger:
    """trained(), by a task of the cluster, once for each application."""
    app = spark.sparkContext.applicationId
    if app not in _trained:

        def train(batches):
            for _ in batches:
                yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(trained().p)], pa.binary())], ["p"])

        model = Tagger()
        model.p = pickle.loads(spark.range(1).mapInArrow(train, "p binary").head().p)
        _trained[app] = model
    return _trained[app]


_trained: dict[str, Tagger] = {}

# ---------------------------------------------------------------- the operator


def all_spans(texts: list[str], model: Tagger) -> list[tuple[list[Span], list[Span]]]:
    """(base, all) spans of each text."""
    out = []
    for text, more in zip(texts, model.runs(texts), strict=True):
        base = base_spans(text)
        added: list[Span] = []
        for a, b, k in more:
            if not any(a < y and x < b for x, y, _ in base):
                added.append((a, b, k))
        out.append((base, sorted(base + added, key=lambda s: (s[0], KINDS.index(s[2]), s[1]))))
    return out


def redact(text: str, spans: list[Span]) -> str:
    """Puts the kind in place of each span; overlapping spans become one."""
    parts, last = [], 0
    for a, b, k in spans:
        if a >= last:
            parts += [text[last:a], f"[{k.upper()}]"]
        last = max(last, b)
    return "".join(parts) + text[last:]


def find(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_text: bool = False, keep: list[str] | None = None) -> DataFrame:
    """doc_id, counts of the base spans by kind, base_sha256, spans, n_added, found (the
    spans as structs); redacted (the text without them) and other columns if asked for."""
    spark = docs.sparkSession
    C.ship(spark)
    keep = keep or []
    sent = spark.sparkContext.broadcast(trained_on(spark))
    rows = docs.select(docs[text_col].alias("__text"), docs[id_col].alias("doc_id"), *keep)
    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in rows.drop("__text").schema]
    schema = ", ".join([*fields, *(f"n_{k} long" for k in KINDS), "base_sha256 string", "spans string", "n_added long", "found array<struct<kind:string,start:long,end:long>>"] + ["redacted string"] * keep_text)
    struct = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def run(batches):
        for batch in batches:
            C.release()
            for at, n in C.text_slices(batch.column(0), 1 << 20):
                part = batch.slice(at, n)
                texts = [t or "" for t in part.column(0).to_pylist()]
                got = all_spans(texts, sent.value)
                cols = [pa.array([sum(s[2] == k for s in base) for base, _ in got], pa.int64()) for k in KINDS]
                cols += [pa.array([hashlib.sha256(joined(base).encode()).hexdigest() for base, _ in got], pa.string()), pa.array([joined(s) for _, s in got], pa.string()), pa.array([len(s) - len(base) for base, s in got], pa.int64())]
                cols.append(pa.array([[{"kind": k, "start": a, "end": b} for a, b, k in s] for _, s in got], struct))
                names = [*(f"n_{k}" for k in KINDS), "base_sha256", "spans", "n_added", "found"]
                if keep_text:
                    # A null text stays null.
                    cols.append(pa.array([None if raw is None else redact(t, s) for raw, t, (_, s) in zip(part.column(0).to_pylist(), texts, got, strict=True)], pa.string()))
                    names.append("redacted")
                yield pa.RecordBatch.from_arrays([*part.columns[1:], *cols], [*part.schema.names[1:], *names])

    return rows.mapInArrow(run, schema)
