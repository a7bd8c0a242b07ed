"""The corpus operators against plain versions, the library, and edge cases."""

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from thriftsort.llm import bpe_codec, cap_filters, common, gif_frames, jaccard_join, langid, maxent_lm, packing, pii, queries, substring_dedup, url_trust

SF = "/root/testdata/sf0.001"
C_mix = common.mix
#: Names that operators use for columns of their own.
CLASH = ["score", "lang_pred", "held_out", "kept", "redacted", "spans", "found", "blob", "key", "set", "rep", "id", "root", "piece", "words", "round"]
ODD = [(1, None), (2, ""), (3, "   \n"), (4, "a b"), (4, "a b"), (5, "x" * 3000), (None, "no id here"), (6, " ".join(f"w{i % 97}" for i in range(3000)))]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, repeated rows, and clashing column names."""
    return spark.createDataFrame([(i, t, "en", "k", 1) for i, t in ODD], "doc_id long, text string, lang string, chunk string, n long")


@pytest.fixture(scope="module")
def docs(spark):
    return common.table(spark, SF, "documents")


def test_bpe_equals_the_library(spark, docs, odd):
    from tokenizers import Tokenizer

    path = queries.tokenizer_path("byte_bpe_50k.json")
    t = Tokenizer.from_file(path)
    for df in (docs, odd):
        texts = {(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()}
        want = sorted(hashlib.sha256(",".join(map(str, t.encode(x or "", add_special_tokens=False).ids)).encode()).hexdigest() + hashlib.sha256((x or "").encode()).hexdigest() for _, x in texts)
        assert want == sorted(r.ids_sha256 + r.decoded_sha256 for r in bpe_codec.encode_documents(df, path).distinct().collect())


def test_packing_ids_and_constraints(spark, docs, odd):
    from tokenizers import Tokenizer

    path = queries.tokenizer_path("word_bpe_49k.json")
    t = Tokenizer.from_file(path)
    parts = packing.pieces(docs.unionByName(odd.select("doc_id", "text"), allowMissingColumns=True), path)
    rows = packing.pack(parts).collect()
    for doc, text in [(r.doc_id, r.text) for r in docs.limit(20).collect()]:
        ids = np.array([*t.encode(text, add_special_tokens=False).ids, 1], "<u4")
        want = {(k, zlib.crc32(ids[k * 4096 : (k + 1) * 4096].tobytes())) for k in range(-(-len(ids) // 4096))}
        assert want <= {(r.piece, r.ids_crc32) for r in rows if r.doc_id == doc}
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for b in bins.values():
        at = 0
        for offset, length in sorted(b):
            assert offset == at
            at += length
        assert at <= 4096
    where, _ = packing.best_fit(np.array([5, 5, 5, 5]), (20, 2, 400), "norm", (1, 1, 1))
    assert len(set(where)) == 2


def test_gif_reads_back_and_follows_the_rules(spark, odd):
    rng = random.Random(3)
    for n in (64, 4096, 70000):
        data = bytes(rng.randrange(40) for _ in range(n // 64 * 64))
        assert b"".join(f.samples.tobytes() for f in gif_frames.decode(gif_frames.encode(data))) == data
    # Two frames of 2 x 1: the second is transparent at its first pixel and restores what was.
    head = b"GIF89a" + bytes([2, 0, 1, 0, 0x80, 0, 0]) + bytes([10, 10, 10, 200, 200, 200])
    frame = lambda flags, px: b"\x21\xf9\x04" + bytes([flags, 5, 0, 0, 0]) + b"\x2c" + bytes([0, 0, 0, 0, 2, 0, 1, 0, 0]) + b"\x02" + gif_frames._blocks(gif_frames.lzw_encode(bytes(px), 2))
    f = gif_frames.decode(head + frame(0, [1, 1]) + frame(0x0D, [0, 0]) + frame(0x01, [0, 0]) + b"\x3b")
    assert [x.canvas[0, :, 0].tolist() for x in f] == [[200, 200]] * 3 and f[1].disposal == 3 and f[1].delay_cs == 5
    got = {r.doc_id: r for r in gif_frames.media_columns(odd).collect()}
    assert got[1].payload_bytes == got[2].payload_bytes == 64 and got[1].feature == got[2].feature


def plain_dedup(rows, w):
    seen, out = set(), []
    for i, t in rows:
        words, gone = (t or "").split(), set()
        for a in range(len(words) - w + 1):
            k = tuple(words[a : a + w])
            if k in seen:
                gone |= set(range(a, a + w))
            seen.add(k)
        out.append((i, len(words), len(gone), hashlib.sha256(" ".join(x for j, x in enumerate(words) if j not in gone).encode()).hexdigest()))
    return out


def test_substrings_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(common, "CHUNK_BYTES", 3000)
    rng = random.Random(4)
    shared = " ".join(f"s{k}" for k in range(60))
    rows = [(i, " ".join(str(rng.randrange(30)) for _ in range(rng.randrange(60))) + (" " + shared if i % 7 == 0 else "") + (" lo lo" * 30 if i % 11 == 0 else "")) for i in range(120)]
    df = spark.createDataFrame([*rows, (900, None), (901, "")], "doc_id long, text string")
    got = sorted(tuple(r) for r in substring_dedup.dedup(df).collect())
    assert got == sorted(plain_dedup([*rows, (900, None), (901, "")], 20))


def test_jaccard_equals_brute_force(spark, monkeypatch):
    monkeypatch.setattr(common, "CHUNK_BYTES", 4000)
    monkeypatch.setattr(jaccard_join, "GROUP", 4)
    rng = random.Random(5)
    base = [[f"w{rng.randrange(400)}" for _ in range(rng.choice([4, 40, 150]))] for _ in range(12)]
    rows = [(0, None), (1, "one two"), (2, "One  two"), (3, "")]
    for i in range(4, 140):
        words = list(rng.choice(base))
        for _ in range(rng.choice([0, 1, 1, 2, 4])):
            words[rng.randrange(len(words))] = f"x{rng.randrange(9)}"
        rows.append((i, " ".join(words)))
    sets = {}
    for i, t in rows:
        w = (t or "").lower().split()
        sets[i] = {tuple(w[k : k + 3]) for k in range(len(w) - 2)} if len(w) >= 3 else {tuple(w)} - {()}
    up = {i: i for i in sets}

    def root(i):
        while up[i] != i:
            i = up[i]
        return i

    for a in sets:
        for b in sets:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 90 * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                up[y] = x
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: (len(s), root(i)) for i, s in sets.items()}


def test_cap_filters_recall_and_edges(spark):
    rng = np.random.default_rng(6)
    centres = rng.standard_normal((40, 64))
    x = np.repeat(centres, 10, 0) + 0.15 * rng.standard_normal((400, 64)) * np.linalg.norm(centres, axis=1).mean() / 8
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(1000, None), (1001, [0.0] * 64), (1002, [None] + [1.0] * 63), (1003, [float("nan")] * 64), (1004, [float(v) for v in x[0]])]
    got = {r.vec_id: r for r in cap_filters.link(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = u @ u.T >= 0.95
    np.fill_diagonal(near, False)
    want = near.sum(1)
    want[near[0]] += 1
    want[0] += 1
    found = np.array([got[i].n_links for i in range(400)])
    assert found.sum() >= 0.99 * want.sum() and (found <= want).all()
    assert all(got[i].n_links == 0 and got[i].component_id == i and got[i].kept for i in range(1000, 1004)) and got[1004].component_id == got[0].component_id


def test_cap_decoding_equals_all_centres():
    """Branch and bound lists exactly the caps above the threshold, and the fewest best ones."""
    rng = np.random.default_rng(3)
    for dims, words in ((64, 6), (10, 9), (64, 13)):
        x = rng.standard_normal((60, dims))
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        left, right = cap_filters.halves(x, words)
        limit = cap_filters.threshold_for(dims, words)
        for row, got in enumerate(cap_filters.decode(x, words, limit)):
            every = (left[row][:, None] + right[row][None, :]).ravel()
            bound = min(limit, np.sort(every)[-cap_filters.FEWEST])
            assert set(np.flatnonzero(every >= bound + 1e-9)) <= set(got.tolist()) <= set(np.flatnonzero(every >= bound - 1e-9))


def test_pii_spans(spark, odd):
    text = "Mail a.b@mail.example.com or 10.0.0.1, card 4111 1111 1111 1111, +1 (555) 123-4567."
    assert [k for _, _, k in pii.base_spans(text)] == ["email", "ip", "card", "phone"]
    assert pii.base_spans("300.1.1.1 4111111111111112 +12") == []
    model = pii.trained()
    (_, spans), (_, none) = pii.all_spans(["Please call (415) 555-2671 at once, he said to them.", "In 2019 it was 35% of 12 sheep."], model)
    assert [k for _, _, k in spans] == ["phone"] and none == []
    assert pii.redact("call +1 555 123 4567 now", pii.base_spans("call +1 555 123 4567 now")) == "call [PHONE] now"
    assert pii.find(odd).count() == len(ODD)


def contract_spans(text):
    """The base spans by the contract's patterns alone."""
    out = [(*m.span(), "email") for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [(*m.span(), "ip") for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = [int(c) for c in m[0] if c.isdigit()][::-1]
        if 12 <= len(d) <= 19 and sum(x if i % 2 == 0 else 2 * x - 9 * (x > 4) for i, x in enumerate(d)) % 10 == 0:
            out.append((*m.span(), "card"))
    out += [(*m.span(), "phone") for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 9 <= sum(c.isdigit() for c in m[0]) <= 15]
    return sorted(out, key=lambda s: (s[0], pii.KINDS.index(s[2]), s[1]))


def test_pii_base_spans_on_all_documents(spark, docs, odd):
    """The whole query against the plain patterns: counts, digest, and that base spans stay."""
    rows = common.table(spark, "/root/testdata/sf0.01", "documents").select("doc_id", "text").unionByName(odd.select("doc_id", "text"))
    texts = rows.collect()
    got = sorted((r.doc_id or -1, r.n_email, r.n_ip, r.n_card, r.n_phone, r.base_sha256) for r in pii.find(rows).collect())
    want = []
    for r in texts:
        s = contract_spans(r.text or "")
        want.append((r.doc_id or -1, *(sum(k == x for _, _, x in s) for k in pii.KINDS), hashlib.sha256(",".join(f"{k}:{a}:{b}" for a, b, k in s).encode()).hexdigest()))
    assert got == sorted(want) and sum(sum(w[1:5]) for w in want) > 50
    rng = random.Random(2)
    for _ in range(3000):
        t = "".join(rng.choices("0123456789.. --+()@@ab%_", k=rng.randrange(40)))
        assert pii.base_spans(t) == contract_spans(t), t


def plain_viterbi(model, e):
    best, back = e[0] + model.p["S"], []
    for t in range(1, len(e)):
        v = best[:, None] + model.p["A"]
        back.append(v.argmax(0))
        best = v.max(0) + e[t]
    out = [int(best.argmax())]
    for b in back[::-1]:
        out.append(int(b[out[-1]]))
    return np.array(out[::-1])


def test_pii_reads_whole_texts_with_one_path(monkeypatch):
    """Spans equal those of one Viterbi pass over all blended windows of the whole text, also far from digits and in long areas."""
    model, rng = pii.trained(), random.Random(5)
    word = lambda: "".join(rng.choices("eeettaaoinshrdlu\u00e9cm.@0-", weights=[9] * 19 + [1] * 4, k=rng.randrange(1, 9)))
    n_found = 0
    for i in range(60):
        if i == 40:
            monkeypatch.setattr(pii, "CHARS", 3 * pii.STEP)
            monkeypatch.setattr(pii, "ROWS", 4)
        # Lines with spans, and prose of any length between them.
        text = " ".join(pii._labelled(rng)[0] + " ".join(re.sub("[0-9@]", "", word()) if i % 3 else word() for _ in range(rng.choice([0, 5, 150]))) for _ in range(rng.randrange(1, 5)))
        s, n = pii._padded(text), len(text)
        wins = np.lib.stride_tricks.sliding_window_view(s, pii.WINDOW)[:: pii.STEP]
        assert len(wins) == pii._windows(n) and np.allclose(model.read(wins), model.emissions(wins), atol=1e-3)
        e, weight = np.zeros((len(s), pii.TAGS)), np.zeros((len(s), 1))
        near = np.minimum(np.arange(pii.WINDOW) + 1, pii.WINDOW - np.arange(pii.WINDOW))[:, None]
        for k, w in enumerate(model.emissions(wins)):
            e[k * pii.STEP : k * pii.STEP + pii.WINDOW] += near * w
            weight[k * pii.STEP : k * pii.STEP + pii.WINDOW] += near
        e = (e / weight)[:n].astype(np.float32)
        tags, got = plain_viterbi(model, e), np.zeros(n, int)
        for lo, hi in model.regions(e[:, 0] - e[:, 1:].max(1)).tolist():
            got[lo:hi] = model.paths([e[lo:hi]], np.array([lo == 0]), np.array([hi == n]))[0]
        assert (got == tags).all()
        want = sorted(model.spans(text, 0, e, tags))
        assert model.runs([text])[0] == want
        n_found += len(want)
    assert n_found > 100


def test_pii_gradient():
    model = pii.Tagger(3)
    s, y = pii.examples(6, 1)
    _, g = model.gradient(s, y)
    for name, at in (("A", (0, 7)), ("E", (3, 2)), ("fh", (1, 5)), ("bx", (2, 9)), ("O", (4, 1))):
        model.p = {k: v.astype(np.float64) for k, v in model.p.items()}
        one = model.p[name].copy()
        model.p[name][at] = one[at] + 1e-3
        up = model.gradient(s, y)[0]
        model.p[name][at] = one[at] - 1e-3
        down = model.gradient(s, y)[0]
        model.p[name] = one
        assert (up - down) / 2e-3 == pytest.approx(g[name][at], abs=2e-2, rel=5e-2), name


def test_pii_held_out_shapes():
    """Shapes written here, not by the generator: most are found, clean lines have none."""
    found = ["call 020 7946 0958 now", "ring 0171 555 1234 please", "tel (030) 123 456 78, thanks", "dial 415 555 2671 soon", "Tel: 089 1234 5678.", "mobile 06 12 34 56 78", "the card 5500-0000-0000-0004 was lost", "Write to j.doe @ mail.example.org today", "host 10 . 0 . 0 . 7 was down", "0044 20 7946 0958 is the office", "pay with 4012.8888.8888.1881 then", "or ask info[@]example.net for help", "server 192-168-17-20 did not answer", "Ring (212) 555-0187 or come by", "his number was 212.555.0143, she wrote", "fax: 00 49 30 901820", "use 3782/8224/6310/005 2", "reach us on 0161 496 0123 in the evening", "visa 4000 0566 5566 5556 expired", "e-mail anna-lena @ post.example.de first"]
    clean = ["In 2019 it was 35% of 12 sheep.", "from 1914-1918 and 1939 to 1945", "on 2021-03-04 at 12:45:10 it rained", "it cost 1,250,000 in 1999", "chapters 3, 4 and 5 of 12", "version 1.2.3 of the tool", "the score was 21-19 after 80 minutes", "room 404 on floor 3", "a distance of 384 400 km", "in Psalm 119, verse 105"]
    model = pii.trained()
    hits = sum(len(spans) == 1 for _, spans in pii.all_spans(found, model))
    assert hits >= 0.9 * len(found), hits
    assert sum(len(spans) for _, spans in pii.all_spans(clean, model)) <= 1


def test_language_held_out_accuracy(spark, docs, odd):
    rows = langid.identify(docs.drop("n_chars"), langid.train(docs), keep=["lang"]).where("held_out").collect()
    assert np.mean([r.lang == r.lang_pred for r in rows]) > 0.9
    got = {r.doc_id: (r.lang_pred, r.score) for r in langid.identify(odd, langid.train(docs)).collect()}
    assert got[1] == got[2] == got[3] == ("und", 0.0)
    assert langid.identify(docs, langid.train(docs.limit(0))).where("lang_pred <> 'und'").isEmpty()


def test_language_model(spark, docs, odd):
    rows = maxent_lm.score(docs).collect()
    train = [r for r in docs.collect() if zlib.crc32(str(r.doc_id).encode()) % 7 != 2]
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    counts = {}
    for r in train:
        for w in [*(x.decode() for x in r.text.translate(low).encode().split()), None]:
            counts[w] = counts.get(w, 0) + 1
    n, v = sum(counts.values()), len(counts)
    texts = {r.doc_id: r.text for r in docs.collect()}
    for r in rows:
        words = [*(x.decode() for x in texts[r.doc_id].translate(low).encode().split()), None]
        assert (r.n_tokens, r.train_tokens, r.n_known) == (len(words), n, sum(w in counts for w in words))
        assert r.base_score == pytest.approx(sum(np.log10((counts.get(w, 0) + 1) / (n + v + 1)) for w in words))
    held = [r for r in rows if r.held_out]
    # At least a third of a decimal order a token better than the base, on texts not learned from.
    assert sum(r.score - r.base_score for r in held) > sum(r.n_tokens for r in held) / 3
    assert maxent_lm.score(odd).count() == len(ODD)


def plain_maxent(rows, parts, batch):
    """The model's log10 probability of each text, by dictionaries and loops."""
    M = maxent_lm
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    one = lambda x: int(np.asarray(C_mix(np.array([x % (1 << 64)], np.uint64)))[0])
    code = {}

    def hashed(w):
        if w not in code:
            code[w] = 0 if w is None else int(common.Words(pa.array([w])).hashes()[0])
        return code[w]

    texts = {i: [*(t or "").translate(low).split(), None] for i, t in rows}
    train = [w for i, w in texts.items() if zlib.crc32(str(i).encode()) % 7 != 2]
    counts = {}
    for t in train:
        for w in t:
            counts[w] = counts.get(w, 0) + 1
    n_ends, n_total = len(train), sum(map(len, train))
    words = {w: n for w, n in counts.items() if w is not None}
    singles = sorted(words, key=lambda w: (-words[w], np.uint64(hashed(w)).astype(np.int64)))[: M.SINGLES]
    part = lambda w: (hashed(w) % M.SHARED, (hashed(w) >> 24) % parts)
    cls = lambda w: M.SINGLES + M.SHARED if w is None else singles.index(w) if w in singles else M.SINGLES + part(w)[0]
    total = {(c, q): 1.0 for c in range(M.SHARED) for q in range(parts)}
    mass = [1.0] * (M.SINGLES + M.SHARED + 1)
    mass[-1] += n_ends
    for w, n in words.items():
        mass[cls(w)] += n
        if w not in singles:
            total[part(w)] += n + 1
    prior = np.log(np.array(mass) / sum(mass))
    slots = M.slots_for(n_total)

    def history(t):
        before = [int(M._START), int(M._START), *map(hashed, t)]
        for k, w in enumerate(t):
            a, b = before[k + 1], before[k]
            f = [one(a + 1), one(b + 2), one(3 * a + one(b))]
            yield w, a, [x % slots + slots * j for j, x in enumerate(f)]

    weight = np.zeros((3 * slots, len(mass)))

    def shares(f):
        z = prior + sum(weight[x] for x in f)
        z = np.exp(z - z.max())
        return z / z.sum()

    for k in range(M.ROUNDS):
        seen, due = np.zeros_like(weight), np.zeros_like(weight)
        for t in (t for i, t in texts.items() if batch.get(i) == k):
            for w, _, f in history(t):
                for x in f:
                    seen[x, cls(w)] += 1
                    due[x] += shares(f)
        weight += np.where(due.any(1, keepdims=True), np.log((seen + M.KAPPA) / (due + M.KAPPA)) / 3, 0)
    after = {}
    for t in train:
        for w, a, _ in history(t):
            if cls(w) in range(M.SINGLES, M.SINGLES + M.SHARED):
                group = after.setdefault((a, *part(w)), {})
                group[w] = group.get(w, 0) + 1
    of_word = lambda w: (words.get(w, 0) + 1) / total[part(w)]
    fitted = {}
    for key, group in after.items():
        lam = dict.fromkeys(group, 0.0)
        for k in range(M.PAIR_ROUNDS + 1):
            z = 1 + sum(of_word(w) * (np.exp(lam[w]) - 1) for w in group)
            if k < M.PAIR_ROUNDS:
                lam = {w: lam[w] + np.log((n - M.DISCOUNT) / (sum(group.values()) * of_word(w) * np.exp(lam[w]) / z)) for w, n in group.items()}
        fitted[key] = lam, z
        # Known words and the unknown one share the part's mass.
        inside = {w for w in words if w not in singles and part(w) == key[1:]}
        assert sum(of_word(w) * np.exp(lam.get(w, 0)) / z for w in inside) + 1 / total[key[1:]] / z == pytest.approx(1)
    out = {}
    for i, t in texts.items():
        log = 0.0
        for w, a, f in history(t):
            log += np.log10(shares(f)[cls(w)])
            if cls(w) in range(M.SINGLES, M.SINGLES + M.SHARED):
                c, q = part(w)
                lam, z = fitted.get((a, c, q), ({}, 1.0))
                log += np.log10(total[c, q] / sum(total[c, k] for k in range(parts))) + np.log10(of_word(w)) + lam.get(w, 0.0) / np.log(10) - np.log10(z)
        out[i] = log
    return out


@pytest.mark.parametrize("parts", [1, 3])
def test_language_model_equals_loops(spark, monkeypatch, parts):
    monkeypatch.setattr(common, "CHUNK_BYTES", 1500)
    monkeypatch.setattr(common, "BUCKET_HASHES", 100)
    monkeypatch.setattr(maxent_lm, "parts_for", lambda size: parts)
    rng = random.Random(8)
    words = [f"w{k}" for k in range(60)]
    rows = [(i, " ".join(words[min(int(rng.expovariate(0.06)), 59)] if rng.random() < 0.8 else f"U{rng.randrange(300)}" for _ in range(rng.randrange(30)))) for i in range(70)]
    rows += [(900, None), (901, "W1 \n W2")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.score for r in maxent_lm.score(df).collect()}
    of = F.pmod(F.xxhash64("doc_id", F.xxhash64("text")) / 4096, F.lit(maxent_lm.ROUNDS)).cast("int")
    batch = {r.doc_id: r.k for r in df.where(~maxent_lm.held_out("doc_id")).select("doc_id", of.alias("k")).collect()}
    assert set(batch.values()) == {0, 1}
    want = plain_maxent(rows, parts, batch)
    assert got.keys() == want.keys()
    for i in want:
        assert got[i] == pytest.approx(want[i], rel=1e-4), i


def test_url_trust(spark):
    html = '<a href="http://bad.net/x">x</a>'
    rows = [(1, "http://A.org/p?q", None), (2, "https://x.example.org/en/12", html), (3, "http://bad.net/", '<a href="//x.example.org/">'), (4, None, "x"), (5, "nothing", None), (6, "http://org", None), (7, "http://s.com/de/1", html), (8, "http://s.com", html)]
    got = {r.page_id: r for r in url_trust.judge(spark.createDataFrame(rows, "page_id long, url string, html string"), queries.RULES).collect()}
    assert (got[1].host, got[1].path, got[1].rule, got[1].verdict) == ("a.org", "/p", "org/", "allow")
    assert got[2].rule == "example.org/en/1" and got[2].verdict == "block" and got[3].verdict == "block"
    assert (got[4].host, got[5].path, got[6].rule, got[7].verdict) == ("", "", None, "block")


def test_url_trust_equals_sql(spark):
    """Chains, forks, cycles and hosts without rules; ranks agree up to the walk's tolerance."""
    import duckdb

    rng = random.Random(9)
    hosts = ["a.org", "b.example.org", "c.com", "d.net", "e.net", "f.io", "g.io", "h.io"]
    paths = ["/", "/es/1", "/en/12", "/fr/x", "/de/x?q#f", ""]
    rows = [(i, None if i % 19 == 0 else f"http{'s' * (i % 2)}://{rng.choice(hosts)}{rng.choice(paths)}", "".join(f'<A HREF="http://{rng.choice(hosts)}/x">' for _ in range(rng.randrange(3))) or None) for i in range(60)]
    # A chain of hosts without rules that leads to blocked pages only.
    rows += [(100, "http://y.com/de/1", None), (101, "http://x.io/", "<a href='//Y.com/'>"), (102, "http://z.io/", '<img src="http://x.io/p">')]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    con = duckdb.connect()
    con.register("pages", pages.toArrow())
    want = con.sql(queries.SQL["op5_url_trust"]).arrow().read_all().to_pylist()
    got = {r.page_id: r.asDict() for r in url_trust.judge(pages, queries.RULES).collect()}
    assert len(want) == len(got) and {r["verdict"] for r in want if not r["rule"]} == {"allow", "block"}
    for r in want:
        mine = got[r["page_id"]]
        assert all(mine[c] == r[c] for c in ("host", "path", "rule", "verdict")), (mine, r)
        assert (mine["trust"], mine["distrust"]) == pytest.approx((r["trust"], r["distrust"]), abs=1e-6)


def test_components(spark):
    edges = [(i, i + 1) for i in range(50)] + [(100, 90), (90, 95), (7, 7)]
    got = {r.node: r.root for r in common.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got[50] == 0 and got[100] == got[95] == 90 and len(got) == 54


def on_documents(d):
    paths = [queries.tokenizer_path(n) for n in ("word_bpe_49k.json", "byte_bpe_50k.json")]
    return {
        "op1": lambda: pii.find(d),
        "op3": lambda: packing.pack(packing.pieces(d, paths[0])),
        "op4": lambda: gif_frames.media_columns(d),
        "op6": lambda: langid.identify(d, langid.train(d)),
        "op7": lambda: maxent_lm.score(d),
        "op8": lambda: substring_dedup.dedup(d),
        "op9": lambda: bpe_codec.encode_documents(d, paths[1]),
        "op10": lambda: jaccard_join.join(d),
    }


@pytest.mark.parametrize("op", ["op1", "op3", "op4", "op6", "op7", "op8", "op9", "op10"])
def test_empty_tables_and_odd_rows(spark, odd, op):
    clashing = odd.select("*", *(F.lit(1).alias(c) for c in CLASH))
    assert on_documents(clashing.limit(0))[op]().isEmpty()
    # Rows of one id and text agree; of an operator on rows each row has its own.
    rows = on_documents(clashing)[op]().collect()
    assert len(rows) == len(ODD) + (sum(r["piece"] > 0 for r in rows) if op == "op3" else 0)
    nulled = clashing.withColumns({"text": F.lit(None).cast("string"), "lang": F.lit(None).cast("string"), "doc_id": F.lit(None).cast("long")})
    assert on_documents(nulled)[op]().count() == len(ODD)


def test_empty_vectors_and_pages(spark):
    assert cap_filters.link(spark.createDataFrame([], "vec_id long, embedding array<float>, rep long, cap int")).isEmpty()
    odd = spark.createDataFrame([(None, [1.0, 0.0], 1), (3, [1.0, 0.0], 1), (3, [1.0, 0.0], 1), (4, [], 1), (5, [1.0], 1)], "vec_id long, embedding array<float>, mark int")
    got = sorted((r.vec_id or -1, r.n_links, r.component_id) for r in cap_filters.link(odd).collect())
    assert got == [(-1, 0, None), (3, 1, 3), (3, 1, 3), (4, 0, 4), (5, 0, 5)]
    assert url_trust.judge(spark.createDataFrame([], "page_id long, url string, html string, host int, trust string"), queries.RULES).isEmpty()
    pages = spark.createDataFrame([(None, None, None, 1), (1, "http://a.org/", None, 1), (1, "http://a.org/", None, 1)], "page_id long, url string, html string, host int")
    assert sorted(r.verdict for r in url_trust.judge(pages, queries.RULES).collect()) == ["allow"] * 3


def test_stages_on_odd_rows(spark, odd):
    import corpus_pipeline

    docs = odd.withColumn("n_chars", F.length("text").cast("long")).select("*", *(F.lit(1).alias(c) for c in CLASH))
    want = {"language": [4, 4, 5, 6, None], "near_duplicates": [1, 2, 3, 4, 5, 6, None], "substrings": [i for i, _ in ODD], "personal_data": [i for i, _ in ODD]}
    key = lambda i: -1 if i is None else i
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF)
        empty = stage(spark, docs.limit(0), SF)
        assert empty.isEmpty()
        if name not in want:
            assert out.where("piece = 0").count() == len(ODD)
            continue
        assert out.dtypes == docs.dtypes and empty.dtypes == docs.dtypes
        rows = out.collect()
        assert sorted(map(key, (r.doc_id for r in rows))) == sorted(map(key, want[name])), name
        assert all(r[c] == 1 for r in rows for c in CLASH)
        assert all((r.n_chars, r.text) == (None, None) if r.text is None else r.n_chars == len(r.text) for r in rows)
        assert [r.text for r in rows if r.doc_id == 1] == ([None] if name != "language" else [])


def test_redaction_reaches_the_text(spark):
    import corpus_pipeline

    docs = spark.createDataFrame([(1, "write to a.b@mail.example.com today", 35)], "doc_id long, text string, n_chars long")
    row = corpus_pipeline.redact_personal_data(spark, docs, SF).head()
    assert (row.text, row.n_chars) == ("write to [EMAIL] today", 22)


def test_pipeline_stages(spark, docs):
    import corpus_pipeline

    assert [len(x) for x in corpus_pipeline.STAGES] == [2] * 5
    rows = corpus_pipeline.run(spark, SF)
    assert set(r.doc_id for r in rows.select("doc_id").collect()) <= {r.doc_id for r in docs.collect()}
    assert rows.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 4096").isEmpty()


def test_near_duplicates_at_four_fifths(spark, monkeypatch):
    """The stage against brute force on five-word shingles, with copies on both sides of 0.8."""
    import corpus_pipeline

    monkeypatch.setattr(common, "CHUNK_BYTES", 4000)
    monkeypatch.setattr(jaccard_join, "GROUP", 4)
    rng = random.Random(11)
    line = [f"common{k}" for k in range(12)]
    base = [[f"w{b}_{k}" for k in range(n)] + line * (b % 2) for b, n in enumerate([200, 200, 60, 120, 7])]
    texts = [list(b) for b in base]
    texts.append(base[0] + [f"more{k}" for k in range(30)])
    edited = list(base[1])
    for k in (30, 75, 120, 165):
        edited[k] = "other"
    texts.append(edited)
    for _ in range(60):
        words = list(rng.choice(base))
        for _ in range(rng.randrange(6)):
            words[rng.randrange(len(words))] = f"x{rng.randrange(999)}"
        texts.append(words + [f"y{rng.randrange(999)}" for _ in range(rng.choice([0, 5, 20]))])
    sets = [{tuple(w[k : k + 5]) for k in range(len(w) - 4)} for w in texts]
    alike = lambda a, b: len(a & b) / len(a | b)
    assert 0.8 <= alike(sets[0], sets[5]) < 0.9 and 0.8 <= alike(sets[1], sets[6]) < 0.9
    up = list(range(len(sets)))
    for a in range(len(sets)):
        for b in range(a):
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = sorted((up[a], up[b]))
                up = [x if u == y else u for u in up]
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id long, text string")
    got = sorted(r.doc_id for r in corpus_pipeline.drop_near_duplicates(spark, df, SF).collect())
    assert got == sorted(set(up)) and len(got) > 5


def test_sketch_groups_miss_no_linked_pair():
    """At 0.8, sets that link share a key of the sketch and pass its test; few others do. Sizes from 1 up, differences up to the limit."""
    rng = random.Random(12)
    for n in (1, 2, 3, 9, 30, 150, 700, 3000):
        for _ in range(12):
            words = [f"w{rng.randrange(10**9)}" for _ in range(n + 4)]
            # Words in place of the last ones, or more of them, as far as the limit allows.
            k = rng.choice([n // 9, n // 9, rng.randrange(n // 9 + 1)])
            other = words[: len(words) - k] + [f"x{rng.randrange(10**9)}" for _ in range(k)] if rng.random() < 0.5 else words + [f"y{j}" for j in range(n // 4)]
            s = jaccard_join.Sets(pa.array([" ".join(words), " ".join(other), " ".join(reversed(words))]), 5)
            sets = [s.h[a:b] for a, b in zip(s.cut[:-1], s.cut[1:])]
            assert jaccard_join.linked(sets[0], sets[1], 80)
            who, key, _, needed = s.groups(80)
            a, b, c = (set(key[who == i].tolist()) for i in range(3))
            assert a & b and set(needed.tolist()) == {1}
            assert n < 30 or not a & c
            both = np.array([7, 7, 7, 8]), np.array([2, 1, 3, 1]), s.n[[0, 1, 2, 1]]
            marks = [jaccard_join.marked(sets[i]) for i in (0, 1, 2, 1)]
            root, node = jaccard_join.passing(*both, marks, 80)
            assert (1, 2) in zip(root.tolist(), node.tolist())
            assert n < 30 or 3 not in node


def test_near_duplicates_of_keys_that_many_share(spark, monkeypatch):
    """Keys with more documents than a block compares go by stars; the result is the same."""
    import corpus_pipeline

    rng = random.Random(13)
    base = [[f"w{b}_{k}" for k in range(80)] for b in range(3)]
    texts = [b + [f"y{rng.randrange(10**6)}" for _ in range(6)] for b in base for _ in range(15)]
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id long, text string")
    for block in (2, 512):
        monkeypatch.setattr(jaccard_join, "BLOCK", block)
        monkeypatch.setattr(jaccard_join, "GROUP", block)
        assert sorted(r.doc_id for r in corpus_pipeline.drop_near_duplicates(spark, df, SF).collect()) == [0, 15, 30]


def test_sets_of_their_own_cannot_link():
    """A set gets no sketch only if no set can be alike enough: 100 shingles, of which so many are in another text."""
    words = [f"w{k}" for k in range(104)]
    for k in (78, 79, 80, 81):
        s = jaccard_join.Sets(pa.array([" ".join(words), " ".join(words[: k + 4])]), 5)
        again = jaccard_join.Sets.of(s.blobs(np.arange(2)))
        assert again.n.tolist() == [100, k] and again.h.tolist() == s.h.tolist() and again.cut.tolist() == s.cut.tolist()
        alone = jaccard_join.Sets(pa.array([" ".join(words)]), 5)
        for shared, kind in ((s.h[s.who == 1], np.uint32), (s.h[s.who == 1], np.uint64)):
            assert alone.may_link(shared.astype(kind), 80).tolist() == s.may_link(shared[:0].astype(kind), 80)[:1].tolist() == [k >= 80]
    assert jaccard_join.Sets(pa.array(["", None]), 5).may_link(np.zeros(0, np.uint32), 80).tolist() == [False, False]


def test_near_duplicates_left_apart_in_a_large_group(spark, monkeypatch):
    """A large group of linked copies with some that only share keys: what is sent follows those, and keys of the same documents are one."""
    import corpus_pipeline

    rng = random.Random(17)
    base = [f"w{k}" for k in range(120)]
    texts = [base]
    for i in range(1, 90):
        words = list(base)
        for k in rng.sample(range(5, 110, 6), 1 if i % 9 else 5):
            words[k] = f"e{i}_{k}"
        texts.append(words)
    texts += [[f"v{k}" for k in range(800)] + [f"end{i}"] for i in range(2)]
    sets = [{tuple(w[k : k + 5]) for k in range(len(w) - 4)} for w in texts]
    up = list(range(len(sets)))
    for a in range(len(sets)):
        for b in range(a):
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = sorted((up[a], up[b]))
                up = [x if u == y else u for u in up]
    sent, keys, staged = [], [], common.staged

    def watched(df):
        out = staged(df)
        if {"nb", "block"} <= set(out.columns):
            sent.append(sum(r.nb - (r.least if "least" in out.columns else 0) for r in out.collect()))
        if out.columns == ["key", "center", "m"]:
            keys.append(out.where("center = 90").count())
        return out

    monkeypatch.setattr(common, "staged", watched)
    monkeypatch.setattr(jaccard_join, "BLOCK", 8)
    monkeypatch.setattr(jaccard_join, "GROUP", 8)
    df = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(texts)], "doc_id long, text string")
    got = sorted(r.doc_id for r in corpus_pipeline.drop_near_duplicates(spark, df, SF).collect())
    assert got == sorted(set(up)) and len(got) > 5
    assert keys == [1] and len(sent) == 1 and sent[0] < 1500


def test_language_stage_without_labels(spark):
    import corpus_pipeline

    rows = [(1, "a clean text", None), (2, "123 -", None), (3, None, None), (4, "", None), (None, "\u00e9t\u00e9", None), (5, "7 \u4e2d", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    held = [i for i in range(100) if zlib.crc32(str(i).encode()) % 5 == 0][:3]
    for d, want in ((docs, [1, 5, None]), (spark.createDataFrame([(i, "held out", "en") for i in held], docs.schema), held)):
        out = corpus_pipeline.identify_language(spark, d, SF)
        assert out.dtypes == d.dtypes
        assert sorted((r.doc_id for r in out.collect()), key=lambda i: (i is None, i)) == want


def test_small_and_far_distrust_blocks(spark):
    """A host 25 steps before a blocked one, and one whose mass is far below 9 places."""
    link = lambda h: f'<a href="http://{h}/">'
    rows = [(0, "http://end.com/de/1", None)]
    rows += [(i, f"http://h{i}.io/", link(f"h{i - 1}.io" if i > 1 else "end.com")) for i in range(1, 26)]
    # Each of five steps back shares its mass among 100 links, all but one from another host.
    rows += [(100 + i, f"http://s{i}.io/", link(f"s{i - 1}.io" if i > 1 else "low.com")) for i in range(1, 6)]
    rows += [(200 + i, f"http://big{i}.io/", link(f"s{i - 1}.io" if i > 1 else "low.com") * 99) for i in range(1, 6)]
    rows += [(300, "http://low.com/de/1", None), (301, "http://free.io/", link("a.org"))]
    got = {r.page_id: r for r in url_trust.judge(spark.createDataFrame(rows, "page_id long, url string, html string"), queries.RULES).collect()}
    assert [got[i].verdict for i in (25, 105, 301)] == ["block", "block", "allow"]
    assert got[105].distrust == 0


def parity_word(n, flip):
    return "".join("ab"[(bin(i).count("1") + flip) % 2] for i in range(n))


@pytest.mark.parametrize("n", [16, 256, 1024, 2048, 4096])
def test_words_that_polynomials_confuse(spark, n):
    """Complementary words in parity order, which collide under every polynomial modulo 2^64."""
    from tokenizers import Tokenizer

    a, b = parity_word(n, 0), parity_word(n, 1)
    x = common.Words(pa.array([f"{a} {b} {a}"]))
    assert len(set(x.hashes().tolist())) == 2 and x.same(np.array([0, 0]), np.array([1, 2])).tolist() == [False, True]
    path = queries.tokenizer_path("word_bpe_49k.json")
    t = Tokenizer.from_file(path)
    ids, lens = packing.WordIds(path)(pa.array([a, b, f"{b} {a}"]))
    want = [t.encode(w, add_special_tokens=False).ids for w in (a, b, f"{b} {a}")]
    assert ids.tolist() == sum(want, []) and lens.tolist() == list(map(len, want))
    assert langid.Letters([a, b]).hash[0] != langid.Letters([a, b]).hash[1]


def test_confusing_words_in_the_joins(spark):
    words = [[parity_word(n, flip) for n in (1024, 2048, 4096)] for flip in (0, 1)]
    line = [f"w{k}" for k in range(30)]
    texts = [" ".join(line[:10] + w + line[10:]) for w in words] + [" ".join(w) for w in words]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert sorted(tuple(r) for r in substring_dedup.dedup(df).collect()) == sorted(plain_dedup(list(enumerate(texts)), 20))
    got = {r.doc_id: r.component_id for r in jaccard_join.join(df).collect()}
    assert got == {0: 0, 1: 1, 2: 2, 3: 3}
    rows = {r.doc_id: r for r in maxent_lm.score(df).collect()}
    train = [i for i in range(4) if zlib.crc32(str(i).encode()) % 7 != 2]
    seen = {w for i in train for w in texts[i].split()}
    assert [rows[i].n_known for i in range(4)] == [sum(w in seen for w in texts[i].split()) + 1 for i in range(4)]


def test_best_fit_equals_loops_and_fills(spark):
    rng = random.Random(12)
    for rule in ("dot", "norm"):
        for cap, w in (((40, 3, 700.0), (1, 1, 1)), ((40, 40, 1600.0), (1, 0.3, 2)), ((64, 5, 4096.0), (1, 0, 0))):
            lengths = np.array([rng.choice([1, 2, 3, 7, 12, 19, 26]) for _ in range(150)])
            where, offset = packing.best_fit(lengths, cap, rule, w)
            bins, want = [], {}
            for i in sorted(range(150), key=lambda i: -lengths[i]):
                need = (int(lengths[i]), 1, int(lengths[i]) ** 2)
                fits = [(sum(x * d / c * r / c for x, d, r, c in zip(w, need, left, cap)) if rule == "dot" else sum(x * ((r - d) / c) ** 2 for x, d, r, c in zip(w, need, left, cap)), k) for k, left in enumerate(bins) if all(r >= d for r, d in zip(left, need))]
                if fits:
                    k = min(fits)[1]
                else:
                    k = len(bins)
                    bins.append(cap)
                bins[k] = tuple(r - d for r, d in zip(bins[k], need))
                want[i] = k
            n = where.max() + 1
            # Ties may fall otherwise; every limit holds and offsets leave no gap.
            assert abs(n - len(bins)) <= 1 and n >= max(-(-lengths.sum() // cap[0]), -(-150 // cap[1]))
            for k in range(n):
                own = where == k
                assert lengths[own].sum() <= cap[0] and own.sum() <= cap[1] and (lengths[own] ** 2).sum() <= cap[2]
                at = np.sort(offset[own])
                assert (at == np.append(0, np.cumsum(lengths[own][np.argsort(offset[own])])[:-1])).all()
    tight, _ = packing.best_fit(np.full(12, 5), (60, 4, 3600.0))
    assert tight.max() == 2
    rows = queries.op3_vector_packing(spark, "/root/testdata/sf0.01").agg(F.sum("length").alias("n"), F.countDistinct("sequence_id").alias("bins")).head()
    assert rows.bins <= 1.01 * -(-rows.n // 4096)


def naive_lzw(stream, low):
    """Bit by bit."""
    bits = "".join(f"{x:08b}"[::-1] for x in stream)
    clear, at, width, table, out, last = 1 << low, 0, low + 1, None, b"", None
    while at + width <= len(bits):
        code = int(bits[at : at + width][::-1], 2)
        at += width
        if code == clear:
            table, width, last = [bytes([i]) for i in range(clear)] + [b"", b""], low + 1, None
            continue
        if code == clear + 1:
            return out
        entry = table[code] if code < len(table) else last + last[:1]
        if last is not None and len(table) < 4096:
            table.append(last + entry[:1])
            if len(table) == 1 << width and width < 12:
                width += 1
        out, last = out + entry, entry
    return out


def test_gif_by_an_independent_decoder(spark):
    """The stored form read bit by bit: samples, digests and colour histograms of whole texts."""
    rng = random.Random(13)
    texts = ["", "plain text " * 40, "".join(rng.choices("abcdefgh \u00e9", k=30000)), "x" * 5000, None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in gif_frames.media_columns(df, keep_media=True).collect():
        raw = (texts[r.doc_id] or "").encode()
        payload = raw + bytes(-len(raw) % 64 or (0 if raw else 64))
        data, got, at = bytes(r.media), b"", 13 + 768
        palette = np.frombuffer(data[13:at], np.uint8).reshape(256, 3)
        hist = []
        while data[at] != 0x3B:
            if data[at] == 0x21:
                at += 2
                while data[at]:
                    at += data[at] + 1
                at += 1
                continue
            w, h = int.from_bytes(data[at + 5 : at + 7], "little"), int.from_bytes(data[at + 7 : at + 9], "little")
            low, at, stream = data[at + 10], at + 11, b""
            while data[at]:
                stream += data[at + 1 : at + 1 + data[at]]
                at += data[at] + 1
            at += 1
            part = naive_lzw(stream, low)
            assert len(part) == w * h
            got += part
            canvas = palette[np.frombuffer(part, np.uint8)] if not hist or h == 256 else np.concatenate([palette[np.frombuffer(part, np.uint8)], canvas[w * h :]])
            hist.append(np.bincount([(int(c[0]) // 64 * 4 + int(c[1]) // 64) * 4 + int(c[2]) // 64 for c in canvas], minlength=64))
        assert got == payload and r.payload_bytes == len(payload) and r.n_bytes == len(raw)
        assert r.payload_sha256 == hashlib.sha256(payload).hexdigest() and r.tail_crc32 == zlib.crc32(payload[-64:])
        assert (r.media_bytes, r.media_sha256) == (len(data), hashlib.sha256(data).hexdigest())
        assert [f.histogram for f in r.frames] == [h.tolist() for h in hist] and r.feature.endswith(",".join(map(str, sum(hist).tolist())))


def test_language_scores_equal_loops(spark):
    """The backoff by dictionaries on a small table."""
    import math

    rng = random.Random(14)
    vocab = {"aa": ["der", "hund", "l\u00e4uft", "nach", "haus"], "bb": ["the", "dog", "runs", "to", "house"], "cc": ["le", "chien", "court", "vers", "maison"]}
    rows = [(i, " ".join(rng.choices(vocab[k], k=rng.randrange(1, 9))) + rng.choice(["", " 12", "!"]), k) for i in range(90) for k in [rng.choice(list(vocab))]]
    rows += [(200, "hunde dogs zzz", None), (201, "Maisons q", None), (202, None, "aa"), (203, "12 !", "bb")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    words = lambda t: re.findall(r"[^\W\d_]+", (t or "").lower())
    train = [(words(t), k) for i, t, k in rows if t is not None and k is not None and zlib.crc32(str(i).encode()) % 5]
    grams = lambda w, n: [("#" + w + "#")[j : j + n] for j in range(len(w) + 3 - n)]
    langs, counts = sorted({k for _, k in train}), {}
    for text, k in train:
        for w in text:
            for n in (0, *langid.ORDERS):
                for g in [w] if n == 0 else grams(w, n):
                    c = counts.setdefault(n, {}).setdefault(k, {})
                    c[g] = c.get(g, 0) + 1
    log = lambda n, k, g: math.log((counts[n][k].get(g, 0) + 0.5) / (sum(counts[n][k].values()) + 0.5 * len(counts[n][k]) + 1))
    known = lambda n, g: any(g in counts[n][k] for k in langs)

    def of_word(w, k):
        if known(0, w):
            return log(0, k, w)
        for n in langid.ORDERS:
            some = [g for g in grams(w, n) if known(n, g)]
            if some:
                return sum(log(n, k, g) for g in some) / len(some)
        return 0.0

    for r in langid.identify(df, langid.train(df)).collect():
        text = words(next(t for i, t, _ in rows if i == r.doc_id))
        if not text:
            assert (r.lang_pred, r.score) == ("und", 0.0)
            continue
        sums = [sum(of_word(w, k) for w in text) for k in langs]
        share = [math.exp(x - max(sums)) for x in sums]
        best = share.index(max(share))
        assert r.lang_pred == langs[best] and r.score == pytest.approx(share[best] / sum(share), rel=1e-9)


def test_half_the_rows_share_an_id(spark, monkeypatch):
    """One hot id, and one hot null id, with texts that differ: rows are spread, none is lost."""
    import corpus_pipeline

    monkeypatch.setattr(common, "CHUNK_BYTES", 2000)
    rng = random.Random(15)
    text = lambda: " ".join(f"w{rng.randrange(5000)}" for _ in range(40))
    rows = [(7, text()) for _ in range(60)] + [(None, text()) for _ in range(30)] + [(100 + i, text()) for i in range(30)]
    rows += [(7, rows[0][1]), (500, rows[0][1]), (501, rows[-1][1])]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    chunks, n, _ = common.with_chunk(df, "doc_id", "text")
    assert n > 5 and chunks.where("doc_id = 7").select("chunk").distinct().count() > 5
    assert substring_dedup.dedup(df).count() == jaccard_join.join(df).count() == maxent_lm.score(df).count() == len(rows)
    kept = corpus_pipeline.drop_near_duplicates(spark, df, SF).collect()
    # Of the copies the one with the smallest id stays, all texts that differ stay.
    assert sorted((r.doc_id or -1, r.text) for r in kept) == sorted({(i or -1, t) for i, t in rows if i not in (500, 501)})
