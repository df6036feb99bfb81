"""Each operator against brute force on small fixtures, and on awkward inputs."""

import hashlib
import math
import random
import struct
import zlib
from collections import Counter
from itertools import product

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from cases import LONG, awkward, empty, rows

from pairforge.llm import decontam, hmm, language, licenses, linededup, media, packing, simhash, suffixdedup, toxicity

WORDS = "lorem ipsum dolor sit amet consectetur adipiscing elit sed do eiusmod tempor incididunt labore magna aliqua".split()


def texts(seed, n, lo=5, hi=60):
    rng = random.Random(seed)
    return [" ".join(rng.choices(WORDS, k=rng.randint(lo, hi))) for _ in range(n)]


def frame(spark, ts, **more):
    return spark.createDataFrame([(i, t) for i, t in enumerate(ts)], "doc_id long, text string")


def raw(t):
    return (t or "").encode()


# 1 media


def test_media_roundtrip(spark):
    got = media.store_documents(awkward(spark)).read().collect()
    want = Counter((i, raw(t)) for i, t, *_ in rows())
    seen = Counter()
    for r in got:
        payload = media.samples_of(bytes(r.media))
        text = payload[: r.n_bytes]
        seen[r.doc_id, text] += 1
        assert payload == media.payload_of(text) and len(payload) == r.payload_bytes and len(payload) % 192 == 0 and r.payload_bytes > 0
        assert r.payload_sha256 == hashlib.sha256(payload).hexdigest() and r.tail_crc32 == zlib.crc32(payload[-16:])
        assert r.media_sha256 == hashlib.sha256(bytes(r.media)).hexdigest() and r.media_bytes == len(r.media)
    assert seen == want
    assert media.store_documents(empty(spark)).read().count() == 0


def test_media_shares_chunks_by_either_way(spark):
    rng = random.Random(5)
    body = "".join(rng.choice("abcdefgh ") for _ in range(20000))
    ts = [body, body, "head " * 50 + body, body + "tail" * 90, "other"]
    for limit in (10**6, 0):
        store = media.store_documents(frame(spark, ts), limit)
        got = {r.doc_id: r for r in store.read().collect()}
        assert all(media.samples_of(bytes(got[i].media)) == media.payload_of(t.encode()) for i, t in enumerate(ts))
        kept = sum(len(x.own) for x in store.files.collect()) + sum(len(x.bytes) for x in store.shared.collect())
        assert kept < 2 * len(body)
        assert got[0].feature == got[1].feature


def test_gear_cuts_follow_content():
    rng = random.Random(1)
    a = bytes(rng.randrange(256) for _ in range(30000))
    cuts = media.gear_cuts(a)
    assert cuts[-1] == len(a) and cuts == sorted(set(cuts)) and max(np.diff([0, *cuts])) <= media.MAX_CHUNK
    moved = media.gear_cuts(b"x" * 777 + a)
    assert len({c + 777 for c in cuts} & set(moved)) > 0.8 * len(cuts)
    slow = [sum(int(media._GEAR[a[i - k]]) << k for k in range(min(32, i + 1))) % 2**32 for i in range(200)]
    h = media._GEAR[np.frombuffer(a[:200], np.uint8)]
    for s in (1, 2, 4, 8, 16):
        g = h.copy()
        g[s:] += h[:-s] << np.uint32(s)
        h = g
    assert h.tolist() == slow


def test_damaged_media_is_refused():
    good = media.header(192) + bytes(192)
    assert media.samples_of(good) == bytes(192)
    with pytest.raises(ValueError):
        media.samples_of(good[:-1])


# 2 line dedup


def line_brute(docs, min_sites):
    sites, first = {}, {}
    for d, s, t in docs:
        for p, line in enumerate(t.split("\n")):
            x = line.strip(" ")
            if x:
                sites.setdefault(x, set()).add(s)
                first[x] = min(first.get(x, (d, p)), (d, p))
    out = {}
    for d, s, t in docs:
        keep = [line for p, line in enumerate(t.split("\n")) if not (line.strip(" ") and len(sites[line.strip(" ")]) >= min_sites and first[line.strip(" ")] != (d, p))]
        out[d] = "\n".join(keep)
    return out


@pytest.mark.parametrize("lg_k", [4, 12])
def test_lines_against_brute_force(spark, lg_k):
    rng = random.Random(3)
    pool = [f"menu item {i}" for i in range(12)]
    docs = []
    for d in range(300):
        lines = [f"own line {d} {j}" for j in range(3)] + [p for i, p in enumerate(pool) if rng.random() < (i + 1) / 60] + ["", "  menu item 3 "]
        rng.shuffle(lines)
        docs.append((d, f"s{rng.randrange(25) if rng.random() > 0.3 else 0}", "\n".join(lines)))
    df = spark.createDataFrame(docs, "doc_id long, source string, text string")
    got = {r.doc_id: r.text for r in linededup.remove_boilerplate(df, 8, lg_k=lg_k).collect()}
    assert got == line_brute(docs, 8)
    assert any(x != t for (_, _, t), x in zip(docs, (got[d] for d, *_ in docs)))


def test_lines_on_awkward_rows(spark):
    got = linededup.remove_boilerplate(awkward(spark), 2)
    assert got.count() == len(rows()) and got.where("text is null").count() == 1
    assert set(awkward(spark).columns) < set(got.columns)
    assert linededup.remove_boilerplate(empty(spark)).count() == 0


# 3 hidden Markov model


def test_forward_is_exact():
    rng = np.random.default_rng(0)
    k, size = 3, 4
    m = hmm.Hmm(rng.dirichlet(np.ones(k)), rng.dirichlet(np.ones(k), k), rng.dirichlet(np.ones(size), k).T)
    seqs = [rng.integers(0, size, n) for n in (6, 5, 5, 1)]
    grid = np.zeros((6, 4), np.int64)
    for j, s in enumerate(seqs):
        grid[: len(s), j] = s
    got = hmm.forward(m, grid, np.array([6, 5, 5, 1]))[0]
    for s, g in zip(seqs, got):
        p = 0.0
        for z in product(range(k), repeat=len(s)):
            q = m.start[z[0]] * m.emit[s[0], z[0]]
            for t in range(1, len(s)):
                q *= m.move[z[t - 1], z[t]] * m.emit[s[t], z[t]]
            p += q
        assert g == pytest.approx(math.log10(p), abs=1e-9)
    start, moves, emit, ll = hmm.expected_counts(m, grid, np.array([6, 5, 5, 1]))
    assert start.sum() == pytest.approx(4, abs=1e-4) and moves.sum() == pytest.approx(13, abs=1e-4) and emit.sum() == pytest.approx(17, abs=1e-4)
    assert ll == pytest.approx(got.sum(), abs=1e-4)


def test_training_raises_likelihood(spark):
    df = frame(spark, texts(1, 150)).withColumn("train", F.lit(True))
    counts = hmm.count_tokens(df)
    vocab = hmm.vocabulary(counts)
    enc = hmm.encode(df, vocab).cache()
    m, last = hmm.first_guess(vocab, 3), -1e18
    for _ in range(4):
        m, ll = hmm.baum_welch_round(enc, m)
        assert ll >= last - 1e-3 * abs(ll)
        last = ll
    assert m.emit.sum(0) == pytest.approx(np.ones(3)) and m.move.sum(1) == pytest.approx(np.ones(3))


def test_scores_against_brute_force(spark):
    ts = texts(2, 60) + [None, "", "never seen words", "a b c"]
    df = frame(spark, ts).withColumn("learn", F.col("doc_id") < 50)
    full = {r.doc_id: r for r in hmm.hmm_scores(df, "learn").collect()}
    count = Counter(w for t in ts[:50] for w in hmm.tokens_of(raw(t)))
    n, v = sum(count.values()), len(count)
    for i, t in enumerate(ts):
        toks = hmm.tokens_of(raw(t))
        assert full[i].base_score == pytest.approx(sum(math.log10((count[w] + 0.5) / (n + 0.5 * (v + 1))) for w in toks))
        assert (full[i].n_tokens, full[i].n_known, full[i].train_tokens) == (len(toks), sum(count[w] > 0 for w in toks), n)
        assert full[i].score < 0
    few = {r.doc_id: r for r in hmm.hmm_scores(df, "learn", max_classes=4).collect()}  # most tokens share one class
    assert all(few[i].base_score == pytest.approx(full[i].base_score) for i in full)


def test_one_state_is_the_base(spark):
    """With one state and enough rounds the model is the smoothed base, whatever the classes."""
    df = frame(spark, texts(4, 40))
    for r in hmm.hmm_scores(df, states=1, rounds=1, max_classes=5).collect():
        assert r.score == pytest.approx(r.base_score, rel=0.02)


def test_hmm_on_awkward_rows(spark):
    assert hmm.hmm_scores(awkward(spark), "source is not null").count() == len(rows())
    assert hmm.hmm_scores(awkward(spark), "false").where("score is null or isnan(score)").count() == 0
    assert hmm.hmm_scores(empty(spark)).count() == 0


# 4 packing


def test_packing_is_lossless(spark):
    from pairforge import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    got = packing.pack_documents(awkward(spark), 256).collect()
    docs = {}
    for r in sorted(got, key=lambda r: (r.sequence_id, r.offset)):
        docs.setdefault((r.doc_id, r.doc_tokens), []).append(r)
    want = Counter((i, len(tok.encode(t or "", add_special_tokens=False).ids) + 1) for i, t, *_ in rows())
    assert Counter((r.doc_id, r.doc_tokens) for r in got if r.start == 0) == want
    for i, t, *_ in rows():
        ids = tok.encode(t or "", add_special_tokens=False).ids + [1]
        pieces = {r.start: r for r in docs[i, len(ids)]}
        at = 0
        while at < len(ids):
            r = pieces[at]
            part = struct.pack(f"<{r.length}I", *ids[at : at + r.length])
            assert bytes(r.token_ids) == part and r.ids_crc32 == zlib.crc32(part)
            at += r.length
    by = {}
    for r in got:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert sorted(by) == list(range(len(by)))
    for s, x in by.items():
        at = 0
        for o, n in sorted(x):
            assert o == at
            at += n
        assert at == 256 or s == len(by) - 1
    assert packing.pack_documents(empty(spark)).count() == 0


def test_hilbert_neighbours():
    cells = np.array(list(product(range(4), repeat=3)))
    h = packing.hilbert_index(cells, 2)
    assert sorted(h) == list(range(64))
    line = cells[np.argsort(h)]
    assert (np.abs(np.diff(line, axis=0)).sum(1) == 1).all()


def test_encoder_equals_tokenizer():
    from pairforge import _tokenizer_assets

    enc = packing.WordCachedEncoder(_tokenizer_assets.path("word_bpe_49k.json"), cap=50)
    odd = ["", "  ", "a\x1cb", "İΣ x", "é café it's don't", "<|endoftext|> y", "foo,bar. a.b., ... ,.,", "123 4,5. ½ ｆｕｌｌ 漢字, ß. ſt", LONG[:500], *texts(9, 40)]
    for lo in range(0, len(odd), 7):
        for t, e in zip(odd[lo : lo + 7], enc.encode_many(odd[lo : lo + 7])):
            assert e.tolist() == enc.tok.encode(t, add_special_tokens=False).ids, t


# 5 licences


def phrase_brute(text):
    low = raw(text).decode()
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in low)
    words, cur = [], ""
    for c in low + " ":
        if c in "abcdefghijklmnopqrstuvwxyz0123456789" or ord(c) > 127:
            cur += c
        elif cur:
            words.append(cur)
            cur = ""
    hits = [(i, lab) for lab, p in licenses.PHRASES for i in range(len(words)) if words[i : i + len(p.split())] == p.split()]
    return len(words), hits


def test_licences(spark):
    notice = licenses.NOTICES[0][1]
    ts = [
        "Released under the MIT License. And again: under the mit-license!", "Apache License, Version 2.0", "CC BY-NC 4.0 cc by nc", "apache license version", "K under the mit license K", "cc by ncK",
        notice.upper() + " x", notice.replace("free of charge ", "") + " y", " ".join(notice.split()[:6]), "licensed under the GNU General Public License, version 3.", None, "", LONG,
    ]
    got = {r.doc_id: r for r in licenses.scan_licenses(frame(spark, ts)).collect()}
    for i, t in enumerate(ts):
        n, hits = phrase_brute(t)
        r = got[i]
        assert (r.n_words, r.n_base) == (n, len(hits)), t
        assert (r.first_word, r.last_word) == ((min(hits)[0], max(hits)[0]) if hits else (None, None))
        assert r.base_labels == ",".join(sorted({x for _, x in hits}))
        assert set(filter(None, r.base_labels.split(","))) <= set(filter(None, r.labels.split(","))) and 0 <= r.score <= 1
    assert got[6].labels == "mit" and got[7].labels == "mit" and got[8].labels == "" and got[9].labels == "gpl-3"


def test_licences_on_awkward_rows(spark):
    assert licenses.scan_licenses(awkward(spark)).count() == len(rows())
    assert licenses.scan_licenses(empty(spark)).count() == 0


# 6 language


def test_language_held_out(spark, sf):
    got = language.op6_centroid_language(spark, sf).join(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id")
    r = got.where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0]
    assert r > 0.93


def test_language_on_awkward_rows(spark):
    docs = spark.createDataFrame([(i, t, "en" if i % 2 else "de") for i, t in enumerate(["the cat and the dog"] * 6 + ["der hund und die katze"] * 6)], "doc_id long, text string, lang string")
    m = language.fit_language(docs)
    got = language.identify_language(awkward(spark), m).collect()
    assert len(got) == len(rows())
    for r in got:
        t = {i: x for i, x, *_ in rows()}.get(r.doc_id)
        assert 0 <= r.score <= 1 and r.lang_pred in ("en", "de", "und")
        if r.doc_id in (3, 4, 5):
            assert r.lang_pred == "und" and not (t or "").strip()
    none = language.fit_language(empty(spark))
    assert {r.lang_pred for r in language.identify_language(awkward(spark), none).collect()} == {"und"}
    assert language.identify_language(empty(spark), m).count() == 0


# 7 repeats


def repeat_brute(ts, n):
    seen = Counter(t[i : i + n] for t in ts for i in range(len(t) - n + 1))
    out = []
    for t in ts:
        gone = [False] * len(t)
        for i in range(len(t) - n + 1):
            if seen[t[i : i + n]] > 1:
                gone[i : i + n] = [True] * n
        out.append(gone)
    return out


@pytest.mark.parametrize("hot,batch", [(4096, 1 << 18), (1, 1 << 18), (4096, 500)])
def test_repeats_against_brute_force(spark, hot, batch):
    rng = random.Random(6)
    shared = ["".join(rng.choice("abcd ") for _ in range(rng.randint(30, 120))) for _ in range(6)]
    ts = ["".join(rng.choice(shared) if rng.random() < 0.3 else rng.choice("abcdé\x00 ") for _ in range(rng.randint(1, 60))) for _ in range(60)]
    ts += [ts[0], ts[0], "", "aaaa" * 40, "short", "ab" * 100]
    data = [t.encode() for t in ts]
    got = {r.doc_id: r for r in suffixdedup.remove_repeats(frame(spark, ts), length=40, seed=16, hot=hot, batch=batch).collect()}
    for i, (t, gone) in enumerate(zip(data, repeat_brute(data, 40))):
        kept = bytes(c for c, g in zip(t, gone) if not g)
        runs = sum(g and not (j and gone[j - 1]) for j, g in enumerate(gone))
        assert (got[i].n_bytes, got[i].n_removed, got[i].n_spans) == (len(t), sum(gone), runs)
        assert bytes(got[i].kept) == kept and got[i].kept_sha256 == hashlib.sha256(kept).hexdigest()


def test_repeats_on_awkward_rows(spark):
    got = suffixdedup.remove_repeats(awkward(spark), length=20, seed=8)
    assert got.count() == len(rows())
    assert {r.doc_id for r in got.where("n_removed > 0").collect()} >= {1, 2, 7}
    assert suffixdedup.remove_repeats(empty(spark)).count() == 0


# 8 decontamination


def test_leaks_and_paraphrases(spark):
    rng = random.Random(8)
    vocab = ["".join(rng.choice("bcdfglmnprst") + rng.choice("aeiou") for _ in range(rng.randint(2, 4))) for _ in range(4000)]
    common = vocab[:40]

    def prose(n):
        return [rng.choice(common) if rng.random() < 0.45 else rng.choice(vocab) for _ in range(n)]

    items = [prose(rng.randint(15, 60)) for _ in range(40)]
    docs, gold = [], set()
    for d in range(300):
        w = prose(rng.randint(20, 400))
        if d < 80:
            it = list(items[d % 40])
            if d >= 40:  # every seventh word replaced
                it = [rng.choice(vocab) if j % 7 == 3 else x for j, x in enumerate(it)]
            at = rng.randint(0, len(w))
            w = w[:at] + it + w[at:]
            gold.add((d, d % 40))
        docs.append((d, " ".join(w).capitalize() + "."))
    docs += [(900, None), (901, ""), (902, "x")]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(items)] + [(99, None), (98, "")], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontam.find_leaks(df, bench).collect()}
    assert {g for g in gold if g[0] < 40} <= got
    assert len(gold & got) >= 0.95 * len(gold) and not got - gold
    blocks = {(r.doc_id, r.item_id) for r in decontam.find_leaks(df, bench, block=15).collect()}
    assert len(blocks & gold) >= 0.9 * len(gold) and not blocks - gold


def prose_of(rng, n, words):
    return [words[min(int(rng.paretovariate(0.6)), len(words)) - 1] for _ in range(n)]


def test_leaks_in_a_third_of_the_rows(spark):
    rng = random.Random(4)
    words = [f"w{i}" for i in range(3000)]
    items = [prose_of(rng, 36, words) for _ in range(10)]
    docs = [" ".join(prose_of(rng, 50, words)) for _ in range(800)] + [" ".join(items[0] + prose_of(rng, 6, words)) for _ in range(400)]
    bench = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(items)], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontam.find_leaks(frame(spark, docs), bench).collect()}
    assert {(d, 0) for d in range(800, 1200)} <= got


def test_verbatim_items_of_any_length(spark):
    rng = random.Random(6)
    words = [f"w{i}" for i in range(3000)]
    sizes = [5, 7, 10, 16, 17, 25, 33, 64, 65, 70, 150, 400, 1500, 2000]
    items = [prose_of(rng, n, words) for n in sizes]
    docs, want = [], set()
    for copy in range(4):
        for k, item in enumerate(items):
            around = prose_of(rng, 6000, words)
            at = rng.choice([0, 6000, rng.randrange(6000)])
            want.add((len(docs), k))
            docs.append(" ".join(around[:at] + item + around[at:]))
    bench = spark.createDataFrame([(i, " ".join(x)) for i, x in enumerate(items)], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontam.find_leaks(frame(spark, docs), bench).collect()}
    assert want <= got


def test_lcs():
    def slow(a, b):
        d = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                d[i + 1][j + 1] = d[i][j] + 1 if x == y and x else max(d[i][j + 1], d[i + 1][j])
        return d[-1][-1]

    rng = random.Random(2)
    for _ in range(200):
        a, b = ([rng.randrange(6) for _ in range(rng.randint(0, 30))] for _ in range(2))
        assert decontam.lcs(np.array(a, np.int32), b) == slow(a, b)


def test_leaks_on_awkward_rows(spark):
    bench = spark.createDataFrame([(1, "the quick brown fox jumps over the lazy dog near the old river bank today"), (2, None)], "item_id long, text string")
    assert {r.doc_id for r in decontam.find_leaks(awkward(spark), bench).collect()} == {1, 2}
    assert decontam.find_leaks(empty(spark), bench).count() == 0 and decontam.find_leaks(awkward(spark), bench.limit(0)).count() == 0


# 9 toxicity


@pytest.fixture(scope="module")
def tox(spark):
    rng = random.Random(4)
    bad = ["idiot", "moron", "pathetic", "worthless", "trash"]
    docs, labs = [], []
    for d in range(400):
        w = rng.choices(WORDS, k=40)
        y = int(d % 5 == 0)
        if y:
            for _ in range(4):
                w.insert(rng.randrange(len(w)), rng.choice(bad))
        docs.append((d, " ".join(w)))
        labs.append((d, 1, y))
    return toxicity.fit_toxicity(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(labs, "doc_id long, quality int, toxic int")), bad


def test_restoration(tox):
    model, bad = tox
    assert set(model.words) == set(bad)
    s = toxicity.Scorer(model)
    for t in ("you 1d10t", "such an i d i o t here", "m.o.r.o.n!", "iddiiioooot", "p@thet1c", "w0rthl3ss.", "tr-a-sh", "MORON", "«trash»"):
        assert s.score(t)[0] >= 0.5, t
    for t in (None, "", "lorem ipsum 2024", "call +1 (389) 555-5010", "a y o e", "lorem@ipsum.com", "sit1 amet"):
        assert s.score(t)[0] < 0.5, t


def test_toxicity_on_awkward_rows(spark, tox):
    model, _ = tox
    got = toxicity.score_toxicity(awkward(spark), model)
    assert got.count() == len(rows()) and got.where("score < 0 or score > 1 or score is null").count() == 0
    assert toxicity.score_toxicity(empty(spark), model).count() == 0
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert not toxicity.fit_toxicity(awkward(spark), none).words
    kept = toxicity.keep_nontoxic(awkward(spark), none)
    assert kept.columns == awkward(spark).columns and kept.count() == len(rows())


# 10 simhash


def simhash_brute(text, k=3):
    w = raw(text).lower().split()
    sh = [b" ".join(w[i : i + k]) for i in range(len(w) - k + 1)] or ([b" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(s, 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def component_brute(fps, ids, radius=2):
    lab = list(ids)
    while True:
        new = [min(lab[j] for j in range(len(fps)) if (fps[i] ^ fps[j]).bit_count() <= radius) for i in range(len(fps))]
        if new == lab:
            return lab
        lab = new


def test_fingerprints_and_spark_hash(spark):
    ts = [*texts(1, 20), "One", "Two words", None, "", " \t ", "É É É é", LONG]
    got = {r.doc_id: r.fp & (2**64 - 1) for r in simhash.fingerprints(frame(spark, ts)).collect()}
    assert got == {i: simhash_brute(t) for i, t in enumerate(ts)}
    assert spark.sql("select xxhash64('a b c')").first()[0] & (2**64 - 1) == xxhash.xxh64_intdigest(b"a b c", 42)


@pytest.mark.parametrize("limit", [20000, 3])
def test_links_against_brute_force(spark, limit):
    rng = random.Random(7)
    base = [rng.getrandbits(64) for _ in range(12)] + [rng.getrandbits(16) << 48 | 0x1234567 for _ in range(10)]
    fps = set(base)
    for b in base:
        for _ in range(14):
            x = b
            for i in rng.sample(range(64), rng.randint(1, 3)):
                x ^= 1 << i
            fps.add(x)
    fps = sorted(fps)
    signed = [f - 2**64 if f >= 2**63 else f for f in fps]
    got = [(r.a & (2**64 - 1), r.b & (2**64 - 1)) for r in simhash.near_links(spark.createDataFrame([(f,) for f in signed], "fp long"), group_limit=limit, all_pairs=True).collect()]
    want = {frozenset((a, b)) for i, a in enumerate(fps) for b in fps[:i] if (a ^ b).bit_count() <= 2}
    assert {frozenset(p) for p in got} == want and len(got) == len(want)


@pytest.mark.parametrize("radius,few", [(2, 2), (6, 3), (6, 16)])
def test_forest_has_the_same_components(spark, monkeypatch, radius, few):
    from pairforge.operators.components import connected_components

    rng = random.Random(11)
    fps = set()
    for b in [rng.getrandbits(64) for _ in range(15)]:
        for _ in range(25):
            x = b
            for i in rng.sample(range(64), rng.randint(0, radius + 1)):
                x ^= 1 << i
            fps.add(x)
    fps = sorted(fps)
    monkeypatch.setattr(simhash, "ALL_PAIRS_UP_TO", few)
    signed = {f - 2**64 if f >= 2**63 else f: f for f in fps}
    links = simhash.near_links(spark.createDataFrame([(f,) for f in signed], "fp long"), radius)
    got = {r.node: r.root for r in connected_components(links).collect()}
    want = component_brute([signed[s] for s in sorted(signed)], sorted(signed), radius)
    assert [got.get(s, s) for s in sorted(signed)] == want


def test_near_copies_of_whole_texts(spark):
    rng = random.Random(12)
    vocab = [f"w{i}" for i in range(3000)]
    docs, want = [], {}
    for g in range(40):
        base = rng.choices(vocab, k=rng.randint(120, 400))
        for c in range(1 + g % 4):
            w = list(base)
            for _ in range(c * len(w) // 200):  # far under a shingle similarity of 0.8
                w[rng.randrange(len(w))] = rng.choice(vocab)
            want[len(docs)] = len(docs) if c == 0 else want[len(docs) - 1]
            docs.append(" ".join(w) + ("  \n" if c == 2 else ""))
    got = {r.doc_id: r.component_id for r in simhash.near_copies(frame(spark, docs)).collect()}
    wrong = [i for i in want if got[i] != want[i]]
    assert len(wrong) <= 2 and not [i for i in wrong if got[i] < i and want[got[i]] != want[i]]


def jaccard_components(docs, k=5, least=0.8):
    sets = [{tuple(w[i : i + k]) for i in range(max(1, len(w) - k + 1))} for w in (d.split() for d in docs)]
    root = list(range(len(docs)))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, x in enumerate(sets):
        for j in range(i):
            y = sets[j]
            if min(len(x), len(y)) >= least * max(len(x), len(y)) and len(x & y) >= least * len(x | y):
                a, b = sorted((top(i), top(j)))
                root[b] = a
    return [top(i) for i in range(len(docs))]


def test_near_copies_of_one_base(spark):
    """Variants that reach 0.8 with their base but seldom with each other are one component."""
    rng = random.Random(3)
    base = [f"w{rng.randrange(10**6)}" for _ in range(200)]
    docs = []
    for v in range(2000):
        w = list(base)
        for p in rng.sample(range(5, 195), 4):
            w[p] = f"x{v}.{p}"
        docs.append(" ".join(w))
    docs.insert(1234, " ".join(base))
    got = simhash.near_copies(frame(spark, docs))
    assert {r.component_id for r in got.collect()} == {0} and got.count() == len(docs)


@pytest.mark.parametrize("few", [16, 2])
def test_near_copies_equal_brute_force(spark, monkeypatch, few):
    monkeypatch.setattr(simhash, "ALL_PAIRS_UP_TO", few)
    rng = random.Random(few)
    docs = []
    for g in range(12):
        base = [f"w{rng.randrange(5000)}" for _ in range(rng.choice([5, 9, 15, 40, 150, 400]))]
        for c in range(20):
            w = list(base)
            for _ in range(rng.randint(0, 2)):
                part = [f"v{rng.randrange(10**6)}" for _ in range(rng.randint(0, max(1, len(base) // 8)))]
                at = rng.choice([0, len(w), rng.randrange(len(w) + 1)])
                w[at : at + rng.choice([0, len(part)])] = part
            docs.append(" ".join(w))
    got = {r.doc_id: r.component_id for r in simhash.near_copies(frame(spark, docs)).collect()}
    assert [got[i] for i in range(len(docs))] == jaccard_components(docs)


def test_components_on_documents(spark):
    ts = texts(3, 80, 3, 12)
    ts += [t + " lorem" for t in ts[:30]] + ts[:10] + [None, "", "  "]
    got = {r.doc_id: r for r in simhash.simhash_components(frame(spark, ts)).collect()}
    fps = [simhash_brute(t) for t in ts]
    assert [got[i].component_id for i in range(len(ts))] == component_brute(fps, list(range(len(ts))))
    assert all(got[i].fingerprint == f"{f:016x}" for i, f in enumerate(fps))


def test_near_dedup_on_awkward_rows(spark):
    d = awkward(spark)
    assert simhash.simhash_components(d).count() == len(rows())
    kept = simhash.keep_one_per_component(d)
    assert kept.columns == d.columns
    ids = [r.doc_id for r in kept.collect()]
    assert 2 not in ids and ids.count(7) == 1 and 1 in ids and 3 in ids and 4 not in ids and ids.count(None) == 1
    assert simhash.simhash_components(empty(spark)).count() == 0 and simhash.keep_one_per_component(empty(spark)).count() == 0


def test_rows_without_an_id_stay(spark):
    item = "the quick brown fox jumps over the lazy dog near the old river bank today"
    ts = [(None, "one text of a row without an id"), (None, "and quite another text of such a row"), (None, "one text of a row without an id"), (None, f"so {item}"), (5, f"so {item} yes"), (5, "the same id but clean")]
    d = spark.createDataFrame(ts, "doc_id long, text string")
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    clean = [(r.doc_id, r.text) for r in decontam.keep_uncontaminated(d, bench).collect()]
    assert Counter(clean) == Counter(ts[:3] + ts[5:])
    kept = [(r.doc_id, r.text) for r in simhash.keep_one_per_component(d.where("doc_id is null")).collect()]
    assert Counter(kept) == Counter([ts[0], ts[1], ts[3]])


def test_gray_rank(spark):
    ranks = [r[0] for r in spark.range(16).select(simhash.gray_rank(F.col("id"))).collect()]
    line = sorted(range(16), key=lambda i: ranks[i])
    assert sorted(ranks) == list(range(16)) and all((a ^ b).bit_count() == 1 for a, b in zip(line, line[1:]))
