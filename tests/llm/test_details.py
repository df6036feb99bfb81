"""Details of the operators: clashing names, identity of rows, brute-force references."""

import itertools
import random
import time
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from pairforge.llm import decontam, language, licenses, linededup, simhash, suffixdedup, toxicity

ITEM = "the quick brown fox jumps over the lazy dog near the old river bank today"


def frame(spark, ts):
    return spark.createDataFrame(list(enumerate(ts)), "doc_id long, text string")


@pytest.mark.parametrize("stage", ["lines", "near", "leaks"])
def test_columns_of_any_name_pass_through(spark, stage):
    names = ["_d", "_k", "_t", "_gone", "_bad", "_keep", "keep", "key", "gone", "row_id", "row_key", "bad_id", "bad_key", "k", "h1", "item_id"]
    d = spark.createDataFrame([(1, "menu\nbody one", "a"), (1, "menu\nbody one", "b"), (2, f"menu\n{ITEM}", "c"), (None, None, None)], "doc_id long, text string, source string")
    d = d.withColumns({n: F.lit(n) for n in names})
    bench = spark.createDataFrame([(1, ITEM)], "item_id long, text string")
    out = {"lines": lambda: linededup.remove_boilerplate(d, 2).select(*d.columns), "near": lambda: simhash.keep_one_per_component(d), "leaks": lambda: decontam.keep_uncontaminated(d, bench)}[stage]()
    got = out.collect()
    assert out.columns == d.columns and all(r[n] == n for r in got for n in names)
    assert len(got) == {"lines": 4, "near": 3, "leaks": 3}[stage]




def test_licence_found_among_periodic_text(spark):
    isc = next(t for lab, t in licenses.NOTICES if lab == "isc")
    ts = [isc, "permission to use " * 20 + isc, isc + " permission to use" * 20, "permission to use " * 50, isc.replace("copy modify", "copy or even to modify")]
    got = {r.doc_id: r for r in licenses.scan_licenses(frame(spark, ts)).collect()}
    assert [got[i].labels for i in range(5)] == ["isc", "isc", "isc", "", "isc"] and got[1].score == 1.0


def grams_brute(text):
    words = "".join(c if c.isalpha() or ord(c) > 127 else " " for c in text.lower()).split()
    raw = (" " + " ".join(words) + " ").encode()
    return Counter(raw[i : i + n] for n in (1, 2, 3) for i in range(len(raw) - n + 1))


def bucket(gram):
    x = int.from_bytes(gram, "big") + len(gram)
    return (x * [0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D][len(gram) - 1] & 0xFFFFFFFF) >> 20


def test_language_against_brute_force(spark):
    rng = random.Random(5)
    words = {"en": "the cat and dog house water light green".split(), "de": "der hund und die katze wasser grün straße".split(), "fr": "le chien et la maison eau verte été".split()}
    docs = [(i, " ".join(rng.choices(words[lang], k=rng.randint(3, 30))), lang) for i, lang in enumerate(rng.choices(list(words), k=120))]
    m = language.fit_language(spark.createDataFrame(docs, "doc_id long, text string, lang string"))
    odd = ["²½ ①", "12 ..", "x", None, "", "été 12", "The CAT!"]
    got = [(r.lang_pred, r.score) for r in language.identify_language(frame(spark, [t for _, t, _ in docs] + odd), m).orderBy("doc_id").collect()]
    for (_, t, _), (lang, _) in zip(docs, got):
        v = np.zeros(language.BUCKETS)
        for g, n in grams_brute(t).items():
            v[bucket(g)] += n
        v = np.log1p(v) * m.idf
        cos = [float(v @ c) / np.linalg.norm(v) for c in m.centroids]
        assert lang == m.langs[int(np.argmax(cos))]
    assert [g[0] == "und" for g in got[len(docs) :]] == [True, True, False, True, True, False, False]
    assert sum(lang == g[0] for (_, _, lang), g in zip(docs, got)) >= 118


def test_language_sample_is_bounded_and_deals_with_repeats(spark):
    docs = spark.createDataFrame([(1, "the cat and the dog", "en")] * 300 + [(i, f"der hund {i} und die katze", "de") for i in range(300)], "doc_id long, text string, lang string").withColumn("n_bytes", F.lit(3))
    m = language.fit_language(docs, max_train=40)
    assert set(m.langs) == {"de", "en"}


def lattice_brute(token, lm):
    """Best score over all letter sequences of the token's lattice, and a sequence that reaches it."""
    runs = [len(list(g)) for _, g in itertools.groupby(token) for g in [list(g)] for _ in g]
    options, prev = [], ""
    for ch, run in zip(token, runs):
        repeat = toxicity.COST_REPEAT if run > 2 else toxicity.COST_DOUBLE
        if ch.isalpha():
            options.append([(ch, 0.0)] + [("", repeat)] * (ch == prev))
        else:
            o = [(c, toxicity.COST_LOOKALIKE) for c in toxicity.LOOKALIKES.get(ch, "")]
            o += [("", repeat)] * (ch == prev and ch in toxicity.LOOKALIKES)
            options.append(o + [("", toxicity.COST_DROP if not ch.isalnum() else toxicity.COST_UNKNOWN)])
        prev = ch
    scores = {}
    for way in itertools.product(*options):
        w = "".join(c for c, _ in way)
        s, text = sum(x for _, x in way), f"^^{w}$"
        s += sum(lm.logp(*text[i - 2 : i + 1]) for i in range(2, len(text)))
        scores[w] = max(s, scores.get(w, -1e300))
    return scores


def test_restoration_against_all_paths():
    lm = toxicity.CharModel({w: 5.0 for w in ("idiot", "moron", "trash", "sit", "amet", "dolor")})
    rng = random.Random(1)
    for _ in range(300):
        token = "".join(rng.choice("idotmrnsah104@$!.-") * rng.choice([1, 1, 1, 2, 3]) for _ in range(rng.randint(1, 6)))[:10]
        scores = lattice_brute(token, lm)
        assert scores[toxicity.restore(token, lm)] == pytest.approx(max(scores.values())), token


def test_restoration_takes_linear_time():
    lm = toxicity.CharModel({"idiot": 1.0})
    took = []
    for n in (20_000, 80_000):
        t = time.process_time()
        toxicity.restore("i1d0t!a4" * (n // 8), lm)
        took.append(time.process_time() - t)
    assert took[1] < 10 * took[0] + 0.5


def test_spaced_words_need_boundaries():
    s = toxicity.Scorer(toxicity.ToxicityModel(0.01, {"idiot": 0.9, "ass": 0.9, "fool": 0.9}, {"idiot": 9, "ass": 9, "fool": 9, "class": 9}))
    for t, hit in (("you i d i o t", True), ("a s s", True), ("c l a s s y", False), ("a i d i o t", True), ("f o o l i d i o t", True), ("x y z", False), ("i d i o t i c s", False)):
        assert (s.score(t)[0] >= 0.5) == hit, t


def test_toxicity_learns_from_all_labelled_rows(spark):
    ids = spark.range(30_000).withColumnRenamed("id", "doc_id")
    labels = ids.selectExpr("doc_id", "1 AS quality", "int(doc_id % 10 = 0) AS toxic")
    m = toxicity.fit_toxicity(ids.selectExpr("doc_id", "'lorem ipsum' AS text"), labels)
    assert not m.words and m.base == pytest.approx(3000.5 / 30_010)
    words = F.concat(F.lit("w"), F.translate(F.col("doc_id").cast("string"), "0123456789", "abcdefghij"))
    rare = ids.select("doc_id", F.concat_ws(" ", words, F.when(F.col("doc_id") % 10 == 0, F.lit("idiot Ünique")).otherwise(F.lit("sit")), words, F.lit("amet")).alias("text"))
    twice = rare.union(rare.withColumn("text", F.concat(F.lit("amet "), "text"))).withColumn("doc_id", F.row_number().over(Window.orderBy("doc_id", "text")).cast("long"))
    y = twice.select("doc_id", F.lit(1).alias("quality"), F.col("text").contains("idiot").cast("int").alias("toxic"))
    a, b = toxicity.fit_toxicity(twice, y), toxicity.fit_toxicity(twice, y, broadcast_rows=0)
    assert a == b and set(a.words) == {"idiot", "ünique"}
    assert a.base == pytest.approx(0.5 / (54_000 + 10))
    assert sum(n for t, n in a.trigrams.items() if t.startswith("^^" + toxicity.OTHER)) > 2 * 27_000  # all words that occur twice, also those beyond the 20,000 most frequent


def test_trigrams_give_the_character_model_of_words(spark):
    words = {"idiot": 3.0, "moron": 2.0, "straße": 5.0}
    t = toxicity._trigrams(spark.createDataFrame([(w, int(n)) for w, n in words.items()], "word string, n long"), set("abcdefghijklmnopqrstuvwxyz"))
    a, b = toxicity.CharModel(words), toxicity.CharModel({}, {r.t: float(r.n) for r in t.collect()})
    for x in ("^^i", "idi", "ot$", "oro", "aaa", "str", "tra"):
        assert a.logp(*x) == pytest.approx(b.logp(*x))


def test_texts_of_equal_crc_are_told_apart(spark):
    rng = random.Random(2)
    seen, pair = {}, None
    while pair is None:
        t = "".join(rng.choice("abcdefgh ") for _ in range(8))
        c = zlib.crc32(t.encode())
        if c in seen and seen[c] != t:
            pair = seen[c], t
        seen[c] = t
    tail = "".join(rng.choice("abcdefghij ") for _ in range(300))
    repeated, other = pair[0] + tail, pair[1] + tail  # a common tail keeps the sums equal
    assert zlib.crc32(repeated.encode()) == zlib.crc32(other.encode())
    ts = [repeated, repeated, pair[1] + "Z" + tail[:150], other[:150]]
    d = spark.createDataFrame([(None, t) for t in ts], "doc_id long, text string")
    got = Counter((r.n_bytes, r.n_removed) for r in suffixdedup.remove_repeats(d).collect())
    assert got == Counter([(308, 308), (308, 308), (159, 0), (150, 0)])


def test_hot_seed_is_split_to_the_end(spark):
    """Many contexts round one seed, some of which repeat in part."""
    rng = random.Random(9)
    core = "".join(rng.choice("klmnop") for _ in range(20))
    ts = ["".join(rng.choice("ab") for _ in range(30)) + core + "".join(rng.choice("ab") for _ in range(30)) for _ in range(400)]
    ts += [t[10:60] + "x" for t in ts[:40]]
    data = [t.encode() for t in ts]
    seen = Counter(t[i : i + 40] for t in data for i in range(len(t) - 39))
    want = []
    for t in data:
        gone = np.zeros(len(t), bool)
        for i in range(len(t) - 39):
            if seen[t[i : i + 40]] > 1:
                gone[i : i + 40] = True
        want.append(int(gone.sum()))
    for hot in (3, 4096):
        got = {r.doc_id: r.n_removed for r in suffixdedup.remove_repeats(frame(spark, ts), length=40, seed=16, hot=hot).collect()}
        assert [got[i] for i in range(len(ts))] == want


def test_long_list_costs_little_more_than_its_length():
    rng = np.random.default_rng(3)
    base = int(rng.integers(0, 2**63))
    fps = {base}
    for _ in range(6):
        fps |= {f ^ (1 << int(b)) for f in list(fps)[:800] for b in rng.integers(0, 20, 6)}
    x = np.array(sorted(fps), np.uint64)
    x = x[np.argsort(simhash._gray_rank(x))]
    a, b = simhash.forest(x, 2)
    assert len(a) < len(x) and (np.bitwise_count(x[a] ^ x[b]) <= 2).all()
    root = list(range(len(x)))

    def top(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for i, j in zip(a.tolist(), b.tolist()):
        root[top(i)] = top(j)
    for i in range(len(x)):
        for j in np.flatnonzero(np.bitwise_count(x ^ x[i]) <= 2).tolist():
            assert top(i) == top(j)


def test_every_split_bounds_the_lists():
    for radius in (2, 3, 6):
        cover = simhash.Cover(radius)
        tag = cover.tags()[0]
        while parts := cover.parts(tag):
            assert len({int(p) for p in parts}) == radius + 1 and not any(int(p) & int(cover.mask(tag)) for p in parts)
            tag = cover.child(tag, 0)
        assert 64 - int(cover.mask(tag)).bit_count() <= radius


def test_near_copies_of_one_word_set(spark):
    """Texts of the same words in other orders: those alike are linked, families stay apart."""
    rng = random.Random(4)
    words = [f"w{i}" for i in range(150)]
    docs = []
    for _ in range(2):
        order = rng.sample(words, len(words))
        for _ in range(20):
            w = list(order)
            i = rng.randrange(140)
            w[i], w[i + 1] = w[i + 1], w[i]
            docs.append(" ".join(w))
    got = {r.doc_id: r.component_id for r in simhash.near_copies(frame(spark, docs)).collect()}
    assert [got[i] for i in range(40)] == [0] * 20 + [20] * 20


def test_leaks_against_brute_force_subsequences(spark):
    rng = random.Random(7)
    words = [f"w{i}" for i in range(800)]
    items = [[rng.choice(words) for _ in range(rng.randint(12, 40))] for _ in range(15)]
    docs = []
    for d in range(120):
        w = [rng.choice(words) for _ in range(rng.randint(0, 90))]
        it = [x if rng.random() > rng.choice([0, 0.1, 0.15, 0.4]) else rng.choice(words) for x in items[d % 15]]
        at = rng.randint(0, len(w))
        docs.append(w[:at] + it + w[at:] if d % 3 else w)

    def common(a, b):
        row = [0] * (len(b) + 1)
        for x in a:
            last = 0
            for j, y in enumerate(b):
                keep = row[j + 1]
                row[j + 1] = last + 1 if x == y else max(row[j + 1], row[j])
                last = keep
        return row[-1]

    want = {(d, k) for d, w in enumerate(docs) for k, it in enumerate(items) if any(common(it, w[lo : lo + 2 * len(it)]) >= 0.8 * len(it) for lo in range(0, max(1, len(w) - len(it) + 1), 4))}
    bench = spark.createDataFrame([(k, " ".join(x)) for k, x in enumerate(items)], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in decontam.find_leaks(frame(spark, [" ".join(w) for w in docs]), bench).collect()}
    assert len(want) > 50 and len(want & got) >= 0.95 * len(want)
    assert all(common(items[k], docs[d]) >= 0.6 * len(items[k]) for d, k in got)


def test_leak_of_an_item_made_of_common_words(spark):
    rng = random.Random(3)
    common = [f"c{i}" for i in range(12)]
    docs = [" ".join(rng.choices(common, k=60)) for _ in range(3000)]
    item = "c1 c5 c9 c2 c2 c7 c11 c0 c4 c8 c3 c10 c6 c6 c1 c9"
    docs.append(f"{docs[0]} {item} {docs[1]}")
    bench = spark.createDataFrame([(1, item), (2, "quite another item of rarer words to read")], "item_id long, text string")
    assert (3000, 1) in {(r.doc_id, r.item_id) for r in decontam.find_leaks(frame(spark, docs), bench).collect()}
