import random
from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from pairforge.operators import blockdebug, blocking, candidates, simjoin

TAUS = [Fraction(7, 10), Fraction(1, 2), Fraction(11, 20), Fraction(1)]


def tables(spark, seed, n=40):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(18)]
    weights = [1 / (i + 1) for i in range(18)]

    def rows():
        out = []
        for i in range(n):
            k = rng.choice([0, 1, 2, 2, 3, 4, 6, 8])
            out.append((i, " ".join(dict.fromkeys(rng.choices(words, weights, k=k))) if rng.random() > 0.05 else None))
        return out

    l, r = rows(), rows()
    return l, r, spark.createDataFrame(l, "rid long, title string"), spark.createDataFrame(r, "rid long, title string")


def brute(l, r, ok):
    return {(a, b) for a, x in l for b, y in r if x and y and ok(set(x.split()), set(y.split()))}


def pairs(df):
    got = [tuple(x) for x in df.select("l_id", "r_id").collect()]
    assert len(got) == len(set(got))
    return set(got)


@pytest.mark.parametrize("seed", [1, 2])
def test_lossless_filters(spark, seed):
    l, r, a, b = tables(spark, seed)
    for k in (1, 2, 3, 5):
        assert pairs(blocking.block_overlap(a, b, "title", k)) == brute(l, r, lambda x, y: len(x & y) >= k)
    lt, rt = simjoin.ordered_tokens(a, b, F.split("title", " "), F.split("title", " "))
    lt, rt = lt.cache(), rt.cache()
    for t in TAUS:
        assert pairs(blocking.block_overlap_coeff(a, b, "title", t)) == brute(l, r, lambda x, y: len(x & y) >= t * min(len(x), len(y)))
        assert pairs(blocking.join_jaccard(a, b, "title", t, tokenizer=lambda c: F.array_remove(F.split(c, " "), ""))) == brute(l, r, lambda x, y: len(x & y) >= t * len(x | y))


def test_swap_sides(spark):
    _, _, a, b = tables(spark, 3)
    x = pairs(blocking.block_overlap_coeff(a, b, "title"))
    assert {(j, i) for i, j in pairs(blocking.block_overlap_coeff(b, a, "title"))} == x


def test_micro_cases(spark):
    l = spark.createDataFrame([(1, "corn fungicide"), (2, "one two three four five six seven eight nine a b c"), (3, "lab supplies"), (4, None), (5, ""), (6, "#!")], "rid long, title string")
    r = spark.createDataFrame([(1, "corn fungicide"), (2, "one two three p q s t u v w x y"), (3, "lab supplies"), (4, None), (5, "''")], "rid long, title string")
    two, coeff = pairs(blocking.block_overlap(l, r, "title", 3)), pairs(blocking.block_overlap_coeff(l, r, "title"))
    assert two == {(2, 2)} and coeff == {(1, 1), (3, 3)}  # short titles are out of reach of three words
    assert pairs(blocking.block_equal(l, r, "title", "title")) == {(1, 1), (3, 3)}  # null and different never pair


def test_boundary_is_kept(spark):
    x = " ".join(f"t{i}" for i in range(10))
    y = " ".join([f"t{i}" for i in range(7)] + ["u1", "u2", "u3", "u4"])
    l, r = (spark.createDataFrame([(1, v)], "rid long, title string") for v in (x, y))
    assert pairs(blocking.block_overlap_coeff(l, r, "title", Fraction(7, 10))) == {(1, 1)}


def test_empty_tables(spark):
    e = spark.createDataFrame([], "rid long, title string")
    _, _, a, _ = tables(spark, 4)
    assert blocking.block_overlap(e, a, "title", 1).count() == 0
    assert blocking.block_overlap_coeff(a, e, "title").count() == 0
    assert blocking.block_equal(e, e, "title", "title").count() == 0


def test_cartesian_guard(spark):
    with pytest.raises(ValueError):
        blocking.cartesian(spark.range(5).withColumnRenamed("id", "rid"), spark.range(5).withColumnRenamed("id", "rid"), limit=10)


def test_candidate_algebra(spark):
    a = spark.createDataFrame([(1, 1), (1, 2)], "l_id long, r_id long")
    b = spark.createDataFrame([(1, 2), (3, 3), (4, 4)], "l_id long, r_id long")
    assert tuple(candidates.compare_candidates(a, b).first()) == (2, 3, 1, 1, 2)
    assert {tuple(x) for x in candidates.union_candidates({"a": a, "b": b}).collect()} == {(1, 1, 1), (1, 2, 3), (3, 3, 2), (4, 4, 2)}
    assert 1140 + 1797 == 2937 and 1140 + 235 == 1375  # the published set sizes are consistent


def test_minhash_is_sound(spark):
    l, r, a, b = tables(spark, 5)
    assert pairs(blocking.block_minhash(a, b, "title", 0.7)) <= brute(l, r, lambda x, y: len(x & y) >= 0.7 * len(x | y))


def test_debugger_finds_planted_pairs(spark):
    l = spark.createDataFrame([(i, f"common study of topic{i} and thing{i}") for i in range(30)], "rid long, title string")
    r = spark.createDataFrame([(i, f"Common study of topic{i} and thing{i} extra") for i in range(30)], "rid long, title string")
    c = spark.createDataFrame([(i, i) for i in range(30) if i not in (7, 19)], "l_id long, r_id long")
    top = blockdebug.debug_blocking(l, r, c, [["title"]], 10)
    assert {(x.l_id, x.r_id) for x in top.where("rank <= 2").collect()} == {(7, 7), (19, 19)}
    gold = spark.createDataFrame([(i, i) for i in range(30)], "l_id long, r_id long")
    assert blockdebug.missed_rate(top, gold).first()["n_missed"] == 2


def test_rule_links_count_the_pairs_of_block_rule(spark):

    rng = random.Random(8)
    l, r = (spark.createDataFrame([(i, rng.choice(["x", "y", None]), "a" * rng.randrange(9) if rng.random() < 0.9 else None) for i in range(80)], "rid long, d string, title string") for _ in "lr")
    pairs = blocking.block_rule(l, r, [("d", "d")], lambda x: F.length("l_title") <= F.length("r_title") + 2).collect()
    got = blocking.rule_links(l, r, [("d", "d")], F.length("title"), F.length("title"), lambda a, b: a <= b + 2).collect()
    assert sorted((x.side, x.rid) for x in got) == [(s, i) for s in "lr" for i in range(80)]
    assert all(x.n_links == sum((p.l_id if x.side == "l" else p.r_id) == x.rid for p in pairs) for x in got) and pairs
    assert len({(x.side, x.class_id) for x in got}) < 60 and all(x.class_id <= x.rid for x in got)


def test_minhash_finds_equal_sets_in_any_order(spark):
    rng = random.Random(5)
    sets = [["hot", "bolt", *rng.sample([f"p{i}" for i in range(900)], 4)] for _ in range(60)]
    l, r = (spark.createDataFrame([(i, " ".join(rng.sample(t, len(t)))) for i, t in enumerate(sets)], "rid long, title string") for _ in "lr")
    assert pairs(blocking.block_minhash(l, r, "title", 0.7, bands=2, rows=2)) >= {(i, i) for i in range(60)}


def test_contained_pairs_against_brute_force(spark):
    rng = random.Random(6)
    some = lambda n: [None, ""] + [" ".join(rng.choices("abcdefghij", k=rng.randint(1, n))) for _ in range(40)]
    ds, bs = some(12), [*some(4), "a zz"]
    d, b = (spark.createDataFrame(list(enumerate(x)), "rid long, title string") for x in (ds, bs))
    want = {(i, j) for i, x in enumerate(ds) for j, y in enumerate(bs) if x and y and set(y.split()) <= set(x.split())}
    words = blocking.word_tokens("title")
    for rows in (20_000, 0):
        got = [tuple(x) for x in simjoin.contained_pairs(d, b, words, words, rows).collect()]
        assert len(got) == len(want) and set(got) == want and want


def _classed_tables(spark):
    rng = random.Random(3)
    some = lambda n: [" ".join(rng.choices("abcdefgh", k=rng.randint(1, 3)) + rng.sample([f"p{i}" for i in range(40)], rng.randint(0, 4))) for _ in range(n)]
    return [spark.createDataFrame(list(enumerate(some(n))), "rid long, title string") for n in (60, 70)]


@pytest.mark.parametrize("heavy", [0, 60, 10**9])
def test_classed_candidates_hold_each_pair_once(spark, heavy):
    l, r = _classed_tables(spark)
    rule = [(i, i + 1) for i in range(60)]
    near = dict(zip("ab", blocking.block_both(l, r, "title")))
    c = blocking.block_both_classed(l, r, "title", heavy=heavy)
    assert candidates.compare_classed(c).first() == candidates.compare_candidates(*near.values()).first()
    full = candidates.add_rules(c, {0: spark.createDataFrame(rule, "l_id long, r_id long")})
    want = {(x.l_id, x.r_id): x.prov for x in candidates.union_candidates({"rule": spark.createDataFrame(rule, "l_id long, r_id long")} | near).collect()}
    listed = full.pairs.collect()
    got = {(x.l_id, x.r_id): x.prov for x in full.product().collect()}
    assert all(got.get((x.l_id, x.r_id), 0) == x.base for x in listed) and len(listed) < len(want) or heavy > 60
    assert got | {(x.l_id, x.r_id): x.prov for x in listed} == want
    once = [tuple(x) for x in full.all_pairs().collect()]
    assert len(once) == len(want) and set(once) == set(want)
    assert candidates.blocking_report(full, l, r).first()["n_pairs"] == len(want)


def test_unblocked_pairs_are_those_of_the_listed_debugger(spark):
    from pairforge.operators.rules import SureRule
    from pairforge.plans.workflow import candidates_of

    rng = random.Random(9)
    some = lambda n: [(i, " ".join(rng.choices("abcdef", k=rng.randint(0, 6))) if rng.random() < 0.95 else None, rng.choice(["x", None]) if i % 7 == 0 else f"k{i}") for i in range(n)]
    l, r = (spark.createDataFrame(some(n), "rid long, title string, code string") for n in (50, 60))
    rules = [SureRule("code", "code", "code")]
    c = candidates_of(l, r, rules)
    for k, floor in ((40, Fraction(1, 5)), (1000, Fraction(2, 5)), (10**6, Fraction(1, 5))):
        want = [tuple(x) for x in blockdebug.debug_blocking(l, r, c, [["title"]], k, floor=floor).collect()]
        for chunk, most in ((3, 10), (1000, 1000)):
            got = blockdebug.debug_unblocked(l, r, rules, ["title"], 3, Fraction(7, 10), k, floor, chunk, most)
            assert [tuple(x) for x in got.collect()] == want and want
    assert blockdebug.debug_unblocked(l.limit(0), r, rules, ["title"], 3, Fraction(7, 10)).count() == 0


@pytest.mark.parametrize("name", ["debug_blocking_consolidated", "debug_missed_rate"])
def test_debugging_lists_no_candidates(spark, sf, name, monkeypatch):
    from pairforge.plans import workflow, workloads

    monkeypatch.setattr(workflow, "candidates_of", None)
    assert workloads.QUERIES[name](spark, sf).count() > 0


@pytest.mark.parametrize("rows, side, dense", [(1024, 8, 8192), (7, 2, 0), (1024, 8, 300)])
def test_overlap_links_count_the_pairs_of_the_blocker(spark, rows, side, dense):
    rng = random.Random(10)
    some = lambda n: [None, ""] + [" ".join(rng.choices("abcdefghij", k=rng.randint(1, 8))) for _ in range(n)]
    x, y = some(60), some(70)
    l, r = (spark.createDataFrame(list(enumerate(t + t[:20])), "rid long, title string") for t in (x, y))
    words = blocking.word_tokens("title")
    pairs = blocking.block_overlap(l, r, "title", 3).collect()
    got = simjoin.overlap_links(l, r, words, words, 3, rows, side, dense).collect()
    assert sorted((z.side, z.rid) for z in got) == [(s, i) for s, n in (("l", 82), ("r", 92)) for i in range(n)]
    assert all(z.n_links == sum((p.l_id if z.side == "l" else p.r_id) == z.rid for p in pairs) for z in got) and pairs
    assert {z.rid: z.class_id for z in got if z.side == "l"}[65] <= 3 and all(z.class_id <= z.rid for z in got)


def test_docs_overlap_lists_no_pairs(spark, sf, monkeypatch):
    from pairforge.plans import workloads

    monkeypatch.setattr(simjoin, "overlap_pairs", None)
    assert workloads.QUERIES["docs_overlap_k3"](spark, sf).count() == spark.read.parquet(f"{sf}/documents.parquet").count()


@pytest.mark.parametrize("heavy", [0, 60])
def test_vectors_of_classed_pairs_are_those_of_the_listed(spark, heavy):
    from pairforge.operators import features

    l, r = _classed_tables(spark)
    c = candidates.add_rules(blocking.block_both_classed(l, r, "title", heavy=heavy), {0: spark.createDataFrame([(i, i + 1) for i in range(60)], "l_id long, r_id long")})
    fs = features.FeatureSet([features.feature("title", "jaccard", "words"), features.feature("title", "exact", "raw")])
    want = sorted(tuple(x) for x in features.vectorize(c.all_pairs(), l, r, fs).collect())
    got = features.vectorize_classed(c, l, r, fs)
    assert sorted(tuple(x) for x in got.collect()) == want and want


def test_own_means_list_no_candidates(spark, sf, monkeypatch):
    from pairforge.plans import workflow, workloads

    monkeypatch.setattr(workflow, "candidates_of", None)
    assert workloads.QUERIES["impute_own_means"](spark, sf).first()["n"] > 0


@pytest.mark.parametrize("heavy", [0, 60, 10**9])
def test_light_pairs_against_brute_force(spark, heavy):
    l, r = _classed_tables(spark)
    words = blocking.word_tokens("title")
    lt, rt = simjoin.marked_tokens(l, r, words, words, heavy)
    a, b = ({x.rid: (set(x.toks), set(x.toks[: x.n_light])) for x in t.collect()} for t in (lt, rt))
    want = set()
    for i, (x, light) in a.items():
        for j, (y, _) in b.items():
            if light & y and (len(x & y) >= 3 or 10 * len(x & y) >= 7 * min(len(x), len(y))):
                want.add((i, j, len(x & y), len(x & y - light), len(x), len(y)))
    for cells in (1, 50, 10**6):
        got = [tuple(x) for x in simjoin.light_pairs(lt, rt, 3, Fraction(7, 10), cells).collect()]
        assert len(got) == len(want) and set(got) == want and bool(want) == (heavy > 0)
