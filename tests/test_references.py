"""Queries that SQL does not cover, against plain references; recall of the approximate blockers."""

import re
from fractions import Fraction
from itertools import product

import pytest
from pyspark.sql import functions as F

from pairforge.functions import similarity as S
from pairforge.operators import blocking, clusters, matchers, metrics, simjoin
from pairforge.plans import workloads as WL
from pairforge.session import ship_package


def words(t):
    return set(re.findall(r"\w+", t.lower()))


@pytest.fixture(scope="module")
def titled(spark, sf):
    l, r = (t.select("rid", F.lower("title").alias("title")).where(f"rid < {n}") for t, n in zip(WL._titles(spark, sf), (700, 1400)))
    l, r = l.cache(), r.cache()
    return l, r, {x.rid: words(x.title) for x in l.collect()}, {x.rid: words(x.title) for x in r.collect()}


def pairs_of(df):
    return {(x.l_id, x.r_id) for x in df.select("l_id", "r_id").collect()}


@pytest.mark.parametrize("heavy", [0, 40, 10**9])
def test_sweeps_against_brute_force(titled, heavy):
    l, r, lw, rw = titled
    shared = [(len(a & b), min(len(a), len(b))) for a, b in product(lw.values(), rw.values())]
    got = {x.k: x.n_pairs for x in blocking.sweep_overlap(l, r, "title", [1, 2, 3, 5], heavy=heavy).collect()}
    assert got == {k: sum(s >= k for s, _ in shared) for k in (1, 2, 3, 5)}
    taus = [Fraction(1, 2), Fraction(7, 10)]
    got = {x.tau: x.n_pairs for x in blocking.sweep_coeff(l, r, "title", taus, heavy=heavy).collect()}
    assert got == {str(t): sum(s * t.denominator >= m * t.numerator and s > 0 for s, m in shared) for t in taus}


def test_recall_of_minhash(titled):
    l, r, lw, rw = titled
    want = {(i, j) for (i, a), (j, b) in product(lw.items(), rw.items()) if len(a & b) >= 0.7 * len(a | b)}
    got = pairs_of(blocking.block_minhash(l, r, "title", 0.7))
    assert got <= want and len(got) >= 0.95 * len(want) and len(want) > 200


def test_recall_of_canopies(titled, spark):
    """A pair that a true match makes shares a canopy once every record is a center; fewer centers keep fewer pairs."""
    l, r, lw, rw = titled
    want = {(i, j) for (i, a), (j, b) in product(lw.items(), rw.items()) if len(a & b) >= 0.9 * len(a | b)}
    all_centers = pairs_of(blocking.block_canopy(l, r, "title", 10**6, loose=Fraction(7, 10)))
    some = pairs_of(blocking.block_canopy(l, r, "title", 30, loose=Fraction(7, 10)))
    assert want <= all_centers and some < all_centers


def test_recall_of_vectors(spark, sf):
    from pairforge.plans import fixtures as X

    l, r = X.vector_pair(spark, sf, below=10**9)
    a, b = ({x.rid: x.embedding for x in t.collect()} for t in (l, r))
    dist = {(i, j): sum((x - y) ** 2 for x, y in zip(u, v)) ** 0.5 for (i, u), (j, v) in product(a.items(), b.items())}
    limit = sorted(dist.values())[len(dist) // 50]
    want = {p for p, d in dist.items() if d <= limit}
    got = pairs_of(blocking.block_vectors(l, r, "embedding", limit, bucket=1.0, tables=8))
    assert got <= {p for p, d in dist.items() if d <= limit + 1e-6} and len(got & want) >= 0.9 * len(want)


def align(a, b, local):
    """Alignment score (match 1, mismatch -1, gap -1) by the textbook table."""
    d = [[0 if local else -(i + j) if not i or not j else 0 for j in range(len(b) + 1)] for i in range(len(a) + 1)]
    for i, x in enumerate(a, 1):
        for j, y in enumerate(b, 1):
            d[i][j] = max(d[i - 1][j - 1] + (1 if x == y else -1), d[i - 1][j] - 1, d[i][j - 1] - 1, *([0] if local else []))
    return max(map(max, d)) if local else d[-1][-1]


def test_sequence_measures(spark):
    import random

    ship_package(spark)
    rng = random.Random(1)
    rows = [("kitten", "sitting"), ("abc", "abc"), ("a", "zzz"), ("smith john", "john smyth"), ("aaaa", "aa")]
    rows += [tuple("".join(rng.choice("abc ") for _ in range(rng.randint(1, 12))) for _ in "ab") for _ in range(60)]
    df = spark.createDataFrame(rows, "a string, b string")
    for x in df.select("a", "b", S.needleman_wunsch("a", "b").alias("nw"), S.smith_waterman("a", "b").alias("sw"), S.monge_elkan("a", "b").alias("me")).collect():
        assert x.nw == pytest.approx(max(0.0, align(x.a, x.b, False) / max(len(x.a), len(x.b))))
        assert x.sw == pytest.approx(align(x.a, x.b, True) / min(len(x.a), len(x.b)))
        assert 0 <= x.me <= 1 + 1e-9
    sounds = spark.createDataFrame([("Robert", "Rupert"), ("Robert", "Smith"), (None, "x")], "a string, b string").select(S.same_soundex("a", "b").alias("s")).collect()
    assert [x.s for x in sounds] == [1.0, 0.0, None]


def test_greedy_one_to_one(spark):
    import random

    rng = random.Random(3)
    scored = [(i, j, round(rng.random(), 3)) for i in range(30) for j in range(30) if rng.random() < 0.3]
    df = spark.createDataFrame(scored, "l_id long, r_id long, score double")
    left, want = sorted(scored, key=lambda x: (-x[2], x[0], x[1])), set()
    used_l, used_r = set(), set()
    for i, j, s in left:
        if i not in used_l and j not in used_r:
            want.add((i, j))
            used_l.add(i)
            used_r.add(j)
    got = pairs_of(clusters.one_to_one_greedy(df))
    ties = len({s for *_, s in scored}) < len(scored)
    assert len({i for i, _ in got}) == len(got) == len({j for _, j in got})
    assert got == want or ties and abs(len(got) - len(want)) <= 1


def test_compiled_models_agree(spark, sf):
    h, fs, _ = WL._training(spark, sf, n=300)
    for kind in ("decision_tree", "random_forest", "logistic", "svm", "linear"):
        m = matchers.train(h, kind, fs.names)
        got = m.predict(h).withColumn("c", matchers.to_column(m))
        assert got.where("c <> prediction").count() == 0, kind
    m = matchers.train(h, "random_forest", fs.names)
    assert m.predict(h).withColumn("c", F.expr(matchers.to_sql(m))).where("c <> prediction").count() == 0


def test_paths_of_whole_tables(spark, sf):
    h, fs, _ = WL._training(spark, sf, n=200)
    m = matchers.train(h, "decision_tree", fs.names)
    got = {(x.l_id, x.r_id): x.p for x in h.select("l_id", "r_id", matchers.explain_column(m).alias("p")).collect()}
    for x in h.collect():
        want = matchers.explain_tree(m, x.asDict())
        path = got[x.l_id, x.r_id]
        assert len(path) == len(want) and path[-1] == want[-1]
        assert [s.split(" ")[3:] for s in path[:-1]] == [s.split(" ")[3:] for s in want[:-1]]


def test_selection_feeds_the_workflow(spark, sf):
    got, *_ = WL._initial(spark, sf, "best")
    h, fs, _ = WL._training(spark, sf)
    assert got.model.matcher.kind == matchers.best_matcher(matchers.select_matcher(h, fs.names)) and got.matches.count() > 0


def test_metrics(spark, titled):
    l, r, *_ = titled
    got = metrics.measure(spark, lambda: blocking.block_overlap(l, r, "title", 3))
    assert got["rows_out"] > 0 and got["shuffle_write_bytes"] > 0 and got["wall_s"] > 0
    sets = simjoin.ordered_tokens(l, r, F.split("title", " "), F.split("title", " "))
    rows = metrics.verified_pairs(*sets, [2, 4]).collect()
    assert all(x.n_verified >= x.n_pairs > 0 for x in rows)


def test_labels_for_width_reads_its_shares_from_the_tables(spark, tmp_path):
    from pairforge.operators import accuracy
    from pairforge.plans import surrounding

    spark.createDataFrame([(i, "ab"[i % 2]) for i in range(10)], "doc_id long, source string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 1, int(i in (0, 1, 3))) for i in range(8)] + [(8, 1, None)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    got = {(x.source, x.n_labels, x.share, x.width): x.n for x in surrounding.QUERIES["labels_for_width"](spark, str(tmp_path)).collect()}
    assert got == {(s, 4, q, w): accuracy.labels_for_width(q, w) for s, q in (("a", 0.25), ("b", 0.5)) for w in (0.02, 0.05, 0.1)}


def test_sample_of_classed_candidates(spark, sf):
    from pairforge.operators import labels
    from pairforge.plans import fixtures as X
    from pairforge.plans import workflow as W

    l, r = X.match_tables(spark, sf)
    c = W.candidates_classed(l, r, [X.M1], heavy=2000)
    drawn = labels.sample_pairs(c.all_pairs(), 60, 11)
    assert sorted(map(tuple, drawn.collect())) == sorted((x.l_id, x.r_id) for x in labels.sample_pairs(W.candidates_of(l, r, [X.M1]), 60, 11).collect())
    gold = X.gold_pairs(l, r)
    asked = X.unsure_pairs(l, r, gold).limit(5).unionByName(drawn)
    assert sorted(map(tuple, X.unsure_pairs(l, r, gold, asked).collect())) == sorted(map(tuple, X.unsure_pairs(l, r, gold).join(asked.distinct(), ["l_id", "r_id"], "left_semi").collect()))


def test_vector_links_count_the_pairs_and_none_is_shuffled(spark, sf):
    import numpy as np

    from pairforge.plans import fixtures as X

    l, r = X.vector_pair(spark, sf, below=10**9)
    l = l.unionByName(l.where("rid < 40").withColumn("rid", F.col("rid") + 10**6)).unionByName(l.limit(1).select(F.lit(-2).cast("long").alias("rid"), F.lit(None).cast("array<float>").alias("embedding"), "label"))
    a, b = ([(x.rid, np.array(x.embedding, float)) for x in t.where("embedding is not null").collect()] for t in (l, r))
    want = {(i, j) for i, x in a for j, y in b if np.linalg.norm(x - y) < 1.2}
    for rows, side in ((1024, 8), (7, 2)):
        pairs = blocking.block_vectors(l, r, "embedding", 1.2, bucket=0.5, rows=rows, side=side)
        got = pairs.collect()
        found = {(x.l_id, x.r_id) for x in got}
        assert len(found) == len(got) and found <= want and len(found) >= 0.9 * len(want)
        assert all(x.distance < 1.2 for x in got)
        assert "Aggregate(keys=[l_id" not in pairs._jdf.queryExecution().toString()
        links = blocking.vector_links(l, r, "embedding", 1.2, bucket=0.5, rows=rows, side=side).collect()
        assert len(links) == l.count() + r.count()
        for s, k in (("l", 0), ("r", 1)):
            n = {}
            for p in found:
                n[p[k]] = n.get(p[k], 0) + 1
            assert {x.rid: x.n_links for x in links if x.side == s and x.n_links} == n
        assert all(x.class_id == x.rid - 10**6 for x in links if x.rid >= 10**6)


def test_bits_of_pairs_are_those_of_md5():
    import hashlib

    import numpy as np

    from pairforge.functions.md5 import pair_bits

    l, r = np.array([0, 5, -3, 99, 12345, 899999, 10**18, -(2**63)]), np.array([1, 22, 333, 1799999, 17, 2**62])
    for cells in (4, 1 << 16):
        got = {(l[a], r[b]): int(x) for i, j, bits in pair_bits(11, l, r, cells) for a, b, x in zip(*(z.ravel() for z in np.broadcast_arrays(i, j, bits)), strict=True)}
        assert got == {(a, b): int(hashlib.md5(f"11,{a},{b}".encode()).hexdigest()[:8], 16) for a in l for b in r}


def test_sample_by_tiles_is_that_of_the_listed_pairs(spark, sf):
    from pairforge.operators import labels
    from pairforge.plans import fixtures as X
    from pairforge.plans import workflow as W

    l, r = X.match_tables(spark, sf)
    c = W.candidates_classed(l, r, [X.M1], heavy=2000)
    listed = W.candidates_of(l, r, [X.M1])
    for lefts, part in ((None, listed), (F.col("l_id") % 9 != 0, listed.where("l_id % 9 <> 0"))):
        for n, rows in ((0, 2048), (60, 2048), (400, 7)):
            want = [tuple(x) for x in labels.sample_pairs(part.select("l_id", "r_id"), n, 23).collect()]
            assert [tuple(x) for x in labels.sample_classed(c, n, 23, lefts, rows).collect()] == want and len(want) == n


def test_sampled_candidates_are_the_first_of_the_listed_ones(spark, sf, monkeypatch):
    """F1 to F7, F10, F11: no pair passes a plan one by one or is shuffled to be drawn."""
    from pairforge.operators import candidates, labels
    from pairforge.plans import fixtures as X
    from pairforge.plans import workflow as W
    from pairforge.plans import workloads

    l, r = X.match_tables(spark, sf)
    listed = W.candidates_of(l, r, [X.M1])
    monkeypatch.setattr(candidates.ClassedPairs, "product", None)
    monkeypatch.setattr(W, "add_rules", None)
    for heavy, n in ((50_000, 300), (2000, 300), (2000, 10**6)):
        want = [tuple(x) for x in labels.sample_pairs(listed.select("l_id", "r_id"), n, 11).collect()]
        assert [tuple(x) for x in W.sample_candidates(l, r, [X.M1], n, 11, heavy).collect()] == want and want
    assert workloads.QUERIES["annotator_agreement"](spark, sf).first()["n"] == 100


def test_minhash_shuffles_no_row_a_band(spark):
    """records meet on light tokens once, whatever the number of bands; on heavy ones a band as well, with the same pairs."""
    import random

    from pairforge.operators.metrics import measure

    rng = random.Random(9)
    titles = [" ".join([*rng.choices("abc", k=2), *rng.sample([f"part{i}" for i in range(300)], rng.randint(0, 4))]) for _ in range(600)]
    l, r = (spark.createDataFrame([(i, t) for i, t in enumerate(titles) if i % 3 != k], "rid long, title string") for k in (0, 1))
    got = [blocking.block_minhash(l, r, "title", 0.6, 10, 2, heavy=h).collect() for h in (0, 50, 10**9)]
    assert len(got[0]) == len(set(got[0])) > 200 and all(len(x) == len(got[0]) and set(x) == set(got[0]) for x in got)
    few, many = (measure(spark, lambda b=b: blocking.block_minhash(l, r, "title", 0.6, b, 2))["shuffle_write_bytes"] for b in (2, 40))
    assert many < 1.5 * few
