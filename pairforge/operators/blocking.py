"""Blockers: each returns distinct pairs (l_id, r_id) of the tables' rid."""

from __future__ import annotations

from collections.abc import Callable, Mapping, Sequence
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairforge.functions.text import qgram_tokens, word_tokens
from pairforge.operators import simjoin
from pairforge.operators.candidates import ClassedPairs
from pairforge.session import ship_package, staged

CARTESIAN_LIMIT = 20_000_000
HEAVY = 50_000  # pairs that one token may list in a sweep


def _col(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def cartesian(l: DataFrame, r: DataFrame, limit: int = CARTESIAN_LIMIT) -> DataFrame:
    """No blocking, the baseline. Refuses more than `limit` pairs."""
    n, m = l.count(), r.count()
    if n * m > limit:
        raise ValueError(f"{n} x {m} pairs; use a blocker, or raise the limit")
    return l.select(F.col("rid").alias("l_id")).crossJoin(r.select(F.col("rid").alias("r_id")))


def block_equal(l: DataFrame, r: DataFrame, l_on: Column | str, r_on: Column | str) -> DataFrame:
    """Pairs whose blocking values are equal; a missing value agrees with nothing. Keys may be expressions."""
    a = l.select(F.col("rid").alias("l_id"), _col(l_on).alias("_k"))
    b = r.select(F.col("rid").alias("r_id"), _col(r_on).alias("_k"))
    return a.join(b, "_k").select("l_id", "r_id").distinct()


def block_shared_value(l: DataFrame, r: DataFrame, l_values: Column | str, r_values: Column | str) -> DataFrame:
    """Pairs that share a value of two arrays, such as person keys.

    A pair comes out at its first common value only, so no distinct over pairs is needed. Both sides are
    written first: where a value is very frequent, adaptive execution splits its join. The pairs themselves
    are as many as the values make them.
    """
    a = staged(l.select(F.col("rid").alias("l_id"), F.array_distinct(_col(l_values)).alias("l_v")).select("l_id", "l_v", F.explode("l_v").alias("_k")), "values")
    b = staged(r.select(F.col("rid").alias("r_id"), F.array_distinct(_col(r_values)).alias("r_v")).select("r_id", "r_v", F.explode("r_v").alias("_k")), "values")
    return a.join(b, "_k").where(F.get(F.array_intersect("l_v", "r_v"), F.lit(0)) == F.col("_k")).select("l_id", "r_id")


def _tokens(df: DataFrame, attr: Column | str, tokenizer: str | Callable[[Column], Column]) -> Column:
    if callable(tokenizer):
        return tokenizer(_col(attr))
    return {"word": word_tokens, "qgram": qgram_tokens, "none": lambda c: c}[tokenizer](_col(attr))


def _ordered(l, r, l_attr, r_attr, tokenizer):
    return simjoin.ordered_tokens(l, r, _tokens(l, l_attr, tokenizer), _tokens(r, r_attr if r_attr is not None else l_attr, tokenizer))


def block_overlap(l: DataFrame, r: DataFrame, attr, k: int = 3, r_attr=None, tokenizer="word") -> DataFrame:
    """At least k common tokens. Records of fewer than k tokens cannot be reached."""
    return simjoin.overlap_pairs(*_ordered(l, r, attr, r_attr, tokenizer), k).select("l_id", "r_id")


def block_overlap_coeff(l: DataFrame, r: DataFrame, attr, tau: Fraction = Fraction(7, 10), r_attr=None, tokenizer="word") -> DataFrame:
    """Common tokens over the smaller set of at least tau (an exact fraction)."""
    return simjoin.coeff_pairs(*_ordered(l, r, attr, r_attr, tokenizer), Fraction(tau)).select("l_id", "r_id")


def block_both(l: DataFrame, r: DataFrame, attr, k: int = 3, tau: Fraction = Fraction(7, 10), r_attr=None, tokenizer="word") -> tuple[DataFrame, DataFrame]:
    """block_overlap and block_overlap_coeff over token sets that are ordered once."""
    sets = _ordered(l, r, attr, r_attr, tokenizer)
    return simjoin.overlap_pairs(*sets, k).select("l_id", "r_id"), simjoin.coeff_pairs(*sets, Fraction(tau)).select("l_id", "r_id")


def block_both_classed(l: DataFrame, r: DataFrame, attr, k: int = 3, tau: Fraction = Fraction(7, 10), r_attr=None, tokenizer="word", heavy: int = HEAVY, keep: bool = True) -> ClassedPairs:
    """The union of block_overlap (bit 0) and block_overlap_coeff (bit 1), without listing pairs that frequent tokens alone make.

    Tokens whose lists would meet in more than `heavy` pairs are heavy. Records with the same heavy tokens and size form a class,
    and where these tokens are enough all records of two classes pair. Pairs that light tokens bring in, or give another
    provenance, are listed. So what is listed grows with the lists of light tokens, not with the squares of heavy ones.
    Without keep the listed pairs are not written, for a caller that reads them once.
    """
    tau = Fraction(tau)
    lt, rt = simjoin.marked_tokens(l, r, _tokens(l, attr, tokenizer), _tokens(r, r_attr if r_attr is not None else attr, tokenizer), heavy)

    def prov(shared: str) -> Column:
        s = F.col(shared)
        coefficient = (s > 0) & (s * tau.denominator >= F.least("l_n", "r_n") * tau.numerator)
        return F.when(s >= k, 1).otherwise(0) + F.when(coefficient, 2).otherwise(0)

    marked = lt.select(F.lit("l").alias("side"), "rid", "toks", "n_light").unionByName(rt.select(F.lit("r").alias("side"), "rid", "toks", "n_light"))
    size = F.size("toks")
    marked = marked.select("side", "rid", size.alias("n"), F.array_sort(F.slice("toks", F.col("n_light") + 1, size - F.col("n_light"))).alias("h")).where(F.size("h") > 0)
    sets = staged(marked.groupBy("side", "n", "h").agg(F.min("rid").alias("class_id"), F.count("*").alias("c")), "sets")
    a, b = (sets.where(F.col("side") == s).select(F.col("class_id").alias(f"{s}_class"), F.col("n").alias(f"{s}_n"), F.col("c").alias(f"{s}_c"), F.explode("h").alias("tok")) for s in "lr")
    met = a.join(b, "tok").groupBy("l_class", "r_class").agg(F.count("*").alias("shared"), *[F.min(x).alias(x) for x in ("l_n", "r_n", "l_c", "r_c")])
    classes = staged(met.select("l_class", "r_class", (F.col("l_c") * F.col("r_c")).alias("n"), prov("shared").alias("prov")).where("prov > 0"), "classes")
    used = classes.select(F.lit("l").alias("side"), F.col("l_class").alias("class_id")).unionByName(classes.select(F.lit("r").alias("side"), F.col("r_class").alias("class_id"))).distinct()
    members = staged(marked.join(sets.join(used, ["side", "class_id"], "left_semi").drop("c"), ["side", "n", "h"]).select("side", "rid", "class_id"), "members")
    pairs = simjoin.light_pairs(lt, rt, k, tau).select("l_id", "r_id", prov("shared").alias("prov"), prov("hot_shared").alias("base")).where("prov <> base")
    return ClassedPairs(members, classes, staged(pairs, "listed") if keep else pairs)


def join_jaccard(l: DataFrame, r: DataFrame, attr, tau: Fraction, r_attr=None, q: int = 3, tokenizer=None) -> DataFrame:
    """q-gram Jaccard of at least tau: l_id, r_id, jaccard."""
    tok = tokenizer or (lambda c: qgram_tokens(c, q))
    got = simjoin.jaccard_pairs(*_ordered(l, r, attr, r_attr, tok), Fraction(tau))
    return got.select("l_id", "r_id", (F.col("shared") / (F.col("l_n") + F.col("r_n") - F.col("shared"))).alias("jaccard"))


def short_title_audit(l: DataFrame, r: DataFrame, attr, tau: Fraction, short: int = 3, n: int | None = None, seed: int = 0) -> DataFrame:
    """q-gram similar pairs of which one title has fewer than `short` words; n of them by hash order, or all."""
    from pairforge.operators.labels import sample_pairs

    words = F.size(word_tokens(_col(attr)))
    pairs = join_jaccard(l, r, attr, tau)
    got = pairs.join(l.select(F.col("rid").alias("l_id"), words.alias("l_words")), "l_id").join(r.select(F.col("rid").alias("r_id"), words.alias("r_words")), "r_id")
    got = got.where(F.least("l_words", "r_words") < short).select("l_id", "r_id", "jaccard", "l_words", "r_words")
    return got if n is None else sample_pairs(got, n, seed)


def _sweep(l, r, attr, r_attr, tokenizer, tests: Mapping[str, Callable[[Column, Column, Column], Column]], heavy: int) -> DataFrame:
    """One row with the number of pairs that pass each test of (shared tokens, left size, right size), over all pairs that share a token.

    Tokens whose lists would meet in more than `heavy` pairs are never paired record by record. Records
    with the same heavy tokens and size form a class, and classes are paired instead, weighted by their
    numbers of records. Pairs that share a light token are listed, and correct the classes' count. So what is listed grows with
    the light tokens' lists and with the classes, not with all pairs.
    """

    def sets(df: DataFrame, side: int, a) -> DataFrame:
        return df.select(F.lit(side).alias("side"), "rid", F.array_distinct(_tokens(df, a, tokenizer)).alias("t")).where(F.size("t") > 0)

    both = staged(sets(l, 0, attr).unionByName(sets(r, 1, r_attr if r_attr is not None else attr)), "sets")
    each = both.select("side", "rid", F.explode("t").alias("tok"))
    met = each.groupBy("tok").agg(F.count_if(F.col("side") == 0).alias("nl"), F.count_if(F.col("side") == 1).alias("nr"))
    hot = staged(met.select("tok", (F.col("nl") * F.col("nr") > heavy).alias("hot")), "frequencies")
    marked = each.join(hot, "tok").groupBy("side", "rid").agg(
        F.count("*").cast("int").alias("n"), F.array_sort(F.collect_list(F.when(F.col("hot"), F.col("tok")))).alias("h"), F.collect_list(F.when(~F.col("hot"), F.col("tok"))).alias("light")
    )
    marked = staged(marked, "marked", ["side"])

    def part(df: DataFrame, side: int, *cols: str) -> DataFrame:
        p = "lr"[side]
        return df.where(F.col("side") == side).select(*[F.col(c).alias(f"{p}_{c}") for c in cols])

    classes = staged(marked.groupBy("side", "n", "h").agg(F.count("*").alias("c")).withColumn("cls", F.xxhash64("side", "n", "h")), "classes", ["side"])
    a, b = (part(classes, k, "cls", "n", "h", "c").withColumn("tok", F.explode(f"{'lr'[k]}_h")) for k in (0, 1))
    pairs = a.join(b, "tok").groupBy("l_cls", "r_cls").agg(F.count("*").alias("shared"), F.min("l_n").alias("l_n"), F.min("r_n").alias("r_n"), F.min(F.col("l_c") * F.col("r_c")).alias("w"))
    a, b = (part(marked, k, "rid", "n", "h", "light").withColumn("tok", F.explode(f"{'lr'[k]}_light")).drop(f"{'lr'[k]}_light") for k in (0, 1))
    light = a.join(b, "tok").groupBy("l_rid", "r_rid").agg(F.count("*").alias("s"), F.any_value("l_n").alias("l_n"), F.any_value("r_n").alias("r_n"), F.any_value("l_h").alias("lh"), F.any_value("r_h").alias("rh"))
    light = light.withColumn("hs", F.size(F.array_intersect("lh", "rh")))

    def weigh(name: str, test) -> tuple[Column, Column]:
        ok = lambda shared: test(shared, F.col("l_n"), F.col("r_n")).cast("long")
        return F.coalesce(F.sum(ok(F.col("shared")) * F.col("w")), F.lit(0)).alias(name), F.coalesce(F.sum(ok(F.col("s") + F.col("hs")) - F.when(F.col("hs") > 0, ok(F.col("hs"))).otherwise(0)), F.lit(0)).alias(name)

    cols = [weigh(n, t) for n, t in tests.items()]
    return pairs.agg(*[x for x, _ in cols]).unionByName(light.agg(*[y for _, y in cols])).agg(*[F.sum(n).alias(n) for n in tests])


def sweep_overlap(l: DataFrame, r: DataFrame, attr, ks: Sequence[int], r_attr=None, tokenizer="word", heavy: int = HEAVY) -> DataFrame:
    """k, n_pairs for several thresholds (1 or more) over the whole tables."""
    got = _sweep(l, r, attr, r_attr, tokenizer, {f"k{k}": lambda s, n, m, k=k: s >= k for k in ks}, heavy)
    return got.select(F.explode(F.array(*[F.struct(F.lit(k).cast("long").alias("k"), F.col(f"k{k}").alias("n_pairs")) for k in ks])).alias("x")).select("x.*")


def sweep_coeff(l: DataFrame, r: DataFrame, attr, taus: Sequence[Fraction], r_attr=None, tokenizer="word", heavy: int = HEAVY) -> DataFrame:
    """tau (as text), n_pairs for several thresholds (above 0) over the whole tables."""
    got = _sweep(l, r, attr, r_attr, tokenizer, {f"t{i}": lambda s, n, m, t=t: s * t.denominator >= F.least(n, m) * t.numerator for i, t in enumerate(taus)}, heavy)
    return got.select(F.explode(F.array(*[F.struct(F.lit(str(t)).alias("tau"), F.col(f"t{i}").alias("n_pairs")) for i, t in enumerate(taus)])).alias("x")).select("x.*")


def block_sorted(l: DataFrame, r: DataFrame, l_key, r_key, window: int = 5) -> DataFrame:
    """Sorted neighbourhood: pairs from the two tables at most window - 1 places apart in key order.

    Range partitions are sorted on their own; each also sees the last rows of the one before, so no pair is lost at their borders.
    """
    from pyspark.sql import Window

    both = l.select(F.lit(0).alias("side"), "rid", _col(l_key).alias("_k")).unionByName(r.select(F.lit(1).alias("side"), "rid", _col(r_key).alias("_k"))).where("_k is not null")
    ranged = both.repartitionByRange("_k", "side", "rid").sortWithinPartitions("_k", "side", "rid").withColumn("p", F.spark_partition_id())
    placed = staged(ranged.withColumn("i", F.row_number().over(Window.partitionBy("p").orderBy("_k", "side", "rid"))), "sorted")
    sizes = {x["p"]: x["n"] for x in placed.groupBy("p").agg(F.count("*").alias("n")).collect()}
    base, rows = 0, []
    for p in sorted(sizes):
        rows.append((p, base))
        base += sizes[p]
    offsets = l.sparkSession.createDataFrame(rows, "p int, base long")
    line = placed.join(F.broadcast(offsets), "p").select("side", "rid", (F.col("base") + F.col("i")).alias("at"))
    bucket = F.floor(F.col("at") / window)
    a = line.withColumn("b", bucket)
    b = line.select(F.col("side").alias("s2"), F.col("rid").alias("rid2"), F.col("at").alias("at2"), F.explode(F.array(bucket, bucket - 1)).alias("b"))
    near = a.join(b, "b").where((F.col("at2") > F.col("at")) & (F.col("at2") - F.col("at") < window) & (F.col("side") != F.col("s2")))
    return near.select(F.when(F.col("side") == 0, F.col("rid")).otherwise(F.col("rid2")).alias("l_id"), F.when(F.col("side") == 0, F.col("rid2")).otherwise(F.col("rid")).alias("r_id")).distinct()


def block_minhash(l: DataFrame, r: DataFrame, attr, tau: float = 0.7, bands: int = 16, rows: int = 4, r_attr=None, tokenizer="word", heavy: int = HEAVY) -> DataFrame:
    """Pairs with an equal MinHash band and an exact Jaccard of at least tau. Approximate: a pair may be missed.

    Sets of that similarity share one of their first tokens by frequency (see simjoin), so records meet there, which loses nothing
    that bands find. Only where such a token would bring more than `heavy` pairs together do they meet on a band as well, by a row a
    band; elsewhere bands are compared on pairs that are similar enough. A pair counts at its first token and band.
    """
    exact = Fraction(tau).limit_denominator(10**6)

    def hashed(i: int) -> Callable[[Column], Column]:  # one argument: transform would fill a second one with the place in the array
        return lambda x: F.xxhash64(x, F.lit(i))

    def keys(toks: str) -> Column:
        sig = [F.array_min(F.transform(toks, hashed(i))) for i in range(bands * rows)]
        return F.array(*[F.xxhash64(F.lit(b), *sig[b * rows : (b + 1) * rows]) for b in range(bands)])

    def head(toks: str) -> Column:
        size = F.size(toks)
        return F.slice(toks, F.lit(1), F.greatest(size - simjoin.ceil_mul(size, exact) + 1, F.lit(0)))

    from pairforge.functions.similarity import jaccard

    a, b = (t.select(F.col("rid").alias(f"{p}_id"), F.col("toks").alias(f"{p}_t"), F.explode(head("toks")).alias("_tok")) for t, p in zip(_ordered(l, r, attr, r_attr, tokenizer), "lr"))
    n, m = (t.groupBy("_tok").agg(F.count("*").alias(f"_n{p}")) for t, p in ((a, "l"), (b, "r")))
    hot = staged(n.join(m, "_tok").where(F.col("_nl") * F.col("_nr") > heavy).select("_tok", F.lit(True).alias("_hot")), "hot")

    def banded(t: DataFrame, p: str) -> DataFrame:
        at = F.explode(F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(bands - 1))).otherwise(F.array(F.lit(-1)))).alias("_band")
        t = t.join(hot, "_tok", "left").select(f"{p}_id", f"{p}_t", "_tok", at)
        return t.withColumn("_key", F.when(F.col("_band") >= 0, F.get(keys(f"{p}_t"), F.col("_band"))).otherwise(0))

    met = banded(a, "l").hint("merge").join(banded(b, "r"), ["_tok", "_band", "_key"])
    alike = (F.get(F.array_intersect(head("l_t"), head("r_t")), F.lit(0)) == F.col("_tok")) & (jaccard("l_t", "r_t") >= tau)
    first = F.array_position(F.zip_with(keys("l_t"), keys("r_t"), lambda x, y: x == y), True)
    wanted = F.when(F.col("_band") < 0, F.sequence(F.lit(1), F.lit(bands))).otherwise(F.array(F.col("_band") + 1))
    return met.where(F.when(alike, F.array_contains(wanted, first.cast("int")))).select("l_id", "r_id")  # bands stand once and in a case: elsewhere they would be computed for all pairs that meet


def block_rule(l: DataFrame, r: DataFrame, equal: Sequence[tuple], rest: Callable[[DataFrame], Column] | None = None) -> DataFrame:
    """Any pair predicate with an equality: the equalities join, the rest filters. rest sees l_* and r_* columns."""
    if not equal:
        raise ValueError("a rule without an equality needs another blocker")
    a = l.select(*[F.col(c).alias(f"l_{c}") for c in l.columns], *[_col(x).alias(f"_k{i}") for i, (x, _) in enumerate(equal)])
    b = r.select(*[F.col(c).alias(f"r_{c}") for c in r.columns], *[_col(y).alias(f"_k{i}") for i, (_, y) in enumerate(equal)])
    got = a.join(b, [f"_k{i}" for i in range(len(equal))])
    got = got.where(rest(got)) if rest else got
    return got.select(F.col("l_rid").alias("l_id"), F.col("r_rid").alias("r_id")).distinct()


def rule_links(l: DataFrame, r: DataFrame, equal: Sequence[tuple], l_value: Column | str, r_value: Column | str, rest: Callable[[Column, Column], Column]) -> DataFrame:
    """side, rid, class_id, n_links: every record of both tables with the number of records of the other one that a rule pairs it with.

    The rule is a block_rule whose rest compares one value of either side (unknown counts as not). Records of a table with equal
    blocking values and value have the same links and form a class, named by its least rid; only classes are paired, weighted by
    their numbers of records. block_rule gives the pairs, which grow with the square of equal blocking values.
    """
    keys = [f"_k{i}" for i in range(len(equal))]

    def records(df: DataFrame, side: int, value) -> DataFrame:
        return df.select(F.lit("lr"[side]).alias("side"), "rid", *[_col(e[side]).alias(k) for e, k in zip(equal, keys)], _col(value).alias("_v"))

    both = staged(records(l, 0, l_value).unionByName(records(r, 1, r_value)), "records")
    classes = staged(both.groupBy("side", *keys, "_v").agg(F.min("rid").alias("class_id"), F.count("*").alias("_n")), "classes")
    a = classes.where("side = 'l'").select(*keys, F.col("_v").alias("_lv"), F.col("class_id").alias("_lc"), F.col("_n").alias("_ln"))
    b = classes.where("side = 'r'").select(*keys, F.col("_v").alias("_rv"), F.col("class_id").alias("_rc"), F.col("_n").alias("_rn"))
    met = a.join(b, keys).where(rest(F.col("_lv"), F.col("_rv")))
    links = met.groupBy(F.lit("l").alias("side"), F.col("_lc").alias("class_id")).agg(F.sum("_rn").alias("n_links"))
    links = links.unionByName(met.groupBy(F.lit("r").alias("side"), F.col("_rc").alias("class_id")).agg(F.sum("_ln").alias("n_links")))
    counted = staged(classes.join(links, ["side", "class_id"], "left").select("side", *keys, "_v", "class_id", F.coalesce("n_links", F.lit(0)).alias("n_links")), "links")
    same = [F.col(f"c.{k}").eqNullSafe(F.col(f"x.{k}")) for k in ("side", *keys, "_v")]
    return both.alias("x").join(counted.alias("c"), same).select("x.side", "x.rid", "c.class_id", "c.n_links")


def block_canopy(l: DataFrame, r: DataFrame, attr, centers: int = 200, loose: Fraction = Fraction(1, 2), seed: int = 0, r_attr=None, tokenizer="word") -> DataFrame:
    """Canopies: pairs whose records both lie within a loose overlap coefficient of one of `centers` left records.

    Centers are picked by hash order, so the result does not depend on partitioning. Approximate: a record far from every center pairs with nothing.
    """
    from pairforge.operators.labels import hash_order

    picked = l.orderBy(hash_order(seed, ["rid"]), "rid").limit(centers)
    a = simjoin.coeff_pairs(*_ordered(picked, l, attr, None, tokenizer), loose).select("l_id", F.col("r_id").alias("rec"))
    b = simjoin.coeff_pairs(*_ordered(picked, r, attr, r_attr, tokenizer), loose).select("l_id", "r_id")
    return a.join(b, "l_id").select(F.col("rec").alias("l_id"), "r_id").distinct()


def _vector_tiles(l: DataFrame, r: DataFrame, max_distance: float, bucket: float, tables: int, seed: int, links: bool, rows: int, side: int) -> DataFrame:
    """Compares vectors of l and r (rid, v, w) that fall into one bucket of a table.

    A bucket's vectors are dealt to blocks of about `rows`, and blocks to cells of `side` by `side`, so neither one task nor one
    compared tile holds a large bucket. A pair counts in the first table that brings it together, so no distinct over
    pairs is needed, and neither pairs nor candidates are shuffled. With links: side, rid, n, the weights of the vectors in reach.
    """
    import numpy as np
    import pyarrow as pa

    ship_package(l.sparkSession)
    kinds = [t.schema["rid"].dataType.simpleString() for t in (l, r)]
    single = all(t.schema["v"].dataType.simpleString() == "array<float>" for t in (l, r))
    kept = np.float32 if single else np.float64  # as they are given; distances are taken in double precision

    def coded(df: DataFrame, kind: str) -> DataFrame:
        def run(batches):
            for b in batches:
                if b.num_rows:
                    x = np.array(b.column(1).to_pylist(), dtype=np.float64)
                    u = np.random.default_rng(seed).standard_normal((x.shape[1], tables))
                    code = np.floor(x @ (u / np.linalg.norm(u, axis=0)) / bucket).astype(np.int64)
                    raw = [pa.array([y.tobytes() for y in z], pa.binary()) for z in (x.astype(kept), code)]
                    yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), *raw, pa.array(code.tolist(), pa.list_(pa.int64()))], ["rid", "w", "v", "c", "codes"])

        got = staged(df.where("v is not null").select("rid", F.col("v").cast("array<float>" if single else "array<double>").alias("v"), F.col("w").cast("long").alias("w")).mapInArrow(run, f"rid {kind}, w long, v binary, c binary, codes array<long>"), "coded")
        return got.select("rid", "w", "v", "c", F.posexplode("codes").alias("t", "code"))

    a, b = coded(l, kinds[0]), coded(r, kinds[1])
    sizes = [staged(x.groupBy("t", "code").agg(F.ceil(F.count("*") / rows).cast("int").alias("blocks")).where("blocks > 1"), "buckets") for x in (a, b)]  # at most tables / rows of all vectors

    def blocked(df: DataFrame, p: str, own: DataFrame, other: DataFrame) -> DataFrame:
        mine = df.join(F.broadcast(own), ["t", "code"], "left").withColumn("blk", F.pmod(F.xxhash64("rid"), F.coalesce("blocks", F.lit(1))).cast("int")).drop("blocks")
        packed = mine.groupBy("t", "code", "blk").agg(F.collect_list(F.struct("rid", "w", "v", "c")).alias("x"))
        packed = packed.join(F.broadcast(other), ["t", "code"], "left").withColumn("far", F.explode(F.sequence(F.lit(0), F.floor((F.coalesce("blocks", F.lit(1)) - 1) / side).cast("int"))))
        near = F.floor(F.col("blk") / side).cast("int")
        cell = ("far", near) if p == "r" else (near, "far")
        return packed.select("t", "code", *[(F.col(c) if isinstance(c, str) else c).alias(n) for c, n in zip(cell, ("cl", "cr"))], *[F.col("x")[f].alias(f"{p}_{f}") for f in ("rid", "w", "v", "c")])

    met = blocked(a, "l", *sizes).hint("shuffle_hash").join(blocked(b, "r", *sizes[::-1]), ["t", "code", "cl", "cr"])
    wide = max_distance * max_distance

    def compare(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                col = {n: batch.column(i)[k] for i, n in enumerate(batch.schema.names)}
                t = col["t"].as_py()
                ids, ws, xs, cs = ([col[f"{p}_{f}"].values for p in "lr"] for f in ("rid", "w", "v", "c"))
                x, y = (np.frombuffer(b"".join(z.to_pylist()), kept).astype(np.float64).reshape(len(z), -1) for z in xs)
                cx, cy = (np.frombuffer(b"".join(z.to_pylist()), np.int64).reshape(len(z), -1) for z in cs)
                xx, yy = (x * x).sum(1), (y * y).sum(1)
                slack = 1e-9 * (1 + wide + xx.max() + yy.max())
                step = max(1, 2_000_000 // len(y))
                for at in range(0, len(x), step):
                    far = xx[at : at + step, None] + yy - 2 * (x[at : at + step] @ y.T)
                    i, j = np.nonzero(far < wide + slack)
                    i += at
                    if t and len(i):
                        seen = np.zeros(len(i), bool)
                        for e in range(t):
                            seen |= cx[i, e] == cy[j, e]
                        i, j = i[~seen], j[~seen]
                    d = np.empty(len(i))
                    for o in range(0, len(i), 50_000):
                        d[o : o + 50_000] = np.sqrt(((x[i[o : o + 50_000]] - y[j[o : o + 50_000]]) ** 2).sum(1))
                    near = d < max_distance
                    i, j, d = i[near], j[near], d[near]
                    if not len(i):
                        continue
                    if links:
                        for name, own, other, ids_, w in (("l", i, j, ids[0], ws[1]), ("r", j, i, ids[1], ws[0])):
                            n = np.zeros(len(ids_), np.int64)
                            np.add.at(n, own, w.to_numpy()[other])
                            some = np.flatnonzero(n)
                            yield pa.RecordBatch.from_arrays([pa.array([name] * len(some)), ids_.take(pa.array(some)), pa.array(n[some])], ["side", "rid", "n"])
                    else:
                        yield pa.RecordBatch.from_arrays([ids[0].take(pa.array(i)), ids[1].take(pa.array(j)), pa.array(d)], ["l_id", "r_id", "distance"])

    return met.mapInArrow(compare, f"side string, rid {kinds[0]}, n long" if links else f"l_id {kinds[0]}, r_id {kinds[1]}, distance double")


def block_vectors(l: DataFrame, r: DataFrame, attr: str, max_distance: float, bucket: float = 2.0, tables: int = 6, seed: int = 1, rows: int = 1024, side: int = 16) -> DataFrame:
    """Pairs of vectors within a Euclidean distance, candidates by random-projection hashing: l_id, r_id, distance. Approximate; missing vectors pair with nothing."""
    a, b = (t.select("rid", F.col(attr).alias("v"), F.lit(1).alias("w")) for t in (l, r))
    return _vector_tiles(a, b, max_distance, bucket, tables, seed, False, rows, side)


def vector_links(l: DataFrame, r: DataFrame, attr: str, max_distance: float, bucket: float = 2.0, tables: int = 6, seed: int = 1, rows: int = 1024, side: int = 16) -> DataFrame:
    """side, rid, class_id, n_links: every record of both tables with the number of records of the other one that block_vectors pairs it with.

    Records of a table with equal vectors form a class, named by its least rid; only classes are compared, weighted by their numbers of records.
    """
    both = l.select(F.lit("l").alias("side"), "rid", F.col(attr).alias("v")).unionByName(r.select(F.lit("r").alias("side"), "rid", F.col(attr).alias("v")))
    classes = staged(both.groupBy("side", "v").agg(F.min("rid").alias("class_id"), F.count("*").alias("w")), "classes")
    a, b = (classes.where(F.col("side") == s).select(F.col("class_id").alias("rid"), "v", "w") for s in "lr")
    n = _vector_tiles(a, b, max_distance, bucket, tables, seed, True, rows, side).groupBy("side", F.col("rid").alias("class_id")).agg(F.sum("n").alias("n_links"))
    counted = classes.join(n, ["side", "class_id"], "left").select("side", "v", "class_id", F.coalesce("n_links", F.lit(0)).alias("n_links"))
    same = [F.col(f"c.{k}").eqNullSafe(F.col(f"x.{k}")) for k in ("side", "v")]
    return both.alias("x").join(counted.alias("c"), same).select("x.side", "x.rid", "c.class_id", "c.n_links")
