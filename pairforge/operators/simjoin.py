"""Set-similarity joins with lossless filters.

Tokens of a record are ordered by ascending frequency over both tables (ties by token), so the first
few, its prefix, are its rarest. Two records that are similar enough share a token within their
prefixes; prefixes meet in one equi join, with sizes and exact similarity checked on the spot. A pair
is taken only at its first common token, so it comes out once and no distinct is needed.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairforge.session import ship_package, staged


def ordered_tokens(l: DataFrame, r: DataFrame, l_tok: Column | str, r_tok: Column | str) -> tuple[DataFrame, DataFrame]:
    """(rid, toks) of both tables, toks sorted by (frequency over both, token); empty and null sets drop out.

    Token sets are written once, and so is their ordered form: both are read several times by a join.
    """

    def sets(df: DataFrame, tok, side: int) -> DataFrame:
        return df.select(F.lit(side).alias("side"), "rid", (F.col(tok) if isinstance(tok, str) else tok).alias("t")).where(F.size("t") > 0)

    both = staged(sets(l, l_tok, 0).unionByName(sets(r, r_tok, 1)), "sets")
    each = both.select("side", "rid", F.explode("t").alias("tok"))
    df = staged(each.groupBy("tok").agg(F.count("*").alias("df")), "frequencies")  # written, so that the join can be split at a token found everywhere
    ranked = each.join(df, "tok").groupBy("side", "rid").agg(F.array_sort(F.collect_list(F.struct("df", "tok"))).alias("t"))
    parts = int(l.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # small files in few parts would leave the joins that list heads to few tasks
    ranked = ranked.select("rid", F.transform("t", lambda x: x["tok"]).alias("toks"), "side").repartition(parts, "rid")
    ranked = staged(ranked, "ordered", ["side"])
    return ranked.where("side = 0").select("rid", "toks"), ranked.where("side = 1").select("rid", "toks")


def _first(df: DataFrame, p: str, length: Column | None) -> DataFrame:
    """rid, toks, size, the head (prefix) and one row per head token."""
    head = F.col("toks") if length is None else F.slice("toks", F.lit(1), F.greatest(length, F.lit(0)))
    return df.select(F.col("rid").alias(f"{p}_id"), F.col("toks").alias(f"{p}_toks"), F.size("toks").alias(f"{p}_n"), head.alias(f"{p}_head")).withColumn("tok", F.explode(f"{p}_head"))


def _meet(a: DataFrame, b: DataFrame, ok: Column) -> DataFrame:
    """Pairs at their first common head token that pass ok (over l_n, r_n and shared)."""
    shared = F.size(F.array_intersect("l_toks", "r_toks"))
    met = a.join(b, "tok").where(F.get(F.array_intersect("l_head", "r_head"), F.lit(0)) == F.col("tok"))
    return met.withColumn("shared", shared).where(ok).select("l_id", "r_id", "shared", "l_n", "r_n")


def ceil_mul(x: Column, tau: Fraction) -> Column:
    """Least integer not below tau times x, in integers."""
    return F.floor((x * tau.numerator + (tau.denominator - 1)) / F.lit(tau.denominator)).cast("int")


def overlap_pairs(lt: DataFrame, rt: DataFrame, k: int) -> DataFrame:
    """At least k common tokens. Heads of n - k + 1 tokens must meet."""
    size = F.size("toks")
    a, b = (t.where(size >= k) for t in (lt, rt))
    return _meet(_first(a, "l", size - k + 1), _first(b, "r", size - k + 1), F.col("shared") >= k)


def overlap_verified(lt: DataFrame, rt: DataFrame, k: int) -> DataFrame:
    """All pairs that the join of overlap_pairs verifies, with their shared tokens, whether enough or not."""
    size = F.size("toks")
    a, b = (t.where(size >= k) for t in (lt, rt))
    return _meet(_first(a, "l", size - k + 1), _first(b, "r", size - k + 1), F.lit(True))


def jaccard_pairs(lt: DataFrame, rt: DataFrame, tau: Fraction) -> DataFrame:
    """Intersection over union of at least tau."""
    size = F.size("toks")
    head = size - ceil_mul(size, tau) + 1
    p, q = tau.numerator, tau.denominator
    sizes = (F.col("l_n") * q >= F.col("r_n") * p) & (F.col("r_n") * q >= F.col("l_n") * p)
    exact = F.col("shared") * q >= (F.col("l_n") + F.col("r_n") - F.col("shared")) * p
    return _meet(_first(lt, "l", head), _first(rt, "r", head), sizes & exact)


def coeff_pairs(lt: DataFrame, rt: DataFrame, tau: Fraction) -> DataFrame:
    """Intersection over the smaller set of at least tau.

    How much must be shared depends on the smaller set, so its head meets all tokens of the larger one;
    both orientations are run, ties in size with the left one.
    """
    size = F.size("toks")
    head = size - ceil_mul(size, tau) + 1
    exact = F.col("shared") * tau.denominator >= F.least("l_n", "r_n") * tau.numerator
    left = _meet(_first(lt, "l", head), _first(rt, "r", None), (F.col("l_n") <= F.col("r_n")) & exact)
    right = _meet(_first(lt, "l", None), _first(rt, "r", head), (F.col("l_n") > F.col("r_n")) & exact)
    return left.unionByName(right)


def marked_tokens(l: DataFrame, r: DataFrame, l_tok: Column | str, r_tok: Column | str, heavy: int) -> tuple[DataFrame, DataFrame]:
    """(rid, toks, n_light) of both tables: as ordered_tokens, but toks are numbers of tokens, and those whose lists meet in more than `heavy` pairs come last, after n_light others."""

    def sets(df: DataFrame, tok, side: int) -> DataFrame:
        return df.select(F.lit(side).alias("side"), "rid", (F.col(tok) if isinstance(tok, str) else tok).alias("t")).where(F.size("t") > 0)

    both = staged(sets(l, l_tok, 0).unionByName(sets(r, r_tok, 1)), "sets")
    each = both.select("side", "rid", F.explode("t").alias("tok"))
    met = each.groupBy("tok").agg(F.count_if(F.col("side") == 0).alias("nl"), F.count_if(F.col("side") == 1).alias("nr"))
    # the number of a token is fixed by writing it, so both tables see the same one
    df = staged(met.select("tok", (F.col("nl") * F.col("nr") > heavy).alias("hot"), (F.col("nl") + F.col("nr")).alias("df"), F.monotonically_increasing_id().alias("i")), "frequencies")
    ranked = each.join(df, "tok").groupBy("side", "rid").agg(F.array_sort(F.collect_list(F.struct("hot", "df", "i"))).alias("t"), F.count_if(~F.col("hot")).cast("int").alias("n_light"))
    parts = int(l.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranked = staged(ranked.select("rid", F.col("t.i").alias("toks"), "n_light", "side").repartition(parts, "rid"), "ordered", ["side"])
    return ranked.where("side = 0").drop("side"), ranked.where("side = 1").drop("side")


def light_pairs(lt: DataFrame, rt: DataFrame, k: int, tau: Fraction, cells: int = 1_000_000) -> DataFrame:
    """Pairs of marked_tokens that share a light token and k tokens, or tau of the smaller set: l_id, r_id, shared, hot_shared, l_n, r_n.

    Light tokens come first in the order, so the first common token of such a pair is a light one, and within both heads. Sets
    so small that tau asks for fewer than k tokens meet all tokens of the larger set; of all others heads meet heads.
    The records of one token go to a task as two lists, and their pairs are judged in arrays of about `cells` pairs. Common tokens
    have common bits of 64, but for tokens of the left record that share a bit, so most pairs go by their bits alone.
    """
    import numpy as np
    import pyarrow as pa

    ship_package(lt.sparkSession)
    p, q = tau.numerator, tau.denominator
    kinds = [t.schema["rid"].dataType.simpleString() for t in (lt, rt)]

    def listed(df: DataFrame, s: str) -> DataFrame:
        each = df.select("rid", "n_light", "toks", F.posexplode(F.slice("toks", F.lit(1), F.col("n_light"))).alias("pos", "tok"))
        return each.groupBy("tok").agg(F.collect_list(F.struct("rid", "n_light", "pos", "toks")).alias(f"{s}_x"))

    def spans(sizes, most: int):
        """Slices of rows whose sizes add up to at most `most`, or of one row."""
        ends, at = np.cumsum(sizes), 0
        while at < len(ends):
            end = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, "right")))
            yield slice(at, end)
            at = end

    def places(times):
        """0, 1, ... up to each of times."""
        return np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)

    def judge(batches):
        for batch in batches:
            e, flat = {}, {}
            for s, x in (("l", batch.column(0)), ("r", batch.column(1))):
                rid, n_light, pos, toks = x.flatten().flatten()
                e[s] = {"rid": rid, "met": np.asarray(x.value_lengths(), np.int64), "light": n_light.to_numpy(), "pos": pos.to_numpy(), "n": np.asarray(toks.value_lengths(), np.int64)}
                flat[s] = toks.flatten().to_numpy()
            l, r = e["l"], e["r"]
            if not len(l["n"]) or not len(r["n"]):
                continue
            values, number = np.unique(np.concatenate([flat["l"], flat["r"]]), return_inverse=True)
            number = {"l": number[: len(flat["l"])], "r": number[len(flat["l"]) :]}
            bit = np.uint64(1) << ((values.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(58))
            need = np.minimum(k, -(-np.arange(max(l["n"].max(), r["n"].max()) + 1) * p // q))
            for s in "lr":
                e[s]["start"] = np.cumsum(e[s]["n"]) - e[s]["n"]
                e[s]["bits"] = np.bitwise_or.reduceat(bit[number[s]], e[s]["start"])
                e[s]["head"] = e[s]["pos"] < e[s]["n"] - need[e[s]["n"]] + 1
            l["more"] = l["n"] - np.bitwise_count(l["bits"])
            known = np.sort(np.repeat(np.arange(len(r["n"])), r["n"]) * len(values) + number["r"])
            times = np.repeat(r["met"], l["met"])
            first = np.repeat(np.cumsum(r["met"]) - r["met"], l["met"])
            for span in spans(times, cells):
                i = np.repeat(np.arange(span.start, span.stop), times[span])
                j = places(times[span]) + np.repeat(first[span], times[span])
                a, b = l["n"][i], r["n"][j]
                least = np.minimum(a, b)
                can = np.bitwise_count(l["bits"][i] & r["bits"][j]) + l["more"][i] >= need[least]
                i, j, a, b, least = (x[can] for x in (i, j, a, b, least))
                ok = np.where(need[least] < k, np.where(a <= b, l["head"][i], r["head"][j]), l["head"][i] & r["head"][j])
                i, j, a, least = (x[ok] for x in (i, j, a, least))
                for some in spans(a, 4 * cells):
                    x, y, n, m = i[some], j[some], a[some], least[some]
                    at, row = places(n), np.repeat(np.arange(len(n)), n)
                    asked = y[row] * len(values) + number["l"][l["start"][x][row] + at]
                    hit = known[np.minimum(np.searchsorted(known, asked), len(known) - 1)] == asked
                    begin = np.cumsum(n) - n
                    shared = np.add.reduceat(hit.astype(np.int32), begin)
                    good = (shared >= k) | (shared * q >= m * p)
                    good &= np.minimum.reduceat(np.where(hit, at, at + n[row]), begin) == l["pos"][x]
                    hot = np.add.reduceat((hit & (at >= l["light"][x][row])).astype(np.int32), begin)
                    x, y, shared, hot = x[good], y[good], shared[good], hot[good]
                    ids = (e[s]["rid"].take(pa.array(z)) for s, z in (("l", x), ("r", y)))
                    yield pa.RecordBatch.from_arrays([*ids, *(pa.array(z.astype(np.int32)) for z in (shared, hot, l["n"][x], r["n"][y]))], ["l_id", "r_id", "shared", "hot_shared", "l_n", "r_n"])

    met = listed(lt, "l").join(listed(rt, "r"), "tok").select("l_x", "r_x")
    return met.mapInArrow(judge, f"l_id {kinds[0]}, r_id {kinds[1]}, shared int, hot_shared int, l_n int, r_n int")


def contained_pairs(docs: DataFrame, items: DataFrame, d_tok: Column, i_tok: Column, broadcast_rows: int = 20_000) -> DataFrame:
    """l_id, r_id: items (right) whose tokens all occur in a document (left); items without tokens are in none.

    An item meets the documents that hold its rarest token. Documents' token sets are not multiplied by their
    tokens in a shuffle: up to broadcast_rows items go to the documents, and more meet ids only, which fetch the sets.
    """
    b = staged(items.select(F.col("rid").alias("r_id"), i_tok.alias("r_t")).where(F.size("r_t") > 0), "items")
    d = docs.select(F.col("rid").alias("l_id"), d_tok.alias("l_t"))
    each = b.select("r_id", F.explode("r_t").alias("tok"))
    small = b.count() <= broadcast_rows
    asked = each.select("tok").distinct()
    df = staged(d.select(F.explode("l_t").alias("tok")).join(F.broadcast(asked) if small else asked, "tok").groupBy("tok").agg(F.count("*").alias("df")), "frequencies")
    rarest = each.join(df, "tok", "left").groupBy("r_id").agg(F.min(F.struct(F.coalesce("df", F.lit(0)).alias("df"), "tok"))["tok"].alias("tok"))
    heads = staged(b.join(rarest, "r_id"), "heads")
    if small:
        met = d.select("l_id", "l_t", F.explode("l_t").alias("tok")).join(F.broadcast(heads), "tok")
    else:
        met = d.select("l_id", F.explode("l_t").alias("tok")).join(heads.select("r_id", "tok"), "tok").join(d, "l_id").join(b, "r_id")
    return met.where(F.size(F.array_except("r_t", "l_t")) == 0).select("l_id", "r_id")


def overlap_links(l: DataFrame, r: DataFrame, l_tok: Column, r_tok: Column, k: int, rows: int = 1024, side: int = 8, dense_from: int = 8192) -> DataFrame:
    """side, rid, class_id, n_links: every record of both tables with the number of records of the other one that share at least k tokens with it.

    Records of a table with equal token sets form a class, named by its least rid (those without tokens, or null ones, too). Classes are dealt to
    blocks of about `rows`, and shared tokens of two blocks are counted at once: frequent ones as products of token matrices,
    others by their places. Neither pairs nor candidates are listed. Blocks meet in cells of `side` by `side`. Only tokens of both tables count.
    """
    import numpy as np
    import pyarrow as pa

    ship_package(l.sparkSession)
    kinds = [t.schema["rid"].dataType.simpleString() for t in (l, r)]
    wide = kinds[0] if kinds[0] == kinds[1] else "long"
    sets = [t.select(F.lit(s).alias("side"), F.col("rid").cast(wide).alias("rid"), F.array_sort(F.array_distinct(tok)).alias("t")) for s, t, tok in (("l", l, l_tok), ("r", r, r_tok))]
    both = staged(sets[0].unionByName(sets[1]), "sets")
    classes = staged(both.groupBy("side", "t").agg(F.min("rid").alias("class_id"), F.count("*").alias("w")), "classes")
    each = classes.where(F.size("t") >= k).select("side", "class_id", "w", F.explode("t").alias("tok"))
    known = each.groupBy("tok").agg(F.count_distinct("side").alias("sides")).where("sides = 2")
    known = staged(known.select("tok", F.monotonically_increasing_id().alias("i")), "tokens")
    # the number of a token is fixed by writing it, so both tables see the same one
    coded = staged(each.join(known, "tok").groupBy("side", "class_id").agg(F.any_value("w").alias("w"), F.collect_list("i").alias("ids")).where(F.size("ids") >= k), "coded")
    n = {x["side"]: x["n"] for x in coded.groupBy("side").agg(F.count("*").alias("n")).collect()}
    blocks = {s: max(1, -(-n.get(s, 0) // rows)) for s in "lr"}

    def blocked(s: str, other: str) -> DataFrame:
        mine = coded.where(F.col("side") == s).withColumn("blk", F.pmod(F.xxhash64("class_id"), F.lit(blocks[s])).cast("int"))
        packed = mine.groupBy("blk").agg(F.collect_list(F.struct("class_id", "w", "ids")).alias("x"))
        near = F.floor(F.col("blk") / side).cast("int")
        far = F.explode(F.sequence(F.lit(0), F.lit((blocks[other] - 1) // side)))
        cell = (near.alias("cl"), far.alias("cr")) if s == "l" else (far.alias("cl"), near.alias("cr"))
        return packed.select(*cell, *[F.col("x")[f].alias(f"{s}_{f}") for f in ("class_id", "w", "ids")])

    met = blocked("l", "r").hint("shuffle_hash").join(blocked("r", "l"), ["cl", "cr"])

    def compare(batches):
        for batch in batches:
            for b in range(batch.num_rows):
                col = {name: batch.column(i)[b].values for i, name in enumerate(batch.schema.names) if name not in ("cl", "cr")}
                tok, row = {}, {}
                for s in "lr":
                    ids = col[f"{s}_ids"]
                    tok[s] = np.asarray(ids.flatten())
                    row[s] = np.repeat(np.arange(len(ids)), np.asarray(ids.value_lengths()))
                common = np.intersect1d(tok["l"], tok["r"])
                shared = np.zeros((len(col["l_ids"]), len(col["r_ids"])), np.float32)
                for s in "lr":  # entries (row, token) of common tokens, by token
                    i = np.searchsorted(common, tok[s])
                    hit = np.append(common, -1)[i] == tok[s]
                    order = np.argsort(i[hit], kind="stable")
                    tok[s], row[s] = i[hit][order], row[s][hit][order]
                count = {s: np.bincount(tok[s], minlength=len(common)) for s in "lr"}
                many = count["l"] * count["r"] > dense_from  # pairs of one token in two blocks
                dense = np.flatnonzero(many)
                for o in range(0, len(dense), 4096):
                    m = {}
                    for s in "lr":
                        i = np.searchsorted(dense[o : o + 4096], tok[s])
                        here = np.append(dense[o : o + 4096], -1)[i] == tok[s]
                        m[s] = np.zeros((shared.shape[s == "r"], len(dense[o : o + 4096])), np.float32)
                        m[s][row[s][here], i[here]] = 1
                    shared += m["l"] @ m["r"].T
                few = np.flatnonzero(~many[tok["l"]])  # each of these entries meets all right rows of its token
                times = count["r"][tok["l"][few]]
                first = np.cumsum(count["r"])[tok["l"][few]] - times
                place = np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times) + np.repeat(first, times)
                shared += np.bincount(np.repeat(row["l"][few], times) * shared.shape[1] + row["r"][place], minlength=shared.size).reshape(shared.shape)
                near = (shared >= k).astype(np.float64)
                for s, links in (("l", near @ np.asarray(col["r_w"], np.float64)), ("r", np.asarray(col["l_w"], np.float64) @ near)):
                    some = np.flatnonzero(links)
                    yield pa.RecordBatch.from_arrays([pa.array([s] * len(some), pa.string()), col[f"{s}_class_id"].take(pa.array(some)), pa.array(links[some].astype(np.int64))], ["side", "class_id", "n"])

    links = met.mapInArrow(compare, f"side string, class_id {wide}, n long").groupBy("side", "class_id").agg(F.sum("n").alias("n_links"))
    counted = classes.join(links, ["side", "class_id"], "left").select("side", "t", "class_id", F.coalesce("n_links", F.lit(0)).alias("n_links"))
    same = [F.col(f"c.{x}").eqNullSafe(F.col(f"x.{x}")) for x in ("side", "t")]
    return both.alias("x").join(counted.alias("c"), same).select("x.side", "x.rid", "c.class_id", "c.n_links")
