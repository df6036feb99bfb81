"""Features of pairs: automatic generation by attribute kind, additions by hand, vectors, imputation."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pairforge.functions import similarity as S
from pairforge.functions.text import normalize, qgram_tokens, word_tokens
from pairforge.operators.candidates import ClassedPairs
from pairforge.session import staged

PAIR = ["l_id", "r_id"]


@dataclass(frozen=True)
class Feature:
    """A similarity of one attribute, computed from per-record inputs.

    prepare turns the attribute into what compare needs and runs once per record, not per pair.
    """

    name: str
    attr: str
    prepare: Callable[[Column], Column]
    compare: Callable[[Column, Column], Column]
    prep_key: str = "raw"


def _raw(c: Column) -> Column:
    return c


def _lower(c: Column) -> Column:
    return F.lower(c)


_PREPS: dict[str, Callable[[Column], Column]] = {
    "raw": _raw, "low": _lower, "norm": normalize, "words": word_tokens, "grams": qgram_tokens,
    "low_words": lambda c: word_tokens(F.lower(c)), "low_grams": lambda c: qgram_tokens(F.lower(c)), "date": lambda c: c.cast("date"), "number": lambda c: c.cast("double"),
}


def feature(attr: str, measure: str, prep: str) -> Feature:
    """A feature by the name of its measure and its preparation."""
    return Feature(f"{attr}_{measure}_{prep}", attr, _PREPS[prep], getattr(S, measure), prep)


@dataclass
class FeatureSet:
    features: list[Feature] = field(default_factory=list)

    def add(self, *more: Feature) -> FeatureSet:
        """Features by hand; a name that is there already is replaced."""
        names = {f.name for f in more}
        return FeatureSet([f for f in self.features if f.name not in names] + list(more))

    def with_casefold(self) -> FeatureSet:
        """Adds the case-insensitive twin of every string feature."""
        twin = {"raw": "low", "words": "low_words", "grams": "low_grams"}
        textual = {"jaccard", "overlap_coeff", "dice", "set_cosine", "edit_sim", "exact", "overlap_size"}
        return self.add(*[feature(f.attr, f.compare.__name__, twin[f.prep_key]) for f in self.features if f.prep_key in twin and f.compare.__name__ in textual])

    @property
    def names(self) -> list[str]:
        return [f.name for f in self.features]


def text_class(words: float) -> str:
    return "one" if words <= 1.5 else "short" if words <= 5 else "medium" if words <= 10 else "long"


def average_words(df: DataFrame, attrs: Sequence[str]) -> dict[str, float]:
    got = df.agg(*[F.avg(F.size(F.split(F.trim(F.col(a)), r"\s+"))).alias(a) for a in attrs]).first()
    return {a: float(got[a] or 0) for a in attrs}


def auto_features(l: DataFrame, r: DataFrame, attrs: Sequence[str] | None = None) -> FeatureSet:
    """Features for the attributes that both tables have, chosen by type and, for text, by its average length in words."""
    attrs = list(attrs or [c for c in l.columns if c in r.columns and c != "rid"])
    texts = [a for a in attrs if isinstance(l.schema[a].dataType, T.StringType)]
    words = average_words(l, texts) if texts else {}
    by_class = {
        "one": [("exact", "raw"), ("edit_sim", "raw"), ("jaccard", "grams")],
        "short": [("jaccard", "words"), ("jaccard", "grams"), ("edit_sim", "raw"), ("exact", "raw")],
        "medium": [("jaccard", "words"), ("jaccard", "grams"), ("overlap_coeff", "words")],
        "long": [("jaccard", "words"), ("set_cosine", "words"), ("overlap_coeff", "words")],
    }
    out: list[Feature] = []
    for a in attrs:
        t = l.schema[a].dataType
        if a in words:
            out += [feature(a, m, p) for m, p in by_class[text_class(words[a])]]
        elif isinstance(t, (T.DateType, T.TimestampType)):
            out += [feature(a, "day_gap", "date"), feature(a, "exact", "date")]
        elif isinstance(t, T.ArrayType) and isinstance(t.elementType, T.StringType):
            out += [feature(a, "overlap_size", "raw"), feature(a, "jaccard", "raw")]
        elif isinstance(t, T.ArrayType):
            out += [feature(a, "vec_cosine", "raw"), feature(a, "vec_l2", "raw")]
        elif isinstance(t, T.BooleanType):
            out += [feature(a, "exact", "raw")]
        elif isinstance(t, T.NumericType):
            out += [feature(a, "abs_diff", "number"), feature(a, "rel_diff", "number"), feature(a, "exact", "number")]
    return FeatureSet(out)


def prepared(df: DataFrame, p: str, fs: FeatureSet) -> DataFrame:
    """<p>_id and what the features compare of a record of that side ('l' or 'r')."""
    made = {(f.attr, f.prep_key): f.prepare(F.col(f.attr)) for f in fs.features}
    return df.select(F.col("rid").alias(f"{p}_id"), *[made[k].alias(f"_{p}{i}") for i, k in enumerate(sorted(made))])


def compared(fs: FeatureSet) -> list[Column]:
    """One double per feature over what prepared() gives for both sides."""
    at = {k: i for i, k in enumerate(sorted({(f.attr, f.prep_key) for f in fs.features}))}
    return [f.compare(F.col(f"_l{at[f.attr, f.prep_key]}"), F.col(f"_r{at[f.attr, f.prep_key]}")).cast("double").alias(f.name) for f in fs.features]


def vectorize(pairs: DataFrame, l: DataFrame, r: DataFrame, fs: FeatureSet) -> DataFrame:
    """pairs' columns and one double per feature. Missing inputs give null. Attributes are prepared per record, before the joins."""
    got = pairs.join(prepared(l, "l", fs), "l_id").join(prepared(r, "r", fs), "r_id")
    return got.select(*pairs.columns, *compared(fs))


def vectorize_classed(c: ClassedPairs, l: DataFrame, r: DataFrame, fs: FeatureSet) -> DataFrame:
    """l_id, r_id and one double per feature for every pair of c, once each.

    Pairs of classes are a stream: their records' attributes go along in lists, and no such pair is shuffled or written.
    """
    a = c.members.where("side = 'l'").select(F.col("rid").alias("l_id"), F.col("class_id").alias("l_class")).join(c.classes.select("l_class", "r_class"), "l_class")
    b = c.members.where("side = 'r'").select(F.col("rid").alias("r_id"), F.col("class_id").alias("r_class")).join(prepared(r, "r", fs), "r_id")
    b = b.groupBy("r_class", F.pmod(F.xxhash64("r_id"), F.lit(64)).alias("_p")).agg(F.collect_list(F.struct(*[x for x in b.columns if x != "r_class"])).alias("_list")).drop("_p")
    parts = int(l.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    a = staged(a.join(prepared(l, "l", fs), "l_id").drop("l_class").repartition(parts, "l_id"), "lefts")
    met = a.join(staged(b, "lists"), "r_class").withColumn("_x", F.explode("_list")).drop("_list", "r_class").select("*", "_x.*")
    return met.select(*PAIR, *compared(fs)).unionByName(vectorize(c.pairs.where("base = 0").select(*PAIR), l, r, fs))


def fit_impute(df: DataFrame, cols: Sequence[str]) -> dict[str, float]:
    """Column means; zero for a column without values."""
    got = df.agg(*[F.avg(c).alias(c) for c in cols]).first()
    return {c: float(got[c]) if got[c] is not None else 0.0 for c in cols}


def apply_impute(df: DataFrame, means: dict[str, float]) -> DataFrame:
    """Missing values become the given means, as literals of the plan; other values stay."""
    return df.withColumns({c: F.coalesce(F.col(c), F.lit(m)) for c, m in means.items()})


def token_idf(df: DataFrame, tok: Column) -> DataFrame:
    """tok, idf over the records of a table."""
    n = df.count()
    return df.select(F.explode(tok).alias("tok")).groupBy("tok").agg(F.log((F.lit(n) + 1) / (F.count("*") + 1)).alias("idf"))


def idf_cosine(pairs: DataFrame, l: DataFrame, r: DataFrame, attr: str) -> DataFrame:
    """pairs with idf_cosine of word sets and max_idf, the idf of their rarest shared word: low on generic titles."""
    both = l.select("rid", attr).unionByName(r.select("rid", attr))
    idf = token_idf(both, word_tokens(attr))

    def side(df: DataFrame, p: str) -> DataFrame:
        t = df.select(F.col("rid").alias(f"{p}_id"), F.explode(word_tokens(attr)).alias("tok")).join(idf, "tok")
        norm = t.groupBy(f"{p}_id").agg(F.sqrt(F.sum(F.col("idf") * F.col("idf"))).alias("norm"), F.map_from_entries(F.collect_list(F.struct("tok", "idf"))).alias("w"))
        return norm.select(f"{p}_id", F.col("norm").alias(f"{p}_norm"), F.col("w").alias(f"{p}_w"))

    got = pairs.select(*PAIR).join(side(l, "l"), "l_id", "left").join(side(r, "r"), "r_id", "left")
    shared = F.transform(F.array_intersect(F.map_keys("l_w"), F.map_keys("r_w")), lambda t: F.element_at(F.col("l_w"), t))
    dot = F.aggregate(shared, F.lit(0.0), lambda s, x: s + x * x)
    return got.select(*PAIR, F.try_divide(dot, F.col("l_norm") * F.col("r_norm")).alias("idf_cosine"), F.array_max(shared).alias("max_idf"))


def generic_title(max_idf: Column, floor: float) -> Column:
    """True where the rarest shared word is commoner than the floor."""
    return max_idf < floor
