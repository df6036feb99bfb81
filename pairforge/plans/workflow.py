"""Workflows: versioned step graphs, patches, and the case study's five workflows."""

from __future__ import annotations

import json
from collections.abc import Callable, Mapping, Sequence
from dataclasses import dataclass, field
from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pairforge.functions.text import word_tokens
from pairforge.operators import blocking, matchers
from pairforge.operators.candidates import ClassedPairs, add_rules, minus, union_candidates
from pairforge.operators.features import FeatureSet, apply_impute, feature, fit_impute, vectorize, vectorize_classed
from pairforge.operators.labels import sample_union, training_pairs
from pairforge.operators.rules import SureRule, apply_negative, apply_sure, fetch
from pairforge.session import staged

PAIR = ["l_id", "r_id"]


@dataclass(frozen=True)
class Step:
    """A named step: fn takes the named inputs (earlier steps or workflow inputs) in order."""

    name: str
    inputs: tuple[str, ...]
    fn: Callable
    version: int = 1


@dataclass(frozen=True)
class Workflow:
    """An immutable graph of steps. Lazy: only what an asked-for step needs is built, once per run."""

    steps: tuple[Step, ...]

    @staticmethod
    def define(steps: Sequence[Step]) -> Workflow:
        names = [s.name for s in steps]
        if len(set(names)) != len(names):
            raise ValueError("step names repeat")
        Workflow(tuple(steps))._order()
        return Workflow(tuple(steps))

    def _order(self) -> list[Step]:
        by, done, out = {s.name: s for s in self.steps}, set(), []

        def visit(name: str, above: tuple[str, ...]) -> None:
            if name in above:
                raise ValueError(f"steps in a circle: {' > '.join((*above, name))}")
            if name in by and name not in done:
                for i in by[name].inputs:
                    visit(i, (*above, name))
                done.add(name)
                out.append(by[name])

        for s in self.steps:
            visit(s.name, ())
        return out

    def run(self, inputs: Mapping[str, object], *wanted: str) -> dict[str, object]:
        """Values of the wanted steps (all by default)."""
        by, got = {s.name: s for s in self._order()}, dict(inputs)

        def value(name: str):
            if name not in got:
                if name not in by:
                    raise KeyError(f"no step or input named {name}")
                got[name] = by[name].fn(*[value(i) for i in by[name].inputs])
            return got[name]

        return {n: value(n) for n in (wanted or by)}

    def patch(self, *changed: Step) -> Workflow:
        """Steps replaced or added; replaced ones get a higher version."""
        old = {s.name: s for s in self.steps}
        new = {s.name: Step(s.name, s.inputs, s.fn, old[s.name].version + 1 if s.name in old else s.version) for s in changed}
        return Workflow.define([new.pop(s.name, s) for s in self.steps] + list(new.values()))

    def to_json(self) -> str:
        """Names, inputs, functions and versions: what runs, without its code."""
        return json.dumps([{"name": s.name, "inputs": s.inputs, "fn": getattr(s.fn, "__qualname__", str(s.fn)), "version": s.version} for s in self.steps])

    def next_step(self, done: Sequence[str]) -> list[str]:
        """Steps whose inputs are all there and that have not run."""
        names = {s.name for s in self.steps}
        return [s.name for s in self.steps if s.name not in done and all(i in done or i not in names for i in s.inputs)]


@dataclass
class MatchResult:
    """matches: l_id, r_id, decided_by, version. The rest is what led there."""

    matches: DataFrame
    candidates: DataFrame | None = None
    sure: DataFrame | None = None
    learned: DataFrame | None = None
    flipped: DataFrame | None = None
    model: Model | None = None
    lineage: list[str] = field(default_factory=list)


@dataclass
class Model:
    """A matcher with its features and imputation means, reusable on later data."""

    matcher: matchers.Matcher
    features: FeatureSet
    means: dict[str, float]

    def predict(self, pairs: DataFrame, l: DataFrame, r: DataFrame, fit_on: str = "train") -> DataFrame:
        """pairs with prediction. fit_on='self' imputes with the scored pairs' own means instead of the training ones."""
        v = vectorize(pairs, l, r, self.features)
        v = apply_impute(v, self.means if fit_on == "train" else fit_impute(v, self.features.names))
        if self.matcher.kind in ("decision_tree", "random_forest", "logistic", "svm", "linear"):
            return v.withColumn("prediction", matchers.to_column(self.matcher))
        return self.matcher.predict(v)

    def matches_classed(self, c: ClassedPairs, l: DataFrame, r: DataFrame) -> DataFrame:
        """l_id, r_id of all pairs of c that a compiled tree predicts to match, from a stream of pairs with the features that the tree asks for."""
        used = matchers.used_features(self.matcher)
        v = vectorize_classed(c, l, r, FeatureSet([f for f in self.features.features if f.name in used]))
        return apply_impute(v, {f: self.means[f] for f in used}).where(matchers.to_column(self.matcher) == 1).select(*PAIR)


def combine(*results: DataFrame) -> DataFrame:
    """Decisions (l_id, r_id, prediction, decided_by, version) of several workflows; the newest wins on pairs that more than one decides."""
    out = None
    for r in results:
        x = r.select(*PAIR, "prediction", "decided_by", "version")
        out = x if out is None else out.unionByName(x)
    newest = out.groupBy(*PAIR).agg(F.max(F.struct("version", "prediction", "decided_by")).alias("x"))
    return newest.select(*PAIR, "x.prediction", "x.decided_by", "x.version")


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs in only one of two match lists: l_id, r_id, only_in ('a' or 'b')."""
    x = a.select(*PAIR).distinct().join(b.select(*PAIR), PAIR, "left_anti").withColumn("only_in", F.lit("a"))
    return x.unionByName(b.select(*PAIR).distinct().join(a.select(*PAIR), PAIR, "left_anti").withColumn("only_in", F.lit("b")))


def route(l: DataFrame, predicate: Column, then: Callable[[DataFrame], DataFrame], otherwise: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Different strategies for the parts of the left table on which a predicate holds and does not (unknown counts as not)."""
    ok = F.coalesce(predicate, F.lit(False))
    return then(l.where(ok)).unionByName(otherwise(l.where(~ok)))


def candidates_of(l: DataFrame, r: DataFrame, sure: Sequence[SureRule], title: Column | None = None, k: int = 3, tau: Fraction = Fraction(7, 10)) -> DataFrame:
    """The consolidated set: sure-rule pairs, word overlap of at least k, overlap coefficient of at least tau. prov has a bit for each."""
    title = F.lower("title") if title is None else title
    parts = {s.name: s.pairs(l, r) for s in sure}
    overlap, coefficient = blocking.block_both(l, r, title, k, tau)
    return union_candidates(parts | {"overlap": overlap, "coefficient": coefficient})


def candidates_classed(l: DataFrame, r: DataFrame, sure: Sequence[SureRule], title: Column | None = None, k: int = 3, tau: Fraction = Fraction(7, 10), heavy: int = blocking.HEAVY) -> ClassedPairs:
    """The set of candidates_of, with the same bits, by classes of records: pairs that frequent words alone make are not listed."""
    near = blocking.block_both_classed(l, r, F.lower("title") if title is None else title, k, tau, heavy=heavy)
    return add_rules(near, {i: s.pairs(l, r) for i, s in enumerate(sure)})


def sample_candidates(l: DataFrame, r: DataFrame, sure: Sequence[SureRule], n: int, seed: int, heavy: int = blocking.HEAVY) -> DataFrame:
    """The first n pairs of candidates_of in hash order. All are hashed, in their classes or as they are found; none but the first n of a part is written or shuffled."""
    near = blocking.block_both_classed(l, r, F.lower("title"), heavy=heavy, keep=False)
    return sample_union(near, [s.pairs(l, r) for s in sure], n, seed)


def candidates_among(pairs: DataFrame, l: DataFrame, r: DataFrame, sure: Sequence[SureRule], title: Column | None = None, k: int = 3, tau: Fraction = Fraction(7, 10)) -> DataFrame:
    """The given pairs that candidates_of would hold, judged one by one: nothing but these pairs is listed."""
    words = word_tokens(F.lower("title") if title is None else title)
    p = pairs.select(*PAIR).distinct()
    for s in "lr":
        p = p.join((l if s == "l" else r).select(F.col("rid").alias(f"{s}_id"), words.alias(f"_{s}")), f"{s}_id", "left")
    shared, least = F.size(F.array_intersect("_l", "_r")), F.least(F.size("_l"), F.size("_r"))
    near = (shared >= k) | ((shared > 0) & (shared * tau.denominator >= least * tau.numerator))
    p = p.select(*PAIR, F.coalesce(near, F.lit(False)).alias("_in"))
    for i, rule in enumerate(sure):
        p = p.join(rule.pairs(l, r).select(*PAIR).distinct().withColumn(f"_s{i}", F.lit(True)), PAIR, "left")
    return p.where(F.coalesce(F.when(F.col("_in"), True), *[F.col(f"_s{i}") for i in range(len(sure))], F.lit(False))).select(*PAIR)


def title_features(casefold: bool = True) -> FeatureSet:
    fs = FeatureSet([feature("title", m, p) for m, p in (("jaccard", "words"), ("jaccard", "grams"), ("overlap_coeff", "words"), ("exact", "raw"))])
    fs = fs.with_casefold() if casefold else fs
    return fs.add(feature("first_date", "day_gap", "date"), feature("last_date", "day_gap", "date"), feature("people", "shares_person", "raw"))


def train_model(h: DataFrame, l: DataFrame, r: DataFrame, fs: FeatureSet, kind: str = "decision_tree", seed: int = 7) -> Model:
    """h(l_id, r_id, y): vectors, mean imputation, fit. With kind 'best' the learner with the greatest cross-validated F1 is selected first, then fitted on all of h."""
    v = staged(vectorize(h, l, r, fs), "h")
    means = fit_impute(v, fs.names)
    ready = apply_impute(v, means)
    if kind == "best":
        kind = matchers.best_matcher(matchers.select_matcher(ready, fs.names, seed=seed))
    return Model(matchers.train(ready, kind, fs.names, seed), fs, means)


def _decided(pairs: DataFrame, by: str, version: int) -> DataFrame:
    return pairs.select(*PAIR, F.lit(by).alias("decided_by"), F.lit(version).alias("version"))


def incumbent(l: DataFrame, r: DataFrame, rules: Sequence[SureRule]) -> MatchResult:
    """Rules only."""
    sure = apply_sure(l, r, list(rules))
    return MatchResult(_decided(sure, "rule", 0), sure=sure, lineage=["rules"])


def initial(l: DataFrame, r: DataFrame, log: DataFrame, rules: Sequence[SureRule], fs: FeatureSet | None = None, kind: str = "decision_tree", c: DataFrame | None = None) -> MatchResult:
    """Block; sure pairs inside the candidates; learn on labels that no sure rule decides; predict the rest; union."""
    c = staged(candidates_of(l, r, rules), "c") if c is None else c
    sure = apply_sure(l, r, list(rules)).join(c.select(*PAIR), PAIR, "left_semi")
    model = train_model(training_pairs(log, sure), l, r, fs or title_features(), kind)
    learned = model.predict(minus(c, sure).select(*PAIR), l, r).where("prediction = 1").select(*PAIR)
    return MatchResult(_decided(sure, "sure", 1).unionByName(_decided(learned, "learned", 1)), c, sure, learned, None, model, ["block", "sure", "train", "predict", "union"])


def _part(l: DataFrame, r: DataFrame, rules: Sequence[SureRule], model: Model, tag: str, negative: Sequence[Column], c: DataFrame | None) -> MatchResult:
    c = staged(candidates_of(l, r, rules), "c") if c is None else c
    sure = apply_sure(l, r, list(rules))
    learned = staged(model.predict(minus(c, sure).select(*PAIR), l, r).where("prediction = 1").select(*PAIR), "learned")
    flipped = None
    if negative:
        got = fetch(learned, l, r, ["award_number"], ["award_number", "project_number"])
        learned, flipped = apply_negative(learned, got, *negative)
    return MatchResult(_decided(sure, f"sure_{tag}", 3).unionByName(_decided(learned, f"learned_{tag}", 3)), c, sure, learned, flipped, model)


def patched(l: DataFrame, extra: DataFrame, r: DataFrame, log: DataFrame, rules: Sequence[SureRule], negative: Sequence[Column] = (), fs: FeatureSet | None = None, kind: str = "decision_tree", model: Model | None = None, c: DataFrame | None = None) -> MatchResult:
    """The same steps on the original rows and on late rows against the whole right table, with one model; sure pairs come from whole tables.

    With negative conditions, learned matches that meet one are flipped; sure matches never are.
    """
    if model is None:
        model = train_model(training_pairs(log, apply_sure(l, r, list(rules))), l, r, fs or title_features(), kind)
    a = _part(l, r, rules, model, "original", negative, c)
    b = _part(extra, r, rules, model, "extra", negative, None)
    flipped = a.flipped.unionByName(b.flipped) if a.flipped is not None else None
    return MatchResult(a.matches.unionByName(b.matches), a.candidates.select(*PAIR).unionByName(b.candidates.select(*PAIR)), a.sure.unionByName(b.sure), a.learned.unionByName(b.learned), flipped, model, ["sure", "block", "train", "predict", "extra", *(["negative"] if negative else []), "union"])


def redo(l: DataFrame, extra: DataFrame, r: DataFrame, log: DataFrame, rules: Sequence[SureRule], **more) -> MatchResult:
    """Everything again on all rows: the baseline for a patch's cost."""
    return initial(l.unionByName(extra), r, log, rules, **more)
