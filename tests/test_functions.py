import datetime

import pytest
from pyspark.sql import functions as F

from pairforge.functions import similarity as S
from pairforge.functions import text as T


def one(spark, *cols):
    return spark.range(1).select(*cols).first()


def test_normalise_and_suffix(spark):
    r = one(spark, T.normalize(F.lit("The 'Big' #Study!")), T.award_suffix(F.lit("10.200 2008-34103-19449")), T.award_suffix(F.lit("nospace")), T.award_suffix(F.lit(None).cast("string")))
    assert list(r) == ["the big study", "2008-34103-19449", None, None]


def test_tokens(spark):
    r = one(spark, T.word_tokens(F.lit("Corn, corn & bean")), T.word_tokens(F.lit("!!")), T.qgram_tokens(F.lit("abc"), 3, False), T.qgram_tokens(F.lit("ab"), 3, False), T.qgram_tokens(F.lit("ab"), 3, True), T.delim_tokens(F.lit("a|b | a|"), "|"))
    assert list(r) == [["Corn", "corn", "bean"], [], ["abc"], [], ["##a", "#ab", "ab$", "b$$"], ["a", "b"]]


@pytest.mark.parametrize("name", ["SMITH, J.", "J. Smith", "Smith,  John A", "John Smith"])
def test_person_keys_agree(spark, name):
    assert one(spark, T.person_key(F.lit(name)))[0] == "SMITH J"


def test_dates(spark):
    r = one(spark, *[T.parse_date(F.lit(x)) for x in ("2008-10-01", "10/1/08", "9/30/1997", "10/1/98", "rubbish")])
    assert list(r) == [datetime.date(2008, 10, 1), datetime.date(2008, 10, 1), datetime.date(1997, 9, 30), datetime.date(1998, 10, 1), None]


def test_missing_gives_null(spark):
    n, a, e = F.lit(None).cast("array<string>"), F.array(F.lit("x")), F.array().cast("array<string>")
    r = one(spark, *[f(n, a) for f in (S.overlap_size, S.overlap_coeff, S.jaccard, S.dice, S.set_cosine)], S.overlap_coeff(e, a), S.exact(F.lit(None).cast("string"), F.lit("a")), S.day_gap(F.lit(None).cast("date"), F.current_date()), S.edit_sim(F.lit(None).cast("string"), F.lit("a")))
    assert all(x is None for x in r)


def test_values(spark):
    a, b = F.array(*map(F.lit, "abcd")), F.array(*map(F.lit, "bcx"))
    r = one(spark, S.overlap_size(a, b), S.overlap_coeff(a, b), S.jaccard(a, b), S.dice(a, b), S.edit_distance(F.lit("kitten"), F.lit("sitting")), S.edit_distance(F.lit("kitten"), F.lit("sitting"), 2), S.edit_sim(F.lit(""), F.lit("")))
    assert [round(x, 6) for x in r] == [2, 0.666667, 0.4, 0.571429, 3, -1, 1]


def test_case_folded_twin(spark):
    r = one(spark, S.exact(F.lit("CORN Fungicide"), F.lit("Corn fungicide")), S.casefold(S.exact)(F.lit("CORN Fungicide"), F.lit("Corn fungicide")))
    assert list(r) == [0.0, 1.0]


def test_within_years(spark):
    d = lambda x: F.lit(x).cast("date")
    assert list(one(spark, S.within_years(d("2008-01-01"), d("2010-01-01"), 2), S.within_years(d("2010-01-02"), d("2008-01-01"), 2))) == [1.0, 0.0]


def test_sequence_measures():
    assert S._jaro("martha", "marhta") == pytest.approx(0.944444, abs=1e-5)
    assert S._jaro_winkler("martha", "marhta") == pytest.approx(0.961111, abs=1e-5)
    assert S._align("abc", "abc", False) == 1 and S._align("abc", "xyz", False) == 0
    assert S._align("xxabcxx", "abc", True) == 1 and S._align("", "", True) == 1
    assert S._monge_elkan("a b", "b a") == 1


def test_sql_names(spark):
    from pairforge.functions.registry import register_functions

    assert "pf_jaccard" in register_functions(spark)
    assert spark.sql("select pf_jaccard(array('a','b'), array('b','c'))").first()[0] == pytest.approx(1 / 3)
    assert [r.gram for r in spark.sql("select * from pf_ngrams('x y z', 2)").collect()] == ["x y", "y z"]


def test_vectors(spark):
    a, b = F.array(F.lit(3.0), F.lit(4.0)), F.array(F.lit(6.0), F.lit(8.0))
    assert list(one(spark, S.vec_cosine(a, b), S.vec_l2(a, b))) == [pytest.approx(1.0), pytest.approx(5.0)]
