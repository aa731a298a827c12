"""Queries that keep sets whole: equal to the twins and to the stored index, without its tables."""

from __future__ import annotations

import duckdb
import pytest

from setsel import catalog
from setsel.functions import tokens
from setsel.operators import index, sets, weights
from setsel.sources import scratch, tables

SMALL = "/root/testdata/sf0.01"


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


@pytest.fixture
def fresh(monkeypatch, tmp_path):
    """A session that holds no index; the folder that tables are settled in."""
    for held in ("_held", "_whole"):
        monkeypatch.setattr(catalog, held, {})
    monkeypatch.setattr(scratch, "_fallback", f"file://{tmp_path}")
    return tmp_path


@pytest.fixture
def odd(spark, tmp_path):
    """Documents whose ids are null or occur again, without text, without words."""
    texts = [(1, "a b b. a c\na"), (1, "a a b. q. zz b."), (2, "Main st main"), (None, "a b c. d e f"), (None, "a b"), (3, None), (4, "..."), (5, "--- !!! ---"), (6, "mainÉ st. 中文字 x\U0001f600yz")]
    spark.createDataFrame([(i, t, "en", "web", 0) for i, t in texts], tables.SCHEMAS["documents"]).write.parquet(f"{tmp_path}/odd/documents.parquet")
    return f"{tmp_path}/odd"


def equals_twin(spark, d, name):
    with duckdb.connect() as db:
        for t in ("documents", "lineitem", "part"):
            db.execute(f"create view {t} as select * from read_parquet('{d}/{t}.parquet')")
        want = db.execute(catalog.oracle_sql()[name]).fetchall()
    got = rows(catalog.queries()[name](spark, d))
    assert len(got) == len(want) > 0
    for g, w in zip(got, sorted(map(tuple, want), key=repr), strict=True):
        assert g == pytest.approx(w)


def no_index(folder):
    return not {p.name.split("-")[0] for p in folder.iterdir()} & {"tokens", "lengths", "postings"}


@pytest.mark.parametrize("name", ["idf_cumulative_size", "list_skip_estimate", "two_rate_membership", "dictionary_sentence_grams"])
def test_no_index_is_stored(spark, tiny, fresh, name):
    equals_twin(spark, tiny, name)
    assert no_index(fresh)


def test_the_protocol_needs_no_index(spark, fresh):
    equals_twin(spark, SMALL, "protocol_errors")
    assert no_index(fresh)


@pytest.mark.parametrize("held", [sets.HELD_TOKENS, 7, 0])
@pytest.mark.parametrize("collection", ["sentence_words", "sentence_grams"])
def test_whole_sets_equal_the_index(spark, odd, fresh, monkeypatch, collection, held):
    monkeypatch.setattr(sets, "HELD_TOKENS", held)
    whole, ix = sets.Sets(tables.BAGS[collection](spark, odd), cut=collection == "sentence_grams"), index.build(tables.COLLECTIONS[collection](spark, odd), store=True)
    assert rows(whole.dictionary) == rows(ix.dictionary)
    assert whole.fits == (held > 7)
    if whole.fits:
        assert rows(whole.list_stats()) == rows(weights.list_stats(ix.postings))
    q = whole.queries(whole.lengths.orderBy("sid").limit(3))
    assert rows(q) == rows(ix.queries(q.selectExpr("qid sid")))
    names = ix.postings.columns
    assert rows(whole.lists(q).select(names)) == rows(ix.postings.join(q.select("token").distinct(), "token", "left_semi").select(names))


def test_lists_of_tokens_keep_repeats(spark):
    got = spark.createDataFrame([("Ab, ab c",)], "s string").select(tokens.word_list(catalog.F.col("s")), tokens.gram_list(catalog.F.lit("abab"))).first()
    assert tuple(got) == (["ab", "ab", "c"], ["aba", "bab"])
