"""Frames have the schemas that schemas.py states."""

import pytest

from termlattice import schemas
from termlattice.operators import corpus, correlation, cube, lattice, matching, sampling, select
from termlattice.plans.recommend import Session
from termlattice.sources import load

SF = "/root/testdata/sf0.001"


def same(df, schema):
    return [(f.name, f.dataType) for f in df.schema] == [(f.name, f.dataType) for f in schema]


@pytest.fixture(scope="module")
def x(spark):
    return Session(load(spark, SF, "documents"), ["thintion"])


def test_schemas(spark, x):
    tf = x.tf_hat()
    assert same(corpus.build_postings(x.docs), schemas.POSTINGS) and same(corpus.term_freq(x.docs), schemas.TERM_FREQ) and same(corpus.term_freq_in_place(x.docs), schemas.TERM_FREQ)
    assert same(x.ranked(), schemas.RANKED) and same(select.top_keywords(tf, 3), schemas.KEYWORDS)
    assert same(correlation.totals(tf), schemas.TOTALS) and same(correlation.products(tf), schemas.PRODUCTS)
    assert same(x.rho().select("term_a", "term_b", "rho"), schemas.RHO)
    v = matching.keyword_table("single", tf, x.keywords())
    for engine in cube.ENGINES:
        assert same(cube.level(v, 2, "doc_count", engine=engine), schemas.CELLS), engine
    assert same(matching.distance(x.post_hat(), x.keywords(), 2, 5), schemas.CELLS)
    assert same(sampling.draw(x.ranked(), 2, 3), schemas.DRAWS)
    assert same(x.list(), schemas.RECOMMENDATIONS)
    assert same(corpus.profile(tf, "x"), schemas.PROFILE)
    assert lattice.cells(x.keywords(), [2]).columns == ["combo", "level"]
    assert all(load(spark, SF, t).columns for t in schemas.TABLES)
