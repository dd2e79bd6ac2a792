"""Queries give the rows of their DuckDB counterparts; variants of one query are sampled to keep the run short (the entry module has all)."""

import re

import pytest

from refmatch import catalog
from tests.conftest import DATA, same

LONG = re.compile(r"^(accuracy_(?!qt2_d2|transform_type1$|edit_type2_org)|candidate_size_(?!qt2)|early_fraction_(?!qt2_d2)|free_|full_|hits_at_[15]|gram_bound_u|gram_token_b|dirty_(cust|type1_d1)|score_lookup_(q2|qt0|qt1|stop)|(cube|rollup)_errors|q_ablation|stop_ablation_20|bucket_ablation_(64|1024)|cins_ablation_(0|25|50)|cins_missing_(?!50)|floor_sweep_(0|50)|early_stop_as_is|order_without_stop$|trans_ablation_(off|min|max|01)|signatures$|gram_index_(q3|token)|index_delete|length_w|transform_similarity_org)")


@pytest.mark.parametrize("name", [n for n in catalog.ORACLES if not LONG.match(n)])
def test_against_sql(spark, duck, name):
    same(catalog.QUERIES[name](spark, DATA).toPandas(), duck.sql(catalog.ORACLES[name]).df())


@pytest.mark.parametrize("name", ["explain_matches", "page_lookup"])
def test_runs(spark, name):
    assert catalog.QUERIES[name](spark, DATA).count() > 0
