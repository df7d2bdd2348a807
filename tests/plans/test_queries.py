"""Every query with SQL agrees with it on the smallest tables; plans have the shape they should."""

import datetime

import duckdb
import pandas as pd
import pytest

from bitextforge.operators import clean
from bitextforge.plans import fixtures as fx
from bitextforge.plans import registry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    return con


def rows(df, names):
    def plain(v):
        if v is None or v is pd.NA or v is pd.NaT or v != v:
            return "null"
        if isinstance(v, (pd.Timestamp, datetime.date)):
            return pd.Timestamp(v).isoformat()
        if isinstance(v, bool) or type(v).__name__ == "bool_":
            return str(bool(v))
        return f"{float(v):.4g}" if isinstance(v, float) or hasattr(v, "as_integer_ratio") and not isinstance(v, int) else str(v)
    return sorted(tuple(plain(v) for v in r) for r in df[names].itertuples(index=False, name=None))


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_query_equals_sql(spark, duck, name):
    got, want = registry.QUERIES[name](spark, SF).toPandas(), duck.execute(registry.ORACLES[name]).df()
    names = sorted(want.columns)
    assert sorted(got.columns) == names and rows(got, names) == rows(want, names)


def test_dedup_shuffles_digests_only(spark):
    plan = clean.dedup(fx.segments(spark, SF), ("lang", "text"), "seg_id")._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "md5" in plan


def test_edit_names_gives_one_row_a_part(spark, tmp_path):
    names = ["cold bolt"] * 40 + ["cold bolts"] * 30 + ["cold volt"] + ["red ring"] * 5
    spark.createDataFrame([(k, n) for k, n in enumerate(names)], "p_partkey long, p_name string").write.parquet(f"{tmp_path}/part.parquet")
    got = sorted(tuple(r) for r in registry.QUERIES["op_edit_names"](spark, str(tmp_path)).select("k", "class_id", "n_links", "near").collect())
    assert len(got) == len(names)
    assert got[0] == (0, 0, 70, "0,40,70") and got[40] == (40, 40, 70, "0,40,70") and got[70] == (70, 70, 70, "0,40,70") and got[71] == (71, 71, 4, "71")


@pytest.mark.parametrize("name", ["lr_schedule", "published_deltas", "w12_further_pairs", "w5_word_examples", "w6_sentence_examples"])
def test_query_needs_its_table(spark, name):
    with pytest.raises(Exception, match="(?i)path"):
        registry.QUERIES[name](spark, "/nowhere").collect()


def test_rules_without_a_form_in_the_texts_are_left_out(spark):
    from bitextforge.operators import paradigm

    rules = spark.createDataFrame([("A", "", "ado", ".", "N"), ("A", "", "ar", ".", None), ("N", "", "es", ".", None), ("N", "", "os", ".", None)], paradigm.RULES)
    stems = spark.createDataFrame([("cant", "A")], paradigm.STEMS)
    vocab = spark.createDataFrame([("cant",), ("cantado",), ("bar",), ("cantados",)], "word string")
    got = paradigm.attested(rules, stems, vocab).select("paradigm", "suffix").collect()
    assert {tuple(r) for r in got} == {("A", "ado"), ("N", "os")}


def test_published_examples(spark):
    from bitextforge.plans import workloads

    want = {("adierazitako", "adierazitako", "adieraz+itako", "adierazi+tako"), ("izendatu", "izendatu", "izenda+tu", "izendatu"), ("ebaluaketa", "ebalu+aketa", "ebaluaket+a", "ebaluaketa"), ("birgaitzeko", "bir+gaitzeko", "birgaitze+ko", "birgaitze+ko"), ("estudioa", "estudi+oa", "estudio+a", "estudio+a"), ("asia", "asia", "as+ia", "asia")}
    assert {tuple(r) for r in workloads.example_splits(spark).select("word", "bpe", "greedy", "guided").collect()} == want
