"""Queries against their SQL on the smallest tables, and the entry point's contract."""

import oracle
import pytest

import __spark_entry__ as entry

FAST = ("layout_hil", "layout_hiv", "layout_vtl", "layout_vtv_counts", "codec_bits_by_item", "format_sizes", "mine_user_day_events", "mine_order_brand", "candidates_level3", "support_bitmap", "estimated_support_level3",
        "trimmed_leaf_sizes", "clique_order_tags", "rules_confidence", "maximal_itemsets", "subset_table", "session_event_sets", "sliding_event_sets", "events_near_pairs", "support_cube")


@pytest.mark.parametrize("name", FAST)
def test_query(spark, data, name):
    assert oracle.differences(spark, data, entry.queries()[name], entry.oracle_sql()[name]) == ""


WHOLE_TEXTS = ("mine_doc_words", "mine_eager_leaves", "mine_eager_tops", "mine_bottom_up", "mine_frequent_only", "mine_truncated", "column_wise_doc_words", "closed_itemsets", "doc_words")


def test_texts_are_whole(spark, tmp_path):
    sql = entry.oracle_sql()
    assert all("[1:12]" not in sql[name] for name in WHOLE_TEXTS)
    rows = [(k, " ".join(f"w{chr(97 + i)}" for i in range(11 + k % 3))) for k in range(9)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert oracle.differences(spark, str(tmp_path), entry.queries()["doc_words"], sql["doc_words"]) == ""
    words = entry.queries()["doc_words"](spark, str(tmp_path))
    assert words.where("item = 'wm'").count() == 3 and words.count() == sum(11 + k % 3 for k in range(9))


@pytest.mark.parametrize("name", ("mine_doc_words", "mine_bottom_up", "closed_itemsets"))
def test_whole_text_query(spark, data, name):
    assert oracle.differences(spark, data, entry.queries()[name], entry.oracle_sql()[name]) == ""


def test_contract(spark):
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert entry.entry(spark).count() > 0
