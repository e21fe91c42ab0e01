import pytest

from test_queries import test_query_gives_the_rows_of_its_sql as agrees
from tidemine.queries import queries


@pytest.mark.parametrize("name", ["baskets_w7", "mine_w7", "mine_segment_w7", "interval_audit_w7", "baskets_w8", "levelwise_w8"])
def test_whole_texts_give_the_rows_of_their_sql(spark, sf, name):
    agrees(spark, sf, name)


def test_whole_texts_keep_the_words_after_the_twelfth(spark, tmp_path):
    words = [f"w{'abcdefghijklmnopqrst'[i]}rd" for i in range(20)]
    spark.createDataFrame([(1, " ".join(words))], "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, 1, " ".join(words[10:])), (1, 0, " ".join(words[:10]))], "conv_id bigint, turn bigint, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    for w in ("w7", "w8"):
        assert [r.itemset for r in queries()[f"baskets_{w}"](spark, str(tmp_path)).collect()] == ["|".join(words)]
